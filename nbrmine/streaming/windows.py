"""Neighbourhood patterns over streams of points, by event-time windows."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.bits import bit
from ..functions.cut import shared_dir
from ..model import Encoded
from ..operators import grid
from ..operators.predicates import Within


def replay(spark: SparkSession, sf_dir: str, *, per_trigger: int | None = None) -> DataFrame:
    """The events table as a file stream, its time stamps as instants of UTC."""
    path = f"{sf_dir}/events.parquet"
    schema = spark.read.parquet(path).schema
    reader = spark.readStream.schema(schema)
    if per_trigger:
        reader = reader.option("maxFilesPerTrigger", per_trigger)
    folder, _, name = path.rpartition("/")
    stream = reader.option("pathGlobFilter", name).parquet(folder)
    return stream.withColumn("ts", F.to_utc_timestamp(F.col("ts").cast("timestamp"), "UTC"))


def as_points(events: DataFrame, enc: Encoded) -> DataFrame:
    """(oid, fid, x, y, ts) of an events stream, encoded by a known dictionary; unknown labels are dropped."""
    fid = F.array_position(F.array(*(F.lit(f) for f in enc.features)), F.col("event_type")) - 1
    minutes = F.floor((F.unix_timestamp("ts") - F.unix_timestamp(F.lit("2024-01-01 00:00:00"))) / 60)
    return events.select(F.col("event_id").alias("oid"), fid.cast("int").alias("fid"), minutes.alias("x"), F.round(F.col("value") * 100).cast("long").alias("y"), "ts").where("fid >= 0")


def window_masks(points: DataFrame, window: str, *, slide: str | None = None, watermark: str = "1 hour", side: float = 1000.0) -> DataFrame:
    """(window_start, cx, cy, mask, n) for each cell and closed window: which features occur together in a cell."""
    spec = grid.GridSpec(side)
    placed = grid.home(points, spec).withWatermark("ts", watermark) if points.isStreaming else grid.home(points, spec)
    w = F.window("ts", window, slide) if slide else F.window("ts", window)
    out = placed.groupBy(w.alias("w"), "cx", "cy").agg(F.bit_or(bit(F.col("fid"))).alias("mask"), F.count(F.lit(1)).alias("n"))
    return out.select(F.col("w.start").alias("window_start"), "cx", "cy", "mask", "n")


def window_star(points: DataFrame, eps: float, window: str, *, watermark: str = "1 hour", spec: grid.GridSpec) -> DataFrame:
    """(window_start, oid, fid, mask): the maximal set of each object among the objects of its window.

    Window and cell are the equi-join keys of a stream-stream join; both sides are watermarked, so state is dropped
    with the window.
    """
    p = points.withWatermark("ts", watermark) if points.isStreaming else points
    p = p.withColumn("w", F.window("ts", window))
    a = grid.home(p, spec).select("w", "cx", "cy", *(F.col(c).alias(f"a_{c}") for c in ("oid", "fid", "x", "y")))
    b = grid.hash_points(p, spec, eps).select("w", "cx", "cy", *(F.col(c).alias(f"b_{c}") for c in ("fid", "x", "y")))
    met = a.join(b, ["w", "cx", "cy"]).where((F.col("a_fid") != F.col("b_fid")) & Within(eps).condition("a_", "b_"))
    sets = met.groupBy("w", F.col("a_oid").alias("oid"), F.col("a_fid").alias("fid")).agg(F.bit_or(bit(F.col("b_fid"))).alias("mask"))
    return sets.select(F.col("w.start").alias("window_start"), "oid", "fid", "mask")


def session_sets(events: DataFrame, enc: Encoded, gap: str = "10 minutes", *, watermark: str = "1 hour") -> DataFrame:
    """(user_id, session_start, mask, n): the features of each user's session."""
    fid = F.array_position(F.array(*(F.lit(f) for f in enc.features)), F.col("event_type")) - 1
    e = events.withWatermark("ts", watermark) if events.isStreaming else events
    e = e.withColumn("fid", fid.cast("int")).where("fid >= 0")
    out = e.groupBy(F.session_window("ts", gap).alias("s"), "user_id").agg(F.bit_or(bit(F.col("fid"))).alias("mask"), F.count(F.lit(1)).alias("n"))
    return out.select("user_id", F.col("s.start").alias("session_start"), "mask", "n")


def near_in_time(points: DataFrame, eps: float, band: str, *, watermark: str = "1 hour", spec: grid.GridSpec) -> DataFrame:
    """(a_oid, b_oid): neighbours in space whose times differ by at most ``band``; a stream-stream interval join."""
    mark = lambda d, c: d.withWatermark(c, watermark) if points.isStreaming else d
    a = mark(grid.home(points, spec).select("cx", "cy", *(F.col(c).alias(f"a_{c}") for c in ("oid", "fid", "x", "y", "ts"))), "a_ts")
    b = mark(grid.hash_points(points, spec, eps).select("cx", "cy", *(F.col(c).alias(f"b_{c}") for c in ("oid", "fid", "x", "y", "ts"))), "b_ts")
    t = F.expr(f"b_ts BETWEEN a_ts - INTERVAL {band} AND a_ts + INTERVAL {band}")
    on = (a.cx == b.cx) & (a.cy == b.cy) & (F.col("a_fid") != F.col("b_fid")) & Within(eps).condition("a_", "b_") & t
    return a.join(b, on).select("a_oid", "b_oid")


def deduplicated(points: DataFrame, *, watermark: str = "1 hour") -> DataFrame:
    """Each object once within the watermark."""
    if not points.isStreaming:
        return points.dropDuplicates(["oid"])
    return points.withWatermark("ts", watermark).dropDuplicatesWithinWatermark(["oid"])


def running_counts(sets: DataFrame) -> DataFrame:
    """(fid, mask, n) so far, for update or complete mode."""
    return sets.groupBy("fid", "mask").agg(F.count(F.lit(1)).alias("n"))


def cell_states(points: DataFrame, *, side: float = 1000.0, watermark: str = "1 hour", ttl_minutes: int = 60) -> DataFrame:
    """(cx, cy, mask, n) per cell in update mode: an own stateful operator. A cell's state goes when the watermark is
    ``ttl_minutes`` past its last object, so idle cells are forgotten."""
    import pandas as pd
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    spec = grid.GridSpec(side)

    def step(key, batches, state: GroupState):
        if state.hasTimedOut:
            state.remove()
            return
        mask, n, last = state.get if state.exists else (0, 0, 0)
        for b in batches:
            for f in b["fid"]:
                mask |= 1 << int(f)
            n += len(b)
            last = max(last, int(b["ts"].max().timestamp() * 1000))
        state.update((mask, n, last))
        state.setTimeoutTimestamp(max(last, state.getCurrentWatermarkMs()) + ttl_minutes * 60_000)
        yield pd.DataFrame({"cx": [key[0]], "cy": [key[1]], "mask": [mask], "n": [n]})

    placed = grid.home(points, spec).withWatermark("ts", watermark)
    return placed.groupBy("cx", "cy").applyInPandasWithState(step, "cx long, cy long, mask long, n long", "mask long, n long, last long", "update", GroupStateTimeout.EventTimeTimeout)


def drain(stream: DataFrame, spark: SparkSession, *, mode: str = "append") -> DataFrame:
    """Runs a stream over all that is there and returns what it wrote, as a batch. Its folder goes with the session."""
    at = f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"
    path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(at)
    path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(path)
    if mode == "append":
        q = stream.writeStream.format("parquet").option("path", f"{at}/out").option("checkpointLocation", f"{at}/state").trigger(availableNow=True).start()
        q.awaitTermination()
        return spark.read.schema(stream.schema).parquet(f"{at}/out")
    saved: list[int] = []

    def save(df, epoch):
        df.write.mode("overwrite").parquet(f"{at}/out-{epoch}")
        saved.append(epoch)

    q = stream.writeStream.outputMode(mode).foreachBatch(save).option("checkpointLocation", f"{at}/state").trigger(availableNow=True).start()
    q.awaitTermination()
    if not saved:
        return spark.createDataFrame([], stream.schema)
    return spark.read.schema(stream.schema).parquet(*(f"{at}/out-{e}" for e in (saved[-1:] if mode == "complete" else saved)))
