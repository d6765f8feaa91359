"""Joins and selections around the miners: ranges, intervals, as-of, nearest neighbours."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.cut import cut
from ..model import Encoded
from . import grid, neighbors


def window_query(points: DataFrame, x: tuple[float, float], y: tuple[float, float]) -> DataFrame:
    """Objects in a closed box."""
    return points.where(F.col("x").between(*x) & F.col("y").between(*y))


def disk_query(points: DataFrame, cx: float, cy: float, eps: float) -> DataFrame:
    """Objects in a closed disk; the box around it comes first."""
    dx, dy = F.col("x") - F.lit(cx), F.col("y") - F.lit(cy)
    return window_query(points, (cx - eps, cx + eps), (cy - eps, cy + eps)).where(dx * dx + dy * dy <= F.lit(float(eps) * float(eps)))


def band_join(a: DataFrame, b: DataFrame, a_key: str, b_key: str, width: float) -> DataFrame:
    """Rows whose keys differ by at most ``width``: bins of that width, the right side in three of them."""
    left = a.withColumn("_bin", F.floor(F.col(a_key) / F.lit(float(width))))
    right = b.withColumn("_bin", F.explode(F.sequence(F.floor(F.col(b_key) / F.lit(float(width))) - 1, F.floor(F.col(b_key) / F.lit(float(width))) + 1)))
    return left.join(right, "_bin").where(F.abs(F.col(a_key) - F.col(b_key)) <= F.lit(float(width))).drop("_bin")


def interval_join(a: DataFrame, b: DataFrame, a_span: tuple[str, str], b_span: tuple[str, str], width: float) -> DataFrame:
    """Rows whose closed intervals overlap. Each is in every bin it touches; a pair is kept in its first common bin."""
    bins = lambda lo, hi: F.sequence(F.floor(F.col(lo) / F.lit(float(width))), F.floor(F.col(hi) / F.lit(float(width))))
    left = a.withColumn("_bin", F.explode(bins(*a_span)))
    right = b.withColumn("_bin", F.explode(bins(*b_span)))
    met = left.join(right, "_bin").where((F.col(a_span[0]) <= F.col(b_span[1])) & (F.col(b_span[0]) <= F.col(a_span[1])))
    first = F.floor(F.greatest(F.col(a_span[0]), F.col(b_span[0])) / F.lit(float(width)))
    return met.where(F.col("_bin") == first).drop("_bin")


def asof_join(events: DataFrame, *, by: str, ts: str, kind: str, left: str, right: str, value: str, row_id: str, tolerance: str) -> DataFrame:
    """For each ``left`` event the latest ``right`` event of the same key before it: (row_id, matched value or null).

    Both kinds are one sorted sequence for each key; the last right event is carried forward. No join is made.
    """
    order = Window.partitionBy(by).orderBy(ts, row_id)
    last = F.last(F.when(F.col(kind) == right, F.struct(F.col(ts).alias("t"), F.col(row_id).alias("i"), F.col(value).alias("v"))), ignorenulls=True).over(order.rowsBetween(Window.unboundedPreceding, -1))
    seen = events.where(F.col(kind).isin(left, right)).withColumn("_last", last).where(F.col(kind) == left)
    fresh = F.col("_last.t") >= F.col(ts) - F.expr(f"INTERVAL {tolerance}")
    return seen.select(row_id, F.when(fresh, F.col("_last.i")).alias("matched_id"), F.when(fresh, F.col("_last.v")).alias("matched_value"))


def nearest(enc: Encoded, of: str, other: str, k: int, *, start: float) -> DataFrame:
    """(oid, rank, near_oid, d2): the k nearest objects of another feature, ties by id; all of them if it has fewer.

    Candidates come from a grid of the current radius; objects that have fewer than k inside it are tried again with
    twice the radius, until none is left. Each round is written, so the next one starts from what remains.
    """
    if not start > 0:
        raise ValueError("the first radius must be positive")
    f, g = enc.features.index(of), enc.features.index(other)
    targets = enc.points.where(F.col("fid") == g)
    k = min(k, enc.totals[g])
    left, done, r = enc.points.where(F.col("fid") == f), [], float(start)
    order = Window.partitionBy("a_oid").orderBy("d2", "b_oid")
    while True:
        spec = grid.GridSpec(grid.least_side(r))
        a, b = neighbors._sides(targets, spec, r, left)
        dx, dy = F.col("a_x") - F.col("b_x"), F.col("a_y") - F.col("b_y")
        met = a.join(b, ["cx", "cy"]).withColumn("d2", (dx * dx + dy * dy).cast("double")).where(F.col("d2") <= F.lit(r * r))
        best = met.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)
        full = best.groupBy("a_oid").count().where(F.col("count") == k).select("a_oid")
        done.append(cut(best.join(full, "a_oid", "left_semi").select(F.col("a_oid").alias("oid"), "rank", F.col("b_oid").alias("near_oid"), "d2"), "nearest"))
        left = cut(left.join(done[-1].select("oid"), "oid", "left_anti"), "left")
        if left.limit(1).count() == 0:
            return reduce(DataFrame.unionByName, done)
        r *= 2


def lonely(enc: Encoded, eps: float) -> DataFrame:
    """Objects without a neighbour of another feature."""
    near = neighbors.pairs(enc, eps, directed=True).select(F.col("a_oid").alias("oid"), F.col("a_fid").alias("fid"))
    return enc.points.join(near, ["oid", "fid"], "left_anti").select("oid", "fid")


def cell_rollup(enc: Encoded, side: float) -> DataFrame:
    """(feature, cx, n, level): counts by feature and column of cells, by feature, and in all."""
    placed = grid.home(enc.points, grid.GridSpec(side)).withColumn("feature", enc.name_of(F.col("fid")))
    return placed.rollup("feature", "cx").agg(F.count(F.lit(1)).alias("n"), F.grouping_id().alias("level"))


def x_close(enc: Encoded, eps: float, rows: float) -> DataFrame:
    """(fid, n): objects that a sweep along x would look at, an upper bound of its work, by feature of the object."""
    strip = F.floor(F.col("y") / F.lit(float(rows)))
    w = Window.partitionBy("strip", "fid").orderBy("x").rangeBetween(-eps, eps)
    return enc.points.withColumn("strip", strip).withColumn("c", F.count(F.lit(1)).over(w)).groupBy("fid").agg(F.sum("c").alias("n"))


def sample_by_feature(points: DataFrame, shares: dict[str, float], default: float = 0.0) -> DataFrame:
    """A share of each feature's objects, for exploring distances; the same objects in every run and partitioning.

    An object is in the sample if a multiplicative hash of its id falls below the feature's share.
    """
    share = F.lit(float(default))
    for feature, s in shares.items():
        share = F.when(F.col("feature") == feature, F.lit(float(s))).otherwise(share)
    return points.where(F.pmod(F.col("oid") * F.lit(2654435761), F.lit(1 << 32)) < share * F.lit(float(1 << 32)))
