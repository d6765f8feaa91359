"""Sources, SQL surface, surrounding operators, streams, workloads, and the driver's entry."""

import datetime
import importlib
import random
import subprocess
import sys

import pytest
from pyspark.sql import functions as F

from nbrmine import metrics, queries, workloads
from nbrmine.functions import sqlapi
from nbrmine.model import encode
from nbrmine.operators import baselines, clique, graphpat, grid, measures, neighbors, relational, star
from nbrmine.sources import datagen, io, maps
from nbrmine.streaming import windows

from .fixtures import F1, encoded, points

SF = "/root/testdata/sf0.001"


def test_read_write_combine(spark, tmp_path):
    p = points(spark, F1, "double")
    for fmt in ("csv", "json", "orc", "parquet"):
        io.write(p, f"{tmp_path}/{fmt}", fmt)
        assert sorted(io.read_points(spark, f"{tmp_path}/{fmt}", fmt).collect()) == sorted(p.collect())
    assert maps.combine(p, p.withColumn("oid", F.col("oid") + 100)).count() == 2 * len(F1)
    io.force(p)
    e = encode(p)
    io.write_bucketed(grid.hash_points(e.points, grid.GridSpec(400.0), 100), "hashed_cells", 4)
    assert spark.table("hashed_cells").count() >= len(F1)


def test_sql_surface(spark):
    sqlapi.register(spark)
    e = encoded(spark, F1)
    p, near = sqlapi.views(e, 100, "t_")
    assert spark.sql(f"SELECT count(*) FROM {p} a JOIN {p} b ON a.feature < b.feature AND near(a.x, a.y, b.x, b.y, 100)").first()[0] == 6
    assert spark.sql(f"SELECT count(*) FROM {near} WHERE a_feature = 'a' AND b_feature = 'b'").first()[0] == 3
    assert sorted(r[0] for r in spark.sql("SELECT part FROM submasks(11)").collect()) == [1, 2, 3, 8, 9, 10, 11]
    assert spark.sql("SELECT count(*), sum(CAST(is_home AS INT)) FROM cells_of(4.8, 7.2, 1.0, 4.0)").first()[:] == (3, 1)


def test_surrounding_joins(spark):
    r = random.Random(2)
    a = spark.createDataFrame([(i, r.random() * 50) for i in range(40)], "i long, u double")
    b = spark.createDataFrame([(i, r.random() * 50) for i in range(40)], "j long, v double")
    want = {(x.i, y.j) for x in a.collect() for y in b.collect() if abs(x.u - y.v) <= 2}
    assert {(x.i, x.j) for x in relational.band_join(a, b, "u", "v", 2.0).collect()} == want
    spans = relational.interval_join(a.withColumn("ue", F.col("u") + 3), b.withColumn("ve", F.col("v") + 1), ("u", "ue"), ("v", "ve"), 4.0).collect()
    assert len(spans) == len({(x.i, x.j) for x in spans}) == sum(x.u <= y.v + 1 and y.v <= x.u + 3 for x in a.collect() for y in b.collect())
    e = encoded(spark, F1)
    near = relational.nearest(e, "a", "c", 2, start=50.0).collect()
    assert {(x.oid, x.rank, x.near_oid) for x in near} == {(1, 1, 5), (1, 2, 6), (2, 1, 6), (2, 2, 5)}
    assert [x.oid for x in relational.lonely(e, 100).collect()] == [7]


def test_metrics(spark):
    e = encoded(spark, F1)
    exact = measures.labelled(clique.participation(e, 100), e).where("pattern = 'a,b'")
    same = metrics.agreement(exact, exact, ["feature"], "pr").first()
    assert (same.both, same.precision, same.recall, same.worst) == (2, 1.0, 1.0, 0.0)
    work = {r.engine: r.tests for r in metrics.distance_work(e, 100, spec=grid.GridSpec(400.0)).collect()}
    assert 0 < work["micro"] <= work["pairs"]
    packed = encoded(spark, [(i, "abc"[i % 3], 5, 5) for i in range(9)])
    assert {r.engine: r.tests for r in metrics.distance_work(packed, 1).collect()} == {"pairs": 54, "micro": 0}
    assert {r.k: r.centres for r in metrics.maximal_profile(e, 100).collect()} == {0: 1, 1: 2, 2: 4}
    assert metrics.timed(lambda: e.points) > 0


def test_near_cliques_and_shapes(spark):
    e = encoded(spark, F1)
    got = {(r.pattern, r.pendant, r.attach): (r.prevalence, r.confidence) for r in graphpat.mine_near_cliques(e, 100, 0.0, max_len=2).collect()}
    g = graphpat.PatternGraph.near_clique(["a", "b"], "c", "b")
    pr = [r.pr for r in graphpat.participation(e, g, 100).collect()]
    assert got[("a,b", "c", "b")] == (min(pr), max(pr))
    assert sum(1 for _ in graphpat.enumerate_shapes(list("abc"), "connected")) == 7
    with pytest.raises(ValueError):
        list(graphpat.enumerate_shapes(list("abcdef"), "connected"))


def test_stream_equals_batch(spark, tmp_path):
    start = datetime.datetime(2024, 1, 1)
    r = random.Random(4)
    rows = [(i, start + datetime.timedelta(minutes=i), r.choice(["click", "view", "error"]), r.random() * 10, r.randrange(5)) for i in range(600)]
    schema = "event_id long, ts timestamp_ntz, event_type string, value double, user_id long"
    spark.createDataFrame(rows, schema).coalesce(1).write.parquet(f"{tmp_path}/events.parquet/part")
    batch = spark.createDataFrame(rows, schema).withColumn("ts", F.to_utc_timestamp(F.col("ts").cast("timestamp"), "UTC"))
    e = encode(batch.select(F.col("event_id").alias("oid"), F.col("event_type").alias("feature"), F.lit(0).cast("long").alias("x"), F.lit(0).cast("long").alias("y")))
    stream = spark.readStream.schema(schema).parquet(f"{tmp_path}/events.parquet/part").withColumn("ts", F.to_utc_timestamp(F.col("ts").cast("timestamp"), "UTC"))
    spec = grid.GridSpec(2000.0)
    for make in (
        lambda s: windows.window_masks(windows.as_points(s, e), "1 hour", watermark="10 minutes"),
        lambda s: windows.window_star(windows.as_points(s, e), 500, "1 hour", watermark="10 minutes", spec=spec),
    ):
        whole = {tuple(x) for x in make(batch).collect()}
        closed = {tuple(x) for x in windows.drain(make(stream), spark).collect()}
        last = max(x[0] for x in whole)
        assert closed and closed <= whole and {x for x in whole if x[0] < last - datetime.timedelta(hours=1)} <= closed
    assert {tuple(x) for x in windows.drain(windows.running_counts(windows.as_points(stream, e).withColumn("mask", F.lit(1).cast("long"))), spark, mode="complete").collect()} == {tuple(x) for x in windows.running_counts(windows.as_points(batch, e).withColumn("mask", F.lit(1).cast("long"))).collect()}
    assert windows.session_sets(batch, e).count() >= 5
    assert windows.deduplicated(batch.withColumnRenamed("event_id", "oid").unionByName(batch.withColumnRenamed("event_id", "oid"))).count() == 600
    assert windows.near_in_time(windows.as_points(batch, e), 300, "30 MINUTES", spec=spec).count() > 0


def test_late_rows_are_dropped(spark, tmp_path):
    at = lambda h, m=0: datetime.datetime(2024, 1, 1, h, m)
    schema = "event_id long, ts timestamp_ntz, event_type string, value double"
    folder = f"{tmp_path}/late"
    e = encoded(spark, [(0, "click", 0, 0), (1, "view", 0, 0)])
    for k, rows in enumerate(([(1, at(0), "click", 1.0), (2, at(5), "view", 1.0)], [(4, at(9), "click", 1.0)], [(3, at(0, 30), "view", 1.0), (5, at(12), "click", 1.0)])):
        spark.createDataFrame(rows, schema).coalesce(1).write.mode("append").parquet(folder)
        import time

        time.sleep(1.1)
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(folder).withColumn("ts", F.to_utc_timestamp(F.col("ts").cast("timestamp"), "UTC"))
    out = windows.drain(windows.window_masks(windows.as_points(stream, e), "1 hour", watermark="1 hour"), spark).collect()
    first = [x for x in out if x.window_start.hour == 0]
    assert len(first) == 1 and first[0].n == 1  # the late view of 00:30 isn't counted


def test_workloads(spark):
    assert set(workloads.cases()) == {f"W-{i:02d}" for i in range(1, 18)}
    out = workloads.run(spark, "/root/testdata/sf0.01", "W-14", repeats=1, only=lambda c: c.map == "emb10").collect()
    assert {r.method for r in out} == {"one-pass star", "three-scan star"} and len({r.patterns for r in out}) == 1
    small = workloads.run(spark, SF, "W-17", repeats=1).collect()
    assert all(r.seconds > 0 and r.n_points > 0 for r in small)


def test_literal_policy(spark):
    spec = datagen.MapSpec(n_points=1000, long_len=4, confident=2, instances=60, extent=1500.0, policy="literal")
    assert datagen.planted_map(spark, spec).count() == 1000 and spec.used_instances == 60
    with pytest.raises(ValueError):
        datagen.centres(spark, datagen.MapSpec(extent=50.0))


def test_entry_works_without_the_text_operators(tmp_path):
    assert set(queries.ORACLES) <= set(queries.QUERIES) and len(queries.QUERIES) > 90
    code = (
        "import sys\n"
        "class Gone:\n"
        "    def find_spec(self, name, path=None, target=None):\n"
        "        if name == 'corpus_pipeline' or name.startswith('nbrmine.llm'):\n"
        "            raise ModuleNotFoundError(name, name=name)\n"
        "sys.meta_path.insert(0, Gone())\n"
        "import __spark_entry__ as e\n"
        "assert len(e.queries()) > 90 and not any(q.startswith('op') or q == 'pipeline' for q in e.queries()) and e.oracle_sql()\n"
    )
    root = importlib.import_module("nbrmine").__path__[0].rpartition("/")[0]
    subprocess.run([sys.executable, "-c", code], cwd=root, check=True)


def test_rules_of_the_flagship_query(spark):
    import __spark_entry__ as entry

    rows = entry.entry(spark)
    assert rows.columns == ["lhs", "rhs", "support", "base", "confidence"] and rows.count() > 0
    e = encode(maps.emb10(spark, SF))
    assert baselines.brute(e, 0.04).count() == neighbors.pairs(e, 0.04, directed=True).count()
    assert rows.count() == star.rules(e, 0.04, 0.2).count()
