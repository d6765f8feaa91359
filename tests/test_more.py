"""Boxes of their own size, functions in SQL, samples, own state over streams, level statistics, workloads."""

import datetime
import random

import pytest
from pyspark.sql import functions as F

from nbrmine import workloads
from nbrmine.functions import sqlapi
from nbrmine.model import encode
from nbrmine.operators import baselines, candidates, clique, measures, neighbors, relational
from nbrmine.operators.predicates import Boxes, largest_box
from nbrmine.streaming import windows

from .fixtures import F1, F2, encoded, points


def test_boxes_of_their_own_size(spark):
    r = random.Random(6)
    rows = [(i, r.choice("abc"), r.randrange(30), r.randrange(30), r.randrange(5), r.randrange(4)) for i in range(70)]
    e = encode(spark.createDataFrame(rows, "oid long, feature string, x long, y long, w long, h long"), keep=("w", "h"))
    most = largest_box(e.points)
    inside = lambda a, b: abs(a[2] - b[2]) <= a[4] - b[4] and abs(a[3] - b[3]) <= a[5] - b[5]  # noqa: E731  b in a
    meet = lambda a, b: abs(a[2] - b[2]) <= a[4] + b[4] and abs(a[3] - b[3]) <= a[5] + b[5]
    more = lambda a, b: abs(a[2] - b[2]) < a[4] + b[4] and abs(a[3] - b[3]) < a[5] + b[5]
    rules = {
        "meet": meet, "contains": inside, "inside": lambda a, b: inside(b, a), "equal": lambda a, b: inside(a, b) and inside(b, a),
        "overlap": lambda a, b: more(a, b) and not inside(a, b) and not inside(b, a),
    }
    for relation, rule in rules.items():
        got = {(x.a_oid, x.b_oid) for x in neighbors.pairs(e, predicate=Boxes(relation, most), directed=True).collect()}
        assert got == {(a[0], b[0]) for a in rows for b in rows if a[1] != b[1] and rule(a, b)}, relation
    with pytest.raises(ValueError):
        Boxes("beside", 1)


def test_functions_in_sql(spark):
    sqlapi.register(spark)
    e = encoded(spark, F2)
    near = neighbors.pairs(e, 100, directed=True, coordinates=True)
    near.createOrReplaceTempView("t_near")
    got = spark.sql("""SELECT a_oid, maximal_cliques(a_fid, b_fids, b_xs, b_ys, named_struct('x', a_x, 'y', a_y, 'eps', 100.0D)) AS m FROM
        (SELECT a_oid, a_fid, a_x, a_y, collect_list(b_fid) AS b_fids, collect_list(b_x) AS b_xs, collect_list(b_y) AS b_ys FROM t_near GROUP BY 1, 2, 3, 4)""").collect()
    assert {r.a_oid: sorted(r.m) for r in got} == {1: [0b0111, 0b1011], 2: [0b0111, 0b1011], 3: [0b0111], 4: [0b1011]}
    spark.createDataFrame([(0, 0b110, 3), (0, 0b10, 1), (1, 0, 2)], "g int, mask long, n long").createOrReplaceTempView("t_sets")
    sets = spark.sql("SELECT g, local_itemsets(mask, n, 0.75D) AS m FROM t_sets GROUP BY g").collect()
    assert {r.g: sorted(r.m) for r in sets} == {0: [0b10, 0b100, 0b110], 1: []}


def test_samples_do_not_depend_on_partitions(spark):
    p = points(spark, [(i, "ab"[i % 2], i, i) for i in range(4000)])
    got = [sorted(r.oid for r in relational.sample_by_feature(d, {"a": 0.25}, 1.0).collect()) for d in (p, p.repartition(7))]
    assert got[0] == got[1] and sum(i % 2 == 1 for i in got[0]) == 2000 and 400 < sum(i % 2 == 0 for i in got[0]) < 600


def test_bitmaps_count_objects_once(spark):
    e = encoded(spark, F1)
    pairs = neighbors.pairs(e, 100)
    ends = pairs.select(F.expr("shiftleft(1L, a_fid) | shiftleft(1L, b_fid)").alias("mask"), F.expr("explode(array(named_struct('fid', a_fid, 'oid', a_oid), named_struct('fid', b_fid, 'oid', b_oid)))").alias("s")).select("mask", "s.fid", "s.oid")
    key = lambda df: {(r.mask, r.fid): (r.hits, r.pr) for r in df.collect()}
    assert key(measures.bitmap_participation(ends.unionByName(ends), e)) == key(clique.pair_participation(e, 100))


def test_own_state_over_a_stream(spark, tmp_path):
    schema = "event_id long, ts timestamp, event_type string, value double"
    start = datetime.datetime(2024, 1, 1)
    for k in range(3):
        spark.createDataFrame([(10 * k + i, start + datetime.timedelta(minutes=i), ["click", "view"][(k + i) % 2], 0.1 * i) for i in range(4)], schema).coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
    e = encoded(spark, [(0, "click", 0, 0), (1, "view", 0, 0)])
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/in")
    out = windows.drain(windows.cell_states(windows.as_points(stream, e)), spark, mode="update").collect()
    assert sorted((r.cx, r.cy, r.mask, r.n) for r in out) == [(0, 0, 3, 4), (0, 0, 3, 8), (0, 0, 3, 12)]


def test_level_statistics(spark):
    """Candidates and instances of each level against the definitions."""
    e, stats = encoded(spark, F1), baselines.LevelStats()
    baselines.levelwise_prevalent(e, 100, 0.3, stats=stats)
    assert stats.candidates == {2: 3, 3: 1, 4: 0} and stats.instances == {2: 6, 3: 1}
    good = {0b011, 0b101, 0b110, 0b1001}
    assert [c for c, *_ in candidates.antitone(good)] == [0b111]
    stars = baselines.LevelStats()
    baselines.levelwise_star(e, 100, 0.3, stats=stars)
    assert stars.candidates[2] == 6 and stars.instances[2] == 10  # centre and near feature, each pair of objects once


def test_worked_examples_as_a_workload(spark):
    got = {(r.map, r.method): r.patterns for r in workloads.pattern_counts(spark, "/root/testdata/sf0.001", "W-13").collect()}
    assert got["near, but no clique", "one-pass clique"] == 7 and got["one of two", "one-pass clique"] == 1
    assert all(c.varied for _, settings in workloads.cases().values() for c in settings)
    assert {c.map for c in workloads.cases()["W-09"][1]} == {"lay8", "doc12"}
