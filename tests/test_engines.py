"""Engines, baselines and losslessness on random maps; invariants; edge cases; plans."""

import random

import pytest
from pyspark.sql import functions as F

from nbrmine import metrics
from nbrmine.functions import bits
from nbrmine.model import check_points, encode
from nbrmine.operators import baselines, clique, grid, measures, neighbors, star
from nbrmine.operators.predicates import All, BoxesMeet, Direction, Within
from nbrmine.plans import inspect, planner
from nbrmine.sources import datagen, maps

from .fixtures import brute_cliques, brute_pairs, brute_sets, encoded, points


def lattice(seed, n=90, features="abcde", size=40):
    r = random.Random(seed)
    return [(i, r.choice(features), r.randrange(-size, size), r.randrange(-size, size)) for i in range(n)]


MAPS = {
    "lattice": (lattice(1), 8, "long"), "ties": (lattice(2, 60, "abcd", 4), 2, "long"), "zero": (lattice(3, 60, "abc", 5), 0, "long"),
    "doubles": ([(i, f, x / 7, y / 7) for i, f, x, y in lattice(4)], 1.25, "double"), "one feature": (lattice(5, 20, "a"), 10, "long"),
    "coincident": ([(i, "abc"[i % 3], 5, 5) for i in range(9)], 1, "long"), "exact": ([(0, "a", 0, 0), (1, "b", 3, 4), (2, "c", 3, 5), (3, "b", 10, 0), (4, "a", 5, 0)], 5, "long"),
}


@pytest.mark.parametrize("name", MAPS)
def test_star_engines(spark, name):
    rows, eps, kind = MAPS[name]
    e = encoded(spark, rows, kind)
    want = {k: ",".join(sorted(v)) for k, v in brute_sets(rows, eps).items()}
    for engine in star.ENGINES:
        got = star.center_sets(e, eps, engine=engine).select("oid", e.name_of(F.col("fid")).alias("f"), e.pattern_of(F.col("mask")).alias("p")).collect()
        assert {(r.oid, r.f): r.p for r in got} == want and len(got) == len(want), engine
    assert {(r.a_oid, r.b_oid) for r in neighbors.pairs(e, eps).collect()} == brute_pairs(rows, eps)
    assert {(r.a_oid, r.b_oid) for r in neighbors.pairs(e, eps, salts=3).collect()} == brute_pairs(rows, eps)


@pytest.mark.parametrize("name", MAPS)
def test_clique_engines(spark, name):
    rows, eps, kind = MAPS[name]
    e = encoded(spark, rows, kind)
    want = brute_cliques(rows, eps)
    for engine in clique.ENGINES if e.n > 1 else ("adjacency", "cells"):
        got = clique.center_cliques(e, eps, engine=engine).select("oid", e.name_of(F.col("fid")).alias("f"), e.pattern_of(F.col("mask")).alias("p")).collect()
        assert {(r.oid, r.f, r.p) for r in got} == want and len(got) == len(want), engine


def rule_set(df):
    return {(r.lhs, r.rhs, r.support) for r in df.collect()}


def test_modes_and_baselines_agree(spark):
    rows, eps, kind = MAPS["lattice"]
    e = encoded(spark, rows, kind)
    want = rule_set(star.rules(e, eps, 0.1))
    assert want
    for mode in ("partitioned", "apriori", "fpgrowth"):
        assert rule_set(star.rules(e, eps, 0.1, mode=mode)) == want, mode
    for keep in ("tids", "instances"):
        assert rule_set(star.as_rules(baselines.levelwise_star(e, eps, 0.1, keep=keep), e, 0.1)) == want
    of_a = {r for r in want if r[0] == "a"}
    for miner in ("apriori", "fpgrowth"):
        assert rule_set(baselines.transactional(e, "a", eps, 0.1, miner=miner)) == of_a
    exact = clique.mine(e, eps, 0.0, prefilter="off")
    for measure, run in (("prevalence", baselines.levelwise_prevalent), ("confidence", baselines.levelwise_confident)):
        stats = baselines.LevelStats()
        got = {(r.pattern, r.prevalence, r.confidence) for r in measures.catalog(run(e, eps, 0.15, stats=stats), e).collect()}
        assert got == {(r.pattern, r.prevalence, r.confidence) for r in measures.select(exact, 0.15, measure).collect()}
        assert stats.instances[2] == len(brute_pairs(rows, eps))
        on = clique.mine(e, eps, 0.25, measure, prefilter="on")
        assert {(r.pattern, r.confidence) for r in on.collect()} == {(r.pattern, r.confidence) for r in measures.select(exact, 0.25, measure).collect()}
    assert {(r.a_oid, r.b_oid) for r in baselines.pair_instances(e, eps, per_pair=True).select("a_oid", "b_oid").collect()} == brute_pairs(rows, eps)
    assert baselines.brute(e, eps).count() == 2 * len(brute_pairs(rows, eps))
    with pytest.raises(baselines.Capped):
        baselines.levelwise_star(e, eps, 0.1, cap=5)


def test_invariants(spark):
    rows, eps, kind = MAPS["lattice"]
    e = encoded(spark, rows, kind)
    cat = {frozenset(r.pattern.split(",")): r for r in clique.mine(e, eps, 0.0, prefilter="off").collect()}
    assert max(map(len, cat)) >= 3
    for p, r in cat.items():
        assert r.prevalence <= r.confidence
        below = [cat[p - {f}] for f in p if len(p) > 2]
        assert all(q.prevalence >= r.prevalence for q in below) and sum(q.confidence < r.confidence for q in below) <= 1
    hist = star.histogram(star.center_sets(e, eps))
    assert hist.agg(F.sum("n")).first()[0] == len(rows)
    r = metrics.replication(grid.hash_points(e.points, grid.GridSpec(grid.least_side(eps)), eps)).first()
    assert r.objects == len(rows) and r.most <= 4
    thetas = measures.at_thresholds(clique.mine(e, eps, 0.0, prefilter="off"), [0.1, 0.3]).collect()
    for t in thetas:
        one = [q for p, q in cat.items() if len(p) == t.k and q[t.measure] >= t.theta]
        assert t.n_patterns == len(one)
    with pytest.raises(ValueError):
        measures.at_thresholds(clique.mine(e, eps, 0.2), [0.1], valid_from=0.2)


def test_weak_monotonicity_needs_two_parts_only(spark):
    """A confident triple with a pair below the threshold is found by the weak candidates alone."""
    rows = [(0, "c", 0, 0), (1, "a", 8, 0), (2, "b", -8, 0), (3, "b", 300, 300), (4, "a", 600, 600), (5, "a", 8, 3), (6, "b", -8, 3)]
    e = encoded(spark, rows + [(10 + i, "a", 2000 + 50 * i, 0) for i in range(6)] + [(20 + i, "b", 0, 2000 + 50 * i) for i in range(6)])
    want = {r.pattern for r in clique.mine(e, 17, 0.5, "confidence").collect()}
    assert "a,b,c" in want and "a,b" not in want
    assert {r.pattern for r in measures.catalog(baselines.levelwise_confident(e, 17, 0.5), e).collect()} == want


def test_edge_cases(spark):
    empty = encoded(spark, [])
    assert empty.n == 0 and star.rules(empty, 1, 0.5).count() == 0 and clique.participation(empty, 1).count() == 0
    with pytest.raises(ValueError):
        star.center_sets(empty, -1)
    with pytest.raises(ValueError):
        star.rules(empty, 1, 1.5)
    with pytest.raises(ValueError):
        encode(points(spark, [(i, f"f{i:03d}", i, i) for i in range(70)]))
    odd = spark.createDataFrame([(1, "a", 1.0, float("nan")), (2, None, 1.0, 1.0), (3, "b", None, 1.0), (4, "c", 1.0, 1.0)], "oid long, feature string, x double, y double")
    assert [r.oid for r in check_points(odd).collect()] == [4]
    with pytest.raises(ValueError):
        check_points(odd, nulls="raise")
    with pytest.raises(ValueError):
        check_points(points(spark, [(1, "a", 0, 0), (1, "a", 1, 1)]), unique=True)
    with pytest.raises(TypeError):
        check_points(odd.withColumn("x", F.lit("no")))


def test_predicates(spark):
    rows, _, _ = MAPS["lattice"]
    e = encoded(spark, rows)
    near = lambda p: {(r.a_oid, r.b_oid) for r in neighbors.pairs(e, predicate=p, directed=True).collect()}
    want = lambda f: {(a[0], b[0]) for a in rows for b in rows if a[1] != b[1] and f(a, b)}
    east = Direction((1, 9), (-3, 3))
    assert near(east) == want(lambda a, b: 1 <= b[2] - a[2] <= 9 and -3 <= b[3] - a[3] <= 3)
    corner = Direction((1, 9), (0, 9))  # its far corner lies beyond the larger offset; narrow cells must not lose it
    e2 = encoded(spark, [(0, "a", 0, 0), (1, "b", 9, 9), (2, "a", 100, 0), (3, "b", 109, 9), (4, "b", 118, 9)])
    assert {(r.a_oid, r.b_oid) for r in neighbors.pairs(e2, predicate=corner, spec=grid.GridSpec(grid.least_side(corner.reach))).collect()} == {(0, 1), (2, 3)}
    assert near(BoxesMeet(3, 2)) == want(lambda a, b: abs(a[2] - b[2]) <= 6 and abs(a[3] - b[3]) <= 4)
    assert near(All(Within(7), east)) == want(lambda a, b: (a[2] - b[2]) ** 2 + (a[3] - b[3]) ** 2 <= 49 and 1 <= b[2] - a[2] <= 9 and -3 <= b[3] - a[3] <= 3)


def test_bits(spark):
    df = spark.createDataFrame([(0,), (1,), (0b1011,), (1 << 61,)], "m long")
    rows = df.select("m", bits.submasks(F.col("m"), 62).alias("s"), bits.members(F.col("m"), 62).alias("i")).collect()
    for r in rows:
        assert sorted(r.s) == sorted({s & r.m for s in range(1 << 4)} - {0}) if r.m < 16 else r.s == [r.m]
        assert sum(1 << i for i in r.i) == r.m


def test_generator(spark):
    spec = datagen.MapSpec(n_points=3000, instances=30, extent=2200.0)
    p = datagen.planted_map(spark, spec)
    rows = [(r.oid, r.feature, r.x, r.y) for r in p.collect()]
    assert sorted(rows) == sorted((r.oid, r.feature, r.x, r.y) for r in datagen.planted_map(spark, spec).collect())
    count = {f: sum(r[1] == f for r in rows) for f in {r[1] for r in rows}}
    assert count["A00"] == 450 and count["Z00"] == 150 and len(count) == 8 and len({r[0] for r in rows}) == 3000
    assert spec.planted(0) == 171 and spec.planted(5) == 31
    e = encode(p)
    pr = {r.feature: r.pr for r in measures.labelled(clique.participation(e, spec.eps), e).where(F.col("pattern") == "A00,A01,A02,A03,A04,A05").collect()}
    assert all(pr[f"A0{j}"] >= spec.planted(j) / 450 - 1e-9 for j in range(6)) and pr["A00"] >= spec.theta > pr["A05"]
    c = [(r.cx, r.cy) for r in datagen.centres(spark, spec).collect()]
    assert len(c) == 30 and all((a[0] - b[0]) ** 2 + (a[1] - b[1]) ** 2 > (2 * spec.eps) ** 2 for i, a in enumerate(c) for b in c[:i])


def test_plans(spark):
    e = encode(maps.ord5(spark, "/root/testdata/sf0.001"))
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    spark.conf.set("spark.sql.adaptive.enabled", "false")
    try:
        df = star.center_sets(e, 20, spec=grid.GridSpec(100.0))
        assert inspect.count_exchanges(df) == 2  # the sides of the join; the aggregate needs none
        assert not inspect.has_cartesian(df) and not inspect.has_python(df)
        assert all(set(c.replace(" ", "").split(",")) <= {"o_orderkey:bigint", "o_orderpriority:string", "o_orderdate:timestamp_ntz", "o_totalprice:double"} for c in inspect.read_columns(df))
        ranged = maps.table(spark, "/root/testdata/sf0.001", "orders").where("o_totalprice > 400000").select("o_orderkey")
        assert "o_totalprice" in inspect.pushed_filters(ranged)[0]
        assert metrics.scans(df) == 2
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
        spark.conf.unset("spark.sql.adaptive.enabled")


def test_planner():
    s = planner.MapStats(10**6, 6, 1e6)
    assert planner.star_engine(s) == "pairs" and planner.star_engine(planner.MapStats(10, 3, 1, skew=50)) == "micro"
    assert planner.counting_mode(s) == "direct" and planner.counting_mode(planner.MapStats(10, 40, 1, longest_set=30)) == "partitioned"
    assert planner.use_prefilter(planner.MapStats(10, 15, 1)) and not planner.use_prefilter(s)
    assert planner.salts(planner.MapStats(1, 1, 1, skew=100)) > 1 and planner.replicas(2.0, 1.0) < 4
    assert planner.join_order([("a", "b"), ("b", "c"), ("a", "c")], {("b", "c"): 1, ("a", "b"): 5, ("a", "c"): 9})[0] == ("b", "c")
    assert planner.shuffle_partitions(planner.MapStats(3 * 10**12, 6, 1), 20.0, 1.0) > 100_000
