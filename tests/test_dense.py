"""Dense and uneven maps: heavy cells are dealt over tasks, results stay the same, nothing is cut."""

import random
import time

import numpy as np
import pytest
from pyspark.sql import functions as F

from nbrmine import metrics
from nbrmine.model import encode
from nbrmine.operators import clique, graphpat, grid, measures, neighbors, relational, rules, star
from nbrmine.plans import inspect, planner

from .fixtures import F1, brute_cliques, brute_pairs, brute_sets, encoded


def crowd(spark, n, width, features="abcdef"):
    """Many objects in one cell."""
    at = lambda seed: F.floor(F.rand(seed) * width).cast("long")
    kind = F.element_at(F.array(*(F.lit(f) for f in features)), (F.col("id") % len(features) + 1).cast("int"))
    return encode(spark.range(0, n, 1, 4).select(F.col("id").alias("oid"), kind.alias("feature"), at(1).alias("x"), at(2).alias("y")))


def lattice(seed, n, size, features="abcd"):
    r = random.Random(seed)
    return [(i, r.choice(features), r.randrange(size), r.randrange(size)) for i in range(n)]


@pytest.fixture
def small_cells(monkeypatch):
    """Every cell of a few objects counts as heavy."""
    monkeypatch.setattr(grid, "HEAVY", 5)


def test_heavy_cells_change_no_result(spark, small_cells):
    rows = lattice(1, 150, 30) + [(1000 + i, f, 200 + i % 3, 200) for i, f in enumerate("abcd" * 6)]
    e, eps = encoded(spark, rows), 4
    plan = grid.layout(e.points, eps)
    assert plan.heavy and plan.keys == ["cx", "cy", "part"] and plan.densest == max(r["count"] for r in grid.home(e.points, plan.spec).groupBy("cx", "cy").count().collect())
    want = {k: ",".join(sorted(v)) for k, v in brute_sets(rows, eps).items()}
    for engine in ("auto", *star.ENGINES):
        got = star.center_sets(e, eps, engine=engine).select("oid", e.name_of(F.col("fid")).alias("f"), e.pattern_of(F.col("mask")).alias("p")).collect()
        assert {(r.oid, r.f): r.p for r in got} == want and len(got) == len(want), engine
    assert {(r.a_oid, r.b_oid) for r in neighbors.pairs(e, eps).collect()} == brute_pairs(rows, eps)
    cliques = brute_cliques(rows, eps)
    got = clique.center_cliques(e, eps).select("oid", e.name_of(F.col("fid")).alias("f"), e.pattern_of(F.col("mask")).alias("p")).collect()
    assert {(r.oid, r.f, r.p) for r in got} == cliques and len(got) == len(cliques)
    counted = {}
    for _, f, p in cliques:
        counted[p, f] = counted.get((p, f), 0) + 1
    assert {(r.pattern, r.feature): r.hits for r in measures.labelled(clique.participation(e, eps), e).collect()} == counted


def test_instances_against_brute_force(spark, small_cells):
    rows = lattice(2, 60, 14)
    e, eps = encoded(spark, rows), 4
    near = lambda a, b: (a[2] - b[2]) ** 2 + (a[3] - b[3]) ** 2 <= eps * eps
    level, want = [(a,) for a in rows], set()
    while level:
        level = [(*c, b) for c in level for b in rows if b[1] > c[-1][1] and all(near(a, b) for a in c)]
        want |= {(",".join(a[1] for a in c), tuple(a[0] for a in c)) for c in level}
    got = clique.instances(e, eps).select(e.pattern_of(F.col("mask")).alias("p"), "objects").collect()
    assert {(r.p, tuple(r.objects)) for r in got} == want and len(got) == len(want) and any(len(o) == 4 for _, o in want)
    some = {m for m in range(16) if m in (0b11, 0b111)}
    assert {(r.p, tuple(r.objects)) for r in clique.instances(e, eps, keep=some).select(e.pattern_of(F.col("mask")).alias("p"), "objects").collect()} == {x for x in want if x[0] in ("a,b", "a,b,c")}


def test_planner_reads_the_cells(spark):
    dense = grid.layout(crowd(spark, 40_000, 30).points, 10)
    assert dense.densest > 30_000 and dense.heavy and planner.star_engine(planner.stats_of(6, 10, dense)) == "micro"
    even = grid.layout(crowd(spark, 5_000, 4_000).points, 10)
    assert not even.heavy and planner.star_engine(planner.stats_of(6, 10, even)) == "pairs"
    # candidates cost more than copies where objects are many
    assert grid.layout(crowd(spark, 20_000, 300).points, 10).spec.side == pytest.approx(grid.least_side(10))
    assert grid.layout(crowd(spark, 500, 4_000).points, 10).spec.side == pytest.approx(80)
    # the densest cell decides how wide cells are
    assert grid.layout(crowd(spark, 5_000, 70).points, 10, mem_rows=2_000).spec.side == pytest.approx(grid.least_side(10))


def test_forty_thousand_objects_in_a_cell(spark):
    e = crowd(spark, 40_000, 30)
    t = time.perf_counter()
    masks = {r["mask"]: r["count"] for r in star.center_sets(e, 10).groupBy("mask").count().collect()}
    assert time.perf_counter() - t < 60 and sum(masks.values()) == 40_000 and len(masks) == 6  # all others are near


def test_eight_thousand_neighbours(spark):
    """No centre has too many neighbours; a feature that is only near some of the others is still told apart."""
    inner = [(i, "abcd"[i % 4], i % 20, i // 400) for i in range(8_000)]
    ring = [(9_000 + i, "e", 95, i) for i in range(20)]  # far from those at x < 5
    e = encoded(spark, inner + ring)
    t = time.perf_counter()
    got = {r.pattern: r for r in clique.mine(e, 90, 0.0, prefilter="off").collect()}
    assert time.perf_counter() - t < 120
    assert len(got) == 2**5 - 6 and got["a,b,c,d,e"].k == 5
    x, y, f = (np.array([r[k] for r in inner]) for k in (2, 3, 1))
    pr = {r.feature: r.pr for r in measures.labelled(clique.participation(e, 90), e).where("pattern = 'a,b,c,d,e'").collect()}
    for name in "abcd":  # all inner objects are near each other, so those near a ring object are in the longest pattern
        near = sum(((x[f == name] - 95) ** 2 + (y[f == name] - j) ** 2 <= 90**2) for j in range(20)) > 0
        assert pr[name] == near.mean() < 1


def test_nearest_is_complete(spark):
    """Also the objects that are far from all others get their neighbours."""
    r = random.Random(3)
    rows = [(i, r.choice("ab"), r.randrange(50), r.randrange(50)) for i in range(60)] + [(100, "a", 10**9, -(10**9))]
    e = encoded(spark, rows)
    got = {(x.oid, x.rank): (x.near_oid, x.d2) for x in relational.nearest(e, "a", "b", 3, start=1.0).collect()}
    want = {}
    for a in rows:
        if a[1] == "a":
            near = sorted(((a[2] - b[2]) ** 2 + (a[3] - b[3]) ** 2, b[0]) for b in rows if b[1] == "b")[:3]
            want |= {(a[0], k): (o, float(d)) for k, (d, o) in enumerate(near, 1)}
    assert got == want
    with pytest.raises(ValueError):
        relational.nearest(e, "a", "b", 1, start=0)


def test_pattern_rules_of_any_length(spark):
    rows = lattice(4, 80, 16)
    e, eps = encoded(spark, rows), 5
    near = lambda a, b: (a[2] - b[2]) ** 2 + (a[3] - b[3]) ** 2 <= eps * eps
    level, inst = [(a,) for a in rows], {}
    while level:
        for c in level:
            inst.setdefault("".join(a[1] for a in c), []).append(c)
        level = [(*c, b) for c in level for b in rows if b[1] > c[-1][1] and all(near(a, b) for a in c)]
    cat = clique.mine(e, eps, 0.0, prefilter="off")
    good = {r.pattern.replace(",", "") for r in measures.select(cat, 0.3, "prevalence").collect()}
    assert any(len(p) == 4 for p in good)
    want = {}
    for p in good:
        for s in range(1, 2 ** len(p) - 1):
            left = "".join(c for i, c in enumerate(p) if s >> i & 1)
            support = len({tuple(a[0] for a in c if a[1] in left) for c in inst[p]})
            want[",".join(left), ",".join(c for c in p if c not in left)] = (support, len(inst[left]))
    got = {(r.lhs, r.rhs): (r.support, r.base) for r in rules.between_patterns(e, eps, cat, 0.3, 0.0).collect()}
    assert got == want


def test_near_cliques_of_any_length_against_instances(spark):
    e = encoded(spark, lattice(5, 70, 14))
    got = graphpat.mine_near_cliques(e, 5, 0.0, "confidence").collect()
    assert any(r.k == 4 for r in got)
    for r in got[::7]:
        g = graphpat.PatternGraph.near_clique(r.pattern.split(","), r.pendant, r.attach)
        pr = [x.pr for x in graphpat.participation(e, g, 5).collect()]
        assert (r.prevalence, r.confidence) == (pytest.approx(min(pr)), pytest.approx(max(pr)))
    want = {(r.pattern, r.pendant, r.attach) for r in got if r.prevalence >= 0.2}
    assert {(r.pattern, r.pendant, r.attach) for r in graphpat.mine_near_cliques(e, 5, 0.2).collect()} == want


def test_stored_sets_are_joined_once(spark):
    """The three-scan mode reads the points for the grid and for the sets; its two later scans read what is stored."""
    e = encoded(spark, F1)
    direct = {(r.lhs, r.rhs, r.support) for r in star.rules(e, 100, 0.3, mode="direct").collect()}
    stored = star.rules(e, 100, 0.3, mode="partitioned")
    assert metrics.scans(stored) == 2 and "SortMergeJoin" not in inspect.physical(stored)
    assert {(r.lhs, r.rhs, r.support) for r in stored.collect()} == direct
