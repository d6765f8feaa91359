"""Worked examples."""

import pytest

from nbrmine.operators import baselines, clique, graphpat, grid, measures, neighbors, rules, star
from pyspark.sql import functions as F

from .fixtures import F1, F2, F3, F4, encoded


def ratios(enc, eps, **how):
    return {(r.pattern, r.feature): r.pr for r in measures.labelled(clique.participation(enc, eps, **how), enc).collect()}


def test_pairs_and_star_rules(spark):
    e = encoded(spark, F1)
    assert {(r.a_oid, r.b_oid) for r in neighbors.pairs(e, 100).collect()} == {(1, 3), (1, 4), (1, 5), (2, 4), (3, 5), (4, 6)}
    got = {(r.lhs, r.rhs): r.confidence for r in star.rules(e, 100, 0.0).collect()}
    assert got[("a", "b")] == 1.0 and got[("a", "c")] == 0.5 and got[("b", "a,c")] == 1.0 and got[("c", "a,b")] == pytest.approx(1 / 3)
    assert {r.rhs for r in star.rules(e, 100, 0.75).where("lhs = 'a'").collect()} == {"b"}


def test_measures_of_the_example(spark):
    e = encoded(spark, F1)
    pr = ratios(e, 100)
    assert pr[("b,c", "b")] == 1 and pr[("b,c", "c")] == pytest.approx(2 / 3)
    assert pr[("a,b,c", "a")] == pr[("a,b,c", "b")] == 0.5 and pr[("a,b,c", "c")] == pytest.approx(1 / 3)
    cat = {r.pattern: r for r in clique.mine(e, 100, 0.0).collect()}
    assert cat["b,c"].prevalence == pytest.approx(2 / 3) and cat["b,c"].confidence == 1 and cat["b,c"].best_feature == "b"
    assert cat["a,b"].prevalence == 1 and cat["a,b,c"].prevalence == pytest.approx(1 / 3) and cat["a,b,c"].confidence == 0.5
    assert {r.pattern for r in clique.mine(e, 100, 0.3).collect()} == {"a,b", "a,c", "b,c", "a,b,c"}


def test_pattern_rules(spark):
    e = encoded(spark, F1)
    got = {(r.lhs, r.rhs): r.confidence for r in rules.between_patterns(e, 100, clique.mine(e, 100, 0.0), 0.3, 0.0).collect()}
    assert got[("a,b", "c")] == pytest.approx(1 / 3) and got[("a", "b")] == 1.0


def test_near_but_no_clique(spark):
    e = encoded(spark, F2)
    assert {p for p, _ in ratios(e, 100)} == {"a,b", "a,c", "a,d", "b,c", "b,d", "a,b,c", "a,b,d"}
    assert ("a", "b,c,d") in {(r.lhs, r.rhs) for r in star.rules(e, 100, 1.0).collect()}


@pytest.mark.parametrize("engine", clique.ENGINES)
def test_each_pattern_marked_once(spark, engine):
    e = encoded(spark, F3)
    rows = clique.center_cliques(e, 100, engine=engine).where("oid = 1").select(e.pattern_of(F.col("mask")).alias("p")).collect()
    assert sorted(r.p for r in rows) == ["a,b", "a,b,c", "a,b,d", "a,c", "a,d"]
    pr = ratios(e, 100, engine=engine)
    assert pr[("a,b", "b")] == 1 and pr[("a,b,c", "b")] == pr[("a,b,d", "b")] == 0.5


def test_exclusive_instances_undercount(spark):
    e = encoded(spark, F4)
    assert ratios(e, 100)[("a,b", "b")] == 1
    up = baselines.exclusive_participation(e, 100, ["a", "b"]).where("feature = 'b'").first()
    assert up.pr == 0.5
    first = baselines.exclusive_instances(e, 100, ["a", "b"]).collect()
    last = baselines.exclusive_instances(e, 100, ["a", "b"], order="desc").collect()
    assert first != last and len(first) == len(last) == 1


def test_hashing(spark):
    e = encoded(spark, [(1, "a", 6.0, 6.0), (2, "b", 6.0, 4.5), (3, "c", 4.3, 7.7), (4, "d", 4.8, 7.2)], "double")
    cells = {}
    for r in grid.hash_points(e.points, grid.GridSpec(4.0), 1).collect():
        cells.setdefault(r.oid, set()).add((r.cx, r.cy))
    assert cells[1] == {(1, 1)} and cells[2] == {(1, 0), (1, 1)} and cells[3] == {(0, 1), (1, 1), (0, 2), (1, 2)} and len(cells[4]) == 3
    assert grid.hash_points(e.points, grid.GridSpec(4.0), 1, corner_exact=False).where("oid = 4").count() == 4
    assert grid.hash_points(e.points, grid.GridSpec(4.0), 1).where("is_home").count() == 4


def test_graphs(spark):
    e = encoded(spark, F1)
    walk = graphpat.PatternGraph((("u", "a"), ("m", "b"), ("v", "a")), (("u", "m", None), ("m", "v", None)))
    got = {r.variable: r.pr for r in graphpat.participation(e, walk, 100).collect()}
    assert got == {"u": 1.0, "m": 0.5, "v": 1.0}
    assert graphpat.instances(e, graphpat.PatternGraph.clique(["a", "b", "c"]), 100).count() == 1
    assert graphpat.instances(e, graphpat.PatternGraph.star("b", ["a", "c"]), 100).count() == 3
    with pytest.raises(ValueError):
        graphpat.PatternGraph((("u", "a"), ("v", "b"), ("w", "c")), (("u", "v", None),))
    full = graphpat.full_reduction(e, graphpat.PatternGraph.star("b", ["a", "c"]), 100)
    assert {(r.variable, r.oid) for r in full.collect()} == {("v0", 3), ("v0", 4), ("v1", 1), ("v1", 2), ("v2", 5), ("v2", 6)}
