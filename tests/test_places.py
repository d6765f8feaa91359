"""Copies of objects are compared once, and counted as often as they are there."""

import random

import numpy as np
from pyspark.sql import functions as F

from nbrmine.operators import baselines, clique, graphpat, grid, neighbors, star
from nbrmine.operators.places import places, positions
from nbrmine.queries import QUERIES
from nbrmine.sources import maps

from . import fixtures as fx


def _copied(seed: int, n: int = 60, kind: str = "long"):
    """Objects of five features on few places: several features at one place, several objects of a feature there."""
    rng = random.Random(seed)
    at = [(rng.randrange(0, 30), rng.randrange(0, 30)) for _ in range(n // 3)]
    return [(i, rng.choice("abcde"), *rng.choice(at)) for i in range(n)]


def test_places_keep_every_object(spark):
    rows = _copied(1)
    placed = places(fx.encoded(spark, rows)).points.collect()
    assert sum(r.w for r in placed) == len(rows) and len(placed) == len({r[1:] for r in rows})


def test_pair_counts(spark):
    for kind in ("long", "double"):
        rows = _copied(2)
        e = fx.encoded(spark, rows, kind)
        want = {}
        for a in rows:
            for b in rows:
                if a[1] < b[1] and (a[2] - b[2]) ** 2 + (a[3] - b[3]) ** 2 <= 49:
                    want[a[1], b[1]] = want.get((a[1], b[1]), 0) + 1
        assert {(e.features[r.a_fid], e.features[r.b_fid]): r.n for r in neighbors.pair_counts(e, 7).collect()} == want


def test_participation_of_copies(spark, monkeypatch):
    for seed in (3, 4):
        rows = _copied(seed)
        e = fx.encoded(spark, rows)
        hits = {}
        for _, feature, pattern in fx.brute_cliques(rows, 9):
            hits[pattern, feature] = hits.get((pattern, feature), 0) + 1
        for engine, few in (("cells", 14), ("cells", 0), ("join", 14)):
            monkeypatch.setattr(clique, "FEW_FEATURES", few)
            got = {(",".join(e.features[i] for i in range(e.n) if r.mask >> i & 1), e.features[r.fid]): r.hits for r in clique.participation(e, 9, engine=engine).collect()}
            assert got == hits


def test_dense_places_are_searched_fast():
    """twelve features on a few lines; without looking ahead one such centre took 20 seconds."""
    rng = np.random.default_rng(5)
    x, y = rng.integers(-100, 101, 400), rng.integers(-5, 6, 400) * 20
    keep = x * x + y * y <= 10_000
    x, y = x[keep], y[keep]
    mask = np.int64(2) << rng.choice(11, len(x), p=[0.2] * 4 + [0.2 / 7] * 7)
    found = clique._unions(np.array([1]), np.array([0, len(x)]), mask, x, y, x, y, 100.0)[0]
    rows = [(0, 0, 0, 0), *((i + 1, int(m).bit_length() - 1, a, b) for i, (m, a, b) in enumerate(zip(mask, x, y)))]
    near = [[(p[2] - q[2]) ** 2 + (p[3] - q[3]) ** 2 <= 10_000 for q in rows] for p in rows]
    for f in range(1, 12):  # pairs and triples with the centre, by brute force
        for g in range(f + 1, 12):
            meets = any(near[p[0]][q[0]] for p in rows if p[1] == f for q in rows if q[1] == g)
            assert meets == any(m >> f & 1 and m >> g & 1 for m in found)


def _hits(e, part):
    return {(r.mask, r.fid): r.hits for r in part.collect()}


def test_level_wise_cliques_from_stored_sets(spark):
    """No table of instances, equal participation."""
    e = fx.encoded(spark, _copied(6))
    for f in (baselines.levelwise_prevalent, baselines.levelwise_confident):
        assert _hits(e, f(e, 9, 0.2, keep="centres")) == _hits(e, f(e, 9, 0.2, keep="instances"))


def test_level_wise_star_never_multiplies_instances_out(spark):
    """30 objects of each of three features around one centre are 27,000 instances, in one row."""
    rows = [(0, "a", 0, 0), *((1 + i, "bcd"[i % 3], i // 3 % 5, 1) for i in range(90))]
    stats = baselines.LevelStats()
    e = fx.encoded(spark, rows)
    got = {(r.fid, r.mask): r.support for r in baselines.levelwise_star(e, 9, 0.0, keep="instances", stats=stats).collect()}
    assert got[0, 14] == 1 and got[1, 13] == 30 and stats.instances[4] == 27_000 + 3 * 30 * 900
    assert got == {(r.fid, r.mask): r.support for r in baselines.levelwise_star(e, 9, 0.0).collect()}


def test_sets_and_graphs_of_copies(spark):
    """miners get the histogram, and graphs with features of their own are joined by places."""
    rows = _copied(7)
    e = fx.encoded(spark, rows)
    want = {}
    for (_, f), s in fx.brute_sets(rows, 9).items():
        k = e.features.index(f), sum(1 << e.features.index(g) for g in s)
        want[k] = want.get(k, 0) + 1
    hist = star.set_counts(e, 9)
    assert {(r.fid, r.mask): r.n for r in hist.collect()} == want
    by = lambda mode: {(r.lhs, r.rhs): r.support for r in star.rules(e, 9, 0.1, mode=mode).collect()}
    assert by("fpgrowth") == by("direct") == by("apriori")
    graph = graphpat.PatternGraph.near_clique(["a", "b"], "c", "b")
    near = lambda p, q: (p[2] - q[2]) ** 2 + (p[3] - q[3]) ** 2 <= 81
    of = lambda f: [r for r in rows if r[1] == f]
    met = [(a[0], b[0], c[0]) for a in of("a") for b in of("b") if near(a, b) for c in of("c") if near(b, c)]
    assert {r.feature: r.hits for r in graphpat.participation(e, graph, 9).collect()} == {f: len({m[i] for m in met}) for i, f in enumerate("abc")}


def test_level_wise_files_do_not_grow_with_copies(spark, monkeypatch, tmp_path):
    """a table for each level held all clique instances, 6 ** 6 times as many of the longest ones on six copies."""
    src, written, real = "/root/testdata/sf0.01", [], baselines.cut

    def counted(df, tag="level"):
        out = real(df, tag)
        written.append(out.count())
        return out

    for name in ("nation", "region"):
        maps.table(spark, src, name).write.parquet(f"{tmp_path}/{name}.parquet")
    for name, key in (("customer", "c_custkey"), ("supplier", "s_suppkey")):
        copies = maps.table(spark, src, name).crossJoin(spark.range(6).select(F.col("id").alias("copy")))
        copies.withColumn(key, F.col(key) + F.col("copy") * 10_000).drop("copy").write.parquet(f"{tmp_path}/{name}.parquet")
    for module in ("baselines", "places"):
        monkeypatch.setattr(f"nbrmine.operators.{module}.cut", counted)
    run = lambda at: sorted(map(tuple, QUERIES["q12_lw_confident_acct6"](spark, at).collect()))
    once, rows = run(src), list(written)
    written.clear()
    assert run(str(tmp_path)) == once != [] and written == rows


def test_whole_cliques_are_found_by_a_dive():
    """Where one clique has all features, few places' neighbours are asked for; all 600 were before."""
    rng = np.random.default_rng(8)
    x, y = rng.integers(-100, 101, 600), rng.integers(-100, 101, 600)
    asked = set()

    class Near:
        def __getitem__(self, i):
            asked.add(i)
            return clique._packed(((x - x[i]) ** 2 + (y - y[i]) ** 2 <= 10_000) & (np.arange(600) != i))

    mask = np.int64(2) << rng.integers(0, 6, 600)
    assert clique.maximal_unions(1, mask, Near(), [1]) == [127] and len(asked) < 60
    apart = [0, 0, 0]  # no two of three places are near each other: nothing is whole
    assert clique.maximal_unions(1, np.array([2, 4, 8]), apart, [1]) == [3, 5, 9]


def test_cells_are_searched_side_by_side(spark):
    """A small table's cells were merged into one task, however long the search took."""
    rng = random.Random(9)
    rows = [(i, rng.choice("abcde"), rng.random() * 30, rng.random() * 30) for i in range(1_200)]
    e = fx.encoded(spark, rows, "double")
    at = positions(places(e)).select("x", "y")
    plan = grid.layout(at, 15).for_search(at)
    assert plan.heavy and all(parts > 1 for _, _, parts in plan.heavy)
    hashed = plan.dealt(grid.hash_points(e.points, plan.spec, 15))
    assert plan.sorted_cells(hashed, "x").rdd.getNumPartitions() == int(spark.conf.get("spark.sql.shuffle.partitions"))
    hits = lambda part: {(r.mask, r.fid): r.hits for r in part.collect()}
    assert hits(clique.participation(e, 15)) == hits(clique.participation(e, 15, engine="adjacency"))


def _one_pass(rows, eps, pattern, sign):
    """The instances of a pattern in the order of their ids, each taken if none of its objects is used."""
    near = lambda p, q: (p[2] - q[2]) ** 2 + (p[3] - q[3]) ** 2 <= eps * eps
    found = [()]
    for f in pattern:
        found = [(*c, r) for c in found for r in rows if r[1] == f and all(near(r, o) for o in c)]
    used, taken = set(), []
    for c in sorted(tuple(o[0] for o in c) for c in found)[::sign]:
        if used.isdisjoint(c):
            used |= set(c)
            taken.append(c)
    return sorted(taken)


def test_exclusive_instances_of_long_chains(spark):
    """each pair waits for the one before it; there were as many rounds, and none after the thousandth."""
    rows = [(i, "ab"[i % 2], 10 * i, 0) for i in range(2_200)]
    assert baselines.exclusive_instances(fx.encoded(spark, rows), 10, ["a", "b"]).count() == 1_100


def test_exclusive_instances_are_those_of_one_pass(spark, monkeypatch):
    monkeypatch.setattr(baselines, "FIRST_SIDE", 1.0)  # many edges of cells
    rows = _copied(11, 90)
    for pattern, order in ((["a", "b", "c"], "asc"), (["b", "d"], "desc")):
        got = baselines.exclusive_instances(fx.encoded(spark, rows), 6, pattern, order=order).collect()
        assert sorted(map(tuple, got)) == _one_pass(rows, 6, pattern, 1 if order == "asc" else -1) != []
