"""The fine lattice over a cell's rows decides whole boxes, and changes no result."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from nbrmine.operators import clique, grid, lattice, measures, neighbors
from nbrmine.operators.places import places

from .fixtures import encoded

MAPS = [(seed, whole, eps) for seed, (whole, eps) in enumerate([(True, 40.0), (False, 0.7), (True, 250.0), (False, 3.0)])]


def rows_of(seed, whole, n=2_500, kinds=5):
    r = np.random.default_rng(seed)
    x, y = (r.integers(-300, 500, n), r.integers(0, 300, n)) if whole else (r.normal(1e6, 3, n), r.normal(0, 2, n))
    fid = r.choice(kinds, n, p=r.dirichlet(np.full(kinds, 0.4))).astype(np.int32)
    return x, y, fid, r.integers(1, 4, n), r.random(n) < 0.5


@pytest.mark.parametrize("seed, whole, eps", MAPS)
def test_pair_sums_equal_a_comparison_of_all_rows(seed, whole, eps):
    x, y, fid, w, home = rows_of(seed, whole)
    want = np.zeros((5, 5), np.int64)
    for a in np.flatnonzero(home):
        near = ((x - x[a]) ** 2 + (y - y[a]) ** 2 <= eps * eps) & (fid > fid[a])
        np.add.at(want[fid[a]], fid[near], w[a] * w[near])
    assert (lattice.pair_sums(x, y, fid, w, home, eps, 5) == want).all()


@pytest.mark.parametrize("seed, whole, eps", MAPS)
def test_settled_places_have_one_maximal_set(seed, whole, eps):
    x, y, fid, _, _ = rows_of(seed, whole)
    mask = np.int64(1) << fid.astype(np.int64)
    found = lattice.settled(x, y, mask, eps)
    assert (found != 0).any()
    for a in np.flatnonzero(found)[::100]:
        near = np.flatnonzero((x - x[a]) ** 2 + (y - y[a]) ** 2 <= eps * eps)
        near = near[near != a]
        assert clique.maximal_unions(int(mask[a]), mask[near], clique._Rows(x[near], y[near], eps * eps), []) == [found[a]]


def test_dense_map(spark):
    """A cell of many places goes through the lattice."""
    r = random.Random(5)
    e = encoded(spark, [(i, r.choice("aaaabbbcd"), r.randrange(400), r.randrange(300)) for i in range(3_000)])
    counted = neighbors.pairs(e, 30).groupBy("a_fid", "b_fid").agg(F.count(F.lit(1)).alias("n"))
    assert sorted(map(tuple, neighbors.pair_counts(e, 30).collect())) == sorted(map(tuple, counted.collect()))
    rows = lambda engine: sorted(map(tuple, measures.labelled(clique.participation(e, 30, engine=engine), e).collect()))
    assert rows("cells") == rows("adjacency")


def test_settled_boxes_are_not_dealt(spark, monkeypatch):
    """The first pass, which leaves open boxes alone to the tasks that share a cell, gives what a search of all places gives."""
    monkeypatch.setattr(lattice, "LEAST_ROWS", 500)
    r = random.Random(7)
    rows = [(i, "abc"[i % 3], r.randrange(500), r.randrange(300)) for i in range(9_000)]
    rows += [(9_000 + i, "de"[i % 2], r.randrange(180), r.randrange(90)) for i in range(40)]
    e, eps = encoded(spark, rows), 90
    assert grid.layout(places(e).points.select("x", "y").distinct(), eps).densest >= lattice.LEAST_ROWS
    found = [sorted((x.fid, tuple(sorted(x.masks)), x.n) for x in clique.place_sets(e, eps, **how).collect()) for how in ({}, {"spec": grid.GridSpec(2.01 * eps)})]
    part = lambda rows: sorted(map(tuple, clique.closed_hits(spark.createDataFrame(rows, "fid int, masks array<long>, n long"), e).collect()))
    assert part(found[0]) == part(found[1]) and len({m for _, ms, _ in found[0] for m in ms}) > 2
