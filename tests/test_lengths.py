"""Registered queries return patterns of all lengths."""

import datetime
import random

import pytest

from nbrmine.queries import QUERIES

from .fixtures import brute_cliques

TYPES = ["click", "error", "purchase", "signup", "view"]
SEGMENTS = ["A", "B", "C", "D", "E"]


def catalogue(rows, eps):
    """pattern: (prevalence, confidence), by brute force."""
    total, hits = {}, {}
    for _, f, _, _ in rows:
        total[f] = total.get(f, 0) + 1
    for oid, f, p in brute_cliques(rows, eps):
        hits.setdefault((p, f), set()).add(oid)
    out = {}
    for (p, f), who in hits.items():
        out.setdefault(p, []).append(len(who) / total[f])
    return {p: (min(v), max(v)) for p, v in out.items()}


def values(df):
    return {r.pattern: (pytest.approx(r.prevalence), pytest.approx(r.confidence)) for r in df.collect()}


def test_cliques_of_five_events(spark, tmp_path):
    r, start = random.Random(3), datetime.datetime(2024, 1, 1)
    rows = [(i, TYPES[i % 5], r.randrange(0, 1500), r.randrange(0, 400)) for i in range(50)]
    table = [(i, start + datetime.timedelta(minutes=x), f, y / 100, 1) for i, f, x, y in rows]
    spark.createDataFrame(table, "event_id long, ts timestamp_ntz, event_type string, value double, user_id long").write.parquet(f"{tmp_path}/events.parquet")
    want = catalogue(rows, 200)
    assert any(p.count(",") == 4 for p in want)
    for name in ("q08_clique_participation_svc5", "q08_clique_cells_svc5", "q08_clique_join_svc5"):
        assert {x.pattern for x in QUERIES[name](spark, str(tmp_path)).collect()} == set(want), name
    for name, k in (("q09_prevalent_svc5", 0), ("q10_confident_svc5", 1), ("q11_lw_prevalent_svc5", 0), ("q12_lw_confident_svc5", 1)):
        assert values(QUERIES[name](spark, str(tmp_path))) == {p: v for p, v in want.items() if v[k] >= 0.1}, name


def test_near_cliques_of_all_lengths(spark, tmp_path):
    start = datetime.datetime(2024, 1, 1)
    table = [(i, start + datetime.timedelta(minutes=10 * (i % 5) + 5000 * (i // 5)), TYPES[i % 5], 0.0, 1) for i in range(20)]
    spark.createDataFrame(table, "event_id long, ts timestamp_ntz, event_type string, value double, user_id long").write.parquet(f"{tmp_path}/events.parquet")
    got = QUERIES["q20_near_cliques_svc5"](spark, str(tmp_path)).collect()
    assert len(got) == 10 * 2 * 3 + 10 * 3 * 2 + 5 * 4 * 1  # cliques x members x pendants, for 2, 3 and 4 features
    assert {tuple(x)[-2:] for x in got} == {(1.0, 1.0)}


def test_maximal_patterns_of_five_and_more(spark, tmp_path):
    """One place has all six features, so only the longest pattern is maximal."""
    spark.createDataFrame([(0, 0)], "n_nationkey long, n_regionkey long").write.parquet(f"{tmp_path}/nation.parquet")
    spark.createDataFrame([(0,)], "r_regionkey long").write.parquet(f"{tmp_path}/region.parquet")
    spark.createDataFrame([(i, s, 10.0 * i, 0) for i, s in enumerate(SEGMENTS)], "c_custkey long, c_mktsegment string, c_acctbal double, c_nationkey long").write.parquet(f"{tmp_path}/customer.parquet")
    spark.createDataFrame([(1, 20.0, 0)], "s_suppkey long, s_acctbal double, s_nationkey long").write.parquet(f"{tmp_path}/supplier.parquet")
    assert [(x.pattern, x.k) for x in QUERIES["q34_maximal_patterns"](spark, str(tmp_path)).collect()] == [("A,B,C,D,E,SUPPLIER", 6)]
    assert QUERIES["q60_both"](spark, str(tmp_path)).count() == 2**6 - 7
    assert QUERIES["q56_top_patterns"](spark, str(tmp_path)).where("k > 4").count() == 4
