"""The layered map has all events."""

import datetime

import duckdb

from nbrmine.queries import ORACLES, QUERIES
from nbrmine.sources import maps

SIZES = (517, 6, 1338, 72, 687, 28, 86, 103)


def test_every_event_has_a_layer(spark, tmp_path):
    start = datetime.datetime(2024, 1, 1)
    table = [(i, start + datetime.timedelta(minutes=4 * i), "view", (i * 37 % 500) / 1.0, 1) for i in range(2 * sum(SIZES))]
    spark.createDataFrame(table, "event_id long, ts timestamp_ntz, event_type string, value double, user_id long").coalesce(1).write.parquet(f"{tmp_path}/events.parquet")
    assert dict(maps.lay8(spark, str(tmp_path)).groupBy("feature").count().collect()) == {f"L{i}": 2 * n for i, n in enumerate(SIZES, 1)}
    # the same rule in the checking engine
    con = duckdb.connect()
    con.execute(f"CREATE VIEW events AS SELECT * FROM '{tmp_path}/events.parquet/*.parquet'")
    assert dict(con.execute(f"SELECT feature, count(*) FROM ({maps.SQL['lay8']}) GROUP BY 1").fetchall()) == {f"L{i}": 2 * n for i, n in enumerate(SIZES, 1)}
    for name in ("q01_pairs_lay8", "q03_center_sets_lay8", "q04_star_rules_lay8"):
        want = con.execute(ORACLES[name]).fetchall()
        got = [tuple(x) for x in QUERIES[name](spark, str(tmp_path)).collect()]
        assert sorted(got) == sorted(want) and len(got) > 2, name


def test_planted_orders(spark):
    """the planted map is made of a given table; every instance is whole and its orders are near each other."""
    sf_dir = "/root/testdata/sf0.01"
    df = maps.plant8(spark, sf_dir)
    assert any(f.endswith("orders.parquet") for f in df.inputFiles())
    con = duckdb.connect()
    con.execute(f"CREATE VIEW orders AS SELECT * FROM '{sf_dir}/orders.parquet'")
    rows = con.execute(maps.SQL["plant8"]).fetchall()
    assert sorted(map(tuple, df.collect())) == sorted(rows)
    groups: dict = {}
    for oid, feature, x, y in rows:
        share = oid // 7 * 37 % 100
        if feature[0] == "A" and share < (38 if feature < "A03" else 7):
            groups.setdefault((oid // 700, share % 7), []).append((feature, x, y))
    whole = [g for (block, _), g in groups.items() if (block + 1) * 700 <= len(rows)]
    assert len(whole) == 7 * (len(rows) // 700)
    for g in whole:
        assert {f for f, _, _ in g} == {f"A0{j}" for j in range(6)}
        assert all((a[1] - b[1]) ** 2 + (a[2] - b[2]) ** 2 <= 100 for a in g for b in g)
    for query in ("q27_planted_star", "q27_planted_clique"):
        assert sorted(map(tuple, QUERIES[query](spark, sf_dir).collect())) == sorted(con.execute(ORACLES[query]).fetchall())
