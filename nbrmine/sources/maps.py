"""Maps of labelled points over the given tables, as Spark views and as equal SQL text."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def classify(df: DataFrame, oid, feature, x, y) -> DataFrame:
    """A map from one relation, its label computed on the fly."""
    return df.select(F.expr(oid).cast("long").alias("oid"), F.expr(feature).alias("feature"), F.expr(x).alias("x"), F.expr(y).alias("y"))


def combine(*maps: DataFrame) -> DataFrame:
    """A map from several relations; ids must already differ within a label."""
    out = maps[0]
    for m in maps[1:]:
        out = out.unionByName(m, allowMissingColumns=True)
    return out.select("oid", "feature", "x", "y")


_MINUTES = "cast(timestampdiff(MINUTE, TIMESTAMP_NTZ'2024-01-01 00:00:00', ts) as bigint)"
_DAYS = "cast(timestampdiff(DAY, TIMESTAMP_NTZ'1995-01-01 00:00:00', {}) as bigint)"


def svc5(spark: SparkSession, sf_dir: str) -> DataFrame:
    return classify(table(spark, sf_dir, "events"), "event_id", "event_type", _MINUTES, "cast(round(value * 100) as bigint)")


def _orders(label: str) -> Callable[[SparkSession, str], DataFrame]:
    return lambda spark, sf_dir: classify(table(spark, sf_dir, "orders"), "o_orderkey", label, _DAYS.format("o_orderdate"), "cast(floor(o_totalprice / 200) as bigint)")


ord3 = _orders("o_orderstatus")
ord5 = _orders("o_orderpriority")
ord15 = _orders("concat(substring(o_orderpriority, 1, 1), o_orderstatus)")


def line6(spark: SparkSession, sf_dir: str) -> DataFrame:
    return classify(table(spark, sf_dir, "lineitem"), "monotonically_increasing_id()", "concat(l_returnflag, l_linestatus)", _DAYS.format("l_shipdate"), "cast(floor(l_extendedprice / 40) as bigint)")


def part6(spark: SparkSession, sf_dir: str) -> DataFrame:
    return classify(table(spark, sf_dir, "part"), "p_partkey", "p_type", "cast(p_size * 10 as bigint)", "cast(round(p_retailprice * 10) as bigint)")


def emb10(spark: SparkSession, sf_dir: str) -> DataFrame:
    return classify(table(spark, sf_dir, "embeddings"), "vec_id", "cast(label as string)", "cast(embedding[0] as double)", "cast(embedding[1] as double)")


def acct6(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customers and suppliers of all nations that have a region; two small dimension tables are joined."""
    nations = table(spark, sf_dir, "nation").join(table(spark, sf_dir, "region"), F.col("n_regionkey") == F.col("r_regionkey"), "left_semi").select("n_nationkey")
    c = table(spark, sf_dir, "customer").join(nations, F.col("c_nationkey") == F.col("n_nationkey"), "left_semi")
    s = table(spark, sf_dir, "supplier").join(nations, F.col("s_nationkey") == F.col("n_nationkey"), "left_semi")
    return combine(
        classify(c, "c_custkey", "c_mktsegment", "cast(floor(c_acctbal) as bigint)", "cast(c_nationkey * 50 as bigint)"),
        classify(s, "s_suppkey + 1000000", "'SUPPLIER'", "cast(floor(s_acctbal) as bigint)", "cast(s_nationkey * 50 as bigint)"),
    )


#: Running sums of the layer sizes (fixed values): each layer's share of the events.
LAYER_ENDS = (517, 523, 1861, 1933, 2620, 2648, 2734, 2837)
#: Deals the events of a block of ids to places 0..2836, far apart for near ids; both numbers have no common divisor.
_LAYER_PLACE = f"pmod(pmod(event_id, {LAYER_ENDS[-1]}) * 1753, {LAYER_ENDS[-1]})"


def _layer_case(place: str) -> str:
    return "CASE " + " ".join(f"WHEN {place} < {e} THEN 'L{i}'" for i, e in enumerate(LAYER_ENDS, 1)) + " END"


def lay8(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All events, dealt to eight layers in the proportions of the layer sizes."""
    return classify(table(spark, sf_dir, "events"), "event_id", _layer_case(_LAYER_PLACE), _MINUTES, "cast(round(value * 100) as bigint)")


def doc12(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = table(spark, sf_dir, "documents").join(table(spark, sf_dir, "labels").select("doc_id", "quality"), "doc_id", "left")
    return classify(d, "doc_id", "concat(lang, coalesce(cast(quality as string), 'u'))", "cast(n_chars as bigint)", "cast(cast(substring(source, 4) as bigint) * 20 as bigint)")


def line_share(tenths: int) -> Callable[[SparkSession, str], DataFrame]:
    """The line items of so many tenths of the orders. Their ids never leave a result, so any that differ will do."""

    def points(spark: SparkSession, sf_dir: str) -> DataFrame:
        rows = table(spark, sf_dir, "lineitem").where(F.col("l_orderkey") % 10 < tenths)
        return classify(rows, "monotonically_increasing_id()", "concat(l_returnflag, l_linestatus)", _DAYS.format("l_shipdate"), "cast(floor(l_extendedprice / 40) as bigint)")

    return points


def ord5_noise(spark: SparkSession, sf_dir: str, noise: int = 2) -> DataFrame:
    """Orders of which a tenth is relabelled to noise features."""
    label = f"CASE WHEN o_orderkey % 10 = 0 THEN concat('Z', cast(floor(o_orderkey / 10) % {noise} as bigint)) ELSE o_orderpriority END"
    return _orders(label)(spark, sf_dir)


#: Orders as a map with planted patterns. 700 keys are a block with 7 instances; six of seven keys have a feature of the pattern, one is noise.
#: Of A00 to A02 38 of 100 objects are planted, of A03 to A05 7, so every instance is whole. STRIP keys share a strip of the map.
_STRIP, _STRIP_HEIGHT = 30_100, 12_000


def _planted_parts(div: str) -> tuple[str, str, str]:
    """(feature, x, y); ``div`` divides integers. Planted orders stand in a box of 7 x 7 around their instance's centre, one centre in a
    lattice cell of 40 x 40; the others stand at their date and price."""
    j, g, k = "o_orderkey % 7", f"(o_orderkey {div} 7)", "o_orderkey"
    share = f"({g} * 37 % 100)"
    planted = f"{j} < 6 AND {share} < CASE WHEN {j} < 3 THEN 38 ELSE 7 END"
    cell = f"(({k} % {_STRIP} {div} 700 * 7 + {share} % 7) * 1009 % 37500)"
    strip = f"{k} {div} {_STRIP} * {_STRIP_HEIGHT}"
    feature = f"CASE WHEN {j} < 6 THEN concat('A0', CAST({j} AS {{text}})) ELSE concat('Z0', CAST({g} % 2 AS {{text}})) END"
    x = f"CASE WHEN {planted} THEN {cell} % 125 * 40 + 20 + ({share} + {j}) % 7 - 3 ELSE {{days}} * 2 END"
    y = f"{strip} + CASE WHEN {planted} THEN {cell} {div} 125 * 40 + 20 + ({share} {div} 7 + {j} * 2) % 7 - 3 ELSE CAST(floor(o_totalprice / 40) AS BIGINT) % {_STRIP_HEIGHT} END"
    return feature, x, y


def plant8(spark: SparkSession, sf_dir: str) -> DataFrame:
    feature, x, y = (c.format(text="string", days=_DAYS.format("o_orderdate")) for c in _planted_parts("div"))
    return classify(table(spark, sf_dir, "orders"), "o_orderkey", feature, f"cast({x} as bigint)", f"cast({y} as bigint)")


MAPS: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "svc5": svc5, "ord3": ord3, "ord5": ord5, "ord15": ord15, "line6": line6, "part6": part6, "emb10": emb10, "acct6": acct6, "lay8": lay8, "doc12": doc12,
    "plant8": plant8,
}

#: The map's distance and threshold at scale 0.01.
DEFAULTS: dict[str, tuple[float, float]] = {
    "svc5": (200, 0.1), "ord3": (20, 0.1), "ord5": (20, 0.1), "ord15": (20, 0.05), "line6": (8, 0.05), "part6": (15, 0.1), "emb10": (0.04, 0.2),
    "acct6": (100, 0.1), "lay8": (600, 0.05), "doc12": (100, 0.1),
}

_SQL_MINUTES = "date_diff('minute', TIMESTAMP '2024-01-01', ts)"
_SQL_DAYS = "date_diff('day', TIMESTAMP '1995-01-01', {})"


def _orders_sql(label: str) -> str:
    return f"SELECT o_orderkey AS oid, {label} AS feature, {_SQL_DAYS.format('o_orderdate')} AS x, CAST(floor(o_totalprice / 200) AS BIGINT) AS y FROM orders"


SQL: dict[str, str] = {
    "svc5": f"SELECT event_id AS oid, event_type AS feature, {_SQL_MINUTES} AS x, CAST(round(value * 100) AS BIGINT) AS y FROM events",
    "ord3": _orders_sql("o_orderstatus"),
    "ord5": _orders_sql("o_orderpriority"),
    "ord15": _orders_sql("substring(o_orderpriority, 1, 1) || o_orderstatus"),
    "line6": f"SELECT row_number() OVER () AS oid, l_returnflag || l_linestatus AS feature, {_SQL_DAYS.format('l_shipdate')} AS x, CAST(floor(l_extendedprice / 40) AS BIGINT) AS y FROM lineitem",
    "part6": "SELECT p_partkey AS oid, p_type AS feature, CAST(p_size * 10 AS BIGINT) AS x, CAST(round(p_retailprice * 10) AS BIGINT) AS y FROM part",
    "emb10": "SELECT vec_id AS oid, CAST(label AS VARCHAR) AS feature, CAST(embedding[1] AS DOUBLE) AS x, CAST(embedding[2] AS DOUBLE) AS y FROM embeddings",
    "acct6": "SELECT c_custkey AS oid, c_mktsegment AS feature, CAST(floor(c_acctbal) AS BIGINT) AS x, CAST(c_nationkey * 50 AS BIGINT) AS y FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey UNION ALL SELECT 1000000 + s_suppkey, 'SUPPLIER', CAST(floor(s_acctbal) AS BIGINT), CAST(s_nationkey * 50 AS BIGINT) FROM supplier JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey",
    "lay8": f"SELECT event_id AS oid, {_layer_case(f'(event_id % {LAYER_ENDS[-1]} * 1753 % {LAYER_ENDS[-1]})')} AS feature, {_SQL_MINUTES} AS x, CAST(round(value * 100) AS BIGINT) AS y FROM events",
    "doc12": "SELECT d.doc_id AS oid, lang || coalesce(CAST(quality AS VARCHAR), 'u') AS feature, CAST(n_chars AS BIGINT) AS x, CAST(substring(source, 4) AS BIGINT) * 20 AS y FROM documents d LEFT JOIN labels USING (doc_id)",
}
_FEATURE, _X, _Y = (c.format(text="VARCHAR", days=_SQL_DAYS.format("o_orderdate")) for c in _planted_parts("//"))
SQL["plant8"] = f"SELECT o_orderkey AS oid, {_FEATURE} AS feature, CAST({_X} AS BIGINT) AS x, CAST({_Y} AS BIGINT) AS y FROM orders"
SQL |= {f"line6_{j}": SQL["line6"] + f" WHERE l_orderkey % 10 < {j}" for j in (2, 5, 10)}
SQL |= {f"ord5_noise_{q}": _orders_sql(f"CASE WHEN o_orderkey % 10 = 0 THEN 'Z' || CAST(o_orderkey // 10 % {q} AS VARCHAR) ELSE o_orderpriority END") for q in (1, 2, 4)}
