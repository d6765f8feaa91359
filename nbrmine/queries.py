"""Every method, baseline, measure and operator as a query over the given tables, with the SQL that checks it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import metrics, oracle, workloads
from .functions.bits import bit, members
from .model import Encoded, encode
from .operators import baselines, clique, graphpat, grid, measures, neighbors, relational, rules, star
from .operators.places import places, weighed
from .operators.predicates import Boxes, BoxesMeet, Direction, Within, largest_box
from .sources import maps

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}


def _enc(spark: SparkSession, sf_dir: str, name: str) -> Encoded:
    return encode(maps.MAPS[name](spark, sf_dir))


def _add(key: str, query: Query, sql: str | None = None) -> None:
    QUERIES[key] = query
    if sql:
        ORACLES[key] = sql


def _on(name: str, make: Callable[[Encoded], DataFrame]) -> Query:
    return lambda spark, sf_dir: make(_enc(spark, sf_dir, name))


def _rules_out(rows: DataFrame) -> DataFrame:
    return rows.select("lhs", "rhs", "support", "base", "confidence")


def _rules_sql(name: str, eps: float, theta: float, where: str = "TRUE") -> str:
    return f"""WITH RECURSIVE {oracle.base(name, eps)}, {oracle.SETS}, {oracle.SUBSETS}
SELECT f.feature AS lhs, {oracle.label('sub.mask')} AS rhs, support, total AS base, support / total AS confidence
FROM sub JOIN f USING (fid) WHERE support / total >= {theta} AND {where}"""


def _part_sql(name: str, eps: float, where: str = "TRUE") -> str:
    return f"""WITH RECURSIVE {oracle.base(name, eps)}, {oracle.CLIQUES}
SELECT {oracle.label('part.mask')} AS pattern, CAST(bit_count(mask) AS INTEGER) AS k, {oracle.name('part.fid')} AS feature, hits, total, pr FROM part WHERE {where}"""


def _cat_sql(name: str, eps: float, where: str) -> str:
    return f"""WITH RECURSIVE {oracle.base(name, eps)}, {oracle.CLIQUES}
SELECT {oracle.label('cat.mask')} AS pattern, k, prevalence, confidence FROM cat WHERE {where}"""


def _cat_out(cat: DataFrame) -> DataFrame:
    return cat.select("pattern", "k", "prevalence", "confidence")


for _m in ("svc5", "ord5", "line6", "part6", "emb10", "acct6", "lay8", "doc12", "ord15"):
    _eps, _theta = maps.DEFAULTS[_m]
    _add(
        f"q01_pairs_{_m}",
        _on(_m, lambda e, eps=_eps: neighbors.pair_counts(e, eps).select(e.name_of(F.col("a_fid")).alias("feature_a"), e.name_of(F.col("b_fid")).alias("feature_b"), "n")),
        f"WITH RECURSIVE {oracle.base(_m, _eps)} SELECT {oracle.name('a_fid')} AS feature_a, {oracle.name('b_fid')} AS feature_b, n FROM (SELECT a_fid, b_fid, count(*) AS n FROM nb WHERE a_fid < b_fid GROUP BY 1, 2)",
    )
    _add(
        f"q03_center_sets_{_m}",
        _on(_m, lambda e, eps=_eps: star.histogram(star.center_sets(e, eps)).select(e.name_of(F.col("fid")).alias("feature"), e.pattern_of(F.col("mask")).alias("near"), "n")),
        f"WITH RECURSIVE {oracle.base(_m, _eps)}, {oracle.SETS} SELECT {oracle.name('hist.fid')} AS feature, coalesce({oracle.label('hist.mask')}, '') AS near, n FROM hist",
    )

for _m in ("svc5", "part6", "emb10", "acct6"):
    _eps, _theta = maps.DEFAULTS[_m]
    _add(
        f"q02_pair_pr_{_m}",
        _on(_m, lambda e, eps=_eps: measures.labelled(clique.pair_participation(e, eps), e)),
        _part_sql(_m, _eps, "bit_count(mask) = 2"),
    )

for _m in ("svc5", "ord5", "line6", "part6", "emb10", "acct6", "lay8", "doc12"):
    _eps, _theta = maps.DEFAULTS[_m]
    _add(f"q04_star_rules_{_m}", _on(_m, lambda e, eps=_eps, t=_theta: _rules_out(star.rules(e, eps, t))), _rules_sql(_m, _eps, _theta))

for _key, _engine, _mode, _where in (
    ("q05_star_micro", "micro", "direct", ("emb10", "part6", "svc5")),
    ("q06_star_sweep", "sweep", "direct", ("emb10", "part6", "ord5")),
    ("q07_star_partitioned", "pairs", "partitioned", ("emb10", "doc12", "acct6")),
    ("q07_star_apriori", "pairs", "apriori", ("acct6",)),
    ("q07_star_fpgrowth", "pairs", "fpgrowth", ("svc5",)),
):
    for _m in _where:
        _eps, _theta = maps.DEFAULTS[_m]
        _add(f"{_key}_{_m}", _on(_m, lambda e, eps=_eps, t=_theta, g=_engine, d=_mode: _rules_out(star.rules(e, eps, t, engine=g, mode=d))), _rules_sql(_m, _eps, _theta))

for _m in ("svc5", "part6", "emb10", "acct6", "lay8", "doc12"):
    _eps, _theta = maps.DEFAULTS[_m]
    _add(f"q08_clique_participation_{_m}", _on(_m, lambda e, eps=_eps: measures.labelled(clique.participation(e, eps), e)), _part_sql(_m, _eps))
    _add(f"q09_prevalent_{_m}", _on(_m, lambda e, eps=_eps, t=_theta: _cat_out(clique.mine(e, eps, t, "prevalence", prefilter="off"))), _cat_sql(_m, _eps, f"prevalence >= {_theta}"))
    _add(f"q10_confident_{_m}", _on(_m, lambda e, eps=_eps, t=_theta: _cat_out(clique.mine(e, eps, t, "confidence", prefilter="off"))), _cat_sql(_m, _eps, f"confidence >= {_theta}"))

for _m in ("svc5", "part6", "lay8"):
    _eps, _theta = maps.DEFAULTS[_m]
    _add(f"q08_clique_cells_{_m}", _on(_m, lambda e, eps=_eps: measures.labelled(clique.participation(e, eps, engine="cells"), e)), _part_sql(_m, _eps))
_add("q08_clique_join_svc5", _on("svc5", lambda e: measures.labelled(clique.participation(e, 200, engine="join"), e)), _part_sql("svc5", 200))

for _m in ("svc5", "acct6", "lay8"):
    _eps, _theta = maps.DEFAULTS[_m]
    _add(f"q11_lw_prevalent_{_m}", _on(_m, lambda e, eps=_eps, t=_theta: _cat_out(measures.catalog(baselines.levelwise_prevalent(e, eps, t, keep="centres"), e))), _cat_sql(_m, _eps, f"prevalence >= {_theta}"))
    _add(f"q12_lw_confident_{_m}", _on(_m, lambda e, eps=_eps, t=_theta: _cat_out(measures.catalog(baselines.levelwise_confident(e, eps, t, keep="centres"), e))), _cat_sql(_m, _eps, f"confidence >= {_theta}"))
for _m in ("svc5", "acct6"):
    _eps, _theta = maps.DEFAULTS[_m]
    for _keep in ("tids", "instances"):
        _add(f"q13_lw_star_{_keep}_{_m}", _on(_m, lambda e, eps=_eps, t=_theta, k=_keep: _rules_out(star.as_rules(baselines.levelwise_star(e, eps, t, keep=k), e, t))), _rules_sql(_m, _eps, _theta))
_add("q14_transactional_acct6", _on("acct6", lambda e: _rules_out(baselines.transactional(e, "SUPPLIER", 100, 0.1))), _rules_sql("acct6", 100, 0.1, "f.feature = 'SUPPLIER'"))
_add(
    "q14_binary_joins_svc5",
    _on("svc5", lambda e: baselines.pair_instances(e, 200, per_pair=True).groupBy("a_fid", "b_fid").agg(F.count(F.lit(1)).alias("n")).select(e.name_of(F.col("a_fid")).alias("feature_a"), e.name_of(F.col("b_fid")).alias("feature_b"), "n")),
    ORACLES["q01_pairs_svc5"],
)


def _kept(e: Encoded, eps: float, theta: float, measure: str) -> DataFrame:
    keep = clique.prefilter_features(e, eps, theta, measure)
    return e.points.where(F.col("fid").isin(keep)).select(e.name_of(F.col("fid")).alias("feature")).distinct()


for _m, _eps, _theta, _measure in (("acct6", 100, 0.3, "prevalence"), ("acct6", 100, 0.3, "confidence"), ("doc12", 40, 0.2, "prevalence")):
    _add(
        f"q15_prefilter_{_measure}_{_m}",
        _on(_m, lambda e, eps=_eps, t=_theta, m=_measure: _kept(e, eps, t, m)),
        f"WITH RECURSIVE {oracle.base(_m, _eps)}, {oracle.CLIQUES} SELECT DISTINCT feature FROM cat, f WHERE k = 2 AND (mask >> fid) & 1 = 1 AND {_measure} >= {_theta}",
    )
_add("q15_prefiltered_doc12", _on("doc12", lambda e: _cat_out(clique.mine(e, 40, 0.2, "prevalence", prefilter="on"))), _cat_sql("doc12", 40, "prevalence >= 0.2"))

_THETAS = [0.05, 0.1, 0.2, 0.3, 0.5]
_add(
    "q16_multi_theta_emb10",
    _on("emb10", lambda e: measures.at_thresholds(clique.mine(e, 0.02, 0.0, prefilter="off"), _THETAS)),
    f"""WITH RECURSIVE {oracle.base('emb10', 0.02)}, {oracle.CLIQUES}, t AS (SELECT CAST(unnest({_THETAS}) AS DOUBLE) AS theta)
SELECT theta, measure, k, count(*) AS n_patterns FROM t, (SELECT k, 'prevalence' AS measure, prevalence AS v FROM cat UNION ALL SELECT k, 'confidence', confidence FROM cat) WHERE v >= theta GROUP BY 1, 2, 3""",
)


def _pattern_rules(e: Encoded) -> DataFrame:
    cat = clique.mine(e, 100, 0.2, prefilter="off")
    return rules.between_patterns(e, 100, cat, 0.2, 0.3).drop("kind")


_add(
    "q17_pattern_rules_acct6",
    _on("acct6", _pattern_rules),
    f"""WITH RECURSIVE {oracle.base('acct6', 100)}, {oracle.CLIQUES},
good AS (SELECT mask, ms FROM clq JOIN cat USING (mask) WHERE prevalence >= 0.2),
parts AS (SELECT g.mask, s, list_filter(ms, lambda m: (s >> (m & 63)) & 1 = 1) AS o FROM good g, (SELECT unnest(range(1, CAST(1 AS BIGINT) << (SELECT count(*) FROM f))) AS s) WHERE g.mask & s = s AND g.mask <> s),
pr AS (SELECT mask, s, count(DISTINCT o) AS support FROM parts GROUP BY 1, 2),
b AS (SELECT CAST(1 AS BIGINT) << fid AS s, total AS base FROM f UNION ALL SELECT mask, count(*) FROM good GROUP BY 1)
SELECT {oracle.label('pr.s')} AS lhs, {oracle.label('(pr.mask - pr.s)')} AS rhs, support, base, support / base AS confidence FROM pr JOIN b USING (s) WHERE support / base >= 0.3""",
)
_add(
    "q17_object_rules_acct6",
    _on("acct6", lambda e: rules.from_participation(clique.participation(e, 100), e, 0.3).drop("kind")),
    f"WITH RECURSIVE {oracle.base('acct6', 100)}, {oracle.CLIQUES} SELECT {oracle.name('part.fid')} AS lhs, {oracle.label('part.mask')} AS rhs, hits AS support, total AS base, pr AS confidence FROM part WHERE pr >= 0.3",
)

_FIG = graphpat.PatternGraph((("a", "click"), ("b", "error"), ("d", "view"), ("c", "purchase")), (("a", "b", None), ("a", "d", None), ("b", "d", None), ("b", "c", None)))


def _named_nb(name: str, eps: float, same: bool = False) -> str:
    text = f"WITH RECURSIVE {oracle.base(name, eps)}"
    if same:
        text = text.replace("a.fid <> b.fid AND", "(a.fid <> b.fid OR a.oid <> b.oid) AND")
    return text + f", g AS (SELECT {oracle.name('a_fid')} AS fa, a_oid AS a, {oracle.name('b_fid')} AS fb, b_oid AS b FROM nb)"


_add(
    "q18_graph_pendant_svc5",
    _on("svc5", lambda e: graphpat.participation(e, _FIG, 120)),
    _named_nb("svc5", 120) + """, i AS (SELECT ab.a, ab.b, ad.b AS d, bc.b AS c FROM g ab JOIN g ad ON ad.a = ab.a AND ad.fa = 'click' AND ad.fb = 'view'
  JOIN g bd ON bd.a = ab.b AND bd.b = ad.b AND bd.fa = 'error' AND bd.fb = 'view' JOIN g bc ON bc.a = ab.b AND bc.fa = 'error' AND bc.fb = 'purchase' WHERE ab.fa = 'click' AND ab.fb = 'error'),
h AS (SELECT 'a' AS variable, 'click' AS feature, count(DISTINCT a) AS hits FROM i UNION ALL SELECT 'b', 'error', count(DISTINCT b) FROM i UNION ALL SELECT 'c', 'purchase', count(DISTINCT c) FROM i UNION ALL SELECT 'd', 'view', count(DISTINCT d) FROM i)
SELECT variable, feature, hits, total, hits / total AS pr FROM h JOIN f USING (feature)""",
)
_AUTO = graphpat.PatternGraph((("u", "click"), ("m", "view"), ("v", "click")), (("u", "m", None), ("m", "v", None)))
_add(
    "q19_autocorrelation_svc5",
    _on("svc5", lambda e: graphpat.participation(e, _AUTO, 120)),
    _named_nb("svc5", 120, True) + """, i AS (SELECT x.b AS u, x.a AS m, y.b AS v FROM g x JOIN g y ON y.a = x.a AND y.fa = 'view' AND y.fb = 'click' AND y.b <> x.b WHERE x.fa = 'view' AND x.fb = 'click'),
h AS (SELECT 'u' AS variable, 'click' AS feature, count(DISTINCT u) AS hits FROM i UNION ALL SELECT 'm', 'view', count(DISTINCT m) FROM i UNION ALL SELECT 'v', 'click', count(DISTINCT v) FROM i)
SELECT variable, feature, hits, total, hits / total AS pr FROM h JOIN f USING (feature)""",
)
_add(
    "q20_near_cliques_svc5",
    _on("svc5", lambda e: graphpat.mine_near_cliques(e, 120, 0.02, "prevalence")),
    f"""WITH RECURSIVE {oracle.base('svc5', 120)}, {oracle.CLIQUES},
i AS (SELECT mask, ms, m AS am, nb.b_oid * 64 + nb.b_fid AS op FROM (SELECT mask, ms, unnest(ms) AS m FROM clq) JOIN nb ON nb.a_oid = m >> 6 AND nb.a_fid = m & 63 WHERE (mask >> nb.b_fid) & 1 = 0),
h AS (SELECT mask, am & 63 AS af, op & 63 AS pf, v & 63 AS vf, count(DISTINCT v) AS hits FROM (SELECT mask, am, op, unnest(list_append(ms, op)) AS v FROM i) GROUP BY 1, 2, 3, 4),
r AS (SELECT mask, af, pf, min(hits / total) AS prevalence, max(hits / total) AS confidence FROM h JOIN f ON f.fid = vf GROUP BY 1, 2, 3)
SELECT {oracle.label('r.mask')} AS pattern, {oracle.name('r.pf')} AS pendant, {oracle.name('r.af')} AS attach, CAST(bit_count(mask) + 1 AS INTEGER) AS k, prevalence, confidence FROM r WHERE prevalence >= 0.02""",
)


def _by_pair(e: Encoded, p: DataFrame) -> DataFrame:
    return p.groupBy("a_fid", "b_fid").agg(F.count(F.lit(1)).alias("n")).select(e.name_of(F.col("a_fid")).alias("feature_a"), e.name_of(F.col("b_fid")).alias("feature_b"), "n")


def _theta_join(name: str, reach: float, condition: str, canonical: bool) -> str:
    text = oracle.base(name, reach)
    head, _, _ = text.rpartition("WHERE a.fid <> b.fid")
    return f"""WITH RECURSIVE {head} WHERE a.fid {'<' if canonical else '<>'} b.fid AND {condition})
SELECT {oracle.name('a_fid')} AS feature_a, {oracle.name('b_fid')} AS feature_b, n FROM (SELECT a_fid, b_fid, count(*) AS n FROM nb GROUP BY 1, 2)"""


_add(
    "q21_directional_part6",
    _on("part6", lambda e: _by_pair(e, neighbors.pairs(e, predicate=Direction((1, 30), (-5, 20))))),
    _theta_join("part6", 30, "b.x - a.x BETWEEN 1 AND 30 AND b.y - a.y BETWEEN -5 AND 20", False),
)
_add(
    "q22_boxes_part6",
    _on("part6", lambda e: _by_pair(e, neighbors.pairs(e, predicate=BoxesMeet(6, 4)))),
    _theta_join("part6", 12, "abs(a.x - b.x) <= 12 AND abs(a.y - b.y) <= 8", True),
)
_add(
    "q23_replication_svc5",
    _on("svc5", lambda e: metrics.replication(grid.hash_points(e.points, grid.GridSpec(1000.0), 200, corner_exact=False)).select("objects", "copies", "most")),
    f"""WITH p AS ({maps.SQL['svc5']}), c AS (SELECT (floor((x + 200.0000002) / 1000.0) - floor((x - 200.0000002) / 1000.0) + 1) * (floor((y + 200.0000002) / 1000.0) - floor((y - 200.0000002) / 1000.0) + 1) AS c FROM p)
SELECT count(*) AS objects, CAST(sum(c) AS BIGINT) AS copies, CAST(max(c) AS BIGINT) AS most FROM c""",
)
_add(
    "q24_distance_work_part6",
    _on("part6", lambda e: metrics.distance_work(e, 15, spec=grid.GridSpec(120.0))),
    f"""WITH p AS ({maps.SQL['part6']}), f AS (SELECT feature, CAST(row_number() OVER (ORDER BY feature) - 1 AS INTEGER) AS fid FROM (SELECT DISTINCT feature FROM p)),
pt AS (SELECT oid, fid, x, y, floor(x / 120.0) AS hx, floor(y / 120.0) AS hy, floor(x / (15 / sqrt(2.0) * (1 - 1e-9))) AS mx, floor(y / (15 / sqrt(2.0) * (1 - 1e-9))) AS my FROM p JOIN f USING (feature)),
g AS (SELECT fid, cx, cy, cx = hx AND cy = hy AS home, greatest(0, cx * 120.0 - x, x - (cx + 1) * 120.0) AS dx, greatest(0, cy * 120.0 - y, y - (cy + 1) * 120.0) AS dy
  FROM (SELECT *, hx + i AS cx, hy + j AS cy FROM pt, (VALUES (-1), (0), (1)) AS a(i), (VALUES (-1), (0), (1)) AS b(j))),
b AS (SELECT cx, cy, fid, count(*) AS n FROM g WHERE home OR dx * dx + dy * dy <= 15.000000015 * 15.000000015 GROUP BY 1, 2, 3),
m AS (SELECT mx, my, bit_or(CAST(1 AS BIGINT) << fid) AS m FROM pt GROUP BY 1, 2),
r AS (SELECT c.mx, c.my, any_value(c.m) AS own, bit_or(n.m) AS ring FROM m c JOIN m n ON n.mx BETWEEN c.mx - 2 AND c.mx + 2 AND n.my BETWEEN c.my - 2 AND c.my + 2 GROUP BY 1, 2)
SELECT 'pairs' AS engine, CAST(sum(n) AS BIGINT) AS tests FROM pt JOIN b ON cx = hx AND cy = hy AND b.fid <> pt.fid
UNION ALL SELECT 'micro', CAST(sum(n) AS BIGINT) FROM pt JOIN r USING (mx, my) JOIN b ON cx = hx AND cy = hy AND b.fid <> pt.fid AND (ring >> b.fid) & 1 = 1 AND (own >> b.fid) & 1 = 0""",
)
_add(
    "q25_profile_emb10",
    _on("emb10", lambda e: metrics.maximal_profile(e, 0.04)),
    f"WITH RECURSIVE {oracle.base('emb10', 0.04)}, {oracle.SETS} SELECT CAST(bit_count(mask) AS INTEGER) AS k, CAST(sum(n) AS BIGINT) AS centres, count(*) AS distinct_sets FROM hist GROUP BY 1",
)
#: A pass over the instances in the order of their ids; an object that is used is not used again.
_GREEDY = f"""WITH RECURSIVE {oracle.base('svc5', 120)}, i AS (SELECT row_number() OVER (ORDER BY a_oid, b_oid) AS r, a_oid AS a, b_oid AS b FROM nb WHERE {oracle.name('a_fid')} = 'click' AND {oracle.name('b_fid')} = 'view'),
g AS (SELECT CAST(0 AS BIGINT) AS r, CAST(-1 AS BIGINT) AS last, CAST([] AS BIGINT[]) AS used
  UNION ALL SELECT i.r, CASE WHEN i.a <> last AND NOT list_contains(used, i.b) THEN i.a ELSE last END, CASE WHEN i.a <> last AND NOT list_contains(used, i.b) THEN list_append(used, i.b) ELSE used END FROM g JOIN i ON i.r = g.r + 1),
x AS (SELECT feature, h AS hits, total, h / total AS pr FROM f, (SELECT CAST(max(len(used)) AS BIGINT) AS h FROM g) WHERE feature IN ('click', 'view') AND h > 0)"""
_add("q26_exclusive_svc5", _on("svc5", lambda e: baselines.exclusive_participation(e, 120, ["click", "view"])), _GREEDY + " SELECT feature, hits, total, pr FROM x")
_add(
    "q26_agreement_svc5",
    _on("svc5", lambda e: metrics.agreement(
        baselines.exclusive_participation(e, 120, ["click", "view"]),
        measures.labelled(clique.pair_participation(e, 120), e).where("pattern = 'click,view'"), ["feature"], "pr")),
    _GREEDY + """, t AS (SELECT feature, count(DISTINCT o) / any_value(total) AS pr FROM (SELECT 'click' AS feature, a AS o FROM i UNION ALL SELECT 'view', b FROM i) JOIN f USING (feature) GROUP BY 1),
m AS (SELECT x.pr AS xp, t.pr AS tp FROM x FULL JOIN t USING (feature)),
s AS (SELECT count(*) FILTER (WHERE xp IS NOT NULL AND tp IS NOT NULL) AS n, count(*) FILTER (WHERE tp IS NULL) AS fo, count(*) FILTER (WHERE xp IS NULL) AS eo, max(abs(xp - tp)) AS worst FROM m)
SELECT n AS both, fo AS only_found, eo AS only_exact, worst, n / (n + fo) AS precision, n / (n + eo) AS recall FROM s""",
)
_add("q27_planted_star", _on("plant8", lambda e: _rules_out(star.rules(e, 10, 0.3))), _rules_sql("plant8", 10, 0.3))
_add("q27_planted_clique", _on("plant8", lambda e: _cat_out(clique.mine(e, 10, 0.3, "confidence"))), _cat_sql("plant8", 10, "confidence >= 0.3"))
_add(
    "q28_shapes",
    _on("ord3", lambda e: e.points.sparkSession.createDataFrame([(f, sum(1 for _ in graphpat.enumerate_shapes(list(e.features), f))) for f in ("stars", "cliques", "near_cliques", "connected")], "family string, n long")),
    f"""WITH s AS (SELECT bit_count(unnest(range(1, CAST(1 AS BIGINT) << (SELECT count(DISTINCT feature) FROM ({maps.SQL['ord3']}))))) AS k), c(k, connected) AS (VALUES (2, 1), (3, 4), (4, 38), (5, 728)),
n AS (SELECT sum(k) AS stars, count(*) AS cliques, sum(k * (k - 1)) FILTER (WHERE k > 2) AS near_cliques, sum(connected) AS connected FROM s JOIN c USING (k))
SELECT family, CAST(n AS BIGINT) AS n FROM (SELECT 'stars' AS family, stars AS n FROM n UNION ALL SELECT 'cliques', cliques FROM n UNION ALL SELECT 'near_cliques', near_cliques FROM n UNION ALL SELECT 'connected', connected FROM n)""",
)
_add(
    "q29_full_reduction_svc5",
    _on("svc5", lambda e: graphpat.full_reduction(e, graphpat.PatternGraph.star("error", ["click", "view"]), 120).groupBy("variable").agg(F.count(F.lit(1)).alias("n"))),
    _named_nb("svc5", 120) + """, i AS (SELECT x.a AS v0, x.b AS v1, y.b AS v2 FROM g x JOIN g y ON y.a = x.a AND y.fa = 'error' AND y.fb = 'view' WHERE x.fa = 'error' AND x.fb = 'click')
SELECT 'v0' AS variable, count(DISTINCT v0) AS n FROM i UNION ALL SELECT 'v1', count(DISTINCT v1) FROM i UNION ALL SELECT 'v2', count(DISTINCT v2) FROM i""",
)

# Operators around the miners.
_T = maps.table
_add("q30_range_query", lambda s, d: relational.window_query(maps.svc5(s, d), (1000, 5000), (100, 2000)).select("oid", "feature"), f"SELECT oid, feature FROM ({maps.SQL['svc5']}) WHERE x BETWEEN 1000 AND 5000 AND y BETWEEN 100 AND 2000")
_add("q31_disk_query", lambda s, d: relational.disk_query(maps.svc5(s, d), 3000.0, 800.0, 700.0).select("oid", "feature"), f"SELECT oid, feature FROM ({maps.SQL['svc5']}) WHERE (x - 3000.0) * (x - 3000.0) + (y - 800.0) * (y - 800.0) <= 490000.0")
_add("q32_feature_filter", lambda s, d: maps.ord15(s, d).where(F.col("feature").isin("1F", "2O")).groupBy("feature").agg(F.count(F.lit(1)).alias("n")), f"SELECT feature, count(*) AS n FROM ({maps.SQL['ord15']}) WHERE feature IN ('1F', '2O') GROUP BY 1")
_add(
    "q33_mask_filters",
    _on("acct6", lambda e: star.histogram(star.center_sets(e, 100)).where((F.bit_count("mask") >= 2) & (F.call_function("getbit", F.col("mask"), F.lit(0)) == 1)).groupBy("fid").agg(F.sum("n").alias("n")).select(e.name_of(F.col("fid")).alias("feature"), "n")),
    f"WITH RECURSIVE {oracle.base('acct6', 100)}, {oracle.SETS} SELECT {oracle.name('h.fid')} AS feature, n FROM (SELECT fid, CAST(sum(n) AS BIGINT) AS n FROM hist WHERE bit_count(mask) >= 2 AND mask & 1 = 1 GROUP BY 1) h",
)
_add(
    "q34_maximal_patterns",
    _on("acct6", lambda e: measures.maximal_patterns(clique.mine(e, 100, 0.1, prefilter="off")).select("pattern", "k", "prevalence", "confidence")),
    f"WITH RECURSIVE {oracle.base('acct6', 100)}, {oracle.CLIQUES}, good AS (SELECT * FROM cat WHERE prevalence >= 0.1) SELECT {oracle.label('g.mask')} AS pattern, k, prevalence, confidence FROM good g WHERE NOT EXISTS (SELECT 1 FROM good h WHERE h.mask <> g.mask AND h.mask & g.mask = g.mask)",
)
_add(
    "q35_band_join",
    lambda s, d: relational.band_join(_T(s, d, "supplier").select("s_suppkey", F.col("s_acctbal").alias("sb")), _T(s, d, "customer").select("c_custkey", F.col("c_acctbal").alias("cb")), "sb", "cb", 5.0).select("s_suppkey", "c_custkey"),
    "SELECT s_suppkey, c_custkey FROM supplier, customer WHERE abs(s_acctbal - c_acctbal) <= 5.0",
)
_add(
    "q36_interval_join",
    lambda s, d: relational.interval_join(_T(s, d, "supplier").select("s_suppkey", (F.col("s_acctbal") - 20).alias("lo"), (F.col("s_acctbal") + 20).alias("hi")), _T(s, d, "part").select("p_partkey", F.col("p_retailprice").alias("a"), (F.col("p_retailprice") + F.col("p_size")).alias("b")), ("lo", "hi"), ("a", "b"), 50.0).select("s_suppkey", "p_partkey"),
    "SELECT s_suppkey, p_partkey FROM supplier, part WHERE s_acctbal - 20 <= p_retailprice + p_size AND p_retailprice <= s_acctbal + 20",
)
_add(
    "q37_asof_join",
    lambda s, d: relational.asof_join(_T(s, d, "events"), by="user_id", ts="ts", kind="event_type", left="purchase", right="view", value="value", row_id="event_id", tolerance="12 hours"),
    """SELECT p.event_id, CASE WHEN v.ts >= p.ts - INTERVAL 12 HOUR THEN v.event_id END AS matched_id, CASE WHEN v.ts >= p.ts - INTERVAL 12 HOUR THEN v.value END AS matched_value
FROM (SELECT * FROM events WHERE event_type = 'purchase') p LEFT JOIN LATERAL (SELECT * FROM events v WHERE v.event_type = 'view' AND v.user_id = p.user_id AND (v.ts < p.ts OR (v.ts = p.ts AND v.event_id < p.event_id)) ORDER BY v.ts DESC, v.event_id DESC LIMIT 1) v ON TRUE""",
)
_add(
    "q38_nearest",
    _on("acct6", lambda e: relational.nearest(e, "SUPPLIER", "BUILDING", 3, start=100.0)),
    f"""WITH p AS ({maps.SQL['acct6']}) SELECT oid, CAST(rank AS INTEGER) AS rank, near_oid, CAST(d2 AS DOUBLE) AS d2 FROM (SELECT a.oid, b.oid AS near_oid, (a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y) AS d2, row_number() OVER (PARTITION BY a.oid ORDER BY (a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y), b.oid) AS rank FROM p a, p b WHERE a.feature = 'SUPPLIER' AND b.feature = 'BUILDING') WHERE rank <= 3""",
)
_add(
    "q39_lonely",
    _on("acct6", lambda e: relational.lonely(e, 100).select("oid", e.name_of(F.col("fid")).alias("feature"))),
    f"WITH RECURSIVE {oracle.base('acct6', 100)} SELECT oid, {oracle.name('pt.fid')} AS feature FROM pt WHERE NOT EXISTS (SELECT 1 FROM nb WHERE a_oid = oid AND a_fid = pt.fid)",
)
_add("q40_rollup", _on("svc5", lambda e: relational.cell_rollup(e, 2000.0).select("feature", "cx", "n", F.col("level").cast("long"))), f"SELECT feature, CAST(floor(x / 2000.0) AS BIGINT) AS cx, count(*) AS n, CAST(grouping(feature) * 2 + grouping(CAST(floor(x / 2000.0) AS BIGINT)) AS BIGINT) AS level FROM ({maps.SQL['svc5']}) GROUP BY ROLLUP (feature, CAST(floor(x / 2000.0) AS BIGINT))")
_add("q41_grouping_sets", lambda s, d: maps.ord15(s, d).select(F.substring("feature", 1, 1).alias("priority"), F.substring("feature", 2, 1).alias("status")).cube("priority", "status").agg(F.count(F.lit(1)).alias("n")), "SELECT substring(o_orderpriority, 1, 1) AS priority, o_orderstatus AS status, count(*) AS n FROM orders GROUP BY CUBE (substring(o_orderpriority, 1, 1), o_orderstatus)")
_add(
    "q42_approx_distinct",
    _on("acct6", lambda e: neighbors.pairs(e, 100, directed=True).groupBy("a_fid").agg(F.count_distinct("a_oid").alias("n"), F.approx_count_distinct("a_oid", 0.02).alias("about")).select(
        e.name_of(F.col("a_fid")).alias("feature"), "n", (F.abs(F.col("about") - F.col("n")) <= 0.08 * F.col("n")).alias("within_four_deviations"))),
    f"WITH RECURSIVE {oracle.base('acct6', 100)} SELECT {oracle.name('h.a_fid')} AS feature, n, TRUE AS within_four_deviations FROM (SELECT a_fid, count(DISTINCT a_oid) AS n FROM nb GROUP BY 1) h",
)
_add(
    "q43_pair_matrix",
    _on("svc5", lambda e: measures.pair_matrix(clique.pair_participation(e, 200), e)),
    f"WITH RECURSIVE {oracle.base('svc5', 200)}, {oracle.CLIQUES}, m AS (SELECT x.feature AS row, y.feature AS col, prevalence FROM cat JOIN f x ON (mask >> x.fid) & 1 = 1 JOIN f y ON (mask >> y.fid) & 1 = 1 AND x.fid <> y.fid WHERE k = 2) SELECT row, "
    + ", ".join(f"max(prevalence) FILTER (WHERE col = '{c}') AS {c}" for c in ("click", "error", "purchase", "signup", "view")) + " FROM m GROUP BY row",
)
_add("q44_cell_percentiles", _on("svc5", lambda e: grid.home(e.points, grid.GridSpec(1000.0)).groupBy("cx", "cy").agg(F.count(F.lit(1)).alias("n")).agg(F.max("n").alias("most"), F.percentile("n", F.lit(0.5)).alias("middle"))), f"SELECT max(n) AS most, quantile_cont(n, 0.5) AS middle FROM (SELECT count(*) AS n FROM ({maps.SQL['svc5']}) GROUP BY floor(x / 1000.0), floor(y / 1000.0))")
_RANK = "SELECT lhs, rhs, confidence, CAST(row_number() OVER (PARTITION BY lhs ORDER BY confidence DESC, rhs) AS INTEGER) AS rank FROM r"
_add(
    "q50_top_rules_per_lhs",
    _on("acct6", lambda e: star.rules(e, 100, 0.1).select("lhs", "rhs", "confidence").withColumn("rank", F.row_number().over(Window.partitionBy("lhs").orderBy(F.desc("confidence"), "rhs"))).where("rank <= 3")),
    f"SELECT * FROM ({_RANK.replace('FROM r', 'FROM (' + _rules_sql('acct6', 100, 0.1) + ') r')}) WHERE rank <= 3",
)
_add("q51_lag_lead", lambda s, d: maps.svc5(s, d).select("oid", F.lag("feature").over(Window.partitionBy("y").orderBy("x", "oid")).alias("before"), F.lead("feature").over(Window.partitionBy("y").orderBy("x", "oid")).alias("after")), f"SELECT oid, lag(feature) OVER (PARTITION BY y ORDER BY x, oid) AS before, lead(feature) OVER (PARTITION BY y ORDER BY x, oid) AS after FROM ({maps.SQL['svc5']})")
_add("q52_x_close", _on("svc5", lambda e: relational.x_close(e, 200, 500.0).select(e.name_of(F.col("fid")).alias("feature"), "n")), f"SELECT feature, CAST(sum(c) AS BIGINT) AS n FROM (SELECT feature, count(*) OVER (PARTITION BY floor(y / 500.0), feature ORDER BY x RANGE BETWEEN 200 PRECEDING AND 200 FOLLOWING) AS c FROM ({maps.SQL['svc5']})) GROUP BY 1")
_add("q53_share", lambda s, d: maps.ord5(s, d).groupBy("feature").agg(F.count(F.lit(1)).alias("n")).withColumn("share", F.col("n") / F.sum("n").over(Window.partitionBy())), f"SELECT feature, n, n / CAST(sum(n) OVER () AS BIGINT) AS share FROM (SELECT feature, count(*) AS n FROM ({maps.SQL['ord5']}) GROUP BY 1)")
_add("q56_top_patterns", _on("acct6", lambda e: clique.mine(e, 100, 0.1, prefilter="off").orderBy(F.desc("confidence"), "pattern").limit(10).select("pattern", "k", "confidence")), f"WITH RECURSIVE {oracle.base('acct6', 100)}, {oracle.CLIQUES} SELECT pattern, k, confidence FROM (SELECT {oracle.label('cat.mask')} AS pattern, k, confidence FROM cat WHERE prevalence >= 0.1) ORDER BY confidence DESC, pattern LIMIT 10")


def _sets(e: Encoded, how: str) -> DataFrame:
    cat = clique.mine(e, 100, 0.0, prefilter="off")
    a, b = measures.select(cat, 0.3, "prevalence").select("pattern"), measures.select(cat, 0.3, "confidence").select("pattern")
    return a.intersect(b) if how == "both" else b.exceptAll(a)


for _how, _cond in (("both", "prevalence >= 0.3 AND confidence >= 0.3"), ("confident_only", "confidence >= 0.3 AND prevalence < 0.3")):
    _add(f"q60_{_how}", _on("acct6", lambda e, h=_how: _sets(e, h)), f"WITH RECURSIVE {oracle.base('acct6', 100)}, {oracle.CLIQUES} SELECT {oracle.label('cat.mask')} AS pattern FROM cat WHERE {_cond}")
_add("q65_label_functions", lambda s, d: maps.ord5(s, d).select(F.lower(F.regexp_extract("feature", "^([0-9])", 1)).alias("level"), F.element_at(F.split("feature", "-"), -1).alias("word")).distinct(), "SELECT DISTINCT lower(regexp_extract(o_orderpriority, '^([0-9])', 1)) AS level, list_last(string_split(o_orderpriority, '-')) AS word FROM orders")
_add("q68_members", _on("acct6", lambda e: star.histogram(star.center_sets(e, 100)).select(F.explode(members(F.col("mask"), e.n)).alias("i"), "n").groupBy("i").agg(F.sum("n").alias("n")).select(e.name_of(F.col("i")).alias("feature"), "n")), f"WITH RECURSIVE {oracle.base('acct6', 100)}, {oracle.SETS} SELECT feature, CAST(sum(n) AS BIGINT) AS n FROM hist JOIN f ON (mask >> f.fid) & 1 = 1 GROUP BY 1")
_add("q69_ratio_maps", _on("acct6", lambda e: measures.labelled(clique.participation(e, 100), e).where("k = 2").groupBy("pattern").agg(F.map_from_entries(F.collect_list(F.struct("feature", "pr"))).alias("m")).select("pattern", F.array_max(F.map_values("m")).alias("top"), F.size(F.map_filter("m", lambda k, v: v >= 0.3)).alias("n_high"))), f"WITH RECURSIVE {oracle.base('acct6', 100)}, {oracle.CLIQUES} SELECT {oracle.label('q.mask')} AS pattern, top, n_high FROM (SELECT mask, max(pr) AS top, CAST(count(*) FILTER (WHERE pr >= 0.3) AS INTEGER) AS n_high FROM part WHERE bit_count(mask) = 2 GROUP BY 1) q")
_add("q70_json_feature", lambda s, d: maps.table(s, d, "events").select(F.concat(F.lit("k"), F.get_json_object("props", "$.k")).alias("feature")).groupBy("feature").agg(F.count(F.lit(1)).alias("n")), "SELECT 'k' || CAST(json_extract(props, '$.k') AS VARCHAR) AS feature, count(*) AS n FROM events GROUP BY 1")


def _sql_star(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .functions import sqlapi

    e = _enc(spark, sf_dir, "svc5")
    points, near = sqlapi.views(e, 120, "q71_")
    return spark.sql(f"""SELECT x.a_oid AS centre, count(*) AS n FROM {near} x JOIN {near} y ON x.a_oid = y.a_oid
        WHERE x.a_feature = 'error' AND y.a_feature = 'error' AND x.b_feature = 'click' AND y.b_feature = 'view' GROUP BY x.a_oid""")


_add("q71_multiway_sql", _sql_star, _named_nb("svc5", 120) + " SELECT x.a AS centre, count(*) AS n FROM g x JOIN g y ON x.a = y.a AND y.fa = 'error' AND y.fb = 'view' WHERE x.fa = 'error' AND x.fb = 'click' GROUP BY 1")


def _windows(spark: SparkSession, sf_dir: str, stream: bool) -> DataFrame:
    from .streaming import windows

    e = _enc(spark, sf_dir, "svc5")
    events = windows.replay(spark, sf_dir) if stream else maps.table(spark, sf_dir, "events").withColumn("ts", F.to_utc_timestamp(F.col("ts").cast("timestamp"), "UTC"))
    out = windows.window_masks(windows.as_points(events, e), "6 hours")
    out = windows.drain(out, spark) if stream else out
    return out.select(F.floor(F.unix_timestamp("window_start") / 3600).alias("hour"), "cx", "cy", "mask", "n")


_WINDOWS_SQL = f"""WITH f AS (SELECT event_type, CAST(row_number() OVER (ORDER BY event_type) - 1 AS INTEGER) AS fid FROM (SELECT DISTINCT event_type FROM events)),
p AS (SELECT CAST(floor(epoch(ts) / 21600) AS BIGINT) * 6 AS hour, CAST(floor(date_diff('second', TIMESTAMP '2024-01-01', date_trunc('second', ts)) / 60) AS BIGINT) AS x, CAST(round(value * 100) AS BIGINT) AS y, fid FROM events JOIN f USING (event_type))
SELECT hour, CAST(floor(x / 1000.0) AS BIGINT) AS cx, CAST(floor(y / 1000.0) AS BIGINT) AS cy, bit_or(CAST(1 AS BIGINT) << fid) AS mask, count(*) AS n FROM p GROUP BY 1, 2, 3"""
_add("q80_windows_batch", lambda s, d: _windows(s, d, False), _WINDOWS_SQL)
#: A window is closed, and so in the stream's result, when the latest time stamp less the watermark's hour has passed its end.
_add("q80_windows_stream", lambda s, d: _windows(s, d, True), f"SELECT * FROM ({_WINDOWS_SQL}) WHERE (hour + 6) * 3600 <= (SELECT epoch(max(ts)) - 3600 FROM events)")


def _own_boxes(relation: str) -> Query:
    """Parts as boxes: the size of a part gives its box."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        sized = maps.part6(spark, sf_dir).join(_T(spark, sf_dir, "part").select(F.col("p_partkey").alias("oid"), (F.col("p_size") % 7 + 1).cast("long").alias("w"), (F.col("p_size") % 5 + 1).cast("long").alias("h")), "oid")
        e = encode(sized, keep=("w", "h"))
        return _by_pair(e, neighbors.pairs(e, predicate=Boxes(relation, largest_box(e.points))))

    return run


def _own_boxes_sql(condition: str, canonical: bool) -> str:
    return f"""WITH p AS ({maps.SQL['part6']}), s AS (SELECT p.*, CAST(p_size % 7 + 1 AS BIGINT) AS w, CAST(p_size % 5 + 1 AS BIGINT) AS h, floor(x / 14.0) AS cx FROM p JOIN part ON p_partkey = oid)
SELECT a.feature AS feature_a, b.feature AS feature_b, count(*) AS n FROM s a JOIN (SELECT s.*, cx + d AS ccx FROM s, (VALUES (-1), (0), (1)) AS i(d)) b ON a.cx = b.ccx AND a.feature {'<' if canonical else '<>'} b.feature AND {condition} GROUP BY 1, 2"""


_IN = "abs(a.x - b.x) <= {p}.w - {q}.w AND abs(a.y - b.y) <= {p}.h - {q}.h"
for _rel, _cond, _canonical in (
    ("meet", "abs(a.x - b.x) <= a.w + b.w AND abs(a.y - b.y) <= a.h + b.h", True),
    ("overlap", f"abs(a.x - b.x) < a.w + b.w AND abs(a.y - b.y) < a.h + b.h AND NOT ({_IN.format(p='a', q='b')}) AND NOT ({_IN.format(p='b', q='a')})", True),
    ("contains", _IN.format(p="a", q="b"), False),
    ("inside", _IN.format(p="b", q="a"), False),
):
    _add(f"q22_own_boxes_{_rel}_part6", _own_boxes(_rel), _own_boxes_sql(_cond, _canonical))



def _bitmaps(e: Encoded) -> DataFrame:
    """Places that are near each other, each with the objects that stand there; a bit for each object."""
    placed = places(e)
    end = lambda side: F.struct(F.col(f"{side}_fid").alias("fid"), F.col(f"{side}_oid").alias("place"))
    ends = neighbors.pairs(placed, 200).select(F.explode(F.array(end("a"), end("b"))).alias("s"), bit(F.col("a_fid")).bitwiseOR(bit(F.col("b_fid"))).alias("mask"))
    at = e.points.join(placed.points.select("fid", "x", "y", F.col("oid").alias("place")), ["fid", "x", "y"]).select("fid", "place", "oid")
    objects = ends.select("mask", "s.fid", "s.place").distinct().join(at, ["fid", "place"])
    return measures.labelled(measures.bitmap_participation(objects, e), e)


_add("q45_bitmap_participation_svc5", _on("svc5", _bitmaps), _part_sql("svc5", 200, "bit_count(mask) = 2"))


def _lateral(e: Encoded) -> DataFrame:
    from .functions import sqlapi

    spark = e.points.sparkSession
    sqlapi.register(spark)
    star.histogram(star.center_sets(e, 100)).where("mask <> 0").createOrReplaceTempView("q46_hist")
    counts = spark.sql("SELECT fid, part AS mask, sum(n) AS support FROM q46_hist, LATERAL submasks(mask) GROUP BY fid, part")
    return _rules_out(star.as_rules(counts, e, 0.1))


def _clique_udf(e: Encoded) -> DataFrame:
    from .functions import sqlapi

    placed = places(e)
    near = neighbors.pairs(placed, 120, directed=True, coordinates=True)
    of = lambda c: F.collect_list(c).alias(c)
    lists = near.groupBy(F.col("a_oid").alias("oid"), F.col("a_fid").alias("fid"), "a_x", "a_y").agg(of("b_fid"), of("b_x"), of("b_y"))
    at = F.struct(F.col("a_x").alias("x"), F.col("a_y").alias("y"), F.lit(120.0).alias("eps"))
    tops = lists.select("oid", "fid", sqlapi.maximal_cliques("fid", "b_fid", "b_x", "b_y", at).alias("masks"))
    counted = weighed(tops, placed, ["fid", "masks"]).withColumnRenamed("hits", "n")
    return measures.labelled(clique.closed_hits(counted, e), e)


def _itemset_udf(e: Encoded) -> DataFrame:
    from .functions import sqlapi

    hist = star.histogram(star.center_sets(e, 100))
    found = hist.groupBy("fid").agg(sqlapi.local_itemsets("mask", "n", F.lit(0.1)).alias("masks"))
    return found.select(e.name_of(F.col("fid")).alias("lhs"), F.explode("masks").alias("m")).select("lhs", e.pattern_of(F.col("m")).alias("rhs"))


_add("q46_lateral_subsets_acct6", _on("acct6", _lateral), _rules_sql("acct6", 100, 0.1))
_add("q47_clique_udf_svc5", _on("svc5", _clique_udf), _part_sql("svc5", 120))
_add("q48_itemset_udf_acct6", _on("acct6", _itemset_udf), f"SELECT lhs, rhs FROM ({_rules_sql('acct6', 100, 0.1)})")
_add("q49_cell_percentiles_approximate", _on("svc5", lambda e: grid.home(e.points, grid.GridSpec(1000.0)).groupBy("cx", "cy").agg(F.count(F.lit(1)).alias("n")).agg(F.percentile_approx("n", [0.25, 0.5, 0.75], 100_000).alias("q")).select(F.explode("q").alias("n"))), f"SELECT unnest(quantile_disc(n, [0.25, 0.5, 0.75])) AS n FROM (SELECT count(*) AS n FROM ({maps.SQL['svc5']}) GROUP BY floor(x / 1000.0), floor(y / 1000.0))")


def _ranks(e: Encoded) -> DataFrame:
    by = Window.partitionBy("lhs").orderBy(F.desc("support"))
    quarter = F.ntile(4).over(Window.partitionBy("lhs").orderBy(F.desc("support"), "rhs"))
    return star.rules(e, 100, 0.1).select("lhs", "rhs", F.rank().over(by).alias("place"), F.dense_rank().over(by).alias("step"), quarter.alias("quarter"))


_add(
    "q54_ranks_per_lhs",
    _on("acct6", _ranks),
    f"SELECT lhs, rhs, CAST(rank() OVER w AS INTEGER) AS place, CAST(dense_rank() OVER w AS INTEGER) AS step, CAST(ntile(4) OVER (PARTITION BY lhs ORDER BY support DESC, rhs) AS INTEGER) AS quarter FROM ({_rules_sql('acct6', 100, 0.1)}) WINDOW w AS (PARTITION BY lhs ORDER BY support DESC)",
)
_SHARES = {"click": 0.5, "view": 0.25, "error": 1.0}
_add(
    "q58_sample_by_feature",
    lambda s, d: relational.sample_by_feature(maps.svc5(s, d), _SHARES).select("oid", "feature"),
    f"SELECT oid, feature FROM ({maps.SQL['svc5']}) WHERE (oid * 2654435761) % 4294967296 < CASE feature WHEN 'click' THEN 0.5 WHEN 'view' THEN 0.25 WHEN 'error' THEN 1.0 ELSE 0.0 END * 4294967296",
)
_add(
    "q72_rules_as_json",
    _on("acct6", lambda e: star.rules(e, 100, 0.3).select(F.to_json(F.struct("lhs", "rhs", "support", "base")).alias("rule"))),
    f"SELECT '{{\"lhs\":\"' || lhs || '\",\"rhs\":\"' || rhs || '\",\"support\":' || support || ',\"base\":' || base || '}}' AS rule FROM ({_rules_sql('acct6', 100, 0.3)})",
)

# The experiment workloads: how many patterns each method finds in each setting on the tables.
for _w in workloads.cases():
    _key = _w.lower().replace("-", "")
    if _w == "W-06":  # how many features are confident is a knob of planted maps only
        _add(f"{_key}_planted", lambda s, d, w=_w: workloads.pattern_counts(s, d, w, planted=True, skip=("level-wise prevalent", "level-wise confident")))
    elif _w == "W-16":
        _add(f"{_key}_stream", QUERIES["q80_windows_stream"], ORACLES["q80_windows_stream"])
    else:
        _add(f"{_key}_counts", lambda s, d, w=_w: workloads.pattern_counts(s, d, w), workloads.counts_sql(_w))
