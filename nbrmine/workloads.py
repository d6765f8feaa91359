"""The experiment workloads, on planted maps and on the given tables; every run gives one row of costs."""

from __future__ import annotations

import statistics
import time
from collections.abc import Callable
from dataclasses import dataclass, replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import metrics
from .model import Encoded, encode
from .operators import baselines, clique, measures, star
from .operators.baselines import LevelStats
from .sources import datagen, maps
from .sources.io import force

SCHEMA = "workload string, method string, map string, varied string, value double, n_points long, n_features int, eps double, theta double, seconds double, candidates long, instances long, distance_tests long, patterns long, capped boolean"

#: A level-wise run stops when a level has more instances than this.
CAP = 20_000_000


@dataclass(frozen=True)
class Case:
    """One setting of a workload."""

    map: str
    varied: str
    value: float
    eps: float
    theta: float
    points: Callable[[SparkSession, str], DataFrame]
    sql: str | None = None  # the map's name in maps.SQL; planted maps have no SQL


def _planted(label: str, varied: str, value: float, spec: datagen.MapSpec) -> Case:
    return Case(f"planted-{label}", varied, value, spec.eps, spec.theta, lambda spark, _: datagen.planted_map(spark, spec))


def _table(name: str, varied: str, value: float, eps: float | None = None, theta: float | None = None) -> Case:
    e, t = maps.DEFAULTS[name]
    return Case(name, varied, value, eps if eps is not None else e, theta if theta is not None else t, maps.MAPS[name], name)


#: Worked examples: objects (feature, x, y) near each other at a distance of 100, and the distance.
EXAMPLES: dict[str, list[tuple[str, int, int]]] = {
    "seven objects": [("a", 0, 0), ("a", 160, -60), ("b", 20, 80), ("b", 80, -30), ("c", -60, 60), ("c", 60, -120), ("c", 500, 500)],
    "near, but no clique": [("a", 0, 0), ("b", -60, 0), ("c", -30, 70), ("d", -30, -70)],
    "marked once": [("a", 0, 0), ("b", -60, 0), ("c", -70, 40), ("b", 60, 0), ("d", 70, 40)],
    "one of two": [("a", 0, 0), ("b", -60, 0), ("b", 60, 0)],
}


def _example(name: str) -> Case:
    rows = [(i, *r) for i, r in enumerate(EXAMPLES[name], 1)]
    return Case(name, "eps", 100, 100, 0.3, lambda spark, _: spark.createDataFrame(rows, "oid long, feature string, x long, y long"), name)


def _sized(spec: datagen.MapSpec, n: int) -> datagen.MapSpec:
    return replace(spec, n_points=n)


def _line_share(j: int) -> Case:
    return Case("line6", "tenths", j, *maps.DEFAULTS["line6"], maps.line_share(j), f"line6_{j}")


def _noise(q: int) -> Case:
    return Case("ord5_noise", "noise", q, 20, 0.1, lambda spark, sf_dir: maps.ord5_noise(spark, sf_dir, q), f"ord5_noise_{q}")


STAR, CLIQUE = ("one-pass star", "level-wise star"), ("one-pass clique", "level-wise prevalent", "level-wise confident")
_NS, _ORD = (10_000, 20_000, 30_000, 40_000, 50_000), (("ord3", 3), ("ord5", 5), ("ord15", 15))
_THETAS = (0.01, 0.02, 0.05, 0.1, 0.2)


def cases() -> dict[str, tuple[tuple[str, ...], list[Case]]]:
    """Workload -> methods and settings. Planted settings have the published defaults but for what is varied."""
    s, c = datagen.STAR, datagen.CLIQUE
    orders = [_table(m, "features", n) for m, n in _ORD]
    skewed = replace(s, long_len=6, confident=6, d_min=0.0, d_max=0.6, instances=200, noise_ratio=0.05)
    return {
        "W-01": (STAR, [_planted("star", "points", n, _sized(s, n)) for n in _NS] + [_line_share(j) for j in (2, 5, 10)]),
        "W-02": (STAR, [_planted("star", "features", n, replace(s, long_len=n, confident=min(3, n))) for n in (4, 6, 8, 10)] + orders),
        "W-03": (STAR, [_planted("star", "noise", n, replace(s, noise_features=n)) for n in (2, 4, 6, 8)] + [_noise(q) for q in (1, 2, 4)]),
        "W-04": (CLIQUE, [_planted("clique", "points", n, _sized(c, n)) for n in _NS] + [_line_share(j) for j in (2, 5, 10)]),
        "W-05": (CLIQUE, [_planted("clique", "features", n, replace(c, long_len=n)) for n in (6, 8, 10, 12, 14)] + orders),
        "W-06": (CLIQUE, [_planted("clique", "confident", m, replace(c, confident=m)) for m in (1, 3, 5, 7, 9)]),
        "W-07": ((*CLIQUE, "one-pass clique, prefilter"), [_planted("clique", "noise", n, replace(c, noise_features=n)) for n in (2, 4, 6, 8)] + [_noise(q) for q in (1, 2, 4)]),
        "W-08": (STAR, [_table("lay8", "eps", e, eps=e) for e in (150, 300, 450, 600)] + [_table("doc12", "eps", e, eps=e) for e in (25, 50, 100)]),
        "W-09": (CLIQUE, [_table("lay8", "eps", e, eps=e) for e in (150, 300, 450, 600)] + [_table("doc12", "eps", e, eps=e) for e in (25, 50, 100)]),
        "W-10": (CLIQUE, [_table("lay8", "theta", t, theta=t) for t in _THETAS] + [_table("emb10", "theta", t, eps=0.02, theta=t) for t in _THETAS]),
        "W-11": (("longest star", "longest clique"), [_table("lay8", "eps", 600), _table("emb10", "eps", 0.04)]),
        "W-12": (("one-pass clique", "both measures, all thresholds"), [_table("emb10", "eps", 0.02, eps=0.02)]),
        "W-13": (("one-pass star", "one-pass clique"), [_table("part6", "eps", 15), *(_example(n) for n in EXAMPLES)]),
        "W-14": (("one-pass star", "three-scan star"), [_table("emb10", "eps", 0.04), _table("doc12", "eps", 100)]),
        "W-15": (("one-pass star", "micro star", "sweep star"), [_table("svc5", "eps", 200), _table("part6", "eps", 15), _planted("skewed", "eps", 10, skewed)]),
        "W-16": (("stream windows", "batch windows"), [_table("svc5", "eps", 200)]),
        "W-17": (("one-pass star", "one-pass clique"), [_table("acct6", "eps", 100)]),
    }


def _levels(make: Callable[[LevelStats], DataFrame]) -> Callable[[], tuple[DataFrame, LevelStats]]:
    def run():
        stats = LevelStats()
        return make(stats), stats

    return run


def _windows(spark: SparkSession, sf_dir: str, e: Encoded, stream: bool) -> DataFrame:
    from .streaming import windows

    events = windows.replay(spark, sf_dir) if stream else maps.table(spark, sf_dir, "events").withColumn("ts", F.to_utc_timestamp(F.col("ts").cast("timestamp"), "UTC"))
    out = windows.window_masks(windows.as_points(events, e), "6 hours")
    return windows.drain(out, spark) if stream else out


def methods(spark: SparkSession, sf_dir: str, e: Encoded, c: Case) -> dict[str, Callable]:
    """Method -> a function that builds its result, or (result, level statistics)."""
    eps, t = c.eps, c.theta
    mined = lambda **k: clique.mine(e, eps, t, "confidence", **k)
    return {
        "one-pass star": lambda: star.rules(e, eps, t),
        "micro star": lambda: star.rules(e, eps, t, engine="micro"),
        "sweep star": lambda: star.rules(e, eps, t, engine="sweep"),
        "three-scan star": lambda: star.rules(e, eps, t, mode="partitioned"),
        "level-wise star": _levels(lambda s: star.as_rules(baselines.levelwise_star(e, eps, t, stats=s, cap=CAP), e, t)),
        "one-pass clique": lambda: mined(prefilter="off"),
        "one-pass clique, prefilter": lambda: mined(prefilter="on"),
        "level-wise prevalent": _levels(lambda s: measures.catalog(baselines.levelwise_prevalent(e, eps, t, stats=s, cap=CAP), e)),
        "level-wise confident": _levels(lambda s: measures.catalog(baselines.levelwise_confident(e, eps, t, stats=s, cap=CAP), e)),
        "both measures, all thresholds": lambda: measures.at_thresholds(clique.mine(e, eps, 0.0, prefilter="off"), list(_THETAS)),
        "longest star": lambda: star.rules(e, eps, t).orderBy(F.desc("k"), F.desc("confidence"), "lhs", "rhs").limit(1),
        "longest clique": lambda: mined(prefilter="off").orderBy(F.desc("k"), F.desc("confidence"), "pattern").limit(1),
        "stream windows": lambda: _windows(spark, sf_dir, e, True),
        "batch windows": lambda: _windows(spark, sf_dir, e, False),
    }


def run(spark: SparkSession, sf_dir: str, workload: str, *, methods_: list[str] | None = None, repeats: int = 3, only: Callable[[Case], bool] = lambda c: True) -> DataFrame:
    """Runs a workload: the median seconds of each method after one warm-up, and what it cost."""
    wanted, settings = cases()[workload]
    rows = []
    for c in filter(only, settings):
        e = encode(c.points(spark, sf_dir))
        e = Encoded(e.points.persist(), e.features, e.totals)
        try:
            n = e.points.count()
            tests = metrics.distance_work(e, c.eps).where("engine = 'pairs'").first()["tests"] if c.eps > 0 else None
            for name in methods_ or wanted:
                times, stats, capped, patterns = [], None, False, None
                try:
                    for _ in range(repeats + (repeats > 1)):
                        t = time.perf_counter()
                        made = methods(spark, sf_dir, e, c)[name]()
                        df, stats = made if isinstance(made, tuple) else (made, None)
                        force(df)
                        times.append(time.perf_counter() - t)
                    patterns = df.count()
                except baselines.Capped:
                    capped = True
                seconds = statistics.median(times[1:] or times) if times else None
                rows.append((workload, name, c.map, c.varied, float(c.value), n, e.n, float(c.eps), float(c.theta), seconds,
                             sum(stats.candidates.values()) if stats else None, sum(stats.instances.values()) if stats else None, tests, patterns, capped))
        finally:
            e.points.unpersist()
    return spark.createDataFrame(rows, SCHEMA)


#: What a workload's query returns: a row for each setting and method.
COLUMNS = "map string, varied string, value double, method string, n_points long, n_features int, eps double, theta double, patterns long"


def pattern_counts(spark: SparkSession, sf_dir: str, workload: str, *, planted: bool = False, skip: tuple[str, ...] = ()) -> DataFrame:
    """How many patterns each method finds in each setting on the tables (or on planted maps): what doesn't vary."""
    wanted, settings = cases()[workload]
    rows = []
    for c in settings:
        if planted != (c.sql is None):
            continue
        e = encode(c.points(spark, sf_dir))
        e = Encoded(e.points.persist(), e.features, e.totals)
        try:
            for name in wanted:
                if name not in skip:
                    made = methods(spark, sf_dir, e, c)[name]()
                    found = (made[0] if isinstance(made, tuple) else made)
                    n = found.first()["k"] if name.startswith("longest") else found.count()
                    rows.append((c.map, c.varied, float(c.value), name, sum(e.totals), e.n, float(c.eps), float(c.theta), n))
        finally:
            e.points.unpersist()
    return spark.createDataFrame(rows, COLUMNS)


def _case_sql(c: Case, names: tuple[str, ...]) -> str:
    from . import oracle

    if c.sql not in maps.SQL:
        maps.SQL[c.sql] = "SELECT * FROM (VALUES " + ", ".join(f"({i}, '{f}', CAST({x} AS BIGINT), CAST({y} AS BIGINT))" for i, (f, x, y) in enumerate(EXAMPLES[c.sql], 1)) + ") AS t(oid, feature, x, y)"
    stars = f"SELECT count(*) FROM sub JOIN f USING (fid) WHERE support / total >= {c.theta}"
    longest = f"SELECT CAST(max(bit_count(sub.mask)) AS BIGINT) FROM sub JOIN f USING (fid) WHERE support / total >= {c.theta}"
    cliques = lambda what, m: f"SELECT {what} FROM cat WHERE {m} >= {c.theta}"
    many = f"SELECT count(*) FROM (SELECT DISTINCT t, m, k FROM (SELECT unnest({list(_THETAS)}) AS t), (SELECT 'p' AS m, k, prevalence AS v FROM cat UNION ALL SELECT 'c', k, confidence FROM cat) WHERE v >= t)"
    of = {
        "level-wise prevalent": cliques("count(*)", "prevalence"), "longest star": longest, "longest clique": cliques("CAST(max(k) AS BIGINT)", "confidence"),
        "both measures, all thresholds": many,
    }
    count = lambda m: of.get(m) or (stars if "star" in m else cliques("count(*)", "confidence"))
    needs = ([f"{oracle.SETS}, {oracle.SUBSETS}"] if any("star" in m for m in names) else []) + ([oracle.CLIQUES] if any("star" not in m for m in names) else [])
    rows = ", ".join(f"('{m}', ({count(m)}))" for m in names)
    return f"""SELECT * FROM (WITH RECURSIVE {oracle.base(c.sql, c.eps)}, {', '.join(needs)}
SELECT '{c.map}' AS map, '{c.varied}' AS varied, CAST({c.value} AS DOUBLE) AS value, method, (SELECT count(*) FROM p) AS n_points, (SELECT CAST(count(*) AS INTEGER) FROM f) AS n_features,
  CAST({float(c.eps)!r} AS DOUBLE) AS eps, CAST({c.theta} AS DOUBLE) AS theta, CAST(patterns AS BIGINT) AS patterns FROM (VALUES {rows}) AS v(method, patterns))"""


def counts_sql(workload: str) -> str:
    """The same for the settings on the tables, in SQL."""
    wanted, settings = cases()[workload]
    return "\nUNION ALL ".join(_case_sql(c, wanted) for c in settings if c.sql)
