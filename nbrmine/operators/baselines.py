"""The methods that the one-pass miners are compared with; all are exact but the exclusive variant."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field
from functools import reduce

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.bits import bit
from ..functions.cut import cut
from ..model import Encoded, check_distance, check_threshold
from . import candidates, grid, itemsets, measures, neighbors
from .places import places


@dataclass
class LevelStats:
    """What each level of a run cost: k -> candidates, k -> instances."""

    candidates: dict[int, int] = field(default_factory=dict)
    instances: dict[int, int] = field(default_factory=dict)
    capped: bool = False


class Capped(RuntimeError):
    """A run had more instances than its cap."""


def transactional(enc: Encoded, center: str, eps: float, min_conf: float, *, miner: str = "apriori") -> DataFrame:
    """Rules of one reference feature: a spatial query for each of its objects, then an itemset miner."""
    check_threshold(min_conf)
    f = enc.features.index(center)
    spec = grid.choose_side(enc.points, eps)
    a, b = neighbors._sides(enc.points.where(F.col("fid") != f), spec, eps, enc.points.where(F.col("fid") == f))
    near = a.join(b, ["cx", "cy"]).where(neighbors.Within(eps).condition("a_", "b_"))
    sets = near.groupBy(F.col("a_oid").alias("oid")).agg(F.collect_set("b_fid").alias("items"))
    mask = F.aggregate("items", F.lit(0).cast("long"), lambda m, i: m.bitwiseOR(bit(i)))
    table = sets.select("oid", F.lit(f).alias("fid"), mask.alias("mask"))
    mined = {"apriori": itemsets.apriori, "fpgrowth": itemsets.fpgrowth}[miner](table, enc, min_conf)
    from .star import as_rules

    return as_rules(mined.where(F.col("fid") == f), enc, min_conf)


def pair_instances(enc: Encoded, eps: float, *, per_pair: bool = False) -> DataFrame:
    """Instances of all pairs; ``per_pair`` issues one binary join for each pair of features."""
    if not per_pair:
        return neighbors.pairs(enc, eps)
    spec = grid.choose_side(enc.points, eps)
    parts = []
    for f in range(enc.n):
        for g in range(f + 1, enc.n):
            a, b = neighbors._sides(enc.points.where(F.col("fid") == g), spec, eps, enc.points.where(F.col("fid") == f))
            parts.append(a.join(b, ["cx", "cy"]).where(neighbors.Within(eps).condition("a_", "b_")).select("a_oid", "a_fid", "b_oid", "b_fid"))
    return reduce(DataFrame.unionByName, parts)


def _checked(df: DataFrame, k: int, stats: LevelStats, cap: int | None, each=None) -> int:
    n = df.count() if each is None else int(df.agg(F.sum(each)).first()[0] or 0)
    stats.instances[k] = n
    if cap is not None and n > cap:
        stats.capped = True
        raise Capped(f"{n} instances of length {k}")
    return n


def levelwise_star(enc: Encoded, eps: float, theta: float, *, keep: str = "tids", stats: LevelStats | None = None, cap: int | None = None) -> DataFrame:
    """(fid, mask, support) by levels: pairs from joins, then joins of the parts' centre lists or instance lists.

    A centre stands for all objects of its feature at its place. Its instances with a set of features are all choices
    of one neighbour of each, so an instance list holds these neighbours by feature and is never multiplied out.
    """
    check_threshold(theta)
    if keep not in ("tids", "instances"):
        raise ValueError("keep must be tids or instances")
    stats = stats if stats is not None else LevelStats()
    spark = enc.points.sparkSession
    placed = places(enc)
    near = neighbors.mirrored(neighbors.pairs(placed, eps))
    weight = lambda side, w: placed.points.select(F.col("fid").alias(f"{side}_fid"), F.col("oid").alias(f"{side}_oid"), F.col("w").alias(w))
    mask = bit(F.col("b_fid")).alias("mask")
    if keep == "tids":
        level = near.select("a_fid", "a_oid", mask).distinct()
        each = F.col("w")
    else:
        level = near.join(weight("b", "b_w"), ["b_fid", "b_oid"]).groupBy("a_fid", "a_oid", mask).agg(F.array(F.collect_list("b_oid")).alias("objects"), F.array(F.sum("b_w").cast("double")).alias("sizes"))
        each = F.col("w") * F.aggregate("sizes", F.lit(1.0), lambda p, s: p * s)
    level = level.join(weight("a", "w"), ["a_fid", "a_oid"]).withColumnsRenamed({"a_fid": "fid", "a_oid": "oid"})
    level = cut(level)
    found: list[tuple[int, int, int]] = []
    k = 1
    stats.candidates[2] = enc.n * (enc.n - 1)
    while True:
        _checked(level, k + 1, stats, cap, each)
        rows = level.groupBy("fid", "mask").agg(F.sum("w").alias("support")).collect()
        good = [(r.fid, r.mask, r.support) for r in rows if r.support / enc.totals[r.fid] >= theta]
        if not good:
            break
        found += good
        by: dict[int, set[int]] = {}
        for f, m, _ in good:
            by.setdefault(f, set()).add(m)
        wanted = [(f, *c) for f, masks in by.items() for c in candidates.antitone(masks)]
        stats.candidates[k + 2] = len(wanted)
        if not wanted:
            break
        c = F.broadcast(spark.createDataFrame(wanted, "fid int, c long, a long, b long"))
        left = level.join(c.select("fid", "c", F.col("a").alias("mask"), "b"), ["fid", "mask"]).drop("mask")
        right = level.withColumnRenamed("mask", "b").drop("w").withColumnsRenamed({"objects": "others", "sizes": "more"})
        joined = left.join(right, ["fid", "oid", "b"])
        last = lambda old, new: F.concat(old, F.slice(new, k, 1)).alias(old)  # noqa: E731  the parts differ in their last feature
        lists = (last("objects", "others"), last("sizes", "more")) if keep == "instances" else ()
        joined = joined.select("fid", "oid", "w", F.col("c").alias("mask"), *lists)
        level = cut(joined)
        k += 1
    return spark.createDataFrame(found, "fid int, mask long, support long")


def _levelwise_clique(enc: Encoded, eps: float, theta: float, measure: str, next_level: Callable, stats: LevelStats | None, cap: int | None) -> DataFrame:
    """All patterns of a length are one table (mask, objects by feature), so a level is one join, whatever its width."""
    check_threshold(theta)
    stats = stats if stats is not None else LevelStats()
    spark = enc.points.sparkSession
    pairs = cut(neighbors.pairs(enc, eps), "pairs")
    level = pairs.select(bit(F.col("a_fid")).bitwiseOR(bit(F.col("b_fid"))).alias("mask"), F.array("a_oid", "b_oid").alias("objects"))
    stats.candidates[2] = enc.n * (enc.n - 1) // 2
    found: list[tuple[int, int, int]] = []
    k = 2
    while True:
        _checked(level, k, stats, cap)
        ends = level.select("mask", F.posexplode("objects").alias("at", "oid")).groupBy("mask", "at").agg(F.count_distinct("oid").alias("hits")).collect()
        ratios: dict[int, list[tuple[int, int]]] = {}
        for r in ends:
            ratios.setdefault(r.mask, []).append(([i for i in range(enc.n) if r.mask >> i & 1][r["at"]], r.hits))
        worth = min if measure == "prevalence" else max
        good = {m for m, hits in ratios.items() if worth(h / enc.totals[f] for f, h in hits) >= theta}
        found += [(m, f, h) for m in good for f, h in ratios[m]]
        rows = []
        for c, a, b in next_level(good):
            place = lambda m, part: (m & (part - 1)).bit_count()  # noqa: E731  where a feature's object stands
            x, y = a & ~b, b & ~a
            lo, hi = (x, y) if x < y else (y, x)
            rows.append((c, a, b, place(a, x), place(b, y), lo.bit_length() - 1, hi.bit_length() - 1, place(c, lo), place(c, hi), x < y))
        stats.candidates[k + 1] = len(rows)
        if not rows:
            break
        wanted = F.broadcast(spark.createDataFrame(rows, "c long, a long, b long, at_a int, at_b int, f_lo int, f_hi int, to_lo int, to_hi int, a_first boolean"))
        rest = lambda at: F.concat(F.slice("objects", 1, F.col(at)), F.slice("objects", F.col(at) + 2, k))
        left = level.join(wanted, F.col("mask") == F.col("a")).select("c", rest("at_a").alias("key"), F.get("objects", F.col("at_a")).alias("xa"), "f_lo", "f_hi", "to_lo", "to_hi", "a_first")
        right = level.join(wanted, F.col("mask") == F.col("b")).select(F.col("c").alias("c2"), rest("at_b").alias("key2"), F.get("objects", F.col("at_b")).alias("xb"))
        met = left.join(right, (F.col("c") == F.col("c2")) & (F.col("key") == F.col("key2")))
        met = met.withColumns({"lo": F.when(F.col("a_first"), F.col("xa")).otherwise(F.col("xb")), "hi": F.when(F.col("a_first"), F.col("xb")).otherwise(F.col("xa"))})
        met = met.join(pairs, (F.col("f_lo") == F.col("a_fid")) & (F.col("f_hi") == F.col("b_fid")) & (F.col("lo") == F.col("a_oid")) & (F.col("hi") == F.col("b_oid")), "left_semi")
        objects = F.array_insert(F.array_insert("key", F.col("to_lo") + 1, F.col("lo")), F.col("to_hi") + 1, F.col("hi"))
        level = cut(met.select(F.col("c").alias("mask"), objects.alias("objects")), f"k{k + 1}")
        k += 1
    part = spark.createDataFrame(found, "mask long, fid int, hits long")
    return measures.with_ratio(part, enc)


def _levelwise_stored(enc: Encoded, eps: float, theta: float, measure: str, next_level: Callable, stats: LevelStats | None) -> DataFrame:
    """The same levels and candidates without tables of instances: one pass stores the centres' maximal sets, and each
    level counts its candidates in them. Instances grow with the product of the objects around a place, these don't."""
    from . import clique

    check_threshold(theta)
    stats = stats if stats is not None else LevelStats()
    spark = enc.points.sparkSession
    lists = cut(clique.place_sets(enc, eps), "sets")
    wanted = [1 << f | 1 << g for f in range(enc.n) for g in range(f + 1, enc.n)]
    worth = min if measure == "prevalence" else max
    found: list[tuple[int, int, int]] = []
    k = 2
    while wanted:
        stats.candidates[k] = len(wanted)
        c = F.broadcast(spark.createDataFrame([(m,) for m in wanted], "mask long"))
        own = F.col("mask").bitwiseAND(bit(F.col("fid"))) != 0
        met = lists.join(c, own & F.exists("masks", lambda m: m.bitwiseAND(F.col("mask")) == F.col("mask")))
        ratios: dict[int, list[tuple[int, int]]] = {}
        for r in met.groupBy("mask", "fid").agg(F.sum("n").alias("hits")).collect():
            ratios.setdefault(r.mask, []).append((r.fid, r.hits))
        good = {m for m, hits in ratios.items() if worth(h / enc.totals[f] for f, h in hits) >= theta}
        found += [(m, f, h) for m in good for f, h in ratios[m]]
        wanted = [m for m, _, _ in next_level(good)]
        k += 1
    return measures.with_ratio(spark.createDataFrame(found, "mask long, fid int, hits long"), enc)


def _levelwise(enc, eps, theta, measure, next_level, stats, cap, keep):
    if keep == "centres":
        return _levelwise_stored(enc, eps, theta, measure, next_level, stats)
    if keep != "instances":
        raise ValueError("keep must be instances or centres")
    return _levelwise_clique(enc, eps, theta, measure, next_level, stats, cap)


def levelwise_prevalent(enc: Encoded, eps: float, theta: float, *, keep: str = "instances", stats: LevelStats | None = None, cap: int | None = None) -> DataFrame:
    """Participation of prevalent cliques by levels: prevalence falls with every feature added. ``keep``: what is stored."""
    return _levelwise(enc, eps, theta, "prevalence", candidates.antitone, stats, cap, keep)


def levelwise_confident(enc: Encoded, eps: float, theta: float, *, keep: str = "instances", stats: LevelStats | None = None, cap: int | None = None) -> DataFrame:
    """Participation of confident cliques by levels; pair instances stay unpruned for the last distance check."""
    return _levelwise(enc, eps, theta, "confidence", candidates.weakly_antitone, stats, cap, keep)


def instances_by_joins(enc: Encoded, eps: float, spec: grid.GridSpec) -> DataFrame:
    """(oid, fid, mask) of every clique, by joining instances with the pair table until none grows."""
    pairs = cut(neighbors.pairs(enc, eps, spec=spec), "pairs")
    obj = lambda f, o: F.struct(F.col(f).alias("f"), F.col(o).alias("o"))
    level = pairs.select(F.array(obj("a_fid", "a_oid"), obj("b_fid", "b_oid")).alias("objects"))
    marks = []
    for k in range(2, enc.n + 1):
        mask = F.aggregate("objects", F.lit(0).cast("long"), lambda m, s: m.bitwiseOR(bit(s["f"])))
        marks.append(cut(level.select(mask.alias("mask"), F.explode("objects").alias("s")).select(F.col("s.o").alias("oid"), F.col("s.f").alias("fid"), "mask").distinct(), "marks"))
        if k == enc.n or level.limit(1).count() == 0:
            break
        last = F.element_at("objects", -1)
        grown = level.withColumn("lf", last["f"]).withColumn("lo", last["o"]).join(pairs, (F.col("lf") == F.col("a_fid")) & (F.col("lo") == F.col("a_oid")))
        grown = grown.select("objects", obj("b_fid", "b_oid").alias("new"))
        for i in range(k - 1):
            e = pairs.select(F.col("a_fid").alias("ef"), F.col("a_oid").alias("eo"), F.col("b_fid").alias("gf"), F.col("b_oid").alias("go"))
            at = F.col("objects")[i]
            grown = grown.join(e, (at["f"] == F.col("ef")) & (at["o"] == F.col("eo")) & (F.col("new.f") == F.col("gf")) & (F.col("new.o") == F.col("go")), "left_semi")
        level = cut(grown.select(F.concat("objects", F.array("new")).alias("objects")), f"k{k + 1}")
    return reduce(DataFrame.unionByName, marks)


#: Side of the first round's cells in distances, and how many times wider they are in each further round.
FIRST_SIDE, WIDER = 8.0, 4.0


def _passed(batches, names: list[str]):
    """A greedy pass over the instances of each cell, which come sorted; only the objects are held, not the instances.

    Yields those that are taken, and those that stay open: an earlier one, which shares an object with them, is open or
    in another cell.
    """
    from .star import runs_of_keys

    used: list[set[int]] = []
    unsure: list[set[int]] = []
    for key, part in runs_of_keys(batches, 2):
        if key is not None:
            used, unsure = [set() for _ in names], [set() for _ in names]
        at, taken = [], []
        for i, (*ids, blocked) in enumerate(zip(*(part.column(c).to_pylist() for c in (*names, "blocked")))):
            if any(o in u for o, u in zip(ids, used)):
                continue
            take = not blocked and not any(o in u for o, u in zip(ids, unsure))
            for o, u in zip(ids, used if take else unsure):
                u.add(o)
            at.append(i)
            taken.append(take)
        if at:
            part = pa.Table.from_batches([part]).select([*names, "x", "y"]).take(pa.array(at)).combine_chunks()
            yield from part.append_column("taken", pa.array(taken)).to_batches()


def exclusive_instances(enc: Encoded, eps: float, pattern: list[str], *, order: str = "asc") -> DataFrame:
    """(objects): a greedy choice of a pattern's instances in which no object occurs twice; it undercounts.

    Instances are ranked by their object ids (or by them descending), and the choice is that of one pass in this order.
    Each round makes the pass in all cells of a grid at once, as far as it is certain there: an instance waits if an earlier
    one that shares an object with it waits or is in another cell. Cells grow with every round; few instances wait, and none
    in the round whose cell holds all of them, so the rounds grow with the logarithm of the map's extent alone.
    """
    fids = sorted(enc.features.index(f) for f in pattern)
    some = Encoded(enc.points.where(F.col("fid").isin(fids)), enc.features, enc.totals)
    pairs = neighbors.pairs(some, eps, coordinates=True)
    pairs = cut(pairs, "pairs") if len(fids) > 2 else pairs
    edge = lambda f, g, *more: pairs.where((F.col("a_fid") == f) & (F.col("b_fid") == g)).select(F.col("a_oid").alias(f"o{f}"), F.col("b_oid").alias(f"o{g}"), *more)
    rows = edge(fids[0], fids[1], F.col("a_x").alias("x"), F.col("a_y").alias("y"))
    for i in range(2, len(fids)):
        rows = rows.join(edge(fids[0], fids[i]), [f"o{fids[0]}"])
        for j in range(1, i):
            rows = rows.join(edge(fids[j], fids[i]), [f"o{fids[j]}", f"o{fids[i]}"], "left_semi")
    names = [f"o{f}" for f in fids]
    rank = F.array(*(F.col(c) * (1 if order == "asc" else -1) for c in names))
    by = [F.asc(c) if order == "asc" else F.desc(c) for c in names]
    kinds = dict(rows.dtypes)
    out = ", ".join(f"{c} {kinds[c]}" for c in (*names, "x", "y")) + ", taken boolean"
    left, taken = cut(rows.select(*names, "x", "y"), "left"), None
    spec = grid.GridSpec(FIRST_SIDE * eps or 1.0)
    low = left.agg(F.min("x").alias("x"), F.min("y").alias("y")).first()
    while left.limit(1).count():
        here = left.withColumns({f"c{c}": spec.cell(F.col(c) - F.lit(low[c])) for c in "xy"}).withColumn("rank", rank)
        blocked = F.lit(False)
        for c in names[1:]:  # the first object's instances are all in its cell
            cells = here.groupBy(c, "cx", "cy").agg(F.min("rank").alias("m"))
            cells = cells.groupBy(c).agg(F.collect_list(F.struct("m", "cx", "cy")).alias(f"in_{c}")).where(F.size(f"in_{c}") > 1)
            here = here.join(cells, c, "left")
            blocked = blocked | F.coalesce(F.exists(f"in_{c}", lambda s: ((s["cx"] != F.col("cx")) | (s["cy"] != F.col("cy"))) & (s["m"] < F.col("rank"))), F.lit(False))
        here = here.select("cx", "cy", *names, "x", "y", blocked.alias("blocked"))
        passed = cut(grid.Layout(spec).sorted_cells(here, *by).mapInArrow(lambda batches: _passed(batches, names), out), "passed")
        won, left = passed.where("taken").select(*names), passed.where("not taken").drop("taken")
        taken = won if taken is None else taken.unionByName(won)
        for c in names:
            left = left.join(won.select(c), c, "left_anti")
        left, spec = cut(left, "left"), grid.GridSpec(WIDER * spec.side)
    return taken if taken is not None else left.select(*names)


def exclusive_participation(enc: Encoded, eps: float, pattern: list[str], *, order: str = "asc") -> DataFrame:
    """(feature, hits, total, pr) of the exclusive instances."""
    rows = exclusive_instances(enc, eps, pattern, order=order)
    ends = rows.select(F.explode(F.array(*(F.struct(F.lit(int(c[1:])).alias("fid"), F.col(c).alias("oid")) for c in rows.columns))).alias("e")).select("e.fid", "e.oid")
    hits = ends.groupBy("fid").agg(F.count_distinct("oid").alias("hits"))
    total = enc.total_of(F.col("fid"))
    return hits.select(enc.name_of(F.col("fid")).alias("feature"), "hits", total.alias("total"), (F.col("hits") / total).alias("pr"))


BRUTE_ROWS = 2_000


def brute(enc: Encoded, eps: float) -> DataFrame:
    """All directed neighbour pairs by comparing all rows; for small fixtures only."""
    check_distance(eps)
    if enc.points.limit(BRUTE_ROWS + 1).count() > BRUTE_ROWS:
        raise ValueError(f"brute force is for at most {BRUTE_ROWS} points")
    a = enc.points.select(*(F.col(c).alias(f"a_{c}") for c in enc.points.columns))
    b = enc.points.select(*(F.col(c).alias(f"b_{c}") for c in enc.points.columns))
    return a.crossJoin(b).where((F.col("a_fid") != F.col("b_fid")) & neighbors.Within(eps).condition("a_", "b_")).select("a_oid", "a_fid", "b_oid", "b_fid")
