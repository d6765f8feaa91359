"""Patterns as graphs: instances as multiway joins, ratios of variables, and restricted mining of other shapes."""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce
from itertools import combinations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.bits import members
from ..functions.cut import cut
from ..model import Encoded, check_threshold
from . import clique, neighbors
from .places import places, weighed
from .predicates import Predicate, Within


@dataclass(frozen=True)
class PatternGraph:
    """Variables (name, feature) and edges (u, v, predicate or None for the run's distance). It must be connected."""

    variables: tuple[tuple[str, str], ...]
    edges: tuple[tuple[str, str, Predicate | None], ...]

    def __post_init__(self):
        names = [n for n, _ in self.variables]
        if len(set(names)) != len(names) or len(names) < 2:
            raise ValueError("a pattern needs two or more variables with names of their own")
        if any(u == v or u not in names or v not in names for u, v, _ in self.edges):
            raise ValueError("an edge joins two variables of the pattern")
        reached, grew = {names[0]}, True
        while grew:
            grew = False
            for u, v, _ in self.edges:
                if (u in reached) != (v in reached):
                    reached |= {u, v}
                    grew = True
        if reached != set(names):
            raise ValueError("the pattern is not connected")

    @property
    def feature(self) -> dict[str, str]:
        return dict(self.variables)

    @classmethod
    def star(cls, center: str, others: list[str]) -> "PatternGraph":
        names = _names([center, *others])
        return cls(tuple(zip(names, [center, *others])), tuple((names[0], n, None) for n in names[1:]))

    @classmethod
    def clique(cls, features: list[str], names: list[str] | None = None) -> "PatternGraph":
        names = names or _names(features)
        return cls(tuple(zip(names, features)), tuple((u, v, None) for u, v in combinations(names, 2)))

    @classmethod
    def near_clique(cls, features: list[str], pendant: str, attach: str) -> "PatternGraph":
        """A clique with one more feature that is near one of its members."""
        names = _names([*features, pendant])
        return cls(tuple(zip(names, [*features, pendant])), (*((u, v, None) for u, v in combinations(names[:-1], 2)), (names[features.index(attach)], names[-1], None)))


def _names(features: list[str]) -> list[str]:
    return [f"v{i}" for i in range(len(features))]


def plan(graph: PatternGraph, weight: dict[tuple[str, str], int] | None = None) -> list[tuple[str, str, Predicate | None, bool]]:
    """The edges in join order, with whether each adds a variable: the least pair count first, then connected ones."""
    feature = graph.feature
    cost = lambda e: ((weight or {}).get(tuple(sorted((feature[e[0]], feature[e[1]]))), 0), e[0], e[1])
    rest, bound, out = sorted(graph.edges, key=cost), set(), []
    while rest:
        closing = [e for e in rest if e[0] in bound and e[1] in bound]
        open_ = [e for e in rest if not bound or e[0] in bound or e[1] in bound]
        e = (closing or open_)[0]
        out.append((*e, not {e[0], e[1]} <= bound))
        bound |= {e[0], e[1]}
        rest.remove(e)
    return out


def _edge_table(enc: Encoded, graph: PatternGraph, eps: float, cache: dict) -> dict:
    """Directed pairs under each predicate of the graph, once, of the graph's features only."""
    used = sorted({enc.features.index(f) for _, f in graph.variables})
    for _, _, p in graph.edges:
        rule = p or Within(eps)
        if rule not in cache:
            part = Encoded(enc.points.where(F.col("fid").isin(used)), enc.features, enc.totals)
            cache[rule] = cut(neighbors.pairs(part, predicate=rule, directed=True, same_feature=True), "edges")
    return cache


def instances(enc: Encoded, graph: PatternGraph, eps: float, *, weight: dict | None = None, cache: dict | None = None) -> DataFrame:
    """One row for each instance, a column of object ids for each variable. Variables hold different objects.

    Variables that are interchangeable (same feature, same edges but for each other) are ordered by id, so that each
    set of objects appears once.
    """
    tables = _edge_table(enc, graph, eps, cache if cache is not None else {})
    feature = {n: enc.features.index(f) for n, f in graph.variables}

    def side(u: str, v: str, p: Predicate | None) -> DataFrame:
        t = tables[p or Within(eps)]
        return t.where((F.col("a_fid") == feature[u]) & (F.col("b_fid") == feature[v])).select(F.col("a_oid").alias(u), F.col("b_oid").alias(v))

    rows, bound = None, []
    for u, v, p, adds in plan(graph, weight):
        e = side(u, v, p)
        if rows is None:
            rows, bound = e, [u, v]
            continue
        if not adds:
            rows = rows.join(e, [u, v], "left_semi")
            continue
        known, new = (u, v) if u in bound else (v, u)
        rows = rows.join(e, known)
        for other in bound:
            if feature[other] == feature[new]:
                rows = rows.where(F.col(other) != F.col(new))
        bound.append(new)
    for a, b in interchangeable(graph):
        rows = rows.where(F.col(a) < F.col(b))
    return rows.select(*(n for n, _ in graph.variables))


def interchangeable(graph: PatternGraph) -> list[tuple[str, str]]:
    """Pairs of variables with one feature and equal edges to all others, each variable in one chain."""
    feature = graph.feature
    around = {n: {(v if u == n else u, p) for u, v, p in graph.edges if n in (u, v)} for n, _ in graph.variables}
    directed = any(p is not None and not p.symmetric for _, _, p in graph.edges)
    out = []
    for a, b in combinations([n for n, _ in graph.variables], 2):
        if not directed and feature[a] == feature[b] and {e for e in around[a] if e[0] != b} == {e for e in around[b] if e[0] != a}:
            out.append((a, b))
    return out


def participation(enc: Encoded, graph: PatternGraph, eps: float, **how) -> DataFrame:
    """(variable, feature, hits, total, pr): the share of a feature's objects that occur as the variable.

    Where all variables have features of their own, instances are made of places, and each place counts all its objects.
    """
    apart = len({f for _, f in graph.variables}) == len(graph.variables) and how.get("cache") is None and set(enc.points.columns) == {"oid", "fid", "x", "y"}
    placed = places(enc) if apart else None
    rows = instances(placed or enc, graph, eps, **how)
    feature = {n: enc.features.index(f) for n, f in graph.variables}
    twins: dict[str, set[str]] = {}
    for a, b in interchangeable(graph):
        twins.setdefault(a, {a}).add(b)
        twins.setdefault(b, {b}).add(a)
    long = rows.select(F.explode(F.array(*(F.struct(F.lit(n).alias("variable"), F.col(m).alias("oid")) for n, _ in graph.variables for m in sorted(twins.get(n, {n}))))).alias("e"))
    if apart:
        fid = F.create_map(*(F.lit(v) for n, f in feature.items() for v in (n, f)))
        hits = weighed(long.select("e.variable", "e.oid").distinct().withColumn("fid", fid[F.col("variable")]), placed, ["variable"])
    else:
        hits = long.select("e.variable", "e.oid").groupBy("variable").agg(F.count_distinct("oid").alias("hits"))
    base = enc.points.sparkSession.createDataFrame([(n, f, enc.totals[feature[n]]) for n, f in graph.variables], "variable string, feature string, total long")
    out = base.join(hits, "variable", "left")
    filled = F.coalesce(F.col("hits"), F.lit(0).cast("long"))
    return out.select("variable", "feature", filled.alias("hits"), "total", (filled / F.col("total")).alias("pr"))


def mine_near_cliques(enc: Encoded, eps: float, theta: float, measure: str = "prevalence", *, attach: str = "any", max_len: int | None = None) -> DataFrame:
    """(pattern, pendant, attach, k, prevalence, confidence) of cliques with one feature hanging on a member.

    A pendant feature is near one member of the clique. ``attach``: "any" gives a pattern for each member, "one" the
    first label's only. Cliques are patterns of the map, of any length or of at most ``max_len`` features. All
    instances are listed once and joined with the pair table once; with prevalence, only those of prevalent cliques,
    since a pendant can only lower the ratios of the clique's members.
    """
    check_threshold(theta)
    keep = None
    if measure == "prevalence" or max_len is not None:
        cat = clique.mine(enc, eps, theta if measure == "prevalence" else 0.0, prefilter="off")
        keep = {r.mask for r in (cat.where(F.col("k") <= max_len) if max_len is not None else cat).select("mask").collect()}
    near = neighbors.pairs(enc, eps, directed=True).select("a_fid", "a_oid", "b_fid", "b_oid")
    inside = members(F.col("mask"), max(1, enc.n))
    rows = clique.instances(enc, eps, keep=keep).select("mask", "objects", F.posexplode("objects").alias("at", "a_oid"))
    if attach != "any":
        rows = rows.where("at = 0")
    met = rows.withColumn("a_fid", F.get(inside, F.col("at"))).join(near, ["a_fid", "a_oid"]).where(F.call_function("getbit", F.col("mask"), F.col("b_fid")) == 0)
    own = F.transform(F.col("objects"), lambda o, i: F.struct(F.get(inside, i).alias("f"), o.alias("o")))
    ends = F.explode(F.array_append(own, F.struct(F.col("b_fid").alias("f"), F.col("b_oid").alias("o")))).alias("e")
    used = met.select("mask", "a_fid", "b_fid", ends).select("mask", "a_fid", "b_fid", "e.f", "e.o").distinct()
    pr = used.groupBy("mask", "a_fid", "b_fid", "f").agg(F.count(F.lit(1)).alias("hits"))
    pr = pr.withColumn("pr", F.col("hits") / enc.total_of(F.col("f"))).groupBy("mask", "a_fid", "b_fid").agg(F.min("pr").alias("prevalence"), F.max("pr").alias("confidence"))
    out = pr.select(
        enc.pattern_of(F.col("mask")).alias("pattern"), enc.name_of(F.col("b_fid")).alias("pendant"), enc.name_of(F.col("a_fid")).alias("attach"),
        (F.bit_count("mask") + 1).cast("int").alias("k"), "prevalence", "confidence",
    )
    return out.where(F.col(measure) >= F.lit(theta))


#: Most graphs that an enumeration may give.
MAX_SHAPES = 10_000


def enumerate_shapes(features: list[str], family: str = "cliques", *, max_shapes: int = MAX_SHAPES):
    """Pattern graphs over all sets of two or more features: "stars", "cliques", "near_cliques" or "connected".

    The number of connected graphs is exponential; the generator fails beyond ``max_shapes``.
    """
    count = 0

    def one(graph):
        nonlocal count
        count += 1
        if count > max_shapes:
            raise ValueError(f"more than {max_shapes} shapes")
        return graph

    for k in range(2, len(features) + 1):
        for chosen in combinations(sorted(features), k):
            chosen = list(chosen)
            if family == "cliques":
                yield one(PatternGraph.clique(chosen))
            elif family == "stars":
                for c in chosen:
                    yield one(PatternGraph.star(c, [f for f in chosen if f != c]))
            elif family == "near_cliques":
                for p in chosen if k > 2 else ():
                    inside = [f for f in chosen if f != p]
                    for a in inside:
                        yield one(PatternGraph.near_clique(inside, p, a))
            elif family == "connected":
                names = _names(chosen)
                possible = list(combinations(names, 2))
                for size in range(k - 1, len(possible) + 1):
                    for edges in combinations(possible, size):
                        try:
                            yield one(PatternGraph(tuple(zip(names, chosen)), tuple((u, v, None) for u, v in edges)))
                        except ValueError as e:
                            if "connected" not in str(e):
                                raise
            else:
                raise ValueError(f"unknown family {family}")


def full_reduction(enc: Encoded, graph: PatternGraph, eps: float) -> DataFrame:
    """(variable, oid) of all objects in some instance of a tree with distinct labels, by semi-joins alone."""
    feature = graph.feature
    if len(set(feature.values())) < len(feature) or len(graph.edges) != len(feature) - 1:
        raise ValueError("only trees with distinct labels reduce by semi-joins")
    near = cut(neighbors.pairs(enc, eps, directed=True), "edges")
    fid = {n: enc.features.index(f) for n, f in graph.variables}
    alive = {n: enc.points.where(F.col("fid") == fid[n]).select("oid") for n in fid}
    root, order, seen = graph.variables[0][0], [], {graph.variables[0][0]}
    while len(order) < len(graph.edges):
        for u, v, _ in graph.edges:
            for a, b in ((u, v), (v, u)):
                if a in seen and b not in seen:
                    seen.add(b)
                    order.append((a, b))

    def keep(a: str, b: str):
        e = near.where((F.col("a_fid") == fid[a]) & (F.col("b_fid") == fid[b])).join(alive[b].select(F.col("oid").alias("b_oid")), "b_oid", "left_semi")
        alive[a] = cut(alive[a].join(e.select(F.col("a_oid").alias("oid")), "oid", "left_semi"), "alive")

    for a, b in reversed(order):
        keep(a, b)
    for a, b in order:
        keep(b, a)
    return reduce(DataFrame.unionByName, (alive[n].select(F.lit(n).alias("variable"), "oid") for n in fid))
