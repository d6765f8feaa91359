"""Rules from participation ratios and between patterns."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.bits import members, submasks, without
from ..functions.cut import cut
from ..model import Encoded, check_threshold
from .clique import instances


def from_participation(part: DataFrame, enc: Encoded, min_conf: float) -> DataFrame:
    """An object of feature lhs takes part in the pattern: confidence is its ratio."""
    check_threshold(min_conf)
    out = part.where(F.col("pr") >= F.lit(min_conf))
    return out.select(
        enc.name_of(F.col("fid")).alias("lhs"), enc.pattern_of(F.col("mask")).alias("rhs"), F.lit("object").alias("kind"),
        F.col("hits").alias("support"), F.col("total").alias("base"), F.col("pr").alias("confidence"),
    )


def between_patterns(enc: Encoded, eps: float, cat: DataFrame, min_prev: float, min_conf: float, *, max_len: int | None = None) -> DataFrame:
    """P1 -> P2 for disjoint patterns whose union is prevalent: the share of P1's instances that extend to the union.

    P1 may be a single feature; unions have any length, or at most ``max_len`` features. The parts of a prevalent
    pattern are prevalent, so the instances of all prevalent patterns are listed once, and one aggregate counts what
    they have in common with their parts.
    """
    check_threshold(min_prev)
    check_threshold(min_conf)
    good = cat.where(F.col("prevalence") >= F.lit(min_prev))
    if max_len is not None:
        good = good.where(F.col("k") <= max_len)
    rows = cut(instances(enc, eps, keep={r.mask for r in good.select("mask").collect()}), "instances")
    at = members(F.col("mask"), max(1, enc.n))
    part = F.filter(F.col("objects"), lambda _, i: F.call_function("getbit", F.col("s"), F.get(at, i)) == 1)
    parts = rows.select("mask", "objects", F.explode(submasks(F.col("mask"), max(1, enc.n))).alias("s")).where("s <> mask")
    support = parts.select("mask", "s", part.alias("o")).distinct().groupBy("mask", "s").agg(F.count(F.lit(1)).alias("support"))
    singles = enc.points.sparkSession.createDataFrame([(1 << f, t) for f, t in enumerate(enc.totals)], "s long, base long")
    bases = rows.groupBy(F.col("mask").alias("s")).agg(F.count(F.lit(1)).alias("base")).unionByName(singles)
    out = support.join(bases, "s").select(
        enc.pattern_of(F.col("s")).alias("lhs"), enc.pattern_of(without(F.col("mask"), F.col("s"))).alias("rhs"), F.lit("pattern").alias("kind"),
        "support", "base", (F.col("support") / F.col("base")).alias("confidence"),
    )
    return out.where(F.col("confidence") >= F.lit(min_conf))
