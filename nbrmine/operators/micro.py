"""Micro-cells: features that are certainly or possibly near, without a distance.

Micro-cells have a side of eps / sqrt(2), so two objects in one are neighbours, and no neighbour lies beyond two
rings. Only centres with a possible feature go into the join, and only for these features.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.bits import bit, without
from ..model import Encoded
from . import grid
from .predicates import Within


def classify(enc: Encoded, eps: float) -> DataFrame:
    """Points with sure_mask (features in the own micro-cell) and maybe_mask (others within two rings)."""
    if eps <= 0:
        raise ValueError("micro-cells need a positive distance")
    spec = grid.GridSpec(eps / 2**0.5 * (1 - grid.PAD))
    placed = enc.points.withColumns({"mx": spec.cell(F.col("x")), "my": spec.cell(F.col("y"))})
    cells = placed.groupBy("mx", "my").agg(F.bit_or(bit(F.col("fid"))).alias("m"))
    around = cells.withColumn("dx", F.explode(F.sequence(F.lit(-2), F.lit(2)))).withColumn("dy", F.explode(F.sequence(F.lit(-2), F.lit(2))))
    rings = around.groupBy((F.col("mx") + F.col("dx")).alias("mx"), (F.col("my") + F.col("dy")).alias("my")).agg(
        F.bit_or("m").alias("ring"), F.bit_or(F.when((F.col("dx") == 0) & (F.col("dy") == 0), F.col("m")).otherwise(F.lit(0).cast("long"))).alias("own")
    ).where("own <> 0")
    joined = placed.join(rings, ["mx", "my"])
    sure = without(F.col("own"), bit(F.col("fid")))
    maybe = without(F.col("ring"), F.col("own").bitwiseOR(bit(F.col("fid"))))
    return joined.select("oid", "fid", "x", "y", sure.alias("sure_mask"), maybe.alias("maybe_mask"))


def center_sets(enc: Encoded, eps: float, plan: grid.Layout) -> DataFrame:
    if eps <= 0:
        from .star import _by_pairs

        return _by_pairs(enc, eps, plan)
    seen = grid.home(classify(enc, eps), plan.spec)
    decided = seen.where("maybe_mask = 0").select("oid", "fid", F.col("sure_mask").alias("mask"), "cx", "cy")
    a = seen.where("maybe_mask <> 0").select("cx", "cy", *(F.col(c).alias(f"a_{c}") for c in ("oid", "fid", "x", "y")), "sure_mask", "maybe_mask")
    b = grid.hash_points(enc.points, plan.spec, eps).select("cx", "cy", *(F.col(c).alias(f"b_{c}") for c in ("fid", "x", "y")))
    a, b = plan.centres(a, "a_oid", "a_fid"), plan.neighbours(b)
    open_ = F.call_function("getbit", F.col("maybe_mask"), F.col("b_fid")) == 1
    on = reduce(lambda p, q: p & q, (a[c] == b[c] for c in plan.keys))
    met = a.join(b, on & open_ & Within(eps).condition("a_", "b_"), "left")
    found = F.coalesce(F.bit_or(bit(F.col("b_fid"))), F.lit(0).cast("long"))
    joined = met.groupBy(*(a[c] for c in plan.keys), F.col("a_oid").alias("oid"), F.col("a_fid").alias("fid"), "sure_mask").agg(found.alias("found"))
    return decided.unionByName(joined.select("oid", "fid", F.col("sure_mask").bitwiseOR(F.col("found")).alias("mask"), "cx", "cy"))
