"""Participation ratios, prevalence and confidence of patterns."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.bits import members
from ..model import Encoded, check_threshold


def participation(center_masks: DataFrame, enc: Encoded) -> DataFrame:
    """(mask, k, fid, hits, total, pr): ``center_masks`` has each (object, pattern) once."""
    hits = center_masks.groupBy("mask", "fid").agg(F.count(F.lit(1)).alias("hits"))
    return with_ratio(hits, enc)


def with_ratio(hits: DataFrame, enc: Encoded) -> DataFrame:
    total = enc.total_of(F.col("fid"))
    return hits.select("mask", F.bit_count("mask").cast("int").alias("k"), "fid", "hits", total.alias("total"), (F.col("hits") / total).alias("pr"))


def catalog(part: DataFrame, enc: Encoded) -> DataFrame:
    """(mask, pattern, k, prevalence, confidence, best_feature): the least and the greatest ratio of each pattern."""
    best = F.max_by(F.col("fid"), F.struct("pr", -F.col("fid")))
    out = part.groupBy("mask", "k").agg(F.min("pr").alias("prevalence"), F.max("pr").alias("confidence"), best.alias("best"))
    return out.select("mask", enc.pattern_of(F.col("mask")).alias("pattern"), "k", "prevalence", "confidence", enc.name_of(F.col("best")).alias("best_feature"))


MEASURES = ("prevalence", "confidence")


def select(cat: DataFrame, theta: float, measure: str) -> DataFrame:
    check_threshold(theta)
    if measure not in MEASURES:
        raise ValueError(f"measure must be one of {MEASURES}")
    return cat.where(F.col(measure) >= F.lit(theta))


def at_thresholds(cat: DataFrame, thetas: list[float], *, valid_from: float = 0.0) -> DataFrame:
    """(theta, measure, k, n_patterns) for many thresholds from one catalogue.

    A catalogue that was mined with pruning holds only for thresholds from ``valid_from`` on.
    """
    for t in thetas:
        check_threshold(t)
        if t < valid_from:
            raise ValueError(f"the catalogue is complete from {valid_from} on only")
    values = F.array(*(F.struct(F.lit(float(t)).alias("theta"), F.lit(m).alias("measure"), F.col(m).alias("value")) for t in thetas for m in MEASURES))
    rows = cat.select("k", F.explode(values).alias("v")).select("k", "v.theta", "v.measure", "v.value").where("value >= theta")
    return rows.groupBy("theta", "measure", "k").agg(F.count(F.lit(1)).alias("n_patterns"))


def labelled(part: DataFrame, enc: Encoded) -> DataFrame:
    """A participation table with labels: pattern, k, feature, hits, total, pr."""
    return part.select(enc.pattern_of(F.col("mask")).alias("pattern"), "k", enc.name_of(F.col("fid")).alias("feature"), "hits", "total", "pr")


def pair_matrix(part: DataFrame, enc: Encoded) -> DataFrame:
    """The prevalence of each pair as a matrix: a row and a column for each feature."""
    two = part.where("k = 2").groupBy("mask").agg(F.min("pr").alias("prevalence"))
    ends = F.transform(members(F.col("mask"), max(1, enc.n)), enc.name_of)
    both = two.select(F.explode(F.array(F.struct(ends[0].alias("row"), ends[1].alias("col")), F.struct(ends[1].alias("row"), ends[0].alias("col")))).alias("e"), "prevalence")
    return both.select("e.row", "e.col", "prevalence").groupBy("row").pivot("col", list(enc.features)).agg(F.max("prevalence"))


def maximal_patterns(cat: DataFrame) -> DataFrame:
    """Patterns of a catalogue that no other of it contains. A catalogue is small: at most one row for each mask."""
    other = F.broadcast(cat.select(F.col("mask").alias("m2")))
    return cat.join(other, (F.col("m2") != F.col("mask")) & (F.col("m2").bitwiseAND(F.col("mask")) == F.col("mask")), "left_anti")


def bitmap_participation(ends: DataFrame, enc: Encoded) -> DataFrame:
    """Participation from (mask, fid, oid) of pattern instances, with one bit for each object that takes part.

    Objects that occur in many instances set their bit again, so no list of distinct objects is made; ids should be
    dense, since a bitmap covers a range of ids.
    """
    bits = ends.groupBy("mask", "fid", F.bitmap_bucket_number("oid").alias("bucket")).agg(F.bitmap_count(F.bitmap_construct_agg(F.bitmap_bit_position("oid"))).alias("n"))
    return with_ratio(bits.groupBy("mask", "fid").agg(F.sum("n").alias("hits")), enc)
