"""Objects of one feature at one place count as one with a weight, and so do all objects at one place.

What is near an object depends on its place alone, so copies are compared once, however many there are. Totals and
ratios stay those of the objects.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.bits import bit
from ..functions.cut import cut
from ..model import Encoded


def places(enc: Encoded) -> Encoded:
    """The map with one row for each (feature, place): the least id there, and ``w``, how many objects. Written once."""
    one = enc.points.groupBy("fid", "x", "y").agg(F.min("oid").alias("oid"), F.count(F.lit(1)).alias("w"))
    return Encoded(cut(one.select("oid", "fid", "x", "y", "w"), "places"), enc.features, enc.totals)


def positions(placed: Encoded) -> DataFrame:
    """(x, y, mask, own): the features at each place of ``places``, and how many objects of each, as (fid, w)."""
    return placed.points.groupBy("x", "y").agg(F.bit_or(bit(F.col("fid"))).alias("mask"), F.collect_list(F.struct("fid", "w")).alias("own"))


def weighed(marks: DataFrame, placed: Encoded, keys: list[str]) -> DataFrame:
    """``keys`` and hits of (keys, fid, oid) rows, each once: the objects that the places of ``places`` stand for."""
    w = placed.points.select("fid", "oid", "w")
    return marks.join(w, ["fid", "oid"]).groupBy(*keys).agg(F.sum("w").alias("hits"))
