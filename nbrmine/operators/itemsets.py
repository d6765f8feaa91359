"""Itemset miners over the centres' sets, one transaction table for each centre feature."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.bits import contains, members
from ..model import Encoded, check_threshold


#: Transactions that are made of one row of a histogram at once.
BLOCK = 10_000


def apriori(sets: DataFrame, enc: Encoded, theta: float, *, max_len: int | None = None) -> DataFrame:
    """(fid, mask, support) of frequent sets, level by level on the histogram; the driver holds the candidates.

    ``sets`` has a row for each centre, or is a histogram with the column n; so for ``fpgrowth``.
    """
    check_threshold(theta)
    spark = sets.sparkSession
    hist = (sets if "n" in sets.columns else sets.groupBy("fid", "mask").agg(F.count(F.lit(1)).alias("n"))).persist()
    try:
        found: list[tuple[int, int, int]] = []
        level = [(f, 1 << i) for f in range(enc.n) for i in range(enc.n) if i != f]
        k = 1
        while level and (max_len is None or k <= max_len):
            c = F.broadcast(spark.createDataFrame(level, "_fid int, _mask long"))
            met = hist.join(c, (F.col("fid") == F.col("_fid")) & contains(F.col("mask"), F.col("_mask")))
            rows = [(r[0], r[1], r[2]) for r in met.groupBy("fid", "_mask").agg(F.sum("n")).collect()]
            good = [r for r in rows if enc.totals[r[0]] and r[2] / enc.totals[r[0]] >= theta]
            found += good
            known: dict[int, set[int]] = {}
            for f, m, _ in good:
                known.setdefault(f, set()).add(m)
            level = []
            for f, masks in known.items():
                singles = {1 << i for m in masks for i in range(enc.n) if m >> i & 1}
                wanted = {m | s for m in masks for s in singles if not m & s}
                level += [(f, w) for w in sorted(wanted) if all(w ^ s in masks for s in singles if w & s)]
            k += 1
        return spark.createDataFrame(found, "fid int, mask long, support long")
    finally:
        hist.unpersist()


def fpgrowth(sets: DataFrame, enc: Encoded, theta: float, *, max_len: int | None = None) -> DataFrame:
    """The same by Spark's FP-growth, one run for each centre feature; supports are exact counts."""
    from pyspark.ml.fpm import FPGrowth

    check_threshold(theta)
    if "n" in sets.columns:  # a transaction for each centre, in blocks so that no row holds a long array
        blocks = sets.select("fid", "mask", "n", F.explode(F.sequence(F.lit(0).cast("long"), F.floor((F.col("n") - 1) / BLOCK))).alias("block"))
        blocks = blocks.repartition("fid", "mask", "block")
        sets = blocks.select("fid", "mask", F.explode(F.sequence(F.lit(1).cast("long"), F.least(F.lit(BLOCK).cast("long"), F.col("n") - F.col("block") * BLOCK))).alias("_i")).drop("_i")
    out = []
    for f in range(enc.n):
        mine = sets.where(F.col("fid") == f).select(members(F.col("mask"), enc.n).alias("items"))
        found = FPGrowth(itemsCol="items", minSupport=max(theta, 1.0 / max(1, enc.totals[f])) * (1 - 1e-9), minConfidence=1.0).fit(mine).freqItemsets
        mask = F.aggregate("items", F.lit(0).cast("long"), lambda m, i: m.bitwiseOR(F.call_function("shiftleft", F.lit(1).cast("long"), i)))
        out.append(found.select(F.lit(f).alias("fid"), mask.alias("mask"), F.col("freq").alias("support")))
    if not out:
        return sets.sparkSession.createDataFrame([], "fid int, mask long, support long")
    result = reduce(DataFrame.unionByName, out)
    return result.where(F.bit_count("mask") <= max_len) if max_len is not None else result
