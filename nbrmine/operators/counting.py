"""Support of every subset of the centres' maximal sets: directly, or with memory bounded by partitions."""

from __future__ import annotations

from collections import Counter

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.bits import contains, submasks
from ..functions.cut import cut
from ..model import Encoded, check_threshold

#: Candidates that are broadcast at most; more are joined by feature.
SMALL_CANDIDATES = 1_000_000


def subset_counts(hist: DataFrame, n: int, *, max_len: int | None = None) -> DataFrame:
    """(fid, mask, support) of all non-empty subsets, from the histogram (fid, mask, n) of maximal sets.

    The work depends on the distinct sets only, not on the objects.
    """
    parts = hist.where("mask <> 0").select("fid", F.explode(submasks(F.col("mask"), n)).alias("mask"), "n")
    if max_len is not None:
        parts = parts.where(F.bit_count("mask") <= max_len)
    return parts.groupBy("fid", "mask").agg(F.sum("n").alias("support"))


def local_frequent(sets: Counter, least: float, max_len: int | None = None) -> list[int]:
    """Masks contained in at least ``least`` of the counted masks, level by level."""
    sets = {m: c for m, c in sets.items() if m}
    singles = Counter()
    for m, c in sets.items():
        rest = m
        while rest:
            low = rest & -rest
            singles[low] += c
            rest ^= low
    level = sorted(m for m, c in singles.items() if c >= least)
    items, found = list(level), list(level)
    k = 1
    while level and (max_len is None or k < max_len):
        known = set(level)
        wanted = {m | i for m in level for i in items if i > m}
        wanted = {w for w in wanted if all(w ^ i in known for i in items if w & i)}
        counts = Counter()
        for m, c in sets.items():
            for w in wanted:
                if m & w == w:
                    counts[w] += c
        level = sorted(w for w, c in counts.items() if c >= least)
        found += level
        k += 1
    return found


def stored_sets(sets: DataFrame, *, coarse: int = 16) -> DataFrame:
    """(px, py, fid, mask, n): how many centres of a part have which set, written once, so the spatial join runs once.

    ``sets`` has cx and cy. A part is a block of coarse x coarse cells.
    """
    at = {f"p{c}": F.floor(F.col(f"c{c}") / coarse) for c in "xy"}
    return cut(sets.withColumns(at).groupBy("px", "py", "fid", "mask").agg(F.count(F.lit(1)).alias("n")), "local-sets")


def counts_of_stored(local: DataFrame, enc: Encoded, theta: float, *, max_len: int | None = None) -> DataFrame:
    """(fid, mask, support) of all globally frequent sets, from two scans of the stored sets with bounded memory.

    A set that is frequent globally is frequent in some part, so the union of the parts' frequent sets holds all
    answers; the second scan counts them exactly.
    """
    check_threshold(theta)

    def mine(group: pd.DataFrame) -> pd.DataFrame:
        counts = Counter(dict(zip(map(int, group["mask"]), map(int, group["n"]))))
        found = local_frequent(counts, theta * int(group["n"].sum()) - 1e-9, max_len)
        return pd.DataFrame({"fid": int(group["fid"].iloc[0]), "mask": pd.Series(found, dtype="int64")})

    candidates = cut(local.groupBy("px", "py", "fid").applyInPandas(mine, "fid int, mask bigint").distinct(), "candidates")
    small = candidates.limit(SMALL_CANDIDATES + 1).count() <= SMALL_CANDIDATES
    c = candidates.select(F.col("fid").alias("_fid"), F.col("mask").alias("_mask"))
    hist = local.groupBy("fid", "mask").agg(F.sum("n").alias("n"))
    met = hist.join(F.broadcast(c) if small else c, (F.col("fid") == F.col("_fid")) & contains(F.col("mask"), F.col("_mask")))
    counted = met.groupBy("fid", F.col("_mask").alias("mask")).agg(F.sum("n").alias("support"))
    return counted.where(F.col("support") / enc.total_of(F.col("fid")) >= F.lit(theta))


def partitioned_counts(sets: DataFrame, enc: Encoded, theta: float, *, max_len: int | None = None, coarse: int = 16) -> DataFrame:
    """Both steps: the join's sets are stored, their parts mined, and the candidates counted."""
    return counts_of_stored(stored_sets(sets, coarse=coarse), enc, theta, max_len=max_len)
