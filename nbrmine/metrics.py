"""What a run costs: time, scans, replicas, distance tests, sizes of sets; and how well results agree."""

from __future__ import annotations

import re
import time
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .model import Encoded
from .operators import grid, micro, star
from .plans.inspect import physical
from .sources.io import force


def timed(make: Callable[[], DataFrame]) -> float:
    """Seconds to build and run a plan, its rows dropped."""
    t = time.perf_counter()
    force(make())
    return time.perf_counter() - t


def scans(df: DataFrame) -> int:
    """File scans in the plan."""
    return len(re.findall(r"FileScan|Scan parquet|BatchScan", physical(df)))


def replication(hashed: DataFrame) -> DataFrame:
    """(objects, copies, most, mean): copies of each object over the cells."""
    each = hashed.groupBy("oid", "fid").agg(F.count(F.lit(1)).alias("c"))
    return each.agg(F.count(F.lit(1)).alias("objects"), F.sum("c").alias("copies"), F.max("c").alias("most"), (F.sum("c") / F.count(F.lit(1))).alias("mean"))


def distance_work(enc: Encoded, eps: float, *, spec: grid.GridSpec | None = None) -> DataFrame:
    """(engine, tests): distance tests of the plain join and of the one after micro-cells.

    Cell counts are multiplied, so no pair is made. The micro-cells save what they decide.
    """
    spec = spec or grid.choose_side(enc.points, eps)
    b = grid.hash_points(enc.points, spec, eps).groupBy("cx", "cy", "fid").agg(F.count(F.lit(1)).alias("nb"))
    a = grid.home(enc.points, spec).groupBy("cx", "cy", F.col("fid").alias("a_fid")).agg(F.count(F.lit(1)).alias("na"))
    plain = a.join(b, ["cx", "cy"]).where("fid <> a_fid").agg(F.coalesce(F.sum(F.col("na") * F.col("nb")), F.lit(0)).alias("tests"))
    open_ = F.explode(F.filter(F.sequence(F.lit(0), F.lit(max(0, enc.n - 1))), lambda i: F.call_function("getbit", F.col("maybe_mask"), i) == 1))
    left = grid.home(micro.classify(enc, eps), spec).select("cx", "cy", open_.alias("fid")).groupBy("cx", "cy", "fid").agg(F.count(F.lit(1)).alias("na"))
    after = left.join(b, ["cx", "cy", "fid"]).agg(F.coalesce(F.sum(F.col("na") * F.col("nb")), F.lit(0)).alias("tests"))
    return plain.select(F.lit("pairs").alias("engine"), "tests").unionByName(after.select(F.lit("micro").alias("engine"), "tests"))


def maximal_profile(enc: Encoded, eps: float) -> DataFrame:
    """(k, centres, distinct_sets): sizes of the centres' maximal sets."""
    hist = star.histogram(star.center_sets(enc, eps))
    return hist.groupBy(F.bit_count("mask").cast("int").alias("k")).agg(F.sum("n").alias("centres"), F.count(F.lit(1)).alias("distinct_sets"))


def agreement(found: DataFrame, exact: DataFrame, keys: list[str], value: str) -> DataFrame:
    """(both, only_found, only_exact, precision, recall, worst): two result sets compared by key."""
    a = found.select(*keys, F.col(value).alias("_a"))
    b = exact.select(*keys, F.col(value).alias("_b"))
    met = a.join(b, keys, "full")
    n = lambda c: F.sum(F.when(c, 1).otherwise(0))
    both = n(F.col("_a").isNotNull() & F.col("_b").isNotNull())
    sums = met.agg(both.alias("both"), n(F.col("_b").isNull()).alias("only_found"), n(F.col("_a").isNull()).alias("only_exact"), F.max(F.abs(F.col("_a") - F.col("_b"))).alias("worst"))
    return sums.withColumns({"precision": F.col("both") / (F.col("both") + F.col("only_found")), "recall": F.col("both") / (F.col("both") + F.col("only_exact"))})

