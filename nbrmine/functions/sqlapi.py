"""The methods' pieces as SQL functions and views."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf, udtf

from ..model import Encoded
from . import workers


@udtf(returnType="part bigint")
class Submasks:
    """All non-empty submasks of a mask, for lateral joins."""

    def eval(self, mask: int):
        if mask is None:
            return
        s = mask
        while s:
            yield (s,)
            s = (s - 1) & mask


@udtf(returnType="cx bigint, cy bigint, is_home boolean")
class CellsOf:
    """The cells that an object's disk meets."""

    def eval(self, x: float, y: float, eps: float, side: float):
        import math

        if None in (x, y, eps, side):
            return
        x, y, eps, side = float(x), float(y), float(eps), float(side)  # SQL literals may be decimals
        for cx in range(math.floor((x - eps) / side), math.floor((x + eps) / side) + 1):
            for cy in range(math.floor((y - eps) / side), math.floor((y + eps) / side) + 1):
                dx = max(0.0, cx * side - x, x - (cx + 1) * side)
                dy = max(0.0, cy * side - y, y - (cy + 1) * side)
                home = cx == math.floor(x / side) and cy == math.floor(y / side)
                if home or dx * dx + dy * dy <= eps * eps:
                    yield cx, cy, home


def maximal_cliques(*columns):
    """The maximal feature sets of cliques around a centre: its feature, its neighbours' features and coordinates, and
    a struct (x, y, eps) of its own place and the distance. No neighbours give no set."""
    return pandas_udf(workers.maximal_cliques, "array<bigint>")(*columns)


def local_itemsets(*columns):
    """The masks that at least a share of a group's centres contain, of masks, their counts and the share; an aggregate."""
    return pandas_udf(workers.local_itemsets, "array<bigint>")(*columns)


def register(spark: SparkSession) -> None:
    """Registers the functions near(x1, y1, x2, y2, eps) and maximal_cliques, the aggregate local_itemsets, and the table
    functions submasks and cells_of."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION near(x1 DOUBLE, y1 DOUBLE, x2 DOUBLE, y2 DOUBLE, eps DOUBLE) RETURNS BOOLEAN RETURN (x1 - x2) * (x1 - x2) + (y1 - y2) * (y1 - y2) <= eps * eps")
    spark.udf.register("maximal_cliques", pandas_udf(workers.maximal_cliques, "array<bigint>"))
    spark.udf.register("local_itemsets", pandas_udf(workers.local_itemsets, "array<bigint>"))
    spark.udtf.register("submasks", Submasks)
    spark.udtf.register("cells_of", CellsOf)


def views(enc: Encoded, eps: float, prefix: str = "") -> tuple[str, str]:
    """Temporary views of the labelled points and of the directed neighbour pairs, for multiway joins in SQL."""
    from ..operators import neighbors

    points = enc.points.select("oid", enc.name_of(F.col("fid")).alias("feature"), "x", "y")
    near = neighbors.pairs(enc, eps, directed=True, same_feature=True)
    labelled: DataFrame = near.select("a_oid", enc.name_of(F.col("a_fid")).alias("a_feature"), "b_oid", enc.name_of(F.col("b_fid")).alias("b_feature"))
    points.createOrReplaceTempView(f"{prefix}points")
    labelled.createOrReplaceTempView(f"{prefix}pairs")
    return f"{prefix}points", f"{prefix}pairs"
