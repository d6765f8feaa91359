"""Labelled points, their feature dictionary, and validation.

A map of points is a DataFrame (oid LONG, feature STRING, x, y) with LONG or DOUBLE coordinates. Encoded, the label
is a small integer, and a set of labels is a bit mask in one LONG.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: Features that fit in the mask of a LONG with room for the sign and for 2**n - 1.
MAX_FEATURES = 62


def check_points(points: DataFrame, *, nulls: str = "drop", unique: bool = False, keep: tuple[str, ...] = ()) -> DataFrame:
    """The four columns of a map, coordinates both LONG or both DOUBLE, without unusable rows.

    ``nulls``: "drop" leaves out rows with a null label or a null or NaN coordinate, "raise" fails on them (one
    job). ``unique`` checks that (feature, oid) does not repeat (one shuffle). ``keep`` names further columns, such as
    the half-sizes w and h of boxes.
    """
    missing = {"oid", "feature", "x", "y"} - set(points.columns)
    if missing:
        raise ValueError(f"points lack {sorted(missing)}")
    types = {c: points.schema[c].dataType for c in ("x", "y")}
    for c, t in types.items():
        if not isinstance(t, T.NumericType):
            raise TypeError(f"{c} must be numeric, not {t.simpleString()}")
    kind = "long" if all(isinstance(t, T.IntegralType) for t in types.values()) else "double"
    out = points.select(F.col("oid").cast("long"), F.col("feature").cast("string"), F.col("x").cast(kind), F.col("y").cast(kind), *keep)
    bad = F.col("feature").isNull() | F.col("x").isNull() | F.col("y").isNull()
    if kind == "double":
        bad = bad | F.isnan("x") | F.isnan("y")
    if nulls == "raise":
        if out.where(bad).limit(1).count():
            raise ValueError("points with a null label or a null or NaN coordinate")
    else:
        out = out.where(~bad)
    if unique and out.groupBy("feature", "oid").count().where("count > 1").limit(1).count():
        raise ValueError("an (feature, oid) repeats")
    return out


def check_distance(eps: float) -> float:
    if not eps >= 0:
        raise ValueError("the distance must not be negative")
    return float(eps)


def check_threshold(theta: float) -> float:
    if not 0 <= theta <= 1:
        raise ValueError("the threshold must be in [0, 1]")
    return float(theta)


@dataclass(frozen=True)
class Encoded:
    """Points (oid, fid, x, y), the sorted labels, and how many objects each has."""

    points: DataFrame
    features: tuple[str, ...]
    totals: tuple[int, ...]

    @property
    def n(self) -> int:
        return len(self.features)

    def total_of(self, fid: Column) -> Column:
        return F.element_at(F.array(*(F.lit(t).cast("long") for t in self.totals or (0,))), fid + 1)

    def name_of(self, fid: Column) -> Column:
        return F.element_at(F.array(*(F.lit(f) for f in self.features or ("",))), fid + 1)

    def pattern_of(self, mask: Column) -> Column:
        """The labels of a mask, sorted and joined by commas."""
        from .functions.bits import members

        return F.array_join(F.transform(members(mask, max(1, self.n)), self.name_of), ",")

    def restricted(self, keep: list[int]) -> "Encoded":
        """The map of some features only, encoded anew."""
        keep = sorted(keep)
        new = F.create_map(*(x for i, k in enumerate(keep) for x in (F.lit(k), F.lit(i)))) if keep else None
        points = self.points.where(F.col("fid").isin(keep)) if keep else self.points.where(F.lit(False))
        if new is not None:
            points = points.withColumn("fid", new[F.col("fid")])
        return Encoded(points, tuple(self.features[k] for k in keep), tuple(self.totals[k] for k in keep))


def encode(points: DataFrame, *, nulls: str = "drop", keep: tuple[str, ...] = ()) -> Encoded:
    """Encode a map. One aggregate with a row for each label goes to the driver."""
    points = check_points(points, nulls=nulls, keep=keep)
    counts = sorted((r["feature"], r["count"]) for r in points.groupBy("feature").count().limit(MAX_FEATURES + 1).collect())
    if len(counts) > MAX_FEATURES:
        raise ValueError(f"more than {MAX_FEATURES} features; drop rare ones first, or mine them in groups")
    names = tuple(f for f, _ in counts)
    fid = F.array_position(F.array(*(F.lit(f) for f in names)), F.col("feature")) - 1 if names else F.lit(0)
    return Encoded(points.select("oid", fid.cast("int").alias("fid"), "x", "y", *keep), names, tuple(c for _, c in counts))
