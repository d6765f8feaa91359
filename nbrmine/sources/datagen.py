"""Maps with planted patterns, generated in parallel from a seed."""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F


@dataclass(frozen=True)
class MapSpec:
    """Parameters of a planted map. Ratios of planted points: theta + d_max for confident features, theta + d_min else.

    ``policy``: "literal" deals each feature's planted points over all instances, so an instance may lack features;
    "consistent" uses no more instances than every feature has planted points, so each planted point is in a whole one.
    """

    n_points: int = 30_000
    long_len: int = 6
    confident: int = 3
    instances: int = 1_500
    theta: float = 0.3
    d_min: float = -0.23
    d_max: float = 0.08
    eps: float = 10.0
    noise_features: int = 2
    noise_ratio: float = 0.1
    extent: float = 7070.0
    seed: int = 42
    policy: str = "consistent"

    @property
    def per_feature(self) -> int:
        return int(self.n_points * (1 - self.noise_ratio)) // self.long_len

    def planted(self, j: int) -> int:
        ratio = self.theta + (self.d_max if j < self.confident else self.d_min)
        return max(0, min(self.per_feature, math.floor(self.per_feature * ratio + 1e-9)))

    @property
    def used_instances(self) -> int:
        if self.policy == "literal":
            return self.instances
        if self.policy != "consistent":
            raise ValueError("policy must be literal or consistent")
        return max(1, min(self.instances, min(self.planted(j) for j in range(self.long_len))))


STAR = MapSpec()
CLIQUE = MapSpec(long_len=10, confident=3, instances=1_000, theta=0.2, d_min=-0.13, extent=8000.0)


def _unit(*of) -> F.Column:
    """A number in [0, 1) from a hash, the same in every run and plan."""
    return F.pmod(F.xxhash64(*of), F.lit(1 << 40)).cast("double") / float(1 << 40)


def centres(spark: SparkSession, spec: MapSpec) -> DataFrame:
    """(instance, cx, cy): centres at least two cells apart on a lattice of 4 eps, numbered from 0.

    One candidate is drawn in each lattice cell and kept away from the cell's rim, so circles never touch; the cells
    with the least hashes are taken.
    """
    pitch = 4 * spec.eps
    side = int(spec.extent // pitch)
    if side * side < spec.used_instances:
        raise ValueError("the map is too small for so many instances")
    cells = spark.range(side * side).select((F.col("id") % side).alias("i"), F.floor(F.col("id") / side).alias("j"))
    key = F.xxhash64("i", "j", F.lit(spec.seed))
    chosen = cells.withColumn("key", key).orderBy("key", "i", "j").limit(spec.used_instances)
    rank = F.row_number().over(Window.orderBy("key", "i", "j")) - 1  # at most the number of instances
    at = lambda c, salt: (F.col(c) + 0.375 + 0.25 * _unit("i", "j", F.lit(spec.seed + salt))) * pitch
    return chosen.select(rank.cast("long").alias("instance"), at("i", 1).alias("cx"), at("j", 2).alias("cy"))


def planted_map(spark: SparkSession, spec: MapSpec) -> DataFrame:
    """Points (oid, feature, x, y): features A00, A01, ... of the long pattern and Z00, ... of noise.

    The points of feature j in an instance lie evenly on a circle of radius (j + 1) * eps / (2 * long_len) around its
    centre, so all points of an instance are neighbours. The rest is uniform. Coordinates are rounded to 0.001.
    """
    d, per = spec.used_instances, spec.per_feature
    kinds = [(j, f"A{j:02d}", spec.planted(j)) for j in range(spec.long_len)]
    feature = spark.createDataFrame(kinds, "j int, feature string, planted long")
    long_points = F.broadcast(feature).crossJoin(spark.range(per).withColumnRenamed("id", "p")).withColumn("oid", F.col("j").cast("long") * per + F.col("p"))
    inside = long_points.where(F.col("p") < F.col("planted")).withColumn("instance", F.col("p") % d).withColumn("i", F.floor(F.col("p") / d))
    of_instance = F.floor((F.col("planted") - F.col("instance") + d - 1) / d)
    angle = 2 * math.pi * F.col("i") / of_instance
    radius = (F.col("j") + 1) * (spec.eps / (2 * spec.long_len)) * (1 - 1e-6)
    placed = inside.join(centres(spark, spec), "instance").select("oid", "feature", (F.col("cx") + radius * F.sin(angle)).alias("x"), (F.col("cy") + radius * F.cos(angle)).alias("y"))
    rest = long_points.where(F.col("p") >= F.col("planted")).select("oid", "feature")
    noise = spark.range(int(spec.n_points * spec.noise_ratio)).select(
        (F.lit(spec.long_len * per) + F.col("id")).alias("oid"),
        F.concat(F.lit("Z"), F.lpad((F.col("id") % max(1, spec.noise_features)).cast("string"), 2, "0")).alias("feature"),
    )
    loose = rest.unionByName(noise) if spec.noise_features else rest
    loose = loose.select("oid", "feature", (_unit("oid", F.lit(spec.seed + 3)) * spec.extent).alias("x"), (_unit("oid", F.lit(spec.seed + 4)) * spec.extent).alias("y"))
    return placed.unionByName(loose).select("oid", "feature", F.round("x", 3).alias("x"), F.round("y", 3).alias("y"))
