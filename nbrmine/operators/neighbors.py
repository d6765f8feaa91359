"""The neighbourhood relation: a grid equi-join with an exact residual condition.

Only the neighbour side is replicated; a centre is in its home cell alone, so every pair is found exactly once.
Distance joins never become Cartesian products.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import Encoded, check_distance
from . import grid, lattice
from .places import places
from .predicates import Predicate, Within


def _sides(points: DataFrame, spec: grid.GridSpec, reach: float, centres: DataFrame | None = None) -> tuple[DataFrame, DataFrame]:
    a = grid.home(centres if centres is not None else points, spec)
    b = grid.hash_points(points, spec, reach)
    a = a.select("cx", "cy", *(F.col(c).alias(f"a_{c}") for c in (centres if centres is not None else points).columns))
    b = b.select("cx", "cy", *(F.col(c).alias(f"b_{c}") for c in points.columns))
    return a, b


def pairs(
    enc: Encoded, eps: float | None = None, *, predicate: Predicate | None = None, directed: bool = False,
    same_feature: bool = False, spec: grid.GridSpec | None = None, salts: int = 1, coordinates: bool = False,
) -> DataFrame:
    """Neighbour pairs (a_oid, a_fid, b_oid, b_fid[, a_x, a_y, b_x, b_y]).

    Canonical pairs have a_fid < b_fid (with ``same_feature`` also a_oid < b_oid within a feature); ``directed``
    gives both directions. A predicate that is not symmetric is always directed. Without a ``spec`` the centres of heavy
    cells are dealt over several keys, as the cells' histogram says; ``salts`` does so for all cells.
    """
    rule = predicate or Within(eps)
    plan = grid.Layout(spec) if spec else grid.layout(enc.points, rule.reach)
    a, b = _sides(enc.points, plan.spec, rule.reach)
    a, b, keys = plan.centres(a, "a_oid", "a_fid"), plan.neighbours(b), plan.keys
    if salts > 1:
        a = a.withColumn("salt", F.pmod(F.xxhash64("a_oid", "a_fid"), F.lit(salts)).cast("int"))
        b = b.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
        keys = [*keys, "salt"]
    met = a.join(b, keys).where(rule.condition("a_", "b_"))
    other = F.col("a_oid") != F.col("b_oid")
    if directed or not rule.symmetric:
        keep = (F.col("a_fid") != F.col("b_fid")) | (other if same_feature else F.lit(False))
    else:
        keep = (F.col("a_fid") < F.col("b_fid")) | (((F.col("a_fid") == F.col("b_fid")) & (F.col("a_oid") < F.col("b_oid"))) if same_feature else F.lit(False))
    columns = ["a_oid", "a_fid", "b_oid", "b_fid", *(("a_x", "a_y", "b_x", "b_y") if coordinates else ())]
    return met.where(keep).select(*columns)


def pair_counts(enc: Encoded, eps: float) -> DataFrame:
    """(a_fid, b_fid, n): how many pairs ``pairs`` has of each two features, without a row for each.

    The places of a cell are compared inside it. Boxes of a fine lattice that are near as a whole count by their sums alone.
    """
    check_distance(eps)
    eps, placed, n = float(eps), places(enc), enc.n
    plan = grid.layout(placed.points, eps)
    hashed = plan.dealt(grid.hash_points(placed.points, plan.spec, eps))
    hashed = hashed.select("cx", "cy", (F.col("part") if plan.heavy else F.lit(0)).alias("part"), "fid", "x", "y", "w", "is_home")
    ordered = plan.sorted_cells(hashed, "x")

    def cell(rows: pa.Table) -> np.ndarray:
        from .clique import _windows

        fid, x, y, w, home = (rows.column(c).to_numpy() for c in ("fid", "x", "y", "w", "is_home"))
        found = lattice.pair_sums(x, y, fid, w, home, eps, n)
        if found is None:
            found = np.zeros((n, n), np.int64)
            for who, starts, j, _ in _windows(x, y, fid, home, eps, new=np.greater):
                i = np.repeat(who, np.diff(starts))
                np.add.at(found, (fid[i], fid[j]), w[i] * w[j])
        return found

    def run(batches):
        from .star import runs_of_keys

        total, held = np.zeros((n, n), np.int64), []
        for key, part in runs_of_keys(batches, 3):
            if key is not None and held:
                total += cell(pa.Table.from_batches(held))
                held = []
            held.append(part)
        if held:
            total += cell(pa.Table.from_batches(held))
        f, g = np.nonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(f, pa.int32()), pa.array(g, pa.int32()), pa.array(total[f, g], pa.int64())], names=["a_fid", "b_fid", "n"])

    return ordered.mapInArrow(run, "a_fid int, b_fid int, n bigint").groupBy("a_fid", "b_fid").agg(F.sum("n").alias("n"))


def mirrored(canonical: DataFrame) -> DataFrame:
    """Both directions of canonical pairs."""
    swap = {c: ("b" if c[0] == "a" else "a") + c[1:] for c in canonical.columns}
    return canonical.unionByName(canonical.select(*(F.col(swap[c]).alias(c) for c in canonical.columns)))
