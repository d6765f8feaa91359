"""Star patterns in one pass: for each object the maximal set of features near it, then all rules at once."""

from __future__ import annotations

from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.bits import bit
from ..functions.cut import cut
from ..model import Encoded, check_distance, check_threshold
from ..plans import planner
from . import counting, grid, micro, neighbors
from .places import places, weighed

ENGINES = ("pairs", "sweep", "micro")


def center_sets(enc: Encoded, eps: float, *, engine: str = "auto", spec: grid.GridSpec | None = None, cells: bool = False) -> DataFrame:
    """(oid, fid, mask): the features with an object within ``eps``, for every object, also those with none.

    "auto" takes the engine that the planner finds in the cells' histogram: "pairs", or "micro" where cells are dense.
    Heavy cells are dealt over several tasks. ``cells`` keeps cx and cy, the object's cell.
    """
    check_distance(eps)
    plan = grid.Layout(spec) if spec else grid.layout(enc.points, eps)
    if engine == "auto":
        engine = planner.star_engine(planner.stats_of(enc.n, eps, plan))
    if engine == "pairs":
        out = _by_pairs(enc, eps, plan)
    elif engine == "sweep":
        out = sweep_cells(plan.dealt(grid.hash_points(enc.points, plan.spec, eps)), eps)
    elif engine == "micro":
        out = micro.center_sets(enc, eps, plan)
    else:
        raise ValueError(f"engine must be auto or one of {ENGINES}")
    return out if cells else out.select("oid", "fid", "mask")


def _by_pairs(enc: Encoded, eps: float, plan: grid.Layout) -> DataFrame:
    """The outer join keeps lonely centres; a centre has one key, so the aggregate needs no further exchange."""
    a, b = neighbors._sides(enc.points, plan.spec, eps)
    a, b = plan.centres(a, "a_oid", "a_fid"), plan.neighbours(b)
    near = neighbors.Within(eps).condition("a_", "b_") & (F.col("a_fid") != F.col("b_fid"))
    on = reduce(lambda p, q: p & q, (a[c] == b[c] for c in plan.keys))
    met = a.join(b, on & near, "left").select(*(a[c] for c in plan.keys), F.col("a_oid").alias("oid"), F.col("a_fid").alias("fid"), "b_fid")
    sets = met.groupBy(*plan.keys, "oid", "fid").agg(F.coalesce(F.bit_or(bit(F.col("b_fid"))), F.lit(0).cast("long")).alias("mask"))
    return sets.select("oid", "fid", "mask", "cx", "cy")


def _sweep(fid, x, y, home, eps: float, out_mask):
    """Masks of a cell's home objects. Rows are sorted by x; each feature's window moves along x."""
    eps2 = float(eps) * float(eps)
    reach = float(eps) * (1 + grid.PAD)
    for f in np.unique(fid):
        of = np.flatnonzero(fid == f)
        fx, fy = x[of], y[of]
        who = np.flatnonzero(home & (fid != f))
        lo = np.searchsorted(fx, x[who] - reach, "left")
        hi = np.searchsorted(fx, x[who] + reach, "right")
        while len(who):  # all centres advance one candidate; those that found one or ran out stop
            open_ = lo < hi
            who, lo, hi = who[open_], lo[open_], hi[open_]
            dx, dy = x[who] - fx[lo], y[who] - fy[lo]
            hit = dx * dx + dy * dy <= eps2
            out_mask[who[hit]] |= np.int64(1) << np.int64(f)
            who, lo, hi = who[~hit], lo[~hit] + 1, hi[~hit]


def runs_of_keys(batches, n: int):
    """(key or None, rows): slices of sorted batches, each with one value of the first ``n`` columns; the key where it is new."""
    last = None
    for batch in batches:
        keys = np.stack([batch.column(k).to_numpy().astype(np.int64) for k in range(n)], axis=1)
        cuts = [0, *(np.flatnonzero((keys[1:] != keys[:-1]).any(axis=1)) + 1), len(keys)]
        for a, b in zip(cuts, cuts[1:]):
            if a < b:
                key = tuple(keys[a].tolist())
                yield (key if key != last else None), batch.slice(a, b - a)
                last = key


def sweep_cells(hashed: DataFrame, eps: float) -> DataFrame:
    """The same by a plane sweep in each cell. The rows of one cell are in memory, as the grid's side bounds them.

    With a column part, a cell is swept once for each of its parts, each time for the part's home objects.
    """
    keys = ["cx", "cy", *(("part",) if "part" in hashed.columns else ())]
    ordered = hashed.select("cx", "cy", (F.col("part") if len(keys) > 2 else F.lit(0)).alias("part"), "oid", "fid", "x", "y", "is_home").repartition(*keys).sortWithinPartitions(*keys, "x")

    def run(batches):
        held: list[pa.RecordBatch] = []

        def flush(rows: pa.Table):
            get = lambda c: rows.column(c).to_numpy()
            home, masks = get("is_home"), np.zeros(rows.num_rows, np.int64)
            _sweep(get("fid"), get("x"), get("y"), home, eps, masks)
            keep = np.flatnonzero(home)
            return pa.RecordBatch.from_arrays(
                [pa.array(get("oid")[keep]), pa.array(get("fid")[keep]), pa.array(masks[keep]), pa.array(get("cx")[keep]), pa.array(get("cy")[keep])],
                names=["oid", "fid", "mask", "cx", "cy"],
            )

        for key, part in runs_of_keys(batches, 3):
            if key is not None and held:
                yield flush(pa.Table.from_batches(held))
                held = []
            held.append(part)
        if held:
            yield flush(pa.Table.from_batches(held))

    return ordered.mapInArrow(run, "oid bigint, fid int, mask bigint, cx bigint, cy bigint")


def histogram(sets: DataFrame) -> DataFrame:
    """(fid, mask, n): how many centres have which maximal set."""
    return sets.groupBy("fid", "mask").agg(F.count(F.lit(1)).alias("n"))


def set_counts(enc: Encoded, eps: float, *, engine: str = "auto") -> DataFrame:
    """The histogram, from one centre and one neighbour for all objects of a feature at a place."""
    placed = places(enc)
    return weighed(center_sets(placed, eps, engine=engine), placed, ["fid", "mask"]).withColumnRenamed("hits", "n")


def rules(enc: Encoded, eps: float, min_conf: float, *, engine: str = "auto", mode: str = "auto", max_len: int | None = None) -> DataFrame:
    """Rules lhs => rhs (labels near the centre) with support, base and confidence, all at or above ``min_conf``.

    ``mode``: "direct" counts all subsets of the histogram's sets, "partitioned" mines cells first and counts their
    candidates in one more scan, "apriori" and "fpgrowth" mine the sets as transactions. "auto" is direct while all
    subsets of the features are few; else the local sets are stored, and the longest of them decides.
    """
    check_threshold(min_conf)
    few = planner.counting_mode(planner.MapStats(0, enc.n, 0.0, longest_set=enc.n)) == "direct"
    if mode == "partitioned" or (mode == "auto" and not few):
        local = counting.stored_sets(center_sets(enc, eps, engine=engine, cells=True))
        longest = local.agg(F.max(F.bit_count("mask"))).first()[0] or 0
        if mode == "auto" and planner.counting_mode(planner.MapStats(0, enc.n, 0.0, longest_set=longest)) == "direct":
            counts = counting.subset_counts(local.groupBy("fid", "mask").agg(F.sum("n").alias("n")), enc.n, max_len=max_len)
        else:
            counts = counting.counts_of_stored(local, enc, min_conf, max_len=max_len)
    else:
        if mode in ("direct", "auto"):
            counts = counting.subset_counts(histogram(center_sets(enc, eps, engine=engine)), enc.n, max_len=max_len)
        else:
            from . import itemsets

            sets = cut(set_counts(enc, eps, engine=engine), "sets")  # the join runs once, whatever the miner reads
            counts = {"apriori": itemsets.apriori, "fpgrowth": itemsets.fpgrowth}[mode](sets, enc, min_conf, max_len=max_len)
    return as_rules(counts, enc, min_conf)


def as_rules(counts: DataFrame, enc: Encoded, min_conf: float) -> DataFrame:
    """Turns (fid, mask, support) into labelled rules."""
    base = enc.total_of(F.col("fid"))
    out = counts.select(
        enc.name_of(F.col("fid")).alias("lhs"), enc.pattern_of(F.col("mask")).alias("rhs"), F.bit_count("mask").cast("int").alias("k"),
        F.col("support"), base.alias("base"), (F.col("support") / base).alias("confidence"),
    )
    return out.where(F.col("confidence") >= F.lit(min_conf))
