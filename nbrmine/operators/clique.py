"""Clique patterns in one pass: for each object all feature sets of cliques around it, each counted once."""

from __future__ import annotations

from dataclasses import replace
from itertools import islice

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.bits import bit, submasks, without
from ..functions.cut import cut
from ..model import Encoded, check_distance, check_threshold
from ..plans import planner
from . import grid, lattice, measures, neighbors
from .places import places, positions, weighed

ENGINES = ("cells", "adjacency", "join")
#: Bytes of a centre's adjacency rows and candidate pairs of a cell that a task holds at once; more are made anew.
ROW_BYTES, AT_ONCE = 64 << 20, 1 << 20
#: Half the distance, a little less: objects that near to a centre are near each other, whatever the rounding.
HALF = 0.5 * (1 - 1e-9)


def _submask_of_any(mask: int, found: list[int]) -> bool:
    return any(mask & m == mask for m in found)


def maximal_masks(own: int, fids, near, found: list[int] | None = None) -> list[int]:
    """Maximal feature sets of cliques that contain a centre of feature ``own``.

    ``fids``: features of its neighbours; ``near[i]``: bit set of the neighbours that are close to neighbour i;
    ``found``: sets that are known already. A branch stops when all it could still reach is part of a set that was
    found: sets of one centre are closed downward, so nothing is lost.
    """
    n = len(fids)
    of_feature = _who(fids)
    found = list(found or ())

    def add(mask: int):
        if not _submask_of_any(mask, found):
            found[:] = [m for m in found if m & mask != m]
            found.append(mask)

    def reach(mask: int, candidates: int) -> int:
        for f, who in of_feature.items():
            if candidates & who:
                mask |= 1 << f
        return mask

    def grow(mask: int, candidates: int):
        if not candidates:
            add(mask)
            return
        if _submask_of_any(reach(mask, candidates), found):
            return
        while candidates:
            low = candidates & -candidates
            i = low.bit_length() - 1
            grow(mask | 1 << int(fids[i]), candidates & near[i] & ~of_feature[int(fids[i])])
            candidates ^= low  # later branches need no clique with i
            if _submask_of_any(reach(mask, candidates), found):
                break
        add(mask)

    grow(1 << own, (1 << n) - 1)
    return found


def _packed(flags: np.ndarray) -> int:
    return int.from_bytes(np.packbits(flags, bitorder="little").tobytes(), "little")


def _who(fids) -> dict[int, int]:
    """The bit set of the neighbours of each feature."""
    fids = np.asarray(fids)
    return {int(f): _packed(fids == f) for f in np.unique(fids)}


class _Rows:
    """Which neighbours of a centre are close to each of them, made when asked for, so that memory stays bounded."""

    def __init__(self, x: np.ndarray, y: np.ndarray, eps2: float):
        self.x, self.y, self.eps2, self.made = x, y, eps2, {}
        self.most = max(1, ROW_BYTES // (len(x) // 8 + 64))

    def __getitem__(self, i: int) -> int:
        if i not in self.made:
            if len(self.made) >= self.most:
                self.made.clear()
            dx, dy = self.x - self.x[i], self.y - self.y[i]
            close = dx * dx + dy * dy <= self.eps2
            close[i] = False
            self.made[i] = _packed(close)
        return self.made[i]


def _around(own: int, fid, x, y, eps: float, d2, seed: int) -> list[int]:
    """The maximal sets of one centre; nearer neighbours come first, since they are in more cliques."""
    order = np.argsort(d2, kind="stable")
    return sorted(maximal_masks(own, fid[order], _Rows(x[order], y[order], eps * eps), [seed]))


def _tops(own: np.ndarray, starts: np.ndarray, fid, x, y, d2, eps: float) -> list[list[int]]:
    """The maximal sets of many centres at once. Neighbours starts[c]..starts[c + 1] belong to centre c (one or more).

    If all near features are found within half the distance, they are one clique with the centre, and nothing else
    is looked at; the same holds for a single near feature. So dense places cost no more than their pairs.
    """
    bits = np.int64(1) << fid.astype(np.int64)
    whole = np.bitwise_or.reduceat(bits, starts[:-1]) if len(own) else bits[:0]
    half = np.bitwise_or.reduceat(np.where(d2 <= (eps * HALF) ** 2, bits, 0), starts[:-1]) if len(own) else bits[:0]
    me = np.int64(1) << own.astype(np.int64)
    done = (half == whole) | (whole & (whole - 1) == 0)
    out = [[int(m)] for m in whole | me]
    for c in np.flatnonzero(~done):
        a, b = starts[c], starts[c + 1]
        out[c] = _around(int(own[c]), fid[a:b], x[a:b], y[a:b], eps, d2[a:b], int(half[c] | me[c]))
    return out


def _by_adjacency(enc: Encoded, eps: float, plan: grid.Layout) -> DataFrame:
    """Each centre's neighbours are collected from the pair table; for maps whose objects have few neighbours."""
    near = neighbors.pairs(enc, eps, directed=True, spec=plan.spec, coordinates=True)
    dx, dy = F.col("a_x") - F.col("b_x"), F.col("a_y") - F.col("b_y")
    one = F.struct(F.col("b_fid").alias("f"), F.col("b_x").alias("x"), F.col("b_y").alias("y"), (dx * dx + dy * dy).cast("double").alias("d2"))
    lists = near.groupBy(F.col("a_oid").alias("oid"), F.col("a_fid").alias("fid")).agg(F.collect_list(one).alias("near"))

    def run(batches):
        for batch in batches:
            rows = batch.column(2)
            at, flat = rows.offsets.to_numpy(), rows.values
            f, x, y, d2 = (flat.field(k).to_numpy(zero_copy_only=False)[at[0] : at[-1]] for k in range(4))
            masks = _tops(batch.column(1).to_numpy(), at - at[0], f, x, y, d2, eps)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(masks, pa.list_(pa.int64()))], names=["oid", "fid", "masks"])

    return lists.mapInArrow(run, "oid bigint, fid int, masks array<bigint>")


def _windows(x: np.ndarray, y: np.ndarray, fid: np.ndarray, home: np.ndarray, eps: float, new=np.not_equal):
    """(centres, starts, neighbours, d2) for parts of the home objects of a cell whose rows are sorted by x.

    ``new`` tells of a neighbour's and a centre's feature whether the neighbour counts.
    """
    reach, eps2 = eps * (1 + grid.PAD), eps * eps
    who = np.flatnonzero(home)
    lo, hi = np.searchsorted(x, x[who] - reach, "left"), np.searchsorted(x, x[who] + reach, "right")
    ends = np.cumsum(hi - lo)
    first = 0
    while first < len(who):
        before = ends[first - 1] if first else 0
        last = max(first + 1, int(np.searchsorted(ends, before + AT_ONCE, "right")))
        size = (hi - lo)[first:last]
        c = np.repeat(np.arange(first, last), size)
        j = np.arange(len(c)) - np.repeat(np.cumsum(size) - size, size) + np.repeat(lo[first:last], size)
        dx, dy = x[j] - x[who[c]], y[j] - y[who[c]]
        d2 = dx * dx + dy * dy
        keep = np.flatnonzero((d2 <= eps2) & new(fid[j], fid[who[c]]))
        if len(keep):
            centres, starts = np.unique(c[keep], return_index=True)
            yield who[centres], np.append(starts, len(keep)), j[keep], d2[keep].astype(np.float64)
        first = last


def _by_cells(enc: Encoded, eps: float, plan: grid.Layout) -> DataFrame:
    """Neighbours and cliques of a cell's home objects, all found inside the cell; one exchange in all."""
    hashed = plan.dealt(grid.hash_points(enc.points, plan.spec, eps))
    hashed = hashed.select("cx", "cy", (F.col("part") if plan.heavy else F.lit(0)).alias("part"), "oid", "fid", "x", "y", "is_home")
    ordered = plan.sorted_cells(hashed, "x")

    def cell(rows: pa.Table):
        oid, fid, x, y, home = (rows.column(c).to_numpy() for c in ("oid", "fid", "x", "y", "is_home"))
        for who, starts, j, d2 in _windows(x, y, fid, home, eps):
            masks = _tops(fid[who], starts, fid[j], x[j], y[j], d2, eps)
            yield pa.RecordBatch.from_arrays([pa.array(oid[who], pa.int64()), pa.array(fid[who], pa.int32()), pa.array(masks, pa.list_(pa.int64()))], names=["oid", "fid", "masks"])

    def run(batches):
        from .star import runs_of_keys

        held = []
        for key, part in runs_of_keys(batches, 3):
            if key is not None and held:
                yield from cell(pa.Table.from_batches(held))
                held = []
            held.append(part)
        if held:
            yield from cell(pa.Table.from_batches(held))

    return ordered.mapInArrow(run, "oid bigint, fid int, masks array<bigint>")


def _dive(mask: int, whole: int, masks: list[int], near, of_feature: dict[int, int]) -> bool:
    """Whether one clique that is grown greedily has all features: each step takes the first place with the scarcest
    missing feature that leaves a place for every other one. A dive that fails says nothing."""
    candidates = (1 << len(masks)) - 1
    while mask != whole:
        missing = [(f, who) for f, who in of_feature.items() if not mask & f]
        rest = min((candidates & who for _, who in missing), key=int.bit_count)
        while rest:
            low = rest & -rest
            rest ^= low
            i = low.bit_length() - 1
            met = candidates & near[i]
            if all(masks[i] & f or met & who for f, who in missing):
                mask, candidates = mask | masks[i], met
                break
        else:
            return False
    return True


def maximal_unions(own: int, masks, near, found: list[int]) -> list[int]:
    """Maximal feature sets of cliques of places around one that holds ``own``: ``masks`` are the features of its
    neighbours. ``found`` are sets that are known already; they prune as in ``maximal_masks``."""
    masks = np.asarray(masks, np.int64)
    whole = int(np.bitwise_or.reduce(masks)) if len(masks) else 0
    of_feature = {1 << f: _packed(masks >> f & 1 != 0) for f in range(63) if whole >> f & 1}
    masks = masks.tolist()
    if _dive(own, own | whole, masks, near, of_feature):
        return [own | whole]
    found = [m for i, m in enumerate(found) if not _submask_of_any(m, found[:i]) and not any(m != o and m & o == m for o in found[i + 1 :])]

    def grow(mask: int, candidates: int):
        while True:
            reach, useful, least, fewest = mask, 0, 0, 0
            for f, who in of_feature.items():
                if not mask & f and (met := candidates & who):
                    reach |= f
                    useful |= met
                    if not least or met.bit_count() < fewest:
                        least, fewest = met, met.bit_count()
            if _submask_of_any(reach, found):
                return
            candidates, rest, none = useful, useful, 0
            while rest:  # what a candidate could still reach is part of a known set: no clique with it is needed
                low = rest & -rest
                rest ^= low
                i = low.bit_length() - 1
                met, far = candidates & near[i], mask | masks[i]
                for f, who in of_feature.items():
                    if not far & f and met & who:
                        far |= f
                if _submask_of_any(far, found):
                    none |= low
            if not none:
                break
            candidates &= ~none
        if not candidates:
            found[:] = [m for m in found if m & mask != m]
            found.append(mask)
            return
        while least:  # cliques with the scarcest feature, then those without
            low = least & -least
            least ^= low
            i = low.bit_length() - 1
            candidates ^= low
            grow(mask | masks[i], candidates & near[i])
        grow(mask, candidates)

    grow(own, (1 << len(masks)) - 1)
    return sorted(found)


#: Disks of diameter eps that are tried around a place: those through it in so many directions, and the one about it.
DISKS = 12


def _unions(own: np.ndarray, starts: np.ndarray, mask, x, y, dx, dy, eps: float) -> list[list[int]]:
    """The maximal unions of many places at once; ``x`` and ``y`` are the neighbours', ``dx`` and ``dy`` lead to them.

    All places in a disk of diameter ``eps`` through a place are near each other. Where one such disk has all
    features that are near, nothing is searched; else the disks' sets prune the search.
    """
    if not len(own):
        return []
    half = (eps * HALF) ** 2
    fold = lambda inside: np.bitwise_or.reduceat(np.where(inside, mask, 0), starts[:-1]) | own
    whole = fold(True)
    disks = [fold(dx * dx + dy * dy <= half)]
    for t in np.arange(DISKS) * (2 * np.pi / DISKS):
        cx, cy = eps * HALF * np.cos(t) * (1 - 1e-9), eps * HALF * np.sin(t) * (1 - 1e-9)
        disks.append(fold((dx - cx) ** 2 + (dy - cy) ** 2 <= half))
    disks = np.stack(disks, axis=1)
    done = (disks == whole[:, None]).any(axis=1)
    out = [[int(m)] for m in whole]
    for c in np.flatnonzero(~done):
        a, b = starts[c], starts[c + 1]
        extra = int(whole[c])
        for m in disks[c]:
            extra &= ~int(m)
        order = a + np.lexsort((dx[a:b] ** 2 + dy[a:b] ** 2, (mask[a:b] & extra) == 0))  # features that no disk has come first
        out[c] = maximal_unions(int(own[c]), mask[order], _Rows(x[order], y[order], eps * eps), sorted({int(m) for m in disks[c]}))
    return out


def place_sets(enc: Encoded, eps: float, *, spec: grid.GridSpec | None = None) -> DataFrame:
    """(fid, masks, n): how many objects have which list of maximal sets.

    All objects of a place have the same cliques around them, so a place is searched once, and a neighbouring place
    counts once, whatever stands there. Places whose features the centre's place has all are passed over. Where a box of a
    fine lattice tells all, its places are counted together and none is looked at.
    """
    check_distance(eps)
    eps, placed = float(eps), places(enc)
    at = positions(placed)
    plan = grid.Layout(spec) if spec else grid.layout(at.select("x", "y"), eps)
    hashed = grid.hash_points(at, plan.spec, eps).select("cx", "cy", "x", "y", "mask", "is_home", F.when(F.col("is_home"), F.col("own")).alias("own"))

    def counted(own: pa.ChunkedArray, whole, which):
        """One row for each set: the objects of the places ``which`` whose only maximal set it is."""
        for m in np.unique(whole[which]):
            there = own.take(pa.array(np.flatnonzero(which & (whole == m)))).combine_chunks().flatten()
            fid, w = there.field(0).to_numpy(), there.field(1).to_numpy()
            sums = np.zeros(int(fid.max()) + 1, np.int64)
            np.add.at(sums, fid, w)
            found = [{"fid": int(f), "w": int(sums[f])} for f in np.flatnonzero(sums)]
            yield pa.RecordBatch.from_arrays([pa.array([found], own.type), pa.array([[int(m)]], pa.list_(pa.int64()))], names=["own", "masks"])

    def cell(rows: pa.Table):
        x, y, mask, home = (rows.column(c).to_numpy() for c in ("x", "y", "mask", "is_home"))
        whole = lattice.settled(x, y, mask, eps)
        if whole is not None:
            yield from counted(rows.column("own"), whole, home & (whole & (whole - 1) != 0))
            home = home & (whole == 0)
        alone = home.copy()
        for who, starts, j, _ in _windows(x, y, mask, home, eps, new=lambda theirs, ours: (theirs & ~ours) != 0):
            alone[who] = False
            c = np.repeat(who, np.diff(starts))
            found = _unions(mask[who], starts, mask[j], x[j], y[j], x[j] - x[c], y[j] - y[c], eps)
            yield pa.RecordBatch.from_arrays([rows.column("own").combine_chunks().take(pa.array(who)), pa.array(found, pa.list_(pa.int64()))], names=["own", "masks"])
        rest = np.flatnonzero(alone & (mask & (mask - 1) != 0))
        if len(rest):  # features of one place are near each other
            yield pa.RecordBatch.from_arrays([rows.column("own").combine_chunks().take(pa.array(rest)), pa.array([[int(m)] for m in mask[rest]], pa.list_(pa.int64()))], names=["own", "masks"])

    def first_pass(rows: pa.Table):
        """What boxes settle, and the rows that a search of the others needs; ``is_home`` marks those to be searched."""
        x, y, mask, home = (rows.column(c).to_numpy() for c in ("x", "y", "mask", "is_home"))
        boxes = lattice.Lattice.over(x, y, eps)
        if boxes is not None:
            whole = lattice.settled(x, y, mask, eps, boxes)
            for found in counted(rows.column("own"), whole, home & (whole & (whole - 1) != 0)):
                empty = [pa.nulls(1, rows.schema.field(c).type) for c in names[:-2]]
                yield pa.RecordBatch.from_arrays([*empty, *found.columns], names=names)
            home = home & (whole == 0)
            keep = np.flatnonzero(lattice.around(boxes, home)) if home.any() else home[:0]
            rows, home = rows.take(pa.array(keep, pa.int64())), home[keep.astype(np.int64)]
        if home.any():
            rows = rows.set_column(rows.schema.get_field_index("is_home"), "is_home", pa.array(home)).select(names[:-1])
            for batch in rows.combine_chunks().to_batches():
                yield pa.RecordBatch.from_arrays([*batch.columns, pa.nulls(batch.num_rows, pa.list_(pa.int64()))], names=names)

    def by_cells(work, keys: int):
        def run(batches):
            from .star import runs_of_keys

            held = []
            for key, part in runs_of_keys(batches, keys):
                if key is not None and held:
                    yield from work(pa.Table.from_batches(held))
                    held = []
                held.append(part)
            if held:
                yield from work(pa.Table.from_batches(held))

        return run

    kinds = "own array<struct<fid:int,w:bigint>>, masks array<bigint>"
    names, known = [*hashed.columns, "masks"], None
    if plan.densest >= lattice.LEAST_ROWS:  # only what boxes leave open is dealt over tasks, which copies a cell's rows
        at_xy = ", ".join(f"{c} {t}" for c, t in hashed.dtypes[:-1])
        stored = cut(replace(plan, heavy=()).sorted_cells(hashed, "x").mapInArrow(by_cells(first_pass, 2), f"{at_xy}, {kinds}"), "settled")
        known, hashed = stored.where("masks IS NOT NULL").select("own", "masks"), stored.where("masks IS NULL").drop("masks")
    plan = plan.sharing(hashed.where("is_home"))
    dealt = plan.dealt(hashed.withColumn("oid", F.col("x")).withColumn("fid", F.col("y")))
    dealt = dealt.select("cx", "cy", (F.col("part") if plan.heavy else F.lit(0)).alias("part"), "x", "y", "mask", "is_home", F.when(F.col("is_home"), F.col("own")).alias("own"))
    lists = plan.sorted_cells(dealt, "x").mapInArrow(by_cells(cell, 3), kinds)
    lists = lists if known is None else lists.unionByName(known)
    each = lists.select(F.explode("own").alias("o"), "masks")
    return each.groupBy(F.col("o.fid").alias("fid"), "masks").agg(F.sum("o.w").alias("n"))


def _by_joins(enc: Encoded, eps: float, spec: grid.GridSpec) -> DataFrame:
    """All instances by joins of the pair table, without Python; meant for few features."""
    from . import baselines

    return baselines.instances_by_joins(enc, eps, spec)


def _engine(enc: Encoded, eps: float, engine: str, spec: grid.GridSpec | None) -> DataFrame:
    """(oid, fid, masks): the maximal sets of each object that has a neighbour."""
    check_distance(eps)
    if engine not in ("cells", "adjacency"):
        raise ValueError(f"engine must be one of {ENGINES}")
    plan = grid.Layout(spec) if spec else grid.layout(enc.points, eps)
    return (_by_adjacency if engine == "adjacency" else _by_cells)(enc, float(eps), plan)


def _closed(enc: Encoded):
    """All sets of two or more features that a centre's maximal sets contain, with the centre's own."""
    own = bit(F.col("fid"))
    return F.array_distinct(F.flatten(F.transform("masks", lambda m: F.transform(submasks(without(m, own), max(1, enc.n)), lambda s: s.bitwiseOR(own)))))


def center_cliques(enc: Encoded, eps: float, *, engine: str = "cells", spec: grid.GridSpec | None = None) -> DataFrame:
    """(oid, fid, mask): every feature set of two or more of which the object is in a clique, once."""
    if engine == "join":
        check_distance(eps)
        return _by_joins(enc, eps, spec or grid.choose_side(enc.points, eps))
    return _engine(enc, eps, engine, spec).select("oid", "fid", F.explode(_closed(enc)).alias("mask"))


#: Instances that a task sends on at once.
BATCH = 1 << 15


def instances(enc: Encoded, eps: float, *, keep: set[int] | None = None, spec: grid.GridSpec | None = None) -> DataFrame:
    """(mask, objects): every clique instance, its object ids in the order of the features.

    An instance is grown feature by feature around its object of the first one, which is in one cell. ``keep`` holds
    the masks that are wanted and must contain all leading parts of each; without it all instances are listed.
    """
    check_distance(eps)
    plan = grid.Layout(spec) if spec else grid.layout(enc.points, eps)
    hashed = plan.dealt(grid.hash_points(enc.points, plan.spec, eps))
    hashed = hashed.select("cx", "cy", (F.col("part") if plan.heavy else F.lit(0)).alias("part"), "oid", "fid", "x", "y", "is_home")
    ordered = plan.sorted_cells(hashed, "x")
    wanted = enc.points.sparkSession.sparkContext.broadcast(keep) if keep is not None else None  # a catalogue's masks

    def grown(mask: int, chosen: list[int], candidates: int, fids, oids, near, later):
        allowed = candidates
        while candidates:
            low = candidates & -candidates
            candidates ^= low
            i = low.bit_length() - 1
            f = int(fids[i])
            m = mask | 1 << f
            if wanted is not None and m not in wanted.value:
                continue
            yield m, [*chosen, int(oids[i])]
            rest = later[f] & near[i]
            if rest:
                yield from grown(m, [*chosen, int(oids[i])], rest & allowed, fids, oids, near, later)

    def cell(rows: pa.Table):
        oid, fid, x, y, home = (rows.column(c).to_numpy() for c in ("oid", "fid", "x", "y", "is_home"))
        for who, starts, j, _ in _windows(x, y, fid, home, float(eps)):
            for c, i in enumerate(who):
                near = j[starts[c] : starts[c + 1]]
                near = near[fid[near] > fid[i]]
                if len(near):
                    of_feature = _who(fid[near])
                    later = {f: sum(w for g, w in of_feature.items() if g > f) for f in of_feature}
                    yield from grown(1 << int(fid[i]), [int(oid[i])], (1 << len(near)) - 1, fid[near], oid[near], _Rows(x[near], y[near], float(eps) * float(eps)), later)

    def run(batches):
        from .star import runs_of_keys

        def found():
            held = []
            for key, part in runs_of_keys(batches, 3):
                if key is not None and held:
                    yield from cell(pa.Table.from_batches(held))
                    held = []
                held.append(part)
            if held:
                yield from cell(pa.Table.from_batches(held))

        rows = found()
        while some := list(islice(rows, BATCH)):
            yield pa.RecordBatch.from_arrays([pa.array([m for m, _ in some], pa.int64()), pa.array([o for _, o in some], pa.list_(pa.int64()))], names=["mask", "objects"])

    return ordered.mapInArrow(run, "mask bigint, objects array<bigint>")


def pair_participation(enc: Encoded, eps: float, *, spec: grid.GridSpec | None = None) -> DataFrame:
    """Participation of the pairs alone. Each object's mask of near features says in which pairs it takes part."""
    from . import star

    hist = star.histogram(star.center_sets(enc, eps, spec=spec)).where("mask <> 0")
    ends = hist.select("fid", F.explode(F.filter(F.transform(F.sequence(F.lit(0), F.lit(max(0, enc.n - 1))), bit), lambda s: F.col("mask").bitwiseAND(s) != 0)).alias("s"), "n")
    hits = ends.groupBy(F.col("s").bitwiseOR(bit(F.col("fid"))).alias("mask"), "fid").agg(F.sum("n").alias("hits"))
    return measures.with_ratio(hits, enc)


def prefilter_features(enc: Encoded, eps: float, theta: float, measure: str = "prevalence") -> list[int]:
    """Features of some pair that reaches the threshold; every longer pattern consists of these. At most 62 go to the driver."""
    check_threshold(theta)
    good = measures.select(measures.catalog(pair_participation(enc, eps), enc), theta, measure)
    masks = [r.mask for r in good.select("mask").collect()]
    return sorted({i for m in masks for i in range(enc.n) if m >> i & 1})


def participation(enc: Encoded, eps: float, *, engine: str = "cells", spec: grid.GridSpec | None = None) -> DataFrame:
    """Participation of all patterns. Centres with equal maximal sets are counted first, so that only distinct lists
    of sets are closed downward; their number does not grow with the objects. Copies are searched once."""
    if engine == "join":
        placed = places(enc)
        return measures.with_ratio(weighed(center_cliques(placed, eps, engine=engine, spec=spec), placed, ["mask", "fid"]), enc)
    if engine == "cells":
        lists = place_sets(enc, eps, spec=spec)
    else:
        lists = _engine(enc, eps, engine, spec).groupBy("fid", "masks").agg(F.count(F.lit(1)).alias("n"))
    return closed_hits(lists, enc)


#: Features up to which the sets of a list are marked in a table of all sets; bytes of such tables at once.
FEW_FEATURES, TABLE = 14, 2 << 20


def closed_hits(lists: DataFrame, enc: Encoded) -> DataFrame:
    """Participation of all patterns from (fid, masks, n): each list is closed downward, and its sets counted once."""
    n = enc.n
    if n > FEW_FEATURES:
        parts = lists.select("fid", "n", F.explode(_closed(enc)).alias("mask"))
    else:

        def run(batches):
            sums = np.zeros((n, 1 << n), np.int64)
            for batch in batches:
                fid, weight = batch.column(0).to_numpy(), batch.column(2).to_numpy()
                at, flat = batch.column(1).offsets.to_numpy(), batch.column(1).values.to_numpy()
                step = max(1, TABLE >> n)
                for a in range(0, len(fid), step):
                    b = min(len(fid), a + step)
                    has = np.zeros((b - a, 1 << n), bool)
                    has[np.repeat(np.arange(b - a), np.diff(at[a : b + 1])), flat[at[a] : at[b]]] = True
                    for f in range(n):
                        pair = has.reshape(b - a, -1, 2, 1 << f)
                        pair[:, :, 0] |= pair[:, :, 1]
                    for f in np.unique(fid[a:b]):
                        of = np.flatnonzero(fid[a:b] == f)
                        sums[f] += weight[a:b][of] @ has[of]
            masks = np.arange(1 << n)
            for f in range(n):  # a set that has the centre's feature and another one
                keep = np.flatnonzero((sums[f] > 0) & (masks >> f & 1 == 1) & (masks != 1 << f))
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(keep), f), pa.int32()), pa.array(masks[keep], pa.int64()), pa.array(sums[f][keep], pa.int64())], names=["fid", "mask", "n"])

        parts = lists.select("fid", "masks", "n").mapInArrow(run, "fid int, mask bigint, n bigint")
    return measures.with_ratio(parts.groupBy("mask", "fid").agg(F.sum("n").alias("hits")), enc)


def mine(enc: Encoded, eps: float, theta: float, measure: str = "prevalence", *, engine: str = "cells", prefilter: str = "auto") -> DataFrame:
    """The catalogue of patterns whose measure reaches the threshold.

    With the prefilter ("on", or "auto" with many features) the pairs are mined first and features without a good
    pair are dropped; masks in the result are those of the reduced map then.
    """
    check_threshold(theta)
    if prefilter == "on" or (prefilter == "auto" and planner.use_prefilter(planner.MapStats(0, enc.n, 0.0))):
        enc = enc.restricted(prefilter_features(enc, eps, theta, measure))
        if enc.n == 0:
            return measures.catalog(measures.participation(enc.points.select("oid", "fid", F.lit(0).cast("long").alias("mask")), enc), enc)
    elif prefilter not in ("auto", "off"):
        raise ValueError("prefilter must be auto, on or off")
    return measures.select(measures.catalog(participation(enc, eps, engine=engine), enc), theta, measure)
