"""Choices made before a plan is built: pure functions of a map's statistics."""

from __future__ import annotations

from dataclasses import dataclass

#: Bytes of one shuffled object; a task's target size.
ROW_BYTES, TASK_BYTES = 32, 256 << 20


@dataclass(frozen=True)
class MapStats:
    """Rows, features, area, and how uneven the cells are (densest by median).

    ``per_micro_cell``: objects of a micro-cell where it is densest; ``densest``: objects of the densest cell, if known.
    """

    n_points: int
    n_features: int
    area: float
    skew: float = 1.0
    per_micro_cell: float = 1.0
    longest_set: int = 0
    densest: int | None = None


#: A cell with fewer objects than this is compared pair by pair at no great cost.
DENSE = 2_000


def stats_of(n_features: int, eps: float, layout) -> MapStats:
    """What the cells' histogram tells."""
    middle = max(1.0, layout.middle)
    per_micro = layout.densest * eps * eps / 2 / layout.spec.side**2
    return MapStats(0, n_features, 0.0, skew=layout.densest / middle, per_micro_cell=per_micro, densest=layout.densest)


def replicas(side: float, eps: float) -> float:
    """Expected copies of an object when its disk is hashed into cells."""
    r = eps / side
    return 1 + 4 * r + 3.141592653589793 * r * r


def star_engine(s: MapStats) -> str:
    """Micro-cells pay where many objects share one or where cells are very uneven, if the densest cell is worth it."""
    if s.densest is not None and s.densest < DENSE:
        return "pairs"
    return "micro" if s.per_micro_cell >= 2 or s.skew > 10 else "pairs"


def salts(s: MapStats, *, most: int = 64) -> int:
    """Keys over which a dense cell's centres are split."""
    return 1 if s.skew <= 10 else min(most, int(s.skew // 10) + 1)


def counting_mode(s: MapStats, *, budget: int = 1 << 26) -> str:
    """All subsets are counted directly while their number is bounded; else cells are mined first."""
    if s.longest_set > 20 or max(1, s.n_features) * 2 ** max(0, min(s.longest_set, s.n_features - 1)) > budget:
        return "partitioned"
    return "direct"


def use_prefilter(s: MapStats, *, many: int = 10) -> bool:
    return s.n_features > many


def join_order(edges: list[tuple[str, str]], pairs: dict[tuple[str, str], int]) -> list[tuple[str, str]]:
    """Edges of a pattern by their pair counts, each next one connected."""
    rest, bound, out = sorted(edges, key=lambda e: (pairs.get(e, pairs.get(e[::-1], 0)), e)), set(), []
    while rest:
        e = next((e for e in rest if not bound or e[0] in bound or e[1] in bound), rest[0])
        out.append(e)
        bound |= set(e)
        rest.remove(e)
    return out


def shuffle_partitions(s: MapStats, side: float, eps: float) -> int:
    """Partitions so that a task of the grid join shuffles about TASK_BYTES."""
    return max(1, -(-int(s.n_points * ROW_BYTES * (1 + replicas(side, eps))) // TASK_BYTES))
