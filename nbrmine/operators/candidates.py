"""Candidate patterns of one more feature, as masks on the driver."""

from __future__ import annotations

from itertools import combinations


def _bits(mask: int) -> list[int]:
    return [1 << i for i in range(mask.bit_length()) if mask >> i & 1]


def antitone(level: set[int]) -> list[tuple[int, int, int]]:
    """(candidate, a, b): unions of two patterns that differ in their last feature, all of whose parts are in the level."""
    out = []
    by_prefix: dict[int, list[int]] = {}
    for m in level:
        last = 1 << (m.bit_length() - 1)
        by_prefix.setdefault(m ^ last, []).append(m)
    for group in by_prefix.values():
        for a, b in combinations(sorted(group), 2):
            c = a | b
            if all(c ^ x in level for x in _bits(c)):
                out.append((c, a, b))
    return sorted(out)


def weakly_antitone(level: set[int]) -> list[tuple[int, int, int]]:
    """(candidate, a, b): at most one part of a confident pattern may miss the threshold, so any two good ones are joined."""
    seen: dict[int, list[int]] = {}
    for m in level:
        for i in range(62):
            if not m >> i & 1:
                seen.setdefault(m | 1 << i, []).append(m)
    out = []
    for c, parts in seen.items():
        if len(parts) >= c.bit_count() - 1 and len(parts) >= 2:
            a, b = sorted(parts)[:2]
            out.append((c, a, b))
    return sorted(out)
