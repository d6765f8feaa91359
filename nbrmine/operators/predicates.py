"""Neighbourhood predicates: a reach that drives the grid, and an exact condition on two objects.

The condition sees the columns x and y of both sides, and w and h where a map was encoded with them (``keep``).
"""

from __future__ import annotations

import math
from dataclasses import dataclass
from functools import reduce
from typing import Protocol

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..model import check_distance


class Predicate(Protocol):
    reach: float
    symmetric: bool

    def condition(self, a: str, b: str) -> Column: ...


def _at(side: str, name: str) -> Column:
    return F.col(f"{side}{name}")


@dataclass(frozen=True)
class Within:
    """At most ``eps`` apart, compared as squares, so that LONG coordinates are exact."""

    eps: float
    symmetric: bool = True

    def __post_init__(self):
        check_distance(self.eps)

    @property
    def reach(self) -> float:
        return float(self.eps)

    def condition(self, a: str, b: str) -> Column:
        dx, dy = _at(a, "x") - _at(b, "x"), _at(a, "y") - _at(b, "y")
        return dx * dx + dy * dy <= F.lit(float(self.eps) * float(self.eps))


@dataclass(frozen=True)
class Direction:
    """The second object lies in a box of offsets from the first: dx and dy in closed ranges."""

    dx: tuple[float, float]
    dy: tuple[float, float]
    symmetric: bool = False

    @property
    def reach(self) -> float:
        return math.hypot(*(max(abs(v) for v in span) for span in (self.dx, self.dy)))  # up to the corner of the box

    def condition(self, a: str, b: str) -> Column:
        return (_at(b, "x") - _at(a, "x")).between(*self.dx) & (_at(b, "y") - _at(a, "y")).between(*self.dy)


@dataclass(frozen=True)
class BoxesMeet:
    """Boxes of half-width ``w`` and half-height ``h`` around the objects touch or overlap."""

    w: float
    h: float
    symmetric: bool = True

    @property
    def reach(self) -> float:
        return 2 * math.hypot(self.w, self.h)

    def condition(self, a: str, b: str) -> Column:
        x0, x1 = _at(b, "x") - self.w, _at(b, "x") + self.w
        y0, y1 = _at(b, "y") - self.h, _at(b, "y") + self.h
        return (_at(a, "x") - self.w <= x1) & (_at(a, "x") + self.w >= x0) & (_at(a, "y") - self.h <= y1) & (_at(a, "y") + self.h >= y0)


@dataclass(frozen=True)
class Boxes:
    """A topological relation of two boxes, each with its own half-width w and half-height h (columns of the map).

    ``relation``: "meet" (they share a point), "overlap" (they share more than an edge, and neither holds the other),
    "contains" (the second lies in the first), "inside" (the first lies in the second), "equal". ``most`` is the
    largest half-size of the map (``largest_box`` finds it); it drives the grid.
    """

    relation: str
    most: float

    RELATIONS = ("meet", "overlap", "contains", "inside", "equal")

    def __post_init__(self):
        check_distance(self.most)
        if self.relation not in self.RELATIONS:
            raise ValueError(f"relation must be one of {self.RELATIONS}")

    @property
    def symmetric(self) -> bool:
        return self.relation in ("meet", "overlap", "equal")

    @property
    def reach(self) -> float:
        return 2 * math.hypot(self.most, self.most)

    def condition(self, a: str, b: str) -> Column:
        def holds(p: str, q: str) -> Column:
            return reduce(lambda x, y: x & y, (F.abs(_at(p, c) - _at(q, c)) <= _at(p, s) - _at(q, s) for c, s in (("x", "w"), ("y", "h"))))

        gap = lambda c, s, op: op(F.abs(_at(a, c) - _at(b, c)), _at(a, s) + _at(b, s))
        if self.relation == "meet":
            return gap("x", "w", Column.__le__) & gap("y", "h", Column.__le__)
        if self.relation == "overlap":
            return gap("x", "w", Column.__lt__) & gap("y", "h", Column.__lt__) & ~holds(a, b) & ~holds(b, a)
        if self.relation == "equal":
            return holds(a, b) & holds(b, a)
        return holds(a, b) if self.relation == "contains" else holds(b, a)


def largest_box(points: DataFrame) -> float:
    """The largest half-size of a map's boxes; one aggregate."""
    r = points.agg(F.max(F.greatest("w", "h"))).first()
    return float(r[0] or 0)


@dataclass(frozen=True)
class All:
    """Both predicates hold."""

    p: Predicate
    q: Predicate

    @property
    def symmetric(self) -> bool:
        return self.p.symmetric and self.q.symmetric

    @property
    def reach(self) -> float:
        return min(self.p.reach, self.q.reach)

    def condition(self, a: str, b: str) -> Column:
        return self.p.condition(a, b) & self.q.condition(a, b)
