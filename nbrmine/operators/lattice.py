"""A fine lattice over the rows of one cell, by which whole boxes of objects are decided at once.

Of two boxes the distance of all their objects is bounded from both sides. What the bounds decide needs no distance
test; only objects of boxes at about the distance itself are compared. Results do not depend on the lattice.
"""

from __future__ import annotations

import numpy as np

from . import grid

#: Boxes in one distance where a cell has few and many rows, rows from which on a lattice pays, boxes of a lattice at most.
FINE, DENSE_FINE, LEAST_ROWS, MOST_BOXES = 16, 32, 1_500, 1 << 19
DENSE_ROWS = 20_000
#: Distances are taken so much shorter or longer that rounding never decides.
LESS, MORE = 1 - grid.PAD, 1 + grid.PAD
#: Directions in which disks of diameter eps are laid over a box, besides the one about it; candidate pairs at once.
AROUND, AT_ONCE = 12, 1 << 16


class Lattice:
    """Boxes of side eps / m; ``bx`` and ``by`` are the rows' boxes."""

    def __init__(self, x: np.ndarray, y: np.ndarray, eps: float, m: int):
        self.m, self.side = m, eps / m
        self.bx, self.by = (((c - c.min()) / self.side).astype(np.int64) for c in (x, y))
        self.nx, self.ny = int(self.bx.max()) + 1, int(self.by.max()) + 1

    @classmethod
    def over(cls, x: np.ndarray, y: np.ndarray, eps: float) -> Lattice | None:
        """A lattice where it pays: many rows, and not more boxes than fit."""
        if eps <= 0 or len(x) < LEAST_ROWS:
            return None
        m = DENSE_FINE if len(x) >= DENSE_ROWS else FINE
        extent = [float(c.max() - c.min()) / eps for c in (x, y)]
        if (extent[0] * m + 1) * (extent[1] * m + 1) > MOST_BOXES:
            return None
        return cls(x, y, eps, m)

    def reach(self) -> list[tuple[int, int, int]]:
        """(dy, first dx, last dx) of the boxes that may have objects within the distance of one in box (0, 0)."""
        out, m = [], self.m
        for dy in range(-m - 1, m + 2):
            k = int(np.sqrt((m * MORE) ** 2 - max(0, abs(dy) - 1) ** 2)) + 1
            out.append((dy, -k, k))
        return out

    def disk(self, cx: float, cy: float) -> list[tuple[int, int, int]]:
        """The boxes that lie in a disk of diameter eps; (cx, cy) is its centre, box (0, 0) is [0, 1] x [0, 1]."""
        r, out = self.m / 2 * LESS, []
        for dy in range(-self.m - 1, self.m + 2):
            far = max(abs(dy - cy), abs(dy + 1 - cy))
            if far < r:
                half = np.sqrt(r * r - far * far)
                first, last = int(np.ceil(cx - half)), int(np.floor(cx + half)) - 1
                if first <= last:
                    out.append((dy, first, last))
        return out

    def disks(self) -> list[list[tuple[int, int, int]]]:
        """Disks over box (0, 0): the one about it, and those that have it at their edge."""
        edge = self.m / 2 * LESS - 0.7072
        at = [(0.5, 0.5)] + [(0.5 + edge * np.cos(t), 0.5 + edge * np.sin(t)) for t in np.arange(AROUND) * (2 * np.pi / AROUND)]
        found = [self.disk(*c) for c in at] if edge > 0 else []
        return [d for d in found if any(dy == 0 and a <= 0 <= b for dy, a, b in d)]

    def united(self, masks: np.ndarray, shapes: list[list[tuple[int, int, int]]]) -> list[np.ndarray]:
        """For each shape of boxes the union of the masks in it, about every box."""
        pad, m = self.m + 2, np.zeros((self.ny, self.nx), np.int64)
        np.bitwise_or.at(m, (self.by, self.bx), masks)
        tables = [np.pad(m, pad)]
        while 2 << len(tables) <= 4 * pad:  # tables[k]: unions of 2**k boxes from each one on
            last, step = tables[-1], 1 << (len(tables) - 1)
            more = last.copy()
            more[:, :-step] |= last[:, step:]
            tables.append(more)
        out = []
        for shape in shapes:
            total = np.zeros((self.ny, self.nx), np.int64)
            for dy, a, b in shape:
                k = (b - a + 1).bit_length() - 1
                rows = tables[k][pad + dy : pad + dy + self.ny]
                for at in {a, b + 1 - (1 << k)}:
                    total |= rows[:, pad + at : pad + at + self.nx]
            out.append(total)
        return out


def settled(x: np.ndarray, y: np.ndarray, mask: np.ndarray, eps: float, boxes: Lattice | None = None) -> np.ndarray | None:
    """For each place the set of all features near it, where one clique certainly has them all, else 0.

    All places in boxes inside a disk of diameter eps are near each other. If these have every feature that any place near
    the box may meet, then that set is the only maximal one around each place of the box.
    """
    boxes = boxes or Lattice.over(x, y, eps)
    if boxes is None:
        return None
    most, *sure = boxes.united(mask, [boxes.reach(), *boxes.disks()])
    done = np.zeros(most.shape, bool)
    for s in sure:
        done |= s == most
    return np.where(done, most, 0)[boxes.by, boxes.bx]


def around(boxes: Lattice, rows: np.ndarray) -> np.ndarray:
    """Which rows may be within the distance of one of ``rows``, which are marked."""
    return (boxes.united(rows.astype(np.int64), [boxes.reach()])[0] != 0)[boxes.by, boxes.bx]


def pair_sums(x: np.ndarray, y: np.ndarray, fid: np.ndarray, w: np.ndarray, home: np.ndarray, eps: float, n: int) -> np.ndarray | None:
    """[f, g]: the sum of the products of weights over all near pairs of a home row of f and a row of a greater g; None
    where no lattice pays.

    Rows are sorted by x within strips of boxes. In each strip a centre surely meets a run of rows, which running sums
    count, and may meet some rows at both ends of it, which are compared.
    """
    boxes = Lattice.over(x, y, eps)
    if boxes is None:
        return None
    x0, y0, step = x.min(), y.min(), boxes.side
    order = np.lexsort((x, boxes.by))
    x, y, fid, w, home, strip = (c[order] for c in (x, y, fid, w, home, boxes.by))
    rx, ry = (x - x0).astype(np.float64), (y - y0).astype(np.float64)
    wide = float(rx.max())
    span = 2 * wide + eps
    keys = strip * span + rx
    upto = np.zeros((len(x) + 1, n), np.int64)
    upto[np.arange(1, len(x) + 1), fid] = w
    np.cumsum(upto, axis=0, out=upto)
    who = np.flatnonzero(home & (fid < n - 1))
    near, total, eps2 = np.zeros((len(who), n), np.int64), np.zeros(n * n, np.int64), eps * eps
    for dy in range(-boxes.m - 1, boxes.m + 2):
        row = strip[who] + dy
        c = np.flatnonzero((row >= 0) & (row < boxes.ny))
        below, above = row[c] * step - ry[who[c]], (row[c] + 1) * step - ry[who[c]]
        outer = (eps * MORE) ** 2 - np.maximum(0, np.maximum(below, -above)) ** 2
        inner = (eps * LESS) ** 2 - np.maximum(np.abs(below), np.abs(above)) ** 2
        met = outer >= 0
        c, outer, inner = c[met], np.sqrt(outer[met]), np.sqrt(np.maximum(inner[met], 0)) - (inner[met] < 0)
        base, at = row[c] * span, rx[who[c]]
        to = lambda v, side: np.searchsorted(keys, base + np.clip(v, 0, wide), side)  # noqa: B023, E731
        first, last = to(at - outer, "left"), to(at + outer, "right")
        has = np.flatnonzero(inner >= 0)  # else no row of the strip is surely met
        sure_a, sure_b = last.copy(), last.copy()
        base, at, inner = base[has], at[has], inner[has]
        sure_a[has], sure_b[has] = to(at - inner, "left"), to(at + inner, "right")
        near[c] += upto[sure_b] - upto[sure_a]
        _compare(who[np.concatenate([c, c])], np.concatenate([first, sure_b]), np.concatenate([sure_a, last]), x, y, fid, w, eps2, n, total)
    for f in range(n):
        of = fid[who] == f
        total[f * n : (f + 1) * n] += w[who[of]] @ near[of]
    return np.triu(total.reshape(n, n), 1)


def _compare(c, lo, hi, x, y, fid, w, eps2: float, n: int, total: np.ndarray) -> None:
    """Adds to ``total`` the weights of the near pairs of row c[k] and the rows lo[k] to hi[k]."""
    some = hi > lo
    c, lo, size = c[some], lo[some], (hi - lo)[some]
    ends, at = np.cumsum(size), 0
    while at < len(c):
        before = ends[at - 1] if at else 0
        to = max(at + 1, int(np.searchsorted(ends, before + AT_ONCE, "right")))
        count = size[at:to]
        i = np.repeat(c[at:to], count)
        j = np.arange(len(i)) + np.repeat(lo[at:to] - (ends[at:to] - count - before), count)
        dx, dy = x[j] - x[i], y[j] - y[i]
        keep = np.flatnonzero(dx * dx + dy * dy <= eps2)
        i, j = i[keep], j[keep]
        np.add.at(total, fid[i].astype(np.int64) * n + fid[j], w[i] * w[j])
        at = to
