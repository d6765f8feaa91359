"""What the SQL functions run in Python workers; they become functions of Spark in sqlapi, where there is a session."""

from __future__ import annotations

from collections import Counter

import numpy as np
import pandas as pd


def maximal_cliques(own: pd.Series, fids: pd.Series, xs: pd.Series, ys: pd.Series, at: pd.DataFrame) -> pd.Series:
    from ..operators.clique import _tops

    out = []
    for f, fs, x, y, (cx, cy, eps) in zip(own, fids, xs, ys, at.itertuples(index=False)):
        if f is None or fs is None or not len(fs):
            out.append([])
            continue
        fs, x, y = np.asarray(fs), np.asarray(x), np.asarray(y)
        d2 = ((x - cx) ** 2 + (y - cy) ** 2).astype(float)
        out.append(_tops(np.array([f]), np.array([0, len(fs)]), fs, x, y, d2, float(eps))[0])
    return pd.Series(out)


def local_itemsets(mask: pd.Series, n: pd.Series, theta: pd.Series) -> list:
    from ..operators.counting import local_frequent

    counts: Counter = Counter()
    for m, c in zip(mask, n):
        counts[int(m)] += int(c)
    return local_frequent(counts, float(theta.iloc[0]) * int(n.sum()) - 1e-9) if len(n) else []
