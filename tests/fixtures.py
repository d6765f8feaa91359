"""Hand-made maps: coordinates of our own that realise known facts."""

from nbrmine.model import encode

F1 = [(1, "a", 0, 0), (2, "a", 160, -60), (3, "b", 20, 80), (4, "b", 80, -30), (5, "c", -60, 60), (6, "c", 60, -120), (7, "c", 500, 500)]
F2 = [(1, "a", 0, 0), (2, "b", -60, 0), (3, "c", -30, 70), (4, "d", -30, -70)]
F3 = [(1, "a", 0, 0), (2, "b", -60, 0), (3, "c", -70, 40), (4, "b", 60, 0), (5, "d", 70, 40)]
F4 = [(1, "a", 0, 0), (2, "b", -60, 0), (3, "b", 60, 0)]


def points(spark, rows, kind="long"):
    return spark.createDataFrame([(o, f, float(x) if kind == "double" else x, float(y) if kind == "double" else y) for o, f, x, y in rows], f"oid long, feature string, x {kind}, y {kind}")


def encoded(spark, rows, kind="long"):
    return encode(points(spark, rows, kind))


def brute_pairs(rows, eps):
    return {(a[0], b[0]) for a in rows for b in rows if a[1] < b[1] and (a[2] - b[2]) ** 2 + (a[3] - b[3]) ** 2 <= eps * eps}


def brute_sets(rows, eps):
    return {(a[0], a[1]): frozenset(b[1] for b in rows if b[1] != a[1] and (a[2] - b[2]) ** 2 + (a[3] - b[3]) ** 2 <= eps * eps) for a in rows}


def brute_cliques(rows, eps):
    """(oid, feature, pattern) of every clique of distinct features, by growing all of them."""
    near = lambda a, b: (a[2] - b[2]) ** 2 + (a[3] - b[3]) ** 2 <= eps * eps
    level = [(a,) for a in rows]
    found = set()
    while level:
        level = [(*c, b) for c in level for b in rows if b[1] > c[-1][1] and all(near(a, b) for a in c)]
        for c in level:
            p = ",".join(a[1] for a in c)
            found |= {(a[0], a[1], p) for a in c}
    return found
