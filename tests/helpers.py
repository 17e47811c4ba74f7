"""Plain versions of the joins."""

import numpy as np


def frame(spark, rows):
    """A view of points (id, x, y) or boxes (id, xlo, ylo, xhi, yhi)."""
    rows = [tuple(map(int, r)) if len(r) == 5 else (int(r[0]), int(r[1]), int(r[2]), int(r[1]), int(r[2])) for r in rows]
    return spark.createDataFrame(rows, "id long, xlo long, ylo long, xhi long, yhi long")


def random_points(seed, n, span=1000):
    g = np.random.default_rng(seed)
    return [(i, *g.integers(0, span, 2)) for i in range(n)]


def plain_topk(r, s, k, metric="l2"):
    pairs = []
    for i, *a in r:
        a = a if len(a) == 4 else [a[0], a[1], a[0], a[1]]
        for j, *b in s:
            b = b if len(b) == 4 else [b[0], b[1], b[0], b[1]]
            dx, dy = max(0, a[0] - b[2], b[0] - a[2]), max(0, a[1] - b[3], b[1] - a[3])
            d2 = {"l2": dx * dx + dy * dy, "l1": (dx + dy) ** 2, "linf": max(dx, dy) ** 2}[metric]
            pairs.append((int(d2), int(i), int(j)))
    return sorted(pairs)[:k]


def rows_of(df):
    return sorted((x["d2"], x["r_id"], x["s_id"]) for x in df.collect())
