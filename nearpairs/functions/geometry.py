"""Geometry of boxes as Column expressions, all within whole-stage code generation.

A box is four columns ``{side}_xlo, {side}_ylo, {side}_xhi, {side}_yhi``; a point is a
box whose ends agree. Coordinates are exact integers wherever results are compared, so
squared distances are exact.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

BOX = ["xlo", "ylo", "xhi", "yhi"]
METRICS = ("l2", "l1", "linf")


def square(radius: float) -> float:
    """Square of a radius, rounded up so far that the square of a rounded root is never below what it is the root of."""
    return radius * radius * (1 + 1e-15)


def c(side: str, name: str) -> Column:
    return F.col(f"{side}_{name}")


def axis_gap(a: str, b: str, axis: str) -> Column:
    """Gap of two boxes projected on an axis; never above their distance in any metric."""
    return F.greatest(F.lit(0), c(a, axis + "lo") - c(b, axis + "hi"), c(b, axis + "lo") - c(a, axis + "hi"))


def axis_span(a: str, b: str, axis: str) -> Column:
    """Largest distance of two points of the boxes projected on an axis."""
    return F.greatest(c(a, axis + "hi") - c(b, axis + "lo"), c(b, axis + "hi") - c(a, axis + "lo"))


def measure(dx: Column, dy: Column, metric: str) -> Column:
    if metric == "l2":
        return dx * dx + dy * dy
    if metric == "l1":
        return (dx + dy) * (dx + dy)
    if metric == "linf":
        return F.greatest(dx, dy) * F.greatest(dx, dy)
    raise ValueError(f"no such metric: {metric}")


def mindist2(a: str = "r", b: str = "s", metric: str = "l2") -> Column:
    """Square of the least distance of two boxes."""
    return measure(axis_gap(a, b, "x"), axis_gap(a, b, "y"), metric)


def maxdist2(a: str = "r", b: str = "s", metric: str = "l2") -> Column:
    """Square of the largest distance of two points of the boxes."""
    return measure(axis_span(a, b, "x"), axis_span(a, b, "y"), metric)


def box_area(a: str) -> Column:
    return (c(a, "xhi") - c(a, "xlo")) * (c(a, "yhi") - c(a, "ylo"))


def intersects(a: str, b: str) -> Column:
    return (axis_gap(a, b, "x") == 0) & (axis_gap(a, b, "y") == 0)


def contains(a: str, b: str) -> Column:
    """Box b lies in box a."""
    return (c(a, "xlo") <= c(b, "xlo")) & (c(a, "ylo") <= c(b, "ylo")) & (c(a, "xhi") >= c(b, "xhi")) & (c(a, "yhi") >= c(b, "yhi"))


def box_intersection(a: str, b: str) -> Column:
    """Struct of the common box; null where there is none."""
    common = F.struct(*[(F.greatest if n.endswith("lo") else F.least)(c(a, n), c(b, n)).alias(n) for n in BOX])
    return F.when(intersects(a, b), common)


def center(a: str, axis: str) -> Column:
    """Twice the centre, so that it stays an integer."""
    return c(a, axis + "lo") + c(a, axis + "hi")


def zorder_key(x: Column, y: Column, bits: int = 16) -> Column:
    """Interleaved bits of two numbers below 2^bits."""
    key = F.lit(0).cast("long")
    for k in range(bits):
        key = key.bitwiseOR(F.shiftleft(F.shiftright(x, k).bitwiseAND(F.lit(1)), 2 * k))
        key = key.bitwiseOR(F.shiftleft(F.shiftright(y, k).bitwiseAND(F.lit(1)), 2 * k + 1))
    return key


def hilbert_key(x: Column, y: Column, bits: int = 12) -> Column:
    """Place on the Hilbert curve of two numbers below 2^bits, by a fold over the bits."""
    side = (1 << bits) - 1
    state = F.struct(x.cast("long").alias("x"), y.cast("long").alias("y"), F.lit(0).cast("long").alias("d"))

    def step(s: Column, k: Column) -> Column:
        rx, ry = s["x"].bitwiseAND(k) > 0, s["y"].bitwiseAND(k) > 0
        quadrant = F.when(rx & ry, 2).when(rx, 3).when(ry, 1).otherwise(0).cast("long")
        flip = ~ry & rx
        x1, y1 = F.when(flip, F.lit(side) - s["x"]).otherwise(s["x"]), F.when(flip, F.lit(side) - s["y"]).otherwise(s["y"])
        return F.struct(
            F.when(~ry, y1).otherwise(s["x"]).alias("x"), F.when(~ry, x1).otherwise(s["y"]).alias("y"), (s["d"] + k * k * quadrant).alias("d")
        )

    levels = F.array(*[F.lit(1 << k).cast("long") for k in range(bits - 1, -1, -1)])
    return F.aggregate(levels, state, step, lambda s: s["d"])


def vector_l2(a: Column, b: Column) -> Column:
    """Euclidean distance of two arrays."""
    squares = F.zip_with(a, b, lambda x, y: (x - y) * (x - y))
    return F.sqrt(F.aggregate(squares, F.lit(0.0), lambda s, x: s + x))


def cosine_distance(a: Column, b: Column) -> Column:
    """One less the cosine of two arrays; null where one has length 0."""
    dot = F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)
    norm = lambda v: F.aggregate(v, F.lit(0.0), lambda s, x: s + x * x)
    return 1 - dot / F.nullif(F.sqrt(norm(a) * norm(b)), F.lit(0.0))


def points_dist2(a: Column, b: Column) -> Column:
    """Least squared distance of the points of two arrays of (x, y)."""
    return F.array_min(F.transform(a, lambda p: F.array_min(F.transform(b, lambda q: (p["x"] - q["x"]) * (p["x"] - q["x"]) + (p["y"] - q["y"]) * (p["y"] - q["y"])))))
