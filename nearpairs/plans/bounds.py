"""Estimates and bounds of the k-th distance."""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

BOX = ["xlo", "ylo", "xhi", "yhi"]

#: Area of the unit ball in two dimensions.
BALL = {"l2": math.pi, "l1": 2.0, "linf": 4.0}


@dataclass(frozen=True)
class SideStats:
    n: int
    xlo: float
    ylo: float
    xhi: float
    yhi: float
    extent: float = 0.0  # the longest side of any box


@dataclass(frozen=True)
class PairStats:
    """Counts and bounding boxes of both sides: one aggregate each, one row to the driver."""

    r: SideStats
    s: SideStats

    @property
    def pairs(self) -> int:
        return self.r.n * self.s.n

    def gap(self) -> float:
        dx = max(0.0, self.r.xlo - self.s.xhi, self.s.xlo - self.r.xhi)
        dy = max(0.0, self.r.ylo - self.s.yhi, self.s.ylo - self.r.yhi)
        return math.hypot(dx, dy)

    def shared_area(self) -> float:
        """Area of the common box, or of the union where there is none or it is flat."""
        w = min(self.r.xhi, self.s.xhi) - max(self.r.xlo, self.s.xlo)
        h = min(self.r.yhi, self.s.yhi) - max(self.r.ylo, self.s.ylo)
        if w > 0 and h > 0:
            return w * h
        w = max(self.r.xhi, self.s.xhi) - min(self.r.xlo, self.s.xlo)
        h = max(self.r.yhi, self.s.yhi) - min(self.r.ylo, self.s.ylo)
        return max(w, 1.0) * max(h, 1.0)

    def diameter(self) -> float:
        w = max(self.r.xhi, self.s.xhi) - min(self.r.xlo, self.s.xlo)
        h = max(self.r.yhi, self.s.yhi) - min(self.r.ylo, self.s.ylo)
        return w + h  # of any of the metrics

    def density(self, metric: str = "l2") -> float:
        """rho: the square of the distance within which one pair is expected."""
        return self.shared_area() / (BALL[metric] * max(1, self.pairs))


def side_stats(df: DataFrame) -> SideStats:
    longest = F.max(F.greatest(F.col("xhi") - F.col("xlo"), F.col("yhi") - F.col("ylo"))).alias("extent")
    r = df.agg(F.count("*").alias("n"), *[(F.min if n.endswith("lo") else F.max)(n).alias(n) for n in BOX], longest).first()
    return SideStats(r["n"], *[float(r[n] or 0) for n in (*BOX, "extent")])


def pair_stats(r: DataFrame, s: DataFrame) -> PairStats:
    return PairStats(side_stats(r), side_stats(s))


def uniform_radius(stats: PairStats, k: int, metric: str = "l2") -> float:
    """Distance within which k pairs are expected if both sides are spread evenly over their
    common box; where the boxes do not meet, their gap is added."""
    shared = min(stats.r.xhi, stats.s.xhi) > max(stats.r.xlo, stats.s.xlo) and min(stats.r.yhi, stats.s.yhi) > max(stats.r.ylo, stats.s.ylo)
    return math.sqrt(k * stats.density(metric)) + (0.0 if shared else stats.gap())


def correct_radius(k: int, k0: int, d0: float, rho: float, mode: str = "min", plain: bool = False) -> float:
    """A new estimate when the k0-th of k pairs is found at distance d0.

    arith adds the expected area of the pairs to come, geom scales by the root of k / k0
    (only if d0 is not 0); min is the aggressive choice of both, max the cautious one.
    plain scales a d0 of 0 as well: that is 0, by which a join would not get on.
    """
    arith = math.sqrt(d0 * d0 + max(0, k - k0) * rho)
    geom = d0 * math.sqrt(k / k0) if (d0 > 0 or plain) and k0 > 0 else arith
    return {"arith": arith, "geom": geom, "min": min(arith, geom), "max": max(arith, geom)}[mode]


@dataclass(frozen=True)
class PowerFit:
    """pairs within a box side eps of each other ~ coefficient * (eps / length) ^ slope"""

    coefficient: float
    slope: float
    length: float


def box_products(r: DataFrame, s: DataFrame, stats: PairStats, levels: range = range(2, 12)) -> DataFrame:
    """Rows (level, side, product): for boxes of side L / 2^level, the sum over boxes of count R times count S.

    The finest grid is counted once per side; coarser ones are sums of it.
    """
    length = max(stats.r.xhi, stats.s.xhi) - min(stats.r.xlo, stats.s.xlo), max(stats.r.yhi, stats.s.yhi) - min(stats.r.ylo, stats.s.ylo)
    span, top = max(*length, 1.0), max(levels)
    x0, y0 = min(stats.r.xlo, stats.s.xlo), min(stats.r.ylo, stats.s.ylo)

    def counted(df: DataFrame, name: str) -> DataFrame:
        cell = lambda lo, hi, base: F.least(F.floor(((F.col(lo) + F.col(hi)) / 2 - base) * (1 << top) / span), F.lit((1 << top) - 1)).cast("long")
        fine = df.groupBy(cell("xlo", "xhi", x0).alias("x"), cell("ylo", "yhi", y0).alias("y")).agg(F.count("*").alias("n"))
        level = F.explode(F.array(*[F.lit(k) for k in levels])).alias("level")
        coarse = fine.select("x", "y", "n", level)
        scale = F.pow(F.lit(2.0), F.lit(top) - F.col("level"))
        return coarse.groupBy("level", F.floor(F.col("x") / scale).alias("x"), F.floor(F.col("y") / scale).alias("y")).agg(F.sum("n").alias(name))

    both = counted(r, "a").join(counted(s, "b"), ["level", "x", "y"])
    return both.groupBy("level").agg(F.sum(F.col("a") * F.col("b")).alias("product")).withColumn("side", F.lit(span) / F.pow(F.lit(2.0), F.col("level")))


def fit_power_law(r: DataFrame, s: DataFrame, stats: PairStats, levels: range = range(2, 12)) -> PowerFit:
    """Least-squares line through the logarithms of side and box product."""
    span = max(max(stats.r.xhi, stats.s.xhi) - min(stats.r.xlo, stats.s.xlo), max(stats.r.yhi, stats.s.yhi) - min(stats.r.ylo, stats.s.ylo), 1.0)
    logs = box_products(r, s, stats, levels).where("product > 0").select(F.log(F.col("side") / span).alias("u"), F.log("product").alias("v"))
    f = logs.agg(F.regr_slope("v", "u").alias("slope"), F.regr_intercept("v", "u").alias("rise")).first()
    return PowerFit(math.exp(f["rise"] or 0.0), f["slope"] or 2.0, span)


def power_radius(fit: PowerFit, k: int, radius_convention: str = "side") -> float:
    """Distance at which the fit expects k pairs. ``side`` takes the box side as the distance;
    ``disc`` halves it and turns the square into a disc of the same area."""
    side = fit.length * (k / fit.coefficient) ** (1 / fit.slope)
    if radius_convention == "side":
        return side
    if radius_convention == "disc":
        return side / 2 * math.sqrt(4 / math.pi)
    raise ValueError(f"no such convention: {radius_convention}")


#: Above this k the k-th value comes from histograms: a top-k would hold k rows in each task.
LARGE_K = 1_000_000


def kth_bound(pairs: DataFrame, k: int, column: str = "d2") -> float:
    """The k-th smallest value, infinite where there are fewer: a top-k in tasks, merged, or a histogram for a large k."""
    if k > LARGE_K:
        return kth_by_histogram(pairs, k, column)
    r = pairs.select(column).orderBy(column).limit(k).agg(F.count("*").alias("n"), F.max(column).alias("q")).first()
    return float(r["q"]) if r["n"] >= k else math.inf


def kth_by_histogram(pairs: DataFrame, k: int, column: str = "d2", buckets: int = 1024, top: float | None = None, passes: int = 4) -> float:
    """The k-th smallest value without sorting: a histogram is refined around it.

    Each pass returns at most ``buckets`` rows. The result is exact for whole numbers once
    a bucket is one wide, otherwise an upper bound of the last bucket's width.
    """
    low, high = 0.0, top if top is not None else float(pairs.agg(F.max(column)).first()[0] or 0)
    below = 0
    for _ in range(passes):
        width = max(1.0, math.ceil((high - low + 1) / buckets))
        bucket = F.floor((F.col(column) - low) / width).cast("long").alias("b")
        rows = sorted(pairs.where((F.col(column) >= low) & (F.col(column) <= high)).groupBy(bucket).count().collect())
        for b, n in rows:
            if below + n >= k:
                low, high = low + b * width, low + (b + 1) * width - 1
                break
            below += n
        else:
            return math.inf
        if width == 1:
            return low
    return high


def counted_bound(frontier: DataFrame, k: int, upper: str = "maxd2", pairs: Column | None = None) -> float:
    """A distance squared within which k object pairs are certain: node pairs hold n_r * n_s pairs
    each, none farther than their largest distance. At most 64 * 40 rows come back."""
    pairs = F.col("r_n") * F.col("s_n") if pairs is None else pairs
    # 40 buckets to the octave; a bucket's upper edge is the bound.
    bucket = F.when(F.col(upper) > 0, F.ceil(F.log2(F.col(upper).cast("double")) * 40)).otherwise(F.lit(-1)).cast("long")
    total = 0
    for b, n in sorted(frontier.groupBy(bucket.alias("b")).agg(F.sum(pairs)).collect()):
        total += n
        if total >= k:
            return 0.0 if b < 0 else math.ceil(2 ** (b / 40) * (1 + 1e-12))
    return math.inf
