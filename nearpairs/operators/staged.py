"""The two-stage k-distance join and the rings that it shares with the cursor.

A stage joins at an estimated cutoff e. It is complete for pairs at distance e at most,
its safe radius, and only those count; pairs with both axis gaps within e but a larger
distance are found on the way and held. The estimate prunes node pairs as well: children
with a longer gap on the axis of their parents are left, and the parents are kept for
repair. If fewer than k pairs are safe, the estimate is corrected from what was found and
the next stage takes up the repair set: children and objects with an axis gap beyond the
last cutoff and within the new one. Nothing is found twice, and no pair is lost whatever
the estimate was.

An over-estimate shows as a bound below it (from counts, before any object is read) and
is replaced by the bound, so the join then behaves as the one-stage join does.
"""

from __future__ import annotations

import math
from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nearpairs.functions.geometry import axis_gap, mindist2, points_dist2, square
from nearpairs.operators.band import candidates, ordered_limit, ranked
from nearpairs.operators.topk import empty_result, in_leaves, tighten, topk_of_points
from nearpairs.plans.bounds import PairStats, correct_radius, fit_power_law, power_radius, uniform_radius
from nearpairs.plans.frontier import Options, Trace, Waves
from nearpairs.plans.index import TileIndex, build_index
from nearpairs.session import cut

Estimate = str | float | Callable[[PairStats, int], float]


def initial_radius(est: Estimate, stats: PairStats, k: int, r: DataFrame, s: DataFrame, metric: str) -> float:
    """The first cutoff: 'uniform', 'power', 'sample', a number or a function of (stats, k)."""
    if callable(est):
        return float(est(stats, k))
    if isinstance(est, int | float):
        return float(est)
    if est == "uniform":
        return uniform_radius(stats, k, metric)
    if est == "power":
        return power_radius(fit_power_law(r, s, stats), k)
    if est == "sample":
        return sampled_radius(r, s, k, stats, metric)
    raise ValueError(f"no such estimate: {est}")


def sampled_radius(r: DataFrame, s: DataFrame, k: int, stats: PairStats, metric: str = "l2", rows: int = 4_000) -> float:
    """The distance of the pair of rank k * share^2 among hashed parts of both sides."""
    from nearpairs.operators.topk import sweep_topk

    share = min(1.0, rows / max(1, stats.r.n, stats.s.n))
    part = lambda df, seed: df.where(F.pmod(F.xxhash64("id", F.lit(seed)), F.lit(1 << 20)) < math.ceil(share * (1 << 20)))
    rank = max(1, round(k * share * share))
    last = sweep_topk(part(r, 1), part(s, 2), rank, options=Options(metric=metric)).agg(F.max("dist")).first()[0]
    return float(last) if last else uniform_radius(stats, k, metric)


@dataclass
class Rings:
    """Finds pairs ring by ring; ``safe`` is the radius up to which everything is found."""

    waves: Waves
    geom: bool = False
    ring: str = "hold"  # or recompute
    safe: float = -1.0
    held: DataFrame | None = None
    cutoffs: list[float] = field(default_factory=list)

    @property
    def options(self) -> Options:
        return self.waves.options

    @property
    def extent(self) -> float:
        return max(self.waves.r.stats.extent, self.waves.s.stats.extent)

    def objects(self, reach: float) -> tuple[DataFrame, DataFrame]:
        """The objects of the leaves found so far that have a partner within reach."""
        left = self.waves.leaves.where(F.col("mind2") <= square(reach))
        return in_leaves(self.waves.r, left, "r"), in_leaves(self.waves.s, left, "s")

    def widen(self, cutoff: float, bound: float = math.inf) -> DataFrame:
        """Pairs (r_id, s_id, d2) with safe < distance <= cutoff; the safe radius becomes cutoff.

        bound drops pairs by distance where a top-k needs none beyond it.
        """
        reach = min(cutoff, bound)
        self.waves.widen(cutoff, bound=bound)
        extra = ("geom",) if self.geom else ()
        met = candidates(*self.objects(reach), cutoff, self.extent, extra=extra)
        gap = lambda limit: (axis_gap("r", "s", "x") <= limit) & (axis_gap("r", "s", "y") <= limit)
        d2 = mindist2(metric=self.options.metric)
        if self.geom:
            d2 = F.when(d2 <= square(reach), points_dist2(F.col("r_geom"), F.col("s_geom")))
        met = met.withColumn("d2", F.when(gap(cutoff), d2)).where(F.col("d2").isNotNull())
        keep_held = self.ring == "hold" and not self.geom
        if keep_held:
            fresh = met.where(~gap(self.safe)) if self.safe >= 0 else met
        else:
            fresh = met.where(F.col("d2") > square(self.safe)) if self.safe >= 0 else met
        if math.isfinite(bound):
            fresh = fresh.where(F.col("d2") <= square(bound))
        fresh = fresh.select("r_id", "s_id", "d2")
        if keep_held and self.held is not None:
            fresh = fresh.unionByName(self.held)
        fresh = cut(fresh)
        inside = fresh.where(F.col("d2") <= square(cutoff))
        self.held = fresh.where(F.col("d2") > square(cutoff)) if keep_held else None
        self.safe = cutoff
        self.cutoffs.append(cutoff)
        return inside


@dataclass
class StagedResult:
    rows: DataFrame
    cutoffs: list[float]  # one per stage; more than one means repair
    estimate: float
    trace: Trace
    waves: Waves | None = None


def staged_topk_result(r: DataFrame, s: DataFrame, k: int, est: Estimate = "uniform", options: Options | None = None, correction: str = "max", leaf_cap: int = 256, packing: str = "str", geom: bool = False, ties: str = "strict", ring: str = "hold", indexes: tuple[TileIndex, TileIndex] | None = None) -> StagedResult:
    o, trace = options or Options(), Trace()
    ri, si = indexes or (build_index(r, leaf_cap, packing=packing), build_index(s, leaf_cap, packing=packing))
    if k <= 0 or ri.stats.n == 0 or si.stats.n == 0:
        return StagedResult(empty_result(r), [], 0.0, trace)
    stats = PairStats(ri.stats, si.stats)
    e = estimate = max(0.0, initial_radius(est, stats, k, r, s, o.metric))
    limit = stats.diameter() + 1
    k = min(k, stats.pairs)
    # Stage 1: the estimate cuts the axis gaps of node pairs, the bound cuts their distance.
    waves = Waves(ri, si, o, trace)
    bound = min(waves.widen(e, k), limit)
    rings = Rings(waves, geom, ring)
    if min(e, bound) > 0:
        e = min(e, bound)
        tighter = tighten(*rings.objects(e), k, e, o, geom, rings.extent)
        if tighter < e:  # the k-th distance of real pairs: the estimate was too large
            e = bound = tighter
    found: DataFrame | None = None
    while True:
        e = min(e, bound)
        part = rings.widen(e, bound)
        found = part if found is None else found.unionByName(part)
        r0 = found.agg(F.count("*").alias("n"), F.max("d2").alias("d2")).first()
        if r0["n"] >= k or e >= bound:
            break
        e = max(correct_radius(k, r0["n"], math.sqrt(r0["d2"] or 0), stats.density(o.metric), correction), 1.5 * e, 1.0)
    return StagedResult(ranked(ordered_limit(found, k, ties)), rings.cutoffs, estimate, trace, waves)


def staged_topk(r: DataFrame, s: DataFrame, k: int, geom: bool = False, **how) -> DataFrame:
    """The k closest pairs of two views, by an estimate and repair."""
    if geom:
        return topk_of_points(staged_topk, r, s, k, **how)
    return staged_topk_result(r, s, k, **how).rows
