"""The one-stage k-distance join.

Waves over two packed indexes give the pairs of leaves that can hold an answer and a
bound of the k-th distance from exact counts. The most promising leaf pairs, nearest
first and smaller largest distance among equals, are then joined as a first batch; the
k-th distance of what they hold is the next bound. If cell counts say that the bound
still admits too many candidates, a hashed part of both sides is joined first: the k-th
distance of any set of real pairs bounds the answer. The last join runs once, at the
tightened bound, over the objects of the surviving leaves only.

Jobs per query: the height of the trees and a few more; nothing per node pair.
"""

from __future__ import annotations

import math
from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nearpairs.functions.geometry import BOX, mindist2, points_dist2, square
from nearpairs.operators.band import band_join, candidate_count, ordered_limit, ranked, sided
from nearpairs.plans.bounds import PairStats, kth_bound
from nearpairs.plans.frontier import BROADCAST_NODES, Options, Trace, descend
from nearpairs.plans.index import TileIndex, build_index

#: Object pairs that the first batch compares at least, and candidates that a join may compare.
BATCH_PAIRS, MOST_CANDIDATES = 4_000_000, 60_000_000

RESULT = "rank long, r_id long, s_id long, d2 long, dist double"


@dataclass
class JoinResult:
    """Rows (rank, r_id, s_id, d2, dist) and how they were found."""

    rows: DataFrame
    trace: Trace
    bound: float

    def explain(self) -> str:
        lines = [f"wave {w}: levels {a}, {b}: {n} node pairs, bound {q:g}" for w, a, b, n, q in self.trace.waves]
        return "\n".join([*lines, f"last bound {self.bound:g}"])


def empty_result(df: DataFrame) -> DataFrame:
    return df.sparkSession.createDataFrame([], RESULT)


def leaf_order(o: Options) -> list:
    second = {"maxdist": ["maxd2"], "depth": [F.desc("r_n")], "none": []}[o.tie]
    return ["mind2", *second, "r_strip", "r_tile", "s_strip", "s_tile"]


def in_leaves(index: TileIndex, pairs: DataFrame, tag: str) -> DataFrame:
    """Objects of the index whose leaf occurs among the pairs."""
    leaves = pairs.select(F.col(f"{tag}_strip").alias("strip"), F.col(f"{tag}_tile").alias("tile")).distinct()
    small = index.counts[0] <= BROADCAST_NODES
    return index.objects.join(F.broadcast(leaves) if small else leaves, ["strip", "tile"], "left_semi")


def leaf_join(pairs: DataFrame, r: TileIndex, s: TileIndex, o: Options, geom: bool = False) -> DataFrame:
    """All object pairs of some leaf pairs (a bounded batch), with distances."""
    extra = ("geom",) if geom else ()
    key = lambda t: F.struct(f"{t}_strip", f"{t}_tile")
    few = pairs.select(key("r").alias("_r"), key("s").alias("_s"))
    tag = lambda i, t: sided(i.objects, t, ("strip", "tile", *extra)).withColumn(f"_{t}", key(t))
    joined = few.join(tag(r, "r"), "_r").join(tag(s, "s"), "_s")
    d2 = points_dist2(F.col("r_geom"), F.col("s_geom")) if geom else mindist2(metric=o.metric)
    return joined.select("r_id", "s_id", d2.alias("d2"))


def tighten(r: DataFrame, s: DataFrame, k: int, bound: float, o: Options, geom: bool, extent: float) -> float:
    """Lower the bound by joins of hashed parts of both sides until few candidates are left."""
    for turn in range(4):
        many = candidate_count(r, s, max(bound, extent))
        most = max(MOST_CANDIDATES, 100 * k)
        if many <= most:
            break
        share = math.sqrt(most / many)
        part = lambda df, seed: df.where(F.pmod(F.xxhash64("id", F.lit(seed)), F.lit(1 << 20)) < int(share * (1 << 20)))  # noqa: B023, E731
        found = kth_bound(band_join(part(r, turn), part(s, turn + 100), bound, o.metric, extent=extent, geom=geom), k)
        fresh = min(bound, math.sqrt(found)) if math.isfinite(found) else bound
        if fresh > 0.9 * bound:
            break
        bound = fresh
    return bound


def finish(pairs: DataFrame, bound: float, r: TileIndex, s: TileIndex, k: int, o: Options, geom: bool, ties: str) -> tuple[DataFrame, float]:
    """From leaf pairs and a bound to the k nearest object pairs."""
    batch = max(8, math.ceil(BATCH_PAIRS / max(1, (r.stats.n / max(1, r.counts[0])) * (s.stats.n / max(1, s.counts[0])))))
    first = pairs.orderBy(*leaf_order(o)).limit(batch)
    found = kth_bound(leaf_join(first, r, s, o, geom), k)
    bound = min(bound, math.sqrt(found)) if math.isfinite(found) else bound
    if not math.isfinite(bound):  # fewer than k pairs so far: everything may count
        bound = PairStats(r.stats, s.stats).diameter() + 1
    left = pairs.where(F.col("mind2") <= square(bound))
    ro, so = in_leaves(r, left, "r"), in_leaves(s, left, "s")
    extent = max(r.stats.extent, s.stats.extent)
    bound = tighten(ro, so, k, bound, o, geom, extent)
    return ranked(ordered_limit(band_join(ro, so, bound, o.metric, extent=extent, geom=geom), k, ties)), bound


def sweep_topk_result(r: DataFrame, s: DataFrame, k: int, options: Options | None = None, leaf_cap: int = 256, packing: str = "str", geom: bool = False, ties: str = "strict", indexes: tuple[TileIndex, TileIndex] | None = None) -> JoinResult:
    o, trace = options or Options(), Trace()
    ri, si = indexes or (build_index(r, leaf_cap, packing=packing), build_index(s, leaf_cap, packing=packing))
    if k <= 0 or ri.stats.n == 0 or si.stats.n == 0:
        return JoinResult(empty_result(r), trace, 0.0)
    pairs, bound = descend(ri, si, k, o, trace=trace)
    rows, bound = finish(pairs, bound, ri, si, k, o, geom, ties)
    return JoinResult(rows, trace, bound)


def topk_of_points(join: Callable[..., DataFrame], r: DataFrame, s: DataFrame, k: int, ties: str = "strict", **how) -> DataFrame:
    """The k closest pairs of objects of several points, by a join of their points.

    Boxes of such objects may nearly all meet, their points do not. Two objects have at most
    m_r * m_s pairs of points, so the k * m_r * m_s nearest pairs of points, with all at the
    last distance, hold k pairs of objects and any nearer one.
    """
    most = [v.agg(F.max(F.size("geom"))).first()[0] or 1 for v in (r, s)]

    def spread(view: DataFrame, m: int) -> DataFrame:
        point = view.select("id", F.posexplode("geom").alias("_at", "_p"))
        return point.select((F.col("id") * m + F.col("_at")).alias("id"), *[F.col(f"_p.{c[0]}").alias(c) for c in BOX]).dropna()

    near = join(spread(r, most[0]), spread(s, most[1]), k * most[0] * most[1], ties="with_ties", **how)
    whole = lambda t, m: F.expr(f"({t}_id - pmod({t}_id, {m})) div {m}").alias(f"{t}_id")
    pairs = near.select(whole("r", most[0]), whole("s", most[1]), "d2").groupBy("r_id", "s_id").agg(F.min("d2").alias("d2"))
    return ranked(ordered_limit(pairs, k, ties))


def sweep_topk(r: DataFrame, s: DataFrame, k: int, geom: bool = False, **how) -> DataFrame:
    """The k closest pairs of two views: rank, r_id, s_id, d2, dist."""
    if geom:
        return topk_of_points(sweep_topk, r, s, k, **how)
    return sweep_topk_result(r, s, k, **how).rows
