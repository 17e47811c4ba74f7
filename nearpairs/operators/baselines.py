"""The joins that the others are measured against."""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from nearpairs.functions.geometry import BOX, maxdist2, mindist2, points_dist2, square
from nearpairs.operators.band import band_join, extent_of, ordered_limit, ranked, sided
from nearpairs.operators.segqueue import SegmentTable
from nearpairs.operators.topk import empty_result
from nearpairs.plans.bounds import PairStats, correct_radius, counted_bound, pair_stats
from nearpairs.plans.frontier import Options, Trace, below, expand, root_pair, swept
from nearpairs.plans.index import TileIndex, build_index
from nearpairs.session import cut

#: Rows of one side, those of least id, among whose pairs ``meeting_first`` looks for boxes that meet.
FIRST_ROWS = 200


def cross_sort(r: DataFrame, s: DataFrame, k: int, metric: str = "l2", geom: bool = False) -> DataFrame:
    """The whole product, sorted: the plan that everything else avoids. For small inputs only."""
    extra = ("geom",) if geom else ()
    pairs = sided(r, "r", extra).crossJoin(sided(s, "s", extra))
    d2 = points_dist2(F.col("r_geom"), F.col("s_geom")) if geom else mindist2(metric=metric)
    return ranked(ordered_limit(pairs.select("r_id", "s_id", d2.alias("d2")), k))


def within_sort(r: DataFrame, s: DataFrame, radius: float, k: int | None = None, metric: str = "l2") -> DataFrame:
    """All pairs within a known distance, sorted; the first k of them where k is given."""
    pairs = band_join(r, s, radius, metric)
    if k is not None:
        return ranked(ordered_limit(pairs, k))
    return pairs.orderBy("d2", "r_id", "s_id").withColumn("dist", F.sqrt(F.col("d2").cast("double")))


def within_sort_pages(r: DataFrame, s: DataFrame, radii: list[float], page: int, metric: str = "l2") -> Iterator[DataFrame]:
    """Pages of a stepwise query, each by a join started again with its own distance."""
    for i, radius in enumerate(radii, 1):
        yield within_sort(r, s, radius, i * page, metric).where(F.col("rank") > (i - 1) * page)


def guess_restart(r: DataFrame, s: DataFrame, k: int, first: float, grow: float | None = 2.0, metric: str = "l2", rounds: list | None = None) -> DataFrame:
    """A join within a guessed distance, started again with a larger guess until k pairs are found.

    grow multiplies the guess; None corrects it from what was found.
    """
    stats = pair_stats(r, s)
    k, limit, radius = min(k, stats.pairs), stats.diameter() + 1, max(first, 1.0)
    extent = extent_of(r, s)
    while k > 0:
        radius = min(radius, limit)
        pairs = cut(band_join(r, s, radius, metric, extent=extent))
        found = pairs.agg(F.count("*").alias("n"), F.max("d2").alias("d2")).first()
        if rounds is not None:
            rounds.append((radius, found["n"]))
        if found["n"] >= k or radius >= limit:
            return ranked(ordered_limit(pairs, k))
        wider = radius * grow if grow else correct_radius(k, found["n"], math.sqrt(found["d2"] or 0), stats.density(metric), "max")
        radius = max(wider, radius * 1.1)
    return empty_result(r)


def objects_of(pairs: DataFrame, index: TileIndex, tag: str, o: Options) -> DataFrame:
    """Replace the leaves of one side of each pair by their objects."""
    own = sided(index.objects, tag, ("strip", "tile")).withColumn(f"{tag}_n", F.lit(1).cast("long"))
    other = pairs.drop(*[f"{tag}_{c}" for c in (*BOX, "n")], "axis", "mind2", "maxd2")
    found = other.join(own, [f"{tag}_strip", f"{tag}_tile"]).drop(f"{tag}_strip", f"{tag}_tile")
    return found.withColumns({"mind2": mindist2(metric=o.metric), "maxd2": maxdist2(metric=o.metric)})


def one_sided_steps(r: TileIndex, s: TileIndex, o: Options) -> list[Callable[[DataFrame], DataFrame]]:
    """What expands one node of each pair, from the roots to object pairs: the higher node, at the end the leaf of r and then that of s."""
    at, steps = (r.height - 1, s.height - 1), []
    while at != (0, 0):
        steps.append(lambda pairs, at=at: expand(pairs, r, s, at, math.inf, math.inf, o))
        at = below(at, o)
    return [*steps, lambda pairs: objects_of(pairs, r, "r", o), lambda pairs: objects_of(pairs, s, "s", o)]


def onesided_topk(r: DataFrame, s: DataFrame, k: int, options: Options | None = None, leaf_cap: int = 256, trace: Trace | None = None) -> DataFrame:
    """Expands one node of a pair at a time, down to objects, and tests every resulting pair by its
    distance only; the bound falls with the counts of each level."""
    o = options or Options(expansion="one", tie="depth")
    ri, si = build_index(r, leaf_cap), build_index(s, leaf_cap)
    if k <= 0 or not ri.stats.n or not si.stats.n:
        return empty_result(r)
    bound, pairs = math.inf, swept(root_pair(ri, si), math.inf, o)
    steps = one_sided_steps(ri, si, o)
    for number, step in enumerate(steps, 1):
        bound = min(bound, math.sqrt(counted_bound(pairs, k)))
        pairs = step(pairs)
        if math.isfinite(bound):
            pairs = pairs.where(F.col("mind2") <= square(bound))
        if number < len(steps):
            pairs = cut(pairs)
            if trace is not None:
                trace.add(number, number, pairs.count(), bound)
    return ranked(ordered_limit(pairs.select("r_id", "s_id", F.col("mind2").alias("d2")), k))


def onesided_cursor(r: DataFrame, s: DataFrame, page: int, leaf_cap: int = 256, metric: str = "l2") -> Iterator[DataFrame]:
    """Pages in ascending distance without a bound, from the pending pairs.

    Pairs of nodes, of an object and a leaf, and of objects wait until the radius reaches their
    distance. Then one node of each is expanded, whatever its children's distance; object pairs
    beyond the radius wait in segments of distance, of which only those within it are read.
    """
    o = Options(expansion="one", tie="depth", bound_source="objects", metric=metric)
    ri, si = build_index(r, leaf_cap), build_index(s, leaf_cap)
    if not ri.stats.n or not si.stats.n:
        return
    steps = one_sided_steps(ri, si, o)
    pending: list[DataFrame | None] = [cut(swept(root_pair(ri, si), math.inf, o)), *[None] * (len(steps) - 1)]
    stats = PairStats(ri.stats, si.stats)
    limit, step = stats.diameter() + 1, stats.density(metric) * page
    far = SegmentTable(r.sparkSession, page, stats.density(metric))
    low2, radius, given = -1.0, math.sqrt(step), 0
    ready: DataFrame | None = None
    last: tuple | None = None
    try:
        while True:
            radius = min(radius, limit)
            for i, expand_one in enumerate(steps):
                if pending[i] is None:
                    continue
                near = F.col("mind2") <= square(radius)
                found, pending[i] = expand_one(pending[i].where(near)), pending[i].where(~near)
                if i + 1 == len(steps):
                    far.add(found.select("r_id", "s_id", F.col("mind2").alias("d2")))
                else:
                    pending[i + 1] = cut(found if pending[i + 1] is None else found.unionByName(pending[i + 1]))
            ring = far.upto(square(radius)).where(F.col("d2") > low2)
            left = ring if ready is None else ready.where(after(last)).unionByName(ring)
            ready, low2 = cut(left), square(radius)
            waiting = ready.count()
            while waiting >= page or (radius >= limit and waiting):
                rest = ready if last is None else ready.where(after(last))
                out = cut(ranked(rest.orderBy("d2", "r_id", "s_id").limit(page)).withColumn("rank", F.col("rank") + given))
                n = out.count()
                last = tuple(out.orderBy(F.desc("rank")).select("d2", "r_id", "s_id").first())
                given, waiting = given + n, waiting - n
                yield out
            if radius >= limit:
                return
            radius = max(math.sqrt(low2 + step), 1.2 * radius)
    finally:
        far.remove()


def after(key: tuple | None) -> Column:
    """Pairs that come after (d2, r_id, s_id) in the order of distance."""
    if key is None:
        return F.lit(True)
    d2, r, s = key
    return (F.col("d2") > d2) | ((F.col("d2") == d2) & ((F.col("r_id") > r) | ((F.col("r_id") == r) & (F.col("s_id") > s))))


def meeting_first(r: DataFrame, s: DataFrame, k: int, rows: int) -> DataFrame | None:
    """The k first pairs (r_id, s_id) of boxes that meet, or None where the first rows of r do not have so many.

    Pairs at distance 0 are ordered by identifiers. So if the rows of r of least id have k of
    them, no other row of r has one that comes before those.
    """
    few = r.select("id", *BOX).orderBy("id").limit(rows)
    pairs = sided(s, "s").join(F.broadcast(sided(few, "r")), mindist2() == 0)  # at most ``rows`` rows
    first = cut(pairs.select("r_id", "s_id").orderBy("r_id", "s_id").limit(k))
    return first if first.count() == k else None


def mbr_rank_then_refine(r: DataFrame, s: DataFrame, k: int) -> DataFrame:
    """The k pairs nearest by bounding box, then their true distances: a wrong ranking, kept as a control.

    Where nearly all boxes meet, an index cannot keep pairs apart; then the first rows of r settle the k pairs.
    """
    from nearpairs.operators.topk import sweep_topk

    if k <= 0:
        return empty_result(r)
    r, s = cut(r), cut(s)
    first = meeting_first(r, s, k, FIRST_ROWS)
    if first is None:
        first = sweep_topk(r, s, k).select("r_id", "s_id")
    shape = lambda v, t: v.select(F.col("id").alias(f"{t}_id"), F.col("geom").alias(f"{t}_geom"))
    few = F.broadcast(first).join(shape(r, "r"), "r_id").join(shape(s, "s"), "s_id")  # k rows
    return ranked(few.select("r_id", "s_id", points_dist2(F.col("r_geom"), F.col("s_geom")).alias("d2")))


def self_pairs(view: DataFrame, k: int, metric: str = "l2") -> DataFrame:
    """The k closest pairs within one view, each once, with r_id < s_id.

    Every pair of the plain join stands twice and every row once with itself, so a radius
    that holds n + 2k pairs of the join holds the answer.
    """
    stats = pair_stats(view, view)
    n = stats.r.n
    if k <= 0 or n < 2:
        return empty_result(view)
    k, radius, limit = min(k, n * (n - 1) // 2), max(1.0, math.sqrt(2 * k * stats.density(metric))), stats.diameter() + 1
    while True:
        radius = min(radius, limit)
        pairs = cut(band_join(view, view, radius, metric).where("r_id < s_id"))
        if pairs.count() >= k or radius >= limit:
            return ranked(ordered_limit(pairs, k))
        radius *= 1.6
