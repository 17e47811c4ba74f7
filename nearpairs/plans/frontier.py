"""Waves over the node pairs of two indexes.

All pairs that the cutoff leaves are expanded together, level by level. After each level
the cutoff is tightened from exact counts: node pairs at one level hold disjoint sets of
object pairs, n_r times n_s of them, none farther than the pair's largest distance. The
cutoff enters the next plan as a literal. A pair is dropped only if its least distance
exceeds a valid upper bound of the k-th distance (never on equality), so the rows of the
final top-k do not depend on the order of waves.
"""

from __future__ import annotations

import math
from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from nearpairs.functions.geometry import BOX, axis_gap, axis_span, maxdist2, mindist2, square
from nearpairs.functions.sweep import choose_axis
from nearpairs.plans.bounds import counted_bound
from nearpairs.plans.index import TileIndex
from nearpairs.session import cut

#: Rows of a node table that may be broadcast; each is below 100 bytes.
BROADCAST_NODES = 200_000


@dataclass
class Options:
    """How node pairs are swept and ordered."""

    metric: str = "l2"
    axis: str | None = None  # None: by index
    direction: str | None = None  # None: by end intervals
    index_mode: str = "probability"
    tie: str = "maxdist"  # maxdist, depth or none
    bound_source: str = "all"  # all: counted node pairs too; objects: object pairs only
    expansion: str = "both"  # both or one side of a pair


@dataclass
class Trace:
    """What each wave did: rows of (wave, level_r, level_s, pairs, kept, bound2)."""

    waves: list[tuple] = field(default_factory=list)

    def add(self, *row) -> None:
        self.waves.append((len(self.waves), *row))


def tagged(level: DataFrame, tag: str) -> DataFrame:
    return level.select(*[F.col(c).alias(f"{tag}_{c}") for c in ("strip", "tile", *BOX, "n")])


def root_pair(r: TileIndex, s: TileIndex) -> DataFrame:
    """The only pair at the start."""
    return tagged(r.levels[-1], "r").join(F.broadcast(tagged(s.levels[-1], "s")))


def swept(pairs: DataFrame, cutoff: float, o: Options) -> DataFrame:
    """Add the axis of each pair's sweep, its least and largest distance.

    The direction of a sweep decides in which order children meet, not which do. A wave pairs
    them all up at once, so it has none; ``choose_direction`` serves the tiers that sweep.
    """
    q = F.lit(float(cutoff) if math.isfinite(cutoff) else 1e18)
    return pairs.withColumns({"axis": choose_axis(q, o.index_mode, o.axis), "mind2": mindist2(metric=o.metric), "maxd2": maxdist2(metric=o.metric)})


def on_axis(measure: Callable[[str, str, str], Column]) -> Column:
    return F.when(F.col("axis") == "x", measure("r", "s", "x")).otherwise(measure("r", "s", "y"))


def children(pairs: DataFrame, index: TileIndex, level: int, tag: str) -> DataFrame:
    """Replace the nodes of one side by their children at ``level``."""
    below = tagged(index.levels[level], tag)
    strips, tiles = index.sides[level]
    up = below.withColumns({"_strip": F.floor(F.col(f"{tag}_strip") / strips).cast("int"), "_tile": F.floor(F.col(f"{tag}_tile") / tiles).cast("int")})
    parents = pairs.withColumnsRenamed({f"{tag}_strip": "_strip", f"{tag}_tile": "_tile"}).drop(*[f"{tag}_{c}" for c in (*BOX, "n")])
    small = index.counts[level] <= BROADCAST_NODES
    return parents.join(F.broadcast(up) if small else up, ["_strip", "_tile"]).drop("_strip", "_tile")


def below(at: tuple[int, int], o: Options) -> tuple[int, int]:
    """Levels of the children of a pair: of both nodes, or of the higher one while levels differ."""
    lr, ls = at
    down_r, down_s = lr > 0 and lr >= ls, ls > 0 and ls >= lr
    if o.expansion == "one" and down_r and down_s:
        down_s = False
    return lr - down_r, ls - down_s


def expand(pairs: DataFrame, r: TileIndex, s: TileIndex, at: tuple[int, int], axis_cut: float, real_cut: float, o: Options) -> DataFrame:
    """Children of each pair whose gap on the pair's axis is within axis_cut and, where the pairs
    have a column ``done``, beyond that: this cheap test stands before the distance."""
    lr, ls = below(at, o)
    found = pairs.drop("mind2", "maxd2")
    if lr < at[0]:
        found = children(found, r, lr, "r")
    if ls < at[1]:
        found = children(found, s, ls, "s")
    if o.expansion == "both":
        if math.isfinite(axis_cut):
            found = found.where(on_axis(axis_gap) <= axis_cut)
        if "done" in found.columns:
            found = found.where(on_axis(axis_gap) > F.col("done"))
    if math.isfinite(real_cut):
        found = found.where(mindist2(metric=o.metric) <= square(real_cut))
    return swept(found.drop("axis", "done"), min(axis_cut, real_cut), o)


@dataclass
class Waves:
    """Waves from the root pair to pairs of leaves, taken up again where a cutoff stopped them.

    Every pair that was met is kept, with its axis and with ``done``, the cutoff up to which
    its children were looked at by their gap on that axis (-1: a pair farther than the cutoff,
    still pending). Pairs whose span on the axis is longer than ``done`` are the repair set:
    when the cutoff grows, only their children in the ring beyond ``done`` are looked at, and
    what these lead to is expanded for the first time. No child pair is looked at twice.
    """

    r: TileIndex
    s: TileIndex
    options: Options
    trace: Trace | None = None
    met: dict[tuple[int, int], DataFrame] = field(default_factory=dict)
    leaves: DataFrame | None = None
    looked_at: int = 0  # child pairs that were kept, over all waves
    repaired: int = 0  # pairs that were taken up again

    def widen(self, cutoff: float = math.inf, k: int | None = None, bound: float = math.inf) -> float:
        """Find all pairs of leaves within the cutoff and the bound (and some more, by ``mind2``);
        returns the bound, lowered from counts where k is given.

        Nothing is lost by a bound that differs from wave to wave: it never lies below the k-th
        distance, so what it cuts is not asked for later on."""
        o, at, again = self.options, (self.r.height - 1, self.s.height - 1), self.leaves is not None
        tighten = k is not None and o.bound_source == "all"
        fresh = None if again else cut(swept(root_pair(self.r, self.s), min(cutoff, bound), o))
        while at != (0, 0):
            parts = [self.met[at]] if at in self.met else []
            if fresh is not None:
                parts.append(fresh.withColumn("done", F.lit(-1.0)))
            met = parts[0] if len(parts) == 1 else parts[0].unionByName(parts[1])
            if tighten:
                bound = min(bound, math.sqrt(counted_bound(met, k)))
            limit = min(cutoff, bound)
            near = F.col("mind2") <= square(limit)
            due = met.where(near & (F.col("done") < limit) & ((F.col("done") < 0) | (on_axis(axis_span) > F.col("done"))))
            if again:
                self.repaired += due.where(F.col("done") >= 0).count()
            fresh = cut(expand(due, self.r, self.s, at, limit, bound, o))
            n = fresh.count()
            self.looked_at += n
            if self.trace is not None:
                self.trace.add(*below(at, o), n, bound)
            self.met[at] = met.withColumn("done", F.when(near, F.greatest(F.col("done"), F.lit(float(limit)))).otherwise(F.col("done")))
            at = below(at, o)
        if self.leaves is None:
            self.leaves = fresh
        elif fresh is not None:
            self.leaves = cut(self.leaves.unionByName(fresh))
        if tighten:
            bound = min(bound, math.sqrt(counted_bound(self.leaves, k)))
        return bound


def descend(r: TileIndex, s: TileIndex, k: int, o: Options, trace: Trace | None = None) -> tuple[DataFrame, float]:
    """Waves from the root pair to pairs of leaves by the bound alone; returns them and the bound."""
    waves = Waves(r, s, o, trace)
    bound = waves.widen(k=k)
    return waves.leaves, bound
