"""The stepwise cursor: pairs in ascending distance, k unknown.

Each step joins one more ring. Pairs within the safe radius are handed out page by page;
when they run out, the next step's cutoff comes from the correction formulas, grows at
least geometrically, and ends at the diameter of both sides. State is a few numbers and
checkpointed tables; a page is the range of (d2, r_id, s_id) after the last key.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nearpairs.operators.band import ranked
from nearpairs.operators.staged import Estimate, Rings, initial_radius
from nearpairs.operators.topk import empty_result
from nearpairs.plans.bounds import PairStats, correct_radius
from nearpairs.plans.frontier import Options, Waves
from nearpairs.plans.index import TileIndex, build_index
from nearpairs.session import cut


@dataclass
class PairCursor:
    rings: Rings | None
    stats: PairStats | None
    step: int
    growth: float
    correction: str
    first: float
    empty: DataFrame
    found: DataFrame | None = None  # all pairs within the safe radius
    n_found: int = 0
    emitted: int = 0
    last: tuple | None = None
    target: int = 0
    estimates: list[float] | None = None  # a cutoff for each step, where the caller knows better
    log: list[tuple[int, float]] = field(default_factory=list)  # (pairs handed out, cutoff) at each step

    def _widen(self) -> None:
        limit = self.stats.diameter() + 1
        self.target = self.step if not self.log else math.ceil(max(self.target * self.growth, self.target + self.step))
        if self.estimates and len(self.log) < len(self.estimates):
            e = self.estimates[len(self.log)]
        elif not self.log:
            e = self.first
        else:
            d0 = self.found.agg(F.max("d2")).first()[0] or 0
            e = correct_radius(self.target, self.n_found, math.sqrt(d0), self.stats.density(self.rings.options.metric), self.correction)
            e = max(e, 1.3 * self.rings.safe, 1.0)
        e = min(max(e, 0.0), limit)
        self.log.append((self.emitted, e))
        part = self.rings.widen(e)
        self.found = part if self.found is None else self.found.unionByName(part)
        self.n_found = self.found.count()

    def exhausted(self) -> bool:
        return self.rings is None or self.rings.safe > self.stats.diameter() and self.emitted >= self.n_found

    def fetch(self, n: int) -> DataFrame:
        """The next n pairs: rank, r_id, s_id, d2, dist; fewer at the end."""
        if self.rings is None:
            return self.empty
        while self.n_found < self.emitted + n and self.rings.safe <= self.stats.diameter():
            self._widen()
        rest = self.found
        if self.last is not None:
            d2, r, s = self.last
            rest = rest.where((F.col("d2") > d2) | ((F.col("d2") == d2) & ((F.col("r_id") > r) | ((F.col("r_id") == r) & (F.col("s_id") > s)))))
        page = cut(ranked(rest.orderBy("d2", "r_id", "s_id").limit(n)).withColumn("rank", F.col("rank") + self.emitted))
        end = page.orderBy(F.desc("rank")).select("d2", "r_id", "s_id").first()
        if end:
            self.last = tuple(end)
            self.emitted += page.count()
        return page

    def pages(self, n: int | None = None) -> Iterator[DataFrame]:
        """Pages until the product of both sides is exhausted or the consumer stops."""
        while not self.exhausted():
            page = self.fetch(n or self.step)
            if page.isEmpty():
                return
            yield page

    def close(self) -> None:
        self.rings = self.found = None


def staged_cursor(r: DataFrame, s: DataFrame, step: int = 10_000, growth: float = 1.0, est: Estimate = "uniform", correction: str = "max", options: Options | None = None, leaf_cap: int = 256, ring: str = "hold", geom: bool = False, estimates: list[float] | None = None, indexes: tuple[TileIndex, TileIndex] | None = None) -> PairCursor:
    """Open a cursor; nothing is joined before the first fetch."""
    o = options or Options(bound_source="objects")
    ri, si = indexes or (build_index(r, leaf_cap), build_index(s, leaf_cap))
    empty = empty_result(r)
    if ri.stats.n == 0 or si.stats.n == 0:
        return PairCursor(None, None, step, growth, correction, 0.0, empty)
    stats = PairStats(ri.stats, si.stats)
    e = initial_radius(est, stats, step, r, s, o.metric)
    return PairCursor(Rings(Waves(ri, si, o), geom, ring), stats, step, growth, correction, e, empty, estimates=estimates)


def write_pages(cursor: PairCursor, path: str, n: int, most: int) -> int:
    """Append pages in order to a table, one batch number per page; returns how many."""
    count = 0
    for count, page in enumerate(cursor.pages(n), 1):
        page.withColumn("batch", F.lit(count)).write.mode("append").partitionBy("batch").parquet(path)
        if count == most:
            break
    return count
