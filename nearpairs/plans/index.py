"""Packed index: objects in tiles, tiles in a tree, all as tables.

Objects are dealt by ranges of x (ties broken by y and id, so equal points do not fill
one strip), sorted by y within a strip and cut into leaves of ``leaf_cap``. A leaf is
(strip, tile); a node one level up is (strip / side, tile / side), so parents follow from
identifiers and no pointer is stored. Other packings deal by a space-filling curve or by
a uniform grid. Strips are sized so that a strip has about as many leaves as there are
strips; each level above the leaves has fanout times fewer rows.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nearpairs.functions.geometry import BOX, hilbert_key, zorder_key
from nearpairs.plans.bounds import SideStats, side_stats
from nearpairs.session import cut

PACKINGS = ("str", "zorder", "hilbert", "grid")


@dataclass
class TileIndex:
    """objects: id, box, further columns, strip, tile. levels[0] holds the leaves, the last one the root.

    counts has the rows of each level; sides, by how much strip and tile of a level are
    divided for its parents.
    """

    objects: DataFrame
    levels: list[DataFrame]
    counts: list[int]
    sides: list[tuple[int, int]]
    stats: SideStats

    @property
    def height(self) -> int:
        return len(self.levels)

    def write(self, path: str) -> None:
        """Objects partitioned by strip and sorted by tile, one table per level."""
        self.objects.repartition("strip").sortWithinPartitions("tile").write.mode("overwrite").partitionBy("strip").parquet(f"{path}/objects")
        for k, level in enumerate(self.levels):
            level.write.mode("overwrite").parquet(f"{path}/level={k}")

    @classmethod
    def read(cls, spark, path: str, sides: list[tuple[int, int]]) -> TileIndex:
        """The index written to path; ``sides`` as it was."""
        objects = spark.read.parquet(f"{path}/objects")
        levels = [spark.read.parquet(f"{path}/level={k}") for k in range(len(sides) + 1)]
        top = levels[-1].first()
        return cls(objects, levels, [level.count() for level in levels], sides, SideStats(top["n"], *[float(top[b]) for b in (*BOX, "extent")]))


def _boxes(df: DataFrame, n, extent) -> DataFrame:
    bounds = [(F.min if b.endswith("lo") else F.max)(b).alias(b) for b in BOX]
    return df.groupBy("strip", "tile").agg(*bounds, n.alias("n"), F.count("*").alias("children"), F.max(extent).alias("extent"))


def build_index(view: DataFrame, leaf_cap: int = 256, fanout: int = 256, packing: str = "str") -> TileIndex:
    """Index a view with columns id and the box."""
    if packing not in PACKINGS:
        raise ValueError(f"no such packing: {packing}")
    stats = side_stats(view)
    leaves = max(1, math.ceil(stats.n / leaf_cap))
    x, y = (F.col("xlo") + F.col("xhi")), (F.col("ylo") + F.col("yhi"))
    if packing == "grid":
        cells = max(1, math.ceil(math.sqrt(leaves)))
        cell = lambda v, lo, hi: F.least(F.floor((v / 2 - lo) * cells / max(hi - lo, 1)), F.lit(cells - 1)).cast("int")
        placed = view.withColumns({"strip": cell(x, stats.xlo, stats.xhi), "tile": cell(y, stats.ylo, stats.yhi)})
    else:
        strips = max(1, math.ceil(math.sqrt(leaves)))
        if packing == "str":
            keys, inner = [x, y, F.col("id")], [y, x, F.col("id")]
        else:
            bits = 12
            unit = lambda v, lo, hi: F.floor((v / 2 - lo) * ((1 << bits) - 1) / max(hi - lo, 1)).cast("long")
            curve = (zorder_key if packing == "zorder" else hilbert_key)(unit(x, stats.xlo, stats.xhi), unit(y, stats.ylo, stats.yhi), bits)
            view = view.withColumn("_key", curve)
            keys = inner = [F.col("_key"), F.col("id")]
        dealt = view.repartitionByRange(strips, *keys).sortWithinPartitions(*inner)
        place = F.monotonically_increasing_id().bitwiseAND(F.lit((1 << 33) - 1))
        placed = dealt.withColumns({"strip": F.spark_partition_id(), "tile": F.floor(place / leaf_cap).cast("int")}).drop("_key")
    objects = cut(placed)
    half = max(2, math.isqrt(fanout))
    levels = [cut(_boxes(objects, F.count("*"), F.greatest(F.col("xhi") - F.col("xlo"), F.col("yhi") - F.col("ylo"))))]
    counts, sides = [], []
    while True:
        seen = levels[-1].agg(F.count("*").alias("n"), F.max("tile").alias("tile")).first()
        counts.append(seen["n"])
        if seen["n"] <= 1:
            return TileIndex(objects, levels, counts, sides, stats)
        if len(counts) > 1 and counts[-1] >= counts[-2]:  # cannot happen while strips or tiles differ
            raise RuntimeError("the index does not shrink")
        # Along a curve tiles go up first, then strips.
        side = (half, half) if packing in ("str", "grid") else (1, fanout) if seen["tile"] else (fanout, 1)
        sides.append(side)
        up = levels[-1].withColumns({"strip": F.floor(F.col("strip") / side[0]).cast("int"), "tile": F.floor(F.col("tile") / side[1]).cast("int")})
        levels.append(cut(_boxes(up, F.sum("n"), F.col("extent"))))
