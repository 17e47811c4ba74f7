"""Distance joins by cells: a theta join turned into an equi-join.

Space is cut into square cells no narrower than the distance asked for. One side goes to
the cells its boxes touch, the other to those its boxes touch when grown by the distance;
rows that meet in a cell are compared. A pair that meets in several cells counts in one
of them only, the cell of the larger of both low corners. Skewed cells are left to
adaptive skew-join splitting, which this join admits.
"""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nearpairs.functions.geometry import BOX, axis_gap, mindist2, points_dist2, square


def sided(view: DataFrame, tag: str, extra: tuple[str, ...] = ()) -> DataFrame:
    return view.select(*[F.col(c).alias(f"{tag}_{c}") for c in ("id", *BOX, *extra)])


def cell_width(radius: float, extent: float = 0.0) -> int:
    return max(1, math.ceil(radius), math.ceil(extent))


def _celled(side: DataFrame, tag: str, width: int, grow: int, axes: str) -> DataFrame:
    """One row per cell that a box, grown on all sides, touches."""
    out = side
    for a in axes:
        low = F.floor((F.col(f"{tag}_{a}lo") - grow) / width).cast("long")
        high = F.floor((F.col(f"{tag}_{a}hi") + grow) / width).cast("long")
        out = out.withColumn(f"_first_{a}", low).withColumn(f"_cell_{a}", F.explode(F.sequence(low, high)))
    return out


def extent_of(*views: DataFrame) -> float:
    """The longest side of any box."""
    return float(max((v.agg(F.max(F.greatest(F.col("xhi") - F.col("xlo"), F.col("yhi") - F.col("ylo")))).first()[0] or 0) for v in views))


def candidates(r: DataFrame, s: DataFrame, radius: float, extent: float = 0.0, axes: str = "xy", extra: tuple[str, ...] = ()) -> DataFrame:
    """Pairs of boxes that meet in a cell: all pairs within radius and some more, each once."""
    width = cell_width(radius, extent)
    reach = math.ceil(radius)
    left = _celled(sided(r, "r", extra), "r", width, 0, axes)
    right = _celled(sided(s, "s", extra), "s", width, reach, axes)
    keys = [f"_cell_{a}" for a in axes]
    left = left.withColumnsRenamed({f"_first_{a}": f"_rfirst_{a}" for a in axes})
    right = right.withColumnsRenamed({f"_first_{a}": f"_sfirst_{a}" for a in axes})
    pairs = left.join(right, keys)
    for a in axes:
        pairs = pairs.where(F.col(f"_cell_{a}") == F.greatest(f"_rfirst_{a}", f"_sfirst_{a}"))
    return pairs.drop(*keys, *[f"_rfirst_{a}" for a in axes], *[f"_sfirst_{a}" for a in axes])


def band_join(r: DataFrame, s: DataFrame, radius: float, metric: str = "l2", axes: str = "xy", extent: float | None = None, geom: bool = False) -> DataFrame:
    """All pairs (r_id, s_id, d2) with distance at most radius. The cheap tests of axis gaps come first."""
    extent = extent_of(r, s) if extent is None else extent
    pairs = candidates(r, s, radius, extent, axes, ("geom",) if geom else ())
    limit = square(radius)
    near = (axis_gap("r", "s", "x") <= radius) & (axis_gap("r", "s", "y") <= radius)
    d2 = F.when(near, mindist2(metric=metric))
    found = pairs.withColumn("d2", d2).where(F.col("d2") <= limit)
    if geom:
        found = found.withColumn("d2", points_dist2(F.col("r_geom"), F.col("s_geom"))).where(F.col("d2") <= limit)
    return found.select("r_id", "s_id", "d2")


def interval_overlap(r: DataFrame, s: DataFrame) -> DataFrame:
    """Pairs (r_id, s_id) of boxes that intersect."""
    return band_join(r, s, 0.0).select("r_id", "s_id")


def sweep_pairs(r: DataFrame, s: DataFrame, axis: str, axis_cut: float, real_cut: float, metric: str = "l2") -> DataFrame:
    """One plane sweep over two whole lists: bins on one axis, then the axis gap, then the distance."""
    pairs = candidates(r, s, axis_cut, extent_of(r, s), axis)
    d2 = F.when(axis_gap("r", "s", axis) <= axis_cut, mindist2(metric=metric))
    return pairs.withColumn("d2", d2).where(F.col("d2") <= square(real_cut)).select("r_id", "s_id", "d2")


def within_semi(r: DataFrame, s: DataFrame, radius: float, metric: str = "l2") -> DataFrame:
    """Rows of r with a partner in s within radius."""
    near = band_join(r, s, radius, metric).select(F.col("r_id").alias("id"))
    return r.join(near, "id", "left_semi")


def within_anti(r: DataFrame, s: DataFrame, radius: float, metric: str = "l2") -> DataFrame:
    """Rows of r without a partner in s within radius."""
    near = band_join(r, s, radius, metric).select(F.col("r_id").alias("id"))
    return r.join(near, "id", "left_anti")


def outer_band_join(r: DataFrame, s: DataFrame, radius: float, metric: str = "l2") -> DataFrame:
    """band_join, and rows of r without a partner with nulls."""
    pairs = band_join(r, s, radius, metric)
    lonely = r.join(pairs.select(F.col("r_id").alias("id")), "id", "left_anti")
    return pairs.unionByName(lonely.select(F.col("id").alias("r_id"), F.lit(None).cast("long").alias("s_id"), F.lit(None).cast("long").alias("d2")))


def candidate_count(r: DataFrame, s: DataFrame, radius: float) -> int:
    """About how many pairs ``candidates`` compares: cell counts multiplied over a 3 x 3 neighbourhood."""
    width = cell_width(radius)
    cell = lambda n: F.floor((F.col(n + "lo") + F.col(n + "hi")) / (2 * width)).cast("long")
    a = r.groupBy(cell("x").alias("x"), cell("y").alias("y")).agg(F.count("*").alias("a"))
    b = s.groupBy(cell("x").alias("x"), cell("y").alias("y")).agg(F.count("*").alias("b"))
    return int(a.join(b, ["x", "y"]).agg(F.sum(F.col("a") * F.col("b"))).first()[0] or 0) * 9


def ordered_limit(pairs: DataFrame, k: int, ties: str = "strict") -> DataFrame:
    """The k first pairs by (d2, r_id, s_id); with_ties keeps all at the k-th distance as well, any
    takes whichever pairs at the k-th distance come first, without sorting by identifiers."""
    if ties == "with_ties":
        last = pairs.orderBy("d2").limit(k).agg(F.max("d2")).first()[0]
        return pairs.where(F.col("d2") <= last) if last is not None else pairs.limit(0)
    if ties == "any":
        return pairs.orderBy("d2").limit(k)
    if ties != "strict":
        raise ValueError(f"no such ties: {ties}")
    return pairs.orderBy("d2", "r_id", "s_id").limit(k)


def ranked(pairs: DataFrame) -> DataFrame:
    """rank, r_id, s_id, d2, dist of at most k pairs: they are few, so one window numbers them."""
    from pyspark.sql import Window

    number = F.row_number().over(Window.orderBy("d2", "r_id", "s_id")).cast("long")
    return pairs.select(number.alias("rank"), "r_id", "s_id", F.col("d2").cast("long").alias("d2"), F.sqrt(F.col("d2").cast("double")).alias("dist"))


def nearest_per_row(r: DataFrame, s: DataFrame, n: int = 1, radius: float | None = None, metric: str = "l2") -> DataFrame:
    """The n nearest of s for each row of r: (r_id, s_id, d2, nth).

    Rings of growing radius; rows that have n partners within the radius are done and
    leave. The loop ends when all are or the radius spans everything.
    """
    from pyspark.sql import Window

    from nearpairs.plans.bounds import pair_stats
    from nearpairs.session import cut

    stats = pair_stats(r, s)
    limit = stats.diameter() + 1
    radius = radius or max(1.0, math.sqrt(n * stats.shared_area() / max(1, stats.s.n)))
    extent, left, parts = extent_of(r, s), r, []
    best = Window.partitionBy("r_id").orderBy("d2", "s_id")
    while True:
        radius = min(radius, limit)
        found = band_join(left, s, radius, metric, extent=extent).withColumn("nth", F.row_number().over(best)).where(F.col("nth") <= n)
        if radius >= limit:
            parts.append(found)
            break
        found = cut(found)
        done = found.where(F.col("nth") == min(n, max(1, stats.s.n))).select(F.col("r_id").alias("id"))
        parts.append(found.join(done.select(F.col("id").alias("r_id")), "r_id", "left_semi"))
        left = cut(left.join(done, "id", "left_anti"))
        if left.isEmpty():
            break
        radius *= 3
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def nearest_in_group(r: DataFrame, s: DataFrame, n: int, group: str, metric: str = "l2") -> DataFrame:
    """The n nearest of s for each row of r among those of its group: (r_id, s_id, d2).

    A lateral join by group would pair up the whole group, so it is a join by group and cell of x, with a
    radius that grows. Rows that have n partners within it, or as many as their group has, are done and leave.
    """
    from pyspark.sql import Window

    from nearpairs.plans.bounds import pair_stats
    from nearpairs.session import cut

    stats, extent = pair_stats(r, s), extent_of(s)
    limit = stats.diameter() + 1
    sizes = s.groupBy(group).agg(F.least(F.count("*"), F.lit(n)).alias("_need"))
    left = cut(r.select("id", *BOX, group).join(sizes, group).withColumn("_row", F.monotonically_increasing_id()))
    groups = max(1, sizes.count())
    radius = max(1.0, 4.0 * n * groups * (stats.s.xhi - stats.s.xlo) / max(1, stats.s.n))
    best = Window.partitionBy("_row").orderBy("d2", "s_id")
    out = None
    while True:
        radius = min(radius, limit)
        width, reach = cell_width(radius, extent), math.ceil(radius)
        cell = lambda x: F.floor(x / width).cast("long")  # noqa: E731, B023
        cells = F.sequence(cell(F.col("xlo") - reach - math.ceil(extent)), cell(F.col("xhi") + reach))
        own = left.withColumn("_cell", F.explode(cells)).select("_row", "_need", group, "_cell", *[F.col(c).alias(f"r_{c}") for c in ("id", *BOX)])
        other = s.select(group, cell(F.col("xlo")).alias("_cell"), *[F.col(c).alias(f"s_{c}") for c in ("id", *BOX)])
        near = own.join(other, [group, "_cell"]).select("_row", "_need", "r_id", "s_id", mindist2(metric=metric).alias("d2"))
        found = near.where(F.col("d2") <= square(radius)).withColumn("_nth", F.row_number().over(best)).where(F.col("_nth") <= n)
        found = cut(found)
        done = found.where(F.col("_nth") == F.col("_need")).select("_row")
        part = found.join(done, "_row", "left_semi").select("r_id", "s_id", "d2")
        out = part if out is None else out.unionByName(part)
        left = cut(left.join(done, "_row", "left_anti"))
        if radius >= limit or left.isEmpty():
            return out
        radius *= 4
