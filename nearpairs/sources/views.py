"""Views of the given tables as spatial sides.

A view has ``id`` and a box; coordinates are whole numbers (cents, minutes, days times
4,200), so squared distances are exact in 64 bits.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nearpairs.sources.numbering import numbered

#: Units to the day, which make the span of dates about as long as that of prices in cents.
DAY = 4200


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


@dataclass(frozen=True)
class SpatialView:
    """Binds columns of a table to the roles of a spatial side; null coordinates are dropped and can be counted."""

    df: DataFrame
    id: str
    x: str | None = None
    y: str | None = None
    box: tuple[str, str, str, str] | None = None  # xlo, ylo, xhi, yhi
    geom: str | None = None  # array<struct<x,y>>

    def _columns(self) -> list:
        if self.geom:
            ends = [F.expr(f"array_{m}(transform({self.geom}, p -> p.{a}))") for m, a in (("min", "x"), ("min", "y"), ("max", "x"), ("max", "y"))]
        elif self.box:
            ends = [F.expr(b) for b in self.box]
        else:
            ends = [F.expr(self.x), F.expr(self.y)] * 2
        named = [e.cast("long").alias(n) for e, n in zip(ends, ("xlo", "ylo", "xhi", "yhi"), strict=True)]
        return [F.expr(self.id).cast("long").alias("id"), *named, *([F.col(self.geom).alias("geom")] if self.geom else [])]

    def frame(self) -> DataFrame:
        return self.df.select(*self._columns()).dropna(subset=["id", "xlo", "ylo", "xhi", "yhi"])

    def dropped(self) -> int:
        """Rows without an identifier or a coordinate."""
        return self.df.select(*self._columns()).where("id is null or xlo is null or ylo is null or xhi is null or yhi is null").count()


def points(df: DataFrame, id: str, x: str, y: str) -> DataFrame:
    return SpatialView(df, id, x, y).frame()


def days(column: str) -> str:
    return f"datediff({column}, date'1995-01-01') * {DAY}"


def cents(column: str) -> str:
    return f"cast(round({column} * 100) as bigint)"


MINUTE = "timestampdiff(MINUTE, timestamp_ntz'2024-01-01 00:00:00', ts)"


#: A total order of lineitem, which has no key; whole rows are distinct.
ITEM_ORDER = ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_shipdate", "l_extendedprice", "l_quantity", "l_discount", "l_tax", "l_returnflag", "l_linestatus"]


def numbered_lineitem(spark: SparkSession, sf_dir: str) -> DataFrame:
    """l_returnflag, l_shipdate, l_extendedprice and ``id``, the row's number by all its columns."""
    return numbered(table(spark, sf_dir, "lineitem"), ITEM_ORDER, ["l_returnflag", "l_shipdate", "l_extendedprice"])


def w1(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """Orders and line items by (date, price)."""
    r = points(table(spark, sf_dir, "orders"), "o_orderkey", days("o_orderdate"), cents("o_totalprice"))
    s = points(numbered_lineitem(spark, sf_dir), "id", days("l_shipdate"), cents("l_extendedprice"))
    return r, s


def _flags(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    items = numbered_lineitem(spark, sf_dir)
    return tuple(points(items.where(F.col("l_returnflag") == flag), "id", days("l_shipdate"), cents("l_extendedprice")) for flag in ("R", "A"))


def w2(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """Returned and accepted line items: evenly spread."""
    return _flags(spark, sf_dir)


def w2z(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """w2 with the rows of least id of each side copied into the other."""
    r, s = w2(spark, sf_dir)
    n = planted_copies(spark, sf_dir)
    copied = lambda df: df.orderBy("id").limit(n).withColumn("id", F.col("id") + 1_000_000_000)
    return r.unionByName(copied(s)), s.unionByName(copied(r))


def planted_copies(spark: SparkSession, sf_dir: str) -> int:
    """50,000 copies at scale 1, where lineitem has six million rows."""
    return round(table(spark, sf_dir, "lineitem").count() / 120)


def _events(spark: SparkSession, sf_dir: str, kind: str) -> DataFrame:
    return table(spark, sf_dir, "events").where(F.col("event_type") == kind)


def w3(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """Errors and purchases by (minute, value): skewed."""
    return tuple(points(_events(spark, sf_dir, k), "event_id", MINUTE, cents("value")) for k in ("error", "purchase"))


def w4(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """Customers and suppliers by (balance, nation): few different y."""
    r = points(table(spark, sf_dir, "customer"), "c_custkey", cents("c_acctbal"), "c_nationkey * 40000")
    s = points(table(spark, sf_dir, "supplier"), "s_suppkey", cents("s_acctbal"), "s_nationkey * 40000")
    return r, s


def w5(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """English and other documents by (length, blanks): many ties and duplicates."""
    docs = table(spark, sf_dir, "documents")
    blanks = "length(text) - length(replace(text, ' ', ''))"
    return tuple(points(docs.where(test), "doc_id", "n_chars", blanks) for test in ("lang = 'en'", "lang <> 'en'"))


def w6(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """w3 with boxes as wide as the events' property k allows."""
    side = "cast(get_json_object(props, '$.k') as int) div 10"
    box = (MINUTE, cents("value"), f"{MINUTE} + {side}", f"{cents('value')} + {side}")
    return tuple(SpatialView(_events(spark, sf_dir, k), "event_id", box=box).frame() for k in ("error", "purchase"))


def w7(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """Line items of an order as one object of several points; even and odd orders."""
    point = F.struct(F.expr(days("l_shipdate")).cast("long").alias("x"), F.expr(cents("l_extendedprice")).alias("y"))
    many = table(spark, sf_dir, "lineitem").groupBy("l_orderkey").agg(F.collect_list(point).alias("geom"))
    return tuple(SpatialView(many.where(F.col("l_orderkey") % 2 == odd), "l_orderkey", geom="geom").frame() for odd in (0, 1))


def w8(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """Embeddings of labels below 5 and the others: id and v."""
    df = table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("id"), F.col("embedding").cast("array<double>").alias("v"), "label")
    return df.where("label < 5").drop("label"), df.where("label >= 5").drop("label")


def h1(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """Pages of even and odd id by (length, links)."""
    pages = table(spark, sf_dir, "pages")
    links = "(length(html) - length(replace(html, 'href', ''))) div 4"
    return tuple(points(pages.where(F.col("page_id") % 2 == odd), "page_id", "length(html)", links) for odd in (0, 1))


def h2(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """Benchmark items and English documents by (length, blanks)."""
    shape = ("length(text)", "length(text) - length(replace(text, ' ', ''))")
    return points(table(spark, sf_dir, "benchmark"), "item_id", *shape), points(table(spark, sf_dir, "documents").where("lang = 'en'"), "doc_id", *shape)


def h3(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """Conversations of even and odd id by (turns, text)."""
    whole = table(spark, sf_dir, "conversations").groupBy("conv_id").agg((F.count("turn") * 100).alias("turns"), F.sum(F.length("text")).alias("chars"))
    return tuple(points(whole.where(F.col("conv_id") % 2 == odd), "conv_id", "turns", "chars") for odd in (0, 1))


VIEWS: dict[str, Callable[[SparkSession, str], tuple[DataFrame, DataFrame]]] = {"w1": w1, "w2": w2, "w2z": w2z, "w3": w3, "w4": w4, "w5": w5, "w6": w6, "w7": w7, "w8": w8, "h1": h1, "h2": h2, "h3": h3}
