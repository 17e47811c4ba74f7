"""SQL and UDF surface of the joins."""

from __future__ import annotations

import re

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf, udtf
from pyspark.sql.types import ArrayType, LongType, StructType

from nearpairs.operators.staged import staged_topk
from nearpairs.operators.topk import sweep_topk

_SHAPE = re.compile(
    r"\s*select\s+(?P<columns>.+?)\s+from\s+(?P<r>\w+)\s+(?P<ra>\w+)\s*,\s*(?P<s>\w+)\s+(?P<sa>\w+)\s+"
    r"order\s+by\s+distance\s*\(\s*(?P<p>\w+)\s*,\s*(?P<q>\w+)\s*\)\s+(?:limit|stop\s+after)\s+(?P<k>\d+)\s*;?\s*",
    re.IGNORECASE | re.DOTALL,
)


def closest_pairs_sql(spark: SparkSession, sql: str, method: str = "sweep_topk") -> DataFrame:
    """Runs ``SELECT a.x, b.y FROM r a, s b ORDER BY distance(a, b) LIMIT k`` as a distance join.

    The tables need id and a box; the join carries identifiers only and the selected columns
    are looked up for the k rows.
    """
    m = _SHAPE.fullmatch(sql)
    if not m or {m["p"], m["q"]} != {m["ra"], m["sa"]}:
        raise ValueError("expected SELECT ... FROM r a, s b ORDER BY distance(a, b) LIMIT k")
    r, s = spark.table(m["r"]), spark.table(m["s"])
    box = ["id", "xlo", "ylo", "xhi", "yhi"]
    join = {"sweep_topk": sweep_topk, "staged_topk": staged_topk}[method]
    found = F.broadcast(join(r.select(*box), s.select(*box), int(m["k"])))  # k rows
    a, b = r.alias(m["ra"]), s.alias(m["sa"])
    joined = found.join(a, F.col(f"{m['ra']}.id") == F.col("r_id")).join(b, F.col(f"{m['sa']}.id") == F.col("s_id"))
    return joined.orderBy("rank").selectExpr("rank", "dist", *[c.strip() for c in m["columns"].split(",")])


def register_functions(spark: SparkSession) -> None:
    """SQL functions on numbers and on arrays of points."""
    axis = "greatest(0, alo - bhi, blo - ahi)"
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION axis_gap(alo BIGINT, ahi BIGINT, blo BIGINT, bhi BIGINT) RETURNS BIGINT RETURN {axis}")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION point_dist2(ax BIGINT, ay BIGINT, bx BIGINT, by BIGINT) RETURNS BIGINT RETURN (ax - bx) * (ax - bx) + (ay - by) * (ay - by)")
    spark.udf.register("points_dist2", points_dist2_udf)
    spark.udf.register("k_smallest", k_smallest)
    spark.udtf.register("closest_pairs", ClosestPairs)


@pandas_udf(LongType())
def points_dist2_udf(a: pd.Series, b: pd.Series) -> pd.Series:
    """Least squared distance of two arrays of (x, y); a fallback to the Column expression."""

    def least(p, q) -> int:
        x = np.array([(e["x"], e["y"]) for e in p], np.int64)
        y = np.array([(e["x"], e["y"]) for e in q], np.int64)
        return int(((x[:, None] - y[None]) ** 2).sum(2).min())

    return pd.Series([least(p, q) for p, q in zip(a, b, strict=True)])


@pandas_udf(ArrayType(LongType()))
def k_smallest(values: pd.Series, k: pd.Series) -> list:
    """The k smallest values of a group that fits one task, ascending."""
    return np.sort(values.to_numpy())[: int(k.iloc[0]) if len(k) else 0].tolist()


@udtf
class ClosestPairs:
    """closest_pairs(TABLE rows, k): both sides in one table, told apart by a column ``side`` ('r' or 's').

    For sides that fit one task; the DataFrame joins have no such limit.
    """

    @staticmethod
    def analyze(rows, k):
        from pyspark.sql.udtf import AnalyzeResult

        return AnalyzeResult(StructType().add("r_id", LongType()).add("s_id", LongType()).add("d2", LongType()), withSinglePartition=True)

    def __init__(self):
        self.sides = {"r": [], "s": []}
        self.k = 0

    def eval(self, row, k):
        self.sides[row["side"]].append((row["id"], row["xlo"], row["ylo"], row["xhi"], row["yhi"]))
        self.k = k

    def terminate(self):
        from nearpairs.operators.bestfirst import BestFirst, Plan, Tree

        if self.k and self.sides["r"] and self.sides["s"]:
            trees = []
            for side in ("r", "s"):
                a = np.array(sorted(self.sides[side]), np.int64)
                trees.append(Tree.build(a[:, 0], a[:, 1:].astype(float)))
            for r, s, d2 in BestFirst(*trees, self.k, Plan()).finish():
                yield int(r), int(s), int(d2)


def leaf_pair_kernel(pairs: DataFrame, r: DataFrame, s: DataFrame, radius: float) -> DataFrame:
    """Sweeps each pair of leaves in one call: (r_id, s_id, d2) within radius.

    pairs has pair and the leaves r_leaf and s_leaf; r and s have leaf, id, x and y. For dense
    leaf pairs, where sorted arrays beat an equi-join on bins.
    """
    left = pairs.select("pair", F.col("r_leaf").alias("leaf")).join(r, "leaf")
    right = pairs.select(F.col("pair").alias("s_pair"), F.col("s_leaf").alias("leaf")).join(s, "leaf")

    def sweep(a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
        a, b = a.sort_values("x"), b.sort_values("x")
        x = b["x"].to_numpy()
        low = np.searchsorted(x, a["x"].to_numpy() - radius, "left")
        high = np.searchsorted(x, a["x"].to_numpy() + radius, "right")
        n = high - low
        i = np.repeat(np.arange(len(a)), n)
        j = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n) + np.repeat(low, n)
        dx, dy = a["x"].to_numpy()[i] - x[j], a["y"].to_numpy()[i] - b["y"].to_numpy()[j]
        d2 = dx * dx + dy * dy
        near = d2 <= radius * radius
        return pd.DataFrame({"r_id": a["id"].to_numpy()[i[near]], "s_id": b["id"].to_numpy()[j[near]], "d2": d2[near]})

    return left.groupBy("pair").cogroup(right.groupBy("s_pair")).applyInPandas(sweep, "r_id long, s_id long, d2 long")
