"""Top-k pairs of vectors in many dimensions.

A part of both sides is compared first; the k-th distance of its pairs bounds the answer.
Both sides are then dealt into bins as wide as the bound along the component that varies
most, so only vectors in neighbouring bins meet. One component says little about a distance
in many dimensions, so a bin may hold nearly all vectors: bins are cut into chunks, and
each task compares one chunk of either side by matrix operations and keeps its k best.
Nothing is collected but a bounded sample and two counts.
"""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from nearpairs.session import cut

#: Vectors of one side that a task compares, and of the sample that chooses the component.
CHUNK_ROWS, SAMPLE_ROWS = 4096, 1_000

#: Pairs whose exact distance is taken at a time; copies on both sides make many at the same distance.
PAIR_ROWS = 1 << 16
FOUND = "r_id long, s_id long, dist double"


def unit(view: DataFrame) -> DataFrame:
    """Vectors scaled to length 1; those of length 0 have no direction and are left out."""
    length = F.sqrt(F.aggregate("v", F.lit(0.0), lambda t, x: t + x * x))
    return view.withColumn("_l", length).where("_l > 0").select("id", F.transform("v", lambda x: x / F.col("_l")).alias("v"))


def best_pairs(a: pd.DataFrame, b: pd.DataFrame, k: int, cosine: bool, bound: float, step: int = 512) -> pd.DataFrame:
    """The k pairs of least distance, rounded to six digits, among those within bound."""
    kept = pd.DataFrame({"r_id": pd.Series(dtype="int64"), "s_id": pd.Series(dtype="int64"), "dist": pd.Series(dtype="float64")})
    if not len(a) or not len(b):
        return kept
    other, ids = np.stack(b["v"].to_numpy()), b["id"].to_numpy()
    norms = (other**2).sum(1)
    for at in range(0, len(a), step):
        part = a.iloc[at : at + step]
        own = np.stack(part["v"].to_numpy())
        rough = np.maximum(0, (own**2).sum(1)[:, None] + norms[None] - 2 * own @ other.T)
        some = min(k, rough.size)
        limit = min(bound * bound, np.partition(rough, some - 1, axis=None)[some - 1])
        i, j = np.nonzero(rough <= limit * (1 + 1e-9) + 1e-5)  # with what rounds to the same
        for first in range(0, len(i), PAIR_ROWS):
            x, y = i[first : first + PAIR_ROWS], j[first : first + PAIR_ROWS]
            near, far = own[x], other[y]
            dist = 1 - (near * far).sum(1) if cosine else np.sqrt(((near - far) ** 2).sum(1))
            found = pd.DataFrame({"r_id": part["id"].to_numpy()[x], "s_id": ids[y], "dist": np.round(dist, 6)})
            kept = pd.concat([kept, found]).sort_values(["dist", "r_id", "s_id"]).head(k)
    return kept


def vector_topk(r: DataFrame, s: DataFrame, k: int, metric: str = "l2", chunk_rows: int = CHUNK_ROWS) -> DataFrame:
    """rank, r_id, s_id, dist of views with id and v (array<double>); metric l2 or cosine.

    Both views may be parts of one table: a cogroup of columns that stem from the same one loses
    the right side's, so those get names of their own.
    """
    if metric not in ("l2", "cosine"):
        raise ValueError(f"no such metric: {metric}")
    cosine = metric == "cosine"
    r, s = (cut(unit(v) if cosine else v.select("id", "v")) for v in (r, s))
    n_r, n_s = r.count(), s.count()
    sample = [x["v"] for x in s.limit(SAMPLE_ROWS).collect()]
    if k <= 0 or not n_r or not n_s:
        return r.sparkSession.createDataFrame([], "rank long, r_id long, s_id long, dist double")
    component = int(np.var(np.array(sample, float), axis=0).argmax())

    def compare(left: DataFrame, right: DataFrame, bound: float) -> DataFrame:
        keys = ["bin", "i", "j"]

        def work(a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
            return best_pairs(a, b.rename(columns={"_id": "id", "_v": "v"}), k, cosine, bound)

        right = right.select(F.col("id").alias("_id"), F.col("v").alias("_v"), *[F.col(c) for c in keys])
        return left.groupBy(*keys).cogroup(right.groupBy(*keys)).applyInPandas(work, FOUND)

    def part(view: DataFrame, n: int) -> DataFrame:
        few = view if n <= chunk_rows else view.where(F.pmod(F.xxhash64("id"), F.lit(-(-n // chunk_rows))) == 0)
        return few.withColumns({"bin": F.lit(0), "i": F.lit(0), "j": F.lit(0)})

    first = compare(part(r, n_r), part(s, n_s), math.inf)
    if n_r <= chunk_rows and n_s <= chunk_rows:
        every = first
    else:
        last = first.orderBy("dist").limit(k).agg(F.count("*").alias("n"), F.max("dist").alias("d")).first()
        bound = math.inf if last["n"] < k else (math.sqrt(2 * (last["d"] + 1e-6)) if cosine else last["d"]) + 1e-6  # distances are rounded
        place = F.floor(F.col("v")[component] / bound) if math.isfinite(bound) and bound > 0 else F.lit(0)
        r, s = (v.withColumn("bin", place.cast("long")) for v in (r, s))
        most = lambda v: v.groupBy("bin").count().agg(F.max("count")).first()[0]
        pieces = {"i": -(-most(r) // chunk_rows), "j": -(-most(s) // chunk_rows)}
        chunk = lambda c: F.pmod(F.xxhash64("id", F.lit(c)), F.lit(pieces[c])).cast("int").alias(c)
        every_one = lambda c: F.explode(F.sequence(F.lit(0), F.lit(pieces[c] - 1))).alias(c)
        left = r.select("id", "v", "bin", chunk("i"), every_one("j"))
        around = F.explode(F.array(F.col("bin") - 1, F.col("bin"), F.col("bin") + 1)) if math.isfinite(bound) and bound > 0 else F.col("bin")
        right = s.withColumn("bin", around).select("id", "v", "bin", chunk("j"), every_one("i"))
        every = compare(left, right, bound)
    few = every.orderBy("dist", "r_id", "s_id").limit(k)
    return few.select(F.row_number().over(Window.orderBy("dist", "r_id", "s_id")).cast("long").alias("rank"), "r_id", "s_id", "dist")
