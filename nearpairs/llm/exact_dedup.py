"""Exact deduplication: tree-merge of sorted digest runs.

Each partition reduces its texts to one sorted run of digests, with the identifier to
keep and a count per digest. Runs then meet in rounds, ``fan_in`` at a time, as in a
binomial tree: a round deals rows by (merged run, lane), merges the sorted runs and
keeps one row per digest, so a digest has at most one row per run at any level and a
hot text shrinks before it moves. A lane is a slice of the digest space; the last
round's run therefore still lies in many partitions. Equal digests are accepted as
equal texts only if byte length and a second, independent hash agree as well.

The answer goes back the same way: the kept identifier reaches the first runs (one
row per digest and run) and from there the rows of that run, so no join has more rows
of one key on a side than a partition holds.

Cases: a null text counts as empty; of rows that tie on the identifier one stays, the
others are dropped; a null identifier loses against any other; an empty table gives no
rows; further columns of the input are dropped here and kept by ``drop_copies``, whatever
their names.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nearpairs.llm.common import cut, text_bytes, unused

#: What makes two texts equal: SHA-256, byte length and a second hash.
TEXT_KEY = ["digest", "n_bytes", "check"]


def _rows(docs: DataFrame, key: str, text: str, carry: list[str]) -> DataFrame:
    body = text_bytes(text)
    return docs.select(
        F.col(key).alias("doc"),
        *carry,
        F.unhex(F.sha2(body, 256)).alias("digest"),
        F.octet_length(body).cast("long").alias("n_bytes"),
        F.xxhash64(body).alias("check"),
        F.spark_partition_id().alias("run"),
        F.monotonically_increasing_id().alias("row"),
    )


def merge_runs(runs: DataFrame, keep: str, fan_in: int, lanes: int) -> DataFrame:
    """One row per text: TEXT_KEY, best struct(doc, row) and n, from runs of such rows with a column run."""
    best = F.max if keep == "max" else F.min
    left = (runs.agg(F.max("run")).first()[0] or 0) + 1
    merged = runs.withColumn("lane", F.pmod(F.xxhash64("digest"), F.lit(lanes)).cast("int"))
    while True:
        left = -(-left // fan_in)
        merged = (
            merged.withColumn("run", F.floor(F.col("run") / fan_in).cast("int"))
            .repartition("run", "lane")
            .sortWithinPartitions("run", "lane", *TEXT_KEY)
            .groupBy("run", "lane", *TEXT_KEY)
            .agg(best("best").alias("best"), F.sum("n").alias("n"))
        )
        if left <= 1:
            return merged.drop("run", "lane")


def find_copies(docs: DataFrame, keep: str = "max", key: str = "doc_id", text: str = "text", fan_in: int = 16, lanes: int = 4096) -> DataFrame:
    """One row per document: doc_id, keep_id, group_size, kept and text_sha256."""
    if keep not in ("max", "min"):
        raise ValueError("keep must be 'max' or 'min'")
    rows = cut(_rows(docs, key, text, []))
    # A missing identifier sorts below any other for "max"; for "min" it must sort above.
    rank = F.struct("doc", "row") if keep == "max" else F.struct(F.col("doc").isNull().alias("none"), "doc", "row")
    runs = rows.groupBy("run", *TEXT_KEY).agg((F.max if keep == "max" else F.min)(rank).alias("best"), F.count("*").alias("n"))
    texts = merge_runs(runs, keep, fan_in, lanes)
    down = runs.select("run", *TEXT_KEY).join(texts, TEXT_KEY)
    return rows.join(down, ["run", *TEXT_KEY]).select(
        F.col("doc").alias(key),
        F.col("best.doc").alias("keep_id"),
        F.col("n").cast("long").alias("group_size"),
        (F.col("row") == F.col("best.row")).alias("kept"),
        F.lower(F.hex("digest")).alias("text_sha256"),
    )


def drop_copies(docs: DataFrame, keep: str = "max", key: str = "doc_id", text: str = "text") -> DataFrame:
    """The documents that stay, all columns as they were; rows that repeat key and text are kept once."""
    ident, sha = unused(docs.columns, "_id", "_sha")
    found = find_copies(docs, keep, key, text)
    none = F.lit(None).cast("struct<id:string>")  # a missing identifier is not an empty one
    own = lambda c: F.when(F.col(c).isNotNull(), F.struct(F.col(c).cast("string").alias("id"))).otherwise(none)
    stay = found.where("kept").select(own(key).alias("_k"), F.col("text_sha256").alias("_s"))
    named = docs.withColumns({ident: own(key), sha: F.sha2(text_bytes(text), 256)})
    there = named[ident].eqNullSafe(stay["_k"]) & (named[sha] == stay["_s"])
    return named.join(stay, there, "left_semi").dropDuplicates([ident, sha]).drop(ident, sha)
