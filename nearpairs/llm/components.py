"""Connected components of an edge table, by alternating star contractions.

Each round ties every node's larger neighbours to its least neighbour and then every
node's smaller neighbours to the least of them, so the edges shrink to stars in a number
of rounds that grows with the logarithm of the longest chain. Minima are pre-aggregated
before they move, and each round's edges are written to the shared folder. Rounds go on
until nothing changes.

A node with many neighbours is a key of many rows. Minima of such nodes are broadcast to
where their edges are: nodes with more than a ``HOT``-th part of all edges, of which there
are 2 * HOT at most. The other nodes' edges are joined by shuffle.

A round costs several jobs however few the edges are. Once no more than ``FEW`` are left, one
task finishes them; that number is fixed, so the task does not grow with the input.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nearpairs.llm.common import cut, remove_folder, shared_dir

#: A node is hot if it has more than one in HOT of all edges, and LEAST_HOT at least.
HOT, LEAST_HOT = 1_000, 200

#: Edges that one task finishes.
FEW = 1 << 18


def _state(edges: DataFrame) -> tuple:
    r = edges.agg(F.count("*").alias("n"), F.bit_xor(F.xxhash64("a", "b")).alias("x")).first()
    return r["n"], r["x"]


class _Rounds:
    """Edges written to the shared folder, of which the last few tables are kept.

    A checkpoint would keep the optimizer's estimate of its size, and each join multiplies
    the estimates of its sides, so over many rounds the numbers would grow without end. What is
    read from files has the size of the files.
    """

    def __init__(self, spark: SparkSession):
        self.spark, self.folder, self.names = spark, f"{shared_dir(spark)}/components-{uuid.uuid4().hex}", []

    def keep(self, edges: DataFrame) -> DataFrame:
        path = f"{self.folder}/{len(self.names)}"
        edges.select("a", "b").write.parquet(path)
        self.names.append(path)
        if len(self.names) > 3:
            remove_folder(self.spark, self.names[-4])
        return self.spark.read.schema("a long, b long").parquet(path)

    def end(self) -> None:
        remove_folder(self.spark, self.folder)


def _with_least(edges: DataFrame, least: DataFrame, total: int) -> DataFrame:
    """edges (a, b) with m of their a; least has a, m and n, the number of edges of a."""
    bound = max(LEAST_HOT, 2 * total // HOT)
    least = cut(least)
    hot = least.where(F.col("n") > bound).select("a", F.col("m").alias("hot"))
    marked = edges.join(F.broadcast(hot), "a", "left")
    cold = marked.where("hot is null").select("a", "b").join(least.where(F.col("n") <= bound).select("a", "m"), "a")
    return marked.where("hot is not null").select("a", "b", F.col("hot").alias("m")).unionByName(cold)


def least_nodes(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(nodes of the edges, the least node of each one's component).

    In each pass every root hooks to the least root next to it, and paths are halved until
    all are of length one; only roots less than all next to them remain, half of them at most.
    """
    nodes, at = np.unique(np.concatenate([a, b]), return_inverse=True)
    left, right = at[: len(a)], at[len(a) :]
    root = np.arange(len(nodes))
    while True:
        x, y = root[left], root[right]
        if (x == y).all():
            return nodes, nodes[root]
        np.minimum.at(root, np.maximum(x, y), np.minimum(x, y))
        while (root[root] != root).any():
            root = root[root]


def _finished(edges: DataFrame) -> DataFrame:
    """Rows (node, root) of a few edges, by one task."""

    def solve(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parts = [(batch.column("a").to_numpy(), batch.column("b").to_numpy()) for batch in batches]
        if parts:
            nodes, roots = least_nodes(*(np.concatenate(side) for side in zip(*parts, strict=True)))
            yield pa.RecordBatch.from_arrays([pa.array(nodes), pa.array(roots)], names=["node", "root"])

    return edges.select("a", "b").coalesce(1).mapInArrow(solve, "node long, root long")


def connected(edges: DataFrame) -> DataFrame:
    """Rows (node, root) for every node of an edge; edges has columns a and b. The root is the least node."""
    rounds = _Rounds(edges.sparkSession)
    now = rounds.keep(edges.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct())
    state = _state(now)
    while state[0] > FEW:
        both = now.unionByName(now.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("m"), F.count("*").alias("n"))
        wide = rounds.keep(_with_least(both, least, state[0]).where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b")).where("a <> b").distinct())
        low = wide.groupBy("a").agg(F.min("b").alias("m"), F.count("*").alias("n"))
        narrow = _with_least(wide, low, state[0]).select(F.explode(F.array(F.struct("a", F.col("m").alias("b")), F.struct(F.col("b").alias("a"), F.col("m").alias("b")))).alias("e"))
        now = rounds.keep(narrow.select("e.a", "e.b").where("a <> b").distinct())
        state, before = _state(now), state
        if state == before:
            break
    if state[0] <= FEW:
        found = cut(_finished(now))
        rounds.end()
        return found
    stars = now.select(F.col("a").alias("node"), F.col("b").alias("root"))
    found = cut(stars.unionByName(now.select(F.col("b").alias("node"), F.col("b").alias("root")).distinct()))
    rounds.end()
    return found
