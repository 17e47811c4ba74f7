"""Packing documents into windows: non-negative least squares over length patterns.

Texts are encoded once. A document of more than a window is cut into full windows and a
remainder, so what has to be packed is known from the histogram of piece lengths, which
has at most ``window`` entries whatever the size of the input. On the driver:

* patterns are enumerated: two or three lengths present in the histogram that fill a
  window exactly, the best supported ``max_patterns`` of them;
* non-negative repeat counts are fitted so that the patterns' lengths add up to the
  histogram in the least-squares sense (accelerated projected gradient);
* counts are rounded down, never beyond what is there;
* what is left is packed greedily, longest length first with the longest that still
  fits, a whole run of equal sequences at a time.

The plan says which ranks of a length go to which sequences. It has a bounded number
of rows and is broadcast; pieces get their rank within their length by
``number_within``, so no length, however frequent, meets in one task.

Cases: a null text counts as empty and has the end id only; repeated rows are packed
each; an empty table gives no rows; further columns of the input are dropped.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nearpairs.llm.common import cut, number_within, small_batches
from nearpairs.llm.encoding import encoded

PIECES = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long"


def cut_pieces(docs: DataFrame, path: str, end_id: int, window: int, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Rows (doc_id, start, length, ids_crc32, doc_tokens): each document's windows and remainder."""
    end = np.array([end_id], "<u4").tobytes()

    def pieces(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        schema = pa.schema([("doc_id", pa.int64()), ("start", pa.int64()), ("length", pa.int64()), ("ids_crc32", pa.int64()), ("doc_tokens", pa.int64())])
        for batch in batches:
            for at in range(0, batch.num_rows, 512):
                part, rows = batch.slice(at, 512), []
                for doc, ids in zip(part.column(0).to_pylist(), encoded(part.column(1).to_pylist(), path), strict=True):
                    ids += end
                    for k in range(0, len(ids), 4 * window):
                        piece = ids[k : k + 4 * window]
                        rows.append((doc, k // 4, len(piece) // 4, zlib.crc32(piece), len(ids) // 4))
                columns = list(zip(*rows, strict=True))
                yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in columns], schema=schema)

    return docs.select(F.col(key).cast("long").alias("doc_id"), F.col(text).alias("text")).mapInArrow(pieces, PIECES)


def patterns(histogram: np.ndarray, most: int) -> np.ndarray:
    """Rows of three lengths (0: none) that fill a window; histogram[l] counts pieces of length l."""
    window = len(histogram) - 1
    there = np.flatnonzero(histogram[:window] > 0)
    there = there[there > 0]
    pairs = there[(there * 2 <= window) & np.isin(window - there, there)]
    found = [np.stack([pairs, window - pairs, np.zeros_like(pairs)], 1)]
    short = there[there * 3 <= window]
    for a in short.tolist():
        b = there[(there >= a) & (there * 2 <= window - a)]
        b = b[histogram[window - a - b] > 0]
        found.append(np.stack([np.full_like(b, a), b, window - a - b], 1))
    every = np.concatenate(found)
    support = np.minimum(histogram[every[:, 0]], np.minimum(histogram[every[:, 1]], np.where(every[:, 2] > 0, histogram[every[:, 2]], np.inf)))
    return every[np.argsort(-support, kind="stable")[:most]]


def repeat_counts(rows: np.ndarray, histogram: np.ndarray, rounds: int = 300) -> np.ndarray:
    """Non-negative counts of the patterns whose lengths fit the histogram best in least squares."""
    goal = histogram.astype(float).copy()
    goal[0] = 0.0
    used = rows > 0

    def lengths_of(x: np.ndarray) -> np.ndarray:
        total = np.bincount(rows.ravel(), weights=(used * x[:, None]).ravel(), minlength=len(histogram))
        total[0] = 0.0
        return total

    x = v = np.zeros(len(rows))
    # The largest eigenvalue is at most the largest sum of |entries| over rows of A'A.
    degree = np.bincount(rows.ravel(), weights=used.ravel(), minlength=len(histogram))
    step = 1.0 / max(1.0, (degree[rows] * used).sum(1).max()) if len(rows) else 1.0
    t = 1.0
    for _ in range(rounds if len(rows) else 0):
        gap = lengths_of(v) - goal
        fresh = np.maximum(0.0, v - step * (gap[rows] * used).sum(1))
        after = (1 + (1 + 4 * t * t) ** 0.5) / 2
        v, x, t = fresh + (t - 1) / after * (fresh - x), fresh, after
    return x


def plan_sequences(histogram: np.ndarray, max_patterns: int = 20_000) -> list[tuple[list[int], int]]:
    """(lengths of a sequence, how many such sequences) that use up the histogram exactly."""
    left = histogram.astype(np.int64).copy()
    window = len(left) - 1
    plan = [([window], int(left[window]))] if left[window] else []
    left[window] = left[0] = 0
    rows = patterns(left, max_patterns)
    counts = np.floor(repeat_counts(rows, left) + 1e-9).astype(np.int64)
    for k in np.argsort(-counts, kind="stable"):
        if counts[k] <= 0:
            break
        lengths, times = np.unique(rows[k][rows[k] > 0], return_counts=True)
        n = min(int(counts[k]), int((left[lengths] // times).min()))
        if n > 0:
            left[lengths] -= n * times
            plan.append((np.repeat(lengths, times)[::-1].tolist(), n))
    while left.any():
        room, chosen, spare = window, [], left.copy()
        while room > 0 and len(fits := np.flatnonzero(spare[: room + 1])):
            longest = int(fits[-1])
            chosen.append(longest)
            spare[longest] -= 1
            room -= longest
        lengths, times = np.unique(chosen, return_counts=True)
        n = int((left[lengths] // times).min())
        left[lengths] -= n * times
        plan.append((chosen, n))
    return plan


def pack(docs: DataFrame, path: str, end_id: int = 1, window: int = 2048, key: str = "doc_id", text: str = "text", max_patterns: int = 20_000) -> DataFrame:
    """One row per piece: doc_id, start, length, ids_crc32, doc_tokens, sequence_id and offset."""
    small_batches(docs.sparkSession)
    pieces = cut(cut_pieces(docs, path, end_id, window, key, text))
    histogram = np.zeros(window + 1, np.int64)
    for r in pieces.groupBy("length").count().collect():  # window rows at most
        histogram[r["length"]] = r["count"]
    taken = np.zeros(window + 1, np.int64)
    placed, sequence = [], 0
    for lengths, n in plan_sequences(histogram, max_patterns):
        offset = 0
        for length in lengths:
            placed.append((length, int(taken[length]), int(taken[length] + n), sequence, offset))
            taken[length] += n
            offset += length
        sequence += n
    spark = docs.sparkSession
    plan = spark.createDataFrame(placed, "_length long, _from long, _to long, _sequence long, offset long")
    ranked = number_within(pieces, ["length"], ["doc_id", "start", "ids_crc32"], "_rank")
    inside = (F.col("length") == F.col("_length")) & (F.col("_rank") >= F.col("_from")) & (F.col("_rank") < F.col("_to"))
    return ranked.join(F.broadcast(plan), inside).select(
        F.col("doc_id").alias(key), "start", "length", "ids_crc32", "doc_tokens", (F.col("_sequence") + F.col("_rank") - F.col("_from")).alias("sequence_id"), "offset"
    )
