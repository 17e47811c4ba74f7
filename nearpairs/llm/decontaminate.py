"""Benchmark decontamination: q-gram lemma filtering and banded alignment.

An item of m characters occurs in a document within k edits only if the two share at
least m + 1 - (k + 1) q of the item's character q-grams, at diagonals (position in the
document less position in the item) that differ by k at most. Diagonals are cut into
bands that overlap by half, so one band sees all the shared q-grams of an occurrence. Bands that reach the count are regions to verify: an alignment of the whole
item against the region, banded around its diagonals, gives the least number of edits
and where the occurrence ends.

The edit budget k of an item is ``share`` of its length, rounded down. Its q is the largest
up to the given one for which the lemma still asks for a shared q-gram, m / (k + 1), so a
short item is found by shorter q-grams and none by chance only. Comparison ignores case
and takes any blank for a space.

Items form the stated query set. They are processed in blocks of at most
``block_chars`` characters, so what is broadcast has a fixed bound; documents are read
once per block and move nowhere. Each document is scanned by vector operations, and only
q-grams that occur in the block are looked at further.

Cases: null or empty texts and items match nothing; very long texts are scanned whole;
equal items are reported each; repeated rows are judged each; empty tables give no rows;
further columns are dropped by ``find_leaks`` and kept by ``drop_leaks``, whatever their
names.
"""

from __future__ import annotations

import sys
from collections.abc import Iterable, Iterator
from dataclasses import dataclass
from fractions import Fraction

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nearpairs.llm.common import give_back, small_batches

LEAKS = "doc_id long, item_id long, at long, until long, edits long"

#: Characters whose lower-case form is one character; any other stays as it is.
_plain = np.arange(0x250, dtype=np.uint32)
for _c in range(0x250):
    if len(chr(_c).lower()) == 1:
        _plain[_c] = ord(chr(_c).lower())
    if chr(_c).isspace():
        _plain[_c] = 32


def folded(text: str) -> np.ndarray:
    """Code points in lower case, blanks as spaces; as many as the text has."""
    points = np.frombuffer(text.encode("utf-32-le" if sys.byteorder == "little" else "utf-32-be", "surrogatepass"), np.uint32)
    return np.where(points < 0x250, _plain[np.minimum(points, 0x24F)], points)


def grams(points: np.ndarray, q: int) -> np.ndarray:
    """A 64-bit number for each run of q code points; equal runs have equal numbers."""
    byte = (points ^ (points >> 8) ^ (points >> 16)).astype(np.uint8).astype(np.uint64)
    out, done = byte, 1
    while done < q:
        more = min(done, q - done)
        shift = np.uint64(8 * more)
        if q > 8:
            raise ValueError("q may be 8 at most")
        out = (out[:-more] << shift) | out[more:] if more < len(out) else out[:0]
        done += more
    return out


@dataclass
class GramIndex:
    """The q-grams of those items of a block that share a q."""

    q: int
    gram: np.ndarray  # sorted
    owner: np.ndarray
    place: np.ndarray
    bits: np.ndarray  # which hash values of q-grams occur

    BITS = 20

    @classmethod
    def build(cls, q: int, numbers: list[int], items: list[np.ndarray]) -> GramIndex:
        found = [grams(items[k], q) for k in numbers]
        every = np.concatenate([np.zeros(0, np.uint64), *found])
        order = np.argsort(every, kind="stable")
        owner = np.repeat(np.array(numbers, np.int32), [len(g) for g in found])
        place = np.concatenate([np.zeros(0, np.int32), *[np.arange(len(g), dtype=np.int32) for g in found]])
        bits = np.zeros(1 << cls.BITS, bool)
        bits[cls.slot(every)] = True
        return cls(q, every[order], owner[order], place[order], bits)

    @classmethod
    def slot(cls, gram: np.ndarray) -> np.ndarray:
        return ((gram * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - cls.BITS)).astype(np.int64)

    def hits(self, points: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(item, diagonal) of each q-gram that the text shares with an item."""
        g = grams(points, self.q)
        at = np.flatnonzero(self.bits[self.slot(g)])
        low, high = np.searchsorted(self.gram, g[at], "left"), np.searchsorted(self.gram, g[at], "right")
        n = high - low
        at, low = at[n > 0], low[n > 0]
        n = n[n > 0]
        row = np.repeat(low, n) + np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
        return self.owner[row], np.repeat(at, n) - self.place[row]


@dataclass
class Block:
    """Some items and indexes of their q-grams, one for each q."""

    ids: list[int]
    items: list[np.ndarray]
    budget: list[int]
    need: list[int]
    indexes: list[GramIndex]
    masks: list[dict[int, int]]  # of each item: where each character stands, as bits

    @classmethod
    def build(cls, ids: list[int], texts: list[str], q: int, share: float) -> Block:
        items = [folded(t) for t in texts]
        size = [len(item) for item in items]
        budget = [int(Fraction(share).limit_denominator(1_000_000) * m) for m in size]
        own = [min(q, m // (k + 1)) for m, k in zip(size, budget, strict=True)]
        need = [m + 1 - (k + 1) * g for m, k, g in zip(size, budget, own, strict=True)]
        indexes = [GramIndex.build(g, [i for i, x in enumerate(own) if x == g], items) for g in sorted(set(own)) if g]
        masks: list[dict[int, int]] = [{} for _ in items]
        for k, it in enumerate(items):
            for place_of, c in enumerate(it.tolist()):
                masks[k][c] = masks[k].get(c, 0) | 1 << place_of
        return cls(ids, items, budget, need, indexes, masks)

    def hits(self, points: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        found = [i.hits(points) for i in self.indexes if len(points) >= i.q]
        return tuple(np.concatenate([np.zeros(0, np.int64), *[x[k] for x in found]]) for k in (0, 1))


def regions(item: np.ndarray, diagonal: np.ndarray, budget: np.ndarray, need: np.ndarray) -> Iterator[tuple[int, int, int]]:
    """(item, least diagonal, largest diagonal) of each band with enough shared q-grams.

    An occurrence spreads over at most 2k+1 diagonals. Bands are twice that wide and come
    in two sets, half a width apart, so one of them holds all of it.
    """
    width = 4 * budget[item] + 2
    for shift in (0, 1):
        band = (diagonal + shift * (width // 2)) // width
        found, count = np.unique((item.astype(np.int64) << 40) + band + (1 << 39), return_counts=True)
        owner = found >> 40
        enough = count >= need[owner]
        for i, b in zip(owner[enough].tolist(), ((found & ((1 << 40) - 1)) - (1 << 39))[enough].tolist(), strict=True):
            wide = 4 * int(budget[i]) + 2
            low = b * wide - shift * (wide // 2)
            yield i, low, low + wide - 1


def least_edits(masks: dict[int, int], m: int, text: list[int]) -> int:
    """Least edits between the item and any run of text: a column of the alignment is kept in the bits of two integers."""
    full, high = (1 << m) - 1, 1 << (m - 1)
    plus, minus, score = full, 0, m
    least = m
    for c in text:
        same = masks.get(c, 0)
        across = (((same & plus) + plus) ^ plus) | same
        down = same | minus
        up, off = minus | (full & ~(across | plus)), plus & across
        if up & high:
            score += 1
        elif off & high:
            score -= 1
            least = min(least, score)
        up, off = (up << 1) & full, (off << 1) & full
        plus, minus = off | (full & ~(down | up)), up & down
    return least


def align(item: np.ndarray, text: np.ndarray, low: int, high: int, pad: int) -> tuple[int, int, int]:
    """Least edits that turn item into a run of text, and where that run starts and ends.

    Only cells at diagonals from low - pad to high + pad are filled.
    """
    m, n = len(item), len(text)
    line, origin = np.zeros(n + 1, np.int64), np.arange(n + 1)
    step = np.arange(n + 1)
    for row in range(1, m + 1):
        take = line[:-1] + (text != item[row - 1])
        best, begun = line + 1, origin.copy()
        better = take < best[1:]
        best[1:][better] = take[better]
        begun[1:][better] = origin[:-1][better]
        # An inserted character costs one to the right: a running minimum of best - position.
        reach = np.minimum.accumulate(best - step)
        source = np.maximum.accumulate(np.where(best - step == reach, step, 0))
        line, origin = reach + step, begun[source]
        line[(step < row + low - pad) | (step > row + high + pad)] = m + n
    end = int(line.argmin())
    return int(line[end]), int(origin[end]), end


def exact_rows(block: Block, points: np.ndarray, first: np.ndarray, size: np.ndarray, item: np.ndarray, diagonal: np.ndarray) -> list[tuple[int, int, int, int, int]]:
    """Rows of ``scan`` of items without an edit budget: places where all q-grams of one lie in a
    row are compared as a whole; of occurrences that overlap the first stays."""
    rows = []
    key, count = np.unique((item.astype(np.int64) << 40) + diagonal + (1 << 39), return_counts=True)
    owner, place = key >> 40, (key & ((1 << 40) - 1)) - (1 << 39)
    # A q-gram that an item repeats counts at each place, so the count is a lower bound only.
    able = (count >= np.array(block.need, np.int64)[owner]) & (place >= 0)
    owner, place = owner[able], place[able]
    for i in np.unique(owner).tolist():
        own = block.items[i]
        at = place[(owner == i) & (place + len(own) <= len(points))]
        at = at[(points[at[:, None] + np.arange(len(own))] == own).all(1)]
        doc = np.searchsorted(first, at, side="right") - 1
        end = -1
        for d, a in zip(doc.tolist(), at.tolist(), strict=True):
            if a >= end and a + len(own) <= first[d] + size[d]:
                end = a + len(own)
                rows.append((d, i, a - int(first[d]), end - int(first[d]), 0))
    return rows


def scan(block: Block, texts: list[str]) -> list[tuple[int, int, int, int, int]]:
    """(text number, item number, start, end, edits) of the occurrences of the block's items."""
    points = folded("\0".join(texts))
    size = np.array([len(t) for t in texts], np.int64)
    first = np.cumsum(size + 1) - size - 1
    item, diagonal = block.hits(points)
    budget, need = np.array(block.budget, np.int64), np.array(block.need, np.int64)
    found: dict[tuple[int, int], list[tuple[int, int, int]]] = {}
    diagonal, exact = diagonal.astype(np.int64), budget[item] == 0
    rows = exact_rows(block, points, first, size, item[exact], diagonal[exact]) if exact.any() else []
    for i, low, high in regions(item[~exact], diagonal[~exact], budget, need):
        own, k = block.items[i], block.budget[i]
        m = len(own)
        begin, end = low - k, high + m + k
        d = max(0, int(np.searchsorted(first, max(0, begin), side="right")) - 1)
        while d < len(texts) and first[d] < end:
            start = max(int(first[d]), begin)
            stop = min(int(first[d] + size[d]), end)
            spots = found.get((d, i), [])
            if stop - start >= m - k and not any(e == 0 and start <= s + first[d] and t + first[d] <= stop for s, t, e in spots):
                text = points[start:stop]
                if least_edits(block.masks[i], m, text.tolist()) <= k:
                    edits, s, t = align(own, text, low - start, high - start, k)
                    base = start - int(first[d])
                    found.setdefault((d, i), []).append((base + s, base + t, edits))
            d += 1
    for (d, i), spots in found.items():
        kept: list[tuple[int, int]] = []
        for start, end, edits in sorted(spots, key=lambda s: (s[2], s[0], s[1])):
            if all(start >= t or end <= s for s, t in kept):
                rows.append((d, i, start, end, edits))
                kept.append((start, end))
    return rows


def blocks(items: DataFrame, q: int, share: float, block_chars: int, key: str, text: str) -> Iterator[Block]:
    """The items in blocks of at most block_chars characters (one item at least)."""
    ids: list[int] = []
    texts: list[str] = []
    size = 0
    for r in items.select(F.col(key).cast("long").alias("k"), F.col(text).alias("t")).where(F.length("t") > 0).orderBy("k", "t").toLocalIterator():
        if ids and size + len(r["t"]) > block_chars:
            yield Block.build(ids, texts, q, share)
            ids, texts, size = [], [], 0
        ids.append(r["k"])
        texts.append(r["t"])
        size += len(r["t"])
    if ids:
        yield Block.build(ids, texts, q, share)


def named(block: Block, docs: list[tuple[int | None, str]]) -> list[tuple]:
    """The occurrences in documents (identifier, text), with identifiers."""
    return [(docs[d][0], block.ids[i], *rest) for d, i, *rest in scan(block, [t for _, t in docs])] if docs else []


def find_leaks(docs: DataFrame, items: DataFrame, q: int = 8, share: float = 0.1, block_chars: int = 4_000_000, key: str = "doc_id", text: str = "text", item_key: str = "item_id", item_text: str = "text") -> DataFrame:
    """One row per occurrence: doc_id, item_id, at, until (characters) and edits."""
    spark = docs.sparkSession
    small_batches(spark)
    given = docs.select(F.col(key).cast("long").alias("doc_id"), F.col(text).alias("text"))
    parts = []
    for block in blocks(items, q, share, block_chars, item_key, item_text):
        shared = spark.sparkContext.broadcast(block)

        def search(batches: Iterable[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            own = shared.value
            for batch in batches:
                rows, held, size = [], [], 0
                for doc, body in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                    held.append((doc, body.as_py() or ""))
                    size += len(held[-1][1])
                    if size >= 500_000:
                        rows += named(own, held)
                        held, size = [], 0
                rows += named(own, held)
                columns = list(zip(*rows, strict=True)) or [[]] * 5
                yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in columns], names=["doc_id", "item_id", "at", "until", "edits"])

        parts.append(given.mapInArrow(search, LEAKS))
    if not parts:
        return spark.createDataFrame([], LEAKS)
    found = parts[0]
    for p in parts[1:]:
        found = found.unionByName(p)
    return found


def drop_leaks(docs: DataFrame, items: DataFrame, q: int = 8, share: float = 0.1, block_chars: int = 4_000_000, text: str = "text", item_key: str = "item_id", item_text: str = "text") -> DataFrame:
    """The documents in which no item occurs, all columns as they were; rows move nowhere."""
    spark, left = docs.sparkSession, docs
    small_batches(spark)
    for block in blocks(items, q, share, block_chars, item_key, item_text):
        shared = spark.sparkContext.broadcast(block)

        def clean(batches: Iterable[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                body = batch.column(text)
                good = np.ones(batch.num_rows, bool)
                at, held, size = 0, [], 0
                for row in range(batch.num_rows + 1):
                    if size >= 500_000 or row == batch.num_rows:
                        if held:
                            good[[at + found[0] for found in scan(shared.value, held)]] = False
                        at, held, size = row, [], 0
                    if row < batch.num_rows:
                        held.append(body[row].as_py() or "")
                        size += len(held[-1])
                yield batch.filter(pa.array(good))
            give_back()

        left = left.mapInArrow(clean, docs.schema)
    return left
