"""Repeated passages: merging sparse shard Burrows-Wheeler transforms by interleave refinement.

Removed is every byte covered by a string of ``length`` bytes that also starts anywhere
else in the corpus. A transform over all bytes would need one row per byte; a sparse one
does with about one row per 180. Each window of ``length`` bytes has one anchor, the
place of its least hashed ``GRAM``-byte run, leftmost of equals. The anchor is decided
by the window's content alone, so equal windows have equal anchors at equal places, and
consecutive windows that share an anchor make one suffix: the text from the anchor to
the end of its last window, in blocks of 64 bytes, with the text before the anchor,
from its first window on, as the symbol of the transform.

1. A shard is the texts that a scan task holds at a time. Its transform is the sorted list of
   its suffixes, each with its symbol. Equal suffixes with equal symbols become one row with
   a count, before and after they move, so a passage that fills a third of the corpus is a
   row per task and then one row.
2. The shards' lists meet in lanes, ranges of the order of all suffixes, so many suffixes of
   one anchor run are many lanes. In a lane the lists lie one after the other, each in its
   order, and are interleaved by refinement: one iteration per block of 64 bytes splits every
   group of suffixes that still agree and are more than one, and keeps the lists' order within
   a group. Where a group splits is the common prefix of the neighbours on both sides. No
   suffix is sorted again from its start. The first and last suffix of a lane have a neighbour
   in another one; they count as repeated until their windows are looked at.
3. Suffixes equal to another one including the symbol before them are repeated for all
   their windows. A suffix whose common prefix with a neighbour is too short for a
   window is done as well. What remains lies at the borders of repeated intervals: these
   suffixes send the hashes of their windows to their anchor run, where they are counted. An
   anchor run with more than a ``CROWD``-th part of them is cut by hash of window into parts of
   about ``LEAST_CROWD`` suffixes' windows.
4. The verdicts go back to all places of a suffix, and documents with verdicts are cut.

Hashes that decide have 128 bits together (anchor run and suffix, or anchor run and
window); strings that a polynomial modulo 2^64 cannot tell apart by their build are longer
than a suffix, which has less than 1,024 bytes for lengths up to 500. Texts move only for documents that take part, chosen by a semi-join of fixed
size. Memory of a task is bounded by the longest text.

Cases: a null text counts as empty; texts shorter than ``length`` are kept whole; rows
repeated with the same identifier are each other's copies; texts that tie have equal
results; an empty table gives no rows; further columns of the input are dropped.
"""

from __future__ import annotations

import hashlib
from collections.abc import Callable, Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nearpairs.llm.common import cut, small_batches, text_bytes
from nearpairs.llm.hashing import RunHasher, mixed

GRAM = 32
BLOCK = 64
#: Rows of the table by which rows that cannot match are left out before a shuffle.
BUCKETS = 1 << 20
#: An anchor run is crowded if it has more than one in CROWD of all suffixes to be looked at, and LEAST_CROWD at least.
CROWD, LEAST_CROWD = 1_000, 500


def _packed(data: np.ndarray) -> np.ndarray:
    """A number for each run of GRAM bytes."""
    x = data.astype(np.uint64)
    for done in (1, 2, 4):
        x = (x[:-done] << np.uint64(8 * done)) | x[done:]
    n = len(data) - GRAM + 1
    total = np.zeros(n, np.uint64)
    for k in range(0, GRAM, 8):
        total = (total ^ x[k : k + n]) * np.uint64(0x9E3779B97F4A7C15)
        total ^= total >> np.uint64(29)
    return total


def _least(values: np.ndarray, width: int) -> np.ndarray:
    """The minimum of each run of width values."""
    n = len(values) - width + 1
    padded = np.full(-(-len(values) // width) * width, np.iinfo(np.uint64).max, np.uint64)
    padded[: len(values)] = values
    rows = padded.reshape(-1, width)
    ahead = np.minimum.accumulate(rows, axis=1).ravel()
    behind = np.minimum.accumulate(rows[:, ::-1], axis=1)[:, ::-1].ravel()
    return np.minimum(behind[:n], ahead[width - 1 : width - 1 + n])


class Suffixes:
    """The suffixes of some texts: text number, first window, number of windows, anchor; and their hashes."""

    def __init__(self, texts: list[bytes], length: int):
        size = np.array([len(t) for t in texts], np.int64)
        begin = np.cumsum(size) - size
        self.data = np.frombuffer(b"".join(texts), np.uint8)
        windows = np.maximum(0, size - length + 1)
        total = int(windows.sum())
        self.text = self.first = self.count = self.anchor = np.zeros(0, np.int64)
        self.core = np.zeros(0, np.uint64)
        self.length, self.begin = length, begin
        if not total:
            return
        run = _packed(self.data)
        place = np.arange(len(run), dtype=np.uint64)
        least = _least((run & np.uint64(0xFFFFFFFF00000000)) | place, length - GRAM + 1)
        owner = np.repeat(np.arange(len(texts)), windows)
        start = np.arange(total) - np.repeat(np.cumsum(windows) - windows, windows) + begin[owner]
        anchor = (least[start] & np.uint64(0xFFFFFFFF)).astype(np.int64)
        head = np.flatnonzero(np.r_[True, (anchor[1:] != anchor[:-1]) | (owner[1:] != owner[:-1])])
        self.first, self.anchor, self.text = start[head], anchor[head], owner[head]
        self.count = np.diff(np.r_[head, total])
        self.core = mixed(run[self.anchor])

    def hashes(self) -> tuple[np.ndarray, np.ndarray]:
        """(hash of the whole suffix with the text before its anchor, hashes of its blocks as columns)."""
        blocks = -(-(self.length - GRAM) // BLOCK)
        stop = self.first + self.count - 1 + self.length
        of = RunHasher(self.data)
        before = (self.anchor - self.first).astype(np.uint64)
        full = mixed(of(self.first, stop) + before * np.uint64(0xD6E8FEB86659FD93))
        columns = np.empty((len(stop), blocks), np.uint32)
        for k in range(blocks):
            left = np.minimum(self.anchor + GRAM + k * BLOCK, stop)
            right = np.minimum(left + BLOCK, stop)
            columns[:, k] = (of(left, right) >> np.uint64(32)).astype(np.uint32)
        return full, columns


def packed_columns(columns: np.ndarray) -> np.ndarray:
    """Blocks two to a number, whose order is that of the first block, then the second."""
    if columns.shape[1] % 2:
        columns = np.c_[columns, np.zeros(len(columns), np.uint32)]
    wide = columns.astype(np.uint64)
    return ((wide[:, ::2] << np.uint64(32)) | wide[:, 1::2]).view(np.int64)


def unpacked_columns(pairs: np.ndarray, blocks: int) -> np.ndarray:
    """The blocks of packed numbers, in an order that agrees with theirs."""
    return np.stack([pairs >> 32, pairs & 0xFFFFFFFF], 2).reshape(len(pairs), -1)[:, :blocks]


def interleave(core: np.ndarray, columns: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Merge lists of suffixes: (order, common), common[i] being how many blocks the suffixes
    at i - 1 and i of that order have in common, or -1 where their anchor runs differ.

    core is ascending. Within an anchor run the shards' lists lie one after the other; each
    iteration keeps that order within what agrees so far, so it merges runs that are sorted.
    """
    n, blocks = columns.shape
    order = np.arange(n)
    common = np.full(n, blocks, np.int64)
    common[np.r_[True, core[1:] != core[:-1]][:n]] = -1
    for k in range(blocks):
        group = np.cumsum(common < k)
        many = np.bincount(group, minlength=1)[group] > 1 if n else np.zeros(0, bool)
        if not many.any():
            break
        at = np.flatnonzero(many)
        value = columns[order[at], k]
        moved = np.lexsort((value, group[at]))  # stable, and quick on runs that are sorted
        order[at] = order[at][moved]
        value, own = value[moved], group[at]
        split = np.r_[False, (value[1:] != value[:-1]) & (own[1:] == own[:-1])]
        common[at[split]] = np.minimum(common[at[split]], k)
    return order, common


def judge(core: np.ndarray, columns: np.ndarray, before: np.ndarray, seen: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray]:
    """For each distinct suffix: (repeated as a whole, to be checked window by window)."""
    order, common = interleave(core, columns)
    after = np.r_[common[1:], -1]
    best = np.empty(len(core), np.int64)
    best[order] = np.maximum(common, after)
    reach = before + GRAM + BLOCK * (best + 1)
    check = (best >= 0) & (reach >= length)
    if len(order):
        check[order[[0, -1]]] = True  # a neighbour may be in another lane
    return seen > 1, check


def _groups(batches: Iterable[pa.RecordBatch], least: int = 100_000) -> Iterator[pa.Table]:
    """Tables in which every value of the first column, by which the batches are sorted, is complete."""
    done: list[pa.RecordBatch] = []
    open_ones: list[pa.RecordBatch] = []  # of the last value so far
    value, rows = None, 0
    for batch in batches:
        if not batch.num_rows:
            continue
        values = batch.column(0).to_numpy()
        if value is not None and values[-1] == value:
            open_ones.append(batch)
            continue
        begin, value = int(np.searchsorted(values, values[-1])), values[-1]
        done += [*open_ones, batch.slice(0, begin)]
        rows = sum(b.num_rows for b in done)
        open_ones = [batch.slice(begin)]
        if rows >= least:
            yield pa.Table.from_batches(done).combine_chunks()
            done = []
    if done or open_ones:
        yield pa.Table.from_batches([*done, *open_ones]).combine_chunks()


def _chunks(batches: Iterable[pa.RecordBatch], text: int, step: int = 2_000_000) -> Iterator[tuple[pa.RecordBatch, list[bytes]]]:
    """(rows, their texts) of about step bytes."""
    for batch in batches:
        at, held, size = 0, [], 0
        for row, t in enumerate(batch.column(text)):
            held.append(t.as_py())
            size += len(held[-1])
            if size >= step:
                yield batch.slice(at, len(held)), held
                at, held, size = row + 1, [], 0
        if held:
            yield batch.slice(at, len(held)), held


def _signed(x: np.ndarray) -> pa.Array:
    return pa.array(x.view(np.int64))


def _list_suffixes(length: int) -> Callable:
    """The transforms of the shards of a task: suffixes in order, numbered by shard and place in its list."""

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part = TaskContext.get().partitionId()
        for number, (rows, texts) in enumerate(_chunks(batches, 2)):
            s = Suffixes(texts, length)
            full, columns = s.hashes()
            pairs, core = packed_columns(columns), s.core.view(np.int64)
            order = np.lexsort((*pairs.T[::-1], core))
            doc = pa.array(s.text[order])
            entry = (((part << 20) + number) << 21) + np.arange(len(order))  # a task has fewer than 2^20 shards of fewer than 2^21 suffixes
            at, before = s.first - s.begin[s.text], s.anchor - s.first
            yield pa.RecordBatch.from_arrays(
                [pa.array(core[order]), _signed(full[order]), rows.column(0).take(doc), rows.column(1).take(doc), pa.array(at[order]), pa.array(s.count[order]), pa.array(before[order]), pa.array(entry), *[pa.array(np.ascontiguousarray(pairs[order, k])) for k in range(pairs.shape[1])]],
                names=["core", "full", "kid", "h", "at", "n", "before", "entry", *[f"s{k}" for k in range(pairs.shape[1])]],
            )

    return run


def _list_places(length: int) -> Callable:
    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows, texts in _chunks(batches, 2):
            s = Suffixes(texts, length)
            full, _ = s.hashes()
            doc = pa.array(s.text)
            yield pa.RecordBatch.from_arrays([_signed(s.core), _signed(full), rows.column(0).take(doc), rows.column(1).take(doc), pa.array(s.first - s.begin[s.text]), pa.array(s.count)], names=["core", "full", "kid", "h", "at", "n"])

    return run


def _merge_lane(length: int, words: int) -> Callable:
    blocks = -(-(length - GRAM) // BLOCK)

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for table in _groups(batches):
            core = table.column("core").to_numpy()
            alone = np.r_[True, core[1:] != core[:-1]] & np.r_[core[1:] != core[:-1], True]
            alone &= (core != core[0]) & (core != core[-1])
            seen = table.column("seen").to_numpy()
            keep = np.flatnonzero(~alone | (seen > 1))
            table = table.take(pa.array(keep))
            pairs = np.stack([table.column(f"s{k}").to_numpy() for k in range(words)], 1)
            whole, check = judge(core[keep], unpacked_columns(pairs, blocks), table.column("before").to_numpy(), seen[keep], length)
            found = np.flatnonzero(whole | check)
            part = table.select(["core", "full", "kid", "h", "at", "n"]).take(pa.array(found)).combine_chunks()
            part = part.append_column("whole", pa.array(whole[found])).append_column("check", pa.array(check[found]))
            yield from part.to_batches()

    return run


def _hash_windows(length: int) -> Callable:
    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows, texts in _chunks(batches, 1):
            size = np.array([len(t) for t in texts], np.int64)
            begin = np.cumsum(size) - size
            of = RunHasher(np.frombuffer(b"".join(texts), np.uint8))
            listed = rows.column(0)
            flat = listed.flatten()
            number = np.diff(listed.offsets.to_numpy())
            at = flat.field("at").to_numpy() + np.repeat(begin, number)
            n = flat.field("n").to_numpy()
            start = np.repeat(at - np.cumsum(n) + n, n) + np.arange(n.sum())
            value = of(start, start + length)
            stop = np.cumsum(n).tolist()
            core, full, parts = (flat.field(c).to_numpy() for c in ("core", "full", "parts"))
            out: list[tuple] = []  # key, core, full, windows, their numbers where these are some only
            for i, (end, k) in enumerate(zip(stop, n.tolist(), strict=True)):
                own = value[end - k : end]
                if parts[i] == 1:
                    out.append((core[i], core[i], full[i], own.tobytes(), None))
                    continue
                lane = (own % np.uint64(parts[i])).astype(np.int64)
                order = np.argsort(lane, kind="stable")
                for some in np.split(order, np.flatnonzero(np.diff(lane[order])) + 1):
                    key = mixed(np.array([core[i]], np.int64).view(np.uint64) + np.uint64(lane[some[0]] + 1)).view(np.int64)[0]
                    out.append((key, core[i], full[i], own[some].tobytes(), some.astype(np.int32).tobytes()))
            kinds = [pa.int64(), pa.int64(), pa.int64(), pa.binary(), pa.binary()]
            columns = zip(*out, strict=True) if out else [[]] * 5
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, kinds, strict=True)], names=["key", "core", "full", "windows", "numbers"])

    return run


def _count_windows(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """A byte per window of each suffix: 1 where the same window belongs to another suffix."""
    for table in _groups(batches, 2_000):
        key, core = table.column("key").to_numpy(), table.column("core").to_numpy()
        raw = table.column("windows").to_pylist()
        n = np.array([len(r) // 8 for r in raw], np.int64)
        value = np.frombuffer(b"".join(raw), np.uint64)
        group = np.repeat(np.cumsum(np.r_[True, (core[1:] != core[:-1]) | (key[1:] != key[:-1])]), n)
        order = np.lexsort((value, group))
        same = (value[order][1:] == value[order][:-1]) & (group[order][1:] == group[order][:-1])
        again = np.zeros(len(value), np.uint8)
        again[order] = np.r_[False, same] | np.r_[same, False]
        bits = []
        for end, k, numbers in zip(np.cumsum(n).tolist(), n.tolist(), table.column("numbers").to_pylist(), strict=True):
            own = again[end - k : end]
            if numbers is not None:
                at = np.frombuffer(numbers, np.int32)
                own, found = np.zeros(int(at.max()) + 1, np.uint8), own
                own[at] = found
            bits.append(own.tobytes())
        some = np.array([b"\1" in b for b in bits], bool)
        part = table.select(["core", "full"]).append_column("bits", pa.array(bits, pa.binary())).filter(pa.array(some)).combine_chunks()
        yield from part.to_batches()


def _list_spans(length: int) -> Callable:
    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            row, start, stop = [], [], []
            at, n = batch.column("at").to_pylist(), batch.column("n").to_pylist()
            for i, bits in enumerate(batch.column("bits").to_pylist()):
                if bits is None:
                    row.append(i)
                    start.append(at[i])
                    stop.append(at[i] + n[i] - 1 + length)
                    continue
                flips = np.flatnonzero(np.diff(np.frombuffer(b"\0" + bits + b"\0", np.uint8))).tolist()
                for a, b in zip(flips[::2], flips[1::2], strict=True):
                    row.append(i)
                    start.append(at[i] + a)
                    stop.append(at[i] + b - 1 + length)
            take = pa.array(row, pa.int64())
            yield pa.RecordBatch.from_arrays([batch.column("kid").take(take), batch.column("h").take(take), pa.array(start, pa.int64()), pa.array(stop, pa.int64())], names=["kid", "h", "start", "stop"])

    return run


def _cut_texts(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        removed, runs, sums = [], [], []
        for text, spans in zip(batch.column("text"), batch.column("spans").to_pylist(), strict=True):
            body, kept, at, n = text.as_py(), hashlib.sha256(), 0, 0
            count, last = 0, -1
            for s in sorted((s["start"], s["stop"]) for s in spans):
                if s[0] > last:
                    kept.update(body[at : s[0]])
                    count += 1
                    at = last = s[0]
                if s[1] > last:
                    n += s[1] - last
                    at = last = s[1]
            kept.update(body[at:])
            removed.append(n)
            runs.append(count)
            sums.append(kept.hexdigest())
        yield pa.RecordBatch.from_arrays([batch.column("kid"), batch.column("h"), pa.array(removed, pa.int64()), pa.array(runs, pa.int64()), pa.array(sums, pa.string())], names=["kid", "h", "n_removed", "n_spans", "cut_sha256"])


def _may_match(rows: DataFrame, others: DataFrame, column: str) -> DataFrame:
    """rows without most of those whose column has no equal in others; the broadcast has BUCKETS rows at most."""
    bucket = F.pmod(F.xxhash64(column), F.lit(BUCKETS)).cast("int")
    there = others.select(bucket.alias("_bucket")).distinct()
    return rows.withColumn("_bucket", bucket).join(F.broadcast(there), "_bucket", "left_semi").drop("_bucket")


def remove_repeats(docs: DataFrame, length: int = 400, key: str = "doc_id", text: str = "text") -> DataFrame:
    """One row per document: key, n_bytes, n_removed, n_spans and kept_sha256."""
    if length < 2 * GRAM:
        raise ValueError(f"length must be {2 * GRAM} at least")
    small_batches(docs.sparkSession)
    body = text_bytes(text)
    keyed = docs.select(F.col(key).alias("_doc"), F.xxhash64(key).alias("kid"), F.xxhash64(body).alias("h"), body.alias("text"))
    scanned = keyed.where(F.octet_length("text") >= length).select("kid", "h", "text")
    words = -(-(-(-(length - GRAM) // BLOCK)) // 2)
    symbols = [f"s{k}" for k in range(words)]
    kinds = "core long, full long, kid long, h long, at long, n long, before long, entry long, "
    listed = scanned.mapInArrow(_list_suffixes(length), kinds + ", ".join(f"{s} long" for s in symbols))
    place = F.struct("kid", "h", "at")
    runs = listed.groupBy("core", "full").agg(F.count("*").alias("seen"), F.min(place).alias("place"), F.min("entry").alias("entry"), *[F.first(c).alias(c) for c in ("n", "before", *symbols)])
    lanes = runs.select("core", "full", "seen", "place.*", "n", "before", "entry", *symbols).repartitionByRange("core", *symbols, "full").sortWithinPartitions("core", "entry")
    lists = lanes.select("core", "full", "seen", "kid", "h", "at", "n", "before", *symbols)
    judged = cut(lists.mapInArrow(_merge_lane(length, words), "core long, full long, kid long, h long, at long, n long, whole boolean, check boolean"))

    checks = judged.where("check")
    per_core = checks.groupBy("core").agg(F.count("*").alias("in_core"))
    bound = max(LEAST_CROWD, checks.count() // CROWD)
    crowds = per_core.where(F.col("in_core") > bound).select("core", F.ceil(F.col("in_core") / LEAST_CROWD).alias("parts"))  # CROWD rows at most
    marked = checks.join(F.broadcast(crowds), "core", "left").withColumn("parts", F.coalesce("parts", F.lit(1)).cast("long"))
    unsure = marked.groupBy("kid", "h").agg(F.collect_list(F.struct("core", "full", "at", "n", "parts")).alias("suffixes"))
    bodies = _may_match(scanned, checks, "h").join(unsure, ["kid", "h"]).dropDuplicates(["kid", "h"])
    windows = bodies.select("suffixes", "text").mapInArrow(_hash_windows(length), "key long, core long, full long, windows binary, numbers binary")
    partly = cut(windows.repartition("key").sortWithinPartitions("key", "core").mapInArrow(_count_windows, "core long, full long, bits binary"))
    whole = judged.where("whole").select("core", "full", F.lit(None).cast("binary").alias("bits"))
    verdicts = whole.unionByName(partly.join(whole.select("core", "full"), ["core", "full"], "left_anti"))

    places = scanned.mapInArrow(_list_places(length), "core long, full long, kid long, h long, at long, n long")
    hit = _may_match(places, verdicts, "core").join(verdicts, ["core", "full"])
    spans = hit.select("kid", "h", "at", "n", "bits").mapInArrow(_list_spans(length), "kid long, h long, start long, stop long")
    per_doc = cut(spans.groupBy("kid", "h").agg(F.collect_set(F.struct("start", "stop")).alias("spans")))
    shortened = _may_match(scanned, per_doc, "h").join(per_doc, ["kid", "h"]).dropDuplicates(["kid", "h"]).mapInArrow(_cut_texts, "kid long, h long, n_removed long, n_spans long, cut_sha256 string")
    narrow = keyed.select("_doc", "kid", "h", F.octet_length("text").cast("long").alias("n_bytes"), F.sha2("text", 256).alias("sha"))
    zero = lambda c: F.coalesce(F.col(c), F.lit(0)).cast("long").alias(c)
    return narrow.join(shortened, ["kid", "h"], "left").select(F.col("_doc").alias(key), "n_bytes", zero("n_removed"), zero("n_spans"), F.coalesce("cut_sha256", "sha").alias("kept_sha256"))
