"""Language identification by prediction by partial matching.

One tree of byte contexts of up to ``order`` bytes is shared by all languages; each
context holds, per language, how often each byte followed it. The statistics are frozen
after training. The exact code length of a byte in a language is that of the usual
escape scheme: in the longest known context a byte seen n times among N symbols of D
kinds costs -log2(n / (N + D)); an unseen one costs the escape -log2(D / (N + D)) and is
coded in the next shorter context, down to uniform over 256 bytes. The language with the
shortest code wins.

Frozen statistics make the cost of a byte a function of its longest known context, so
the chains of escapes are summed up once, after training. Tables are sparse: they hold
what the sample has, not contexts times bytes. A text is then scored by following the
context tree for all its positions at the same time: ``order`` look-ups to find each
position's context, and one more, or a few where the byte is new to it, for the costs.

Training reads a random sample of each language, a documented bound: at most
``per_language`` documents, whole, and ``train_bytes`` bytes together; a document longer
than that is not learned from. The model holds every context of the sample and every
language of the rows, so it grows with the number of languages, not with the table.
Every text is scored whole.

Cases: a null text or one without letters is ``und`` with score 0; empty and very long
texts are scored as any; languages that tie go by name; null languages are not learned
from; without any labelled document every text is ``und``; repeated rows are predicted
each; further columns of the input are dropped, but for those to carry, which may have any
names but those of the two results.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from nearpairs.llm.common import give_back, small_batches, unused

UNKNOWN = "und"

#: Costs of all bytes of a batch of texts are looked up for so many languages at a time.
LANGUAGES_AT_ONCE = 8


class SparseRows:
    """A sorted set of (row, symbol) pairs: a bitmap a row, and how many pairs lie before each of its words."""

    def __init__(self, row: np.ndarray, symbol: np.ndarray, rows: int, symbols: int):
        self.words = -(-symbols // 64)
        at = row * self.words + (symbol >> 6)
        self.bits = np.zeros(rows * self.words, np.uint64)
        if len(at):
            first = np.flatnonzero(np.diff(at, prepend=-1))
            self.bits[at[first]] = np.add.reduceat(BIT[symbol], first)  # bits of one word differ
        held = np.bitwise_count(self.bits).astype(np.int32)
        self.before = np.cumsum(held, dtype=np.int32) - held

    def find(self, row: np.ndarray, symbol: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Number of each pair in the set's order, and whether the set holds it."""
        at = row * self.words + (symbol >> 6)
        word, bit = self.bits[at], BIT[symbol]
        return self.before[at] + np.bitwise_count(word & (bit - np.uint64(1))), (word & bit) != 0


#: The bit of a symbol within its word.
BIT = np.uint64(1) << (np.arange(257, dtype=np.uint64) & np.uint64(63))


@dataclass
class ContextModel:
    """The tree and the costs; bytes that training never saw share the last symbol.

    Contexts are numbered by length, then key, so the n-th pair of ``children`` leads to
    context n + 1. The cost of a byte is that of its pair in the longest suffix of its
    context that has it, and the escapes on the way there: ``cost[pair] + escape[context]``,
    as ``escape`` sums up from the root and ``cost`` is less by the sum at its own context.
    """

    languages: list[str]
    symbol: np.ndarray  # uint8 by byte
    children: SparseRows  # (context, byte before it)
    parent: np.ndarray  # int32 (contexts)
    pairs: SparseRows  # (context, byte after it), seen in any language; all bytes at the root
    cost: np.ndarray  # float32 (pairs, languages): bits
    escape: np.ndarray  # float32 (contexts, languages): bits

    order: int


def _window_counts(data: np.ndarray, doc_ends: np.ndarray, length: int, symbols: int) -> tuple[np.ndarray, np.ndarray]:
    """Keys of all runs of length + 1 symbols inside documents, and how often each occurs."""
    n = max(0, len(data) - length)
    start = np.arange(n)
    inside = doc_ends[np.searchsorted(doc_ends, start, side="right")] > start + length
    key = np.zeros(n, np.int64)
    for at in [*range(length - 1, -1, -1), length]:
        key = key * symbols + data[at : at + n]
    return np.unique(key[inside], return_counts=True)


def train(samples: dict[str, list[bytes]], order: int = 4, max_contexts: int | None = None, min_count: int = 1) -> ContextModel:
    """A model of the samples of each language, with every context that the language has at
    least min_count times. More contexts than max_contexts, where given, are refused, never cut."""
    languages = sorted(samples)
    joined = {k: np.frombuffer(b"".join(v), np.uint8) for k, v in samples.items()}
    ends = {k: np.cumsum([len(x) for x in v]) if v else np.zeros(0, np.int64) for k, v in samples.items()}
    present = np.unique(np.concatenate([np.zeros(0, np.uint8), *joined.values()]))
    symbols = len(present) + 1
    symbol = np.full(256, min(len(present), 255), np.uint8)  # where all 256 occur, none is left over
    symbol[present] = np.arange(len(present), dtype=np.uint8)
    coded = {k: symbol[v] for k, v in joined.items()}

    # A context's key is its bytes from the last to the first, so that a longer context extends it.
    number = 0  # contexts of shorter lengths
    costs, escapes, parents, pair_rows, pair_symbols, child_symbols = [], [], [], [], [], []
    for length in range(order + 1):
        found = [_window_counts(coded[k], ends[k], length, symbols) for k in languages]
        key = np.unique(np.concatenate([np.arange(symbols) if length == 0 else np.zeros(0, np.int64), *[x for x, _ in found]]))
        table = np.zeros((len(key), len(languages)), np.float32)
        for j, (own, n) in enumerate(found):
            table[np.searchsorted(key, own), j] = n
        if length:
            _, start, row = np.unique(key // symbols, return_index=True, return_inverse=True)
            rare = np.add.reduceat(table, start) < min_count if len(start) else np.zeros((0, len(languages)), bool)
            table[rare[row]] = 0
            kept = table.any(1)
            key, table = key[kept], table[kept]
        if not len(key):
            break
        context, start, row = np.unique(key // symbols, return_index=True, return_inverse=True)
        total, kinds = np.add.reduceat(table, start), np.add.reduceat(table > 0, start, dtype=np.float32)
        with np.errstate(divide="ignore", invalid="ignore"):
            direct = -np.log2(table / (total + kinds)[row])
            own_escape = np.where(total > 0, -np.log2(kinds / (total + kinds)), 0).astype(np.float32)
        if length == 0:
            parent, summed, below = np.full(1, -1), own_escape, np.full_like(table, 8.0)  # uniform over bytes
        else:
            # A context's parent lacks its first byte, the last digit of its key. What a language
            # keeps of a context, it keeps of the parent.
            at = np.searchsorted(last_context, context // symbols)
            parent, summed = last_number + at, last_escape[at] + own_escape
            below = last_cost[np.searchsorted(last_key, key // symbols // symbols * symbols + key % symbols)]
        cost = np.where(table > 0, direct, own_escape[row] + below).astype(np.float32)
        costs.append(cost - summed[row])
        escapes.append(summed)
        parents.append(parent)
        pair_rows.append(number + row)
        pair_symbols.append(key % symbols)
        child_symbols.append(context % symbols)
        last_context, last_key, last_cost, last_escape, last_number = context, key, cost, summed, number
        number += len(context)
        if max_contexts is not None and number > max_contexts:
            raise ValueError(f"more than {max_contexts} contexts")
    parent = np.concatenate(parents)
    children = SparseRows(parent[1:], np.concatenate(child_symbols)[1:], number, symbols)
    pairs = SparseRows(np.concatenate(pair_rows), np.concatenate(pair_symbols), number, symbols)
    return ContextModel(languages, symbol, children, parent.astype(np.int32), pairs, np.concatenate(costs), np.concatenate(escapes), order)


def code_lengths(model: ContextModel, texts: list[bytes]) -> np.ndarray:
    """Bits of each text in each language."""
    out = np.zeros((len(texts), len(model.languages)))
    sizes = np.array([len(t) for t in texts], np.int64)
    data = model.symbol[np.frombuffer(b"".join(texts), np.uint8)].astype(np.int32)
    if not len(data):
        return out
    starts = np.cumsum(sizes) - sizes
    full = np.flatnonzero(sizes)
    # room[i]: how many bytes of the same text lie before i, up to the order
    room = np.full(len(data), model.order, np.int8)
    for back in range(model.order):
        at = starts[full] + back
        at = at[back < sizes[full]]
        room[at] = back
    node = np.zeros(len(data), np.int32)
    going = np.arange(len(data), dtype=np.int64)
    for depth in range(model.order):
        going = going[room[going] > depth]
        found, known = model.children.find(node[going], data[going - depth - 1])
        going = going[known]
        node[going] = found[known] + 1
    # The pair of each byte is in its context or else in the longest shorter one; the root has all.
    pair, having = model.pairs.find(node, data)
    going = np.flatnonzero(~having)
    above = model.parent[node[going]]
    while len(going):
        pair[going], having = model.pairs.find(above, data[going])
        going, above = going[~having], model.parent[above[~having]]
    for j in range(0, len(model.languages), LANGUAGES_AT_ONCE):
        some = slice(j, j + LANGUAGES_AT_ONCE)
        bits = model.cost[:, some][pair] + model.escape[:, some][node]
        out[full, some] = np.add.reduceat(bits, starts[full], axis=0, dtype=np.float64)
    return out


def posterior(bits: np.ndarray) -> np.ndarray:
    """Share of each language, given equal priors."""
    p = np.exp2(bits.min(1, keepdims=True) - bits)
    return p / p.sum(1, keepdims=True)


def sample_languages(docs: DataFrame, learn: Column, per_language: int, train_bytes: int, max_languages: int | None = None, lang: str = "lang", text: str = "text") -> dict[str, list[bytes]]:
    """Texts to learn from: a random sample of whole documents of each language among the rows
    that satisfy ``learn`` (of the max_languages most frequent ones, where given), within the
    bounds of each language."""
    body = F.col(text).cast("binary")
    usable = docs.where(learn & F.col(lang).isNotNull() & (F.octet_length(body) <= train_bytes)).select(F.col(lang).alias("lang"), body.alias("body"))
    counts = usable.groupBy("lang").count().orderBy(F.desc("count"), "lang")
    counts = (counts if max_languages is None else counts.limit(max_languages)).collect()
    # Somewhat more than the bound is drawn, in random order by content, and cut to it.
    shares = {r["lang"]: min(1.0, 1.2 * per_language / r["count"]) for r in counts}
    order = Window.partitionBy("lang").orderBy(F.xxhash64("body"), "body")
    drawn = usable.sampleBy("lang", shares, seed=11).select("*", F.row_number().over(order).alias("_n"), F.sum(F.octet_length("body")).over(order.rowsBetween(Window.unboundedPreceding, 0)).alias("_bytes"))
    found: dict[str, list[bytes]] = {k: [] for k in shares}
    for r in drawn.where((F.col("_n") <= per_language) & (F.col("_bytes") <= train_bytes)).select("lang", "body").collect():
        found[r["lang"]].append(bytes(r["body"]))
    return {k: v for k, v in found.items() if v}


def identify(docs: DataFrame, learn: Column, order: int = 4, per_language: int = 400, train_bytes: int = 2_000_000, key: str = "doc_id", text: str = "text", lang: str = "lang", carry: list[str] | None = None, out: tuple[str, str] = ("lang_pred", "score")) -> DataFrame:
    """One row per document: key, the columns to carry (the text among them or not), lang_pred and score."""
    spark, carry = docs.sparkSession, carry or []
    if clash := {c.lower() for c in (key, *carry)} & {c.lower() for c in out}:
        raise ValueError(f"carried columns have the names of results: {sorted(clash)}")
    whole, has_letters = unused([*docs.columns, *out], "_text", "_letters")
    small_batches(spark)
    model = train(sample_languages(docs, learn, per_language, train_bytes, lang=lang, text=text), order)
    shared = spark.sparkContext.broadcast(model)

    def predict(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = shared.value
        for batch in batches:
            letters, body = batch.column(has_letters), batch.column(whole)
            size = np.diff(np.frombuffer(body.buffers()[1], np.int32)[body.offset : body.offset + len(body) + 1]).cumsum() if len(body) else np.zeros(0)
            names: list[str] = []
            scores: list[float] = []
            at = 0
            while at < len(body):
                stop = max(at + 1, int(np.searchsorted(size, (size[at - 1] if at else 0) + 500_000, side="right")))
                texts = [(t or "").encode() for t in body.slice(at, stop - at).to_pylist()]
                if m.languages:
                    share = posterior(code_lengths(m, texts))
                    best = share.argmax(1)
                for k, has in enumerate(letters.slice(at, stop - at).to_pylist()):
                    known = bool(has and m.languages)
                    names.append(m.languages[best[k]] if known else UNKNOWN)
                    scores.append(float(share[k, best[k]]) if known else 0.0)
                at = stop
            kept = [i for i, n in enumerate(batch.schema.names) if n != has_letters and (n != whole or with_text)]
            columns = [*[batch.column(i) for i in kept], pa.array(names, pa.string()), pa.array(scores, pa.float64())]
            yield pa.RecordBatch.from_arrays(columns, names=[*[batch.schema.names[i] for i in kept], *out])
        give_back()

    with_text = text in carry
    given = docs.select(key, *[F.col(f"`{c}`") for c in carry if c not in (key, text)], F.coalesce(F.col(text).rlike(r"\p{L}"), F.lit(False)).alias(has_letters), F.col(text).alias(whole))
    kinds = [f"`{f.name}` {f.dataType.simpleString()}" for f in given.schema if f.name != has_letters and (f.name != whole or with_text)]
    found = given.mapInArrow(predict, ", ".join([*kinds, f"`{out[0]}` string", f"`{out[1]}` double"]))
    return found.withColumnRenamed(whole, text) if with_text else found


def held_out(key: str = "doc_id") -> Column:
    """Documents that are never learned from: a quarter, by checksum of the identifier."""
    return F.coalesce(F.crc32(F.col(key).cast("string").cast("binary")) % 4 == 2, F.lit(False))
