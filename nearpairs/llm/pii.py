"""Personal data: fixed patterns, extended by a skip-chain conditional random field.

The base spans are those of four fixed patterns, found by scanning from a character that
every match must hold, so that time stays linear in the text.

The field labels tokens that hold a digit or an "@" (all others carry no such data) with
a kind or none. Its potentials are log-linear: shape features of a token; a matrix for
neighbouring tokens; and a matrix for skip edges, which link each token to its next
occurrence in the document, however far, equal up to case and surrounding punctuation,
or with the same digits. So a number that is recognised once is recognised where its
other parts are missing. Weights maximise the pseudo-likelihood of the base labels of
all documents. As a base label follows from a token's shape, shapes alone would explain
them and the other weights would stay undertrained; so every token also counts once with
its shape hidden, where only its neighbours and partners can tell. What is gathered are
counts of (features, neighbours' labels), whose number is bounded by the features' ranges.
Inference is loopy message passing over
all documents of a batch at once, base tokens being held at their label.

A span is added where the probability of a kind is at least ``least``, the token has a
skip partner, and the span is complete enough for its kind. Base spans always stay.

Cases: a null text counts as empty and has no spans; very long texts are scanned whole;
repeated rows are judged each; an empty table gives no rows; further columns of the
input are dropped.
"""

from __future__ import annotations

import hashlib
import re
from collections import Counter
from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nearpairs.llm.common import small_batches

KINDS = ["email", "ip", "card", "phone"]
LABELS = ["none", *KINDS]
FOUND = "doc_id long, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, spans string"

# The fixed patterns, each from the character that every match must hold.
_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_AT = re.compile(r"@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
_IP = re.compile(r"(?<![0-9])([0-9]++)\.([0-9]++)\.([0-9]++)\.([0-9]++)")
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])++")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
_ANY = re.compile(r"[0-9@]")
_TOKEN = re.compile(r"(?<!\S)[^\s0-9@]*+[0-9@]\S*")
_EDGES = re.compile(r"^[^\w+]+|[^\w]+$")


def luhn(digits: str) -> bool:
    total = 0
    for k, d in enumerate(map(int, reversed(digits))):
        total += d if k % 2 == 0 else d * 2 - 9 * (d > 4)
    return total % 10 == 0


def _digits(s: str) -> str:
    return "".join(c for c in s if "0" <= c <= "9")


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(number of the kind, start, end) of the fixed patterns, by kind and start."""
    spans = []
    last = 0
    for m in _AT.finditer(text):
        start = m.start()
        while start > last and text[start - 1] in _LOCAL:
            start -= 1
        if start < m.start():
            spans.append((0, start, m.end()))
            last = m.end()
    for m in _IP.finditer(text):
        if all(len(p.lstrip("0")) <= 3 and int(p.lstrip("0") or 0) <= 255 for p in m.groups()):
            spans.append((1, m.start(), m.end()))
    for m in _CARD.finditer(text):
        if m.end() - m.start() >= 16 and 16 <= len(d := _digits(m[0])) <= 19 and luhn(d):
            spans.append((2, m.start(), m.end()))
    for m in _PHONE.finditer(text):
        if 8 <= len(_digits(m[0])) <= 15:
            spans.append((3, m.start(), m.end()))
    return spans


def written(spans: Iterable[tuple[int, int, int]]) -> str:
    return ",".join(f"{KINDS[k]}:{s}:{e}" for k, s, e in sorted(spans))


#: Ranges of the shape features, in the order of ``shape``.
RANGES = [2, 5, 2, 2, 2, 2, 6, 2, 2]


def shape(token: str) -> tuple[int, ...]:
    digits = _digits(token)
    n = len(digits)
    size = 0 if n == 0 else 1 if n < 4 else 2 if n < 8 else 3 if n < 16 else 4 if n < 20 else 5
    core = _EDGES.sub("", token)
    return (
        int("@" in token), min(4, token.count(".")), int(token[0] == "+"), int("(" in token), int("-" in token),
        int(any(c.isalpha() for c in token)), size, int(16 <= n <= 19 and luhn(digits)), int(_IP.fullmatch(core) is not None),
    )


@dataclass
class Graph:
    """Tokens of some documents; edges by node number, skip edges to the next like token."""

    doc: list[int]
    span: list[tuple[int, int]]
    shape: list[tuple[int, ...]]
    label: list[int]  # by the base spans
    chain: list[tuple[int, int]]
    skip: list[tuple[int, int]]


def graph(texts: list[str], base: list[list[tuple[int, int, int]]]) -> Graph:
    g = Graph([], [], [], [], [], [])
    for d, text in enumerate(texts):
        if not _ANY.search(text):
            continue
        seen: dict[str, int] = {}
        covers = sorted((s, e, k) for k, s, e in base[d])
        at, before = 0, -1
        for m in _TOKEN.finditer(text):
            node, token = len(g.doc), m[0]
            while at < len(covers) and covers[at][1] <= m.start():
                at += 1
            label = next((k + 1 for s, e, k in covers[at : at + 4] if s < m.end() and e > m.start()), 0)
            g.doc.append(d)
            g.span.append((m.start(), m.end()))
            g.shape.append(shape(token))
            g.label.append(label)
            if before >= 0 and m.start() - g.span[before][1] <= 1:
                g.chain.append((before, node))
            before = node
            digits = _digits(token)
            likes = {"t" + _EDGES.sub("", token).lower()} | ({"d" + digits} if len(digits) >= 3 else set())
            for past in sorted({seen[k] for k in likes if k in seen}):
                g.skip.append((past, node))
            seen.update(dict.fromkeys(likes, node))
    return g


@dataclass
class Field:
    """Weights: of labels, of features (rows) for labels, of neighbours, and of skip partners."""

    bias: np.ndarray
    node: np.ndarray
    chain: np.ndarray
    skip: np.ndarray


_OFFSETS = np.cumsum([0, *RANGES[:-1]])


def _columns(shapes: np.ndarray) -> np.ndarray:
    return shapes + _OFFSETS


def observed(g: Graph) -> Counter:
    """Counts of (shape, label, label before, label after, labels of skip partners: sums by label)."""
    n = len(g.doc)
    left, right = [-1] * n, [-1] * n
    partners = [[0] * len(LABELS) for _ in range(n)]
    for a, b in g.chain:
        left[b], right[a] = g.label[a], g.label[b]
    for a, b in g.skip:
        partners[b][g.label[a]] = partners[a][g.label[b]] = 1
    return Counter((*g.shape[i], g.label[i], left[i], right[i], *partners[i]) for i in range(n))


def fit(rows: np.ndarray, weight: np.ndarray, rounds: int = 400, decay: float = 1e-3) -> Field:
    """Maximise the pseudo-likelihood of rows as counted by ``observed``, each with its shape and
    with the shape hidden, by gradient ascent. All weights have a Gaussian prior around 0."""
    k, width = len(LABELS), len(RANGES)
    f = Field(np.zeros(k), np.zeros((sum(RANGES), k)), np.zeros((k, k)), np.zeros((k, k)))
    if not len(rows):
        return f
    columns, label = _columns(rows[:, :width]), rows[:, width]
    left, right, partner = rows[:, width + 1], rows[:, width + 2], rows[:, width + 3 :].astype(float)
    w = np.sqrt(weight)  # frequent shapes shall not drown the others
    w = w / w.sum() / 2
    known_left, known_right = left >= 0, right >= 0
    target = np.eye(k)[label]

    def lacking(z: np.ndarray) -> np.ndarray:
        p = np.exp(z - z.max(1, keepdims=True))
        return (target - p / p.sum(1, keepdims=True)) * w[:, None]

    speed = 4.0
    for _ in range(rounds):
        z = f.bias + partner @ f.skip
        z[known_left] += f.chain[left[known_left]]
        z[known_right] += f.chain.T[right[known_right]]
        shown = lacking(z + f.node[columns].sum(1))
        gap = shown + lacking(z)
        node = np.zeros_like(f.node)
        for c in range(width):
            np.add.at(node, columns[:, c], shown)
        chain = np.zeros_like(f.chain)
        np.add.at(chain, left[known_left], gap[known_left])
        other = np.zeros_like(f.chain)
        np.add.at(other, right[known_right], gap[known_right])
        skip = partner.T @ gap
        f.bias += speed * (gap.sum(0) - decay * f.bias)
        f.node += speed * (node - decay * f.node)
        f.chain += speed * (chain + other.T - decay * f.chain)
        f.skip += speed * ((skip + skip.T) / 2 - decay * f.skip)
    return f


def marginals(g: Graph, f: Field, rounds: int = 30, held: float = 30.0) -> np.ndarray:
    """Probabilities of labels by loopy message passing; tokens in base spans are held."""
    n, k = len(g.doc), len(LABELS)
    if not n:
        return np.zeros((0, k))
    own = f.bias + f.node[_columns(np.array(g.shape))].sum(1)
    label = np.array(g.label)
    own[label > 0, label[label > 0]] += held
    pairs = np.array([*g.chain, *g.skip], np.int64).reshape(-1, 2)
    source, target = np.r_[pairs[:, 0], pairs[:, 1]], np.r_[pairs[:, 1], pairs[:, 0]]
    m = len(pairs)
    table = np.concatenate([np.repeat(f.chain[None], len(g.chain), 0), np.repeat(f.skip[None], len(g.skip), 0)]).reshape(m, k, k)
    table = np.concatenate([table, table.transpose(0, 2, 1)])
    back = np.r_[np.arange(m, 2 * m), np.arange(m)]
    message = np.zeros((2 * m, k))
    for _ in range(rounds if m else 0):
        total = own.copy()
        np.add.at(total, target, message)
        z = (total[source] - message[back])[:, :, None] + table
        top = z.max(1)
        fresh = top + np.log(np.exp(z - top[:, None]).sum(1))
        fresh -= fresh.max(1, keepdims=True)
        change = np.abs(fresh - message).max()
        message = 0.5 * message + 0.5 * fresh
        if change < 1e-4:
            break
    total = own.copy()
    np.add.at(total, target, message)
    p = np.exp(total - total.max(1, keepdims=True))
    return p / p.sum(1, keepdims=True)


def _complete(kind: int, s: str) -> bool:
    n = len(_digits(s))
    return ("@" in s, s.count(".") >= 3 and n >= 4, 16 <= n <= 19, 7 <= n <= 15)[kind]


def added_spans(texts: list[str], base: list[list[tuple[int, int, int]]], f: Field, least: float) -> list[list[tuple[int, int, int]]]:
    """The spans that the field adds to the base spans of each text."""
    g = graph(texts, base)
    p = marginals(g, f)
    linked = {i for pair in g.skip for i in pair}
    out: list[list[tuple[int, int, int]]] = [[] for _ in texts]
    run: list[int] = []

    def close() -> None:
        if run and run[0] >= 0:
            d, kind = g.doc[run[0]], int(p[run[0]].argmax()) - 1
            start, stop = g.span[run[0]][0], g.span[run[-1]][1]
            part = texts[d][start:stop]
            lead = len(part) - len(re.sub(r"^[^\w+(]+", "", part))
            core = re.sub(r"[^\w)]+$", "", part[lead:])
            span = (kind, start + lead, start + lead + len(core))
            if _complete(kind, core) and all(span[1] >= e or span[2] <= s for _, s, e in base[d]):
                out[d].append(span)
        run.clear()

    best = p.argmax(1) if len(p) else np.zeros(0, int)
    for i in range(len(g.doc)):
        adds = g.label[i] == 0 and i in linked and best[i] > 0 and p[i, best[i]] >= least
        joins = adds and run and g.doc[run[-1]] == g.doc[i] and best[run[-1]] == best[i] and g.span[i][0] - g.span[run[-1]][1] <= 1 and run[-1] == i - 1
        if not joins:
            close()
        if adds:
            run.append(i)
    close()
    return out


def _texts(batch: pa.RecordBatch, column: int, step_chars: int = 2_000_000) -> Iterator[tuple[int, list[str]]]:
    """(first row, texts) of a batch, about step_chars characters at a time."""
    first, held, size = 0, [], 0
    for row, t in enumerate(batch.column(column)):
        held.append(t.as_py() or "")
        size += len(held[-1])
        if size >= step_chars:
            yield first, held
            first, held, size = row + 1, [], 0
    if held:
        yield first, held


def train_field(docs: DataFrame, text: str = "text") -> Field:
    """A field fitted to the base labels of all documents."""
    width = len(RANGES) + 3 + len(LABELS)

    def count(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total: Counter = Counter()
        for batch in batches:
            for _, texts in _texts(batch, 0):
                texts = [t for t in texts if _ANY.search(t)]
                total += observed(graph(texts, [base_spans(t) for t in texts]))
        yield pa.RecordBatch.from_arrays([pa.array([list(k) for k in total], pa.list_(pa.int32())), pa.array(list(total.values()), pa.int64())], names=["row", "n"])

    counted = docs.select(text).mapInArrow(count, "row array<int>, n long").groupBy("row").agg(F.sum("n").alias("n"))
    found = sorted((tuple(r["row"]), r["n"]) for r in counted.collect())  # bounded by the features' ranges
    return fit(np.array([r for r, _ in found], np.int64).reshape(-1, width), np.array([n for _, n in found], float))


def find_personal_data(docs: DataFrame, key: str = "doc_id", text: str = "text", least: float = 0.9) -> DataFrame:
    """One row per document: doc_id, counts of base spans by kind, base_sha256 and spans."""
    small_batches(docs.sparkSession)
    shared = docs.sparkSession.sparkContext.broadcast(train_field(docs, text))

    def search(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for first, texts in _texts(batch, 1):
                base = [base_spans(t) if _ANY.search(t) else [] for t in texts]
                more = added_spans(texts, base, shared.value, least)
                counts = [pa.array([sum(k == kind for k, _, _ in b) for b in base], pa.int64()) for kind in range(len(KINDS))]
                sums = pa.array([hashlib.sha256(written(b).encode()).hexdigest() for b in base])
                every = pa.array([written([*b, *m]) for b, m in zip(base, more, strict=True)])
                ids = batch.column(0).slice(first, len(texts))
                yield pa.RecordBatch.from_arrays([ids, *counts, sums, every], names=["doc_id", "n_email", "n_ip", "n_card", "n_phone", "base_sha256", "spans"])

    return docs.select(F.col(key).cast("long").alias("doc_id"), text).mapInArrow(search, FOUND)
