"""Tokenizer encoding with a table of chunks.

A byte-pair tokenizer first splits a text into words that never merge with each other,
and it splits before every single space. Texts repeat what stands between spaces, so
each distinct chunk is encoded once and its ids are kept in a table of arrays, which is
searched for all chunks of many texts at a time by a 64-bit hash of each. The table holds
the chunks' bytes as well, and every chunk found is compared with them. Chunks that
are not there go through the tokenizers library, many in one text, whose ids are taken
apart again. A text is cut only where the tokenizer is certain to cut as well; a text
with any character outside a small set, with blanks in a row or a space after a line
break goes through the library whole.
"""

from __future__ import annotations

import json
import os
import re
from collections.abc import Iterable

import numpy as np

from nearpairs.llm.hashing import RunHasher

#: Letters, digits and blanks for which the cuts below hold.
LETTERS = "A-Za-zÀ-ÖØ-öø-ÿ"
PLAIN = re.compile(f"[^\\x20-\\x7e\\n{LETTERS}]|[ \\n] ")
#: Words of a tokenizer that drops blanks and takes digits one by one.
BLANK_WORDS = re.compile(f"[{LETTERS}]+|'s|'t|'re|'ve|'m|'ll|'d|[0-9]|[^\\sA-Za-z0-9{LETTERS}]+")

#: Slots of a table of chunks, as a power of 2; half of them are filled at most.
TABLE_BITS = 21


class ChunkTable:
    """Ids by hash of a chunk, and the chunk: an open hash table of arrays, emptied when it is full."""

    def __init__(self, bits: int = TABLE_BITS):
        self.clear(bits)

    def clear(self, bits: int) -> None:
        self.bits, self.n = bits, 0
        self.key, self.entry = np.zeros(1 << bits, np.uint64), np.full(1 << bits, -1, np.int32)
        self.start, self.count = np.zeros(1 << bits - 1, np.int64), np.zeros(1 << bits - 1, np.int32)
        self.pool, self.used = np.zeros(1 << 16, np.uint32), 0
        self.size, self.place = np.zeros(1 << bits - 1, np.int32), np.zeros(1 << bits - 1, np.int64)
        self.bytes, self.filled = np.zeros(1 << 16, np.uint8), 0

    def find(self, hashes: np.ndarray) -> np.ndarray:
        """The entry of each hash, or -1."""
        slot = (hashes >> np.uint64(64 - self.bits)).astype(np.int64)
        found = self.entry[slot]
        other = np.flatnonzero((found >= 0) & (self.key[slot] != hashes))
        while len(other):
            slot[other] = at = (slot[other] + 1) & ((1 << self.bits) - 1)
            found[other] = self.entry[at]
            other = other[(found[other] >= 0) & (self.key[at] != hashes[other])]
        return found

    def differ(self, entries: np.ndarray, data: np.ndarray, edge: np.ndarray) -> np.ndarray:
        """Numbers of the chunks, which lie between the edges in data, that are not their entry's chunk."""
        size = np.diff(edge)
        other = self.size[entries] != size
        if not other.any():
            # Bytes of a chunk lie at its place plus how far they are from its edge.
            shift = self.place[entries] - edge[:-1]
            same = self.bytes[np.repeat(shift, size) + np.arange(edge[0], edge[-1])] == data
            if same.all():
                return np.zeros(0, np.int64)
            other = ~np.logical_and.reduceat(same, edge[:-1] - edge[0])
            return np.flatnonzero(other)
        return np.flatnonzero([n != m or self.bytes[p : p + n].tobytes() != data[a : a + n].tobytes() for n, m, p, a in zip(size.tolist(), self.size[entries].tolist(), self.place[entries].tolist(), (edge[:-1] - edge[0]).tolist(), strict=True)])

    def fits(self, more: int) -> bool:
        return self.n + more <= len(self.start)

    def add(self, hashes: np.ndarray, ids: np.ndarray, count: np.ndarray, chunks: list[str]) -> None:
        """Add distinct hashes that are not there, with the ids of all in turn, the number of each and the chunks."""
        number = np.arange(self.n, self.n + len(hashes), dtype=np.int32)
        slot = (hashes >> np.uint64(64 - self.bits)).astype(np.int64)
        left = np.arange(len(hashes))
        while len(left):
            free = left[self.entry[slot[left]] < 0]
            self.entry[slot[free]] = number[free]
            self.key[slot[free]] = hashes[free]
            # Of hashes that meet in one slot the last one written has it.
            mine = self.entry[slot[left]] == number[left]
            self.key[slot[left[mine]]] = hashes[left[mine]]
            left = left[~mine]
            slot[left] = (slot[left] + 1) & ((1 << self.bits) - 1)
        if self.used + len(ids) > len(self.pool):
            self.pool = np.concatenate([self.pool, np.zeros(max(len(self.pool) // 2, len(ids)), np.uint32)])
        self.pool[self.used : self.used + len(ids)] = ids
        self.count[number], self.start[number] = count, self.used + np.cumsum(count) - count
        raw, size = np.frombuffer("".join(chunks).encode("latin-1"), np.uint8), np.array([len(c) for c in chunks], np.int64)
        if self.filled + len(raw) > len(self.bytes):
            self.bytes = np.concatenate([self.bytes, np.zeros(max(len(self.bytes) // 2, len(raw)), np.uint8)])
        self.bytes[self.filled : self.filled + len(raw)] = raw
        self.size[number], self.place[number] = size, self.filled + np.cumsum(size) - size
        self.filled += len(raw)
        self.n, self.used = self.n + len(hashes), self.used + len(ids)

    def ids(self, entries: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all entries in turn, how many lie before each and at the end)."""
        count = self.count[entries]
        ends = np.concatenate([[0], np.cumsum(count, dtype=np.int64)])
        at = np.repeat(self.start[entries] - ends[:-1], count) + np.arange(ends[-1])
        return self.pool[at], ends


class Encoder:
    """Encodes texts with the tokenizer at ``path``; ``encode`` gives little-endian uint32 ids as bytes."""

    def __init__(self, path: str):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")  # a task has one core
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.tokenizer.encode_special_tokens = True
        with open(path, encoding="utf-8") as f:
            described = json.load(f)
        self.blank_words = described["model"].get("end_of_word_suffix") == "</w>"
        known = {"Sequence", "ByteLevel"}
        self.cuts = described["pre_tokenizer"]["type"] in known and (self.blank_words or described["normalizer"] is None)
        ids = described["model"]["vocab"]
        self.size = self.tokenizer.get_vocab_size()
        self.ends = np.zeros(self.size, bool)
        self.lengths = np.zeros(self.size, np.int64)
        for token, i in ids.items():
            self.ends[i] = token.endswith("</w>")
            self.lengths[i] = len(token)
        self.chunks = ChunkTable()

    def _whole(self, texts: list[str]) -> list[bytes]:
        return [np.array(e.ids, "<u4").tobytes() for e in self.tokenizer.encode_batch_fast(texts, add_special_tokens=False)]

    def _joined(self, chunks: list[str], group: int = 256) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all chunks in turn, number of each); a group of them is encoded as one text and taken apart."""
        ids, counts = [np.zeros(0, np.uint32)], [np.zeros(0, np.int64)]
        groups = [chunks[i : i + group] for i in range(0, len(chunks), group)]
        for own, e in zip(groups, self.tokenizer.encode_batch_fast(["".join(g) for g in groups], add_special_tokens=False), strict=True):
            found = np.array(e.ids, np.uint32)
            if self.blank_words:  # each word ends with an id of its own kind
                ends = np.concatenate([[0], np.flatnonzero(self.ends[found]) + 1])
                words = np.cumsum([len(BLANK_WORDS.findall(c)) for c in own])
                good = words[-1] == len(ends) - 1 and ends[-1] == len(found)
                stops = ends[words] if good else words
            else:  # ids stand for bytes
                size, reach = np.cumsum([len(c.encode()) for c in own]), np.cumsum(self.lengths[found])
                stops = np.searchsorted(reach, size) + 1
                good = stops[-1] == len(reach) and bool((reach[stops - 1] == size).all())
            if not good:
                apart = self._whole(own)
                found, stops = np.frombuffer(b"".join(apart), "<u4"), np.cumsum([len(a) // 4 for a in apart])
            ids.append(found)
            counts.append(np.diff(stops, prepend=0))
        return np.concatenate(ids), np.concatenate(counts)

    def _learn(self, hashes: np.ndarray, chunks: list[str]) -> None:
        """Put chunks in the table. One that starts no word, or ends in a line break, is not joined with others."""
        joins = np.array([c[0] == " " and c[-1] != "\n" for c in chunks], bool)
        plain = [c for c, j in zip(chunks, joins.tolist(), strict=True) if j]
        self.chunks.add(hashes[joins], *self._joined(plain), plain)
        others = [c for c, j in zip(chunks, joins.tolist(), strict=True) if not j]
        odd = self._whole(others)
        self.chunks.add(hashes[~joins], np.frombuffer(b"".join(odd), "<u4"), np.array([len(o) // 4 for o in odd], np.int64), others)

    def _by_chunks(self, texts: list[str]) -> list[bytes]:
        """Ids of texts of PLAIN characters, each of which is one byte of Latin-1."""
        joined = "".join(texts)
        data = np.frombuffer(joined.encode("latin-1"), np.uint8)
        ends = np.cumsum([len(t) for t in texts])
        starts = ends - [len(t) for t in texts]
        head = np.zeros(len(data) + 1, bool)
        head[:-1] = data == 32
        head[starts] = head[-1] = True
        edge = np.flatnonzero(head)
        hashes = RunHasher(data)(edge[:-1], edge[1:])
        table = self.chunks
        found = table.find(hashes)
        lacking = np.flatnonzero(found < 0)
        if len(lacking):
            fresh, first = np.unique(hashes[lacking], return_index=True)
            if not table.fits(len(fresh)):
                lacking = np.arange(len(hashes))
                fresh, first = np.unique(hashes, return_index=True)
                table.clear(max(TABLE_BITS, 2 + len(fresh).bit_length()))
            pick = lacking[first]
            self._learn(fresh, [joined[a:b] for a, b in zip(edge[pick].tolist(), edge[pick + 1].tolist(), strict=True)])
            found[lacking] = table.find(hashes[lacking])
        if len(table.differ(found, data, edge)):
            return self._whole(texts)  # two chunks have one hash
        ids, before = table.ids(found)
        raw, cuts = ids.astype("<u4", copy=False).tobytes(), 4 * before
        chunk = np.cumsum(head) - 1  # the chunk that begins at a place where one begins
        return [raw[a:b] for a, b in zip(cuts[chunk[starts]].tolist(), cuts[chunk[ends]].tolist(), strict=True)]

    def encode(self, texts: Iterable[str]) -> list[bytes]:
        texts = list(texts)
        out: list[bytes] = [b""] * len(texts)
        whole, plain = [], []
        for i, t in enumerate(texts):
            if t:
                (whole if not self.cuts or PLAIN.search(t) else plain).append(i)
        for own, encode in ((whole, self._whole), (plain, self._by_chunks)):
            for i, raw in zip(own, encode([texts[i] for i in own]) if own else [], strict=True):
                out[i] = raw
        return out


_encoders: dict[str, Encoder] = {}


def encoder(path: str) -> Encoder:
    """This process's encoder for the tokenizer at path; its caches last as long as the process."""
    if path not in _encoders:
        _encoders[path] = Encoder(path)
    return _encoders[path]


def encoded(texts: list[str | None], path: str, step_chars: int = 1_000_000) -> Iterable[bytes]:
    """Ids of each text in turn, null as empty; about step_chars characters are held at a time."""
    own, held, size = encoder(path), [], 0
    for t in texts:
        held.append(t or "")
        size += len(held[-1])
        if size >= step_chars:
            yield from own.encode(held)
            held, size = [], 0
    yield from own.encode(held)
