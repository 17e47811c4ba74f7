"""Vector hashing of bytes, words and shingles. All arithmetic is modulo 2^64."""

from __future__ import annotations

import numpy as np

_BASE = 0x9E3779B97F4A7C15 | 1
_INVERSE = pow(_BASE, -1, 1 << 64)
_byte_value = np.random.default_rng(20_240_229).integers(1, 1 << 63, 256, dtype=np.uint64) | np.uint64(1)
_powers = {_BASE: np.ones(1, np.uint64), _INVERSE: np.ones(1, np.uint64)}


#: So many powers are kept in a process; more are computed anew.
KEPT_POWERS = 1 << 20


def _power(base: int, n: int) -> np.ndarray:
    """base to the powers 0 to n - 1."""
    have = _powers[base]
    while len(have) < n:
        have = np.concatenate([have, have * np.uint64(pow(base, len(have), 1 << 64))])
        if len(have) <= KEPT_POWERS:
            _powers[base] = have
    return have[:n]


def mixed(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit numbers that spreads every bit."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


class RunHasher:
    """Hashes any run of bytes of one array from prefix sums; equal runs have equal hashes."""

    def __init__(self, data: np.ndarray):
        n = len(data)
        self.sums = np.zeros(n + 1, np.uint64)
        np.cumsum(_byte_value[data] * _power(_BASE, n), out=self.sums[1:])
        self.inverse = _power(_INVERSE, n + 1)

    def __call__(self, start: np.ndarray, stop: np.ndarray) -> np.ndarray:
        length = (stop - start).astype(np.uint64)
        return mixed((self.sums[stop] - self.sums[start]) * self.inverse[start] + length * np.uint64(0xD1B54A32D192ED03))


_space = np.zeros(256, bool)
_space[[9, 10, 11, 12, 13, 32]] = True


def shingles(texts: list[bytes], width: int) -> tuple[np.ndarray, np.ndarray]:
    """(hash, text number) of every run of ``width`` words, in order; words are separated by ASCII blanks.

    A text of fewer words has one shingle of all of them; a text without words has none.
    """
    data = np.frombuffer(b"\n".join([*texts, b""]), np.uint8)
    blank = _space[data]
    first = np.flatnonzero(~blank & np.r_[True, blank[:-1]])
    last = np.flatnonzero(blank & np.r_[False, ~blank[:-1]])
    words = RunHasher(data)(first, last)
    ends = np.cumsum([len(t) + 1 for t in texts])
    owner = np.searchsorted(ends, first, side="right")
    number = np.bincount(owner, minlength=len(texts))
    begin = np.cumsum(number) - number
    left = np.repeat(begin + number, number) - np.arange(len(words))
    total = np.zeros(len(words), np.uint64)
    for k in range(width):
        more = words[k:] * np.uint64(2 * k + 3) + np.uint64(k)
        inside = left[: len(more)] > k
        total[: len(more)][inside] = mixed(total[: len(more)][inside] + more[inside])
    starts = (left >= width) | ((np.arange(len(words)) == np.repeat(begin, number)) & (np.repeat(number, number) < width))
    return total[starts], owner[starts]
