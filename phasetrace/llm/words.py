"""Words and their 64-bit digests, whole columns at a time."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa

_U = np.uint64
_rng = np.random.default_rng(20240607)
#: One odd random number for each byte value, and the base of the polynomial with its inverse modulo 2^64.
_BYTE = _rng.integers(0, 2**63, 256, dtype=np.uint64) * _U(2) + _U(1)
_BASE = 0x9E3779B97F4A7C15 | 5
_INVERSE = pow(_BASE, -1, 1 << 64)
_GRAM = _U(0xD6E8FEB86659FD93)
_SPACE = np.zeros(256, dtype=bool)
_SPACE[[32, *range(9, 14)]] = True
_powers: dict[int, np.ndarray] = {}


def _power(base: int, n: int) -> np.ndarray:
    have = _powers.get(base)
    if have is None or len(have) < n:
        size = max(1 << 16, 1 << (n - 1).bit_length())
        have = np.full(size, _U(base), dtype=np.uint64)
        have[0] = 1
        have = np.multiply.accumulate(have)
        if size <= 1 << 23:
            _powers[base] = have
    return have[:n]


def mixed(a: np.ndarray) -> np.ndarray:
    a = (a ^ (a >> _U(30))) * _U(0xBF58476D1CE4E5B9)
    a = (a ^ (a >> _U(27))) * _U(0x94D049BB133111EB)
    return a ^ (a >> _U(31))


@dataclass
class Words:
    """Words of a column of texts: byte places in `data`, digests, and where each text's words begin (`first`, one more than texts)."""

    data: np.ndarray
    start: np.ndarray
    end: np.ndarray
    digest: np.ndarray
    first: np.ndarray

    def bytes_of(self, i: int) -> bytes:
        return self.data[self.start[i] : self.end[i]].tobytes()


def words(column: pa.Array, blank: np.ndarray = _SPACE, segment: int = 1 << 20) -> Words:
    """Maximal runs of bytes that aren't blank, inside each text; null texts have none."""
    column = column.cast(pa.string()).fill_null("")
    n = len(column)
    offsets = np.frombuffer(column.buffers()[1], dtype=np.int32)[column.offset : column.offset + n + 1].astype(np.int64)
    raw = column.buffers()[2]
    data = np.frombuffer(raw, dtype=np.uint8)[offsets[0] : offsets[-1]] if raw is not None else np.zeros(0, np.uint8)
    offsets = offsets - offsets[0]
    word = ~blank[data]
    edge = np.zeros(len(data) + 1, dtype=bool)
    edge[offsets] = True
    before = np.empty_like(word)
    before[:1] = False
    before[1:] = word[:-1]
    start = np.flatnonzero(word & (~before | edge[:-1]))
    after = np.empty_like(word)
    after[-1:] = False
    after[:-1] = word[1:]
    end = np.flatnonzero(word & (~after | edge[1:])) + 1
    digest = np.empty(len(start), dtype=np.uint64)
    at = 0
    while at < len(start):
        low = start[at]
        to = max(at + 1, int(np.searchsorted(end, low + segment, side="right")))
        size = int(end[to - 1] - low)
        with np.errstate(over="ignore"):
            sums = np.zeros(size + 1, dtype=np.uint64)
            np.cumsum(_BYTE[data[low : low + size]] * _power(_BASE, size), out=sums[1:])
            s, e = start[at:to] - low, end[at:to] - low
            digest[at:to] = mixed((sums[e] - sums[s]) * _power(_INVERSE, size)[s] + (e - s).astype(np.uint64))
        at = to
    return Words(data, start, end, digest, np.searchsorted(start, offsets).astype(np.int64))


def grams(digest: np.ndarray, k: int) -> np.ndarray:
    """A digest for each k consecutive entries; texts aren't told apart here."""
    n = len(digest) - k + 1
    if n <= 0:
        return np.zeros(0, dtype=np.uint64)
    out = np.zeros(n, dtype=np.uint64)
    with np.errstate(over="ignore"):
        for j in range(k):
            out = out * _GRAM + digest[j : j + n]
        return mixed(out)


def window_starts(first: np.ndarray, size: int) -> np.ndarray:
    """Starts of the windows of `size` words that stay inside one text."""
    counts = np.maximum(np.diff(first) - size + 1, 0)
    total = int(counts.sum())
    if not total:
        return np.zeros(0, dtype=np.int64)
    shift = np.repeat(first[:-1] - np.concatenate([[0], np.cumsum(counts)[:-1]]), counts)
    return np.arange(total, dtype=np.int64) + shift
