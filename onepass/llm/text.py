"""Words of whole Arrow text columns, found and hashed with NumPy.

A word is ``[^\\x20\\x09-\\x0D]+``.  All separators are single ASCII bytes, so
words are found on the UTF-8 bytes without decoding.  Texts are handled in
chunks of about ``CHUNK`` bytes; a longer text is a chunk of its own.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

CHUNK = 1 << 20
U = np.uint64
SPACE = np.zeros(256, bool)
SPACE[[0x20, *range(0x09, 0x0E)]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
SAME = np.arange(256, dtype=np.uint8)
#: Letters, digits and bytes above ASCII stand; everything else separates.
ALNUM_LOWER = LOWER.copy()
for _b in range(128):
    if not chr(_b).isalnum():
        ALNUM_LOWER[_b] = 0x20

_BASE = 0x9E3779B97F4A7C15
_powers: list[np.ndarray] = [np.ones(1, U), np.ones(1, U)]


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    if len(_powers[0]) < n:
        size = max(n, CHUNK + 1)
        for k, base in enumerate((_BASE, pow(_BASE, -1, 1 << 64))):
            p = np.full(size, base, U)
            p[0] = 1
            _powers[k] = np.multiply.accumulate(p)
    return _powers[0], _powers[1]


def mix(x: np.ndarray) -> np.ndarray:
    """A fixed bijection of 64-bit integers whose output bits all depend on all input bits."""
    x = x ^ (x >> U(30))
    x = x * U(0xBF58476D1CE4E5B9)
    x ^= x >> U(27)
    x = x * U(0x94D049BB133111EB)
    x ^= x >> U(31)
    return x


_rng = np.random.default_rng(20240607)
ODD = _rng.integers(0, 1 << 63, 64, dtype=np.uint64) * U(2) + U(1)


def utf8(col: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and offsets of a text column; null reads as empty."""
    if isinstance(col, pa.ChunkedArray):
        col = col.combine_chunks()
    col = pc.fill_null(col, "") if not pa.types.is_binary(col.type) else pc.fill_null(col, b"")
    wide = pa.types.is_large_string(col.type) or pa.types.is_large_binary(col.type)
    offsets = np.frombuffer(col.buffers()[1], np.int64 if wide else np.int32)[col.offset : col.offset + len(col) + 1].astype(np.int64)
    raw = col.buffers()[2]
    return (np.frombuffer(raw, np.uint8) if raw is not None else np.zeros(0, np.uint8)), offsets


@dataclass
class Words:
    """Words of the texts ``first .. last - 1`` of a column.

    ``starts`` and ``ends`` are byte positions in ``data``; ``of`` has, for
    each text and once more at the end, the number of words before it.
    """

    first: int
    last: int
    data: np.ndarray
    starts: np.ndarray
    ends: np.ndarray
    of: np.ndarray
    bounds: np.ndarray

    def hashes(self) -> np.ndarray:
        """A 64-bit hash of each word."""
        if not len(self.starts):
            return np.zeros(0, U)
        p, q = powers(len(self.data) + 1)
        c = np.zeros(len(self.data) + 1, U)
        np.cumsum((self.data.astype(U) + U(1)) * p[: len(self.data)], out=c[1:])
        return mix((c[self.ends] - c[self.starts]) * q[self.starts] + (self.ends - self.starts).astype(U))

    def counts(self) -> np.ndarray:
        return np.diff(self.of)

    def text_of_word(self) -> np.ndarray:
        return np.repeat(np.arange(self.last - self.first), self.counts())


def words(data: np.ndarray, offsets: np.ndarray, first: int, last: int, table: np.ndarray = SAME) -> Words:
    b = table[data[offsets[first] : offsets[last]]]
    bounds = offsets[first : last + 1] - offsets[first]
    if not len(b):
        none = np.zeros(0, np.int64)
        return Words(first, last, b, none, none, np.zeros(last - first + 1, np.int64), bounds)
    solid = ~SPACE[b]
    before = np.empty(len(b) + 1, bool)
    before[0] = False
    before[1:] = solid
    after = np.empty(len(b) + 1, bool)
    after[-1] = False
    after[:-1] = solid
    before[bounds] = False
    starts = np.flatnonzero(solid & ~before[:-1])
    cut = after.copy()
    cut[bounds] = False
    ends = np.flatnonzero(solid & ~cut[1:]) + 1
    return Words(first, last, b, starts, ends, np.searchsorted(starts, bounds), bounds)


def chunks(offsets: np.ndarray, size: int = CHUNK) -> Iterator[tuple[int, int]]:
    first, n = 0, len(offsets) - 1
    while first < n:
        last = int(np.searchsorted(offsets, offsets[first] + size, "right")) - 1
        last = min(max(last, first + 1), n)
        yield first, last
        first = last


def each_chunk(col: pa.Array, table: np.ndarray = SAME, size: int = CHUNK) -> Iterator[Words]:
    data, offsets = utf8(col)
    for first, last in chunks(offsets, size):
        yield words(data, offsets, first, last, table)


def grams(h: np.ndarray, k: int) -> np.ndarray:
    """Hash of each run of ``k`` words, at the place of its first; shorter than ``h`` by ``k - 1``."""
    if len(h) < k:
        return np.zeros(0, U)
    total = np.zeros(len(h) - k + 1, U)
    for j in range(k):
        total += h[j : len(h) - k + 1 + j] * ODD[j]
    return mix(total)


def whole(of: np.ndarray, n_grams: int, k: int) -> np.ndarray:
    """Which runs of ``k`` words lie within one text."""
    ok = np.ones(n_grams, bool)
    for j in range(1, k):
        at = of[1:-1] - j
        ok[at[(at >= 0) & (at < n_grams)]] = False
    return ok
