"""Whole Arrow text columns as byte arrays: word boundaries and word hashes without a Python loop.

A slice of texts becomes one byte buffer in which a line feed follows every text. Words are runs of
bytes of a class; since the class tables never contain the line feed, no word crosses two texts.
Hashes come from prefix sums of a polynomial modulo 2**64, so that the hash of any byte range costs
two look-ups; a finaliser mixes the bits.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

SLICE_BYTES = 1 << 20
_ODD = 0x9E3779B97F4A7C15
_C1, _C2 = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)
_tables: dict[str, np.ndarray] = {}


def _class(keep) -> np.ndarray:
    return np.array([bool(keep(b)) for b in range(256)])


#: Lower-cased word bytes: digits, a-z and all bytes of characters beyond ASCII.
WORD = _class(lambda b: 0x30 <= b <= 0x39 or 0x61 <= b <= 0x7A or b >= 0x80)
#: Everything but space and the five control characters that count as white space.
SOLID = _class(lambda b: b != 0x20 and not 0x09 <= b <= 0x0D)
LOWER = np.array([b + 32 if 0x41 <= b <= 0x5A else b for b in range(256)], dtype=np.uint8)


def mix(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> np.uint64(30))) * _C1
    h = (h ^ (h >> np.uint64(27))) * _C2
    return h ^ (h >> np.uint64(31))


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of the odd base and of its inverse, up to n at least."""
    if len(_tables.get("p", ())) < n:
        size = max(n, SLICE_BYTES + 4096)
        for name, base in (("p", _ODD), ("i", pow(_ODD, -1, 1 << 64))):
            a = np.full(size, np.uint64(base))
            a[0] = 1
            _tables[name] = np.multiply.accumulate(a)
    out = _tables["p"], _tables["i"]
    if n > 8 * SLICE_BYTES:  # a very long text's tables are not kept
        _tables.clear()
    return out


def ranges(lengths: np.ndarray, limit: int = SLICE_BYTES) -> Iterator[tuple[int, int]]:
    """Consecutive row ranges of at most limit bytes together; one longer row makes its own."""
    ends = np.cumsum(lengths)
    lo = 0
    while lo < len(lengths):
        before = ends[lo - 1] if lo else 0
        hi = max(lo + 1, int(np.searchsorted(ends, before + limit, side="right")))
        yield lo, hi
        lo = hi


class Texts:
    """One slice of a text column. offsets[i]:offsets[i+1] holds text i and its closing line feed."""

    def __init__(self, column: pa.Array, *, lower: bool = False):
        kind = column.type
        closed = pc.binary_join_element_wise(pc.fill_null(column, pa.scalar("", kind)), pa.scalar("", kind), pa.scalar("\n", kind))
        wide = np.int64 if pa.types.is_large_string(closed.type) else np.int32
        where = np.frombuffer(closed.buffers()[1], dtype=wide)[closed.offset : closed.offset + len(closed) + 1]
        raw = np.frombuffer(closed.buffers()[2], dtype=np.uint8)[where[0] : where[-1]]
        self.offsets = where.astype(np.int64) - int(where[0])
        self.raw = raw
        self.buf = LOWER[raw] if lower else raw
        self.n = len(closed)
        self._sums: np.ndarray | None = None

    def words(self, table: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Starts and ends of all words, and the number of the first word of every text (n+1 values)."""
        mask = table[self.buf]
        edges = np.flatnonzero(mask[1:] != mask[:-1]) + 1
        if len(mask) and mask[0]:
            edges = np.concatenate([[0], edges])
        starts, ends = edges[::2], edges[1::2]
        return starts, ends, np.searchsorted(starts, self.offsets)

    def sums(self) -> np.ndarray:
        if self._sums is None:
            p, _ = powers(len(self.buf) + 1)
            s = np.zeros(len(self.buf) + 1, dtype=np.uint64)
            np.cumsum((self.buf.astype(np.uint64) + np.uint64(1)) * p[: len(self.buf)], out=s[1:])
            self._sums = s
        return self._sums

    def hashes(self, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
        s = self.sums()
        _, inv = powers(len(self.buf) + 1)
        return mix((s[ends] - s[starts]) * inv[starts])

    def word(self, start: int, end: int) -> bytes:
        return self.buf[start:end].tobytes()


def slices(column: pa.Array, *, lower: bool = False, limit: int = SLICE_BYTES) -> Iterator[tuple[int, int, Texts]]:
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if not len(column):
        return
    lengths = pc.fill_null(pc.binary_length(column), 0).to_numpy(zero_copy_only=False).astype(np.int64) + 1
    for lo, hi in ranges(lengths, limit):
        yield lo, hi, Texts(column.slice(lo, hi - lo), lower=lower)


def gram_hashes(words: np.ndarray, k: int) -> np.ndarray:
    """Hash of every k consecutive word hashes; the last k - 1 positions are missing."""
    n = len(words) - k + 1
    if n <= 0:
        return np.zeros(0, dtype=np.uint64)
    out = words[:n].copy()
    for j in range(1, k):
        out *= np.uint64(_ODD)
        out += words[j : j + n]
    return mix(out)


def gram_hashes_at(words: np.ndarray, at: np.ndarray, k: int) -> np.ndarray:
    """The same hashes, at some positions only."""
    out = words[at].copy()
    for j in range(1, k):
        out *= np.uint64(_ODD)
        out += words[at + j]
    return mix(out)


def member(values: np.ndarray, sorted_table: np.ndarray) -> np.ndarray:
    """For each value its index in a sorted table without repeats, or -1."""
    if not len(sorted_table) or not len(values):
        return np.full(len(values), -1, dtype=np.int64)
    at = np.searchsorted(sorted_table, values)
    at[at == len(sorted_table)] = 0
    return np.where(sorted_table[at] == values, at, -1)
