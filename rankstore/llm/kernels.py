"""Vectorised text kernels over Arrow batches: words, hashes and group helpers, no per-row Python."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa

U64 = np.uint64
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_WORD = np.zeros(256, bool)
_WORD[48:58] = _WORD[65:91] = _WORD[97:123] = True
_WORD[128:] = True
_KEEP = (U64(0xFFFFFFFFFFFFFFFF) >> (U64(8) * np.arange(7, -1, -1, dtype=U64))).astype(U64)  # low 1..8 bytes

#: Text bytes that one kernel call works on; a longer document is one call of its own.
CHUNK_BYTES = 4 << 20


def mix(x: np.ndarray) -> np.ndarray:
    """Finaliser of a 64-bit hash (a bijection)."""
    x = x ^ (x >> U64(30))
    x = x * U64(0xBF58476D1CE4E5B9)
    x ^= x >> U64(27)
    x *= U64(0x94D049BB133111EB)
    x ^= x >> U64(31)
    return x


class Words:
    """Words of a chunk of documents: runs of letters and digits, ASCII and Latin-1 case folded.

    Every byte from 0x80 counts as a letter but for general punctuation, the Latin-1 signs and
    ideographic punctuation.  ``start``/``end`` are byte offsets from the first byte of the chunk,
    ``first[d]:first[d+1]`` the words of document d, ``h`` 64-bit hashes.
    """

    __slots__ = ("data", "lower", "doc_at", "start", "end", "first", "doc", "h", "n_docs")

    def __init__(self, text: pa.Array, hashes: bool = True):
        text = text.cast(pa.string()) if not pa.types.is_string(text.type) else text
        n = self.n_docs = len(text)
        offs = np.frombuffer(text.buffers()[1], np.int32, n + 1, text.offset * 4).astype(np.int64) if n else np.zeros(1, np.int64)
        size = int(offs[-1] - offs[0])
        raw = text.buffers()[2] if n else None
        self.data = data = np.frombuffer(raw, np.uint8, size, int(offs[0])) if size else np.zeros(0, np.uint8)
        self.doc_at = at = offs - offs[0]
        low = np.zeros(size + 8, np.uint8)  # padded, so that eight bytes can be read anywhere
        low[:size] = _LOWER[data]
        isw = _WORD[data]
        for lead in (0xC3, 0xC2, 0xE2, 0xE3):
            i = np.flatnonzero(data[:-1] == lead) if size else np.zeros(0, np.int64)
            if not len(i):
                continue
            v = data[i + 1]
            if lead == 0xC3:
                j = i[(v >= 0x80) & (v <= 0x9E) & (v != 0x97)] + 1
                low[j] += 0x20
            elif lead == 0xC2:
                j = i[~np.isin(v, (0xAA, 0xB5, 0xBA))]
                isw[j] = isw[j + 1] = False
            else:
                j = i[(v == 0x80) | ((v == 0x81) & (lead == 0xE2))]
                isw[j] = isw[j + 1] = False
                isw[np.minimum(j + 2, size - 1)] = False
        self.lower = low
        edge = np.zeros(size + 1, bool)
        edge[at] = True
        s = isw.copy()
        s[1:] &= ~isw[:-1] | edge[1:size] if size else False
        self.start = np.flatnonzero(s)
        e = isw.copy()
        if size:
            e[:-1] &= ~isw[1:] | edge[1:size]
        self.end = np.flatnonzero(e) + 1
        self.first = np.searchsorted(self.start, at)
        self.doc = np.repeat(np.arange(n, dtype=np.int32), np.diff(self.first))
        self.h = self._hash() if hashes else None

    def _hash(self) -> np.ndarray:
        size = len(self.lower) - 8
        if not len(self.start):
            return np.zeros(0, U64)
        eight = np.ndarray((size + 1,), "<u8", self.lower, strides=(1,))
        left = self.end - self.start
        h = (eight[self.start] & _KEEP[np.minimum(left, 8) - 1]) + left.astype(U64) * U64(0x9E3779B97F4A7C15)
        h = mix(h)
        live = np.flatnonzero(left > 8)
        k = 8
        while len(live):
            part = eight[self.start[live] + k] & _KEEP[np.minimum(left[live] - k, 8) - 1]
            h[live] = mix(h[live] * U64(0x9E3779B97F4A7C15) ^ part)
            k += 8
            live = live[left[live] > k]
        return h

    def text(self, i: int) -> str:
        return self.lower[self.start[i] : self.end[i]].tobytes().decode("utf-8", "replace")

    def grams(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        """Hashes of n successive words of one document, and the index of the first word of each."""
        if n == 1:
            return self.h, np.arange(len(self.h))
        m = len(self.h) - n + 1
        if m <= 0:
            return np.zeros(0, U64), np.zeros(0, np.int64)
        g = gram_hash(self.h, n)
        at = np.flatnonzero(self.doc[:m] == self.doc[n - 1 :])
        return g[at], at


def gram_hash(h: np.ndarray, n: int) -> np.ndarray:
    """Hash of every window of n hashes (len(h) - n + 1 of them)."""
    m = len(h) - n + 1
    if n <= 8:
        g = h[:m].copy()
        for k in range(1, n):
            g = mix(g * U64(0x9E3779B97F4A7C15) + h[k : k + m])
        return g
    # doubling: a window of n is covered by two windows of a power of two
    p, g = 1, h
    while p * 2 <= n:
        g = mix(g[: len(g) - p] * U64(0x9E3779B97F4A7C15) + g[p:])
        p *= 2
    return mix(g[:m] * U64(0xD6E8FEB86659FD93) + g[n - p : n - p + m]) if p < n else g


def pieces(batch: pa.RecordBatch, text: str = "text", limit: int = CHUNK_BYTES) -> Iterator[pa.RecordBatch]:
    """Slices of whole rows with about ``limit`` bytes of text each."""
    n = batch.num_rows
    col = batch.column(batch.schema.get_field_index(text))
    if not n:
        return
    if not pa.types.is_string(col.type):
        raise TypeError(f"{text} must be a string column")
    offs = np.frombuffer(col.buffers()[1], np.int32, n + 1, col.offset * 4).astype(np.int64)
    i = 0
    while i < n:
        j = max(i + 1, int(np.searchsorted(offs, offs[i] + limit, "right")) - 1)
        yield batch.slice(i, min(j, n) - i)
        i = j


def over(fn: Callable[[pa.RecordBatch], Iterator[pa.RecordBatch]], text: str = "text", limit: int = CHUNK_BYTES):
    """A mapInArrow function that gives ``fn`` slices of bounded size."""

    def run(batches):
        for b in batches:
            for p in pieces(b, text, limit):
                yield from fn(p)

    return run


def ids(batch: pa.RecordBatch, name: str = "doc_id") -> np.ndarray:
    return batch.column(batch.schema.get_field_index(name)).to_numpy(zero_copy_only=False)


def distinct(doc: np.ndarray, h: np.ndarray, counts: bool = False):
    """Distinct (doc, h) sorted by both; with ``counts`` also how often each occurs.  doc must not fall."""
    order = np.lexsort((h, doc))
    d, g = doc[order], h[order]
    new = np.ones(len(d), bool)
    new[1:] = (d[1:] != d[:-1]) | (g[1:] != g[:-1])
    at = np.flatnonzero(new)
    if counts:
        return d[at], g[at], np.diff(np.append(at, len(d)))
    return d[at], g[at]


def list_array(values: np.ndarray, first: np.ndarray, kind: pa.DataType) -> pa.ListArray:
    """Lists values[first[i]:first[i+1]]."""
    return pa.ListArray.from_arrays(pa.array(first.astype(np.int32)), pa.array(values, kind))


def signed(h: np.ndarray) -> np.ndarray:
    return np.ascontiguousarray(h).view(np.int64)


def flat_list(batch: pa.RecordBatch, name: str, dtype) -> tuple[np.ndarray, np.ndarray]:
    """Values and first indices of a list column without nulls."""
    col = batch.column(batch.schema.get_field_index(name))
    offs = np.frombuffer(col.buffers()[1], np.int32, len(col) + 1, col.offset * 4).astype(np.int64) if len(col) else np.zeros(1, np.int64)
    vals = np.asarray(col.values.to_numpy(zero_copy_only=False))[offs[0] : offs[-1]].astype(dtype, copy=False)
    return vals, offs - offs[0]


class Member:
    """Set of 64-bit hashes: a bit table first, then a binary search; gives the position or -1."""

    def __init__(self, keys: np.ndarray):
        self.keys = np.unique(np.asarray(keys, U64))
        bits = max(16, min(26, int(np.ceil(np.log2(max(1, len(self.keys)) * 32)))))
        self.mask = U64((1 << bits) - 1)
        self.table = np.zeros(1 << bits, bool)
        self.table[(self.keys & self.mask).astype(np.int64)] = True

    def find(self, h: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Indices in h of members, and their positions in ``keys``."""
        at = np.flatnonzero(self.table[(h & self.mask).astype(np.int64)])
        if not len(at) or not len(self.keys):
            return np.zeros(0, np.int64), np.zeros(0, np.int64)
        p = np.minimum(np.searchsorted(self.keys, h[at]), len(self.keys) - 1)
        ok = self.keys[p] == h[at]
        return at[ok], p[ok]
