"""Repeated passages by relative Lempel-Ziv parsing against indexed reference blocks."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame

from .kernels import U64, gram_hash, mix
from .repeats import BLOCK_WORDS, MIN_WORDS, WINDOW, Block, duplicates


class Reference:
    """Index of a block: the earliest place of every window and passage, and hashes to extend matches by doubling."""

    def __init__(self, block: Block, least: int, seed: int):
        self.block, self.least, self.seed = block, least, seed
        h = mix(block.words.astype(U64) + U64(1))
        self.levels = [h]
        longest = int(block.size.max(initial=1))
        while 1 << len(self.levels) <= longest:
            p = 1 << (len(self.levels) - 1)
            nxt = np.zeros(len(h), U64)
            nxt[: len(h) - p] = mix(self.levels[-1][: len(h) - p] * U64(0x9E3779B97F4A7C15) + self.levels[-1][p:])
            self.levels.append(nxt)
        self.seed_at = self._earliest(h, seed)
        self.passage_at = self._earliest(h, least)

    def _earliest(self, h: np.ndarray, n: int) -> np.ndarray:
        """For each index the index of the earliest equal run of n words, itself if none is earlier, -1 past the end of its segment."""
        out = np.full(len(h), -1, np.int64)
        ok = np.flatnonzero(self.block.left >= n)
        if not len(ok):
            return out
        g = gram_hash(h, n)[ok]
        order = np.lexsort((self.block.place[ok], g))
        s = g[order]
        first = np.maximum.accumulate(np.where(np.append(True, s[1:] != s[:-1]), np.arange(len(s)), 0))
        source = ok[order[first]]
        mine = ok[order]
        out[mine] = np.where(self.block.place[source] < self.block.place[mine], source, mine)
        return out

    def extend(self, i: int, j: int) -> int:
        """Length of the common prefix of two places, within their segments."""
        most = int(min(self.block.left[i], self.block.left[j]))
        length = 0
        for k in range(len(self.levels) - 1, -1, -1):
            step = 1 << k
            if length + step <= most and self.levels[k][i + length] == self.levels[k][j + length]:
                length += step
        return length


def parse(ref: Reference) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(begin, length, source) of the factors of all segments, greedily, left to right; source -1 for runs of literals."""
    block = ref.block
    copied = np.flatnonzero((ref.seed_at >= 0) & (ref.seed_at != np.arange(len(ref.seed_at))))
    starts = np.searchsorted(copied, block.first)
    begin, length, source = [], [], []
    copied_l, at = copied.tolist(), ref.seed_at
    for s in range(len(block.size)):
        i, end = int(block.first[s]), int(block.first[s + 1])
        c, stop = int(starts[s]), int(starts[s + 1])
        while i < end:
            while c < stop and copied_l[c] < i:
                c = max(c + 1, int(np.searchsorted(copied, i))) if i - copied_l[c] > 32 else c + 1
            nxt = copied_l[c] if c < stop else end
            if nxt > i:
                begin.append(i), length.append(nxt - i), source.append(-1)
                i = nxt
                continue
            j = int(at[i])
            n = ref.extend(i, j)
            begin.append(i), length.append(n), source.append(j)
            i += n
    return np.array(begin, np.int64), np.array(length, np.int64), np.array(source, np.int64)


def repeated(block: Block, least: int, seed: int) -> np.ndarray:
    """Indices where a passage of ``least`` words begins that has an earlier occurrence.

    Inside a long factor every passage has one.  A passage across factor boundaries may have one that no
    single factor shows, so those are looked up in the index of passages.
    """
    ref = Reference(block, least, seed)
    begin, length, source = parse(ref)
    long = np.flatnonzero((source >= 0) & (length >= least))
    inside = length[long] - least + 1
    marks = [np.repeat(begin[long] - (np.cumsum(inside) - inside), inside) + np.arange(inside.sum())]
    edge = np.unique(begin)
    near = (edge[:, None] - np.arange(1, least)).ravel()
    near = np.unique(near[near >= 0])
    near = near[ref.passage_at[near] >= 0]
    marks.append(near[ref.passage_at[near] != near])
    return np.unique(np.concatenate(marks))


def duplicate_spans(docs: DataFrame, least: int = MIN_WORDS, window: int = WINDOW, block_words: int = BLOCK_WORDS) -> DataFrame:
    """(doc_id, start_word, end_word): the words in passages of ``least`` words that occur before.

    Each document is factored against every reference block with which it shares a sampled window, that
    is against every one that can give a factor of ``least`` words.  Meaning of the spans, and the
    results for nulls, empty texts and repeated rows, are those of :func:`.suffix.duplicate_spans`.
    """
    return duplicates(docs, lambda block: repeated(block, least, window), least, window, block_words)
