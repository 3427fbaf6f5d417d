"""Repeated passages by suffix arrays: two-stage sorting, then adjacent common prefixes."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame

from .kernels import U64, mix
from .repeats import BLOCK_WORDS, MIN_WORDS, WINDOW, Block, duplicates


def rank_words(block: Block) -> np.ndarray:
    """Words as small integers, each segment closed by a terminator of its own, below all words."""
    _, rank = np.unique(block.words, return_inverse=True)
    n = len(block.size)
    out = np.empty(len(block.words) + n, np.int64)
    out[np.arange(len(block.words)) + block.seg] = rank + n
    out[block.first[1:] + np.arange(n)] = np.arange(n)
    return out


def rising(t: np.ndarray) -> np.ndarray:
    """Whether each suffix is smaller than its successor; of equal neighbours the first different one decides."""
    n = len(t)
    step = np.sign(np.append(t[1:], -1) - t)
    decided = np.where(step != 0, np.arange(n), n)
    nearest = np.minimum.accumulate(decided[::-1])[::-1]
    return step[nearest] > 0


def suffix_array(t: np.ndarray, depth: int) -> np.ndarray:
    """Suffixes in the order of their first ``depth`` words or more.

    Only those smaller than their successors are sorted, two words a round, until they differ or are
    equal to that depth.  The others follow from one scan: the suffix before each scanned one, if larger
    than it, takes the next free place at the front of its word's bucket.
    """
    n = len(t)
    if not n:
        return np.zeros(0, np.int64)
    up = rising(t)
    small = np.flatnonzero(up)
    bits = max(1, int(max(t.max(), n)).bit_length())
    pad = np.append(t, np.zeros(depth + 2, np.int64))
    group = np.zeros(len(small), np.int64)
    order = np.arange(len(small))  # places still to be settled
    for k in range(0, depth, 2):
        pos = small[order]
        a, b = pad[np.minimum(pos + k, n)], pad[np.minimum(pos + k + 1, n)]
        if 3 * bits <= 63:
            by = np.argsort(group[order] << (2 * bits) | a << bits | b, kind="stable")
        else:
            by = np.lexsort((b, a, group[order]))
        g, a, b = group[order][by], a[by], b[by]
        small[order] = pos[by]
        new = np.append(True, (g[1:] != g[:-1]) | (a[1:] != a[:-1]) | (b[1:] != b[:-1])) if len(by) else np.zeros(0, bool)
        group[order] = order[np.maximum.accumulate(np.where(new, np.arange(len(by)), 0))] if len(by) else group[order]
        alone = new & np.append(new[1:], True) if len(by) else new
        order = order[~alone]
        if not len(order):
            break
    count = np.bincount(t)
    end = np.cumsum(count)
    sa = np.full(n, -1, np.int64)
    ups = np.bincount(t[small], minlength=len(count))
    # smaller suffixes close their bucket, larger ones open it
    first_up = end - ups
    sa[np.repeat(first_up - (np.cumsum(ups) - ups), ups) + np.arange(len(small))] = small
    front = (end - count).tolist()
    words, larger, out = t.tolist(), (~up).tolist(), sa.tolist()
    last = words[n - 1]  # the last suffix has no successor that could place it
    out[front[last]] = n - 1
    front[last] += 1
    for j in range(n):
        i = out[j] - 1
        if i >= 0 and larger[i]:
            c = words[i]
            out[front[c]] = i
            front[c] += 1
    return np.array(out, np.int64)


def common_prefixes(t: np.ndarray, sa: np.ndarray, most: int) -> np.ndarray:
    """Length of the common prefix of each suffix with the one before it, up to about twice ``most``; by halving steps over hashed windows."""
    levels = [mix(t.astype(U64) + U64(1))]
    while 1 << len(levels) <= min(most, len(t)):
        h, p = levels[-1], 1 << (len(levels) - 1)
        nxt = np.zeros(len(t), U64)
        nxt[: len(t) - p] = mix(h[:-p] * U64(0x9E3779B97F4A7C15) + h[p:])
        nxt[max(0, len(t) - 2 * p + 1) :] = mix(np.arange(max(0, len(t) - 2 * p + 1), len(t)).astype(U64) + U64(1 << 40))  # windows past the end match nothing
        levels.append(nxt)
    a, b = sa[:-1], sa[1:]
    length = np.zeros(len(a), np.int64)
    for k in range(len(levels) - 1, -1, -1):
        x, y = a + length, b + length
        ok = (x < len(t)) & (y < len(t))
        same = ok.copy()
        same[ok] = levels[k][x[ok]] == levels[k][y[ok]]
        length += same << k
    return np.append(0, length)


def repeated(block: Block, least: int) -> np.ndarray:
    """Indices (in words of the block) where a passage of ``least`` words begins that has an earlier occurrence."""
    t = rank_words(block)
    sa = suffix_array(t, least)
    lcp = common_prefixes(t, sa, least)
    run = np.cumsum(lcp < least)
    word = np.ones(len(t), bool)
    word[block.first[1:] + np.arange(len(block.size))] = False
    ok = word[sa]
    run, at = run[ok], sa[ok]
    index = at - np.searchsorted(block.first[1:] + np.arange(len(block.size)), at)
    place = block.place[index]
    first = np.full(run.max(initial=0) + 1, np.iinfo(np.int64).max)
    np.minimum.at(first, run, place)
    again = (place > first[run]) & (block.left[index] >= least)
    return index[again]


def duplicate_spans(docs: DataFrame, least: int = MIN_WORDS, window: int = WINDOW, block_words: int = BLOCK_WORDS) -> DataFrame:
    """(doc_id, start_word, end_word): the words in passages of ``least`` words that occur before.

    "Before" means in a document of smaller doc_id, or earlier in the same one; the first occurrence is
    never marked.  Spans are unions of passages, end exclusive, in words of the document (runs of letters
    and digits, case folded).  Null, empty and short texts have none; rows without an id are left out; of
    repeated ids the row of the least text counts; equal texts are marked whole but for the first.
    """
    return duplicates(docs, lambda block: repeated(block, least), least, window, block_words)
