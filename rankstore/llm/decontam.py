"""Benchmark decontamination: rare n-gram seeds find passages, Smith-Waterman scores them."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .kernels import Member, U64, Words, gram_hash, ids, over
from .storage import feed, join_small

SEED_WORDS = 3
#: Of an item's distinct n-grams, ordered by document frequency, this share (the rarest) seeds.
SEED_SHARE = 0.7
MIN_SCORE = 0.5
MATCH, MISMATCH, GAP = 2, -1, -1
#: A longer test item is aligned in pieces of at most so many words.
PIECE_WORDS = 256
#: Test items whose words one pass carries to the executors; more items take more passes.
BLOCK_WORDS = 2_000_000

OUT = "doc_id bigint, item_id bigint, score double, start_word int, end_word int"
PIECES = "doc_id bigint, number bigint, piece int, item_id bigint, score double, start_word int, end_word int"


class Items:
    """Words and distinct seeds of a block of test items, long ones in pieces; ``number`` tells the texts apart."""

    def __init__(self, item_ids: list[int], texts: list[str], n: int, base: int = 0):
        w = Words(pa.array(texts, pa.string()))
        size = np.diff(w.first)
        count = -(-size // PIECE_WORDS)
        owner = np.repeat(np.arange(len(texts)), count)
        k = np.arange(len(owner)) - np.repeat(np.cumsum(count) - count, count)
        cut = size[owner] * k // count[owner]
        self.item_id, self.number = np.asarray(item_ids, np.int64)[owner], base + owner
        self.offset, self.whole = cut, size[owner]
        self.length = size[owner] * (k + 1) // count[owner] - cut
        self.flat, self.at_word = w.h, w.first[owner] + cut
        self.n = n
        g, at = w.grams(n)
        piece = np.searchsorted(self.at_word, at, "right") - 1
        own = at + n <= self.at_word[piece] + self.length[piece] if len(at) else np.zeros(0, bool)
        self.item, self.at, self.seed = piece[own], (at - self.at_word[piece])[own] if len(at) else at, g[own]

    def texts(self, item: np.ndarray, reverse: bool = False) -> np.ndarray:
        """Words of these pieces, a row each, 0 after the last; from the end if ``reverse``."""
        m = self.length[item]
        col = np.arange(int(m.max(initial=0)))
        src = self.at_word[item][:, None] + (m[:, None] - 1 - col if reverse else col)
        return np.where(col < m[:, None], self.flat[np.clip(src, 0, len(self.flat) - 1)], U64(0))

    def rarest(self, df: dict[int, int], share: float) -> None:
        """Keep of each item the rarest share of its distinct seeds (ties by hash), at least one."""
        if not len(self.seed):
            return
        freq = np.array([df.get(s, 0) for s in self.seed.view(np.int64).tolist()], np.int64)
        keep = np.zeros(len(self.seed), bool)
        range_of = np.searchsorted(self.item, np.arange(len(self.length) + 1))
        for k in np.flatnonzero(np.diff(range_of)).tolist():
            i = np.arange(range_of[k], range_of[k + 1])
            u, first = np.unique(self.seed[i], return_index=True)
            order = np.lexsort((u, freq[i][first]))
            good = u[order[: max(1, int(np.ceil(share * len(u))))]]
            keep[i] = np.isin(self.seed[i], good)
        self.item, self.at, self.seed = self.item[keep], self.at[keep], self.seed[keep]

    def index(self) -> None:
        order = np.argsort(self.seed, kind="stable")
        self.item, self.at, self.seed = self.item[order], self.at[order], self.seed[order]
        self.member = Member(self.seed)
        self.first = np.append(np.searchsorted(self.seed, self.member.keys), len(self.seed))


def align(items: np.ndarray, length: np.ndarray, text: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Best local alignment score of each row pair (0 pads), and the column after which it ends.

    Linear gaps, so a row of the matrix is a running maximum; of equal scores the first end wins.
    """
    k, width = text.shape
    ramp = (np.arange(width + 1) * -GAP).astype(np.int32)
    h = np.zeros((k, width + 1), np.int32)
    best = np.zeros(k, np.int32)
    end = np.zeros(k, np.int32)
    live_text = text != 0
    for i in range(items.shape[1]):
        on = np.flatnonzero(length > i)
        if not len(on):
            break
        t = h[on]
        s = np.where((text[on] == items[on, i : i + 1]) & live_text[on], MATCH, MISMATCH).astype(np.int32)
        new = np.maximum(t + GAP, 0)
        new[:, 1:] = np.maximum(new[:, 1:], t[:, :-1] + s)
        new = np.maximum.accumulate(new + ramp, axis=1) - ramp
        h[on] = new
        top = new.max(axis=1)
        better = top > best[on]
        at = on[better]
        best[at] = top[better]
        end[at] = new[better].argmax(axis=1)
    return best, end


def matches(w: Words, it: Items, min_score: float):
    """(doc, piece, score, start, end) of a chunk; per document and piece the best, first of equals; the score is a share of the whole item."""
    g, at = w.grams(it.n)
    hit, pos = it.member.find(g)
    if not len(hit):
        return None
    n = it.first[pos + 1] - it.first[pos]
    word = np.repeat(at[hit], n)
    post = np.repeat(it.first[pos], n) + (np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n))
    item, offset = it.item[post], it.at[post]
    doc = w.doc[word].astype(np.int64)
    m = it.length[item]
    # a copy starts about offset words before the seed: windows of starts, m wide, each with room for edits
    begin = word - w.first[doc] - offset
    slot = np.floor_divide(begin, m)
    key = np.unique(np.stack([doc, item, slot], 1), axis=0)
    doc, item, slot = key.T
    m = it.length[item]
    slack = m // 2 + 2
    lo = np.maximum(w.first[doc], w.first[doc] + slot * m - slack)
    hi = np.minimum(w.first[doc + 1], w.first[doc] + (slot + 2) * m + slack)
    out = []
    for a in range(0, len(doc), 2048):
        s = slice(a, a + 2048)
        width = int((hi[s] - lo[s]).max())
        col = np.arange(width)
        src = lo[s][:, None] + col
        text = np.where(src < hi[s][:, None], w.h[np.minimum(src, len(w.h) - 1)], U64(0))
        best, end = align(it.texts(item[s]), m[s], text)
        ok = np.flatnonzero(best >= np.where(m[s] == it.whole[item[s]], min_score, min_score / 2) * MATCH * m[s])
        if not len(ok):
            continue
        # the start is the end of the alignment of both sides reversed, cut at the end found
        e, mm = end[ok], m[s][ok]
        wide = int(e.max())
        src = (lo[s][ok] + e)[:, None] - 1 - np.arange(wide)
        back = np.where(np.arange(wide) < e[:, None], w.h[np.maximum(src, 0)], U64(0))
        _, length = align(it.texts(item[s][ok], reverse=True), mm, back)
        base = lo[s][ok] - w.first[doc[s][ok]]
        out.append((doc[s][ok], item[s][ok], best[ok] / (MATCH * it.whole[item[s][ok]]), base + e - length, base + e))
    if not out:
        return None
    d, i, sc, st, en = (np.concatenate(x) for x in zip(*out))
    order = np.lexsort((st, -sc, i, d))
    d, i, sc, st, en = d[order], i[order], sc[order], st[order], en[order]
    new = np.ones(len(d), bool)
    new[1:] = (d[1:] != d[:-1]) | (i[1:] != i[:-1])
    return d[new], i[new], sc[new], st[new], en[new]


def _blocks(benchmark: DataFrame, n: int, block_words: int):
    took: tuple[list, list] = ([], [])
    words = base = 0
    for r in feed(benchmark.select(benchmark["item_id"].alias("doc_id"), "text")).dropDuplicates().orderBy("doc_id", "text").toLocalIterator():
        took[0].append(r[0]), took[1].append(r[1])
        words += len(r[1]) // 4 + 1
        if words >= block_words:
            yield Items(*took, n, base)
            base += len(took[0])
            took, words = ([], []), 0
    if took[0]:
        yield Items(*took, n, base)


def contamination(docs: DataFrame, benchmark: DataFrame, n: int = SEED_WORDS, share: float = SEED_SHARE, min_score: float = MIN_SCORE, block_words: int = BLOCK_WORDS) -> DataFrame:
    """Pairs (doc_id, item_id) whose best local alignment reaches ``min_score`` of the item's self-score.

    1. Every word n-gram of the test items is counted over all documents (document frequency).
    2. Of each item the rarest ``share`` of n-grams are seeds.  A document with a seed is aligned with
       that item around every place that a seed points to; words match exactly, a match is +2, a changed,
       added or missing word -1.  ``start_word``/``end_word`` bound the copy in words of the document.
    3. An item of more than ``PIECE_WORDS`` words is cut into pieces of equal size, each aligned by itself; those
       that reach half of ``min_score`` add up to the item's score, wherever they are in the document.  Work
       thus grows with the length of an item, not with its square.

    The items go to the executors in blocks of bounded size, one pass of the documents a block, so the
    broadcast never grows.  Null or empty texts match nothing; rows without an id are left out; items of
    fewer than n words have no seed and match nothing; repeated document rows give one row; an item_id
    with several texts reports the best of them.
    """
    spark = docs.sparkSession
    src = feed(docs)
    empty = spark.createDataFrame([], OUT)
    parts = []
    for it in _blocks(benchmark, n, block_words):
        if not len(it.seed):
            continue
        seeds = spark.sparkContext.broadcast(Member(it.seed))

        def count(b, seeds=seeds):
            w = Words(b.column(1))
            g, at = w.grams(n)
            hit, pos = seeds.value.find(g)
            pair = np.unique(w.doc[at[hit]].astype(np.int64) << 32 | pos)
            p, c = np.unique(pair & 0xFFFFFFFF, return_counts=True)
            yield pa.RecordBatch.from_arrays([pa.array(p, pa.int32()), pa.array(c, pa.int64())], ["p", "c"])

        df = src.mapInArrow(over(count), "p int, c bigint").groupBy("p").agg(F.sum("c").alias("c")).collect()
        keys = seeds.value.keys.view(np.int64)
        it.rarest({int(keys[r[0]]): r[1] for r in df}, share)
        it.index()
        held = spark.sparkContext.broadcast(it)

        def find(b, held=held):
            w = Words(b.column(1))
            found = matches(w, held.value, min_score)
            if found is None:
                return
            d, i, sc, st, en = found
            yield pa.RecordBatch.from_arrays([pa.array(ids(b)[d]), pa.array(held.value.number[i]), pa.array(held.value.offset[i], pa.int32()), pa.array(held.value.item_id[i]), pa.array(sc), pa.array(st, pa.int32()), pa.array(en, pa.int32())], ["doc_id", "number", "piece", "item_id", "score", "start_word", "end_word"])

        parts.append(src.mapInArrow(over(find), PIECES))
    if not parts:
        return empty
    out = parts[0]
    for p in parts[1:]:
        out = out.unionAll(p)
    best = F.max(F.struct("score", (-F.col("start_word")).alias("s"), "end_word"))
    per = out.groupBy("doc_id", "number", "item_id", "piece").agg(best.alias("b"))
    per = per.groupBy("doc_id", "number", "item_id").agg(F.round(F.sum("b.score"), 6).alias("score"), F.min(-F.col("b.s")).alias("start_word"), F.max("b.end_word").alias("end_word")).where(F.col("score") >= min_score)
    return per.groupBy("doc_id", "item_id").agg(best.alias("b")).select("doc_id", "item_id", F.col("b.score").alias("score"), (-F.col("b.s")).alias("start_word"), F.col("b.end_word").alias("end_word"))


def decontaminate(docs: DataFrame, benchmark: DataFrame, **options) -> DataFrame:
    """The documents without a copy of a test item, all columns and rows as they came (ids that are null stay)."""
    from .storage import materialise

    leaks = materialise(contamination(docs, benchmark, **options).select(F.col("doc_id").alias("__leak")).distinct(), "leaks")
    return join_small(docs, leaks, docs["doc_id"].cast("bigint") == leaks["__leak"], "left_anti", 16)
