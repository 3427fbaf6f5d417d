"""What both span searches share: candidate segments by sampled windows, and spans as tables."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .kernels import U64, Words, flat_list, gram_hash, ids, list_array, over, pieces, signed
from .storage import feed, join_small, materialise, one_row

#: A passage of at least so many words that occurs before is a duplicate.
MIN_WORDS = 50
#: Words of a sampled window; every passage of MIN_WORDS holds one, chosen by content alone.
WINDOW = 16
#: Words that one index holds; it ends where a reference does.
BLOCK_WORDS = 600_000


def _slide(h: np.ndarray, n: int, op) -> np.ndarray:
    """op over every n successive values, by doubling."""
    p, m = 1, h
    while p * 2 <= n:
        m = op(m[: len(m) - p], m[p:])
        p *= 2
    return op(m[: len(h) - n + 1], m[n - p : n - p + len(h) - n + 1]) if p < n else m


def sample(h: np.ndarray, least: int, window: int) -> np.ndarray:
    """Starts of the windows that are smallest (by hash) among those of some passage of ``least`` words."""
    g = gram_hash(h, window)
    run = least - window + 1
    low = _slide(g, run, np.minimum)
    pad = np.zeros(run - 1, U64)
    return np.flatnonzero(g == _slide(np.concatenate([pad, low, pad]), run, np.maximum))


def segments(docs: DataFrame, least: int = MIN_WORDS, window: int = WINDOW) -> tuple[DataFrame, DataFrame]:
    """(segments, copies).

    Any two equal passages of ``least`` words hold the same sampled window at the same place.  The
    reference of a window is the first document that has it; around every window that occurs more than
    once, each document sends its words to that reference: (ref, doc_id, start, words).  So all
    occurrences of a repeated passage meet at one reference, and no pair of documents is ever formed.
    Documents equal to an earlier one, whole, are not searched but returned as copies (doc_id, n_words).
    """
    own = one_row(feed(docs))
    keys = own.select("doc_id", F.xxhash64("text").alias("a"), F.xxhash64(F.lit(7), "text", F.length("text")).alias("b"))
    same = materialise(keys.withColumn("first", F.min("doc_id").over(W.partitionBy("a", "b"))).where("first <> doc_id").select(F.col("doc_id").alias("copy"), "first"), "copies")
    once = join_small(own, same.select("copy"), F.col("doc_id") == F.col("copy"), "left_anti", 16)

    def seeds(b):
        w = Words(b.column(1))
        n = np.diff(w.first)
        doc, h, lo = [np.arange(w.n_docs)], [np.zeros(0, U64)], [n]
        spot, hash_, at = [], [], []
        for d in np.flatnonzero(n >= least).tolist():
            s = w.h[w.first[d] : w.first[d + 1]]
            p = sample(s, least, window)
            spot.append(np.full(len(p), d)), at.append(p), hash_.append(gram_hash(s, window)[p])
        who = ids(b)
        if spot:
            d, g, p = np.concatenate(spot), np.concatenate(hash_), np.concatenate(at)
            order = np.lexsort((p, g, d))
            d, g, p = d[order], g[order], p[order]
            new = np.flatnonzero(np.append(True, (d[1:] != d[:-1]) | (g[1:] != g[:-1])))
            last = np.append(new[1:], len(d)) - 1
            d, g, lo_, hi_ = d[new], g[new], p[new], p[last]
        else:
            d, g, lo_, hi_ = (np.zeros(0, np.int64),) * 4
            g = g.astype(U64)
        size = pa.RecordBatch.from_arrays([pa.nulls(len(who), pa.int64()), pa.array(who), pa.array(n, pa.int32()), pa.array(n, pa.int32())], ["h", "doc_id", "lo", "hi"])
        yield size
        yield pa.RecordBatch.from_arrays([pa.array(signed(g)), pa.array(who[d]), pa.array(lo_, pa.int32()), pa.array(hi_, pa.int32())], ["h", "doc_id", "lo", "hi"])

    found = materialise(once.mapInArrow(over(seeds), "h bigint, doc_id bigint, lo int, hi int"), "windows")
    by = W.partitionBy("h")
    met = found.where("h is not null").withColumn("ref", F.min("doc_id").over(by)).withColumn("top", F.max("doc_id").over(by)).where("ref < top or lo < hi")
    met = materialise(met.groupBy("doc_id").agg(F.collect_list("ref").alias("ref"), F.collect_list("lo").alias("lo"), F.collect_list("hi").alias("hi")), "met")
    copies = same.join(found.where("h is null").select(F.col("doc_id").alias("first"), F.col("lo").alias("n_words")), "first").select(F.col("copy").alias("doc_id"), "n_words")

    def cut(b):
        w = Words(b.column(1))
        n = np.diff(w.first)
        ref, first = flat_list(b, "ref", np.int64)
        lo, _ = flat_list(b, "lo", np.int64)
        hi, _ = flat_list(b, "hi", np.int64)
        doc = np.repeat(np.arange(w.n_docs), np.diff(first))
        lo = np.maximum(lo - (least - window), 0)
        hi = np.minimum(hi + least, n[doc])
        order = np.lexsort((lo, ref, doc))
        doc, ref, lo, hi = doc[order], ref[order], lo[order], hi[order]
        # join what overlaps, for each document and reference
        fresh = np.append(True, (doc[1:] != doc[:-1]) | (ref[1:] != ref[:-1])) if len(doc) else np.zeros(0, bool)
        group = np.cumsum(fresh)
        reach = np.maximum.accumulate(hi + group * (int(n.max(initial=0)) + 1)) - group * (int(n.max(initial=0)) + 1)
        fresh[1:] |= lo[1:] > reach[:-1]
        at = np.flatnonzero(fresh)
        doc, ref, lo = doc[at], ref[at], lo[at]
        hi = reach[np.append(at[1:], len(reach)) - 1] if len(at) else hi[:0]
        size = hi - lo
        src = np.repeat(w.first[doc] + lo - (np.cumsum(size) - size), size) + np.arange(size.sum())
        words = (w.h[src] >> U64(32)).astype(np.uint32).view(np.int32)
        yield pa.RecordBatch.from_arrays([pa.array(ref), pa.array(ids(b)[doc]), pa.array(lo, pa.int32()), list_array(words, np.append(0, np.cumsum(size)), pa.int32())], ["ref", "doc_id", "start", "words"])

    texts = met.hint("shuffle_hash").join(once, "doc_id").select("doc_id", "text", "ref", "lo", "hi")
    return texts.mapInArrow(over(cut), "ref bigint, doc_id bigint, start int, words array<int>"), copies


class Block:
    """Segments of one or more references, one after the other, in order of document and place."""

    def __init__(self, doc: np.ndarray, start: np.ndarray, words: np.ndarray, size: np.ndarray):
        order = np.lexsort((start, doc))
        first = np.append(0, np.cumsum(size))
        src = np.repeat(first[order] - (np.cumsum(size[order]) - size[order]), size[order]) + np.arange(size.sum())
        self.words, self.size, self.doc, self.start = words[src], size[order], doc[order], start[order]
        self.first = np.append(0, np.cumsum(self.size))
        self.seg = np.repeat(np.arange(len(self.size)), self.size)
        self.left = self.first[self.seg + 1] - np.arange(len(self.words))  # words to the end of the segment
        docs, rank = np.unique(self.doc, return_inverse=True)
        self.place = rank[self.seg].astype(np.int64) << 32 | (self.start[self.seg] + np.arange(len(self.words)) - self.first[self.seg])  # order of occurrence; equal for one place in two segments

    def spans(self, begin: np.ndarray, length: int) -> pa.RecordBatch:
        """Union, by document, of the passages that start at these indices."""
        d, p = self.doc[self.seg[begin]], self.place[begin] & 0xFFFFFFFF
        key = np.unique(np.stack([d, p], 1), axis=0) if len(d) else np.zeros((0, 2), np.int64)
        d, p = key[:, 0], key[:, 1]
        fresh = np.append(True, (d[1:] != d[:-1]) | (p[1:] > p[:-1] + length)) if len(d) else np.zeros(0, bool)
        at = np.flatnonzero(fresh)
        end = p[np.append(at[1:], len(p)) - 1] + length if len(at) else p
        return pa.RecordBatch.from_arrays([pa.array(d[at]), pa.array(p[at], pa.int32()), pa.array(end, pa.int32())], ["doc_id", "start_word", "end_word"])


def search(found: DataFrame, mark: Callable[[Block], np.ndarray], least: int, block_words: int = BLOCK_WORDS) -> DataFrame:
    """Run ``mark`` (indices where a passage of ``least`` words begins that occurs before) over blocks of whole references."""

    def run(batches):
        held: list[tuple] = []
        size, last = 0, None

        def flush():
            doc, start, n, words = (np.concatenate(x) for x in zip(*held))
            block = Block(doc, start, words, n)
            return block.spans(mark(block), least)

        for b in batches:
            if not b.num_rows:
                continue
            ref, doc, start = ids(b, "ref"), ids(b), ids(b, "start").astype(np.int64)
            words, first = flat_list(b, "words", np.int32)
            words = words.view(np.uint32).astype(np.int64)
            cuts = np.append(np.flatnonzero(np.append(True, ref[1:] != ref[:-1])), len(ref))
            for x, y in zip(cuts[:-1].tolist(), cuts[1:].tolist()):
                if held and ref[x] != last and size >= block_words:
                    yield flush()
                    held, size = [], 0
                held.append((doc[x:y], start[x:y], np.diff(first[x : y + 1]), words[first[x] : first[y]].copy()))
                size += int(first[y] - first[x])
                last = ref[x]
        if held:
            yield flush()

    return found.repartition("ref").sortWithinPartitions("ref").mapInArrow(run, "doc_id bigint, start_word int, end_word int")


def union_spans(spans: DataFrame) -> DataFrame:
    """Overlapping and touching spans of a document become one."""
    w = W.partitionBy("doc_id").orderBy("start_word", "end_word")
    reach = F.max("end_word").over(w.rowsBetween(W.unboundedPreceding, -1))
    island = F.sum((F.coalesce(reach, F.lit(-1)) < F.col("start_word")).cast("int")).over(w.rowsBetween(W.unboundedPreceding, 0))
    return spans.withColumn("reach", reach).withColumn("i", F.sum((F.coalesce("reach", F.lit(-1)) < F.col("start_word")).cast("int")).over(w.rowsBetween(W.unboundedPreceding, 0))).groupBy("doc_id", "i").agg(F.min("start_word").alias("start_word"), F.max("end_word").alias("end_word")).drop("i")


def duplicates(docs: DataFrame, mark: Callable[[Block], np.ndarray], least: int, window: int, block_words: int) -> DataFrame:
    found, copies = segments(docs, least, window)
    whole = copies.where(F.col("n_words") >= least).select("doc_id", F.lit(0).alias("start_word"), F.col("n_words").cast("int").alias("end_word"))
    return union_spans(search(found, mark, least, block_words).unionAll(whole))


def remove(docs: DataFrame, spans: DataFrame) -> DataFrame:
    """(doc_id, text) of the documents that have spans, without the words of the spans and what stands between them."""
    per = spans.groupBy(F.col("doc_id").alias("__d")).agg(F.array_sort(F.collect_list(F.struct("start_word", "end_word"))).alias("s"))
    both = per.hint("shuffle_hash").join(one_row(feed(docs)), F.col("doc_id") == F.col("__d")).select("doc_id", "text", F.col("s.start_word").alias("lo"), F.col("s.end_word").alias("hi"))

    def cut(b):
        w = Words(b.column(1), hashes=False)
        lo, first = flat_list(b, "lo", np.int64)
        hi, _ = flat_list(b, "hi", np.int64)
        raw, out = w.data.tobytes(), []
        for d in range(w.n_docs):
            at, keep = int(w.doc_at[d]), []
            for k in range(first[d], first[d + 1]):
                keep.append(raw[at : int(w.start[w.first[d] + lo[k]])])
                at = int(w.end[w.first[d] + hi[k] - 1])
            out.append(b"".join([*keep, raw[at : int(w.doc_at[d + 1])]]).decode("utf-8", "replace"))
        yield pa.RecordBatch.from_arrays([b.column(0), pa.array(out, pa.string())], ["doc_id", "text"])

    return both.mapInArrow(over(cut), "doc_id bigint, text string")
