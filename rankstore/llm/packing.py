"""Best-fit packing of documents into fixed windows, planned on a histogram of lengths."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .kernels import ids, list_array, over
from .storage import feed, materialise, one_row

CAPACITY = 2048
#: Pieces of one length that one task numbers; a common length is cut into as many buckets as that takes.
BUCKET_ROWS = 100_000

_SPACE = np.zeros(256, bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True


class Plan:
    """Which lengths share a window: rows (length, lo, hi, bin, slot) of rank ranges.

    The item of ``length`` with rank r in [lo, hi) goes to window bin + r - lo, place ``slot``.
    The plan depends on the histogram alone: its size is bounded by the capacity, whatever the data.
    """

    def __init__(self, counts: dict[int, int], capacity: int):
        self.capacity = capacity
        self.left = np.zeros(capacity + 1, np.int64)
        for k, n in counts.items():
            if 0 < k <= capacity:
                self.left[k] = n
        self.rank = np.zeros(capacity + 1, np.int64)
        self.rows: list[tuple[int, int, int, int, int]] = []
        self.bins = 0
        self.exact_bins = 0
        self._pairs = None
        self._exact()
        self._rest()

    def _emit(self, lengths, times: int) -> None:
        for slot, k in enumerate(lengths):
            self.rows.append((int(k), int(self.rank[k]), int(self.rank[k] + times), self.bins, slot))
            self.rank[k] += times
        self.bins += times

    def _pair(self, gap: int, but: int) -> tuple[int, int] | None:
        """The pair of available lengths with this sum whose larger one is largest; ``but`` has one used."""
        a = np.arange(1, gap // 2 + 1)
        n1 = self.left[a] - (a == but)
        b = gap - a
        n2 = self.left[b] - (b == but) - (a == b)
        ok = np.flatnonzero((n1 > 0) & (n2 > 0))
        return (int(b[ok[0]]), int(a[ok[0]])) if len(ok) else None

    def _triple(self, gap: int, but: int) -> tuple[int, int, int] | None:
        for attempt in range(2):
            if self._pairs is None or attempt:
                have = np.flatnonzero(self.left)
                sums = np.add.outer(have, have).ravel()
                self._pairs = np.bincount(sums[sums <= self.capacity], minlength=self.capacity + 1) > 0
            a = np.flatnonzero(self.left[:gap])[::-1]
            a = a[self._pairs[gap - a]]
            for x in a.tolist():
                if self.left[x] - (x == but) <= 0:
                    continue
                self.left[x] -= 1
                p = self._pair(gap - x, but)
                self.left[x] += 1
                if p:
                    return (x, *p)
            if not len(a):
                break
        return None

    def _exact(self) -> None:
        """Windows filled to the last place: the longest length with one, two or three that complete it."""
        for k in range(self.capacity, 0, -1):
            while self.left[k] > 0:
                gap = self.capacity - k
                if gap == 0:
                    combo = ()
                elif gap <= self.capacity and self.left[gap] - (gap == k) > 0:
                    combo = (gap,)
                else:
                    combo = self._pair(gap, k) or self._triple(gap, k)
                    if combo is None:
                        break
                need = np.bincount((k, *combo), minlength=self.capacity + 1)
                used = np.flatnonzero(need)
                times = int((self.left[used] // need[used]).min())
                self.left[used] -= need[used] * times
                self.exact_bins += times
                self._emit(sorted((k, *combo), reverse=True), times)

    def _rest(self) -> None:
        """Best fit, longest first, over groups of windows that hold the same lengths."""
        open_: dict[int, list[list]] = {}
        gaps = np.zeros(self.capacity + 1, np.int64)
        for k in range(self.capacity, 0, -1):
            n = int(self.left[k])
            self.left[k] = 0
            while n:
                fit = np.flatnonzero(gaps[k:])
                if len(fit):
                    g = int(fit[0]) + k
                    group = open_[g][-1]
                    t = min(n, group[1])
                    group[1] -= t
                    if not group[1]:
                        open_[g].pop()
                    gaps[g] -= t
                    lengths = (*group[0], k)
                else:
                    g, lengths = self.capacity, (k,)
                    per = self.capacity // k
                    t = n if per <= 1 else -(-n // per)
                    t = min(n, t)
                open_.setdefault(g - k, []).append([lengths, t])
                gaps[g - k] += t
                n -= t
        for g in sorted(open_):
            for lengths, t in open_[g]:
                self._emit(lengths, t)


def parts(docs: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """(doc_id, part, length, first_char, n_chars): documents cut every ``capacity`` words.

    A word is a run of anything but white space.  A document without words has no part.
    """

    def cut(b):
        text = b.column(1)
        n = len(text)
        offs = np.frombuffer(text.buffers()[1], np.int32, n + 1, text.offset * 4).astype(np.int64)
        size = int(offs[-1] - offs[0])
        if not size:
            return
        data = np.frombuffer(text.buffers()[2], np.uint8, size, int(offs[0]))
        at = offs - offs[0]
        solid = ~_SPACE[data]
        edge = np.zeros(size + 1, bool)
        edge[at] = True
        begin = solid.copy()
        begin[1:] &= ~solid[:-1] | edge[1:size]
        word = np.flatnonzero(begin)
        first = np.searchsorted(word, at)
        words = np.diff(first)
        k = -(-words // capacity)
        doc = np.repeat(np.arange(n), k)
        part = np.arange(len(doc)) - np.repeat(np.cumsum(k) - k, k)
        length = np.minimum(capacity, words[doc] - part * capacity)
        lo = np.where(part == 0, at[doc], word[np.minimum(first[doc] + part * capacity, len(word) - 1)])
        last = first[doc] + (part + 1) * capacity
        hi = np.where(part == k[doc] - 1, at[doc + 1], word[np.minimum(last, len(word) - 1)])
        chars = np.append(0, np.cumsum((data & 0xC0) != 0x80))
        yield pa.RecordBatch.from_arrays([pa.array(ids(b)[doc]), pa.array(part, pa.int32()), pa.array(length, pa.int32()), pa.array(chars[lo] - chars[at[doc]], pa.int32()), pa.array(chars[hi] - chars[lo], pa.int32())], ["doc_id", "part", "length", "first_char", "n_chars"])

    return feed(docs).mapInArrow(over(cut), "doc_id bigint, part int, length int, first_char int, n_chars int")


def assign(cut: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """Add ``bin`` and ``slot`` to materialised :func:`parts`.

    Ranks within a length come from row numbers in hashed buckets plus the counts of earlier buckets; a
    length has a bucket for every ``BUCKET_ROWS`` of its pieces, so that none, however common, is one task's work.
    """
    spark = cut.sparkSession
    total = {k: int(n) for k, n in cut.groupBy("length").count().collect()}  # at most capacity rows
    plan = Plan(total, capacity)
    many = spark.createDataFrame([(k, -(-n // BUCKET_ROWS)) for k, n in total.items()] or [(0, 1)], "length int, buckets int")
    keyed = cut.join(F.broadcast(many), "length").withColumn("bucket", F.pmod(F.xxhash64("doc_id", "part"), F.col("buckets")).cast("int")).drop("buckets")
    before, offsets = {}, []
    for k, b, n in sorted(keyed.groupBy("length", "bucket").agg(F.count("*").alias("n")).collect()):  # at most capacity rows and one for every BUCKET_ROWS pieces
        offsets.append((k, b, before.get(k, 0)))
        before[k] = before.get(k, 0) + n
    offsets = spark.createDataFrame(offsets or [(0, 0, 0)], "length int, bucket int, before bigint")
    slots = spark.createDataFrame(plan.rows, "length int, lo bigint, hi bigint, base bigint, slot int")
    ranked = keyed.withColumn("r", F.row_number().over(W.partitionBy("length", "bucket").orderBy("doc_id", "part")) - 1)
    ranked = ranked.join(F.broadcast(offsets), ["length", "bucket"]).withColumn("rank", F.col("r") + F.col("before"))
    s = F.broadcast(slots.withColumnRenamed("length", "__k"))
    hit = ranked.join(s, (ranked["length"] == s["__k"]) & (F.col("rank") >= F.col("lo")) & (F.col("rank") < F.col("hi")))
    return hit.select("doc_id", "part", "length", "first_char", "n_chars", (F.col("base") + F.col("rank") - F.col("lo")).alias("bin"), "slot")


def pack(docs: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """One row a window: ``bin``, ``doc_ids``, ``parts``, ``lengths`` by place, ``used`` words, ``text``.

    Lengths are counted in words separated by white space.  Longer documents are cut at every
    ``capacity`` words.  Windows are first filled exactly (the longest length with one to three others
    that complete it), then what is left is packed best fit, longest first.  ``text`` joins the pieces,
    whole, with blank lines.  Documents without words (null, empty, blank) and rows without an id are
    left out; repeated rows of one doc_id count once (the least text); an empty table gives no window.
    """
    own = one_row(feed(docs))
    cut = materialise(parts(own, capacity), "parts")
    where = assign(cut, capacity).groupBy("doc_id").agg(F.collect_list(F.struct("part", "length", "first_char", "n_chars", "bin", "slot")).alias("p"))
    piece = where.hint("shuffle_hash").join(own, "doc_id").select("doc_id", "text", F.explode("p").alias("p"))
    piece = piece.select("p.bin", F.struct("p.slot", "doc_id", "p.part", "p.length", F.expr("substring(text, p.first_char + 1, p.n_chars)").alias("text")).alias("s"))
    full = piece.groupBy("bin").agg(F.array_sort(F.collect_list("s")).alias("s"))
    return full.select("bin", F.col("s.doc_id").alias("doc_ids"), F.col("s.part").alias("parts"), F.col("s.length").alias("lengths"), F.aggregate("s", F.lit(0), lambda a, x: a + x["length"]).alias("used"), F.array_join(F.col("s.text"), "\n\n").alias("text"))
