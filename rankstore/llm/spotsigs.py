"""Spot signatures: chains of content words after common-word anchors, compared by pruned Jaccard."""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .graph import components
from .kernels import Member, U64, Words, distinct, flat_list, ids, list_array, mix, over, signed
from .storage import discard, feed, join_small, materialise, one_row, release, scope

ANCHORS = tuple("the a an is are was der die das ein eine ist le la les un une est el los las una es".split())
#: Common words, which chains skip.
COMMON = tuple(sorted({*ANCHORS, *"and of in to it that for on with as by be this at from or not und in den dem von zu mit sich auf für als nicht im auch et de des du que qui dans pour par sur en au pas avec se y del con por su para al lo como".split()}))
CHAIN = 2
MIN_JACCARD = 0.5
#: Buckets of the table of frequencies that orders spots, whatever the number of spots; a bucket counts from so many documents of one task on.
#: The order moves work, never results.
BUCKETS = 1 << 20
FREQUENT = 2
#: Sets that one task pairs with each other for a spot; a larger group is cut into blocks, and each pair of blocks is a task's work.
HOT_GROUP = 8192
MOST_BLOCKS = 2048
#: Min-hashes of the first, cheap linking; two sets that agree in so many of them are compared.
HASHES = 8
AGREE = 3


def word_hashes(words) -> np.ndarray:
    return Words(pa.array(list(words), pa.string())).h


def spots(w: Words, anchors: Member, common: Member, chain: int) -> tuple[np.ndarray, np.ndarray]:
    """(doc, hash) of the distinct spots: an anchor with the next ``chain`` words that are not common."""
    content = np.ones(len(w.h), bool)
    content[common.find(w.h)[0]] = False
    places = np.flatnonzero(content)
    at, _ = anchors.find(w.h)
    nxt = np.searchsorted(places, at, "right")
    ok = nxt + chain <= len(places)
    at, nxt = at[ok], nxt[ok]
    last = places[nxt + chain - 1]
    ok = w.doc[last] == w.doc[at]
    at, nxt = at[ok], nxt[ok]
    h = w.h[at]
    for k in range(chain):
        h = mix(h * U64(0x9E3779B97F4A7C15) + w.h[places[nxt + k]])
    return distinct(w.doc[at], h)


def spot_sets(docs: DataFrame, anchors=ANCHORS, common=COMMON, chain: int = CHAIN) -> DataFrame:
    """(doc_id, spots) with the distinct spots of every document, in order of their hashes."""
    a, c = Member(word_hashes(anchors)), Member(word_hashes([*anchors, *common]))

    def find(b):
        w = Words(b.column(1))
        d, h = spots(w, a, c, chain)
        yield pa.RecordBatch.from_arrays([b.column(0), list_array(signed(h), np.searchsorted(d, np.arange(w.n_docs + 1)), pa.int64())], ["doc_id", "spots"])

    return one_row(feed(docs)).mapInArrow(over(find), "doc_id bigint, spots array<bigint>")


def bucket(s: np.ndarray) -> np.ndarray:
    return (np.ascontiguousarray(s).view(U64) >> U64(44)).astype(np.int64)


def frequencies(reps: DataFrame) -> np.ndarray:
    """How many sets have a spot of each bucket of hashes: a table of fixed size, whatever the corpus."""

    def tally(batches):
        n = np.zeros(BUCKETS, np.int64)
        for b in batches:
            if b.num_rows:
                n += np.bincount(bucket(flat_list(b, "spots", np.int64)[0]), minlength=BUCKETS)
        u = np.flatnonzero(n >= FREQUENT)
        yield pa.RecordBatch.from_arrays([pa.array(u, pa.int32()), pa.array(n[u])], ["b", "n"])

    got = reps.select("spots").mapInArrow(tally, "b int, n bigint").groupBy("b").agg(F.sum("n").alias("n")).toArrow()
    out = np.zeros(BUCKETS, np.int32)
    out[got.column(0).to_numpy()] = np.minimum(got.column(1).to_numpy(), np.iinfo(np.int32).max)
    return out


def cells(level: np.ndarray, spot: np.ndarray, count: np.ndarray, often: np.ndarray, part: np.ndarray, own: np.ndarray, who: np.ndarray):
    """(row, copy, part) of rows whose large groups are cut: a row of block b goes to the pairs of blocks (b, x), every x.

    ``part`` takes in, above its seven bits, whether the row is of the pair's second block, whether the pair has two blocks, and the pair's number.
    """
    key = lambda lv, sp: mix(np.ascontiguousarray(sp).view(U64) + lv.astype(U64) * U64(0x9E3779B97F4A7C15))
    order = np.argsort(key(level, spot), kind="stable")
    held, blocks = key(level, spot)[order], np.minimum(-(-count[order] // HOT_GROUP), MOST_BLOCKS)
    k = np.ones(len(part), np.int64)
    i = np.flatnonzero(often)
    mine = key((part[i] - 1) // 2, own[i])
    at = np.minimum(np.searchsorted(held, mine), len(held) - 1)
    k[i] = np.where(held[at] == mine, blocks[at], 1)
    row = np.repeat(np.arange(len(part)), k)
    x = np.arange(len(row)) - np.repeat(np.cumsum(k) - k, k)
    b = (mix(np.ascontiguousarray(who[row]).view(U64)) % k[row].astype(U64)).astype(np.int64)
    lo, hi = np.minimum(b, x), np.maximum(b, x)
    cut = k[row] > 1
    number = np.where(cut, hi * (hi + 1) // 2 + lo, 0)
    return row, x, part[row] | np.where(cut & (b == hi) & (lo < hi), 1 << 7, 0) | np.where(cut & (lo < hi), 1 << 8, 0) | number << 9


def marks(reps: DataFrame) -> DataFrame:
    """(id, n, m): the size of each set and a map of 256 bits, one set for every spot."""

    def mark(batches):
        for b in batches:
            if not b.num_rows:
                continue
            s, first = flat_list(b, "spots", np.int64)
            n = np.diff(first)
            bits = np.zeros((len(n), 256), np.uint8)
            bits[np.repeat(np.arange(len(n)), n), np.ascontiguousarray(s).view(U64) & U64(255)] = 1
            m = np.packbits(bits, axis=1).view(np.int64).ravel()
            yield pa.RecordBatch.from_arrays([pa.array(ids(b)), pa.array(n, pa.int32()), list_array(m, np.arange(len(n) + 1) * 4, pa.int64())], ["id", "n", "m"])

    return reps.mapInArrow(mark, "id bigint, n int, m array<bigint>")


def verified(reps: DataFrame, pairs: DataFrame, least: float) -> DataFrame:
    """The pairs whose whole sets reach ``least``.

    First their maps are compared: every bit in which they differ is a spot that only one has, and
    similar sets have few of those.  What is left is compared spot by spot.
    """
    m = marks(reps)
    x, y = (m.select(F.col("id").alias(k), F.col("n").alias(f"n{k}"), F.col("m").alias(f"m{k}")) for k in ("a", "b"))
    both = pairs.join(x.hint("shuffle_hash"), "a").join(y.hint("shuffle_hash"), "b")
    apart = sum((F.bit_count(F.col("ma")[k].bitwiseXOR(F.col("mb")[k])) for k in range(4)), F.lit(0))
    close = materialise(both.where(apart <= F.lit((1 - least) / (1 + least)) * (F.col("na") + F.col("nb")) + 1e-9).select("a", "b"), "spot-close")
    left = join_small(reps.withColumnRenamed("spots", "s"), close, reps["doc_id"] == close["a"], "inner", 16).select("a", "b", "s")
    both = left.hint("shuffle_hash").join(reps, left["b"] == reps["doc_id"])
    shared = F.size(F.array_intersect("s", "spots"))
    return both.where(shared >= F.lit(least) * (F.size("s") + F.size("spots") - shared) - 1e-9).select("a", "b")


def linked(reps: DataFrame, least: float) -> DataFrame:
    """Edges found without pairing whole groups: sets with a common min-hash are compared with the first of them."""

    def sign(batches):
        for b in batches:
            if not b.num_rows:
                continue
            s, first = flat_list(b, "spots", np.int64)
            h = np.ascontiguousarray(s).view(U64)
            keys = [mix(np.minimum.reduceat(mix(h ^ U64(0x9E3779B97F4A7C15 * (k + 1) % (1 << 64))), first[:-1]) + U64(k)) for k in range(HASHES)]
            yield pa.RecordBatch.from_arrays([pa.array(signed(np.concatenate(keys))), pa.array(np.tile(ids(b), HASHES))], ["key", "b"])

    met = reps.mapInArrow(sign, "key bigint, b bigint").select(F.min("b").over(W.partitionBy("key")).alias("a"), "b").where("a <> b")
    pairs = materialise(met.groupBy("a", "b").count().where(F.col("count") >= AGREE).select("a", "b"), "spot-links")
    with scope() as made:
        edges = materialise(verified(reps, pairs, least), "spot-edges")
        release(made, edges)
    discard(pairs)
    return edges


def groups(docs: DataFrame, least: float = MIN_JACCARD, anchors=ANCHORS, common=COMMON, chain: int = CHAIN) -> DataFrame:
    """(doc_id, n_spots, group_id) of every document; documents linked by Jaccard similarity of at least ``least`` share the least doc_id.

    1. Equal sets collapse to one document.
    2. Sets are partitioned by length, in steps of 1 / ``least``, and also go to the next partition up:
       lengths of similar sets differ by less than a step.  In a partition two similar sets share one of
       the first (1 - least) of their spots, in any one order of all spots; here frequent ones come last.
       Pairs whose lengths alone rule them out are pruned.
    3. The sets of each pair left are compared whole.

    So that many near copies of one text don't make pairs in the square of their number, sets are first
    linked through common min-hashes (step 0); steps 2 and 3 then look at pairs of different components
    only, which changes no component.

    A document without spots (null, empty, no anchor with content after it) is alone.  Rows without an id
    are left out; of repeated ids the row of the least text counts.
    """
    spark = docs.sparkSession
    sets = spot_sets(docs, anchors, common, chain)
    sets = sets.withColumn("k", F.xxhash64("spots")).withColumn("j", F.xxhash64(F.lit(7), "spots"))
    sets = materialise(sets.withColumn("rep", F.when(F.size("spots") > 0, F.min("doc_id").over(W.partitionBy("k", "j"))).otherwise(F.col("doc_id"))).drop("k", "j"), "spots")
    reps = sets.where("doc_id = rep and size(spots) > 0").select("doc_id", "spots")

    counts = spark.sparkContext.broadcast(frequencies(reps))  # 4 MB
    step = math.log(1 / least)

    links = linked(reps, least)
    with scope() as made:
        labels = materialise(components(links), "spot-labels")
        release(made, labels)
    label = labels.select(F.col("id").alias("__id"), "root")
    reps_known = join_small(reps, label, reps["doc_id"] == label["__id"], "left", 16).select("doc_id", "spots", F.coalesce("root", "doc_id").alias("label"))

    def prefix(batches, only_hot=False):
        for b in batches:
            if not b.num_rows:
                continue
            s, first = flat_list(b, "spots", np.int64)
            n = np.diff(first)
            doc = np.repeat(np.arange(len(n)), n)
            late = counts.value[bucket(s)]
            order = np.lexsort((s, late, doc))
            s, late = s[order], late[order]
            place = np.arange(len(s)) - first[doc]
            keep = place < (n - np.ceil(least * n - 1e-9).astype(np.int64) + 1)[doc]
            s, doc = s[keep], doc[keep]
            part = np.floor(np.log(n) / step + 1e-9).astype(np.int32)[doc]
            who, known = ids(b)[doc], ids(b, "label")
            rest = (n[doc] - place[keep]).astype(np.int64)  # spots from this one on
            sizes = n[doc] << 32 | rest
            # a visitor of the next partition is the smaller of a pair there, and shares 2 least / (1 + least) of its spots or more
            away = place[keep] < (n - np.ceil(2 * least / (1 + least) * n - 1e-9).astype(np.int64) + 1)[doc]
            part, spot, who, sizes, label = (np.concatenate([x, y]) for x, y in ((2 * part + 1, 2 * part[away] + 4), (s, s[away]), (who, who[away]), (sizes, sizes[away]), (known[doc], known[doc][away])))
            often = np.concatenate([late[keep], late[keep][away]]) > HOT_GROUP
            if only_hot:
                yield pa.RecordBatch.from_arrays([pa.array((part[often] - 1) // 2, pa.int32()), pa.array(spot[often])], ["level", "spot"])
                continue
            part = part.astype(np.int64)
            if hot is not None:
                row, copy, part_ = cells(*hot.value, often, part, spot, who)
                part, spot, who, sizes, label = part_, spot[row], who[row], sizes[row], label[row]
            yield pa.RecordBatch.from_arrays([pa.array(part, pa.int32()), pa.array(spot), pa.array(who), pa.array(sizes), pa.array(label)], ["part", "spot", "doc_id", "sizes", "label"])

    def pairs(batches):
        """All pairs of a group, in runs of bounded size; groups are contiguous after the sort."""
        rest = None
        batches = iter(batches)
        done = False
        while not done:
            b = next(batches, None)
            done = b is None
            cols = [] if b is None else [ids(b, c) for c in ("part", "spot", "doc_id", "sizes", "label")]
            if rest is not None:
                cols = [np.concatenate([x, y]) for x, y in zip(rest, cols)] if cols else rest
            if not cols or not len(cols[0]):
                continue
            part, spot, doc, sizes, label_of = cols
            own, n, rest_of = part % 2 == 1, sizes >> 32, sizes & 0xFFFFFFFF
            second, cross = part >> 7 & 1, part >> 8 & 1
            part = part >> 8 << 7 | ((part & 127) - 1) // 2
            cuts = np.flatnonzero(np.append(True, (part[1:] != part[:-1]) | (spot[1:] != spot[:-1])))
            if not done:
                rest = [x[cuts[-1] :].copy() for x in cols]
                ends = cuts
            else:
                ends = np.append(cuts, len(part))
            size = np.diff(ends)
            for lo, hi in zip(ends[:-1][size > 1].tolist(), ends[1:][size > 1].tolist()):
                for x in range(lo, hi - 1, 512):
                    i = np.arange(x, min(x + 512, hi - 1))
                    a = np.repeat(i, hi - i - 1)
                    z = a + 1 + np.arange(len(a)) - np.repeat(np.cumsum(hi - i - 1) - (hi - i - 1), hi - i - 1)
                    # similar sets share enough from their first common spot on
                    need = np.ceil(least / (1 + least) * (n[a] + n[z]) - 1e-9)
                    ok = (label_of[a] != label_of[z]) & ((cross[a] == 0) | (second[a] != second[z])) & (own[a] | own[z]) & (np.minimum(n[a], n[z]) >= least * np.maximum(n[a], n[z]) - 1e-9) & (np.minimum(rest_of[a], rest_of[z]) >= need)
                    a, z = doc[a[ok]], doc[z[ok]]
                    if len(a):
                        yield pa.RecordBatch.from_arrays([pa.array(np.minimum(a, z)), pa.array(np.maximum(a, z))], ["a", "b"])

    hot = None
    if (counts.value > HOT_GROUP).any():
        groups_ = reps_known.mapInArrow(lambda b: prefix(b, True), "level int, spot bigint").groupBy("level", "spot").count().where(F.col("count") > HOT_GROUP)
        found = groups_.orderBy(F.desc("count"), "spot", "level").limit(1 << 20).toArrow()  # more would only leave work in fewer tasks
        if found.num_rows:
            hot = spark.sparkContext.broadcast(tuple(c.to_numpy() for c in found.columns))

    spread = reps_known.mapInArrow(prefix, "part int, spot bigint, doc_id bigint, sizes bigint, label bigint").withColumn("level", F.expr("shiftright(part, 8) * 128 + ((part & 127) - 1) div 2")).repartition("level", "spot").sortWithinPartitions("level", "spot").drop("level")
    near = materialise(spread.mapInArrow(pairs, "a bigint, b bigint").distinct(), "spot-pairs")
    with scope() as made:
        edges = links.unionAll(verified(reps, near, least))
        roots = materialise(components(edges), "spot-roots")
        release([*made, links, labels, near], roots)
    out = join_small(sets.select("doc_id", "rep", F.size("spots").alias("n_spots")), roots.withColumnRenamed("id", "rep"), "rep", "left", 24)
    return out.select("doc_id", "n_spots", F.coalesce("root", "rep").alias("group_id"))
