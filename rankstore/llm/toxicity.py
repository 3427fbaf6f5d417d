"""Toxicity by the nearest labelled examples: exact TF-IDF cosine over all their words, those that go with the label weighing more."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .kernels import Member, U64, Words, distinct, flat_list, ids, list_array, over, pieces, signed
from .simhash import SLOTS, signatures, similarity
from .storage import discard, feed, join_small, materialise, one_row

#: Labelled examples kept a class (the documented bound of the fit), chosen by hash of doc_id.
EXAMPLES = 4096
NEIGHBOURS = 15
#: Every term of the examples has the weight (1 + ln tf) idf FLOOR; one whose log-likelihood ratio g with the toxic class is above
#: NOISE has ln(1 + (g - NOISE) / NOISE) more in the last factor.  Neither is a gate: no term has weight 0.
FLOOR = 0.1
NOISE = 3.0
REJECT = 0.5
#: Examples of one class whose word pairs have this Jaccard similarity (128-slot MinHash) count as copies of one text.
COPY = 0.5
BLOCK = 64
#: Terms that are held as dense rows, the most frequent ones.
DENSE = 256
#: A query whose heaviest term has at least this share of its length is first asked of single blocks; another has too many terms that matter.
HEAVY = 0.7
#: A query with no more blocks left than this scores them one by one; any other is scored against all examples with others.
FEW_BLOCKS = 8
#: Sums in single precision are off by less than this; whatever could matter is scored again in double precision.
SLACK = 5e-5
#: Text bytes that a worker, which holds the index too, works on at once.
CHUNK = 1 << 20
#: The step of a vote counts so many examples of the base rate too: a few toxic ones alone don't reject.
PRIOR = 4.0
OUT = "doc_id bigint, score double, toxic boolean, neighbours array<struct<doc_id:bigint,similarity:double,toxic:int>>"


def leads(y: np.ndarray, sketch: np.ndarray) -> np.ndarray:
    """Whether each example is no copy of an earlier one that leads, of its own class."""
    lead = np.ones(len(y), bool)
    for c in np.unique(y):
        own = np.flatnonzero(y == c)
        held, n = sketch[own], 0  # the sketches of those that lead move to the front
        for i in own:
            lead[i] = not (similarity(held[:n], sketch[i : i + 1]) >= COPY).any()
            if lead[i]:
                held[n] = sketch[i]
                n += 1
    return lead


class Votes:
    """Neighbours' votes and their calibration; ``doc_id``, ``toxic`` and ``share`` are of the examples."""

    def __init__(self, doc_id: np.ndarray, toxic: np.ndarray, share: np.ndarray):
        self.doc_id, self.toxic, self.share = doc_id, toxic, share
        self.bits = max(1, len(doc_id)).bit_length()
        self.steps: tuple = (np.array([-np.inf]), np.array([0.0]))
        self.base = 0.0

    def vote(self, rows: np.ndarray, sims: np.ndarray) -> np.ndarray:
        """Share of the toxic class among the neighbours, each weighted by 1 / distance and by its class's share of the labels."""
        y = self.toxic[rows]
        w = np.where(rows >= 0, self.share[y] / (1.02 - sims), 0.0)
        return (w * y).sum(axis=1) / np.maximum(w.sum(axis=1), 1e-300)

    def isotonic(self, votes: np.ndarray, who: np.ndarray, prior: float = 0.0) -> None:
        """Fit of the label of the examples ``who`` on their votes, each step with ``prior`` examples of the base rate."""
        votes, w = np.round(votes, 9), self.share[self.toxic]
        order = np.argsort(votes, kind="stable")
        stack: list[list[float]] = []
        for a, b, c in zip(votes[order], self.toxic[who][order], w[who][order]):
            stack.append([a, b * c, c])
            while len(stack) > 1 and (stack[-2][1] * stack[-1][2] >= stack[-1][1] * stack[-2][2] or stack[-2][0] == stack[-1][0]):
                last = stack.pop()
                stack[-1][1] += last[1]
                stack[-1][2] += last[2]
        if stack:
            self.steps = (np.array([s[0] for s in stack]), np.maximum.accumulate([(s[1] + prior * self.base) / (s[2] + prior) for s in stack]))

    def score(self, vote: np.ndarray) -> np.ndarray:
        i = np.searchsorted(self.steps[0], np.round(vote, 9), "right") - 1
        return self.steps[1][np.maximum(i, 0)]


def strength(toxic: np.ndarray, other: np.ndarray, n1: int, n0: int) -> np.ndarray:
    """Factor of each term's weight from the numbers of toxic and other examples that have it."""
    every = toxic + other
    g2 = np.zeros(len(every))
    for seen, n in ((toxic, n1), (other, n0)):
        for part, expected in ((seen, every * n / (n1 + n0)), (n - seen, (n1 + n0 - every) * n / (n1 + n0))):
            g2 += 2 * np.where(part > 0, part * np.log(np.maximum(part, 1) / np.maximum(expected, 1e-300)), 0)
    g2 = np.where(toxic * n0 > other * n1, g2, 0)
    return FLOOR + np.log1p(np.maximum(g2 - NOISE, 0) / NOISE)


class Index(Votes):
    """Unit vectors of the examples over all their terms, inverted, with the largest weight of each term in each block of examples.

    The most frequent terms are dense rows, the others postings; the vectors themselves are kept too, so
    that what a search leaves over is scored exactly.
    """

    def __init__(self, first: np.ndarray, term: np.ndarray, tf: np.ndarray, weight: np.ndarray, doc_id: np.ndarray, toxic: np.ndarray, share: np.ndarray):
        super().__init__(doc_id, toxic, share)
        n, v = len(doc_id), len(weight)
        term = term.astype(np.int32)
        self.first, self.term, self.tf, self.weight = first, term, tf.astype(np.int32), weight
        row = np.repeat(np.arange(n, dtype=np.int32), np.diff(first))
        w = (1 + np.log(tf)) * weight[term]
        self.norm = np.sqrt(np.bincount(row, w * w, n))
        self.norm[self.norm == 0] = 1
        w /= self.norm[row]
        # examples with the same heaviest term share a block, so that a block's largest weights are those of its examples
        top = np.full(n, v)
        heavy = np.lexsort((term, -w, row))
        lists = np.flatnonzero(np.diff(first))
        top[lists] = term[heavy[first[lists]]]
        del heavy
        self.rows = np.lexsort((np.arange(n), top))
        block = np.empty(n, np.int32)
        block[self.rows] = np.arange(n) // BLOCK
        self.blocks = max(1, -(-n // BLOCK))
        often = np.argsort(-np.bincount(term, minlength=v), kind="stable")[:DENSE]
        self.column = np.full(v, -1, np.int32)
        self.column[often] = np.arange(len(often))
        here = self.column[term] >= 0
        self.dense = np.zeros((len(often), n), np.float32)
        self.dense[self.column[term[here]], row[here]] = w[here]
        self.dense_most = np.zeros((len(often), self.blocks))
        np.maximum.at(self.dense_most, (self.column[term[here]], block[row[here]]), w[here])
        term, row, w = term[~here], row[~here], w[~here]
        del here
        order = np.lexsort((block[row], term))
        term, row, w = term[order], row[order], w[order]
        del order
        self.row, self.posting = row, w.astype(np.float32)
        self.at = np.searchsorted(term, np.arange(v + 1)).astype(np.int32)
        own = block[row]
        start = np.flatnonzero(np.append(True, (term[1:] != term[:-1]) | (own[1:] != own[:-1]))) if len(term) else np.zeros(0, np.int64)
        self.most = np.nextafter(np.maximum.reduceat(w, start).astype(np.float32), np.float32(2)) if len(term) else np.zeros(0, np.float32)
        self.block = own[start]
        self.most_at = np.searchsorted(term[start], np.arange(v + 1)).astype(np.int32)

    @staticmethod
    def _gather(at: np.ndarray, t: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Indices of the lists of these terms, one after the other, and how long each is."""
        lo = at[t].astype(np.int64)
        many = at[t + 1] - lo
        return np.repeat(lo - np.cumsum(many) + many, many) + np.arange(many.sum()), many

    def bounds(self, t: np.ndarray, q: np.ndarray) -> np.ndarray:
        """For each block, a cosine that none of its examples exceeds."""
        some = self.column[t] >= 0
        out = q[some] @ self.dense_most[self.column[t[some]]]
        src, many = self._gather(self.most_at, t[~some])
        return out + np.bincount(self.block[src], self.most[src] * np.repeat(q[~some], many), self.blocks)

    def exact(self, query: np.ndarray, rows: np.ndarray) -> np.ndarray:
        """Cosines of examples with a query that is spread over all terms."""
        lo, many = self.first[rows], self.first[rows + 1] - self.first[rows]
        src = np.repeat(lo - np.cumsum(many) + many, many) + np.arange(many.sum())
        t = self.term[src]
        return np.bincount(np.repeat(np.arange(len(rows)), many), query[t] * self.weight[t] * (1 + np.log(self.tf[src])), len(rows)) / self.norm[rows]

    def keys(self, cosine: np.ndarray, rows: np.ndarray, but: int) -> np.ndarray:
        """Order of neighbours: by cosine to nine places, then by smaller row; -1 for what is none."""
        low = (1 << self.bits) - 1
        return np.where((cosine > 1e-12) & (rows != but), np.round(cosine * 1e9).astype(np.int64) << self.bits | (low - rows), -1)

    def nearest(self, first: np.ndarray, term: np.ndarray, tf: np.ndarray, k: int, but: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(rows, cosines), k columns, of each query's nearest examples (ties: smaller row; -1: none left).

        Exact: the block of the largest bound is scored first; blocks whose bound is below its k-th cosine can't replace
        it.  Are few left, they are scored; else the query is scored against all examples, with other such queries.
        ``but`` is left out of a query's own neighbours (-1: nothing).
        """
        n, size = len(first) - 1, len(self.doc_id)
        best = np.full((n, k), -1, np.int64)
        spread, rest = np.zeros(len(self.weight)), []
        weight = (1 + np.log(tf)) * self.weight[term]
        who = np.repeat(np.arange(n), np.diff(first))
        weight /= np.maximum(np.sqrt(np.bincount(who, weight * weight, n)), 1e-300)[who]
        for i in range(n if size else 0):
            s = slice(first[i], first[i + 1])
            t, q = term[s], weight[s]
            if not len(t):
                continue
            if q.max() < HEAVY:
                rest.append(i)
                continue
            bound = self.bounds(t, q)
            spread[t] = q
            b = int(bound.argmax())
            rows = self.rows[b * BLOCK : (b + 1) * BLOCK]
            found = np.sort(self.keys(self.exact(spread, rows), rows, but[i]))[::-1][:k]
            least = (found[k - 1] >> self.bits) / 1e9 if len(found) == k and found[k - 1] >= 0 else 0.0
            left = np.flatnonzero(bound >= least - 2e-9)
            left = left[left != b]
            if len(left) <= FEW_BLOCKS:
                place = (left[:, None] * BLOCK + np.arange(BLOCK)).ravel()
                rows = self.rows[place[place < size]]
                found = np.sort(np.concatenate([found, self.keys(self.exact(spread, rows), rows, but[i])]))[::-1][:k]
                best[i, : len(found)] = found
            else:
                rest.append(i)
            spread[t] = 0
        for a in range(0, len(rest), 64):
            self._all(np.array(rest[a : a + 64]), first, term, weight, k, but, best, spread)
        low = (1 << self.bits) - 1
        return np.where(best >= 0, low - (best & low), -1), np.where(best >= 0, (best >> self.bits) / 1e9, 0.0)

    def _all(self, who: np.ndarray, first, term, weight, k: int, but: np.ndarray, best: np.ndarray, spread: np.ndarray) -> None:
        """Score queries against all examples in single precision; what may be among the k nearest, again in double."""
        size = len(self.doc_id)
        lists = [(term[first[i] : first[i + 1]], weight[first[i] : first[i + 1]]) for i in who]
        dense = np.zeros((len(who), len(self.dense)), np.float32)
        for j, (t, q) in enumerate(lists):
            some = self.column[t] >= 0
            dense[j, self.column[t[some]]] = q[some]
        cosine = dense @ self.dense
        for j, (i, (t, q)) in enumerate(zip(who.tolist(), lists)):
            rare = self.column[t] < 0
            src, many = self._gather(self.at, t[rare])
            c = cosine[j] + np.bincount(self.row[src], self.posting[src] * np.repeat(q[rare], many), size)
            if but[i] >= 0:
                c[but[i]] = -1
            kth = np.partition(c, size - k)[size - k] if k < size else 0.0
            rows = np.flatnonzero(c >= max(kth - SLACK, 1e-9))
            spread[t] = q
            found = np.sort(self.keys(self.exact(spread, rows), rows, but[i]))[::-1][:k]
            spread[t] = 0
            best[i, : len(found)] = found

    def calibrate(self, first: np.ndarray, term: np.ndarray, tf: np.ndarray, k: int) -> None:
        """Isotonic fit of the label on the leave-one-out vote of each example that has a neighbour."""
        w = self.share[self.toxic]
        self.base = float((w * self.toxic).sum() / w.sum()) if len(w) else 0.0
        rows, sims = self.nearest(first, term, tf, k, np.arange(len(first) - 1))
        found = (rows >= 0).any(axis=1)
        self.isotonic(self.vote(rows, sims)[found], found, PRIOR)


def fit(docs: DataFrame, labels: DataFrame, per_class: int = EXAMPLES, k: int = NEIGHBOURS):
    """(index of the examples, hashes of its terms): see :func:`scores`."""
    spark = docs.sparkSession
    known = labels.where("toxic is not null and doc_id is not null").groupBy(F.col("doc_id").cast("bigint").alias("id")).agg(F.max(F.col("toxic").cast("int")).alias("y")).where("y in (0, 1)")
    total = {r[0]: r[1] for r in known.groupBy("y").count().collect()}
    pick = [known.where(F.col("y") == y).orderBy(F.xxhash64("id"), "id").limit(per_class) for y in (0, 1)]
    chosen = F.broadcast(pick[0].unionAll(pick[1]))  # at most 2 x per_class rows
    own = one_row(feed(docs))

    def bag(b):
        w = Words(b.column(1))
        d, h, c = bags(w)
        _, sketch = signatures(w)
        first = np.searchsorted(d, np.arange(w.n_docs + 1))
        raw = pa.FixedSizeBinaryArray.from_buffers(pa.binary(SLOTS * 2), w.n_docs, [None, pa.py_buffer(sketch.tobytes())]).cast(pa.binary())
        yield pa.RecordBatch.from_arrays([b.column(0), b.column(2), list_array(signed(h), first, pa.int64()), list_array(c, first, pa.int32()), raw], ["id", "y", "h", "c", "sketch"])

    rows = own.join(chosen, own["doc_id"] == chosen["id"]).select("doc_id", "text", "y").mapInArrow(over(bag, limit=CHUNK), "id bigint, y int, h array<bigint>, c array<int>, sketch binary")
    held_rows = materialise(rows, "toxicity-examples")
    rows = held_rows.toArrow().sort_by("id").combine_chunks()  # at most 2 x per_class rows
    discard(held_rows)
    rows = rows.to_batches()[0] if rows.num_rows else pa.RecordBatch.from_pylist([], rows.schema)
    ident, y = ids(rows, "id").astype(np.int64), ids(rows, "y").astype(np.int64)
    # copies of one text are one example, else its own words would pass for signs of its label
    lead = leads(y, np.frombuffer(b"".join(rows.column(4).to_pylist()), np.uint16).reshape(-1, SLOTS))
    h, first = flat_list(rows, "h", np.int64)
    tf, _ = flat_list(rows, "c", np.int64)
    keep = np.repeat(lead, np.diff(first))
    h, tf, first = h[keep], tf[keep].astype(np.int32), np.append(0, np.cumsum(np.diff(first)[lead]))
    ident, y = ident[lead], y[lead]
    del rows, keep
    pa.default_memory_pool().release_unused()
    n0, n1 = int((y == 0).sum()), int((y == 1).sum())
    if not (n0 and n1):
        ident, y, h, tf, first = ident[:0], y[:0], h[:0], tf[:0], np.zeros(1, np.int64)
    space, term = np.unique(h.view(U64), return_inverse=True)
    del h
    label = np.repeat(y, np.diff(first))
    toxic, other = (np.bincount(term[label == c], minlength=len(space)) for c in (1, 0))
    held = spark.sparkContext.broadcast(Member(space))

    def frequency(batches):
        seen, docs_ = np.zeros(len(space) + 1, np.int64), 0
        for whole in batches:
            for b in pieces(whole, limit=CHUNK):
                w = Words(b.column(1))
                d, h, _ = bags(w)
                _, p = held.value.find(h)
                seen[:-1] += np.bincount(p, minlength=len(space))
                docs_ += w.n_docs
        seen[-1] = docs_
        t = np.flatnonzero(seen)
        yield pa.RecordBatch.from_arrays([pa.array(t, pa.int32()), pa.array(seen[t])], ["t", "c"])

    got = own.mapInArrow(frequency, "t int, c bigint").groupBy("t").agg(F.sum("c").alias("c")).toArrow()
    seen = np.zeros(len(space) + 1, np.int64)
    seen[got.column(0).to_numpy()] = got.column(1).to_numpy()
    idf = np.log((1 + seen[-1]) / (1 + seen[:-1])) + 1
    share = np.array([total.get(0, 0) / max(n0, 1), total.get(1, 0) / max(n1, 1)])
    index = Index(first, term, tf, idf * (strength(toxic, other, n1, n0) if n0 and n1 else 1.0), ident, y, share)
    index.calibrate(first, term, tf, k)
    return index, held


def bags(w: Words) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(doc, hash, count) of the distinct words of each document."""
    return distinct(w.doc.astype(np.int64), w.h, counts=True) if len(w.h) else (np.zeros(0, np.int64), np.zeros(0, U64), np.zeros(0, np.int64))


def scores(docs: DataFrame, labels: DataFrame, per_class: int = EXAMPLES, k: int = NEIGHBOURS, reject: float = REJECT) -> DataFrame:
    """(doc_id, score, toxic, neighbours) of every document.

    The space has all words of up to ``per_class`` labelled examples a class (of copies the
    first).  A term weighs (1 + ln tf) idf times a factor that is larger the more it goes with the toxic label among the
    examples and never 0; idf is over all documents.  A document's vote is that of its ``k`` nearest examples by exact
    cosine, itself left out, weighted by 1 / (1.02 - cosine) and by the classes' shares of the labels;
    ``score`` is the isotonic (leave-one-out) probability of the vote among the examples, ``toxic`` whether
    it reaches ``reject``, ``neighbours`` the evidence.  A document that shares no word with an example has no
    neighbours and the toxic share of the labels as score.  Null and empty texts are such documents; rows without an id are left
    out; of repeated ids the row of the least text counts; without labels of both classes every score is 0.
    """
    index, member = fit(docs, labels, per_class, k)
    held = docs.sparkSession.sparkContext.broadcast(index)  # bounded by per_class

    def judge(b):
        ix = held.value
        w = Words(b.column(1))
        d, h, c = bags(w)
        hit, t = member.value.find(h)
        first = np.searchsorted(d[hit], np.arange(w.n_docs + 1))
        who = ids(b)
        me = np.full(len(who), -1, np.int64)
        if len(ix.doc_id):
            at = np.minimum(np.searchsorted(ix.doc_id, who), len(ix.doc_id) - 1)
            me = np.where(ix.doc_id[at] == who, at, -1)
        row, sim = ix.nearest(first, t, c[hit], k, me)
        ok = row >= 0
        score = np.where(ok.any(axis=1), ix.score(ix.vote(row, sim)), ix.base) if len(ix.doc_id) else np.zeros(len(who))
        near = pa.StructArray.from_arrays([pa.array(ix.doc_id[row[ok]], pa.int64()), pa.array(sim[ok], pa.float64()), pa.array(ix.toxic[row[ok]], pa.int32())], ["doc_id", "similarity", "toxic"])
        lists = pa.ListArray.from_arrays(pa.array(np.append(0, np.cumsum(ok.sum(axis=1))).astype(np.int32)), near)
        yield pa.RecordBatch.from_arrays([pa.array(who), pa.array(np.round(score, 6)), pa.array(score >= reject), lists], ["doc_id", "score", "toxic", "neighbours"])

    return one_row(feed(docs)).mapInArrow(over(judge, limit=CHUNK), OUT)


def clean(docs: DataFrame, labels: DataFrame, **options) -> DataFrame:
    """The documents that :func:`scores` does not reject, all columns and rows as they came."""
    bad = materialise(scores(docs, labels, **options).where("toxic").select(F.col("doc_id").alias("__toxic")), "toxic")
    return join_small(docs, bad, docs["doc_id"].cast("bigint") == bad["__toxic"], "left_anti", 16)
