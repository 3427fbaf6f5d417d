"""Quality by a regularised quadratic discriminant over transformed document statistics."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .kernels import U64, Words, flat_list, ids, list_array, over
from .storage import feed, join_small, materialise, one_row

#: Share of each class covariance that is replaced by the pooled one, and then by a multiple of the identity.
POOL = 0.10
RIDGE = 0.05

NAMES = ("bytes", "words", "word_length", "word_spread", "types", "top_word", "upper", "digits", "symbols", "exclaim", "stops", "lines", "pairs", "short_words", "foreign")
_CLASS = np.zeros(256, np.uint8)
_CLASS[65:91] = 1
_CLASS[48:58] = 2
_CLASS[[ord(c) for c in "#$%&*+/<=>@[\\]^_`{|}~"]] = 3
_CLASS[ord("!")] = 4
_CLASS[[ord(c) for c in ".,;:?"]] = 5
_CLASS[10] = 6
_CLASS[128:] = 7


def statistics(w: Words) -> np.ndarray:
    """One row of transformed statistics a document: logarithms of sizes, logits of (smoothed) shares."""
    n = w.n_docs
    size = np.diff(w.doc_at).astype(float)
    words = np.diff(w.first).astype(float)
    kind = _CLASS[w.data]
    counts = {}
    for k in range(1, 8):
        upto = np.append(0, np.cumsum(kind == k, dtype=np.int64))
        counts[k] = (upto[w.doc_at[1:]] - upto[w.doc_at[:-1]]).astype(float)
    length = (w.end - w.start).astype(float)
    total = np.bincount(w.doc, length, n)
    square = np.bincount(w.doc, length * length, n)
    safe = np.maximum(words, 1)
    mean = total / safe
    short = np.bincount(w.doc[length <= 3], minlength=n)

    def repeats(doc, h):
        key = np.sort(doc.astype(U64) << U64(40) | h >> U64(24))
        at = np.flatnonzero(np.append(True, key[1:] != key[:-1])) if len(key) else np.zeros(0, np.int64)
        d = (key[at] >> U64(40)).astype(np.int64)
        top = np.zeros(n)
        np.maximum.at(top, d, np.diff(np.append(at, len(key))))
        return np.bincount(d, minlength=n), top

    types, top = repeats(w.doc, w.h)
    g, at = w.grams(2)
    pair_types, _ = repeats(w.doc[at], g)
    logit = lambda a, b: np.log((a + 0.5) / (np.maximum(b - a, 0) + 0.5))
    return np.column_stack([
        np.log1p(size), np.log1p(words), mean, np.log1p(np.sqrt(np.maximum(square / safe - mean * mean, 0))), logit(types, words), logit(top, words),
        logit(counts[1], size), logit(counts[2], size), logit(counts[3], size), logit(counts[4], size), logit(counts[5], size), logit(counts[6], size),
        logit(pair_types, np.maximum(words - 1, 0)), logit(short, words), logit(counts[7], size),
    ])


class Discriminant:
    """Class means, Cholesky factors of the shrunk covariances (kept, as their inverses) and log priors."""

    def __init__(self, count: np.ndarray, total: np.ndarray, outer: np.ndarray, pool: float = POOL, ridge: float = RIDGE):
        p = total.shape[1]
        mean = total / count[:, None]
        cov = outer / count[:, None, None] - mean[:, :, None] * mean[:, None, :]
        pooled = (cov * count[:, None, None]).sum(axis=0) / count.sum()
        self.scale = np.sqrt(np.maximum(np.diag(pooled), 1e-6))
        unit = np.outer(self.scale, self.scale)
        pooled = pooled / unit
        self.mean = mean / self.scale
        self.factor, self.half_log_det = [], []
        for k in range(2):
            c = (1 - pool) * cov[k] / unit + pool * pooled
            c = (1 - ridge) * c + ridge * np.trace(c) / p * np.eye(p)
            low = np.linalg.cholesky((c + c.T) / 2 + 1e-9 * np.eye(p))
            self.factor.append(np.linalg.inv(low))
            self.half_log_det.append(float(np.log(np.diag(low)).sum()))
        self.log_prior = np.log(count / count.sum())

    def score(self, x: np.ndarray) -> np.ndarray:
        """Log posterior odds of class 1: differences of Mahalanobis log densities."""
        x = x / self.scale
        part = []
        for k in range(2):
            z = (x - self.mean[k]) @ self.factor[k].T
            part.append(self.log_prior[k] - self.half_log_det[k] - 0.5 * (z * z).sum(axis=1))
        return part[1] - part[0]


def features(docs: DataFrame) -> DataFrame:
    """(doc_id, x) with the statistics of the whole text; empty texts have those of no words."""

    def measure(b):
        x = statistics(Words(b.column(1)))
        yield pa.RecordBatch.from_arrays([b.column(0), list_array(x.ravel(), np.arange(len(x) + 1) * len(NAMES), pa.float64())], ["doc_id", "x"])

    return one_row(feed(docs)).mapInArrow(over(measure), "doc_id bigint, x array<double>")


def fit(measured: DataFrame, labels: DataFrame, target: str = "quality", pool: float = POOL, ridge: float = RIDGE) -> Discriminant | None:
    """The discriminant from counts, sums and products over all labelled documents, added up where they are.

    None without two documents of both classes.
    """
    known = labels.where(F.col(target).isNotNull() & F.col("doc_id").isNotNull()).groupBy(F.col("doc_id").cast("bigint").alias("id")).agg(F.min(F.col(target).cast("int")).alias("y")).where("y in (0, 1)")
    p = len(NAMES)

    def add(batches):
        count, total, outer = np.zeros(2), np.zeros((2, p)), np.zeros((2, p, p))
        for b in batches:
            if not b.num_rows:
                continue
            x = flat_list(b, "x", float)[0].reshape(-1, p)
            y = ids(b, "y")
            for k in (0, 1):
                own = x[y == k]
                count[k] += len(own)
                total[k] += own.sum(axis=0)
                outer[k] += own.T @ own
        flat = np.concatenate([count, total.ravel(), outer.ravel()])
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(len(flat)), pa.int32()), pa.array(flat)], ["i", "v"])

    sums = measured.join(known, measured["doc_id"] == known["id"]).select("x", "y").mapInArrow(add, "i int, v double").groupBy("i").agg(F.sum("v").alias("v"))
    flat = np.zeros(2 + 2 * p + 2 * p * p)
    for i, v in sums.collect():
        flat[i] = v
    count, total, outer = flat[:2], flat[2 : 2 + 2 * p].reshape(2, p), flat[2 + 2 * p :].reshape(2, p, p)
    return Discriminant(count, total, outer, pool, ridge) if (count >= 2).all() else None


def scores(docs: DataFrame, labels: DataFrame, target: str = "quality", pool: float = POOL, ridge: float = RIDGE) -> DataFrame:
    """(doc_id, score, probability, good) of every document: log odds of the good class and their logistic.

    Fitted on all labelled documents (a document with several labels counts by the least).  Null texts
    count as empty; rows without an id are left out; of repeated ids the row of the least text counts;
    without labels of both classes score is 0 and probability 0.5.
    """
    measured = materialise(features(docs), "quality")
    held = docs.sparkSession.sparkContext.broadcast(fit(measured, labels, target, pool, ridge))

    def judge(batches):
        model = held.value
        for b in batches:
            x = flat_list(b, "x", float)[0].reshape(-1, len(NAMES))
            s = np.round(model.score(x), 6) if model and len(x) else np.zeros(b.num_rows)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(s), pa.array(np.round(1 / (1 + np.exp(-np.clip(s, -500, 500))), 9)), pa.array(s >= 0)], ["doc_id", "score", "probability", "good"])

    return measured.mapInArrow(judge, "doc_id bigint, score double, probability double, good boolean")
