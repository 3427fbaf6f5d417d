"""Information-theoretic sanitisation: protected entities, and the terms of their documents that give them away."""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .kernels import Member, U64, Words, distinct, ids, list_array, mix, over, pieces, signed
from .storage import feed, join_small, materialise, release, scope, small

#: A term discloses an entity if their pointwise mutual information reaches this share of the entity's information ...
DISCLOSURE = 0.8
#: ... and they meet in at least so many different texts; a word of the entity itself needs one.
MIN_SUPPORT = 3
#: Shorter words of an entity say nothing of it.
PART_BYTES = 3

KINDS = ("SECRET", "EMAIL", "IP", "IBAN", "SSN", "CARD", "PHONE", "KEY")
_FIND = re.compile(
    rb"""(?P<SECRET>\b(?:api[_-]?key|access[_-]?key|token|secret|passw(?:or)?d|pwd)\b["']?\s*[=:]\s*(?:"[^"\n]{4,}"|'[^'\n]{4,}'|[^\s"',;]{4,}))"""
    rb"""|(?P<EMAIL>[A-Za-z0-9_%+-][A-Za-z0-9._%+-]*@[A-Za-z0-9](?:[A-Za-z0-9-]*[A-Za-z0-9])?(?:\.[A-Za-z0-9](?:[A-Za-z0-9-]*[A-Za-z0-9])?)*\.[A-Za-z]{2,})"""
    rb"""|(?P<IP>(?<![\d.])\d{1,3}(?:\.\d{1,3}){3}(?!\d|\.\d))"""
    rb"""|(?P<IBAN>\b[A-Z]{2}\d{2}(?:[ ]?[A-Z0-9]{4}){2,7}(?:[ ]?[A-Z0-9]{1,3})?\b)"""
    rb"""|(?P<SSN>(?<!\d)\d{3}-\d{2}-\d{4}(?!\d))"""
    rb"""|(?P<CARD>(?<!\d)(?:\d{4}[ -]\d{4}[ -]\d{4}[ -]\d{1,7}|\d{13,19})(?!\d))"""
    rb"""|(?P<PHONE>(?<![\d.])(?:\+\d{1,3}[ .-]?)?(?:\(\d{2,4}\)|\d{2,4})[ .-]?\d{3,4}[ .-]?\d{4}(?!\d)|\+\d[\d ().-]{7,16}\d)"""
    rb"""|(?P<KEY>\b(?:[0-9a-f]{32,}|[0-9A-F]{32,}|AKIA[0-9A-Z]{16}|gh[pousr]_[A-Za-z0-9]{36})\b)""",
    re.VERBOSE,
)
_HINT = np.zeros(256, np.uint8)
_HINT[48:58] = 1
_HINT[[ord("@"), ord("="), ord(":")]] = 1


def mentions(w: Words):
    """(doc, start, end, kind) of every mention of an entity, byte offsets in the chunk, in order."""
    seen = np.append(0, np.cumsum(_HINT[w.data], dtype=np.int64))
    doc, start, end, kind = [], [], [], []
    for d in np.flatnonzero(seen[w.doc_at[1:]] > seen[w.doc_at[:-1]]).tolist():
        lo, hi = int(w.doc_at[d]), int(w.doc_at[d + 1])
        for m in _FIND.finditer(w.data[lo:hi].tobytes()):
            doc.append(d), start.append(lo + m.start()), end.append(lo + m.end()), kind.append(KINDS.index(m.lastgroup))
    return tuple(np.array(x, np.int64) for x in (doc, start, end, kind))


def outside(w: Words, doc, start, end) -> np.ndarray:
    """Words, of documents with a mention, that are in no mention."""
    some = np.zeros(w.n_docs, bool)
    some[doc] = True
    free = some[w.doc]
    for a, b in zip(np.searchsorted(w.end, start, "right"), np.searchsorted(w.start, end, "left")):
        free[a:b] = False
    return np.flatnonzero(free)


def parts(w: Words, doc, start, end, kind, free):
    """(mention, word of ``free``) where the document repeats a word of the mention (of a secret: of its value) outside all mentions."""
    own, own_h = distinct(w.doc[free], w.h[free])
    ends = np.searchsorted(own, np.arange(w.n_docs + 1))
    who, out = [np.zeros(0, np.int64)], [np.zeros(0, U64)]
    for m, (d, a, b, k) in enumerate(zip(doc, start, end, kind)):
        if KINDS[k] == "SECRET":
            a += min(i for i in (w.data[a:b].tobytes().find(x) for x in (b"=", b":")) if i >= 0)
        i = np.arange(np.searchsorted(w.start, a), np.searchsorted(w.start, b))
        h = np.unique(w.h[i[w.end[i] - w.start[i] >= PART_BYTES]])
        h = h[np.isin(h, own_h[ends[d] : ends[d + 1]])]
        who.append(np.full(len(h), m)), out.append(h)
    return np.concatenate(who), np.concatenate(out)


def _entity(w: Words, start, end, kind) -> np.ndarray:
    """Hash of the mentioned value, case folded."""
    if not len(start):
        return np.zeros(0, U64)
    out = np.empty(len(start), U64)
    for i, (a, b, k) in enumerate(zip(start, end, kind)):
        raw = w.lower[a:b].tobytes()
        pad = np.frombuffer(raw + b"\0" * (-len(raw) % 8), "<u8")
        h = np.array([len(raw) * 16 + k], U64)
        for x in pad:
            h = mix(h * U64(0x9E3779B97F4A7C15) ^ x)
        out[i] = h[0]
    return out


def disclosures(docs: DataFrame, share: float = DISCLOSURE, support: int = MIN_SUPPORT):
    """(mentions, pairs): mentions (doc_id, k, e, own) of all documents; pairs (e, t, pmi) of disclosing terms.

    Over all documents, p(t), p(e) and p(e, t) are the shares of documents with term t, with entity e, and
    with e and, outside all mentions, t, however far apart.  t discloses e if log2 p(e, t) / (p(e) p(t)) is at
    least ``share`` of -log2 p(e), and at least ``support`` different texts have both: in fewer, every rare word
    of the document would pass.  A word of the entity itself (``own``: the name in an e-mail, a part
    of a number) is tied to it by more than chance and needs no more than one text, so that entities that
    occur once have terms too.
    """
    spark = docs.sparkSession
    own = feed(docs).withColumn("k", F.xxhash64("text"))

    def spot(b):
        w = Words(b.column(1))
        doc, start, end, kind = mentions(w)
        m, t = parts(w, doc, start, end, kind, outside(w, doc, start, end))
        k = b.column(2).to_numpy()
        yield pa.RecordBatch.from_arrays([pa.array(ids(b)[doc]), pa.array(k[doc]), pa.array(signed(_entity(w, start, end, kind))), list_array(signed(t), np.searchsorted(m, np.arange(len(doc) + 1)), pa.int64())], ["doc_id", "k", "e", "own"])

    found = materialise(own.mapInArrow(over(spot), "doc_id bigint, k bigint, e bigint, own array<bigint>"), "mentions")
    per_entity = found.groupBy("e").agg(F.count_distinct("doc_id").alias("ne"), F.count_distinct("k").alias("texts"))
    often = materialise(found.join(per_entity.where(F.col("texts") >= support).select("e"), "e").select("e", F.col("doc_id").alias("id")).distinct(), "entities")
    several = own.select("doc_id", "k", "text")
    several = join_small(several, often.select("id").distinct(), several["doc_id"] == F.col("id"), "left_semi", 8)

    def bag(b):
        w = Words(b.column(2))
        doc, start, end, _ = mentions(w)
        free = outside(w, doc, start, end)
        d, t = distinct(w.doc[free], w.h[free])
        yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), list_array(signed(t), np.searchsorted(d, np.arange(w.n_docs + 1)), pa.int64())], ["doc_id", "k", "terms"])

    far = several.mapInArrow(over(bag), "doc_id bigint, k bigint, terms array<bigint>")
    far = far.join(often, F.col("doc_id") == F.col("id")).select("e", "k", "doc_id", F.explode("terms").alias("t"), F.lit(support).alias("least"))
    near = found.select("e", "k", "doc_id", F.explode("own").alias("t"), F.lit(1).alias("least"))
    met = far.unionAll(near).groupBy("e", "t").agg(F.count_distinct("doc_id").alias("net"), F.count_distinct("k").alias("texts"), F.min("least").alias("least")).where("texts >= least").drop("least")
    met = materialise(met.join(per_entity.drop("texts"), "e"), "pairs")
    terms = met.select("t").distinct()
    wanted = np.array([r[0] for r in terms.collect()], np.int64) if small(met, 8, 32 << 20) else None
    held = spark.sparkContext.broadcast(None if wanted is None else Member(wanted.view(U64)))

    def count(b):
        w = Words(b.column(1))
        doc, h = w.doc, w.h
        if held.value is not None:
            hit, _ = held.value.find(h)
            doc, h = doc[hit], h[hit]
        _, h = distinct(doc, h)
        h, c = np.unique(h, return_counts=True)
        yield pa.RecordBatch.from_arrays([pa.array(signed(h)), pa.array(c, pa.int64())], ["t", "c"])

    df = own.select("doc_id", "text").mapInArrow(over(count), "t bigint, c bigint").groupBy("t").agg(F.sum("c").alias("nt"))
    total = own.count()
    pmi = F.log2(F.col("net") * F.lit(float(max(total, 1))) / (F.col("ne") * F.col("nt")))
    pairs = met.join(df, "t").withColumn("pmi", pmi).where(F.col("pmi") >= share * F.log2(F.lit(float(max(total, 1))) / F.col("ne"))).select("e", "t", "pmi")
    return found, pairs


def generalise(raw: bytes) -> bytes:
    """The class that stands for a disclosing term."""
    if raw.isdigit():
        return b"[NUMBER]"
    return b"[NAME]" if raw[:1].isupper() or raw[:1] == b"\xc3" and raw[1:2] < b"\xa0" else b"[TERM]"


def _rewrite(text: pa.Array, flags: dict[int, set]):
    """New texts, and how many mentions and terms each lost; ``flags``: row to term hashes."""
    w = Words(text)
    doc, start, end, kind = mentions(w)
    lost, terms = np.bincount(doc, minlength=w.n_docs), np.zeros(w.n_docs, np.int64)
    if not len(doc):
        return text, lost, terms
    cuts = [(int(a), int(b), b"[" + KINDS[k].encode() + b"]") for a, b, k in zip(start, end, kind)]
    if flags:
        free = outside(w, doc, start, end)
        free = free[np.isin(w.doc[free], list(flags))]
        for x, d, h in zip(free.tolist(), w.doc[free].tolist(), signed(w.h[free]).tolist()):
            if h in flags[d]:
                terms[d] += 1
                a, b = int(w.start[x]), int(w.end[x])
                cuts.append((a, b, generalise(w.data[a:b].tobytes())))
    cuts.sort()
    raw = w.data.tobytes()
    edited: dict[int, list] = {}
    at = np.searchsorted(w.doc_at, np.array([c[0] for c in cuts]), "right") - 1
    for d, c in zip(at.tolist(), cuts):
        edited.setdefault(d, []).append(c)
    values = text.to_pylist()
    for d, own in edited.items():
        pos, out = int(w.doc_at[d]), []
        for a, b, label in own:
            out += [raw[pos:a], label]
            pos = b
        out.append(raw[pos : int(w.doc_at[d + 1])])
        values[d] = b"".join(out).decode("utf-8", "replace")
    return pa.array(values, pa.string()), lost, terms


def sanitise(docs: DataFrame, share: float = DISCLOSURE, support: int = MIN_SUPPORT, report: bool = False) -> DataFrame:
    """The documents with entities generalised to their kind and the disclosing terms of their documents to a class.

    All rows, columns and their order stay; ``n_chars``, where there is one, is the new length.  With
    ``report`` the counts ``entities`` and ``terms`` come last.  Null texts stay null, empty ones empty;
    documents without an entity stay as they are; rows without an id lose their entities, but no term
    is learnt from them or removed; repeated rows are treated alike.
    """
    spark = docs.sparkSession
    with scope() as made:
        found, pairs = disclosures(docs, share, support)
        flags = materialise(found.select("doc_id", "e").join(pairs.select("e", "t"), "e").groupBy("doc_id").agg(F.collect_set("t").alias("f")), "flags")
        release(made, flags)
    flags = flags.select(F.col("doc_id").alias("__flagged"), F.col("f").alias("__t"))
    names = docs.columns
    n, at = len(names), names.index("text")
    wide = docs.toDF(*(f"c{i}" for i in range(n))).withColumn(f"c{at}", F.col(f"c{at}").cast("string"))
    wide = join_small(wide, flags, wide[f"c{names.index('doc_id')}"].cast("bigint") == flags["__flagged"], "left", 256).drop("__flagged")

    def edit(batches):
        for whole in batches:
            for b in pieces(whole, f"c{at}"):
                text = b.column(at)
                marks = {i: set(x) for i, x in enumerate(b.column(n).to_pylist()) if x}
                new, lost, terms = _rewrite(text.fill_null(""), marks)
                if text.null_count:
                    new = pa.array([None if none else v for none, v in zip(text.is_null().to_pylist(), new.to_pylist())], pa.string())
                cols = [new if i == at else b.column(i) for i in range(n)]
                yield pa.RecordBatch.from_arrays([*cols, pa.array(lost, pa.int32()), pa.array(terms, pa.int32())], [*(f"c{i}" for i in range(n)), "entities", "terms"])

    schema = T.StructType([T.StructField(f"c{i}", T.StringType() if i == at else f.dataType, True) for i, f in enumerate(docs.schema.fields)] + [T.StructField("entities", T.IntegerType()), T.StructField("terms", T.IntegerType())])
    done = wide.mapInArrow(edit, schema)
    if "n_chars" in names:
        i = names.index("n_chars")
        done = done.withColumn(f"c{i}", F.when(F.col(f"c{at}").isNotNull(), F.length(f"c{at}")).otherwise(F.col(f"c{i}")).cast(docs.schema["n_chars"].dataType))
    out = [F.col(f"c{i}").alias(x) for i, x in enumerate(names)]
    return done.select(*out, *([F.col("entities"), F.col("terms")] if report else []))
