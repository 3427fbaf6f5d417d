"""Token counts without token ids: pieces once per distinct pre-token, joined to per-document frequencies."""

from __future__ import annotations

import base64
import zlib
from pathlib import Path

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .kernels import distinct, ids, mix, pieces
from .storage import feed, one_row

VOCABULARY = "/opt/tokenizers/byte_bpe_50k.tiktoken"
#: Splits a text before the merges of that vocabulary.
PATTERN = r"""'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"""
#: Postings that a task gathers before it passes them on.
FLUSH = 3_000_000
#: A pre-token that more documents of one flush have goes, for that flush, to a bucket drawn anew: common words load all buckets alike.
HOT = 1000

_encodings: dict = {}


def pieces_of(path: str):
    """Function pre-token -> number of pieces; the vocabulary is read once a worker."""
    if path not in _encodings:
        import tiktoken

        ranks = {base64.b64decode(a): int(b) for a, b in (line.split() for line in Path(path).read_bytes().splitlines() if line)}
        _encodings[path] = tiktoken.Encoding("pretokens", pat_str=r"(?s:.+)", mergeable_ranks=ranks, special_tokens={})
    encode = _encodings[path].encode_ordinary
    return lambda piece: len(encode(piece))


def _buffers(pieces: pa.Array, first: np.ndarray, doc: np.ndarray, n: np.ndarray) -> bytes:
    """Pre-tokens with their postings as one compressed Arrow buffer; ids as differences."""
    step = np.diff(doc, prepend=0)
    sink = pa.BufferOutputStream()
    schema = pa.schema([("piece", pa.list_(pa.string())), ("size", pa.list_(pa.int32())), ("doc", pa.list_(pa.int64())), ("n", pa.list_(pa.int32()))])
    one = lambda v: pa.ListArray.from_arrays(pa.array([0, len(v)], pa.int32()), v)
    batch = pa.RecordBatch.from_arrays([one(pieces), one(pa.array(np.diff(first), pa.int32())), one(pa.array(step, pa.int64())), one(pa.array(n, pa.int32()))], schema=schema)
    with pa.ipc.new_stream(sink, schema, options=pa.ipc.IpcWriteOptions(compression="zstd")) as out:
        out.write_batch(batch)
    return sink.getvalue().to_pybytes()


def _by_bucket(doc: np.ndarray, p: np.ndarray, t: np.ndarray, buckets: int) -> pa.RecordBatch:
    """Sums of documents in compressed buffers, one a bucket of document hashes; ids as differences."""
    bucket = (mix(doc.view(np.uint64)) % np.uint64(buckets)).astype(np.int64)
    order = np.lexsort((doc, bucket))
    doc, p, t, bucket = doc[order], p[order], t[order], bucket[order]
    cuts = np.append(np.flatnonzero(np.append(True, bucket[1:] != bucket[:-1])), len(bucket))
    blobs = []
    for lo, hi in zip(cuts[:-1], cuts[1:]):
        sink = pa.BufferOutputStream()
        batch = pa.RecordBatch.from_arrays([pa.array(np.diff(doc[lo:hi], prepend=0)), pa.array(p[lo:hi]), pa.array(t[lo:hi])], ["d", "p", "t"])
        with pa.ipc.new_stream(sink, batch.schema, options=pa.ipc.IpcWriteOptions(compression="zstd")) as out:
            out.write_batch(batch)
        blobs.append(sink.getvalue().to_pybytes())
    return pa.RecordBatch.from_arrays([pa.array(bucket[cuts[:-1]], pa.int32()), pa.array(blobs, pa.binary())], ["bucket", "blob"])


def token_counts(docs: DataFrame, vocabulary: str = VOCABULARY, pattern: str = PATTERN) -> DataFrame:
    """(doc_id, n_pretokens, n_tokens) of every document.

    Each task sends a distinct pre-token once, with the documents that have it and how often, in
    compressed buffers by hash of the pre-token (one that is in more than ``HOT`` documents of a flush by
    that flush too, so no task gets all documents of a common word); where they meet its pieces are counted
    once a task, multiplied into the frequencies and summed by document.  No token id is ever kept.  Null and empty texts count
    0; rows without an id are left out; of repeated ids the row of the least text counts; strings of
    special tokens are plain text.
    """
    buckets = 4 * int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))

    def split(batches):
        import regex

        find = regex.compile(pattern).findall
        held: list[tuple] = []
        size = 0

        def flush():
            base = np.append(0, np.cumsum([len(x[0]) for x in held]))
            every = pa.concat_arrays([x[0] for x in held]).dictionary_encode()
            names, to = every.dictionary, every.indices.to_numpy().astype(np.int64)
            code = np.concatenate([to[base[i] + x[1]] for i, x in enumerate(held)])
            doc, n = np.concatenate([x[2] for x in held]), np.concatenate([x[3] for x in held])
            bucket = np.array([zlib.crc32(x.encode()) for x in names.to_pylist()], np.int64)
            hot = np.bincount(code, minlength=len(names)) > HOT
            bucket[hot] += int(mix(doc[:1].view(np.uint64))[0] >> np.uint64(32))
            bucket %= buckets
            order = np.lexsort((doc, code, bucket[code]))
            code, doc, n = code[order], doc[order], n[order]
            at = np.flatnonzero(np.append(True, code[1:] != code[:-1]))
            own = code[at]
            cuts = np.append(np.flatnonzero(np.append(True, bucket[own][1:] != bucket[own][:-1])), len(own))
            ends = np.append(at, len(code))
            blobs, which = [], []
            for x, y in zip(cuts[:-1], cuts[1:]):
                lo, hi = ends[x], ends[y]
                blobs.append(_buffers(names.take(pa.array(own[x:y])), ends[x : y + 1] - lo, doc[lo:hi], n[lo:hi]))
                which.append(int(bucket[own[x]]))
            return pa.RecordBatch.from_arrays([pa.array(which, pa.int32()), pa.array(blobs, pa.binary())], ["bucket", "blob"])

        for whole in batches:
            for b in pieces(whole):
                lists = [find(x) for x in b.column(1).to_pylist()]
                doc = np.repeat(np.arange(b.num_rows), [len(x) for x in lists])
                flat = pa.array([y for x in lists for y in x], pa.string()).dictionary_encode()
                d, code, n = distinct(doc, flat.indices.to_numpy().astype(np.int64), counts=True) if len(doc) else (np.zeros(0, np.int64),) * 3
                who = ids(b)
                # the empty piece carries every document, so that those without text are counted too
                held.append((pa.concat_arrays([flat.dictionary, pa.array([""], pa.string())]), np.append(code, np.full(len(who), len(flat.dictionary))), np.append(who[d], who), np.append(n, np.zeros(len(who), np.int64))))
                size += len(held[-1][1])
                if size > FLUSH:
                    yield flush()
                    held, size = [], 0
        if held:
            yield flush()

    def count(batches):
        measure, known = pieces_of(vocabulary), {"": 0}
        held: list[tuple] = []
        size = 0

        def flush():
            d = np.concatenate([x[0] for x in held])
            u, at = np.unique(d, return_inverse=True)
            p, t = (np.bincount(at, np.concatenate([x[k] for x in held]), len(u)).astype(np.int64) for k in (1, 2))
            return _by_bucket(u, p, t, buckets)

        for whole in batches:
            for blob in whole.column(1):
                b = pa.ipc.open_stream(blob.as_buffer()).read_next_batch()
                names = b.column(0).values.to_pylist()
                sizes, doc, n = (b.column(k).values.to_numpy(zero_copy_only=False).astype(np.int64) for k in (1, 2, 3))
                each = np.empty(len(names), np.int64)
                for i, piece in enumerate(names):
                    k = known.get(piece)
                    if k is None:
                        k = known[piece] = measure(piece)
                    each[i] = k
                held.append((np.cumsum(doc), n, n * np.repeat(each, sizes)))
                size += len(doc)
                if size > FLUSH:
                    yield flush()
                    held, size = [], 0
        if held:
            yield flush()

    def total(batches):
        """Sums of a partition's documents; what is held is folded whenever it has doubled."""
        held: list[tuple] = []
        size, folded = 0, 0

        def fold():
            d = np.concatenate([x[0] for x in held])
            u, at = np.unique(d, return_inverse=True)
            return [(u, *(np.bincount(at, np.concatenate([x[k] for x in held]), len(u)).astype(np.int64) for k in (1, 2)))]

        for whole in batches:
            for blob in whole.column(1):
                b = pa.ipc.open_stream(blob.as_buffer()).read_next_batch()
                d, p, t = (b.column(k).to_numpy(zero_copy_only=False) for k in range(3))
                held.append((np.cumsum(d), p, t))
                size += len(d)
                if size > 2 * folded + FLUSH:
                    held = fold()
                    size = folded = len(held[0][0])
        if held:
            u, p, t = fold()[0]
            yield pa.RecordBatch.from_arrays([pa.array(u), pa.array(p), pa.array(t)], ["doc_id", "n_pretokens", "n_tokens"])

    freq = one_row(feed(docs)).mapInArrow(split, "bucket int, blob binary")
    parts = freq.repartition("bucket").mapInArrow(count, "bucket int, blob binary")
    return parts.repartition("bucket").mapInArrow(total, "doc_id bigint, n_pretokens bigint, n_tokens bigint")
