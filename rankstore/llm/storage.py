"""Shared scratch space, size checks and small Spark helpers of the training-data operators."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: A side below this many bytes (rows times a stated row width) may be broadcast; above it the join shuffles.
BROADCAST_BYTES = 64 << 20


def scratch(spark: SparkSession) -> str:
    """Folder that every executor can reach: ``spark.checkpoint.dir`` of the session.

    Where it is unset, a local master gets a temporary folder (tests); a cluster gets an error,
    since no machine-local folder would survive the loss of an executor.
    """
    sc = spark.sparkContext
    base = sc.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if base:
        return base.rstrip("/")
    known = sc._jsc.sc().getCheckpointDir()
    if known.isDefined():
        return known.get().rstrip("/")
    if not sc.master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
    own = tempfile.mkdtemp(prefix="scratch-")
    sc.setCheckpointDir(own)
    return sc._jsc.sc().getCheckpointDir().get().rstrip("/")


def materialise(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` as Parquet in the shared folder and read it back: lineage is cut, lost executors cost nothing."""
    spark = df.sparkSession
    path = f"{scratch(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._scratch_path = path
    for made in _scopes:
        made.append(out)
    return out


_scopes: list[list[DataFrame]] = []


@contextmanager
def scope() -> Iterator[list[DataFrame]]:
    """Collects the tables that are materialised inside, for :func:`release`."""
    made: list[DataFrame] = []
    _scopes.append(made)
    try:
        yield made
    finally:
        _scopes[:] = [x for x in _scopes if x is not made]


def release(made: list[DataFrame], *kept: DataFrame) -> None:
    """Delete all collected tables but those that are still read."""
    stay = {df._scratch_path for df in kept}
    for df in made:
        if df._scratch_path not in stay:
            discard(df)
    made[:] = [df for df in made if df._scratch_path in stay]


def discard(df: DataFrame) -> None:
    """Delete the files of a materialised table that no later plan reads."""
    spark = df.sparkSession
    path = spark._jvm.org.apache.hadoop.fs.Path(df._scratch_path)
    path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


def small(df: DataFrame, row_bytes: int, limit: int = BROADCAST_BYTES) -> bool:
    """Whether the (materialised) table may be broadcast; counts rows, never guesses."""
    return df.count() * row_bytes <= limit


def join_small(big: DataFrame, side: DataFrame, on, how: str, row_bytes: int, limit: int = BROADCAST_BYTES) -> DataFrame:
    """Join a checked side: broadcast up to ``limit`` bytes, else a shuffled hash join with it as build side."""
    return big.join(F.broadcast(side) if small(side, row_bytes, limit) else side.hint("shuffle_hash"), on, how)


def feed(docs: DataFrame) -> DataFrame:
    """(doc_id BIGINT, text STRING): rows without an id are left out, a null text counts as empty."""
    return docs.select(docs["doc_id"].cast("bigint").alias("doc_id"), F.coalesce(docs["text"].cast("string"), F.lit("")).alias("text")).where("doc_id is not null")


def one_row(own: DataFrame) -> DataFrame:
    """One row a doc_id of :func:`feed`'s result: of repeated rows the least text.  Reads only ids where none repeat."""
    if own.groupBy("doc_id").count().where("count > 1").limit(1).count():
        return own.groupBy("doc_id").agg(F.min("text").alias("text"))
    return own


def text_key(col="text"):
    """128-bit key of a text; equal texts have equal keys."""
    return F.struct(F.xxhash64(col).alias("a"), F.xxhash64(F.lit(7), F.col(col), F.length(col)).alias("b"))
