"""Where results go: files of any format, and streams into files with exactly-once commits."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql.streaming import StreamingQuery


def files(df: DataFrame, path: str, fmt: str = "parquet", by: tuple[str, ...] = (), mode: str = "errorifexists", **options) -> None:
    """Write a table as files, partitioned by columns where given."""
    writer = df.write.format(fmt).mode(mode).options(**options)
    (writer.partitionBy(*by) if by else writer).save(path)


def stream_files(df: DataFrame, path: str, checkpoint: str, mode: str = "append") -> StreamingQuery:
    """All that a stream has now, into Parquet files.

    append: the file sink.  update: rows that change are written again by batch, each batch in a folder that a
    repeated batch replaces.
    """
    if mode == "append":
        return df.writeStream.format("parquet").option("path", path).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    return df.writeStream.outputMode(mode).foreachBatch(lambda b, k: b.write.mode("overwrite").parquet(f"{path}/batch={k}")).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
