"""The given tables as streams of (step, value): history first, the last step live."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def read_as(spark: SparkSession, fmt: str, path: str, schema=None, **options) -> DataFrame:
    """Any built-in file format; ``schema`` spares the inference pass."""
    reader = spark.read.format(fmt).options(**options)
    return (reader.schema(schema) if schema is not None else reader).load(path)


@dataclass(frozen=True)
class Fixture:
    """A table's values as BIGINT and its time steps 0..last, in Spark and in SQL."""

    table: str
    value: str
    step: str
    last: int
    sql_value: str
    sql_step: str
    span: str = ""  # a key whose maximum the step needs

    def frame(self, spark: SparkSession, sf_dir: str) -> DataFrame:
        df = read(spark, sf_dir, self.table)
        if self.span:
            df = df.crossJoin(F.broadcast(df.agg((F.max(self.span) + 1).alias("span"))))  # one row
        return df.select(F.expr(self.step).cast("bigint").alias("step"), F.expr(self.value).cast("bigint").alias("value")).where("step is not null and value is not null")

    def sql(self) -> str:
        src = f"(SELECT *, max({self.span}) OVER () + 1 AS span FROM {self.table})" if self.span else self.table
        return f"SELECT CAST({self.sql_step} AS BIGINT) AS step, CAST({self.sql_value} AS BIGINT) AS value FROM {src}"


_SHIP = "floor(datediff(l_shipdate, date'1995-01-01') * 101 / 2500)"
_SHIP_SQL = "floor(date_diff('day', DATE '1995-01-01', CAST(l_shipdate AS DATE)) * 101 / 2500.0)"


def _cents(x: str) -> str:
    return f"round({x} * 100)"


FIXTURES = {
    "lineitem": Fixture("lineitem", _cents("l_extendedprice"), _SHIP, 100, _cents("l_extendedprice"), _SHIP_SQL),
    "pairs": Fixture("lineitem", "l_suppkey * 4294967296 + l_partkey", _SHIP, 100, "l_suppkey * 4294967296 + l_partkey", _SHIP_SQL),
    "dups": Fixture("lineitem", "l_quantity", _SHIP, 100, "l_quantity", _SHIP_SQL),
    "orders": Fixture("orders", _cents("o_totalprice"), "months_between(trunc(o_orderdate, 'month'), date'1995-01-01')", 79, _cents("o_totalprice"), "date_diff('month', DATE '1995-01-01', CAST(o_orderdate AS DATE))"),
    "events": Fixture("events", _cents("value"), "datediff(ts, date'2024-01-01')", 29, _cents("value"), "date_diff('day', DATE '2024-01-01', CAST(ts AS DATE))"),
    "pages": Fixture("pages", "length(html)", "page_id * 117 div span", 116, "length(html)", "page_id * 117 // span", "page_id"),
    "docs": Fixture("documents", "n_chars", "doc_id * 101 div span", 100, "n_chars", "doc_id * 101 // span", "doc_id"),
    "embeddings": Fixture("(embeddings)", "round(1e8 + 8e7 * cast(x as double))", "vec_id * 101 div span", 100, "round(1e8 + 8e7 * CAST(x AS DOUBLE))", "vec_id * 101 // span", "vec_id"),
    "negative": Fixture("customer", _cents("c_acctbal"), "c_custkey % 10", 9, _cents("c_acctbal"), "c_custkey % 10"),
}


def frame(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """(step, value) of a fixture."""
    if name == "embeddings":
        df = read(spark, sf_dir, "embeddings")
        df = df.crossJoin(F.broadcast(df.agg((F.max("vec_id") + 1).alias("span")))).select("vec_id", "span", F.explode("embedding").alias("x"))
        f = FIXTURES[name]
        return df.select(F.expr(f.step).cast("bigint").alias("step"), F.expr(f.value).cast("bigint").alias("value"))
    return FIXTURES[name].frame(spark, sf_dir)


def sql(name: str) -> str:
    f = FIXTURES[name]
    if name == "embeddings":
        return f"SELECT CAST({f.sql_step} AS BIGINT) AS step, CAST({f.sql_value} AS BIGINT) AS value FROM (SELECT vec_id, unnest(embedding) AS x, max(vec_id) OVER () + 1 AS span FROM embeddings)"
    return f.sql()
