"""Driver queries of the training-data operators, over whole tables with production parameters."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .packing import pack

    return pack(table(spark, sf_dir, "documents"))


def op10_benchmark_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .decontam import contamination

    return contamination(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op9_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .toxicity import scores

    return scores(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op2_simhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .simhash import groups

    return groups(table(spark, sf_dir, "documents"))


def op6_pii_sanitisation(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .pii import sanitise

    return sanitise(table(spark, sf_dir, "documents"), report=True)


def op3_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .quality import scores

    return scores(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op4_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .tokencount import token_counts

    return token_counts(table(spark, sf_dir, "documents"))


def op5_suffix_array_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .suffix import duplicate_spans

    return duplicate_spans(table(spark, sf_dir, "documents"))


def op8_relative_lempel_ziv_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .rlz import duplicate_spans

    return duplicate_spans(table(spark, sf_dir, "documents"))


def op7_spot_signatures(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .spotsigs import groups

    return groups(table(spark, sf_dir, "documents"))


def near_dedup_recall(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The audit of op2: exact partners of sampled documents, over all shards, and how many it found."""
    from .simhash import audit

    return audit(table(spark, sf_dir, "documents"))


def queries() -> dict:
    return {k: f for k, f in globals().items() if k.startswith("op") and callable(f)} | {"near_dedup_recall": near_dedup_recall}


#: Words as the kernels cut them, then every passage of 50 words with an earlier occurrence, joined to spans.
REPEATS = """
WITH w AS (SELECT doc_id, regexp_extract_all(lower(text), '[\\p{L}\\p{N}]+') AS w FROM documents WHERE doc_id IS NOT NULL),
g AS (SELECT doc_id, unnest(range(len(w) - 49)) AS p, w FROM w WHERE len(w) >= 50),
h AS (SELECT doc_id, p, array_to_string(w[p + 1 : p + 50], ' ') AS t FROM g),
r AS (SELECT doc_id, p, row_number() OVER (PARTITION BY t ORDER BY doc_id, p) AS k FROM h),
d AS (SELECT doc_id, p, lag(p) OVER (PARTITION BY doc_id ORDER BY p) AS q FROM r WHERE k > 1),
i AS (SELECT doc_id, p, sum(CASE WHEN q IS NULL OR p > q + 50 THEN 1 ELSE 0 END) OVER (PARTITION BY doc_id ORDER BY p) AS i FROM d)
SELECT doc_id, CAST(min(p) AS INTEGER) AS start_word, CAST(max(p) + 50 AS INTEGER) AS end_word FROM i GROUP BY doc_id, i
"""


def _spots() -> str:
    """Spots as text, all pairs of sets that share one, and groups by transitive closure."""
    from .spotsigs import ANCHORS, COMMON

    quoted = lambda words: ", ".join(f"'{w}'" for w in words)
    return f"""
WITH RECURSIVE t AS (SELECT doc_id, regexp_extract_all(lower(text), '[\\p{{L}}\\p{{N}}]+') AS w FROM documents WHERE doc_id IS NOT NULL),
w AS (SELECT doc_id, unnest(range(len(w))) AS p, unnest(w) AS x FROM t),
c AS (SELECT doc_id, p, x, row_number() OVER (PARTITION BY doc_id ORDER BY p) AS k FROM w WHERE x NOT IN ({quoted(COMMON)})),
n AS (SELECT doc_id, p, x, sum(CASE WHEN x IN ({quoted(COMMON)}) THEN 0 ELSE 1 END) OVER (PARTITION BY doc_id ORDER BY p) AS k FROM w),
s AS (SELECT DISTINCT n.doc_id, n.x || ' ' || c1.x || ' ' || c2.x AS s FROM n JOIN c c1 ON c1.doc_id = n.doc_id AND c1.k = n.k + 1 JOIN c c2 ON c2.doc_id = n.doc_id AND c2.k = n.k + 2 WHERE n.x IN ({quoted(ANCHORS)})),
z AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
o AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS n FROM s a JOIN s b ON a.s = b.s AND a.doc_id <> b.doc_id GROUP BY 1, 2),
e AS (SELECT o.a, o.b FROM o JOIN z x ON x.doc_id = o.a JOIN z y ON y.doc_id = o.b WHERE 2 * o.n >= x.n + y.n - o.n),
r AS (SELECT doc_id AS id, doc_id AS root FROM documents UNION SELECT e.b, r.root FROM r JOIN e ON e.a = r.id),
g AS (SELECT id, min(root) AS g FROM r GROUP BY id)
SELECT g.id AS doc_id, CAST(coalesce(z.n, 0) AS INTEGER) AS n_spots, g.g AS group_id FROM g LEFT JOIN z ON z.doc_id = g.id WHERE g.id IS NOT NULL
"""


def oracle_sql() -> dict[str, str]:
    return {"op7_spot_signatures": _spots(), "op5_suffix_array_dedup": REPEATS, "op8_relative_lempel_ziv_dedup": REPEATS}
