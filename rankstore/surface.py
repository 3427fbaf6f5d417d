"""Registered queries of sources, sinks, streams, functions and error behaviour around the engine."""

from __future__ import annotations

import json
from decimal import Decimal

from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import sqlapi
from . import workloads as wl
from .functions.budget import PHIS, ErrorBudget, target_rank
from .operators import exact
from .operators.answers import accurate, open_view, quick
from .operators.relational import plan_facts
from .plans.cost import scan_metrics
from .plans.layout import Layout
from .queries import EPS, PHI_SQL, QUICK, _bounds, _data, _picks, _values
from .sketch import build
from .sketch.gk import GKSketch
from .sources import scratch, sinks, tables
from .sources.warehouse import Warehouse
from .streaming import ingest

_queries: dict = {}
_oracles: dict[str, str] = {}

DAY = "cast(datediff(ts, date'2024-01-01') as bigint)"
DAY_SQL = "date_diff('day', DATE '2024-01-01', CAST(ts AS DATE))"
CENTS = "cast(round(value * 100) as bigint)"
EVENTS = T.StructType().add("event_id", "long").add("user_id", "long").add("ts", "timestamp_ntz").add("event_type", "string").add("value", "double")


def query(name: str, sql: str | None = None):
    def keep(fn):
        _queries[name] = fn
        if sql is not None:
            _oracles[name] = sql
        return fn

    return keep


def queries() -> dict:
    return dict(_queries)


def oracle_sql() -> dict[str, str]:
    return dict(_oracles)


# sources and sinks

FORMATS = ("parquet", "csv", "json", "orc", "text")


@query("formats_round_trip", f"SELECT f AS format, n_nationkey, n_name FROM nation, {_values([(repr(f),) for f in FORMATS], 'f')}")
def formats_round_trip(spark, sf):
    """A table through every file format and back, with a declared schema."""
    df = tables.read(spark, sf, "nation").select(F.col("n_nationkey").cast("bigint").alias("n_nationkey"), "n_name")
    out = None
    for fmt in FORMATS:
        path = scratch.fresh(spark, f"format-{fmt}")
        if fmt == "text":
            sinks.files(df.select(F.concat_ws("\t", "n_nationkey", "n_name").alias("value")), path, "text")
            p = F.split("value", "\t")
            got = tables.read_as(spark, "text", path).select(p[0].cast("bigint").alias("n_nationkey"), p[1].alias("n_name"))
        else:
            sinks.files(df, path, fmt)
            got = tables.read_as(spark, fmt, path, df.schema).select("n_nationkey", "n_name")
        got = got.select(F.lit(fmt).alias("format"), "n_nationkey", "n_name")
        out = got if out is None else out.unionByName(got)
    return out


def _staged(spark, sf, expr: str = DAY) -> str:
    """Events as a folder of files to stream, one for ten values of ``expr``."""
    key = (spark.sparkContext.applicationId, sf, "staged", expr)
    if key not in wl._built:
        path = scratch.fresh(spark, "arrivals")
        e = tables.read(spark, sf, "events").select(*(F.col(f.name).cast(f.dataType).alias(f.name) for f in EVENTS.fields))
        e.withColumn("part", F.expr(f"{expr} div 10")).repartition(1).sortWithinPartitions("part").write.partitionBy("part").parquet(path)
        wl._built[key] = path
    return wl._built[key]


def _stream(spark, sf):
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", True).parquet(_staged(spark, sf))


def _drain(df, path: str, mode: str = "append"):
    """Run a stream over all that is there into Parquet files; the files."""
    sinks.stream_files(df, f"{path}/out", f"{path}/state", mode).awaitTermination()
    return df.sparkSession.read.parquet(f"{path}/out")


@query("stream_to_files", f"SELECT event_type, count(*) AS n, CAST(sum(CAST(round(value * 100) AS BIGINT)) AS BIGINT) AS total FROM events GROUP BY 1")
def stream_to_files(spark, sf):
    """All events through a file stream into a file sink."""
    got = _drain(_stream(spark, sf).select("event_type", F.expr(CENTS).alias("v")), scratch.fresh(spark, "file-sink"))
    return got.groupBy("event_type").agg(F.count("*").alias("n"), F.sum("v").alias("total"))


@query("stream_to_memory", f"SELECT {DAY_SQL} AS step, count(*) AS n FROM events GROUP BY 1")
def stream_to_memory(spark, sf):
    """Counts by step, kept complete in the memory sink."""
    name = f"memory_{abs(hash(sf)) % 10**6}"
    q = _stream(spark, sf).groupBy(F.expr(DAY).alias("step")).agg(F.count("*").alias("n")).writeStream.format("memory").queryName(name).outputMode("complete").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.table(name)


@query("stream_static_join", "SELECT n_name, count(*) AS n FROM events JOIN customer ON c_custkey = user_id JOIN nation ON n_nationkey = c_nationkey GROUP BY 1")
def stream_static_join(spark, sf):
    """Events joined, as they arrive, with the customer's nation."""
    people = tables.read(spark, sf, "customer").join(F.broadcast(tables.read(spark, sf, "nation")), F.col("n_nationkey") == F.col("c_nationkey")).select("c_custkey", "n_name")  # 25 rows
    got = _drain(ingest.enriched(_stream(spark, sf), people, "user_id", "c_custkey").select("n_name"), scratch.fresh(spark, "joined"))
    return got.groupBy("n_name").agg(F.count("*").alias("n"))


@query("stream_dedup", "SELECT count(*) AS n, count(DISTINCT event_id) AS ids FROM events")
def stream_dedup(spark, sf):
    """Every event sent twice, kept once."""
    s = ingest.event_time(_stream(spark, sf), "ts", "40 days").select("ts", "event_id")
    twice = s.select("ts", "event_id", F.explode(F.array(F.lit(1), F.lit(2))).alias("copy"))
    return _drain(ingest.deduplicated(twice).select("event_id"), scratch.fresh(spark, "deduplicated")).agg(F.count("*").alias("n"), F.count_distinct("event_id").alias("ids"))


@query("stream_windows_closed", f"SELECT {DAY_SQL} AS step, count(*) AS n FROM events GROUP BY 1 HAVING {DAY_SQL} < (SELECT max({DAY_SQL}) - 1 FROM events)")
def stream_windows_closed(spark, sf):
    """Days that a watermark of one day closes: all but those that it still holds open."""
    s = ingest.event_time(_stream(spark, sf), "ts", "1 day")
    got = _drain(ingest.step_counts(s), scratch.fresh(spark, "windows"))
    return got.select(F.expr("cast(datediff(start, date'2024-01-01') as bigint)").alias("step"), "n").where(F.col("step") < F.lit(_last_day(spark, sf) - 1))


def _last_day(spark, sf) -> int:
    return tables.read(spark, sf, "events").agg(F.max(F.expr(DAY))).first()[0]


@query("stream_state_sketches", f"SELECT {DAY_SQL} AS step, count(*) AS n, TRUE AS within_bound FROM events GROUP BY 1")
def stream_state_sketches(spark, sf):
    """Sketches kept in the state store by step and shard, merged by step: sizes are exact, medians within the bound."""
    s = _stream(spark, sf).select(F.expr(DAY).alias("step"), F.expr(CENTS).alias("value"))
    name, store = "spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"
    before = spark.conf.get(name)
    spark.conf.set(name, store)  # read when a stream starts; other sessions and streams keep theirs
    try:
        got = _drain(ingest.sketch_stream(s, 0.02, shards=2), scratch.fresh(spark, "sketches"), "update").collect()
    finally:
        spark.conf.set(name, before)
    latest: dict = {}
    for r in got:
        if r.n >= latest.get((r.step, r.shard), (0, ""))[0]:
            latest[r.step, r.shard] = (r.n, r.sketch)
    by: dict = {}
    for (step, _), (_, text) in sorted(latest.items()):
        new = GKSketch.load(json.loads(text))
        if step in by:
            by[step].merge(new)
        else:
            by[step] = new
    d = tables.frame(spark, sf, "events")
    from .operators.relational import grouped_quantile

    median = {r.step: r.q for r in grouped_quantile(d, ["step"], 1, 2).collect()}
    rows = []
    for step, sk in by.items():
        low, high = sk.rank_bounds(median[step])
        r = target_rank("0.5", sk.n)
        rows.append((step, sk.n, bool(low[0] - 0.04 * sk.n - 2 <= r <= high[0] + 0.04 * sk.n + 2)))
    return spark.createDataFrame(rows, "step bigint, n bigint, within_bound boolean")


_INGESTED = f"WITH {_data('events')} SELECT phi, target_rank, TRUE AS within_bound FROM ph"


@query("stream_ingest", _INGESTED)
def stream_ingest(spark, sf):
    """Events streamed into a warehouse: closed days are sorted runs, the last is a sketch; answers within a tenth of it."""
    w = Warehouse(spark, scratch.fresh(spark, "ingested"), 10)
    sink = ingest.StreamIngest(w, DAY, CENTS, "0.1")
    sink.start(_stream(spark, sf), scratch.fresh(spark, "ingest-state")).awaitTermination()
    view = sink.view()
    d = tables.frame(spark, sf, "events")
    got = accurate(view, PHIS)
    ranks = {v: (a, b) for v, a, b in exact.rank_of(d, [a.value for a in got]).collect()}
    return spark.createDataFrame([(Decimal(str(a.phi)), a.target, wl.errors(a.target, ranks[a.value])[1] <= max(1, int(0.1 * view.m))) for a in got], "phi decimal(9,6), target_rank bigint, within_bound boolean")


@query("stream_late_rows", "SELECT 'drop' AS late, CAST(9 AS BIGINT) AS kept, CAST(1 AS BIGINT) AS dropped UNION ALL SELECT 'next_step', 10, 0")
def stream_late_rows(spark, sf):
    """A row of a closed step: dropped, or counted with the oldest open step."""
    rows = []
    for late in ("drop", "next_step"):
        w = Warehouse(spark, scratch.fresh(spark, "late"), 10)
        sink = ingest.StreamIngest(w, "step", "value", "0.1", late=late)
        for k, batch in enumerate(([(0, 1), (0, 2), (0, 3)], [(1, 4), (1, 5), (1, 6)], [(2, 7), (2, 8), (0, 9), (2, 10)])):
            sink.batch(spark.createDataFrame(batch, "step bigint, value bigint"), k)
        live = sink.sketch()
        rows.append((late, w.rows + (live.n if live else 0), sink.state["dropped"]))
    return spark.createDataFrame(rows, "late string, kept bigint, dropped bigint")


@query("demo_source", "SELECT 'ts' AS name, 'timestamp' AS kind, TRUE AS streams UNION ALL SELECT 'value', 'bigint', TRUE")
def demo_source(spark, sf):
    """The schema of the source that needs none."""
    df = ingest.demo_stream(spark)
    return spark.createDataFrame([(n, k, df.isStreaming) for n, k in df.dtypes], "name string, kind string, streams boolean")


# functions, SQL and metrics


@query("approximate_profile", "SELECT TRUE AS distinct_close, CAST(8 AS INTEGER) AS bars, count(*) AS n FROM lineitem")
def approximate_profile(spark, sf):
    """Approximate distinct values within five usual errors of the exact number; a histogram."""
    d = tables.frame(spark, sf, "lineitem")
    r = d.agg(F.approx_count_distinct("value", 0.02).alias("a"), F.count_distinct("value").alias("b"), F.size(F.histogram_numeric("value", F.lit(8))).alias("bars"), F.count("*").alias("n"))
    return r.select((F.abs(F.col("a") - F.col("b")) <= 0.1 * F.col("b")).alias("distinct_close"), "bars", "n")


@query("hashed_sample", "SELECT TRUE AS about_a_tenth, TRUE AS repeats")
def hashed_sample(spark, sf):
    """A tenth of the rows by hash of their key, the same on every run."""
    line = tables.read(spark, sf, "lineitem").select("l_orderkey", "l_linenumber")
    mine = line.where(F.pmod(F.xxhash64("l_orderkey", "l_linenumber"), F.lit(10)) == 0)
    n, total = mine.count(), line.count()
    again = line.repartition(3).where(F.pmod(F.xxhash64("l_orderkey", "l_linenumber"), F.lit(10)) == 0).count()
    return spark.createDataFrame([(0.08 * total <= n <= 0.12 * total, again == n)], "about_a_tenth boolean, repeats boolean")


@query("quick_in_a_table_function", f"SELECT phi, value FROM (WITH {_bounds('events')} {QUICK})")
def quick_in_a_table_function(spark, sf):
    """Quick answers of a registered table function over the view of bounds."""
    w = wl.warehouse(spark, sf, "events")
    sqlapi.register(w, "tf", EPS)
    sqlapi.register_functions(spark)
    n = w.rows + w.manifest.live.rows
    phis = ", ".join(f"'{p}'" for p in PHIS)
    got = spark.sql(f"SELECT q.phi, q.value FROM (SELECT collect_list(value) v, collect_list(l) l FROM tf_bounds) b, LATERAL quick_quantiles(b.v, b.l, {n}, array({phis})) q")
    return got.select(F.col("phi").cast("decimal(9,6)").alias("phi"), "value")


@query("stream_rank_in_sql", f"WITH {_picks('events')}, q AS (SELECT value, max(rank) AS rank FROM p WHERE src = 9999 GROUP BY value) SELECT CAST(v AS BIGINT) AS value, CAST(coalesce((SELECT max(rank) FROM q WHERE q.value <= v), 0) AS BIGINT) AS rank FROM range(0, 20000, 500) t(v)")
def stream_rank_in_sql(spark, sf):
    """Greatest rank of a pick up to each value, by a vectorised function in SQL."""
    w = wl.warehouse(spark, sf, "events")
    sqlapi.register_functions(spark)
    s = w.summaries(ErrorBudget.from_epsilon(EPS).eps2, [w.manifest.live])[0]
    spark.createDataFrame([(s.value.tolist(), s.rank.tolist())], "v array<bigint>, r array<bigint>").createOrReplaceTempView("live_picks")
    return spark.sql("SELECT id AS value, stream_rank(v, r, id) AS rank FROM range(0, 20000, 500), live_picks")


@query("plan_shapes", "SELECT * FROM (VALUES ('accurate round', TRUE), ('exact round', TRUE), ('ranked', TRUE), ('picks', TRUE), ('scan', TRUE)) v(plan, as_wanted)")
def plan_shapes(spark, sf):
    """Physical plans: pushed filters, no Python, no nested loops, no cartesian product; a scan's metrics."""
    w = wl.warehouse(spark, sf, "lineitem")
    runs = w.manifest.runs
    lean = lambda f: not (f["cartesian"] or f["nested_loops"] or f["python"])
    one = w.scan(runs, [(10, 500_000), (2_000_000, 2_500_000)])
    f = plan_facts(one)
    m = scan_metrics(one)
    rows = [("accurate round", lean(f) and f["exchanges"] == 0), ("exact round", lean(plan_facts(tables.frame(spark, sf, "lineitem")))), ("ranked", lean(plan_facts(w.ranked(runs)))), ("picks", lean(plan_facts(w.picks_frame(runs, ErrorBudget.from_epsilon(EPS).eps1)))), ("scan", m["files"] > 0 and m["rows"] > 0)]
    return spark.createDataFrame(rows, "plan string, as_wanted boolean")


@query("refused_inputs", "SELECT * FROM (VALUES ('phi 0'), ('phi above 1'), ('epsilon 0'), ('epsilon above 1'), ('kappa 1'), ('policy'), ('window'), ('step loaded'), ('rank beyond'), ('stop'), ('rule')) v(refused)")
def refused_inputs(spark, sf):
    """Inputs that raise ValueError."""
    w = wl.warehouse(spark, sf, "lineitem")
    view = open_view(w, EPS)
    cases = {
        "phi 0": lambda: target_rank("0", 5), "phi above 1": lambda: target_rank("1.1", 5), "epsilon 0": lambda: ErrorBudget.from_epsilon("0"), "epsilon above 1": lambda: ErrorBudget.from_epsilon("1.5"), "kappa 1": lambda: Layout(1), "policy": lambda: Layout(2, "none"),
        "window": lambda: w.last_steps(15), "step loaded": lambda: w.append(spark.range(3).select(F.col("id").alias("value")), 5), "rank beyond": lambda: accurate(view, ranks=[10**12]), "stop": lambda: accurate(view, PHIS, stop="never"), "rule": lambda: quick(view, PHIS, rule="never"),
    }
    refused = []
    for name, run in cases.items():
        try:
            run()
        except ValueError:
            refused.append((name,))
    return spark.createDataFrame(refused, "refused string")


# strings


@query("accurate_strings", f"WITH d AS (SELECT c_name AS value, c_custkey % 10 AS step FROM customer), h AS (SELECT value FROM d WHERE step < 9), s AS (SELECT value FROM d WHERE step = 9), n AS (SELECT count(*) AS n FROM d), m AS (SELECT count(*) AS m FROM s), ph AS (SELECT phi, CAST(ceil(phi * n) AS BIGINT) AS target_rank FROM {PHI_SQL}, n), r AS (SELECT value, row_number() OVER (ORDER BY value) AS rank FROM s), ss AS (SELECT r.value, min(r.rank) AS lo, max(r.rank) AS hi FROM r, m, range(81) c(i) WHERE r.rank = CASE WHEN i = 0 THEN 1 ELSE least(m, (i * m + 79) // 80) END GROUP BY 1), st AS (SELECT value, hi AS l, coalesce(lead(lo) OVER (ORDER BY value) - 1, m) AS u FROM ss, m), z AS (SELECT value, sum(c) AS c FROM (SELECT value, count(*) AS c FROM h GROUP BY value UNION ALL SELECT value, 0 FROM ss) GROUP BY value), y AS (SELECT z.value, CAST(sum(z.c) OVER (ORDER BY z.value) AS BIGINT) + coalesce((st.l + st.u) // 2, 0) AS est FROM z ASOF LEFT JOIN st ON z.value >= st.value) SELECT ph.phi, ph.target_rank, min(y.value) AS value FROM ph JOIN y ON y.est >= ph.target_rank GROUP BY 1, 2")
def accurate_strings(spark, sf):
    """Names: history in sorted files, the live step as picks; the interval narrows by prefixes, since strings have no midpoint."""
    from .sources.strings import StringWarehouse

    d = tables.read(spark, sf, "customer").select((F.col("c_custkey") % 10).alias("step"), F.col("c_name").alias("value"))
    w = StringWarehouse(spark, scratch.fresh(spark, "strings"), 3)
    for step in range(9):
        w.append(d.where(F.col("step") == step).select("value"), step)
    got = w.accurate(d.where("step = 9").select("value"), PHIS, EPS, residual=50)
    return spark.createDataFrame([(Decimal(str(p)), r, v) for p, r, v in got], "phi decimal(9,6), target_rank bigint, value string")
