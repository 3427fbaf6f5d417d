"""Registered queries of the operators around the quantile methods."""

from __future__ import annotations

from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .operators import relational as ops
from .sources import tables
from .streaming import ingest

_queries: dict = {}
_oracles: dict[str, str] = {}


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


def _cents(col: str):
    return F.expr(f"cast(round({col} * 100) as bigint)")


def _sc(col: str) -> str:
    return f"CAST(round({col} * 100) AS BIGINT)"


LINE = tables.sql("lineitem")
EVENTS = tables.sql("events")


@query("scan_profile", f"SELECT count(*) AS n, min({_sc('l_extendedprice')}) AS vmin, max({_sc('l_extendedprice')}) AS vmax, CAST(sum({_sc('l_extendedprice')}) AS BIGINT) AS total FROM lineitem")
def scan_profile(spark, sf):
    v = tables.read(spark, sf, "lineitem").select(_cents("l_extendedprice").alias("v"))
    return v.agg(F.count("*").alias("n"), F.min("v").alias("vmin"), F.max("v").alias("vmax"), F.sum("v").alias("total"))


@query("project_value_universe", "SELECT CAST(l_suppkey * 4294967296 + l_partkey AS BIGINT) AS pair, CAST(l_suppkey AS BIGINT) AS first, CAST(l_partkey AS BIGINT) AS second FROM lineitem")
def project_value_universe(spark, sf):
    """Pairs as one ordered long, and back."""
    df = tables.read(spark, sf, "lineitem").select((F.shiftleft(F.col("l_suppkey").cast("bigint"), 32) + F.col("l_partkey")).alias("pair"))
    return df.select("pair", F.shiftright("pair", 32).alias("first"), F.col("pair").bitwiseAND((1 << 32) - 1).alias("second"))


@query("filter_value_interval", "SELECT l_orderkey, l_linenumber, l_quantity FROM lineitem WHERE l_quantity > 10 AND l_quantity <= 12")
def filter_value_interval(spark, sf):
    return ops.between(tables.read(spark, sf, "lineitem").select("l_orderkey", "l_linenumber", "l_quantity"), 10.0, 12.0, "l_quantity")


@query("filter_predicates", "SELECT event_type, count(*) AS n FROM events WHERE event_type IN ('view', 'click') AND props LIKE '%k%' AND value IS NOT NULL AND NOT isnan(value) GROUP BY 1")
def filter_predicates(spark, sf):
    e = tables.read(spark, sf, "events")
    return e.where(F.col("event_type").isin("view", "click") & F.col("props").like("%k%") & F.col("value").isNotNull() & ~F.isnan("value")).groupBy("event_type").agg(F.count("*").alias("n"))


@query("quantile_by_brand", f"WITH d AS (SELECT p_brand, {_sc('l_extendedprice')} AS value FROM lineitem JOIN part ON p_partkey = l_partkey), x AS (SELECT p_brand, value, sum(count(*)) OVER (PARTITION BY p_brand ORDER BY value) AS le, sum(count(*)) OVER (PARTITION BY p_brand) AS n FROM d GROUP BY 1, 2) SELECT p_brand, min(value) FILTER (2 * le >= n) AS median FROM x GROUP BY 1")
def quantile_by_brand(spark, sf):
    part = tables.read(spark, sf, "part").select("p_partkey", "p_brand")
    line = tables.read(spark, sf, "lineitem").select("l_partkey", _cents("l_extendedprice").alias("value"))
    from .sources.scratch import side

    joined = line.join(side(part, part.count(), 40), line["l_partkey"] == part["p_partkey"])
    return ops.grouped_quantile(joined, ["p_brand"], 1, 2, name="median")


@query("quantile_by_priority", f"WITH d AS (SELECT o_orderpriority, {_sc('l_extendedprice')} AS value FROM lineitem JOIN orders ON o_orderkey = l_orderkey), x AS (SELECT o_orderpriority, value, sum(count(*)) OVER (PARTITION BY o_orderpriority ORDER BY value) AS le, sum(count(*)) OVER (PARTITION BY o_orderpriority) AS n FROM d GROUP BY 1, 2) SELECT o_orderpriority, min(value) FILTER (100 * le >= 95 * n) AS p95 FROM x GROUP BY 1")
def quantile_by_priority(spark, sf):
    orders = tables.read(spark, sf, "orders").select("o_orderkey", "o_orderpriority")
    line = tables.read(spark, sf, "lineitem").select("l_orderkey", _cents("l_extendedprice").alias("value"))
    return ops.grouped_quantile(line.join(orders.hint("merge"), line["l_orderkey"] == orders["o_orderkey"]), ["o_orderpriority"], 95, 100, name="p95")


def _order_cut(spark, sf, phi: str):
    from decimal import Decimal

    from .operators.exact import exact_quantiles

    return exact_quantiles(tables.frame(spark, sf, "orders"), [Decimal(phi)]).select(F.col("value").alias("cut"))


_CUT = "(SELECT min(v) FROM (SELECT {v} AS v, sum(count(*)) OVER (ORDER BY {v}) AS le FROM orders GROUP BY 1) WHERE le >= ceil({phi} * (SELECT count(*) FROM orders)))"


@query("customers_above_p99", f"SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders WHERE {_sc('o_totalprice')} > {_CUT.format(v=_sc('o_totalprice'), phi='0.99')})")
def customers_above_p99(spark, sf):
    o = tables.read(spark, sf, "orders").select("o_custkey", _cents("o_totalprice").alias("v")).crossJoin(F.broadcast(_order_cut(spark, sf, "0.99"))).where("v > cut")
    return tables.read(spark, sf, "customer").select("c_custkey").join(o, F.col("c_custkey") == F.col("o_custkey"), "left_semi")


@query("customers_never_above_p95", f"SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders WHERE {_sc('o_totalprice')} > {_CUT.format(v=_sc('o_totalprice'), phi='0.95')})")
def customers_never_above_p95(spark, sf):
    o = tables.read(spark, sf, "orders").select("o_custkey", _cents("o_totalprice").alias("v")).crossJoin(F.broadcast(_order_cut(spark, sf, "0.95"))).where("v > cut")
    return tables.read(spark, sf, "customer").select("c_custkey").join(o, F.col("c_custkey") == F.col("o_custkey"), "left_anti")


_CUTS = (500_000, 1_000_000, 2_500_000, 5_000_000, 7_500_000, 9_000_000)


@query("values_to_cells", f"WITH d AS ({LINE}) SELECT CAST((SELECT count(*) FROM (VALUES {', '.join(f'({c})' for c in _CUTS)}) t(c) WHERE c < value) AS INTEGER) AS cell, count(*) AS n FROM d GROUP BY 1")
def values_to_cells(spark, sf):
    return ops.to_cells(tables.frame(spark, sf, "lineitem"), list(_CUTS)).groupBy("cell").agg(F.count("*").alias("n"))


@query("as_of_ranks", f"WITH d AS ({EVENTS}), l AS (SELECT value, CAST(sum(count(*)) OVER (ORDER BY value) AS BIGINT) AS l FROM d GROUP BY 1) SELECT CAST(r AS BIGINT) AS r, (SELECT min(value) FROM l WHERE l.l >= t.r) AS value FROM range(1, 1000, 50) t(r)")
def as_of_ranks(spark, sf):
    counts = ops.run_lengths(tables.frame(spark, sf, "events"))
    bounds = ops.running_total(counts, name="l").select("value", "l")
    return ops.first_at_least(spark.range(1, 1000, 50).select(F.col("id").alias("r")), bounds)


@query("events_in_steps", f"WITH d AS ({EVENTS}), s AS (SELECT CAST(x AS BIGINT) AS step, DATE '2024-01-01' + CAST(x AS INTEGER) AS day FROM range(30) t(x)) SELECT CAST(s.day AS VARCHAR) AS day, count(d.value) AS n FROM s LEFT JOIN d ON d.step = s.step GROUP BY 1")
def events_in_steps(spark, sf):
    steps = spark.range(30).select(F.col("id").alias("step"), F.date_add(F.lit("2024-01-01").cast("date"), F.col("id").cast("int")).cast("string").alias("day"))
    return steps.join(tables.frame(spark, sf, "events"), "step", "left").groupBy("day").agg(F.count("value").alias("n"))


@query("histogram_live_vs_history", f"WITH d AS ({EVENTS}) SELECT value // 1000 AS cell, count(*) FILTER (step = 29) AS live, count(*) FILTER (step < 29) AS history FROM d GROUP BY 1")
def histogram_live_vs_history(spark, sf):
    d = tables.frame(spark, sf, "events").withColumn("cell", F.expr("value div 1000"))
    live = d.where("step = 29").groupBy("cell").agg(F.count("*").alias("live"))
    past = d.where("step < 29").groupBy("cell").agg(F.count("*").alias("history"))
    return live.join(past, "cell", "full_outer").select("cell", F.coalesce("live", F.lit(0)).alias("live"), F.coalesce("history", F.lit(0)).alias("history"))


@query("cell_counts", f"WITH d AS ({LINE}) SELECT value // 100000 AS cell, count(*) AS n, min(value) AS vmin, max(value) AS vmax FROM d GROUP BY 1")
def cell_counts(spark, sf):
    return tables.frame(spark, sf, "lineitem").groupBy(F.expr("value div 100000").alias("cell")).agg(F.count("*").alias("n"), F.min("value").alias("vmin"), F.max("value").alias("vmax"))


@query("distinct_profile", f"WITH d AS ({LINE}) SELECT count(*) AS n, count(DISTINCT value) AS values, count(DISTINCT step) AS steps, count(*) FILTER (value % 2 = 0) AS even FROM d")
def distinct_profile(spark, sf):
    return tables.frame(spark, sf, "lineitem").agg(F.count("*").alias("n"), F.count_distinct("value").alias("values"), F.count_distinct("step").alias("steps"), F.count_if(F.col("value") % 2 == 0).alias("even"))


@query("run_lengths", "SELECT CAST(l_quantity AS BIGINT) AS value, count(*) AS mult FROM lineitem GROUP BY 1")
def run_lengths(spark, sf):
    return ops.run_lengths(tables.frame(spark, sf, "dups"))


@query("string_extremes", "SELECT c_mktsegment, min(c_name) AS first, max(c_name) AS last FROM customer GROUP BY 1")
def string_extremes(spark, sf):
    return tables.read(spark, sf, "customer").groupBy("c_mktsegment").agg(F.min("c_name").alias("first"), F.max("c_name").alias("last"))


@query("rollup_median", f"WITH d AS (SELECT l_returnflag, l_linestatus, {_sc('l_extendedprice')} AS v FROM lineitem), e AS (SELECT 0 AS g, l_returnflag AS a, l_linestatus AS b, v FROM d UNION ALL SELECT 1, l_returnflag, NULL, v FROM d UNION ALL SELECT 3, NULL, NULL, v FROM d), x AS (SELECT g, a, b, v, sum(count(*)) OVER (PARTITION BY g, a, b ORDER BY v) AS le, sum(count(*)) OVER (PARTITION BY g, a, b) AS n FROM e GROUP BY 1, 2, 3, 4) SELECT a AS l_returnflag, b AS l_linestatus, CAST(g AS BIGINT) AS level, min(v) FILTER (2 * le >= n) AS median FROM x GROUP BY 1, 2, 3")
def rollup_median(spark, sf):
    """Exact medians at every level of a rollup: the rows are expanded over the grouping sets, then counted by value."""
    d = tables.read(spark, sf, "lineitem").select("l_returnflag", "l_linestatus", _cents("l_extendedprice").alias("value"))
    sets = F.explode(F.array(F.struct(F.lit(0).alias("g"), F.col("l_returnflag").alias("a"), F.col("l_linestatus").alias("b")), F.struct(F.lit(1).alias("g"), F.col("l_returnflag").alias("a"), F.lit(None).cast("string").alias("b")), F.struct(F.lit(3).alias("g"), F.lit(None).cast("string").alias("a"), F.lit(None).cast("string").alias("b"))))
    e = d.select(sets.alias("s"), "value").select("s.*", "value")
    return ops.grouped_quantile(e, ["g", "a", "b"], 1, 2, name="median").select(F.col("a").alias("l_returnflag"), F.col("b").alias("l_linestatus"), F.col("g").cast("bigint").alias("level"), "median")


@query("cube_counts", "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
def cube_counts(spark, sf):
    return tables.read(spark, sf, "lineitem").cube("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))


@query("grouping_sets_counts", "SELECT event_type, CAST(ts AS DATE)::VARCHAR AS day, count(*) AS n FROM events GROUP BY GROUPING SETS ((event_type), (day), ())")
def grouping_sets_counts(spark, sf):
    e = tables.read(spark, sf, "events").select("event_type", F.to_date("ts").cast("string").alias("day"))
    return e.groupingSets([[F.col("event_type")], [F.col("day")], []], F.col("event_type"), F.col("day")).agg(F.count("*").alias("n"))


@query("window_rank_family", "SELECT c_custkey, row_number() OVER w AS rn, rank() OVER w AS rk, dense_rank() OVER w AS dr, CAST(round(percent_rank() OVER w * 1000000) AS BIGINT) AS pr, CAST(round(cume_dist() OVER w * 1000000) AS BIGINT) AS cd, CAST(ntile(4) OVER w AS INTEGER) AS nt FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey)")
def window_rank_family(spark, sf):
    w = W.partitionBy("c_nationkey").orderBy("c_acctbal", "c_custkey")
    million = lambda c: F.round(c * 1_000_000).cast("bigint")
    return tables.read(spark, sf, "customer").select("c_custkey", F.row_number().over(w).cast("bigint").alias("rn"), F.rank().over(w).cast("bigint").alias("rk"), F.dense_rank().over(w).cast("bigint").alias("dr"), million(F.percent_rank().over(w)).alias("pr"), million(F.cume_dist().over(w)).alias("cd"), F.ntile(4).over(w).alias("nt"))


@query("step_deltas", f"WITH d AS ({EVENTS}), c AS (SELECT step, count(*) AS n FROM d GROUP BY 1) SELECT step, n, n - lag(n) OVER (ORDER BY step) AS delta, lead(n) OVER (ORDER BY step) AS next, first_value(n) OVER (ORDER BY step) AS first, nth_value(n, 2) OVER (ORDER BY step ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS second FROM c")
def step_deltas(spark, sf):
    c = tables.frame(spark, sf, "events").groupBy("step").agg(F.count("*").alias("n"))
    w = W.orderBy("step")  # one row a step
    whole = w.rowsBetween(W.unboundedPreceding, W.unboundedFollowing)
    return c.select("step", "n", (F.col("n") - F.lag("n").over(w)).alias("delta"), F.lead("n").over(w).alias("next"), F.first("n").over(w).alias("first"), F.nth_value("n", 2).over(whole).alias("second"))


@query("running_quantile_rows", f"SELECT event_id, list_sort(list({_sc('value')}) OVER w)[(len(list(value) OVER w) + 1) // 2] AS median FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 8 PRECEDING AND CURRENT ROW)")
def running_quantile_rows(spark, sf):
    """Median of a user's latest nine events."""
    w = W.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-8, 0)
    e = tables.read(spark, sf, "events").select("event_id", F.array_sort(F.collect_list(_cents("value")).over(w)).alias("a"))
    return e.select("event_id", F.element_at("a", F.expr("cast((size(a) + 1) div 2 as int)")).alias("median"))


@query("topk_extremes", f"WITH d AS ({LINE}) (SELECT 'high' AS side, step, value FROM d ORDER BY value DESC, step LIMIT 10) UNION ALL (SELECT 'low', step, value FROM d ORDER BY value, step LIMIT 10)")
def topk_extremes(spark, sf):
    d = tables.frame(spark, sf, "lineitem")
    high = d.orderBy(F.desc("value"), "step").limit(10).select(F.lit("high").alias("side"), "step", "value")
    return high.unionByName(d.orderBy("value", "step").limit(10).select(F.lit("low").alias("side"), "step", "value"))


@query("setops_live_history", "WITH d AS (SELECT CAST(l_quantity AS BIGINT) AS value, floor(date_diff('day', DATE '1995-01-01', CAST(l_shipdate AS DATE)) * 101 / 2500.0) AS step FROM lineitem), l AS (SELECT value FROM d WHERE step = 100), h AS (SELECT value FROM d WHERE step < 100) SELECT 'both' AS kind, count(*) AS n FROM (SELECT * FROM l INTERSECT SELECT * FROM h) UNION ALL SELECT 'both_all', count(*) FROM (SELECT * FROM l INTERSECT ALL SELECT * FROM h) UNION ALL SELECT 'only', count(*) FROM (SELECT * FROM l EXCEPT SELECT * FROM h) UNION ALL SELECT 'only_all', count(*) FROM (SELECT * FROM l EXCEPT ALL SELECT * FROM h)")
def setops_live_history(spark, sf):
    d = tables.frame(spark, sf, "dups")
    live, past = d.where("step = 100").select("value"), d.where("step < 100").select("value")
    parts = {"both": live.intersect(past), "both_all": live.intersectAll(past), "only": live.subtract(past), "only_all": live.exceptAll(past)}
    out = None
    for kind, df in parts.items():
        one = df.agg(F.count("*").alias("n")).select(F.lit(kind).alias("kind"), "n")
        out = one if out is None else out.unionByName(one)
    return out


@query("union_all_size", f"WITH d AS ({LINE}) SELECT count(*) AS n, count(*) FILTER (step = 100) AS m FROM d")
def union_all_size(spark, sf):
    d = tables.frame(spark, sf, "lineitem")
    both = d.where("step < 100").select("value", F.lit(0).alias("live")).unionByName(d.where("step = 100").select("value", F.lit(1).alias("live")))
    return both.agg(F.count("*").alias("n"), F.sum("live").alias("m"))


@query("page_size_quantiles", "WITH d AS (SELECT substring(url, 1, 12) AS site, length(html) AS value FROM pages), x AS (SELECT site, value, sum(count(*)) OVER (PARTITION BY site ORDER BY value) AS le, sum(count(*)) OVER (PARTITION BY site) AS n FROM d GROUP BY 1, 2) SELECT upper(site) AS site, CAST(min(value) FILTER (2 * le >= n) AS INTEGER) AS median FROM x GROUP BY 1")
def page_size_quantiles(spark, sf):
    d = tables.read(spark, sf, "pages").select(F.upper(F.substring("url", 1, 12)).alias("site"), F.length("html").alias("value"))
    return ops.grouped_quantile(d, ["site"], 1, 2, name="median")


@query("summary_arrays", f"WITH d AS ({EVENTS}), r AS (SELECT step, value, row_number() OVER (PARTITION BY step ORDER BY value) AS rank, count(*) OVER (PARTITION BY step) AS n FROM d) SELECT step, CAST(i AS INTEGER) AS i, value, CAST(rank AS BIGINT) AS rank FROM r, range(0, 5) t(i) WHERE rank = CASE WHEN i = 0 THEN 1 ELSE (i * n + 3) // 4 END")
def summary_arrays(spark, sf):
    """Per step an array of five picks, then one row a pick."""
    d = tables.frame(spark, sf, "events").groupBy("step").agg(F.array_sort(F.collect_list("value")).alias("a"))
    rank = F.transform(F.sequence(F.lit(0), F.lit(4)), lambda i: F.when(i == 0, F.lit(1)).otherwise(F.ceil(i * F.size("a") / 4).cast("int")))
    e = d.select("step", "a", F.posexplode(rank).alias("i", "rank"))
    return e.select("step", "i", F.element_at("a", F.col("rank")).alias("value"), F.col("rank").cast("bigint").alias("rank"))


@query("quantile_map", f"WITH d AS ({EVENTS}), x AS (SELECT value, sum(count(*)) OVER (ORDER BY value) AS le, sum(count(*)) OVER () AS n FROM d GROUP BY 1) SELECT 'p50' AS name, min(value) FILTER (2 * le >= n) AS value FROM x UNION ALL SELECT 'p99', min(value) FILTER (100 * le >= 99 * n) FROM x")
def quantile_map(spark, sf):
    from decimal import Decimal

    from .operators.exact import exact_quantiles

    q = exact_quantiles(tables.frame(spark, sf, "events"), [Decimal("0.5"), Decimal("0.99")])
    pairs = q.select(F.concat(F.lit("p"), (F.col("phi") * 100).cast("int").cast("string")).alias("k"), "value").agg(F.map_from_entries(F.collect_list(F.struct("k", "value"))).alias("m"))
    return pairs.select(F.explode(F.map_entries("m")).alias("e")).select(F.col("e.key").alias("name"), F.col("e.value").alias("value"))


@query("quantile_of_json_field", "WITH d AS (SELECT event_type, CAST(json_extract_string(props, '$.k') AS BIGINT) AS value FROM events), x AS (SELECT event_type, value, sum(count(*)) OVER (PARTITION BY event_type ORDER BY value) AS le, sum(count(*)) OVER (PARTITION BY event_type) AS n FROM d GROUP BY 1, 2) SELECT event_type, min(value) FILTER (2 * le >= n) AS median FROM x GROUP BY 1")
def quantile_of_json_field(spark, sf):
    d = tables.read(spark, sf, "events").select("event_type", F.get_json_object("props", "$.k").cast("bigint").alias("value"))
    return ops.grouped_quantile(d, ["event_type"], 1, 2, name="median")


@query("tumbling_step_counts", "SELECT strftime(CAST(ts AS DATE), '%Y-%m-%d') AS day, count(*) AS n FROM events GROUP BY 1")
def tumbling_step_counts(spark, sf):
    e = tables.read(spark, sf, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    return ingest.step_counts(e, "1 day").select(F.date_format("start", "yyyy-MM-dd").alias("day"), "n")


@query("sliding_counts", "SELECT strftime(CAST(ts AS DATE) - CAST(k AS INTEGER), '%Y-%m-%d') AS day, count(*) AS n FROM events, range(7) t(k) GROUP BY 1")
def sliding_counts(spark, sf):
    e = tables.read(spark, sf, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    return ingest.step_counts(e, "7 days", "1 day").select(F.date_format("start", "yyyy-MM-dd").alias("day"), "n")


@query("session_sizes", "WITH g AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER w + INTERVAL 6 HOUR THEN 0 ELSE 1 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), s AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g), c AS (SELECT user_id, k, count(*) AS size FROM s GROUP BY 1, 2) SELECT size, count(*) AS sessions FROM c GROUP BY 1")
def session_sizes(spark, sf):
    e = tables.read(spark, sf, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    return ingest.sessions(e).groupBy(F.col("n").alias("size")).agg(F.count("*").alias("sessions"))


@query("sql_quick_median", f"WITH d AS ({EVENTS}), r AS (SELECT value, row_number() OVER (ORDER BY value) AS rank, count(*) OVER () AS n FROM d WHERE step = 29) SELECT min(value) FILTER (rank >= (n + 1) // 2) AS median FROM r")
def sql_quick_median(spark, sf):
    """Exact median of the live step in SQL over registered views."""
    from . import sqlapi, workloads

    w = workloads.warehouse(spark, sf, "events")
    sqlapi.register(w, "latency")
    return spark.sql("SELECT min(value) AS median FROM latency_live WHERE rank >= (SELECT (max(rank) + 1) div 2 FROM latency_live)")
