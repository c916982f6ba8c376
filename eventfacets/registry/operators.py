"""Scans, joins, aggregates, windows, set operations and functions on the given tables.

Where one text serves both engines it is the query and the oracle; else the two texts stand side by side.
"""

from __future__ import annotations

from pyspark.sql import functions as F

from eventfacets.operators import joins
from eventfacets.registry import query
from eventfacets.registry.common import with_
from eventfacets.scratch import shared_path
from eventfacets.sources.events import clicks, clicks_sql, load

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def sql(name: str, spark_text: str, duck_text: str | None = None) -> None:
    def run(spark, d):
        for t in TABLES:
            if t in spark_text:
                load(spark, d, t).createOrReplaceTempView(t)
        return spark.sql(spark_text)

    query(name, duck_text or spark_text)(run)


# -- sources and sinks -------------------------------------------------------------------------------------------------


@query("o_scan_events", "SELECT event_id, user_id FROM events WHERE event_type = 'click' AND user_id < 50")
def _(spark, d):
    """Filter and two columns reach the scan."""
    return load(spark, d, "events").where("event_type = 'click' AND user_id < 50").select("event_id", "user_id")


def _round_trip(fmt: str, **options):
    def run(spark, d):
        path = shared_path(spark, fmt)
        rows = load(spark, d, "nation").select("n_nationkey", "n_name", "n_regionkey")
        rows.write.options(**options).format(fmt).save(path)
        return spark.read.schema(rows.schema).options(**options).format(fmt).load(path)

    return run


for _fmt, _options in (("csv", {"header": "true"}), ("json", {}), ("orc", {}), ("parquet", {"compression": "zstd"})):
    query(f"o_{_fmt}_roundtrip", "SELECT n_nationkey, n_name, n_regionkey FROM nation")(_round_trip(_fmt, **_options))


@query("o_partitioned_sink", "SELECT event_type, count(*) AS n FROM events WHERE event_type IN ('click', 'view') GROUP BY event_type")
def _(spark, d):
    """Written by event type; the filter then prunes folders."""
    path = shared_path(spark, "by-type")
    load(spark, d, "events").select("event_id", "event_type").write.partitionBy("event_type").parquet(path)
    return spark.read.parquet(path).where(F.col("event_type").isin("click", "view")).groupBy("event_type").agg(F.count(F.lit(1)).alias("n"))


@query("o_tick_grid", "SELECT t.tick::BIGINT AS tick, (t.tick * 7200)::BIGINT AS second FROM (SELECT unnest(range(360)) AS tick) t")
def _(spark, d):
    return spark.range(360).select(F.col("id").alias("tick"), (F.col("id") * 7200).alias("second"))


sql("o_values", "SELECT * FROM (VALUES (1, 'a'), (2, 'b'), (3, NULL)) AS t(k, v)")

# -- project and filter ------------------------------------------------------------------------------------------------

sql("o_project_case", "SELECT l_orderkey, l_linenumber, CASE WHEN l_quantity < 10 THEN 'small' WHEN l_quantity < 30 THEN 'middle' ELSE 'large' END AS size FROM lineitem")
sql("o_filter_range", "SELECT o_orderkey, o_custkey FROM orders WHERE o_orderdate BETWEEN DATE '1996-01-01' AND DATE '1996-03-31'")
sql("o_filter_in", "SELECT c_custkey, c_mktsegment FROM customer WHERE c_mktsegment IN (SELECT c_mktsegment FROM customer WHERE c_custkey < 3)")
sql("o_filter_like", "SELECT p_partkey, p_brand FROM part WHERE p_brand LIKE 'Brand#1%' AND p_partkey % 2 = 0")
sql("o_nullsafe", "SELECT l.doc_id, q.quality FROM documents l LEFT JOIN labels q ON l.doc_id = q.doc_id WHERE q.quality <=> 1", "SELECT l.doc_id, q.quality FROM documents l LEFT JOIN labels q ON l.doc_id = q.doc_id WHERE q.quality IS NOT DISTINCT FROM 1")

# -- joins -------------------------------------------------------------------------------------------------------------


@query("o_join_broadcast", "SELECT c_custkey, n_name FROM customer JOIN nation ON c_nationkey = n_nationkey")
def _(spark, d):
    n = load(spark, d, "nation")
    return load(spark, d, "customer").join(F.broadcast(n), F.col("c_nationkey") == F.col("n_nationkey")).select("c_custkey", "n_name")


@query("o_join_sortmerge", "SELECT o_orderkey, count(*) AS n, sum(l_quantity)::BIGINT AS q FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY o_orderkey")
def _(spark, d):
    rows = load(spark, d, "orders").join(load(spark, d, "lineitem").hint("merge"), F.col("o_orderkey") == F.col("l_orderkey"))
    return rows.groupBy("o_orderkey").agg(F.count(F.lit(1)).alias("n"), F.sum("l_quantity").cast("long").alias("q"))


@query("o_join_shuffle_hash", "SELECT o_custkey, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY o_custkey")
def _(spark, d):
    rows = load(spark, d, "orders").join(load(spark, d, "customer").hint("shuffle_hash"), F.col("o_custkey") == F.col("c_custkey"))
    return rows.groupBy("o_custkey").agg(F.count(F.lit(1)).alias("n"))


@query("o_join_salted", "SELECT l_orderkey, l_linenumber, p_brand FROM lineitem JOIN part ON l_partkey = p_partkey")
def _(spark, d):
    li = load(spark, d, "lineitem").select("l_orderkey", "l_linenumber", F.col("l_partkey").alias("k"))
    part = load(spark, d, "part").select(F.col("p_partkey").alias("k"), "p_brand")
    return joins.join_salted(li, part, "k", 8, F.xxhash64("l_orderkey", "l_linenumber")).select("l_orderkey", "l_linenumber", "p_brand")


sql("o_join_cross", "SELECT r_name, n_name FROM region CROSS JOIN nation")
sql("o_join_range_cdf", "SELECT e.event_id, b.name FROM events e JOIN (VALUES (0, 20, 'low'), (20, 60, 'middle'), (60, 1000000, 'high')) AS b(lo, hi, name) ON e.value >= b.lo AND e.value < b.hi")
_INT = "SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase' AND abs(epoch(a.ts) - epoch(b.ts)) <= 1800"


@query("o_join_interval", _INT)
def _(spark, d):
    e = load(spark, d, "events").select("event_id", "user_id", "event_type", F.timestamp_diff("MICROSECOND", F.lit("1970-01-01").cast("timestamp_ntz"), "ts").alias("at"))
    pairs = joins.join_interval(e.where("event_type = 'click'"), e.where("event_type = 'purchase'"), ["user_id"], "at", 1_800_000_000)
    return pairs.select(F.col("l.event_id").alias("a"), F.col("r.event_id").alias("b"))


@query("o_join_asof", """SELECT p.event_id, c.event_id AS before FROM (SELECT * FROM events WHERE event_type = 'purchase') p ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'click') c ON p.user_id = c.user_id AND p.ts >= c.ts""")
def _(spark, d):
    e = load(spark, d, "events")
    p = e.where("event_type = 'purchase'").select("event_id", "user_id", "ts")
    c = e.where("event_type = 'click'").select("user_id", "ts", F.col("event_id").alias("before"))
    return joins.join_asof(p, c.withColumn("event_id", F.col("before")), ["user_id"], "ts", ["before"], "event_id").select("event_id", "before")


sql("o_join_left", "SELECT c_custkey, count(o_orderkey) AS n FROM customer LEFT JOIN orders ON c_custkey = o_custkey GROUP BY c_custkey")
sql("o_join_full", "SELECT s_suppkey, n_name FROM (SELECT * FROM supplier WHERE s_nationkey < 12) s FULL OUTER JOIN nation ON s_nationkey = n_nationkey")
sql("o_join_semi", "SELECT doc_id, lang FROM documents LEFT SEMI JOIN labels ON documents.doc_id = labels.doc_id", "SELECT doc_id, lang FROM documents WHERE doc_id IN (SELECT doc_id FROM labels)")
sql("o_join_anti", "SELECT doc_id, lang FROM documents LEFT ANTI JOIN labels ON documents.doc_id = labels.doc_id", "SELECT doc_id, lang FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels)")
sql("o_join_self", "SELECT a.n_name AS a, b.n_name AS b FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND a.n_nationkey < b.n_nationkey")
sql("o_join_lateral", "SELECT r_name, t.n_name FROM region, LATERAL (SELECT n_name FROM nation WHERE n_regionkey = r_regionkey ORDER BY n_name LIMIT 2) t")

# -- aggregates --------------------------------------------------------------------------------------------------------

sql("o_agg_hash", "SELECT l_returnflag, count(*) AS n, CAST(sum(l_quantity) AS BIGINT) AS q, min(l_partkey) AS lo, max(l_partkey) AS hi FROM lineitem GROUP BY l_returnflag")
sql("o_agg_distinct", "SELECT event_type, count(DISTINCT user_id) AS users FROM events GROUP BY event_type")
sql("o_grouping_sets", "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY GROUPING SETS ((l_returnflag, l_linestatus), (l_returnflag), ())")
sql("o_rollup", "SELECT r_name, n_name, count(*) AS n FROM nation JOIN region ON n_regionkey = r_regionkey JOIN customer ON c_nationkey = n_nationkey GROUP BY ROLLUP (r_name, n_name)")
sql("o_cube", "SELECT o_orderpriority, o_orderstatus, count(*) AS n FROM orders GROUP BY CUBE (o_orderpriority, o_orderstatus)")


@query("o_pivot", "SELECT user_id, count(*) FILTER (WHERE event_type = 'click') AS click, count(*) FILTER (WHERE event_type = 'view') AS view FROM events GROUP BY user_id")
def _(spark, d):
    return load(spark, d, "events").groupBy("user_id").pivot("event_type", ["click", "view"]).count().fillna(0, ["click", "view"])


@query("o_unpivot", "SELECT s_suppkey, 'nation' AS what, s_nationkey AS v FROM supplier UNION ALL SELECT s_suppkey, 'twice', 2 * s_nationkey FROM supplier")
def _(spark, d):
    s = load(spark, d, "supplier").select("s_suppkey", F.col("s_nationkey").alias("nation"), (2 * F.col("s_nationkey")).alias("twice"))
    return s.unpivot("s_suppkey", ["nation", "twice"], "what", "v")


sql("o_agg_stats", "SELECT event_type, round(stddev_samp(value), 6) AS sd, round(corr(value, user_id), 6) AS r, round(regr_slope(value, user_id), 8) AS slope, round(percentile(value, 0.5), 6) AS med FROM events GROUP BY event_type",
    "SELECT event_type, round(stddev_samp(value), 6) AS sd, round(corr(value, user_id), 6) AS r, round(regr_slope(value, user_id), 8) AS slope, round(quantile_cont(value, 0.5), 6) AS med FROM events GROUP BY event_type")
sql("o_agg_collect", "SELECT n_regionkey, array_join(array_sort(collect_list(n_name)), ',') AS names, max_by(n_name, n_nationkey) AS last_name FROM nation GROUP BY n_regionkey",
    "SELECT n_regionkey, array_to_string(list_sort(list(n_name)), ',') AS names, max_by(n_name, n_nationkey) AS last_name FROM nation GROUP BY n_regionkey")
sql("o_agg_filter", "SELECT user_id, count(*) FILTER (WHERE event_type = 'click') AS clicks, bool_or(event_type = 'purchase') AS buys FROM events GROUP BY user_id")
sql("o_having", "SELECT o_custkey, count(*) AS n FROM orders GROUP BY o_custkey HAVING count(*) > 12")


@query("o_sketch_distinct")
def _(spark, d):
    """Sizes by sketches that merge across partitions; within a few percent of the exact ones."""
    return load(spark, d, "events").groupBy("event_type").agg(F.hll_sketch_estimate(F.hll_sketch_agg("user_id")).alias("users"), F.approx_count_distinct("user_id").alias("approx"))


# -- windows -----------------------------------------------------------------------------------------------------------

_W = "(PARTITION BY user_id ORDER BY event_id)"
sql("o_win_rank", "SELECT event_id, row_number() OVER (PARTITION BY event_type ORDER BY user_id, event_id) AS rn, rank() OVER (PARTITION BY event_type ORDER BY user_id) AS rk, dense_rank() OVER (PARTITION BY event_type ORDER BY user_id) AS dr FROM events")
sql("o_win_ntile", f"SELECT event_id, CAST(ntile(4) OVER {_W} AS BIGINT) AS q FROM events")
sql("o_win_cume", f"SELECT event_id, round(cume_dist() OVER {_W}, 9) AS cd, round(percent_rank() OVER {_W}, 9) AS pr FROM events")
sql("o_win_lag", f"SELECT event_id, lag(event_id, 1) OVER {_W} AS prev, lead(event_id, 2) OVER {_W} AS nxt, first_value(event_id) OVER {_W} AS fst FROM events")
sql("o_win_rows", "SELECT event_id, count(*) OVER w AS n, min(event_id) OVER w AS lo FROM events WINDOW w AS (PARTITION BY user_id ORDER BY event_id ROWS BETWEEN 3 PRECEDING AND 1 FOLLOWING)")
sql("o_win_range", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY event_id RANGE BETWEEN 500 PRECEDING AND CURRENT ROW) AS n FROM events")
sql("o_win_running", f"SELECT event_id, sum(event_id) OVER {_W} AS s FROM events", f"SELECT event_id, (sum(event_id) OVER {_W})::BIGINT AS s FROM events")

# -- order, sets, subqueries -------------------------------------------------------------------------------------------

sql("o_topk", "SELECT o_orderkey, o_orderdate FROM orders ORDER BY o_orderdate DESC, o_orderkey LIMIT 25")
sql("o_topk_group", "SELECT user_id, event_id FROM (SELECT user_id, event_id, row_number() OVER (PARTITION BY user_id ORDER BY event_id DESC) AS rn FROM events) t WHERE rn <= 3")
sql("o_offset", "SELECT n_name FROM nation ORDER BY n_name LIMIT 5 OFFSET 10")
sql("o_union", "SELECT user_id FROM events WHERE event_id < 50 UNION SELECT user_id FROM events WHERE event_id BETWEEN 30 AND 90")
sql("o_union_all", "SELECT user_id FROM events WHERE event_id < 50 UNION ALL SELECT user_id FROM events WHERE event_id BETWEEN 30 AND 90")
for _op in ("INTERSECT", "INTERSECT ALL", "EXCEPT", "EXCEPT ALL"):
    sql(f"o_{_op.lower().replace(' ', '_')}", f"SELECT user_id FROM events WHERE event_id % 3 = 0 {_op} SELECT user_id FROM events WHERE event_id % 7 = 0")
sql("o_scalar_subq", "SELECT c_custkey FROM customer WHERE c_acctbal > (SELECT avg(c_acctbal) FROM customer)")
sql("o_exists", "SELECT c_custkey FROM customer c WHERE EXISTS (SELECT 1 FROM orders o WHERE o.o_custkey = c.c_custkey AND o.o_orderpriority = '1-URGENT')")
sql("o_correlated", "SELECT s_suppkey, (SELECT n_name FROM nation WHERE n_nationkey = s_nationkey) AS nation FROM supplier")
sql("o_recursive", "WITH RECURSIVE t(n, f) AS (SELECT CAST(1 AS BIGINT), CAST(1 AS BIGINT) UNION ALL SELECT n + 1, (f * 31 + n) % 1000003 FROM t WHERE n < 60) SELECT n, f FROM t")
sql("o_cte", "WITH a AS (SELECT user_id, count(*) AS n FROM events GROUP BY user_id), b AS (SELECT max(n) AS m FROM a) SELECT user_id, n FROM a, b WHERE 2 * n > m")

# -- functions ---------------------------------------------------------------------------------------------------------

sql("o_str_url_host", "SELECT page_id, regexp_extract(url, '^[a-z]+://([^/:?#]+)', 1) AS host FROM pages")
sql("o_str_misc", "SELECT n_nationkey, lower(n_name) AS l, upper(substring(n_name, 1, 3)) AS u, length(n_name) AS n, concat_ws('-', n_name, CAST(n_regionkey AS STRING)) AS c, replace(n_name, 'A', '*') AS r FROM nation",
    "SELECT n_nationkey, lower(n_name) AS l, upper(substring(n_name, 1, 3)) AS u, length(n_name)::INTEGER AS n, concat_ws('-', n_name, n_regionkey::VARCHAR) AS c, replace(n_name, 'A', '*') AS r FROM nation")
sql("o_md5_uniform", "SELECT event_id, CAST(conv(substring(md5(concat_ws('|', '42', event_id, 'x')), 1, 12), 16, 10) AS BIGINT) AS bits FROM events",
    "SELECT event_id, ('0x' || substr(md5(concat_ws('|', '42', event_id, 'x')), 1, 12))::BIGINT AS bits FROM events")
sql("o_date_parts", "SELECT event_id, hour(ts) AS h, weekday(ts) + 1 AS dow, day(ts) AS d, month(ts) AS m FROM events",
    "SELECT event_id, hour(ts)::INTEGER AS h, isodow(ts)::INTEGER AS dow, day(ts)::INTEGER AS d, month(ts)::INTEGER AS m FROM events")
sql("o_date_trunc", "SELECT date_format(date_trunc('DAY', ts), 'yyyy-MM-dd') AS day, count(*) AS n FROM events GROUP BY 1", "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d') AS day, count(*) AS n FROM events GROUP BY 1")
sql("o_date_diff", "SELECT o_orderkey, datediff(DATE '2001-01-01', o_orderdate) AS days, date_format(date_add(o_orderdate, 10), 'yyyy-MM-dd') AS later FROM orders",
    "SELECT o_orderkey, datediff('day', o_orderdate::DATE, DATE '2001-01-01')::INTEGER AS days, strftime(o_orderdate::DATE + 10, '%Y-%m-%d') AS later FROM orders")
sql("o_math", "SELECT event_id, round(ln(1 + value * value), 6) AS l, round(sqrt(abs(value)), 6) AS s, round(exp(-abs(value) / 100), 6) AS e, floor(value) AS f, greatest(value, 10) AS g, round(value / nullif(user_id % 3, 0), 6) AS q FROM events",
    "SELECT event_id, round(ln(1 + value * value), 6) AS l, round(sqrt(abs(value)), 6) AS s, round(exp(-abs(value) / 100), 6) AS e, floor(value)::BIGINT AS f, greatest(value, 10) AS g, round(value / nullif(user_id % 3, 0), 6) AS q FROM events")
sql("o_arr_dot", "SELECT vec_id, round(aggregate(transform(embedding, x -> cast(x AS double) * x), 0D, (a, x) -> a + x), 4) AS norm2 FROM embeddings",
    "SELECT vec_id, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE)), 4) AS norm2 FROM embeddings")
sql("o_arr_explode", "SELECT vec_id, pos, round(x, 5) AS x FROM embeddings LATERAL VIEW posexplode(slice(embedding, 1, 4)) t AS pos, x", "SELECT vec_id, pos, round(x, 5) AS x FROM (SELECT vec_id, unnest(range(0, 4))::INTEGER AS pos, unnest(embedding[1:4]) AS x FROM embeddings)")
sql("o_arr_seq", "SELECT n_nationkey, explode(sequence(0, n_regionkey)) AS i FROM nation", "SELECT n_nationkey, unnest(range(0, n_regionkey + 1)) AS i FROM nation")
sql("o_map_counts", "SELECT user_id, e.key AS event_type, e.value AS n FROM (SELECT user_id, map_from_entries(collect_list(struct(event_type, n))) AS m FROM (SELECT user_id, event_type, count(*) AS n FROM events GROUP BY ALL) GROUP BY user_id) LATERAL VIEW explode(map_entries(m)) t AS e",
    "SELECT user_id, event_type, count(*) AS n FROM events GROUP BY ALL")
sql("o_json_extract", "SELECT event_id, CAST(get_json_object(props, '$.k') AS BIGINT) AS k, from_json(props, 'k BIGINT').k AS k2 FROM events", "SELECT event_id, json_extract_string(props, '$.k')::BIGINT AS k, json_extract_string(props, '$.k')::BIGINT AS k2 FROM events")


@query("o_sample_hash", "SELECT event_id FROM events WHERE ('0x' || substr(md5(concat_ws('|', '42', event_id, 'sample')), 1, 12))::BIGINT / 281474976710656::DOUBLE < 0.1::DOUBLE")
def _(spark, d):
    return joins.sample_hash(load(spark, d, "events"), F.col("event_id"), 0.1).select("event_id")


@query("o_explode_counts", with_(clicks_sql(), "c AS (SELECT object, actor, count(*) AS x FROM clicks GROUP BY ALL)", then="SELECT object, actor, unnest(range(1, x + 1)) AS copy FROM c"))
def _(spark, d):
    cells = clicks(spark, d).groupBy("object", "actor").agg(F.count(F.lit(1)).alias("x"))
    return cells.select("object", "actor", F.explode(F.sequence(F.lit(1).cast("long"), F.col("x"))).alias("copy"))


# -- windows over time, as batches -------------------------------------------------------------------------------------


@query("s_tumbling", "SELECT event_type, strftime(time_bucket(INTERVAL 6 HOURS, ts), '%Y-%m-%d %H') AS start, count(*) AS n FROM events GROUP BY ALL")
def _(spark, d):
    w = load(spark, d, "events").groupBy("event_type", F.window("ts", "6 hours")).agg(F.count(F.lit(1)).alias("n"))
    return w.select("event_type", F.date_format("window.start", "yyyy-MM-dd HH").alias("start"), "n")


@query("s_sliding", "SELECT strftime(time_bucket(INTERVAL 6 HOURS, ts) - (k * INTERVAL 6 HOURS), '%Y-%m-%d %H') AS start, count(*) AS n FROM events, (SELECT unnest(range(0, 4)) AS k) GROUP BY ALL")
def _(spark, d):
    return load(spark, d, "events").groupBy(F.window("ts", "24 hours", "6 hours")).agg(F.count(F.lit(1)).alias("n")).select(F.date_format("window.start", "yyyy-MM-dd HH").alias("start"), "n")


_SESSION = """WITH g AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 8 HOURS THEN 0 ELSE 1 END AS fresh FROM events),
s AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g) SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n FROM s GROUP BY user_id, k"""


@query("o_session", _SESSION)
@query("s_session", _SESSION)
def _(spark, d):
    rows = load(spark, d, "events").groupBy("user_id", F.session_window("ts", "8 hours")).agg(F.count(F.lit(1)).alias("n"), F.min("ts").alias("first"))
    return rows.select("user_id", F.date_format("first", "yyyy-MM-dd HH:mm:ss").alias("start"), "n")
