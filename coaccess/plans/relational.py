"""The relational operators around the methods: one query each, as SQL or DataFrame, with DuckDB text.

Where both engines read the same text, one string serves both.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from coaccess.operators import uda
from coaccess.session import load

QUERIES: dict = {}
ORACLES: dict[str, str] = {}
TABLES = "region nation customer supplier part orders lineitem events documents embeddings".split()


def sql(name: str, tables: str, text: str, duck: str | None = None) -> None:
    """Register one SQL text over ``tables``; ``duck`` where DuckDB spells it otherwise."""

    def run(spark: SparkSession, sf: str) -> DataFrame:
        return spark.sql(text, **{t: load(spark, sf, t) for t in tables.split()})

    body = duck or text
    for t in tables.split():
        body = body.replace("{" + t + "}", t)
    QUERIES[name], ORACLES[name] = run, body


def frame(name: str, duck: str):
    def keep(f):
        QUERIES[name], ORACLES[name] = f, duck
        return f

    return keep


sql("rel_scan_filter_project", "lineitem", "SELECT l_orderkey, l_linenumber, round(l_extendedprice * (1 - l_discount), 4) AS price FROM {lineitem} WHERE l_shipdate >= TIMESTAMP '1996-01-01 00:00:00' AND l_shipdate < TIMESTAMP '1997-01-01 00:00:00'")
_JOIN = "SELECT p_brand, count(*) AS n, CAST(sum(l_quantity) AS DOUBLE) AS q FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY p_brand"
for _name, _hint in (("rel_broadcast_join", "broadcast"), ("rel_merge_join", "merge"), ("rel_shuffle_hash_join", "shuffle_hash")):

    def _join(spark, sf, hint=_hint):
        rows = load(spark, sf, "lineitem").join(load(spark, sf, "part").hint(hint), F.col("l_partkey") == F.col("p_partkey"))
        return rows.groupBy("p_brand").agg(F.count(F.lit(1)).alias("n"), F.sum("l_quantity").alias("q"))

    frame(_name, _JOIN)(_join)

sql("rel_left_join_defaults", "customer orders", "SELECT c_custkey, coalesce(n, 0) AS n FROM {customer} LEFT JOIN (SELECT o_custkey, count(*) AS n FROM {orders} GROUP BY o_custkey) AS o ON c_custkey = o_custkey")
sql("rel_full_outer_delta_merge", "part lineitem", "SELECT coalesce(a.k, b.k) AS k, coalesce(a.w, 0) + coalesce(b.w, 0) AS w FROM (SELECT p_partkey AS k, p_size AS w FROM {part} WHERE p_size > 10) AS a FULL JOIN (SELECT l_partkey AS k, count(*) AS w FROM {lineitem} WHERE l_returnflag = 'R' GROUP BY l_partkey) AS b ON a.k = b.k")
sql("rel_semi_prune", "lineitem", "SELECT l_partkey, count(*) AS n FROM {lineitem} WHERE l_partkey IN (SELECT l_partkey FROM (SELECT l_partkey, count(*) AS c FROM {lineitem} GROUP BY l_partkey ORDER BY c DESC, l_partkey LIMIT 50) AS t) GROUP BY l_partkey")
sql("rel_anti_unseen", "part lineitem", "SELECT p_partkey FROM {part} WHERE NOT EXISTS (SELECT 1 FROM {lineitem} WHERE l_partkey = p_partkey AND l_returnflag = 'N')")
sql("rel_self_pair_join", "lineitem", "SELECT a.l_partkey AS p_i, b.l_partkey AS p_j, count(*) AS n FROM {lineitem} AS a JOIN {lineitem} AS b ON a.l_orderkey = b.l_orderkey AND a.l_partkey < b.l_partkey GROUP BY 1, 2 HAVING count(*) > 1")
sql("rel_range_page_join", "part lineitem", "SELECT g.page, count(*) AS n FROM {lineitem} JOIN (SELECT p_partkey // 64 AS page, min(p_partkey) AS lo, max(p_partkey) AS hi FROM {part} GROUP BY 1) AS g ON l_partkey BETWEEN g.lo AND g.hi AND g.page = l_partkey // 64 GROUP BY g.page".replace("//", "DIV"), "SELECT g.page, count(*) AS n FROM {lineitem} JOIN (SELECT p_partkey // 64 AS page, min(p_partkey) AS lo, max(p_partkey) AS hi FROM {part} GROUP BY 1) AS g ON l_partkey BETWEEN g.lo AND g.hi AND g.page = l_partkey // 64 GROUP BY g.page")


@frame("rel_asof_version", """WITH v AS (SELECT user_id, ts AS vts, event_id AS version FROM events WHERE event_type = 'signup')
 SELECT e.event_id, coalesce(max_by(v.version, (v.vts, v.version)), -1) AS version FROM events AS e LEFT JOIN v ON e.user_id = v.user_id AND v.vts <= e.ts WHERE e.event_type = 'purchase' GROUP BY e.event_id""")
def asof_version(spark, sf):
    """Latest version of the same user not after an event: one sort by user and time, no join of all pairs."""
    events = load(spark, sf, "events").where(F.col("event_type").isin("signup", "purchase"))
    marked = events.withColumn("v", F.when(F.col("event_type") == "signup", F.col("event_id")))
    order = Window.partitionBy("user_id").orderBy("ts", F.col("v").isNull(), "event_id").rowsBetween(Window.unboundedPreceding, 0)
    return marked.withColumn("version", F.last("v", ignorenulls=True).over(order)).where("event_type = 'purchase'").select("event_id", F.coalesce("version", F.lit(-1)).alias("version"))


sql("rel_previous_event", "events", "SELECT event_id, coalesce(lag(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id), -1) AS before FROM {events}")


@frame("rel_interval_join", """SELECT p.event_id AS purchase, count(*) AS n FROM events AS p JOIN events AS e ON p.user_id = e.user_id AND e.ts BETWEEN p.ts - INTERVAL 10 MINUTE AND p.ts + INTERVAL 10 MINUTE
 WHERE p.event_type = 'purchase' AND e.event_id <> p.event_id GROUP BY 1""")
def interval_join(spark, sf):
    """Events within ten minutes of a purchase: hash-joined on user and ten-minute bucket, so only neighbours meet."""
    events = load(spark, sf, "events").withColumn("t", F.unix_micros(F.col("ts").cast("timestamp")))
    width = 600_000_000
    bucket = F.floor(F.col("t") / width)
    near = events.select("user_id", F.col("event_id").alias("other"), F.col("t").alias("u"), F.explode(F.array(bucket - 1, bucket, bucket + 1)).alias("b"))
    bought = events.where("event_type = 'purchase'").select("user_id", "event_id", "t", bucket.alias("b"))
    rows = bought.join(near, ["user_id", "b"]).where((F.abs(F.col("u") - F.col("t")) <= width) & (F.col("other") != F.col("event_id")))
    return rows.groupBy(F.col("event_id").alias("purchase")).agg(F.count(F.lit(1)).alias("n"))


sql("rel_cross_small", "nation region", "SELECT n_name, r_name, CASE WHEN n_regionkey = r_regionkey THEN 1 ELSE 0 END AS own FROM {nation} CROSS JOIN {region}")
sql("rel_group_having", "lineitem", "SELECT l_partkey, count(*) AS n FROM {lineitem} GROUP BY l_partkey HAVING count(*) > 25")
sql("rel_distinct_agg", "lineitem", "SELECT l_returnflag, count(DISTINCT l_suppkey) AS s, count(DISTINCT l_partkey) AS p FROM {lineitem} GROUP BY l_returnflag")
sql("rel_conditional_agg", "orders", "SELECT o_orderpriority, count(*) FILTER (WHERE o_orderstatus = 'F') AS f, sum(CASE WHEN o_totalprice > 100000 THEN 1 ELSE 0 END) AS big FROM {orders} GROUP BY o_orderpriority", "SELECT o_orderpriority, count(*) FILTER (WHERE o_orderstatus = 'F') AS f, CAST(sum(CASE WHEN o_totalprice > 100000 THEN 1 ELSE 0 END) AS BIGINT) AS big FROM orders GROUP BY o_orderpriority")
for _name, _how in (("rel_grouping_sets", "GROUPING SETS ((l_returnflag), (l_linestatus), ())"), ("rel_rollup", "ROLLUP (l_returnflag, l_linestatus)"), ("rel_cube", "CUBE (l_returnflag, l_linestatus)")):
    sql(_name, "lineitem", f"SELECT l_returnflag, l_linestatus, CAST(grouping(l_returnflag) AS INT) AS g, count(*) AS n, sum(l_quantity) AS q FROM {{lineitem}} GROUP BY {_how}")
sql("rel_percentile", "orders", "SELECT o_orderpriority, round(percentile(o_totalprice, 0.9), 4) AS p90 FROM {orders} GROUP BY o_orderpriority", "SELECT o_orderpriority, round(quantile_cont(o_totalprice, 0.9), 4) AS p90 FROM orders GROUP BY o_orderpriority")
sql("rel_min_by", "orders", "SELECT o_custkey, min_by(o_orderkey, struct(o_totalprice, o_orderkey)) AS cheapest, max_by(o_orderkey, struct(o_totalprice, o_orderkey)) AS dearest FROM {orders} GROUP BY o_custkey", "SELECT o_custkey, min_by(o_orderkey, (o_totalprice, o_orderkey)) AS cheapest, max_by(o_orderkey, (o_totalprice, o_orderkey)) AS dearest FROM orders GROUP BY o_custkey")
sql("rel_regr", "lineitem", "SELECT l_returnflag, round(regr_slope(l_extendedprice, l_quantity), 4) AS slope, round(corr(l_extendedprice, l_quantity), 6) AS r FROM {lineitem} GROUP BY l_returnflag")
sql("rel_rank_functions", "supplier", "SELECT s_suppkey, row_number() OVER w AS rn, rank() OVER w AS rk, dense_rank() OVER w AS dr, ntile(4) OVER w AS q, round(percent_rank() OVER w, 6) AS pr FROM {supplier} WINDOW w AS (PARTITION BY s_nationkey ORDER BY s_acctbal, s_suppkey)", "SELECT s_suppkey, CAST(row_number() OVER w AS INT) AS rn, CAST(rank() OVER w AS INT) AS rk, CAST(dense_rank() OVER w AS INT) AS dr, CAST(ntile(4) OVER w AS INT) AS q, round(percent_rank() OVER w, 6) AS pr FROM supplier WINDOW w AS (PARTITION BY s_nationkey ORDER BY s_acctbal, s_suppkey)")
sql("rel_lag_lead", "orders", "SELECT o_orderkey, coalesce(lag(o_orderkey) OVER w, -1) AS before, coalesce(lead(o_orderkey) OVER w, -1) AS after, first_value(o_orderkey) OVER w AS first_one FROM {orders} WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)")
sql("rel_running_sum", "orders", "SELECT o_orderkey, round(sum(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW), 2) AS total FROM {orders}")
sql("rel_range_frame", "part", "SELECT p_partkey, count(*) OVER (PARTITION BY p_brand ORDER BY p_size RANGE BETWEEN 2 PRECEDING AND 2 FOLLOWING) AS n FROM {part}")
sql("rel_topk_global", "orders", "SELECT o_orderkey, o_totalprice FROM {orders} ORDER BY o_totalprice DESC, o_orderkey LIMIT 20")
sql("rel_topk_per_group", "orders", "SELECT o_custkey, o_orderkey FROM (SELECT o_custkey, o_orderkey, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS r FROM {orders}) AS q WHERE r <= 3")
_TOPS = "SELECT k FROM (SELECT l_partkey AS k, count(*) AS n FROM {{lineitem}} WHERE l_returnflag = '{}' GROUP BY 1 ORDER BY n DESC, k LIMIT 40) AS t_{}"
for _name, _op in (("rel_union_all", "UNION ALL"), ("rel_intersect", "INTERSECT"), ("rel_except", "EXCEPT")):
    sql(_name, "lineitem", f"{_TOPS.format('R', 'r')} {_op} {_TOPS.format('N', 'n')}")
sql("rel_string_tokens", "part", "SELECT p_partkey, size(split(p_name, ' ')) AS words, upper(substring(p_name, 1, 3)) AS head, md5(p_name) AS h FROM {part}", "SELECT p_partkey, CAST(len(string_split(p_name, ' ')) AS INT) AS words, upper(substr(p_name, 1, 3)) AS head, md5(p_name) AS h FROM part")
sql("rel_regexp_html_strip", "pages", "SELECT page_id, md5(regexp_replace(html, '<[^>]*>', ' ')) AS h FROM {pages}", "SELECT page_id, md5(regexp_replace(html, '<[^>]*>', ' ', 'g')) AS h FROM pages")
sql("rel_date_parts", "orders", "SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, day(o_orderdate) AS d, date_trunc('month', o_orderdate) AS first_day FROM {orders}", "SELECT o_orderkey, CAST(year(o_orderdate) AS INT) AS y, CAST(month(o_orderdate) AS INT) AS m, CAST(day(o_orderdate) AS INT) AS d, CAST(date_trunc('month', o_orderdate) AS TIMESTAMP) AS first_day FROM orders")
sql("rel_math", "part", "SELECT p_partkey, round(ln(p_retailprice) + exp(-p_size / 10.0D) + sqrt(p_size), 6) AS x, pmod(-p_size, 7) AS m, greatest(p_size, 25) AS g FROM {part}", "SELECT p_partkey, round(ln(p_retailprice) + exp(-p_size / 10.0::DOUBLE) + sqrt(p_size), 6) AS x, CAST(((-p_size % 7) + 7) % 7 AS INT) AS m, greatest(p_size, 25) AS g FROM part")
sql("rel_array_fns", "embeddings", "SELECT vec_id, size(embedding) AS n, round(aggregate(transform(filter(embedding, x -> x > 0), x -> cast(x AS double)), 0.0D, (a, x) -> a + x), 6) AS pos FROM {embeddings}", "SELECT vec_id, CAST(len(embedding) AS INT) AS n, round(list_sum(list_transform(list_filter(embedding, lambda x: x > 0), lambda x: x::DOUBLE)), 6) AS pos FROM embeddings")
sql("rel_map_fns", "orders", "SELECT o_custkey, size(m) AS statuses, coalesce(element_at(m, 'F'), 0) AS f FROM (SELECT o_custkey, map_from_entries(collect_list(struct(o_orderstatus, n))) AS m FROM (SELECT o_custkey, o_orderstatus, count(*) AS n FROM {orders} GROUP BY 1, 2) AS q GROUP BY o_custkey) AS z", "SELECT o_custkey, CAST(count(DISTINCT o_orderstatus) AS INT) AS statuses, count(*) FILTER (WHERE o_orderstatus = 'F') AS f FROM orders GROUP BY o_custkey")
sql("rel_json_props", "events", "SELECT CAST(get_json_object(props, '$.k') AS BIGINT) AS k, count(*) AS n FROM {events} GROUP BY 1", "SELECT CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, count(*) AS n FROM events GROUP BY 1")
sql("rel_pivot", "events", "SELECT user_id, coalesce(purchase, 0) AS purchase, coalesce(signup, 0) AS signup FROM (SELECT user_id, event_type FROM {events}) PIVOT (count(*) FOR event_type IN ('purchase' AS purchase, 'signup' AS signup))", "SELECT user_id, count(*) FILTER (WHERE event_type = 'purchase') AS purchase, count(*) FILTER (WHERE event_type = 'signup') AS signup FROM events GROUP BY user_id")
sql("rel_unpivot", "supplier", "SELECT s_suppkey, what, v FROM {supplier} UNPIVOT (v FOR what IN (s_acctbal AS acctbal))", "SELECT s_suppkey, 'acctbal' AS what, s_acctbal AS v FROM supplier WHERE s_acctbal IS NOT NULL")
_LINKS = "SELECT 'r' || r_regionkey AS a, 'n' || n_nationkey AS b FROM {region} JOIN {nation} ON r_regionkey = n_regionkey"
sql("rel_recursive_components", "region nation", f"WITH RECURSIVE l AS ({_LINKS}), u AS (SELECT a, b FROM l UNION ALL SELECT b, a FROM l), r AS (SELECT DISTINCT a AS id, a AS c, 0 AS d FROM u UNION ALL SELECT r.id, u.b, r.d + 1 FROM r JOIN u ON r.c = u.a WHERE r.d < 2) SELECT id, min(c) AS component FROM r GROUP BY id")
sql("rel_tumbling", "events", "SELECT window.start AS t, count(*) AS n FROM (SELECT window(ts, '1 hour') AS window FROM {events}) AS q GROUP BY window.start", "SELECT CAST(date_trunc('hour', ts) AS TIMESTAMP) AS t, count(*) AS n FROM events GROUP BY 1")
sql("rel_sliding", "events", "SELECT w.start AS t, count(*) AS n FROM (SELECT window(ts, '2 hours', '1 hour') AS w FROM {events}) AS q GROUP BY w.start", "SELECT CAST(date_trunc('hour', ts) - to_hours(o) AS TIMESTAMP) AS t, count(*) AS n FROM events, (VALUES (0), (1)) AS v(o) GROUP BY 1")


@frame("rel_session", """WITH g AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS s, event_id FROM events),
 n AS (SELECT user_id, ts, sum(s) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS k FROM g)
 SELECT user_id, CAST(min(ts) AS TIMESTAMP) AS t, count(*) AS n FROM n GROUP BY user_id, k""")
def session_windows(spark, sf):
    events = load(spark, sf, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    rows = events.groupBy("user_id", F.session_window("ts", "30 minutes").alias("w")).agg(F.count(F.lit(1)).alias("n"))
    return rows.select("user_id", F.col("w.start").cast("timestamp_ntz").alias("t"), "n")


_EXAMPLES = "SELECT l_orderkey, l_linenumber, l_discount * 10 AS dot, CASE WHEN l_returnflag = 'R' THEN 1.0{} ELSE -1.0{} END AS y FROM {}"


@frame("rel_udf_hinge", f"SELECT round(sum(greatest(0.0, 1.0 - y * dot)), 4) AS hinge FROM ({_EXAMPLES.format('::DOUBLE', '::DOUBLE', 'lineitem')}) AS q")
def udf_hinge(spark, sf):
    uda.register(spark)
    load(spark, sf, "lineitem").createOrReplaceTempView("coaccess_lineitem")
    return spark.sql(f"SELECT round(sum(hinge(dot, y)), 4) AS hinge FROM ({_EXAMPLES.format('D', 'D', 'coaccess_lineitem')}) AS q")


@frame("rel_udaf_loss", f"SELECT y, round(avg(greatest(0.0, 1.0 - y * dot)), 6) AS hinge FROM ({_EXAMPLES.format('::DOUBLE', '::DOUBLE', 'lineitem')}) AS q GROUP BY y")
def udaf_loss(spark, sf):
    uda.register(spark)
    load(spark, sf, "lineitem").createOrReplaceTempView("coaccess_lineitem")
    return spark.sql(f"SELECT y, round(mean_hinge(dot, y), 6) AS hinge FROM ({_EXAMPLES.format('D', 'D', 'coaccess_lineitem')}) AS q GROUP BY y")


@frame("rel_udtf_ngrams", "SELECT g AS gram, count(*) AS n FROM (SELECT w[i] || ' ' || w[i+1] AS g FROM (SELECT w, unnest(range(1, len(w))) AS i FROM (SELECT regexp_extract_all(lower(p_name), '[a-z]+') AS w FROM part) AS a) AS b) AS c GROUP BY g")
def udtf_ngrams(spark, sf):
    uda.register(spark)
    load(spark, sf, "part").createOrReplaceTempView("coaccess_part")
    return spark.sql("SELECT g.gram, count(*) AS n FROM coaccess_part, LATERAL word_grams(p_name, 2) AS g GROUP BY g.gram")
