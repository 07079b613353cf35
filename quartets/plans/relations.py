"""Relational, window, array and streaming queries that users of the engine need around it, each with its SQL."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from quartets.registry import query
from quartets.sources.tables import table

_LONG = "long"


def plain(name: str, sql: str, spark_sql: str | None = None, tables: tuple[str, ...] = ()):
    """A query whose text both engines read; the tables become views of this run."""

    def run(spark, sf_dir):
        return spark.sql(spark_sql or sql, **{t: table(spark, sf_dir, t) for t in tables})

    text = sql
    for t in tables:
        text = text.replace("{" + t + "}", t)
    run.__name__ = name
    query(name, text)(run)


plain("filter_predicates", "SELECT o_orderkey, o_totalprice FROM {orders} WHERE o_totalprice BETWEEN 1000 AND 90000 AND o_orderstatus IN ('F', 'O') AND o_orderpriority LIKE '%HIGH' AND o_orderdate IS NOT NULL", tables=("orders",))
plain("proj_case", "SELECT l_orderkey, l_linenumber, CASE WHEN l_quantity < 10 THEN 'small' WHEN l_quantity < 30 THEN 'middle' ELSE 'large' END AS kind, CAST(l_quantity AS INT) * 2 AS twice FROM {lineitem}", tables=("lineitem",))
plain("join_inner", "SELECT p_brand, o_orderpriority, CAST(sum(l_quantity) AS BIGINT) AS quantity, count(*) AS n FROM {lineitem} JOIN {orders} ON l_orderkey = o_orderkey JOIN {part} ON l_partkey = p_partkey GROUP BY p_brand, o_orderpriority", tables=("lineitem", "orders", "part"))
plain("join_left", "SELECT c_custkey, count(o_orderkey) AS n FROM {customer} LEFT JOIN {orders} ON c_custkey = o_custkey GROUP BY c_custkey", tables=("customer", "orders"))
plain("join_full", "SELECT coalesce(a.k, b.k) AS k, coalesce(a.n, 0) AS customers, coalesce(b.n, 0) AS suppliers FROM (SELECT c_nationkey AS k, count(*) AS n FROM {customer} GROUP BY c_nationkey) a FULL JOIN (SELECT s_nationkey AS k, count(*) AS n FROM {supplier} GROUP BY s_nationkey) b ON a.k = b.k", tables=("customer", "supplier"))
plain("agg_rollup", "SELECT p_type, p_brand, grouping(p_brand) AS total, count(*) AS n, CAST(sum(p_size) AS BIGINT) AS sizes FROM {part} GROUP BY ROLLUP (p_type, p_brand)", tables=("part",))
plain("agg_cube", "SELECT p_type, p_brand, count(*) AS n FROM {part} GROUP BY CUBE (p_type, p_brand)", tables=("part",))
plain("agg_grouping_sets", "SELECT p_type, p_brand, max(p_size) AS largest FROM {part} GROUP BY GROUPING SETS ((p_type), (p_brand), ())", tables=("part",))
plain("agg_filter", "SELECT user_id, count(*) FILTER (WHERE event_type = 'error') AS errors, count(*) FILTER (WHERE event_type = 'purchase') AS purchases FROM {events} GROUP BY user_id", tables=("events",))
plain("agg_distinct", "SELECT o_orderpriority, count(DISTINCT o_custkey) AS customers FROM {orders} GROUP BY o_orderpriority", tables=("orders",))
plain("win_rank", "SELECT p_partkey, row_number() OVER w AS place, rank() OVER v AS tied, dense_rank() OVER v AS dense, ntile(4) OVER w AS quarter FROM {part} WINDOW w AS (PARTITION BY p_brand ORDER BY p_size DESC, p_partkey), v AS (PARTITION BY p_brand ORDER BY p_size DESC)", tables=("part",))
plain("win_lag", "SELECT event_id, lag(event_id) OVER w AS before, lead(event_id) OVER w AS after FROM {events} WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)", tables=("events",))
plain("win_running", "SELECT p_partkey, CAST(coalesce(sum(p_size) OVER (PARTITION BY p_brand ORDER BY p_partkey ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS begins FROM {part}", tables=("part",))
plain("win_first", "SELECT event_id, first_value(event_type) OVER w AS first_type, percent_rank() OVER w AS share FROM {events} WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)", tables=("events",))
plain("set_intersect", "SELECT c_nationkey AS k FROM {customer} INTERSECT SELECT s_nationkey FROM {supplier}", tables=("customer", "supplier"))
plain("set_except", "SELECT c_custkey AS k FROM {customer} EXCEPT SELECT o_custkey FROM {orders} WHERE o_totalprice > 200000", tables=("customer", "orders"))
plain("sort_limit", "SELECT o_orderkey, o_totalprice FROM {orders} ORDER BY o_totalprice DESC, o_orderkey LIMIT 50", tables=("orders",))


@query("win_islands", "SELECT user_id, min(d) AS first_day, count(*) AS days FROM (SELECT *, d - (row_number() OVER (PARTITION BY user_id ORDER BY d)) AS run FROM (SELECT DISTINCT user_id, date_diff('day', DATE '2000-01-01', ts::DATE) AS d FROM events)) GROUP BY user_id, run")
def win_islands(spark, sf_dir):
    days = table(spark, sf_dir, "events").select("user_id", F.datediff("ts", F.lit("2000-01-01").cast("date")).cast(_LONG).alias("d")).distinct()
    run = F.col("d") - F.row_number().over(Window.partitionBy("user_id").orderBy("d"))
    return days.withColumn("run", run).groupBy("user_id", "run").agg(F.min("d").alias("first_day"), F.count(F.lit(1)).alias("days")).drop("run")


@query("join_semi", "SELECT c_custkey, c_name FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders WHERE o_totalprice > 300000)")
def join_semi(spark, sf_dir):
    dear = table(spark, sf_dir, "orders").where("o_totalprice > 300000").select(F.col("o_custkey").alias("c_custkey"))
    return table(spark, sf_dir, "customer").select("c_custkey", "c_name").join(dear, "c_custkey", "left_semi")


@query("join_anti", "SELECT c_custkey, c_name FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 400000)")
def join_anti(spark, sf_dir):
    return table(spark, sf_dir, "customer").select("c_custkey", "c_name").join(table(spark, sf_dir, "orders").where("o_totalprice > 400000").select(F.col("o_custkey").alias("c_custkey")), "c_custkey", "left_anti")


@query("join_asof", "SELECT e.event_id, p.event_id AS purchase_id FROM (SELECT * FROM events WHERE event_type = 'error') e ASOF LEFT JOIN (SELECT user_id, ts, max(event_id) AS event_id FROM events WHERE event_type = 'purchase' GROUP BY user_id, ts) p ON e.user_id = p.user_id AND e.ts >= p.ts")
def join_asof(spark, sf_dir):
    """The last purchase at or before each error of a user: one sort by user, no join."""
    some = table(spark, sf_dir, "events").where(F.col("event_type").isin("error", "purchase"))
    last = F.last(F.when(F.col("event_type") == "purchase", F.col("event_id")), ignorenulls=True)
    order = Window.partitionBy("user_id").orderBy("ts", (F.col("event_type") == "error"), "event_id").rowsBetween(Window.unboundedPreceding, 0)
    return some.withColumn("purchase_id", last.over(order)).where("event_type = 'error'").select("event_id", "purchase_id")


@query("fn_json", "SELECT event_id, (props->>'$.k')::BIGINT AS k FROM events")
def fn_json(spark, sf_dir):
    return table(spark, sf_dir, "events").select("event_id", F.get_json_object("props", "$.k").cast(_LONG).alias("k"))
