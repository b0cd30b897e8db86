"""Ordinary operators around the twig methods: each a DataFrame query with the SQL it must agree with."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from grove.docs.builders import load

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(sql: str):
    def add(f):
        QUERIES[f.__name__] = f
        ORACLES[f.__name__] = sql
        return f

    return add


@query("SELECT r_regionkey, r_name FROM region")
def scan_region(s: SparkSession, d: str) -> DataFrame:
    return load(s, d, "region").select("r_regionkey", "r_name")


@query("SELECT l_orderkey, l_linenumber, l_partkey, l_extendedprice * (1 - l_discount) AS revenue FROM lineitem WHERE l_returnflag = 'R'")
def project_line_revenue(s, d):
    return load(s, d, "lineitem").where("l_returnflag = 'R'").select("l_orderkey", "l_linenumber", "l_partkey", (F.col("l_extendedprice") * (1 - F.col("l_discount"))).alias("revenue"))


@query("SELECT o_orderkey FROM orders WHERE o_totalprice BETWEEN 50000 AND 150000 AND o_orderstatus IN ('F', 'O') AND o_orderpriority LIKE '1%'")
def filter_orders(s, d):
    return load(s, d, "orders").where(F.col("o_totalprice").between(50000, 150000) & F.col("o_orderstatus").isin("F", "O") & F.col("o_orderpriority").like("1%")).select("o_orderkey")


@query("SELECT CASE WHEN o_orderpriority[1] IN ('1', '2') THEN 'high' ELSE 'low' END AS band, count(*) AS n FROM orders GROUP BY 1")
def case_priority(s, d):
    return load(s, d, "orders").groupBy(F.when(F.col("o_orderpriority").substr(1, 1).isin("1", "2"), "high").otherwise("low").alias("band")).agg(F.count("*").alias("n"))


@query("SELECT c_mktsegment, count(*) AS n, round(sum(o_totalprice), 2) AS total FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1")
def join_orders_customer(s, d):
    return load(s, d, "orders").join(load(s, d, "customer"), F.col("o_custkey") == F.col("c_custkey")).groupBy("c_mktsegment").agg(F.count("*").alias("n"), F.round(F.sum("o_totalprice"), 2).alias("total"))


@query("SELECT c_custkey, o_orderkey FROM customer LEFT JOIN orders ON c_custkey = o_custkey AND o_orderstatus = 'P'")
def join_outer(s, d):
    o = load(s, d, "orders").where("o_orderstatus = 'P'")
    return load(s, d, "customer").join(o, F.col("c_custkey") == F.col("o_custkey"), "left").select("c_custkey", "o_orderkey")


@query("SELECT n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY 1")
def join_broadcast_nation(s, d):
    # nation is a fixed table of 25 rows
    return load(s, d, "customer").join(F.broadcast(load(s, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(F.count("*").alias("n"))


@query("SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 300000)")
def semi_customers(s, d):
    return load(s, d, "customer").join(load(s, d, "orders").where("o_totalprice > 300000"), F.col("c_custkey") == F.col("o_custkey"), "left_semi").select("c_custkey")


@query("SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)")
def anti_customers(s, d):
    return load(s, d, "customer").join(load(s, d, "orders"), F.col("c_custkey") == F.col("o_custkey"), "left_anti").select("c_custkey")


@query("SELECT p.event_id, max(c.event_id) AS click_id FROM events p JOIN events c ON p.user_id = c.user_id AND c.event_type = 'click' AND p.event_type = 'purchase' AND c.ts < p.ts "
       "AND NOT EXISTS (SELECT 1 FROM events x WHERE x.user_id = p.user_id AND x.event_type = 'click' AND x.ts < p.ts AND x.ts > c.ts) GROUP BY 1")
def asof_purchase_click(s, d):
    """Nearest earlier click of each purchase: one sort per user, no range join."""
    e = load(s, d, "events").where("event_type in ('click', 'purchase')")
    w = Window.partitionBy("user_id").orderBy(F.unix_micros(F.col("ts").cast("timestamp"))).rangeBetween(Window.unboundedPreceding, -1)
    near = F.max(F.when(F.col("event_type") == "click", F.struct("ts", "event_id"))).over(w)
    return e.withColumn("c", near).where("event_type = 'purchase' and c is not null").select("event_id", F.col("c.event_id").alias("click_id"))


@query("SELECT l_returnflag, l_linestatus, count(*) AS n, round(sum(l_quantity), 2) AS qty, round(avg(l_discount), 6) AS disc FROM lineitem GROUP BY 1, 2")
def agg_pricing(s, d):
    return load(s, d, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.round(F.sum("l_quantity"), 2).alias("qty"), F.round(F.avg("l_discount"), 6).alias("disc"))


@query("SELECT o_orderstatus, count(DISTINCT o_custkey) AS customers, count(DISTINCT o_orderpriority) AS priorities FROM orders GROUP BY 1")
def agg_distinct(s, d):
    return load(s, d, "orders").groupBy("o_orderstatus").agg(F.count_distinct("o_custkey").alias("customers"), F.count_distinct("o_orderpriority").alias("priorities"))


@query("SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
def cube_flags(s, d):
    return load(s, d, "lineitem").cube("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))


@query("SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority), ())")
def grouping_sets_orders(s, d):
    o = load(s, d, "orders")
    return o.groupingSets([[F.col("o_orderstatus")], [F.col("o_orderpriority")], []], F.col("o_orderstatus"), F.col("o_orderpriority")).agg(F.count("*").alias("n"))


@query("SELECT o_orderpriority, count_if(o_orderstatus = 'F') AS f, count_if(o_orderstatus = 'O') AS o, count_if(o_orderstatus = 'P') AS p FROM orders GROUP BY 1")
def pivot_status(s, d):
    p = load(s, d, "orders").groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O", "P"]).count()
    return p.select("o_orderpriority", *[F.coalesce(F.col(c), F.lit(0)).alias(c.lower()) for c in "FOP"])


@query("SELECT o_custkey, arg_max(o_orderkey, o_totalprice) AS best FROM orders GROUP BY 1")
def maxby_order(s, d):
    return load(s, d, "orders").groupBy("o_custkey").agg(F.max_by("o_orderkey", "o_totalprice").alias("best"))


@query("SELECT c_custkey, rank() OVER (PARTITION BY c_mktsegment ORDER BY c_acctbal DESC) AS r, ntile(4) OVER (PARTITION BY c_mktsegment ORDER BY c_acctbal, c_custkey) AS q FROM customer")
def rank_customers(s, d):
    w = Window.partitionBy("c_mktsegment")
    return load(s, d, "customer").select("c_custkey", F.rank().over(w.orderBy(F.desc("c_acctbal"))).alias("r"), F.ntile(4).over(w.orderBy("c_acctbal", "c_custkey")).alias("q"))


@query("SELECT event_id, lag(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS before FROM events")
def lag_events(s, d):
    return load(s, d, "events").select("event_id", F.lag("event_id").over(Window.partitionBy("user_id").orderBy("ts", "event_id")).alias("before"))


@query("SELECT o_orderkey, round(sum(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 2) AS last3 FROM orders")
def running_total(s, d):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(-2, 0)
    return load(s, d, "orders").select("o_orderkey", F.round(F.sum("o_totalprice").over(w), 2).alias("last3"))


@query("WITH g AS (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) <= INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events) "
       "SELECT user_id, sum(fresh)::BIGINT AS sessions FROM g GROUP BY 1")
def sessions_by_gap(s, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    gap = F.col("ts") - F.lag("ts").over(w) <= F.expr("INTERVAL 30 MINUTES")
    return load(s, d, "events").withColumn("fresh", F.when(gap, 0).otherwise(1)).groupBy("user_id").agg(F.sum("fresh").alias("sessions"))


@query("SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20")
def topk_price(s, d):
    return load(s, d, "orders").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(20).select("o_orderkey", "o_totalprice")


@query("SELECT c_mktsegment, c_custkey FROM (SELECT *, row_number() OVER (PARTITION BY c_mktsegment ORDER BY c_acctbal DESC, c_custkey) AS r FROM customer) WHERE r <= 3")
def topk_per_segment(s, d):
    w = Window.partitionBy("c_mktsegment").orderBy(F.desc("c_acctbal"), "c_custkey")
    return load(s, d, "customer").withColumn("r", F.row_number().over(w)).where("r <= 3").select("c_mktsegment", "c_custkey")


@query("SELECT c_nationkey AS k FROM customer INTERSECT SELECT s_nationkey FROM supplier")
def intersect_nations(s, d):
    return load(s, d, "customer").select(F.col("c_nationkey").alias("k")).intersect(load(s, d, "supplier").select("s_nationkey"))


@query("SELECT n_nationkey AS k FROM nation EXCEPT SELECT s_nationkey FROM supplier")
def except_nations(s, d):
    return load(s, d, "nation").select(F.col("n_nationkey").alias("k")).exceptAll(load(s, d, "supplier").select("s_nationkey").distinct())


@query("SELECT c_name AS name, c_acctbal AS bal FROM customer UNION ALL SELECT s_name, s_acctbal FROM supplier")
def union_names(s, d):
    return load(s, d, "customer").select(F.col("c_name").alias("name"), F.col("c_acctbal").alias("bal")).unionByName(load(s, d, "supplier").select(F.col("s_acctbal").alias("bal"), F.col("s_name").alias("name")))


@query("SELECT page_id, regexp_extract(url, '://([^/]+)', 1) AS host, length(url) AS n FROM pages")
def str_urls(s, d):
    return load(s, d, "pages").select("page_id", F.regexp_extract("url", "://([^/]+)", 1).alias("host"), F.length("url").cast("long").alias("n"))


@query("SELECT year(o_orderdate)::INT AS y, month(o_orderdate)::INT AS m, count(*) AS n FROM orders GROUP BY 1, 2")
def date_orders(s, d):
    return load(s, d, "orders").groupBy(F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m")).agg(F.count("*").alias("n"))


@query("SELECT event_id, (props::JSON ->> '$.k') AS k FROM events")
def json_props(s, d):
    return load(s, d, "events").select("event_id", F.get_json_object("props", "$.k").alias("k"))


@query("SELECT event_type, date_trunc('hour', ts) AS hour, count(*) AS n FROM events GROUP BY 1, 2")
def tumbling_counts(s, d):
    return load(s, d, "events").groupBy("event_type", F.date_trunc("hour", "ts").cast("timestamp_ntz").alias("hour")).agg(F.count("*").alias("n"))
