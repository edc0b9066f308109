"""Relational operators around the graph methods: blocks on tables, joins, sets, windows, functions, each with SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import connect_udfs, popcount, second_largest
from ..graphs import build, edges_sql
from ..ids import text_id
from ..operators import blocks, frontier
from ..storage import table
from .catalog import add, named


@named("scan_orders", "SELECT o_orderkey AS key, CAST(coalesce(sum(o_custkey) OVER (ORDER BY o_orderkey ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS \"offset\" FROM orders")
def scan_orders(spark: SparkSession, sf: str) -> DataFrame:
    return blocks.exclusive_scan(table(spark, sf, "orders", ["o_orderkey", "o_custkey"]), ["o_orderkey"], F.col("o_custkey"))[0].select(F.col("o_orderkey").alias("key"), "offset")


@named("compact_orders", "SELECT row_number() OVER (ORDER BY o_orderkey) - 1 AS pos, o_orderkey AS key FROM orders WHERE o_orderstatus = 'F'")
def compact_orders(spark: SparkSession, sf: str) -> DataFrame:
    orders = table(spark, sf, "orders", ["o_orderkey", "o_orderstatus"])
    return blocks.compact(orders, F.col("o_orderstatus") == "F", ["o_orderkey"], with_pos=True).select("pos", F.col("o_orderkey").alias("key"))


@named("map_orders", "SELECT o_orderkey AS key, o_custkey * 2 + 1 AS mapped FROM orders")
def map_orders(spark: SparkSession, sf: str) -> DataFrame:
    return blocks.map_items(table(spark, sf, "orders"), {"mapped": F.col("o_custkey") * 2 + 1}).select(F.col("o_orderkey").alias("key"), "mapped")


@named("zip_suppliers_customers", "SELECT s_suppkey, c_custkey, s_suppkey + c_custkey AS total FROM (SELECT s_suppkey, row_number() OVER (ORDER BY s_suppkey) AS p FROM supplier) JOIN (SELECT c_custkey, row_number() OVER (ORDER BY c_custkey) AS q FROM customer) ON p = q")
def zip_suppliers_customers(spark: SparkSession, sf: str) -> DataFrame:
    a = blocks.positions(table(spark, sf, "supplier", ["s_suppkey"]), ["s_suppkey"])
    b = blocks.positions(table(spark, sf, "customer", ["c_custkey"]), ["c_custkey"])
    return blocks.zip_items(a, b, {"total": F.col("s_suppkey") + F.col("c_custkey")}).drop("pos")


@named("join_asof_order_event", """SELECT e.event_id, max(o.o_orderkey) AS o_orderkey FROM events e LEFT JOIN (SELECT o_custkey, o_orderkey, o_orderdate FROM orders) o ON o.o_custkey = e.user_id AND o.o_orderdate <= e.ts
AND NOT EXISTS (SELECT 1 FROM orders n WHERE n.o_custkey = o.o_custkey AND n.o_orderdate <= e.ts AND n.o_orderdate > o.o_orderdate) GROUP BY e.event_id HAVING max(o.o_orderkey) IS NOT NULL""")
def join_asof_order_event(spark: SparkSession, sf: str) -> DataFrame:
    """Latest order of the user at each event: one union and one running window instead of a range join."""
    events = table(spark, sf, "events").select(F.col("user_id").alias("who"), F.col("ts").alias("at"), "event_id", F.lit(None).cast("long").alias("o_orderkey"), F.lit(1).alias("side"))
    orders = table(spark, sf, "orders").groupBy(F.col("o_custkey").alias("who"), F.col("o_orderdate").alias("at")).agg(F.max("o_orderkey").alias("o_orderkey")).select("who", "at", F.lit(None).cast("long").alias("event_id"), "o_orderkey", F.lit(0).alias("side"))
    past = Window.partitionBy("who").orderBy("at", "side").rowsBetween(Window.unboundedPreceding, 0)
    both = orders.unionByName(events).withColumn("seen", F.last("o_orderkey", ignorenulls=True).over(past))
    return both.where("event_id is not null and seen is not null").select("event_id", F.col("seen").alias("o_orderkey"))


@named("join_interval_events", "SELECT a.event_id AS first_id, b.event_id AS second_id FROM events a JOIN events b ON a.user_id < b.user_id AND a.event_type = b.event_type AND b.ts >= a.ts AND b.ts < a.ts + INTERVAL 5 MINUTE WHERE a.event_type = 'purchase'")
def join_interval_events(spark: SparkSession, sf: str) -> DataFrame:
    """Co-activity within five minutes: equi-join on time buckets, the exact interval as a residual."""
    events = table(spark, sf, "events", where="event_type = 'purchase'").select("event_id", "user_id", "ts")
    slot = F.expr("unix_micros(cast(ts as timestamp)) div 300000000")
    a = events.withColumn("slot", slot).select(F.col("event_id").alias("first_id"), F.col("user_id").alias("u1"), F.col("ts").alias("t1"), "slot")
    b = events.withColumn("slot", F.explode(F.array(slot, slot - 1))).select(F.col("event_id").alias("second_id"), F.col("user_id").alias("u2"), F.col("ts").alias("t2"), "slot")
    return a.join(b, "slot").where("u1 < u2 and t2 >= t1 and t2 < t1 + interval 5 minutes").select("first_id", "second_id")


@named("join_semi_anti_customers", "SELECT c_custkey, EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey) AS buys FROM customer")
def join_semi_anti_customers(spark: SparkSession, sf: str) -> DataFrame:
    people = table(spark, sf, "customer", ["c_custkey"])
    buyers = table(spark, sf, "orders").select(F.col("o_custkey").alias("c_custkey"))
    return people.join(buyers, "c_custkey", "left_semi").withColumn("buys", F.lit(True)).unionByName(people.join(buyers, "c_custkey", "left_anti").withColumn("buys", F.lit(False)))


for _hint in ("broadcast", "shuffle_hash", "merge"):
    add(
        f"join_{_hint}_nation",
        lambda spark, sf, h=_hint: table(spark, sf, "customer").join(table(spark, sf, "nation").hint(h), F.col("c_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(F.count(F.lit(1)).alias("n")),
        "SELECT n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY n_name",
    )
for _op, _sql in (("intersect", "INTERSECT"), ("exceptAll", "EXCEPT ALL"), ("union", "UNION ALL")):
    add(
        f"set_{_op.lower()}_keys",
        lambda spark, sf, op=_op: getattr(table(spark, sf, "orders").select(F.col("o_custkey").alias("k")), op)(table(spark, sf, "lineitem").select(F.col("l_suppkey").alias("k"))),
        f"SELECT o_custkey AS k FROM orders {_sql} SELECT l_suppkey FROM lineitem",
    )


@named("top_customers_per_nation", "SELECT c_nationkey, c_custkey, place FROM (SELECT c_nationkey, c_custkey, row_number() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) AS place FROM customer) WHERE place <= 3")
def top_customers_per_nation(spark: SparkSession, sf: str) -> DataFrame:
    place = F.row_number().over(Window.partitionBy("c_nationkey").orderBy(F.desc("c_acctbal"), "c_custkey"))
    return table(spark, sf, "customer").select("c_nationkey", "c_custkey", place.alias("place")).where("place <= 3")


@named("rollup_trade", "SELECT r_name, n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name)")
def rollup_trade(spark: SparkSession, sf: str) -> DataFrame:
    named_ = table(spark, sf, "customer").join(table(spark, sf, "nation"), F.col("c_nationkey") == F.col("n_nationkey")).join(table(spark, sf, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    return named_.rollup("r_name", "n_name").agg(F.count(F.lit(1)).alias("n"))


@named("cube_customers", "SELECT c_mktsegment, c_nationkey, grouping(c_mktsegment) * 2 + grouping(c_nationkey) AS level, count(*) AS n FROM customer GROUP BY CUBE (c_mktsegment, c_nationkey)")
def cube_customers(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "customer").cube("c_mktsegment", "c_nationkey").agg(F.grouping_id().alias("level"), F.count(F.lit(1)).alias("n"))


@named("grouping_sets_orders", "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY GROUPING SETS ((o_orderstatus, o_orderpriority), (o_orderpriority), ())")
def grouping_sets_orders(spark: SparkSession, sf: str) -> DataFrame:
    status, urgency = F.col("o_orderstatus"), F.col("o_orderpriority")
    return table(spark, sf, "orders").groupingSets([[status, urgency], [urgency], []], status, urgency).agg(F.count(F.lit(1)).alias("n"))


@named("pivot_status", "SELECT o_orderpriority, CAST(count(*) FILTER (o_orderstatus = 'F') AS BIGINT) AS F, CAST(count(*) FILTER (o_orderstatus = 'O') AS BIGINT) AS O FROM orders GROUP BY 1")
def pivot_status(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "orders").groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O"]).agg(F.count(F.lit(1))).na.fill(0)


@named("window_analytics", "SELECT event_id, lag(event_id, 1, -1) OVER w AS before, ntile(4) OVER w AS quarter, dense_rank() OVER (PARTITION BY user_id ORDER BY event_type) AS kind_rank, CAST(first_value(event_id) OVER w AS BIGINT) AS first_id FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def window_analytics(spark: SparkSession, sf: str) -> DataFrame:
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    kinds = Window.partitionBy("user_id").orderBy("event_type")
    return table(spark, sf, "events").select("event_id", F.lag("event_id", 1, -1).over(w).alias("before"), F.ntile(4).over(w).alias("quarter"), F.dense_rank().over(kinds).alias("kind_rank"), F.first("event_id").over(w).alias("first_id"))


@named(
    "window_past_day",
    """SELECT event_id, count(*) OVER w AS n, CAST(sum(CAST(props ->> '$.k' AS BIGINT)) OVER w AS BIGINT) AS k_sum FROM events
WINDOW w AS (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 1 DAY PRECEDING AND CURRENT ROW)""",
)
def window_past_day(spark: SparkSession, sf: str) -> DataFrame:
    """A user's events of the last 24 hours, seen from each of them: a frame by time, not by rows."""
    at = F.expr("timestampdiff(MICROSECOND, TIMESTAMP_NTZ'1970-01-01 00:00:00', ts)")
    past = Window.partitionBy("user_id").orderBy("at").rangeBetween(-86_400_000_000, Window.currentRow)
    timed = table(spark, sf, "events", ["event_id", "user_id", "ts", "props"]).withColumn("at", at)
    return timed.select("event_id", F.count(F.lit(1)).over(past).alias("n"), F.sum(F.get_json_object("props", "$.k").cast("long")).over(past).alias("k_sum"))


@named("agg_statistics", "SELECT l_returnflag, min(l_quantity) AS lo, max(l_quantity) AS hi, count(DISTINCT l_suppkey) AS sellers, bool_or(l_quantity > 49) AS any_large, CAST(max_by(l_orderkey, row(l_quantity, l_orderkey)) AS BIGINT) AS top FROM lineitem GROUP BY 1")
def agg_statistics(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "lineitem").groupBy("l_returnflag").agg(
        F.min("l_quantity").alias("lo"), F.max("l_quantity").alias("hi"), F.count_distinct("l_suppkey").alias("sellers"), F.bool_or(F.col("l_quantity") > 49).alias("any_large"), F.max_by("l_orderkey", F.struct("l_quantity", "l_orderkey")).alias("top")
    )


@named("agg_approximate_degrees")
def agg_approximate_degrees(spark: SparkSession, sf: str) -> DataFrame:
    degrees = build("rmat", spark, sf).degrees
    return degrees.agg(F.approx_count_distinct("vid").alias("vertices"), F.approx_percentile("out_deg", [0.5, 0.9, 0.99]).alias("tail"))


@named("fn_strings", "SELECT p_partkey, lower(p_name) AS low, substr(p_brand, 1, 5) AS brand, levenshtein(p_name, p_type) AS apart, concat_ws('-', p_brand, p_type) AS joined, CAST('0x' || substr(md5(p_name), 1, 15) AS BIGINT) AS id FROM part")
def fn_strings(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "part").select("p_partkey", F.lower("p_name").alias("low"), F.substring("p_brand", 1, 5).alias("brand"), F.levenshtein("p_name", "p_type").cast("long").alias("apart"), F.concat_ws("-", "p_brand", "p_type").alias("joined"), text_id(F.col("p_name")).alias("id"))


@named("fn_dates", "SELECT o_orderkey, CAST(CAST(date_trunc('month', o_orderdate) AS DATE) AS VARCHAR) AS month, CAST(date_diff('day', TIMESTAMP '1992-01-01', o_orderdate) AS INTEGER) AS days, CAST(CAST(o_orderdate + INTERVAL 7 DAY AS DATE) AS VARCHAR) AS later FROM orders")
def fn_dates(spark: SparkSession, sf: str) -> DataFrame:
    at = F.col("o_orderdate")
    return table(spark, sf, "orders").select("o_orderkey", F.to_date(F.date_trunc("month", at)).cast("string").alias("month"), F.datediff(at, F.lit("1992-01-01").cast("date")).alias("days"), F.to_date(at + F.expr("interval 7 days")).cast("string").alias("later"))


@named("fn_math", "SELECT l_orderkey, l_linenumber, CAST(floor(sqrt(l_quantity)) AS BIGINT) AS root, l_orderkey // 7 AS seventh, l_orderkey % 7 AS rest, bit_count(l_orderkey) AS bits, l_orderkey << 2 AS shifted FROM lineitem")
def fn_math(spark: SparkSession, sf: str) -> DataFrame:
    key = F.col("l_orderkey")
    return table(spark, sf, "lineitem").select("l_orderkey", "l_linenumber", F.floor(F.sqrt("l_quantity")).alias("root"), F.expr("l_orderkey div 7").alias("seventh"), F.pmod(key, F.lit(7)).alias("rest"), F.bit_count(key).cast("tinyint").alias("bits"), F.shiftleft(key, 2).alias("shifted"))


@named("fn_json", "SELECT event_id, CAST(props ->> '$.k' AS BIGINT) AS k FROM events")
def fn_json(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "events").select("event_id", F.from_json("props", "k long").getField("k").alias("k"))


@named("fn_arrays", "WITH " + edges_sql("coorder") + " SELECT src AS vid, CAST(len(list_filter(ns, lambda x: x % 2 = 0)) AS INTEGER) AS even, CAST(list_sum(list_transform(ns, lambda x: x % 10)) AS BIGINT) AS digits, list_contains(ns, 1) AS has_one FROM (SELECT src, list(dst) AS ns FROM edges GROUP BY src)")
def fn_arrays(spark: SparkSession, sf: str) -> DataFrame:
    lists = build("coorder", spark, sf).adjacency
    return lists.select("vid", F.size(F.filter("neighbours", lambda x: x % 2 == 0)).alias("even"), F.aggregate(F.transform("neighbours", lambda x: x % 10), F.lit(0).cast("long"), lambda a, x: a + x).alias("digits"), F.exists("neighbours", lambda x: x == 1).alias("has_one"))


@named("fn_vectors", "SELECT vec_id, round(list_sum(list_transform(embedding, lambda x: CAST(x AS DOUBLE) * CAST(x AS DOUBLE))), 4) AS norm2 FROM embeddings")
def fn_vectors(spark: SparkSession, sf: str) -> DataFrame:
    product = F.zip_with("embedding", "embedding", lambda a, b: a.cast("double") * b.cast("double"))
    return table(spark, sf, "embeddings").select("vec_id", F.round(F.aggregate(product, F.lit(0.0), lambda a, x: a + x), 4).alias("norm2"))


@named("fn_bitmap", "WITH " + edges_sql("user_hop") + " SELECT count(DISTINCT src) AS bits_set FROM edges")
def fn_bitmap(spark: SparkSession, sf: str) -> DataFrame:
    return frontier.to_bitmap(build("user_hop", spark, sf).vertices).agg(F.sum(F.bitmap_count("bits")).cast("long").alias("bits_set"))


@named("udf_second_largest_weight", "WITH " + edges_sql("coorder") + " SELECT src AS vid, coalesce(min(w) FILTER (place = 2), min(w)) AS second FROM (SELECT src, w, dense_rank() OVER (PARTITION BY src ORDER BY w DESC) AS place FROM edges) GROUP BY src")
def udf_second_largest_weight(spark: SparkSession, sf: str) -> DataFrame:
    return build("coorder", spark, sf).edges.groupBy(F.col("src").alias("vid")).agg(second_largest("w").alias("second"))


@named("udf_popcount", "SELECT o_orderkey, CAST(bit_count(o_custkey) AS INTEGER) AS bits FROM orders")
def udf_popcount(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "orders").select("o_orderkey", popcount("o_custkey").alias("bits"))


@named("udtf_frontier_walk", "SELECT event_id AS vid, CAST(row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) - 1 AS INTEGER) AS place FROM events")
def udtf_frontier_walk(spark: SparkSession, sf: str) -> DataFrame:
    """Each user's events as a written path, walked by the table function."""
    connect_udfs(spark)
    steps = F.transform(F.sort_array(F.collect_list(F.struct("ts", "event_id"))), lambda e: e["event_id"].cast("string"))
    paths = table(spark, sf, "events").groupBy("user_id").agg(F.array_join(steps, ">").alias("path"))
    return spark.sql("SELECT vid, place FROM {paths}, LATERAL frontier_walk(path)", paths=paths)


_DEGREES = """SELECT CAST(date_trunc('hour', ts) AS TIMESTAMP) AS window_start, user_id AS src, count(*) AS degree, CAST(sum(1 + CAST(props ->> '$.k' AS BIGINT)) AS BIGINT) AS weight FROM events GROUP BY 1, 2"""


@named("stream_degree_tumbling", _DEGREES)
def stream_degree_tumbling(spark: SparkSession, sf: str) -> DataFrame:
    """The batch form of the windowed degree stream; tests run the stream itself against it."""
    from ..streaming import degree_window, edge_stream

    return degree_window(edge_stream(table(spark, sf, "events")), "1 hour").select(F.col("window_start").cast("timestamp_ntz").alias("window_start"), "src", "degree", "weight")


@named(
    "stream_follow_ups",
    """SELECT a.user_id AS src, a.ts AS before_ts, b.ts AS after_ts, CAST('0x' || substr(md5(b.event_type), 1, 8) AS BIGINT) AS after_dst
FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR WHERE a.event_type = 'view'""",
)
def stream_follow_ups(spark: SparkSession, sf: str) -> DataFrame:
    """What a user did within an hour of a view: the batch form of the interval join of two streams."""
    from ..streaming import edge_stream, follow_ups

    events = table(spark, sf, "events")
    pairs = follow_ups(edge_stream(events.where("event_type = 'view'")), edge_stream(events), 3600)
    return pairs.select("src", F.col("before_ts").cast("timestamp_ntz").alias("before_ts"), F.col("after_ts").cast("timestamp_ntz").alias("after_ts"), "after_dst")
