"""Graphs built from the given tables, each with the SQL that defines the same edges.

``build(name, spark, sf_dir)`` returns a ``Graph``; ``edges_sql(name)`` is a list of common
table expressions that ends in ``edges(src, dst, w)``.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .digest import CHUNK, md5_heads
from .graph import Graph
from .ids import of_kind, text_id
from .operators.neighbours import cell_neighbours, cells_sql
from .storage import table

BUILDERS: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
RAW_SQL: dict[str, str] = {}
DIRECTED = {"event_path_directed"}
COMBINE: dict[str, str] = {}
HOT = 50


def _graph(sql: str, combine: str = "min"):
    def register(builder):
        name = builder.__name__
        BUILDERS[name], RAW_SQL[name], COMBINE[name] = builder, sql, combine
        return builder

    return register


@_graph("SELECT l_suppkey AS src, 1000000000000 + l_partkey AS dst, CAST(l_quantity AS BIGINT) AS w FROM lineitem")
def supply(spark: SparkSession, sf: str) -> DataFrame:
    line = table(spark, sf, "lineitem")
    return line.select(F.col("l_suppkey").alias("src"), of_kind(1, F.col("l_partkey")).alias("dst"), F.col("l_quantity").cast("long").alias("w"))


@_graph("SELECT 2000000000000 + o_custkey AS src, l_suppkey AS dst, CAST(l_quantity AS BIGINT) AS w FROM orders JOIN lineitem ON o_orderkey = l_orderkey")
def buyer_seller(spark: SparkSession, sf: str) -> DataFrame:
    orders = table(spark, sf, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey")
    line = table(spark, sf, "lineitem").select("l_orderkey", "l_suppkey", "l_quantity")
    return line.join(orders, "l_orderkey").select(of_kind(2, F.col("o_custkey")).alias("src"), F.col("l_suppkey").alias("dst"), F.col("l_quantity").cast("long").alias("w"))


def rmat_edges(spark: SparkSession, n_edges: int, bits: int, thresholds: tuple[int, int, int] = (37356, 49807, 62259)) -> DataFrame:
    """Recursive-quadrant draws: each bit pair of an edge comes from 16 bits of an md5.

    Drawn in arrays, each digest once: as columns a draw is repeated in every condition that names it, and again in the filter of loops.
    """
    a, b_, c = thresholds

    def draw(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for block in batch.column(0).to_pylist():
                ids = np.arange(block * CHUNK, min(n_edges, (block + 1) * CHUNK))
                src, dst = np.zeros(len(ids), np.int64), np.zeros(len(ids), np.int64)
                for k in range(bits):
                    u = md5_heads("rmat:", ids, f":{k}") >> 16
                    src |= (u >= b_).astype(np.int64) << k
                    dst |= (((u >= a) & (u < b_)) | (u >= c)).astype(np.int64) << k
                yield pa.RecordBatch.from_arrays([pa.array(src), pa.array(dst)], names=["src", "dst"])

    ends = spark.range(-(-n_edges // CHUNK)).mapInArrow(draw, "src long, dst long")
    key = F.concat(F.least("src", "dst").cast("string"), F.lit(":"), F.greatest("src", "dst").cast("string"))
    return ends.withColumn("w", 1 + text_id(key) % 64)


@_graph(
    """SELECT src, dst, 1 + CAST('0x' || substr(md5(least(src, dst) || ':' || greatest(src, dst)), 1, 15) AS BIGINT) % 64 AS w FROM (
  SELECT CAST(sum(CASE WHEN u >= 49807 THEN 1 << b ELSE 0 END) AS BIGINT) AS src,
         CAST(sum(CASE WHEN (u >= 37356 AND u < 49807) OR u >= 62259 THEN 1 << b ELSE 0 END) AS BIGINT) AS dst
  FROM (SELECT i, b, CAST('0x' || substr(md5('rmat:' || i || ':' || b), 1, 4) AS BIGINT) AS u
        FROM range((SELECT count(*) // 3 FROM lineitem)) r(i), range((SELECT CAST(8 + 3 * round(log10(count(*) / 6000.0)) AS BIGINT) FROM lineitem)) s(b)) GROUP BY i)"""
)
def rmat(spark: SparkSession, sf: str) -> DataFrame:
    import math

    rows = table(spark, sf, "lineitem").count()
    return rmat_edges(spark, rows // 3, 8 + 3 * round(math.log10(max(rows, 6000) / 6000)))


def geo_points(people: DataFrame) -> DataFrame:
    """(k, x, y): 16 bits a side, out of the key."""
    return people.select("k", *[text_id(F.concat(F.lit(axis), F.col("k").cast("string")), 4).alias(axis) for axis in "xy"])


def geo_places(spark: SparkSession, sf: str) -> DataFrame:
    """(vid, place): points along a Z-shaped curve, so that ranges of places are compact areas."""
    at = geo_points(table(spark, sf, "customer").select(F.col("c_custkey").alias("k")))
    bit = lambda axis, b: F.shiftleft(F.shiftright(axis, b).bitwiseAND(F.lit(1).cast("long")), 2 * b + (axis == "y"))
    return at.select(F.col("k").alias("vid"), sum((bit(axis, b) for axis in "xy" for b in range(16)), F.lit(0).cast("long")).alias("place"))


@_graph(
    """SELECT a.k AS src, b.k AS dst, 1 + (100 * ((a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y))) // r.r2 AS w
FROM geo_points a JOIN geo_points b ON a.k <> b.k CROSS JOIN geo_radius r WHERE (a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y) <= r.r2"""
)
def geo(spark: SparkSession, sf: str) -> DataFrame:
    """Customers in a square, linked when near; a range join over 3 x 3 neighbouring cells, each pair once."""
    people = table(spark, sf, "customer").select(F.col("c_custkey").alias("k"))
    n = people.count()
    if not n:
        return people.select(F.col("k").alias("src"), F.col("k").alias("dst"), F.col("k").alias("w"))
    r2 = 16 * 65536**2 // round(3.14159265 * n)
    side = -int(-(r2**0.5) // 1)
    at = geo_points(people).withColumns({"cx": (F.col("x") / side).cast("long"), "cy": (F.col("y") / side).cast("long")})
    near = at.select(F.col("k").alias("k2"), F.col("x").alias("x2"), F.col("y").alias("y2"), F.explode(F.sequence(F.col("cx") - 1, F.col("cx") + 1)).alias("cx"), "cy").withColumn("cy", F.explode(F.sequence(F.col("cy") - 1, F.col("cy") + 1)))
    far = (F.col("x") - F.col("x2")) * (F.col("x") - F.col("x2")) + (F.col("y") - F.col("y2")) * (F.col("y") - F.col("y2"))
    pairs = at.join(near, ["cx", "cy"]).where("k < k2").withColumn("d2", far).where(F.col("d2") <= r2)
    return pairs.select(F.col("k").alias("src"), F.col("k2").alias("dst"), (1 + F.expr(f"(100 * d2) div {r2}")).alias("w"))


@_graph(
    """SELECT p_partkey AS src, p_partkey + step AS dst, 1 + (p.p_size + q.p_size) % 13 AS w
FROM part p CROSS JOIN (VALUES (1), (50)) s(step) JOIN (SELECT p_partkey AS qk, p_size FROM part) q ON qk = p_partkey + step WHERE step = 50 OR p_partkey % 50 <> 49"""
)
def part_grid(spark: SparkSession, sf: str) -> DataFrame:
    part = table(spark, sf, "part").select("p_partkey", "p_size")
    steps = part.withColumn("step", F.explode(F.array(F.lit(1), F.lit(50)))).where("step = 50 or p_partkey % 50 <> 49").withColumn("dst", F.col("p_partkey") + F.col("step"))
    other = part.select(F.col("p_partkey").alias("dst"), F.col("p_size").alias("q_size"))
    return steps.join(other, "dst").select(F.col("p_partkey").alias("src"), "dst", (1 + (F.col("p_size") + F.col("q_size")) % 13).cast("long").alias("w"))


_EVENT_SQL = """SELECT event_id AS src, nxt AS dst, 1 + CAST(props ->> '$.k' AS BIGINT) AS w
FROM (SELECT event_id, props, lead(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS nxt FROM events) WHERE nxt IS NOT NULL"""


@_graph(_EVENT_SQL)
def event_path(spark: SparkSession, sf: str) -> DataFrame:
    events = table(spark, sf, "events")
    following = F.lead("event_id").over(Window.partitionBy("user_id").orderBy("ts", "event_id"))
    return events.withColumn("dst", following).where("dst is not null").select(F.col("event_id").alias("src"), "dst", (1 + F.get_json_object("props", "$.k").cast("long")).alias("w"))


@_graph(_EVENT_SQL)
def event_path_directed(spark: SparkSession, sf: str) -> DataFrame:
    return event_path(spark, sf)


@_graph("SELECT user_id AS src, nxt AS dst, 1 AS w FROM (SELECT user_id, lead(user_id) OVER (ORDER BY ts, event_id) AS nxt FROM events) WHERE nxt IS NOT NULL")
def user_hop(spark: SparkSession, sf: str) -> DataFrame:
    """Consecutive users in the global order of events, by hour with the hours stitched: no one-task sort of all events."""
    events = table(spark, sf, "events").select("user_id", "ts", "event_id").withColumn("hour", F.date_trunc("hour", "ts"))
    inside = events.withColumn("dst", F.lead("user_id").over(Window.partitionBy("hour").orderBy("ts", "event_id")))
    ends = events.groupBy("hour").agg(F.min_by("user_id", F.struct("ts", "event_id")).alias("first"), F.max_by("user_id", F.struct("ts", "event_id")).alias("last"))
    border = ends.withColumn("dst", F.lead("first").over(Window.orderBy("hour"))).select(F.col("last").alias("src"), "dst")
    return inside.select(F.col("user_id").alias("src"), "dst").unionByName(border).where("dst is not null").withColumn("w", F.lit(1).cast("long"))


@_graph(
    "SELECT c_nationkey AS src, 3000000000000 + s_nationkey AS dst, count(*) AS w FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey GROUP BY 1, 2",
    "sum",
)
def trade(spark: SparkSession, sf: str) -> DataFrame:
    line = table(spark, sf, "lineitem").select("l_orderkey", "l_suppkey")
    orders = table(spark, sf, "orders").select(F.col("o_orderkey").alias("l_orderkey"), F.col("o_custkey").alias("c_custkey"))
    buyers = table(spark, sf, "customer").select("c_custkey", "c_nationkey")
    sellers = table(spark, sf, "supplier").select(F.col("s_suppkey").alias("l_suppkey"), "s_nationkey")
    joined = line.join(orders, "l_orderkey").join(buyers, "c_custkey").join(sellers, "l_suppkey")
    return joined.groupBy("c_nationkey", "s_nationkey").agg(F.count(F.lit(1)).alias("w")).select(F.col("c_nationkey").cast("long").alias("src"), of_kind(3, F.col("s_nationkey")).alias("dst"), "w")


@_graph(
    """SELECT page_id AS src, CAST('0x' || substr(md5(h), 1, 15) AS BIGINT) AS dst, 1 AS w
FROM (SELECT page_id, unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) AS h FROM pages)"""
)
def page_link(spark: SparkSession, sf: str) -> DataFrame:
    pages = table(spark, sf, "pages").select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("href"))
    return pages.select(F.col("page_id").alias("src"), text_id(F.col("href")).alias("dst"), F.lit(1).cast("long").alias("w"))


@_graph(
    """SELECT a.l_suppkey AS src, b.l_suppkey AS dst, count(DISTINCT a.l_orderkey) AS w
FROM lineitem a JOIN lineitem b ON a.l_orderkey = b.l_orderkey AND a.l_suppkey < b.l_suppkey WHERE a.l_quantity >= 45 AND b.l_quantity >= 45 GROUP BY 1, 2""",
    "sum",
)
def coorder(spark: SparkSession, sf: str) -> DataFrame:
    big = table(spark, sf, "lineitem").where("l_quantity >= 45").select("l_orderkey", "l_suppkey").distinct()
    pairs = big.select("l_orderkey", F.col("l_suppkey").alias("src")).join(big.select("l_orderkey", F.col("l_suppkey").alias("dst")), "l_orderkey").where("src < dst")
    return pairs.groupBy("src", "dst").agg(F.count(F.lit(1)).alias("w"))


@_graph(
    """SELECT 10000000000000 + r_regionkey AS src, 11000000000000 + n_nationkey AS dst, 1 AS w FROM region JOIN nation ON r_regionkey = n_regionkey
UNION ALL SELECT 11000000000000 + c_nationkey, 12000000000000 + c_custkey, 1 FROM customer
UNION ALL SELECT 11000000000000 + s_nationkey, 14000000000000 + s_suppkey, 1 FROM supplier
UNION ALL SELECT 12000000000000 + o_custkey, 13000000000000 + o_orderkey, 1 FROM orders"""
)
def hier(spark: SparkSession, sf: str) -> DataFrame:
    one = F.lit(1).cast("long").alias("w")

    def step(name: str, up: int, parent: str, down: int, child: str) -> DataFrame:
        return table(spark, sf, name).select(of_kind(up, F.col(parent)).alias("src"), of_kind(down, F.col(child)).alias("dst"), one)

    return step("nation", 10, "n_regionkey", 11, "n_nationkey").unionByName(step("customer", 11, "c_nationkey", 12, "c_custkey")).unionByName(step("supplier", 11, "s_nationkey", 14, "s_suppkey")).unionByName(step("orders", 12, "o_custkey", 13, "o_orderkey"))


@_graph(
    """SELECT src, dst, 1 AS w FROM (SELECT l_orderkey * 8 + l_linenumber AS src, lead(l_orderkey * 8 + l_linenumber) OVER (PARTITION BY l_suppkey ORDER BY l_shipdate, l_orderkey, l_linenumber) AS dst FROM lineitem) WHERE dst IS NOT NULL"""
)
def ship_chain(spark: SparkSession, sf: str) -> DataFrame:
    key = F.col("l_orderkey") * 8 + F.col("l_linenumber")
    ahead = F.lead(key).over(Window.partitionBy("l_suppkey").orderBy("l_shipdate", "l_orderkey", "l_linenumber"))
    return table(spark, sf, "lineitem").select(key.cast("long").alias("src"), ahead.cast("long").alias("dst"), F.lit(1).cast("long").alias("w")).where("dst is not null")


@_graph("SELECT conv_id * 1000 + turn AS src, nxt AS dst, 1 AS w FROM (SELECT conv_id, turn, lead(conv_id * 1000 + turn) OVER (PARTITION BY conv_id ORDER BY turn) AS nxt FROM conversations) WHERE nxt IS NOT NULL")
def dialog(spark: SparkSession, sf: str) -> DataFrame:
    key = F.col("conv_id") * 1000 + F.col("turn")
    ahead = F.lead(key).over(Window.partitionBy("conv_id").orderBy("turn"))
    return table(spark, sf, "conversations").select(key.alias("src"), ahead.alias("dst"), F.lit(1).cast("long").alias("w")).where("dst is not null")


@_graph(
    """SELECT src, dst, count(*) AS w FROM (
  SELECT a.doc_id AS src, b.doc_id AS dst FROM shingles a JOIN shingles b ON a.h = b.h AND a.doc_id < b.doc_id WHERE a.n <= 50
  UNION ALL SELECT first AS src, doc_id AS dst FROM shingles WHERE n > 50 AND doc_id > first) GROUP BY 1, 2 HAVING count(*) >= 3""",
    "sum",
)
def near_dup(spark: SparkSession, sf: str) -> DataFrame:
    """Documents that share at least three 8-word shingles.  A shingle of more than ``HOT`` documents links each of them to the first, not all pairs."""
    words = F.filter(F.split(F.lower("text"), r"\s+"), lambda x: x != "")
    docs = table(spark, sf, "documents").select("doc_id", words.alias("words")).where(F.size("words") >= 8)
    places = F.transform(F.sequence(F.lit(1), F.size("words") - 7), lambda i: text_id(F.array_join(F.slice("words", i, 8), " ")))
    shingles = docs.select("doc_id", F.explode(F.array_distinct(places)).alias("h"))
    held_by = shingles.groupBy("h").agg(F.count(F.lit(1)).alias("n"), F.min("doc_id").alias("first")).where("n > 1")
    kept = shingles.join(held_by, "h")
    few, many = kept.where(F.col("n") <= HOT), kept.where(F.col("n") > HOT)
    pairs = few.select("h", F.col("doc_id").alias("src")).join(few.select("h", F.col("doc_id").alias("dst")), "h").where("src < dst").select("src", "dst")
    pairs = pairs.unionByName(many.where("doc_id > first").select(F.col("first").alias("src"), F.col("doc_id").alias("dst")))
    return pairs.groupBy("src", "dst").agg(F.count(F.lit(1)).alias("w")).where("w >= 3")


@_graph("SELECT src, dst, greatest(dot, 1000) // 1000 AS w FROM nearest")
def knn(spark: SparkSession, sf: str) -> DataFrame:
    """Vectors and their nearest ones among those that share a bounded cell, weighted by the cosine in thousandths, one at least."""
    nearest = cell_neighbours(table(spark, sf, "embeddings").select(F.col("vec_id").alias("vid"), F.col("embedding").alias("vector")))
    return nearest.select("src", "dst", F.expr("greatest(dot, 1000L) div 1000").alias("w"))


#: Common table expressions some definitions need before their own.
PREPARE = {
    "geo": """geo_points AS (SELECT c_custkey AS k, CAST('0x' || substr(md5('x' || c_custkey), 1, 4) AS BIGINT) AS x, CAST('0x' || substr(md5('y' || c_custkey), 1, 4) AS BIGINT) AS y FROM customer),
geo_radius AS (SELECT (16 * 4294967296) // CAST(round(3.14159265 * count(*)) AS BIGINT) AS r2 FROM customer)""",
    "near_dup": """words AS (SELECT doc_id, list_filter(regexp_split_to_array(lower(text), '\\s+'), lambda x: x <> '') AS ws FROM documents),
all_shingles AS (SELECT DISTINCT doc_id, CAST('0x' || substr(md5(array_to_string(ws[i:i + 7], ' ')), 1, 15) AS BIGINT) AS h FROM (SELECT doc_id, ws, unnest(range(1, len(ws) - 6)) AS i FROM words WHERE len(ws) >= 8)),
shingles AS (SELECT doc_id, h, n, first FROM (SELECT doc_id, h, count(*) OVER (PARTITION BY h) AS n, min(doc_id) OVER (PARTITION BY h) AS first FROM all_shingles) WHERE n > 1)""",
    "knn": cells_sql("embeddings", "vec_id", "embedding"),
}


#: Orders in which neighbours lie close together, of graphs whose ids are no such order.
PLACES = {"geo": geo_places}


def build(name: str, spark: SparkSession, sf_dir: str) -> Graph:
    directed = name in DIRECTED
    g = Graph.from_edges(BUILDERS[name](spark, sf_dir), directed, COMBINE[name], name)
    return replace(g, places=PLACES[name](spark, sf_dir)) if name in PLACES else g


def edges_sql(name: str) -> str:
    """CTEs, without the leading WITH, ending in ``edges``."""
    raw = f"raw AS ({RAW_SQL[name]})"
    both = "SELECT src, dst, w FROM raw" if name in DIRECTED else "SELECT src, dst, w FROM raw UNION ALL SELECT dst, src, w FROM raw"
    edges = f"edges AS MATERIALIZED (SELECT src, dst, CAST({COMBINE[name]}(w) AS BIGINT) AS w FROM ({both}) WHERE src <> dst GROUP BY src, dst)"
    return ",\n".join([*([PREPARE[name]] if name in PREPARE else []), raw, edges])
