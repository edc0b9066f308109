"""Triangle counting: intersections of neighbour lists along edges oriented from small to large degree."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..graph import Graph
from ..storage import cut


def oriented(g: Graph) -> DataFrame:
    """(u, v) with u before v by (degree, id): out-lists are short even at hubs."""
    d = g.degrees.select("vid", "out_deg")
    e = g.edges.where("src < dst").select("src", "dst")
    e = e.join(d.select(F.col("vid").alias("src"), F.col("out_deg").alias("ds")), "src").join(d.select(F.col("vid").alias("dst"), F.col("out_deg").alias("dd")), "dst")
    ahead = F.struct("ds", "src") < F.struct("dd", "dst")
    return e.select(F.when(ahead, F.col("src")).otherwise(F.col("dst")).alias("u"), F.when(ahead, F.col("dst")).otherwise(F.col("src")).alias("v"))


def corners(g: Graph) -> DataFrame:
    """(u, v, x): each triangle once."""
    e, _ = cut(oriented(g), "oriented")
    wedges = e.join(e.select("u", F.col("v").alias("x")), "u").where("v <> x")
    return wedges.join(e.select(F.col("u").alias("v"), F.col("v").alias("x")), ["v", "x"]).select("u", "v", "x")


def triangles(g: Graph, per_vertex: bool = False) -> DataFrame:
    """(n_triangles), or (vid, n_triangles) with zeros for vertices in none."""
    found = corners(g)
    if not per_vertex:
        return found.agg(F.count(F.lit(1)).alias("n_triangles"))
    each = found.select(F.explode(F.array("u", "v", "x")).alias("vid")).groupBy("vid").agg(F.count(F.lit(1)).alias("n"))
    return g.vertices.join(each, "vid", "left").select("vid", F.coalesce("n", F.lit(0).cast("long")).alias("n_triangles"))
