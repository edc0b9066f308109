"""The multi-pass advance: degrees, prefix sum, search and expansion as separate, written passes."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..graph import Graph
from ..operators import blocks
from ..storage import cut


def expand(g: Graph, frontier: DataFrame) -> DataFrame:
    """(src, dst, out_pos): the rows of the fused expansion by separate passes over written results.

    Degrees, a prefix sum over them, the search that gives every output place its vertex and rank, and the look-up of that
    rank in the graph's numbered neighbour lists.  None of the fused operator runs here.
    """
    lengths, _ = cut(frontier.select(F.col("vid").alias("src")).join(g.edges, "src").groupBy("src").agg(F.count(F.lit(1)).alias("deg")), "lengths")
    offsets, _ = cut(blocks.exclusive_scan(lengths, ["src"], F.col("deg"))[0], "offsets")
    slots, _ = cut(offsets.withColumn("rank", F.explode(F.sequence(F.lit(0).cast("long"), F.col("deg") - 1))).select("src", "rank", (F.col("offset") + F.col("rank")).alias("out_pos")), "slots")
    return slots.join(g.numbered, ["src", "rank"]).select("src", "dst", "out_pos")
