"""Graphs as edge tables: one row per directed edge, ``(src, dst, w)`` with 64-bit ids and weights."""

from __future__ import annotations

from dataclasses import dataclass, replace
from functools import cached_property

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import storage

EDGE_COLUMNS = ("src", "dst", "w")
EDGE_SCHEMA = T.StructType([T.StructField(c, T.LongType()) for c in EDGE_COLUMNS])


class GraphSchemaError(ValueError):
    """An edge table lacks a column or has one of another type."""


def checked(edges: DataFrame) -> DataFrame:
    kinds = dict(edges.dtypes)
    for c in ("src", "dst"):
        if kinds.get(c) != "bigint":
            raise GraphSchemaError(f"{c} must be BIGINT, found {kinds.get(c)}")
    if "w" not in kinds:
        edges = edges.withColumn("w", F.lit(1).cast("long"))
    return edges.select("src", "dst", "w")


def normalize_edges(raw: DataFrame, combine: str = "min", directed: bool = False) -> DataFrame:
    """Simple graph: no loops, no repeats (weights combined by ``combine``), both directions unless ``directed``."""
    rows = checked(raw).where("src <> dst")
    weight = {"min": F.min, "max": F.max, "sum": F.sum}[combine]("w")
    ends = [F.col("src"), F.col("dst")] if directed else [F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst")]
    once = rows.groupBy(*ends).agg(weight.cast("long").alias("w"))
    if directed:
        return once
    ways = F.array(F.struct("src", "dst"), F.struct(F.col("dst").alias("src"), F.col("src").alias("dst")))
    return once.select(F.explode(ways).alias("way"), "w").select("way.src", "way.dst", "w")  # mirrored last: half the rows meet


@dataclass(frozen=True)
class Graph:
    """Topology with its derived tables.  ``edges`` is normalised; ``stored()`` writes it once for iterative use.

    ``places`` (vid, place) is an order in which neighbours lie close together, where ids are no such order (``algos/local.py``).
    """

    edges: DataFrame
    directed: bool = False
    name: str = "graph"
    places: DataFrame | None = None

    @classmethod
    def from_edges(cls, raw: DataFrame, directed: bool = False, combine: str = "min", name: str = "graph") -> Graph:
        return cls(normalize_edges(raw, combine, directed), directed, name)

    @property
    def spark(self):
        return self.edges.sparkSession

    def stored(self) -> Graph:
        return replace(self, edges=storage.cut(self.edges, f"edges-{self.name}")[0])

    @cached_property
    def degrees(self) -> DataFrame:
        """(vid, out_deg, in_deg) of every vertex that has an edge; an undirected graph counts each side once."""
        out = self.edges.groupBy(F.col("src").alias("vid")).agg(F.count(F.lit(1)).alias("out_deg"))
        if not self.directed:
            return out.withColumn("in_deg", F.col("out_deg"))
        into = self.edges.groupBy(F.col("dst").alias("vid")).agg(F.count(F.lit(1)).alias("in_deg"))
        zero = F.lit(0).cast("long")
        return out.join(into, "vid", "full").select("vid", F.coalesce("out_deg", zero).alias("out_deg"), F.coalesce("in_deg", zero).alias("in_deg"))

    @cached_property
    def vertices(self) -> DataFrame:
        ends = self.edges.select(F.col("src").alias("vid"))
        if self.directed:
            ends = ends.union(self.edges.select("dst"))
        return ends.distinct()

    @cached_property
    def reverse(self) -> DataFrame:
        """Edges by destination: the in-neighbour layout.  The same rows when undirected."""
        return self.edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "w") if self.directed else self.edges

    def neighbours(self, direction: str = "out") -> DataFrame:
        if direction not in ("out", "in"):
            raise ValueError(f"direction is 'out' or 'in', not {direction!r}")
        return self.edges if direction == "out" else self.reverse

    @cached_property
    def adjacency(self) -> DataFrame:
        """(vid, neighbours): one sorted array per vertex, chunked so that a hub never is one huge row."""
        return adjacency_chunks(self.edges)

    def lists(self, direction: str = "out") -> DataFrame:
        """(src, deg, items): neighbours with weights in arrays of at most about 4096, written once for all expansions."""
        return self._lists[direction if self.directed else "out"]

    def list_sizes(self, direction: str = "out") -> DataFrame:
        """(src, deg), one row a vertex, out of the stored lists."""
        return self.lists(direction).groupBy("src").agg(F.max("deg").alias("deg"))

    @cached_property
    def _lists(self) -> dict[str, DataFrame]:
        return {way: storage.cut(weighted_chunks(self.neighbours(way)), "lists")[0] for way in (("out", "in") if self.directed else ("out",))}

    @cached_property
    def numbered(self) -> DataFrame:
        """(src, rank, dst): each edge with its place among its vertex's, written once; what an offset array gives by address."""
        from .operators import blocks

        placed, _ = blocks.exclusive_scan(self.edges.select("src", "dst"), ["src", "dst"], F.lit(1).cast("long"))
        starts = placed.groupBy("src").agg(F.min("offset").alias("start"))
        return storage.cut(placed.join(starts, "src").select("src", (F.col("offset") - F.col("start")).alias("rank"), "dst"), "numbered")[0]

    def with_eid(self) -> DataFrame:
        """Edges numbered from 1 in (src, dst) order, without a one-task sort."""
        from .operators import blocks

        numbered, _ = blocks.exclusive_scan(self.edges, ["src", "dst"], F.lit(1).cast("long"))
        return numbered.select("src", "dst", "w", (F.col("offset") + 1).alias("eid"))

    def largest_hub(self) -> int:
        """Vertex of the largest out-degree, the smallest id among equals; raises on an empty graph."""
        top = self.degrees.orderBy(F.desc("out_deg"), "vid").first()
        if top is None:
            raise ValueError("the graph has no vertices")
        return top.vid

    def smallest_vertex(self) -> int:
        found = self.edges.agg(F.min(F.least("src", "dst")).alias("v")).first().v
        if found is None:
            raise ValueError("the graph has no vertices")
        return found


def weighted_chunks(edges: DataFrame, chunk: int = 4096) -> DataFrame:
    """(src, deg, items): arrays of (dst, w), a hub's dealt over as many rows as its degree needs."""
    sizes = edges.groupBy("src").agg(F.count(F.lit(1)).alias("deg"))
    parts = F.ceil(F.col("deg") / chunk).cast("long")
    spread = edges.join(sizes, "src").withColumn("part", F.pmod(F.xxhash64("dst"), parts))
    return spread.groupBy("src", "part").agg(F.first("deg").alias("deg"), F.collect_list(F.struct("dst", "w")).alias("items")).select("src", "deg", "items")


def adjacency_chunks(edges: DataFrame, chunk: int = 4096) -> DataFrame:
    """(vid, chunk, neighbours): arrays of about ``chunk`` neighbours, so a hub is spread over many rows and tasks."""
    fan = edges.groupBy("src").agg(F.count(F.lit(1)).alias("deg")).where(F.col("deg") > chunk).select("src", F.ceil(F.col("deg") / chunk).cast("long").alias("parts"))
    spread = edges.join(fan, "src", "left").withColumn("chunk", F.coalesce(F.pmod(F.xxhash64("dst"), F.col("parts")), F.lit(0).cast("long")))
    return spread.groupBy(F.col("src").alias("vid"), "chunk").agg(F.sort_array(F.collect_list("dst")).alias("neighbours"))
