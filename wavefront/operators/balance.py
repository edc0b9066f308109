"""How the work of an expansion is dealt to tasks.  All strategies return the same rows.

edges     one row per edge is the unit of work (balance on the output frontier)
vertices  one row per frontier vertex, its neighbours in the graph's stored arrays (balance on the input frontier)
classes   small, medium and hub vertices go different ways: arrays, edge rows, salted edge rows
auto      vertices for small mean degree, otherwise edges, by the stored degrees
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

SMALL_DEGREE, HUB_DEGREE, SALTS = 8, 256, 16
SMALL_MEAN = 6.0


def by_edges(frontier: DataFrame, g, direction: str = "out") -> DataFrame:
    return frontier.join(g.neighbours(direction), "src")


def by_vertices(frontier: DataFrame, g, direction: str = "out", degrees: str | None = None) -> DataFrame:
    """The frontier meets the lists that the graph keeps, built once and not at each call; ``degrees`` narrows them at the scan."""
    lists = g.lists(direction) if degrees is None else g.lists(direction).where(degrees)
    dealt = frontier.join(lists.select("src", "items"), "src")
    return dealt.select(*frontier.columns, F.explode("items").alias("item")).select(*frontier.columns, "item.dst", "item.w")


def by_classes(frontier: DataFrame, g, direction: str = "out") -> DataFrame:
    classed = frontier.join(g.list_sizes(direction), "src")
    small = by_vertices(frontier, g, direction, f"deg <= {SMALL_DEGREE}")
    middle = by_edges(classed.where(f"deg > {SMALL_DEGREE} and deg <= {HUB_DEGREE}").drop("deg"), g, direction)
    hubs = by_salt(classed.where(f"deg > {HUB_DEGREE}").drop("deg"), g, direction)
    return small.unionByName(middle).unionByName(hubs)


def by_salt(frontier: DataFrame, g, direction: str = "out", salts: int = SALTS) -> DataFrame:
    """A hub's edges meet ``salts`` copies of the hub in as many tasks."""
    spread = g.neighbours(direction).withColumn("salt", F.pmod(F.xxhash64("dst"), F.lit(salts)).cast("int"))
    copies = frontier.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    return copies.join(spread, ["src", "salt"]).drop("salt")


def choose(frontier_size: int, edges_out: int) -> str:
    """The rule of ``auto``: small frontiers of small mean degree are dealt by vertex."""
    return "vertices" if frontier_size and edges_out / frontier_size <= SMALL_MEAN else "edges"


def by_rule(frontier: DataFrame, g, direction: str = "out") -> DataFrame:
    sizes = g.list_sizes(direction).join(frontier.select("src").distinct(), "src", "left_semi")
    found = sizes.agg(F.count(F.lit(1)).alias("n"), F.sum("deg").alias("m")).first()
    return STRATEGIES[choose(found.n, found.m or 0)](frontier, g, direction)


STRATEGIES = {"edges": by_edges, "vertices": by_vertices, "classes": by_classes, "salt": by_salt, "auto": by_rule}

__all__ = ["STRATEGIES", "by_classes", "by_edges", "by_rule", "by_salt", "by_vertices", "choose"]
