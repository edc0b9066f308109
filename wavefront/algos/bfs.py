"""Breadth-first levels: push, pull, direction-switching and idempotent, from one or many sources."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import functions as F

from ..graph import Graph
from ..operators import frontier as fr
from ..operators import ops
from ..plans.loop import FrontierLoop, Rings, Run, choose_direction
from ..storage import rows


def bfs(
    g: Graph,
    sources: int | Sequence[int],
    direction: str = "push",
    idempotent: bool = False,
    culling: str = "heuristic",
    balance: str = "edges",
    early_exit: str = "semi",
    alpha: float = 1.0,
    with_pred: bool = False,
    include_unreached: bool = False,
    max_rounds: int | None = None,
    measure: bool = False,
) -> Run:
    """(vid, level[, pred]): hops from the nearest source.

    direction   ``push``, ``pull`` or ``auto`` (pull once fewer vertices are unvisited than in the frontier).
    idempotent  leave repeats in the frontier instead of an exact dedupe; ``culling`` names the cheap filter.
    with_pred   the smallest neighbour one level up (null at sources).
    measure     also count the edges each round went through (one job after the run).
    A source outside the graph raises ``ValueError`` before the first round.
    """
    if direction not in ("push", "pull", "auto"):
        raise ValueError(f"direction is 'push', 'pull' or 'auto', not {direction!r}")
    sources = [sources] if isinstance(sources, int) else sorted(set(sources))
    start = fr.of_vertices(g.spark, sources)
    known = g.vertices.join(F.broadcast(start), "vid", "left_semi").count()
    if known < len(sources):
        raise ValueError("a source is not in the graph")
    n_vertices = g.vertices.count() if direction != "push" else 0
    rings = Rings(g.spark, "bfs", "vid long")
    rings.append(start, 0)
    reached = [len(sources)]

    def step(r: int, size: int) -> int:
        frontier = rings.ring(r)
        way = choose_direction(n_vertices - reached[0], size, alpha) if direction == "auto" else direction
        if way == "pull":
            unvisited = fr.complement(g.vertices, rings.all())
            found = ops.pull(g, unvisited, frontier, early_exit)
            got = rings.append(found, r + 1, n=rows())["n"]
        else:
            visits = ops.expand(g, frontier, dedup=False, balance=balance)
            if idempotent:
                fresh = ops.select(ops.unseen(visits, rings.all()), dedup=culling)  # repeats among the visited meet only rows that go anyway
            else:
                fresh = ops.unseen(visits.distinct(), rings.all())
            got = rings.append(fresh, r + 1, n=rows())["n"]
        reached[0] += got
        return got

    variant = f"{direction}{'-idempotent' if idempotent else ''}"
    loop = FrontierLoop("bfs", g.name, variant, max_rounds).run(step, len(sources))
    levels = rings.all().withColumnRenamed("ring", "level")
    if idempotent:
        levels = levels.groupBy("vid").agg(F.min("level").alias("level"))
    if measure:
        touched = {r.level: r.n for r in levels.join(g.degrees, "vid").groupBy("level").agg(F.sum("out_deg").alias("n")).collect()}  # one row per round
        for done in loop.rounds:
            done.edges_touched = touched.get(done.round, 0)
    if with_pred:
        levels = with_parents(g, levels)
    if include_unreached:
        levels = g.vertices.join(levels, "vid", "left")
    return Run(levels, loop.rounds, loop.converged)


def with_parents(g: Graph, levels):
    """Adds ``pred``, the smallest in-neighbour one level up."""
    up = g.reverse.select(F.col("src").alias("vid"), F.col("dst").alias("parent")).join(levels.select(F.col("vid").alias("parent"), F.col("level").alias("parent_level")), "parent")
    best = up.join(levels, "vid").where("parent_level = level - 1").groupBy("vid").agg(F.min("parent").alias("pred"))
    return levels.join(best, "vid", "left").select("vid", "level", "pred")


def bfs_unrolled(g: Graph, source: int, hops: int = 4, max_rounds: int | None = None) -> Run:
    """(vid, level): the same levels as ``bfs``, with ``hops`` rounds planned lazily in each job.

    For long diameters and small frontiers, where a job's fixed price is most of a round; each hop repeats the plan of the
    hops before it inside its job, so a few hops are best.
    """
    start = fr.of_vertices(g.spark, [source])
    if g.vertices.join(F.broadcast(start), "vid", "left_semi").isEmpty():
        raise ValueError("the source is not in the graph")
    store = Rings(g.spark, "bfs", "vid long, level int")
    store.append(start.withColumn("level", F.lit(0)), 0)
    done = [0]

    def step(r: int, size: int) -> int:
        frontier, met = store.ring(r).where(F.col("level") == done[0]).select("vid"), store.all().select("vid")
        found = None
        for k in range(1, hops + 1):
            frontier = ops.unseen(ops.expand(g, frontier), met)
            met = met.unionByName(frontier)
            here = frontier.withColumn("level", F.lit(done[0] + k))
            found = here if found is None else found.unionByName(here)
        done[0] += hops
        got = store.append(found, r + 1, last=F.count_if(F.col("level") == done[0]))
        return got["last"]

    cap = None if max_rounds is None else -(-max_rounds // hops)
    loop = FrontierLoop("bfs", g.name, f"unrolled-{hops}", cap).run(step, 1)
    return Run(store.all().select("vid", "level"), loop.rounds, loop.converged)
