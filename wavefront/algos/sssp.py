"""Shortest paths: relax-and-filter, and delta-stepping with a near and a far frontier.

Distances live in an append-only log of improvements; the current distance of a vertex is
its least entry.  The log is compacted when it outgrows the state it describes.
"""

from __future__ import annotations

import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..graph import Graph
from ..operators import frontier as fr
from ..operators import ops
from ..plans.loop import Rings, Round, Run
from ..storage import cut, rows

COMPACT_EVERY = 8


def sssp(g: Graph, source: int, delta: int | float | None = None, with_pred: bool = False, max_rounds: int | None = None, allow_negative: bool = False) -> Run:
    """(vid, dist[, pred]) of every vertex reachable from ``source``.

    delta  None relaxes the whole frontier each round; a number splits it: near items (distance below the moving
           threshold) are relaxed now, far ones wait.  Infinity is the same as None; zero or less raises.
    pred   the smallest in-neighbour on a shortest path (null at the source).
    Negative weights raise unless allowed; then rounds are capped at the vertex count and ``converged`` tells of a cycle.
    """
    if delta is not None and delta <= 0:
        raise ValueError("delta must be positive")
    start = fr.of_vertices(g.spark, [source]).withColumn("dist", F.lit(0).cast("long"))
    if g.vertices.join(F.broadcast(start), "vid", "left_semi").isEmpty():
        raise ValueError("the source is not in the graph")
    if not g.edges.where("w < 0").isEmpty():
        if not allow_negative:
            raise ValueError("the graph has a negative weight")
        max_rounds = min(max_rounds or 1 << 62, g.vertices.count())
    split = delta is not None and delta != float("inf")
    log = Rings(g.spark, "sssp", "vid long, dist long")
    log.append(start, 0)
    near, near_size, far, far_size, limit = log.ring(0), 1, None, 0, delta
    rounds: list[Round] = []
    r, stored, converged = 0, 1, True
    while near_size or far_size:
        if max_rounds is not None and r >= max_rounds:
            converged = False
            break
        began = time.perf_counter()
        state = log.all().groupBy("vid").agg(F.min("dist").alias("dist"))
        if not near_size:  # move the threshold to the next bucket that holds something
            alive = far.join(state.withColumnRenamed("dist", "now"), "vid").where("dist = now").drop("now").distinct()
            least = alive.agg(F.min("dist").alias("d")).first().d
            if least is None:
                break
            limit = (least // delta + 1) * delta
            marked, got = cut(fr.split_priority(alive, F.col("dist"), limit), "buckets", near=F.count_if("is_near"), far=F.count_if(~F.col("is_near")))
            near, far, near_size, far_size = fr.near(marked), fr.far(marked), got["near"], got["far"]
        reach = ops.expand(g, near, apply={"cand": F.col("dist") + F.col("w")}, emit=None)
        best = reach.groupBy("vid").agg(F.min("cand").alias("cand"))
        better = best.join(state, "vid", "left").where("dist is null or cand < dist").select("vid", F.col("cand").alias("dist"))
        improved = log.append(better, r + 1, n=rows())["n"]
        size_in = near_size
        stored += improved
        fresh = log.ring(r + 1)
        if split:
            waiting = fr.split_priority(fresh, F.col("dist"), limit)
            pool = waiting if far is None else waiting.unionByName(far.withColumn("is_near", F.lit(False)))
            marked, got = cut(pool, "buckets", near=F.count_if("is_near"), far=F.count_if(~F.col("is_near")))
            near, far, near_size, far_size = fr.near(marked), fr.far(marked), got["near"], got["far"]
        else:
            near, near_size = fresh, improved
        if (r + 1) % COMPACT_EVERY == 0:
            log = log.compacted(log.all().groupBy("vid").agg(F.min("dist").alias("dist")), r + 1)
            if not split:
                near, _ = cut(near, "near")
        rounds.append(Round("sssp", g.name, "delta" if split else "relax", r, size_in, 0, improved, (time.perf_counter() - began) * 1000))
        r += 1
    result = log.all().groupBy("vid").agg(F.min("dist").alias("dist"))
    if with_pred:
        result = with_predecessors(g, cut(result, "dist")[0], source)
    return Run(result, rounds, converged)


def with_predecessors(g: Graph, dist: DataFrame, source: int) -> DataFrame:
    """Adds ``pred``: the neighbour that achieves the distance, the smallest of them; atomic with the final distances."""
    into = g.reverse.select(F.col("src").alias("vid"), F.col("dst").alias("via"), "w").join(dist.select(F.col("vid").alias("via"), F.col("dist").alias("via_dist")), "via")
    best = into.join(dist, "vid").where((F.col("via_dist") + F.col("w") == F.col("dist")) & (F.col("vid") != source)).groupBy("vid").agg(F.min("via").alias("pred"))
    return dist.join(best, "vid", "left").select("vid", "dist", "pred")
