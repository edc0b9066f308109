"""Colouring and maximal independent sets by local maxima of a per-round hash.

The hash is a pure function of (round, vertex), so nothing is stored and both ends of an edge
agree; ties go to the larger id.  Coloured or decided vertices leave the edges too, so they
block nobody.  What is alive shrinks every round; once it is under a counted bound, the
remaining rounds of a colouring run in one task, by the same rule.  A dense core takes as many
rounds as it has colours, each of them over nearly all its edges; in the task a vertex asks
only until one neighbour outdoes it, so a round's work goes with its vertices.
"""

from __future__ import annotations

import time
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..digest import heads, laid_out
from ..graph import Graph
from ..plans.loop import Rings, Round, Run
from ..storage import cut, rows


def vertex_hash(tag: str, r: int, vid: Column) -> Column:
    return F.conv(F.substring(F.md5(F.concat(F.lit(f"{tag}:{r}:"), vid.cast("string"))), 1, 8), 16, 10).cast("long")


def ranked(tag: str, r: int, vid: str) -> Column:
    return F.struct(vertex_hash(tag, r, F.col(vid)).alias("h"), F.col(vid).alias("v"))


def winners(vertices: DataFrame, edges: DataFrame, tag: str, r: int, largest: bool = True) -> DataFrame:
    """Vertices whose hash beats all their neighbours'; those without neighbours win."""
    best = (F.max if largest else F.min)(ranked(tag, r, "dst"))
    rivals = edges.groupBy(F.col("src").alias("vid")).agg(best.alias("rival"))
    own = ranked(tag, r, "vid")
    beats = own > F.col("rival") if largest else own < F.col("rival")
    return vertices.join(rivals, "vid", "left").where(F.col("rival").isNull() | beats).select("vid")


def without(edges: DataFrame, gone: DataFrame) -> DataFrame:
    left = edges.join(gone.select(F.col("vid").alias("src")), "src", "left_anti")
    return left.join(gone.select(F.col("vid").alias("dst")), "dst", "left_anti").select("src", "dst")


#: Up to so many (directed) edges and vertices, counted, one task holds what is left in arrays (22.8 million edges: 700 to 854 MB in its Python process).
TAIL_EDGES, TAIL_VERTICES = 1 << 25, 1 << 22


def numbered(names: np.ndarray, vid: np.ndarray) -> np.ndarray:
    """Places of ``vid`` in the sorted ``names``; by a table where ids are dense."""
    if len(names) and int(names[-1]) - int(names[0]) < 4 * len(names):
        table = np.zeros(names[-1] - names[0] + 1, np.int32)
        table[names - names[0]] = np.arange(len(names))
        return table[vid - names[0]]
    return np.searchsorted(names, vid).astype(np.int32)


class Lists:
    """Out-neighbours of vertices 0 to n-1, packed; those that left are dropped once as many entries have been read as there are."""

    def __init__(self, a: np.ndarray, b: np.ndarray, n: int, mirrored: bool):
        pairs = np.empty(len(a) * (2 if mirrored else 1), np.int64)
        pairs[: len(a)] = a
        pairs[: len(a)] <<= 32
        pairs[: len(a)] |= b
        if mirrored:
            pairs[len(a) :] = b
            pairs[len(a) :] <<= 32
            pairs[len(a) :] |= a
        pairs.sort()
        self.first = np.searchsorted(pairs, np.arange(n + 1) << 32)
        self.goal = pairs.astype(np.int32)  # the lower half
        self.read = 0

    def drop(self, alive: np.ndarray) -> None:
        kept = np.repeat(alive, np.diff(self.first))
        kept &= alive[self.goal]
        before = np.zeros(len(kept) + 1, np.int64)
        np.cumsum(kept, out=before[1:])
        self.first, self.goal, self.read = before[self.first], self.goal[kept], 0

    def outdone(self, some: np.ndarray, key: np.ndarray) -> np.ndarray:
        """Which of ``some`` have a neighbour of a larger key.  Neighbours are asked one, two, four at a time, until one is larger."""
        lost = np.zeros(len(some), bool)
        own, at, end = key[some], self.first[some], self.first[some + 1]
        who, step = np.flatnonzero(at < end), 1
        while len(who):
            counts = np.minimum(end[who] - at[who], step)
            starts = np.cumsum(counts) - counts
            asked = np.arange(counts.sum()) + np.repeat(at[who] - starts, counts)
            beaten = np.maximum.reduceat(key[self.goal[asked]], starts) > own[who]
            self.read += len(asked)
            lost[who[beaten]] = True
            at[who] += counts
            who, step = who[~beaten & (at[who] < end[who])], 2 * step
        return lost


def remaining_rounds(src: np.ndarray, dst: np.ndarray, vid: np.ndarray, first: int, rehash: bool, two_sided: bool, mirrored: bool = False) -> np.ndarray:
    """Colours of ``vid`` by the rounds from ``first`` on, in arrays; ``mirrored``: each edge is given once and holds both ways."""
    color = np.full(len(vid), -1, np.int32)
    order = np.argsort(vid)
    names = vid[order]
    src = numbered(names, src)  # the wide ids are let go
    dst = numbered(names, dst)
    lists = Lists(src, dst, len(names), mirrored)
    del src, dst
    alive, left, r = np.ones(len(names), bool), np.arange(len(names)), first
    key, contrary = np.zeros(len(names), np.uint64), np.zeros(len(names), np.uint64)  # 0 once a vertex has left
    words, width = np.zeros((0, 0), np.uint32), -1
    while len(left):
        if rehash or r == first:
            front = f"c:{r if rehash else 0}:".encode()
            if len(front) != width:
                words, width = laid_out(names, len(front)), len(front)
            key[left] = heads(front, words[:, left]).astype(np.uint64) << np.uint64(32) | left.astype(np.uint64)
        lost = lists.outdone(left, key)
        color[order[left[~lost]]] = 2 * r if two_sided else r
        if two_sided:
            contrary[left] = ~key[left]
            rest = np.flatnonzero(lost)
            least = rest[~lists.outdone(left[rest], contrary)]
            color[order[left[least]]] = 2 * r + 1
            lost[least] = False
        gone, left = left[~lost], left[lost]
        alive[gone], key[gone], contrary[gone] = False, 0, 0
        if lists.read >= len(lists.goal):
            lists.drop(alive)
        r += 1
    return color


def joined(parts: list[np.ndarray]) -> np.ndarray:
    out = np.concatenate(parts)
    parts.clear()
    return out


def tail(alive: DataFrame, edges: DataFrame, r: int, rehash: bool, two_sided: bool, directed: bool) -> DataFrame:
    """(vid, color) of all that is left, in one task: its size has been counted."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        vids, srcs, dsts = [], [], []
        for batch in batches:
            src, dst = batch.columns
            vids.append(src.filter(dst.is_null()).to_numpy())
            srcs.append(src.filter(dst.is_valid()).to_numpy())
            dsts.append(dst.drop_null().to_numpy())
        if vids:
            vid = np.concatenate(vids)
            made = remaining_rounds(joined(srcs), joined(dsts), vid, r, rehash, two_sided, not directed)
            yield pa.RecordBatch.from_arrays([pa.array(vid), pa.array(made)], names=["vid", "color"])

    once = edges if directed else edges.where("src < dst")
    rows_ = once.select("src", "dst").unionByName(alive.select(F.col("vid").alias("src"), F.lit(None).cast("long").alias("dst")))
    return rows_.repartition(1).mapInArrow(run, "vid long, color int")


def color(g: Graph, max_rounds: int | None = None, rehash: bool = True, two_sided: bool = False, vertices: DataFrame | None = None, tail_edges: int = TAIL_EDGES) -> Run:
    """(vid, color): adjacent vertices differ; vertices left at the cap have -1.

    rehash     a new hash each round; otherwise the first one is kept.
    two_sided  local minima take a colour of their own in the same round.
    tail_edges the last rounds run in one task once no more edges (and ``TAIL_VERTICES`` vertices) are alive; 0 turns that off.
    """
    alive, got = cut((vertices if vertices is not None else g.vertices).select("vid"), "alive", n=rows())
    edges, live = g.edges.select("src", "dst"), {"n": g.edges.count()}
    store = Rings(g.spark, "colors", "vid long, color int")
    rounds: list[Round] = []
    left, r = got["n"], 0
    while left and (max_rounds is None or r < max_rounds):
        began = time.perf_counter()
        if max_rounds is None and live["n"] <= tail_edges and left <= TAIL_VERTICES and tail_edges:
            store.append(tail(alive, edges, r, rehash, two_sided, g.directed), r)
            rounds.append(Round("color", g.name, "tail", r, left, live["n"], 0, (time.perf_counter() - began) * 1000))
            left = 0
            break
        turn = r if rehash else 0
        won = winners(alive, edges, "c", turn).withColumn("color", F.lit(2 * r if two_sided else r))
        if two_sided:
            low = winners(alive.join(won, "vid", "left_anti"), edges, "c", turn, largest=False).withColumn("color", F.lit(2 * r + 1))
            won = won.unionByName(low)
        taken = store.append(won, r, n=rows())["n"]
        ring = store.ring(r)
        alive, _ = cut(alive.join(ring, "vid", "left_anti"), "alive")
        touched = live["n"]
        edges, live = cut(without(edges, ring), "edges", n=rows())
        rounds.append(Round("color", g.name, "two-sided" if two_sided else "max", r, left, touched, left - taken, (time.perf_counter() - began) * 1000))
        left, r = left - taken, r + 1
    colored = store.all().select("vid", "color") if store.rounds else alive.withColumn("color", F.lit(-1))
    result = colored.unionByName(alive.withColumn("color", F.lit(-1))) if left and store.rounds else colored
    return Run(result, rounds, not left)


def mis(g: Graph, max_rounds: int | None = None, vertices: DataFrame | None = None) -> Run:
    """(vid, in_set): a maximal independent set; undecided vertices at the cap count as outside (``converged`` is False)."""
    everyone = (vertices if vertices is not None else g.vertices).select("vid")
    alive, got = cut(everyone, "alive", n=rows())
    edges = g.edges.select("src", "dst")
    store = Rings(g.spark, "mis", "vid long, in_set boolean")
    rounds: list[Round] = []
    left, r = got["n"], 0
    while left and (max_rounds is None or r < max_rounds):
        began = time.perf_counter()
        won, _ = cut(winners(alive, edges, "m", r), "won")
        beside = edges.join(won.select(F.col("vid").alias("src")), "src", "left_semi").select(F.col("dst").alias("vid")).distinct()
        decided = won.withColumn("in_set", F.lit(True)).unionByName(beside.withColumn("in_set", F.lit(False)))
        taken = store.append(decided, r, n=rows())["n"]
        ring = store.ring(r)
        alive, _ = cut(alive.join(ring, "vid", "left_anti"), "alive")
        edges, _ = cut(without(edges, ring), "edges")
        rounds.append(Round("mis", g.name, "max", r, left, 0, left - taken, (time.perf_counter() - began) * 1000))
        left, r = left - taken, r + 1
    inside = store.all().select("vid", "in_set") if store.rounds else alive.withColumn("in_set", F.lit(False))
    result = inside.unionByName(alive.withColumn("in_set", F.lit(False))) if left and store.rounds else inside
    return Run(result, rounds, not left)
