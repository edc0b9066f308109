"""Levels and distances by blocks: to a fixpoint inside each block, messages between blocks.

On graphs of long diameter a round costs its fixed price whatever it holds.  Here the vertices
are dealt into blocks of bounded size by ranges of their places (their ids, where the graph names
no better order); neighbouring blocks that one task can hold make a part.  A task runs the blocks of
its part that got a message until nothing changes inside them (relaxations of whole frontiers in
arrays), carries messages between them, and goes on until none is left in the part; what its border
vertices offer to other parts travels.  Rounds count crossings of parts, not hops or blocks; a graph of one part
ends in one round.  Only parts with messages are read, as arrays packed once.
"""

from __future__ import annotations

import io
import time
from dataclasses import replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..graph import Graph
from ..operators import frontier as fr
from ..plans.loop import Rings, Round, Run
from ..storage import cut, rows

BLOCK_EDGES = 1 << 20
#: A packed part is stored in rows of at most this many bytes.
PIECE = 1 << 22
FAR = np.iinfo(np.int64).max
OFFERS = "vid long, part int, dist long, sent boolean"


def dealt_edges(g: Graph, most: int = BLOCK_EDGES) -> tuple[DataFrame, int]:
    """(part, place, src, dst, w), written once, and the number of parts.

    Parts are ranges of (place, src) of whole blocks of ``most`` edges: as many as keep a part near ``BLOCK_EDGES`` (or one larger block)
    and, blocks allowing, every core at work.  A vertex's edges stay together, so one vertex of more edges
    makes a larger part (on such graphs the rounds are few and ``bfs`` is the better choice).
    """
    n_edges = g.edges.count()
    n_blocks = max(1, -(-n_edges // most))
    n_parts = min(n_blocks, max(-(-n_edges // BLOCK_EDGES), g.spark.sparkContext.defaultParallelism))
    edges = g.edges.select("src", "dst", "w")
    if g.places is None:
        edges = edges.withColumn("place", F.col("src"))
    else:
        edges = edges.join(g.places.select(F.col("vid").alias("src"), "place"), "src", "left").withColumn("place", F.coalesce("place", "src"))
    if n_parts > 1:
        edges = edges.repartitionByRange(n_parts, "place", "src")
    part = F.spark_partition_id() if n_parts > 1 else F.lit(0)
    return cut(edges.withColumn("part", part).select("part", "place", "src", "dst", "w"), "parts")[0], n_parts


def packed(dealt: DataFrame, n_parts: int, most: int) -> DataFrame:
    """(part, at, piece): each part's edges as arrays, written once."""
    if n_parts == 1:
        joined = dealt.withColumn("to_part", F.lit(0))
    else:
        homes = dealt.select(F.col("src").alias("dst"), F.col("part").alias("to_part")).distinct()
        joined = dealt.join(homes, "dst", "left").withColumn("to_part", F.coalesce("to_part", "part"))

    def pack(table: pa.Table) -> pa.Table:
        body = part_arrays(*(table.column(c).to_numpy() for c in ("place", "src", "dst", "w")), table.column("to_part").to_numpy(), table.column("part")[0].as_py(), most)
        pieces = [body[k : k + PIECE] for k in range(0, len(body), PIECE)]
        return pa.table({"part": pa.array([table.column("part")[0].as_py()] * len(pieces), pa.int32()), "at": pa.array(range(len(pieces)), pa.int32()), "piece": pa.array(pieces, pa.binary())})

    return cut(joined.select("part", "place", "src", "dst", "w", "to_part").groupBy("part").applyInArrow(pack, "part int, at int, piece binary"), "packed")[0]


def part_arrays(place: np.ndarray, src: np.ndarray, dst: np.ndarray, w: np.ndarray, home: np.ndarray, part: int, most: int) -> bytes:
    """Names, homes of those outside, and three edge lists by owner: inside its block (0), to other blocks of the part (1), to other parts (2)."""
    order = np.lexsort((src, place))
    src, dst, w, home = src[order], dst[order], w[order], home[order]
    names = np.unique(np.concatenate([src, dst]))
    owner, goal = np.searchsorted(names, src), np.searchsorted(names, dst)
    inside = home == part  # a vertex without out-edges counts as inside wherever it is met
    homes = np.full(len(names), part, np.int32)
    homes[goal] = home
    starts = np.flatnonzero(np.r_[True, owner[1:] != owner[:-1]])
    block = np.full(len(names), -1)
    block[owner[starts]] = starts // most
    sinks = inside & (block[goal] < 0)
    block[goal[sinks]] = block[owner[sinks]]
    kind = np.where(~inside, 2, np.where(block[goal] == block[owner], 0, 1))
    order = np.lexsort((owner, kind))
    owner, goal, w, kind = owner[order], goal[order], w[order], kind[order]
    lists = {}
    for k in range(3):
        lo, hi = np.searchsorted(kind, [k, k + 1])
        lists |= {f"first{k}": np.searchsorted(owner[lo:hi], np.arange(len(names) + 1)).astype(np.int32), f"goal{k}": goal[lo:hi].astype(np.int32), f"w{k}": w[lo:hi].astype(np.int32) if len(w) and w.max() < 1 << 31 else w[lo:hi]}
    out = io.BytesIO()
    np.savez(out, names=names, homes=homes, **lists)
    return out.getvalue()


def relaxed(pieces: pa.Table, offers: pa.Table) -> pa.Table:
    """One part to its fixpoint: what improved inside, and the least offer to each vertex outside."""
    body = pieces.sort_by("at").column("piece").to_pylist()
    have = np.load(io.BytesIO(b"".join(body)))
    names, homes = have["names"], have["homes"]
    lists = [(have[f"first{k}"], have[f"goal{k}"], have[f"w{k}"]) for k in range(3)]
    part = offers.column("part")[0].as_py()
    at, sent, offered = np.searchsorted(names, offers.column("vid").to_numpy()), offers.column("sent").to_numpy(zero_copy_only=False), offers.column("dist").to_numpy()
    dist = np.full(len(names), FAR)
    np.minimum.at(dist, at[~sent], offered[~sent])
    before = dist.copy()
    np.minimum.at(dist, at[sent], offered[sent])

    def reach(front: np.ndarray, kind: int) -> tuple[np.ndarray, np.ndarray]:
        first, goal, w = lists[kind]
        counts = first[front + 1] - first[front]
        edge = np.arange(counts.sum()) + np.repeat(first[front] - np.cumsum(counts) + counts, counts)
        return goal[edge], np.repeat(dist[front], counts) + w[edge]

    def relax(front: np.ndarray, kind: int) -> np.ndarray:
        goal, made = reach(front, kind)
        better = made < dist[goal]
        goal = goal[better]
        np.minimum.at(dist, goal, made[better])
        return np.unique(goal)

    mail = np.flatnonzero(dist < before)
    while len(mail):
        front, met = mail, [mail]
        while len(front):
            front = relax(front, 0)
            met.append(front)
        mail = relax(np.unique(np.concatenate(met)), 1)
    done = np.flatnonzero(dist < before)
    goal, made = reach(done, 2)
    away, where = np.unique(goal, return_inverse=True)
    least = np.full(len(away), FAR)
    np.minimum.at(least, where, made)
    found = [
        np.concatenate([names[done], names[away]]),
        np.concatenate([np.full(len(done), part, np.int32), homes[away]]),
        np.concatenate([dist[done], least]),
        np.concatenate([np.zeros(len(done), bool), np.ones(len(away), bool)]),
    ]
    return pa.table(found, names=["vid", "part", "dist", "sent"])


def fixpoint(g: Graph, source: int, weighted: bool, most: int = BLOCK_EDGES, algo: str = "sssp") -> Run:
    """(vid, dist) of every vertex reachable from ``source``; ``weighted=False`` counts hops.  Weights must not be negative."""
    start = fr.of_vertices(g.spark, [source])
    if g.vertices.join(F.broadcast(start), "vid", "left_semi").isEmpty():
        raise ValueError("the source is not in the graph")
    if weighted and not g.edges.where("w < 0").isEmpty():
        raise ValueError("the graph has a negative weight")
    dealt, n_parts = dealt_edges(g if weighted else replace(g, edges=g.edges.withColumn("w", F.lit(1).cast("long"))), most)
    home = dealt.where(F.col("src") == source).select("part").first() or dealt.where(F.col("dst") == source).select("part").first()
    edges = packed(dealt, n_parts, most)
    log = Rings(g.spark, algo, OFFERS)
    log.append(start.select("vid", F.lit(home.part).alias("part"), F.lit(0).cast("long").alias("dist"), F.lit(True).alias("sent")), 0)
    sent, r, rounds = 1, 0, []
    while sent:
        began = time.perf_counter()
        messages = log.ring(r).where("sent").groupBy("vid", "part").agg(F.min("dist").alias("dist")).withColumn("sent", F.lit(True))
        state = log.all().where("not sent").groupBy("vid", "part").agg(F.min("dist").alias("dist")).withColumn("sent", F.lit(False))
        if n_parts > 1:
            active = messages.select("part").distinct()
            read, state = edges.join(active, "part", "left_semi"), state.join(active, "part", "left_semi")
        else:
            read = edges
        offers = messages.unionByName(state).select("vid", "part", "dist", "sent")
        found = read.groupBy("part").cogroup(offers.groupBy("part")).applyInArrow(relaxed, OFFERS)
        got = log.append(found, r + 1, n=rows(), sent=F.count_if("sent"))
        rounds.append(Round(algo, g.name, f"parts-{n_parts}", r, sent, 0, got["n"] - got["sent"], (time.perf_counter() - began) * 1000))
        sent, r = got["sent"], r + 1
    result = log.all().where("not sent").groupBy("vid").agg(F.min("dist").alias("dist"))
    return Run(result, rounds)


def bfs_blocks(g: Graph, source: int, most: int = BLOCK_EDGES) -> Run:
    """(vid, level)"""
    run = fixpoint(g, source, False, most, "bfs")
    return Run(run.result.select("vid", F.col("dist").cast("int").alias("level")), run.rounds)


def sssp_blocks(g: Graph, source: int, most: int = BLOCK_EDGES) -> Run:
    """(vid, dist)"""
    return fixpoint(g, source, True, most)
