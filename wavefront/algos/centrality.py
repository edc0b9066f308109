"""Betweenness: a forward sweep that counts shortest paths, a backward sweep that adds up dependencies."""

from __future__ import annotations

import zlib
from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..graph import Graph
from ..operators import frontier as fr
from ..operators import ops
from ..plans.loop import Rings, Run
from ..storage import cut, remove, rows

SOURCE_BLOCK = 512
#: Up to this many edges (counted) a task holds the graph and runs its share of the sources by itself.
ARRAY_EDGES = 1 << 25
#: Edges in one stored row of packed lists, and edges of a front expanded at a time.
PIECE_EDGES = 1 << 20
CHUNK_EDGES = 1 << 16


def betweenness(g: Graph, sources: Sequence[int] | None = None, style: str = "push", halve: bool | None = None, source_block: int = SOURCE_BLOCK, array_edges: int = ARRAY_EDGES) -> Run:
    """(vid, bc): dependency sums of all shortest paths from ``sources`` (None: every vertex, full betweenness); undirected scores are halved once.

    A graph of at most ``array_edges`` edges is packed once; each task reads it whole and searches from its share of the sources in arrays, so
    nothing is written per (source, vertex).  A larger one goes by rounds: every vertex is taken as a source in hashed blocks of about
    ``source_block``, whose sources advance together, keyed by (source, vertex); a block's sweeps are removed once its sums are written, so the
    files of one block are held, not those of all.  ``style`` names the side the backward reduction is
    written from: ``push`` scatters from children, ``pull`` reduces over out-neighbours; both give the same sums.
    """
    if style not in ("push", "pull"):
        raise ValueError(f"style is 'push' or 'pull', not {style!r}")
    parts = Rings(g.spark, "bc_parts", "vid long, part double")
    n_edges = g.edges.count()
    if n_edges <= array_edges:
        parts.append(in_arrays(g, sources, n_edges, style), 0)
    else:
        everyone, got = cut(g.vertices if sources is None else fr.of_vertices(g.spark, list(sources)), "sources", n=rows())
        n_blocks = max(1, -(-got["n"] // source_block)) if sources is None else 1
        for b in range(n_blocks):
            block = everyone.where(F.pmod(F.xxhash64("vid"), F.lit(n_blocks)) == b) if n_blocks > 1 else everyone
            sums, sweeps = dependencies(g, block, style)
            parts.append(sums.select("vid", F.col("bc").alias("part")), b)
            for sweep in sweeps:
                remove(g.spark, sweep.path)
    share = 0.5 if (halve if halve is not None else not g.directed) else 1.0
    total = parts.all().groupBy("vid").agg((F.sum("part") * share).alias("bc"))
    return Run(g.vertices.join(total, "vid", "left").select("vid", F.coalesce("bc", F.lit(0.0)).alias("bc")))


def packed_lists(g: Graph, n_edges: int, piece: int = PIECE_EDGES) -> DataFrame:
    """(lo, hi, heads, counts, goals): neighbour lists in ranges of vertices, compressed, written once; a row holds at most ``piece`` edges."""

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        read = [(b.column(0).to_numpy(), b.column(1).to_numpy()) for b in batches]
        if not read:
            return
        src, dst = (np.concatenate(side) for side in zip(*read))
        order = np.lexsort((dst, src))
        src, dst = src[order], dst[order]
        for at in range(0, len(src), piece):
            heads, counts = np.unique(src[at : at + piece], return_counts=True)
            arrays = (heads, counts, np.diff(dst[at : at + piece], prepend=0))
            yield pa.RecordBatch.from_pydict({"lo": [heads[0]], "hi": [heads[-1]]} | {k: [zlib.compress(a.astype(np.int64).tobytes(), 1)] for k, a in zip(("heads", "counts", "goals"), arrays)})

    ranges = g.edges.select("src", "dst").repartitionByRange(max(1, -(-n_edges // piece)), "src")
    return cut(ranges.mapInArrow(pack, "lo long, hi long, heads binary, counts binary, goals binary"), "lists")[0]


def unpacked(pieces: pa.Table, directed: bool) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Names in order, where each one's list begins, and the lists."""
    pieces = pieces.sort_by([("lo", "ascending"), ("hi", "ascending")])  # a list cut between pieces stays in one run
    read = lambda column: [np.frombuffer(zlib.decompress(b.as_py()), np.int64) for b in pieces.column(column)]
    heads, counts = np.concatenate(read("heads")), np.concatenate(read("counts"))
    names = np.unique(heads)
    if directed:
        names = np.unique(np.concatenate([names, *(np.unique(np.cumsum(d)) for d in read("goals"))]))
    sizes = np.zeros(len(names), np.int64)
    np.add.at(sizes, np.searchsorted(names, heads), counts)
    goal = np.empty(counts.sum(), np.int32)
    at = 0
    for b in pieces.column("goals"):
        goals = np.cumsum(np.frombuffer(zlib.decompress(b.as_py()), np.int64))
        goal[at : at + len(goals)] = np.searchsorted(names, goals)
        at += len(goals)
    return names, np.concatenate([[0], np.cumsum(sizes)]), goal


def in_arrays(g: Graph, sources: Sequence[int] | None, n_edges: int, style: str, piece: int = PIECE_EDGES) -> DataFrame:
    """(vid, part): dependencies summed over each share of the sources; a task reads the lists where they are stored, no copy is shuffled to it."""
    directed = g.directed
    asked = None if sources is None else np.array(sources, np.int64)
    shares = max(1, min(n_edges, 4 * g.spark.sparkContext.defaultParallelism))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        read = [b for b in batches if b.num_rows]
        if not read:
            return
        pieces = pa.Table.from_batches(read)
        share = pieces.column("share")[0].as_py()
        names, first, goal = unpacked(pieces, directed)
        del read, pieces
        mine = np.arange(len(names)) if asked is None else np.flatnonzero(np.isin(names, asked))
        total = dependency_sums(first, goal, mine[share::shares], style, mutual=not directed)
        some = np.flatnonzero(total)
        yield pa.RecordBatch.from_pydict({"vid": names[some], "part": total[some]})

    one_each = g.spark.range(0, shares, 1, shares).select(F.col("id").alias("share"))
    held = packed_lists(g, n_edges, piece).coalesce(1)
    return one_each.crossJoin(held.hint("shuffle_replicate_nl")).mapInArrow(run, "vid long, part double")


def dependency_sums(first: np.ndarray, goal: np.ndarray, sources: np.ndarray, style: str, mutual: bool = False, chunk: int = CHUNK_EDGES) -> np.ndarray:
    """Dependencies of each vertex summed over ``sources``; work goes with the edges that leave the vertices a search has to expand.

    ``mutual`` graphs hold every edge both ways: whoever one search reaches, all of these reach, so a later search ends when it has met as many.
    A front is expanded by about ``chunk`` edges at a time, which bounds what is held besides the lists and the children of each level.
    """
    n = len(first) - 1
    total, sigma, delta, ahead, part = (np.zeros(n) for _ in range(5))
    mark, new, reach = np.zeros(n, np.int64), np.ones(n, bool), np.full(n, n)
    degree = np.diff(first)
    places = np.arange(chunk + degree.max(initial=0))

    def spans(counts: np.ndarray) -> Iterator[tuple[int, int]]:
        ends = np.cumsum(counts)
        cuts = np.unique(np.concatenate([[0], np.searchsorted(ends, np.arange(chunk, ends[-1], chunk)), [len(ends)]])).tolist()
        return zip(cuts, cuts[1:])

    for s in sources.tolist():
        front, steps, met, found = np.array([s]), [], [], 0
        sigma[s], new[s] = 1.0, False
        while len(front):
            met.append(front)
            found += len(front)
            owners = front[degree[front] > 0]
            if found == reach[s] or not len(owners):
                break
            counts, step = degree[owners], []
            for lo, hi in spans(counts):
                owner, size = owners[lo:hi], counts[lo:hi]
                edge = np.repeat(first[owner] - np.cumsum(size) + size, size)
                edge += places[: len(edge)]
                child = goal.take(edge, mode="clip")  # every index is in range; the default checks through a copy
                np.add.at(ahead, child, np.repeat(sigma[owner], size))
                step.append((owner, size, child))
            steps.append(step)
            if 8 * counts.sum() > n:
                front = np.flatnonzero((ahead > 0) & new)
                sigma[front] = ahead[front]
                ahead[:] = 0.0
            else:
                touched = np.concatenate([child for _, _, child in step])
                fresh = touched[new[touched]]
                at = np.arange(len(fresh))
                mark[fresh] = at
                front = fresh[mark[fresh] == at].astype(np.int64)  # each new vertex once
                sigma[front] = ahead[front]
                ahead[touched] = 0.0
            new[front] = False
        for children, step in zip(met[:0:-1], reversed(steps[: len(met) - 1])):
            part[children] = (1 + delta[children]) / sigma[children]
            for owner, size, child in step:
                offered = part.take(child, mode="clip")
                if style == "push":
                    arrived = np.bincount(np.repeat(places[: len(owner)], size), weights=offered, minlength=len(owner))
                else:
                    arrived = np.add.reduceat(offered, np.cumsum(size) - size)
                delta[owner] = sigma[owner] * arrived
            part[children] = 0.0
        reached = np.concatenate(met)
        if mutual and found != reach[s]:
            reach[reached] = found
        delta[s] = 0.0
        total[reached] += delta[reached]
        sigma[reached], delta[reached], new[reached] = 0.0, 0.0, True
    return total


def dependencies(g: Graph, sources: DataFrame, style: str) -> tuple[DataFrame, list[Rings]]:
    """(vid, bc): dependencies summed over ``sources``, each direction of a pair by itself; and the sweeps that frame reads."""
    rings = Rings(g.spark, "bc", "s long, vid long, sigma double")
    size = rings.append(sources.select(F.col("vid").alias("s"), "vid", F.lit(1.0).alias("sigma")), 0, n=rows())["n"]
    if not size:
        return sources.select("vid", F.lit(0.0).alias("bc")), [rings]
    depth = 0
    while size:
        step = rings.ring(depth).withColumnRenamed("vid", "src").join(g.edges.select("src", "dst"), "src")
        fresh = ops.unseen(step.groupBy("s", F.col("dst").alias("vid")).agg(F.sum("sigma").alias("sigma")), rings.all(), "s", "vid")
        size = rings.append(fresh, depth + 1, n=rows())["n"]
        depth += 1
    sums = Rings(g.spark, "delta", "s long, vid long, sigma double, delta double")
    sums.append(rings.ring(depth - 1).withColumn("delta", F.lit(0.0)), depth - 1)
    for level in range(depth - 2, -1, -1):
        child = sums.ring(level + 1).select("s", F.col("vid").alias("child"), ((1 + F.col("delta")) / F.col("sigma")).alias("part"))
        if style == "push":
            arrived = child.join(g.reverse.select(F.col("src").alias("child"), F.col("dst").alias("vid")), "child").groupBy("s", "vid").agg(F.sum("part").alias("part"))
        else:
            arrived = rings.ring(level).select("s", "vid").join(g.edges.select(F.col("src").alias("vid"), F.col("dst").alias("child")), "vid").join(child, ["s", "child"]).groupBy("s", "vid").agg(F.sum("part").alias("part"))
        here = rings.ring(level).join(arrived, ["s", "vid"], "left").select("s", "vid", "sigma", F.coalesce(F.col("sigma") * F.col("part"), F.lit(0.0)).alias("delta"))
        sums.append(here, level)
    return sums.all().where("s <> vid").groupBy("vid").agg(F.sum("delta").alias("bc")), [rings, sums]
