"""The graph operators: frontier in, frontier out.

``expand`` (push advance), ``pull`` (pull advance), ``select`` (filter), ``gather``
(neighbourhood reduction), ``apply`` (compute) and ``intersect`` (segmented intersection).
Conditions and updates are Column expressions over ``src, dst, w`` and the joined columns.
"""

from __future__ import annotations

from collections.abc import Iterator, Mapping

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .. import storage
from ..graph import Graph, adjacency_chunks
from . import balance as balancing
from .blocks import reducer_of
from .frontier import ALL, bit_set, to_bitmap


def expand(
    g: Graph,
    frontier: DataFrame | None = ALL,
    cond: Column | None = None,
    apply: Mapping[str, Column] | None = None,
    direction: str = "out",
    dedup: bool = True,
    emit: str | None = "dst",
    state: DataFrame | None = None,
    balance: str = "edges",
) -> DataFrame:
    """Visit the neighbours of every frontier item.

    frontier  vertices ``(vid, ...)``, an edge frontier ``(src, dst, ...)`` (its ends are expanded), or ``ALL``
              (every edge: the frontier join disappears).
    cond      an edge is taken only where this holds; ``apply`` then adds columns.
    state     per-vertex columns joined to the visited neighbour (``dst``); a neighbour without a row has nulls.
    emit      ``'dst'``: neighbours as vertices (plus applied columns); ``'edge'``: edge rows;
              ``None``: no frontier, only the applied columns by neighbour, for updates.
    dedup     unique neighbours, or repeats left in (idempotent use).
    balance   how expansion work is dealt; see ``balance``.
    """
    if emit not in ("dst", "edge", None):
        raise ValueError(f"emit is 'dst', 'edge' or None, not {emit!r}")
    if frontier is ALL:
        rows = g.neighbours(direction)
    else:
        if "vid" not in frontier.columns:
            frontier = frontier.select(F.col("dst").alias("vid")).distinct()
        rows = balancing.STRATEGIES[balance](frontier.withColumnRenamed("vid", "src"), g, direction)
    if state is not None:
        rows = rows.join(state.withColumnRenamed("vid", "dst"), "dst", "left")
    if cond is not None:
        rows = rows.where(cond)
    updates = dict(apply or {})
    rows = rows.withColumns(updates) if updates else rows
    if emit == "edge":
        return rows
    out = rows.select(F.col("dst").alias("vid"), *updates)
    if emit is None:
        if not updates:
            raise ValueError("an advance without output needs something to apply")
        return out
    return out.distinct() if dedup else out


def pull(g: Graph, unvisited: DataFrame, frontier: DataFrame, early_exit: str = "semi") -> DataFrame:
    """Unvisited vertices with a neighbour in the frontier: the new frontier ``(vid)``, without repeats.

    early_exit  ``'semi'``: only edges of unvisited vertices go on, and each is looked up once; ``'array'``: one task tests a chunk
                of the vertex's neighbours against the bitmap and stops inside it; ``'none'``: every edge is looked at.
    """
    into = g.reverse.select(F.col("src").alias("vid"), F.col("dst").alias("parent"))
    if early_exit == "semi":
        asked = into.join(unvisited.select("vid"), "vid", "left_semi")
        return asked.join(frontier.select(F.col("vid").alias("parent")), "parent", "left_semi").select("vid").distinct()
    if early_exit == "none":
        return unvisited.select("vid").join(into, "vid").join(frontier.select(F.col("vid").alias("parent")).distinct(), "parent").select("vid").distinct()
    if early_exit != "array":
        raise ValueError(f"early_exit is 'semi', 'array' or 'none', not {early_exit!r}")
    shifted = F.col("parent") + 1
    asked = unvisited.select("vid").join(into, "vid").groupBy("vid", F.bitmap_bucket_number(shifted).alias("bucket")).agg(F.collect_list(F.bitmap_bit_position(shifted)).alias("places"))
    return asked.join(to_bitmap(frontier), "bucket").where(F.exists("places", lambda p: bit_set(F.col("bits"), p))).select("vid").distinct()


def pull_step(g: Graph, unvisited: DataFrame, frontier: DataFrame, early_exit: str = "semi") -> tuple[DataFrame, DataFrame]:
    """(new frontier, new unvisited frontier)."""
    found = pull(g, unvisited, frontier, early_exit)
    return found, unvisited.join(found, "vid", "left_anti")


def select(frontier: DataFrame, keep: Column | None = None, apply: Mapping[str, Column] | None = None, dedup: str = "exact", slots: int = 1 << 16) -> DataFrame:
    """Filter: items that satisfy ``keep``, with per-item updates.

    dedup  ``'exact'``: no repeats (a shuffle); ``'heuristic'``: repeats culled within a partition by a bounded hash
           table, narrow and incomplete; ``'global'``: the same table shared by all items, so repeats meet less often
           in a slot; ``'none'``: repeats stay.
    """
    out = frontier if keep is None else frontier.where(keep)
    if apply:
        out = out.withColumns(dict(apply))
    if dedup == "exact":
        return out.dropDuplicates(["vid"])
    if dedup == "heuristic":
        return cull(out, slots)
    if dedup == "global":
        return cull_globally(out, slots)
    if dedup != "none":
        raise ValueError(f"dedup is 'exact', 'heuristic', 'global' or 'none', not {dedup!r}")
    return out


def cull(frontier: DataFrame, slots: int = 1 << 16) -> DataFrame:
    """Drop an item if the slot of its hash was last taken by the same item; memory is one table per task."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last = np.full(slots, np.iinfo(np.int64).min)
        for batch in batches:
            vid = batch.column(at).to_numpy(zero_copy_only=False)
            slot = (vid.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(40)).astype(np.int64) % slots
            order = np.lexsort((np.arange(len(vid)), slot))
            v, s = vid[order], slot[order]
            fresh = np.r_[True, (s[1:] != s[:-1]) | (v[1:] != v[:-1])] if len(v) else np.zeros(0, bool)
            first = np.r_[True, s[1:] != s[:-1]] if len(v) else fresh
            fresh[first] = last[s[first]] != v[first]
            last[s] = v
            yield batch.filter(pa.array(fresh[np.argsort(order)]))

    at = frontier.columns.index("vid")
    return frontier.mapInArrow(run, frontier.schema)


def cull_globally(frontier: DataFrame, slots: int = 1 << 16) -> DataFrame:
    """One table for all items: a slot keeps one winner, and only the winner's repeats go."""
    slot = F.pmod(F.xxhash64("vid"), F.lit(slots))
    winners = frontier.groupBy(slot.alias("slot")).agg(F.max("vid").alias("winner"))
    marked = frontier.withColumn("slot", slot).join(winners, "slot")
    won = marked.where("vid = winner").drop("slot", "winner").dropDuplicates(["vid"])
    return marked.where("vid <> winner").drop("slot", "winner").unionByName(won)


def gather(
    g: Graph,
    frontier: DataFrame | None,
    value: Column,
    reducer="sum",
    identity=None,
    direction: str = "out",
    state: DataFrame | None = None,
    emit: str | None = "reduced",
    fused: bool = True,
) -> DataFrame:
    """Reduce ``value`` over each item's neighbours.

    ``value`` sees ``src, dst, w`` (src is the item) and the neighbour's ``state`` columns.  ``direction='in'`` reduces
    over in-neighbours.  ``emit``: ``'reduced'`` gives (vid, reduced), items without neighbours having ``identity``;
    ``'neighbors'`` gives the visited (vid, neighbor) pairs; ``None`` only the reductions that exist.
    ``frontier=ALL`` needs no frontier join.  ``fused=False`` writes the expansion before reducing it.
    """
    rows = g.neighbours(direction)
    if frontier is not ALL:
        rows = rows.join(frontier.select(F.col("vid").alias("src")).distinct(), "src")
    if emit == "neighbors":
        return rows.select(F.col("src").alias("vid"), F.col("dst").alias("neighbor"))
    if state is not None:
        rows = rows.join(state.withColumnRenamed("vid", "dst"), "dst")
    rows = rows.select(F.col("src").alias("vid"), value.alias("value"))
    if not fused:
        rows, _ = storage.cut(rows, "unfused")
    reduced = rows.groupBy("vid").agg(reducer_of(reducer)("value").alias("reduced"))
    if emit is None:
        return reduced
    asked = g.vertices if frontier is ALL else frontier.select("vid").distinct()
    kind = reduced.schema["reduced"].dataType
    filled = F.col("reduced") if identity is None else F.coalesce("reduced", F.lit(identity).cast(kind))
    return asked.join(reduced, "vid", "left").select("vid", filled.alias("reduced"))


def unseen(found: DataFrame, visited: DataFrame, *keys: str) -> DataFrame:
    """Rows of ``found`` whose keys are not in ``visited`` (unique by the keys).

    Written as an outer join: the optimiser would push an anti-join below the expansion that made ``found``, to all
    edges of the graph, where it costs a shuffle of them each round.
    """
    keys = keys or ("vid",)
    return found.join(visited.select(*keys, F.lit(True).alias("was_seen")), list(keys), "left").where(F.col("was_seen").isNull()).drop("was_seen")


def apply(items: DataFrame, functions: Mapping[str, Column]) -> DataFrame:
    """Compute: per-item work, the frontier unchanged.  Catalyst fuses it with its neighbours in the plan."""
    return items.withColumns(dict(functions))


def intersect(g: Graph, pairs: DataFrame, emit: str = "count", method: str = "sort_merge") -> DataFrame:
    """Intersect the neighbour lists of each pair ``(left_vid, right_vid)`` (an edge frontier ``(src, dst)`` works too).

    emit    ``'count'``: (left_vid, right_vid, n_common), zeros included; ``'items'``: (left_vid, right_vid, item).
    method  ``'sort_merge'``: two joins; ``'array'``: sorted arrays, in chunks so that a hub is many rows;
            ``'bitmap'``: bitwise AND of neighbour bitmaps, as words of 64 bits of which only those that hold a neighbour exist.
    """
    if "left_vid" not in pairs.columns:
        pairs = pairs.select(F.col("src").alias("left_vid"), F.col("dst").alias("right_vid"))
    pairs = pairs.select("left_vid", "right_vid").distinct()
    keys = ["left_vid", "right_vid"]
    if method == "sort_merge":
        left = pairs.join(g.edges.select(F.col("src").alias("left_vid"), F.col("dst").alias("item")), "left_vid")
        items = left.join(g.edges.select(F.col("src").alias("right_vid"), F.col("dst").alias("item")), ["right_vid", "item"]).select(*keys, "item")
        if emit == "items":
            return items
        counted = items.groupBy(*keys).agg(storage.rows().alias("n"))
    elif method == "array":
        parts = g.edges.withColumn("part", F.pmod(F.xxhash64("dst"), F.lit(_parts(g)))).groupBy("src", "part").agg(F.collect_list("dst").alias("list"))
        left = pairs.join(parts.select(F.col("src").alias("left_vid"), "part", F.col("list").alias("left_list")), "left_vid")
        both = left.join(parts.select(F.col("src").alias("right_vid"), "part", F.col("list").alias("right_list")), ["right_vid", "part"]).withColumn("common", F.array_intersect("left_list", "right_list"))
        if emit == "items":
            return both.select(*keys, F.explode("common").alias("item"))
        counted = both.groupBy(*keys).agg(F.sum(F.size("common")).cast("long").alias("n"))
    elif method == "bitmap":
        if emit == "items":
            raise ValueError("bitmaps count; use another method for items")
        bit = F.expr("shiftleft(1L, cast(dst & 63 as int))")
        words = g.edges.groupBy("src", F.shiftright("dst", 6).alias("word")).agg(F.bit_or(bit).alias("bits"))
        left = pairs.join(words.select(F.col("src").alias("left_vid"), "word", F.col("bits").alias("left_bits")), "left_vid")
        both = left.join(words.select(F.col("src").alias("right_vid"), "word", F.col("bits").alias("right_bits")), ["right_vid", "word"])
        counted = both.groupBy(*keys).agg(F.sum(F.bit_count(F.col("left_bits").bitwiseAND(F.col("right_bits")))).cast("long").alias("n"))
    else:
        raise ValueError(f"no method {method!r}")
    return pairs.join(counted, keys, "left").select(*keys, F.coalesce("n", F.lit(0).cast("long")).alias("n_common"))


def _parts(g: Graph, chunk: int = 4096) -> int:
    """Neighbour lists are cut into as many hash parts as keep the largest near ``chunk`` items."""
    most = g.degrees.agg(F.max("out_deg").alias("m")).first().m or 1
    return max(1, -(-most // chunk))


def first_visits(frontier: DataFrame, order: str = "vid") -> DataFrame:
    """Of repeats of a vertex, the row that comes first by ``order``."""
    return frontier.withColumn("visit", F.row_number().over(Window.partitionBy("vid").orderBy(order))).where("visit = 1").drop("visit")


__all__ = ["ALL", "adjacency_chunks", "apply", "cull", "cull_globally", "expand", "first_visits", "gather", "intersect", "pull", "pull_step", "select", "unseen"]
