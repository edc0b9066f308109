"""The building blocks: per-item map, prefix sum, balanced expansion, segmented reduction, compaction.

User functions are Column expressions, so Catalyst fuses them into the surrounding stage.
Positions come from a two-pass scan over range partitions; no block sorts in one task.
"""

from __future__ import annotations

from collections.abc import Mapping, Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .. import storage

REDUCERS = {"sum": F.sum, "min": F.min, "max": F.max, "count": F.count, "any": F.bool_or, "all": F.bool_and, "avg": F.avg}


def reducer_of(reducer):
    """A named reducer or any function from a Column to an aggregate Column."""
    return REDUCERS[reducer] if isinstance(reducer, str) else reducer


def map_items(df: DataFrame, functions: Mapping[str, Column]) -> DataFrame:
    """Per-item transform: each function becomes (or replaces) a column; narrow."""
    return df.withColumns(dict(functions))


def exclusive_scan(df: DataFrame, order: Sequence[str], measure: Column, partitions: int | None = None) -> tuple[DataFrame, int]:
    """``df`` with ``offset``, the sum of ``measure`` over all earlier items, and the total.

    Pass one deals rows into key ranges and pins each row's range by writing it; pass two
    sums the ranges (one row each), scans those few sums and adds them to a scan within
    each range.  Ties in ``order`` are put in an arbitrary but fixed order by the write.
    """
    keys = [F.col(c) for c in order]
    ranged = df.withColumn("scan_measure", F.coalesce(measure.cast("long"), F.lit(0).cast("long")))
    ranged = ranged.repartitionByRange(partitions, *keys) if partitions else ranged.repartitionByRange(*keys)
    pinned, seen = storage.cut(ranged.withColumn("scan_part", F.spark_partition_id()), "scan", total=F.sum("scan_measure"))
    sums = pinned.groupBy("scan_part").agg(F.sum("scan_measure").alias("part_sum"))
    before = sums.select("scan_part", F.coalesce(F.sum("part_sum").over(Window.orderBy("scan_part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("part_start"))
    inside = Window.partitionBy("scan_part").orderBy(*keys).rowsBetween(Window.unboundedPreceding, -1)
    scanned = pinned.withColumn("part_offset", F.coalesce(F.sum("scan_measure").over(inside), F.lit(0)))
    joined = scanned.join(F.broadcast(before), "scan_part")  # one row per range, fixed by the partition count
    return joined.withColumn("offset", (F.col("part_start") + F.col("part_offset")).cast("long")).select(*df.columns, "offset"), int(seen["total"])


def balanced_expand(frontier: DataFrame, edges: DataFrame, emit: Sequence[Column] = (), need_rank: bool = False) -> DataFrame:
    """One row per (frontier item, neighbour): ``seg`` is the item, ``dst`` the neighbour.

    Edge rows, not vertices, are the unit of work, so a hub spreads over tasks.  With
    ``need_rank`` rows are dealt evenly by (seg, dst) and carry ``out_pos`` (place in the
    whole output) and ``rank`` (place among the item's neighbours).
    """
    rows = frontier.select(F.col("vid").alias("seg")).join(edges.withColumnRenamed("src", "seg"), "seg")
    if emit:
        rows = rows.select("seg", "dst", *emit)
    if not need_rank:
        return rows
    placed, _ = exclusive_scan(rows, ["seg", "dst"], F.lit(1).cast("long"))
    placed = placed.withColumnRenamed("offset", "out_pos")
    starts = placed.groupBy("seg").agg(F.min("out_pos").alias("seg_start"))
    return placed.join(starts, "seg").withColumn("rank", F.col("out_pos") - F.col("seg_start")).drop("seg_start")


def segment_reduce(frontier: DataFrame, edges: DataFrame, value: Column, reducer="sum", identity=None, fused: bool = True) -> DataFrame:
    """(vid, reduced): expansion and reduction in one; items without neighbours get ``identity``.

    Fused, the partial aggregate runs under the exchange and the expansion is never written;
    ``fused=False`` writes it first, the way a separate reduction pass would.
    """
    rows = frontier.select("vid").join(edges.withColumnRenamed("src", "vid"), "vid").select("vid", value.alias("value"))
    if not fused:
        rows, _ = storage.cut(rows, "expanded")
    reduced = rows.groupBy("vid").agg(reducer_of(reducer)("value").alias("reduced"))
    kind = reduced.schema["reduced"].dataType
    return frontier.select("vid").distinct().join(reduced, "vid", "left").select("vid", F.coalesce("reduced", F.lit(identity).cast(kind)).alias("reduced"))


def compact(df: DataFrame, keep: Column, order: Sequence[str] = (), with_pos: bool = False) -> DataFrame:
    """Items that satisfy ``keep``; with ``with_pos`` each survivor also learns its dense place ``pos``."""
    if not with_pos:
        return df.where(keep)
    flagged, _ = exclusive_scan(df.withColumn("flag", F.coalesce(keep, F.lit(False)).cast("long")), list(order), F.col("flag"))
    return flagged.where("flag = 1").withColumnRenamed("offset", "pos").drop("flag")


def positions(df: DataFrame, order: Sequence[str]) -> DataFrame:
    """``df`` with ``pos``, its place in ``order`` from 0."""
    return exclusive_scan(df, order, F.lit(1).cast("long"))[0].withColumnRenamed("offset", "pos")


def zip_items(a: DataFrame, b: DataFrame, functions: Mapping[str, Column]) -> DataFrame:
    """Binary transform of two position-aligned inputs (columns must differ but for ``pos``)."""
    return a.join(b, "pos").withColumns(dict(functions))
