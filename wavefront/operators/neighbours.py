"""Nearest neighbours of vectors by cells of bounded size, for graphs of similar items.

Vectors become whole numbers (components times ``SCALE``, rounded), so every sum below is exact and any
engine finds the same neighbours.  Each of ``tables`` orders sorts them by the signs of a few projections
on fixed +1/-1 directions, then by one more projection, then by id; ``cell`` consecutive vectors of an order
are one cell.  A vector's neighbours are the ``near`` largest inner products among all it shares a cell with.
Cells are cut by position, the last taking what is left over, so none holds twice ``cell`` rows, whatever
repeats: work is rows x tables x cell.

Below two times ``cell`` rows there is one cell and the neighbours are exact; beyond, ``tables`` and ``cell`` trade
recall for work, and vectors without close neighbours (random ones) lose it first.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from . import blocks

SCALE = 1000
TABLES, CELL, SIGNS, NEAR = 16, 64, 4, 4
BATCH = 1000


def directions(length: int, tables: int, signs: int) -> np.ndarray:
    """(length, tables x (signs + 1)) of +1 and -1, by a rule SQL can state."""
    place = np.arange(1, length + 1)[:, None]
    number = (np.arange(tables)[:, None] * 8 + np.arange(signs + 1) + 1).reshape(1, -1)
    return 1 - 2 * ((place * place * 48271 + place * number * 69621) % 65537 % 2)


def usable(vector: Column) -> Column:
    """Neither null nor empty, without null or non-finite components."""
    return vector.isNotNull() & (F.size(vector) > 0) & F.forall(vector, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))


def ordered(vectors: DataFrame, tables: int, signs: int) -> DataFrame:
    """(t, code, proj, vid, q): the sort keys of every (vid, vector) in every table; ``q`` holds 32-bit whole numbers."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for at in range(0, len(whole), BATCH):
                part = whole.slice(at, BATCH)
                sizes = pc.list_value_length(part.column(1)).to_numpy(zero_copy_only=False)
                starts = np.cumsum(sizes) - sizes
                values = np.floor(part.column(1).flatten().to_numpy(zero_copy_only=False).astype(np.float64) * SCALE + 0.5).astype(np.int64)
                vids = part.column(0).to_numpy(zero_copy_only=False)
                for size in np.unique(sizes):
                    rows = np.flatnonzero(sizes == size)
                    whole_numbers = values[starts[rows][:, None] + np.arange(size)]
                    made = (whole_numbers @ directions(int(size), tables, signs)).reshape(len(rows), tables, signs + 1)
                    code = ((made[:, :, 1:] >= 0) << np.arange(signs)).sum(axis=2)
                    data = [row.tobytes() for row in whole_numbers.astype(np.int32)]
                    yield pa.RecordBatch.from_arrays(
                        [
                            pa.array(np.tile(np.arange(tables), len(rows)), pa.int64()),
                            pa.array(code.ravel(), pa.int64()),
                            pa.array(made[:, :, 0].ravel(), pa.int64()),
                            pa.array(np.repeat(vids[rows], tables), pa.int64()),
                            pa.array(data, pa.binary()).take(pa.array(np.repeat(np.arange(len(rows)), tables))),
                        ],
                        ["t", "code", "proj", "vid", "q"],
                    )

    return vectors.mapInArrow(run, "t long, code long, proj long, vid long, q binary")


def cell_neighbours(vectors: DataFrame, near: int = NEAR, tables: int = TABLES, cell: int = CELL, signs: int = SIGNS) -> DataFrame:
    """(src, dst, dot): for every (vid, vector) its ``near`` best partners, the smaller id first of equals.

    ``dot`` is the inner product times ``SCALE`` squared.  Vectors that are not ``usable`` and null ids take no part;
    vectors of different length are not compared.
    """
    rows = vectors.select(F.col("vid").cast("long").alias("vid"), "vector").where(F.col("vid").isNotNull() & usable(F.col("vector")))
    placed, total = blocks.exclusive_scan(ordered(rows, tables, signs), ["t", "code", "proj", "vid"], F.lit(1))
    n = total // tables
    cells = placed.select("t", F.expr(f"least((offset - t * {n}L) div {cell}, {max(n // cell - 1, 0)}L)").alias("cell"), "vid", "q")

    def best(table: pa.Table) -> pa.Table:
        vids, held = table.column("vid").to_numpy(), table.column("q").to_pylist()
        found: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = [(np.zeros(0, np.int64),) * 3]
        for size in {len(x) for x in held}:
            at = np.array([k for k, x in enumerate(held) if len(x) == size])
            at = at[np.argsort(vids[at], kind="stable")]
            q = np.frombuffer(b"".join(held[k] for k in at), np.int32).reshape(len(at), -1).astype(np.int64)
            dots, ids = q @ q.T, vids[at]
            other = ids[:, None] != ids[None, :]
            first = np.argsort(np.where(other, -dots, np.iinfo(np.int64).max), axis=1, kind="stable")[:, :near]
            src = np.repeat(np.arange(len(at)), first.shape[1])
            dst = first.ravel()
            kept = other[src, dst]
            found.append((ids[src[kept]], ids[dst[kept]], dots[src[kept], dst[kept]]))
        src, dst, dot = (np.concatenate(x) for x in zip(*found))
        return pa.table({"src": pa.array(src, pa.int64()), "dst": pa.array(dst, pa.int64()), "dot": pa.array(dot, pa.int64())})

    met = cells.groupBy("t", "cell").applyInArrow(best, "src long, dst long, dot long")
    once = met.groupBy("src", "dst").agg(F.max("dot").alias("dot"))
    place = F.row_number().over(Window.partitionBy("src").orderBy(F.desc("dot"), "dst"))
    return once.withColumn("place", place).where(F.col("place") <= near).drop("place")


def cells_sql(table: str, vid: str, vector: str, near: int = NEAR, tables: int = TABLES, cell: int = CELL, signs: int = SIGNS) -> str:
    """Common table expressions ending in ``nearest(src, dst, dot)``: the same neighbours in SQL."""

    def projection(number: str) -> str:
        return f"list_sum(list_transform(q, lambda x, i: x * (1 - 2 * ((i * i * 48271 + i * ({number}) * 69621) % 65537 % 2))))"

    code = " + ".join(f"(CASE WHEN {projection(f't * 8 + {k + 1}')} >= 0 THEN {1 << (k - 1)} ELSE 0 END)" for k in range(1, signs + 1)) or "0"
    return f"""whole AS (SELECT {vid} AS vid, list_transform({vector}, lambda x: floor(CAST(x AS DOUBLE) * {SCALE} + 0.5)) AS q FROM {table}
  WHERE {vid} IS NOT NULL AND len({vector}) > 0 AND len(list_filter({vector}, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
keyed AS (SELECT t, vid, q, {code} AS code, {projection("t * 8 + 1")} AS proj FROM whole, range({tables}) AS r(t)),
dealt AS (SELECT t, vid, q, least((row_number() OVER (PARTITION BY t ORDER BY code, proj, vid) - 1) // {cell}, greatest(count(*) OVER (PARTITION BY t) // {cell} - 1, 0)) AS cell FROM keyed),
shared AS (SELECT a.vid AS src, b.vid AS dst, max(CAST(list_inner_product(a.q, b.q) AS BIGINT)) AS dot FROM dealt a JOIN dealt b ON a.t = b.t AND a.cell = b.cell AND a.vid <> b.vid AND len(a.q) = len(b.q) GROUP BY 1, 2),
nearest AS (SELECT src, dst, dot FROM (SELECT *, row_number() OVER (PARTITION BY src ORDER BY dot DESC, dst) AS place FROM shared) WHERE place <= {near})"""
