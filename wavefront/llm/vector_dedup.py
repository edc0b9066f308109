"""Embedding near-dedup: quantised random projections in several tables, exact cosine checks.

*Hashing.*  A unit vector's key in one table is ``k`` numbers ``floor((direction . v + shift) / WIDTH)``
with Gaussian directions, so close vectors share keys.  ``k`` grows with the logarithm of the
row count (few strangers per bucket at any size) and the number of tables follows from ``k`` so
that a pair exactly at the threshold is missed with probability ``MISS``.

*Groups.*  Buckets are not expanded into pairs.  Each bucket's members are checked against
its best-connected vector; what links to the same one is a group, and members whose angle to
the group's mean direction is at most half the threshold angle are certain to link with one
another (angles obey the triangle inequality).  Such a tight group acts as one ball.

*Links.*  Balls that share a bucket are compared by their centres: too far apart to link at
all, certain to link completely, or undecided; only undecided pairs are expanded, and every
expanded pair is decided by its cosine in double precision.  Links are counted, with copies
as multiplicities, not listed.

Defined cases: null and zero vectors and those with null or non-finite components link with
nothing; vectors of different length never link; repeated rows are vectors of their own;
a null id may occur and counts as a vector; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import hashlib
import math
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import linking, shared

COSINE = 0.95
WIDTH, MISS, STRANGERS = 2.0, 1e-3, 0.05
SAFETY = 1e-7


def collision(distance: float, width: float = WIDTH) -> float:
    """Chance that one quantised projection agrees for two vectors this far apart."""
    r = width / distance
    return math.erf(r / math.sqrt(2)) - 2 / (math.sqrt(2 * math.pi) * r) * (1 - math.exp(-r * r / 2))


def table_shape(rows: int, cosine: float = COSINE) -> tuple[int, int]:
    """(projections per key, tables) for this many rows."""
    near, far = collision(math.sqrt(2 - 2 * cosine)), collision(math.sqrt(2))
    k = max(4, math.ceil(math.log(max(rows, 2) / STRANGERS) / -math.log(far)))
    return k, math.ceil(math.log(MISS) / math.log(1 - near**k))


@lru_cache(maxsize=4)
def directions(length: int, k: int, tables: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    rnd = np.random.default_rng([length, k, tables])
    return rnd.standard_normal((length, k * tables)), rnd.uniform(0, WIDTH, k * tables), rnd.integers(1, 1 << 62, (2, k)).astype(np.uint64) | np.uint64(1)


def table_keys(units: np.ndarray, k: int, tables: int) -> np.ndarray:
    matrix, shift, odd = directions(units.shape[1], k, tables)
    cells = np.floor((units @ matrix + shift) / WIDTH).astype(np.int64).view(np.uint64).reshape(len(units), tables, k)
    keys = (cells * odd[0]).sum(axis=2, dtype=np.uint64) ^ np.arange(1, tables + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    keys = (keys ^ keys >> np.uint64(29)) * odd[1, 0]
    return (keys ^ keys >> np.uint64(32)).view(np.int64)


def unit_rows(column: pa.Array) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(row numbers, unit vectors in double precision) for each length that occurs; unusable rows are left out."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    values = column.values.to_numpy(zero_copy_only=False).astype(np.float64)
    offsets = column.offsets.to_numpy()
    sizes = np.where(column.is_valid().to_numpy(zero_copy_only=False), np.diff(offsets), 0)
    for size in np.unique(sizes[sizes > 0]):
        rows = np.flatnonzero(sizes == size)
        vectors = values[offsets[rows][:, None] + np.arange(size)]
        with np.errstate(all="ignore"):
            top = np.abs(vectors).max(axis=1)
            good = np.isfinite(vectors).all(axis=1) & (top > 0)
            scaled = vectors[good] / top[good, None]
            yield rows[good], scaled / np.linalg.norm(scaled, axis=1, keepdims=True)


def hashed(vectors: DataFrame, k: int, tables: int) -> DataFrame:
    """(vec_id, node, unit, keys): ``node`` names the vector's value; null for vectors that cannot link."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for at in range(0, len(whole), 1000):
                batch = whole.slice(at, 1000)
                nodes, units, keys = [None] * len(batch), [None] * len(batch), [None] * len(batch)
                for rows, unit in unit_rows(pa.concat_arrays([batch.column(1)])):
                    made = table_keys(unit, k, tables)
                    for i, row in enumerate(rows):
                        data = unit[i].tobytes()
                        nodes[row], units[row], keys[row] = hashlib.md5(data).digest(), data, made[i]
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0), pa.array(nodes, pa.binary()), pa.array(units, pa.binary()), pa.array(keys, pa.list_(pa.int64()))], ["vec_id", "node", "unit", "keys"]
                )

    kind = vectors.schema["vec_id"].dataType.simpleString()
    return vectors.select("vec_id", "embedding").mapInArrow(run, f"vec_id {kind}, node binary, unit binary, keys array<long>")


def cosines(pairs: DataFrame, units: DataFrame, key: str = "node", value: str = "unit") -> DataFrame:
    """``pairs`` (a, b) with ``cosine``; null where the lengths differ."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            left, right = batch.column(2).to_pylist(), batch.column(3).to_pylist()
            same = [len(x) == len(y) for x, y in zip(left, right)]
            found = [None] * len(same)
            for size in {len(x) for x, s in zip(left, same) if s}:
                rows = [i for i, (x, s) in enumerate(zip(left, same)) if s and len(x) == size]
                a, b = (np.frombuffer(b"".join(side[i] for i in rows)).reshape(len(rows), -1) for side in (left, right))
                for i, c in zip(rows, np.einsum("ij,ij->i", a, b)):
                    found[i] = float(c)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(found, pa.float64())], ["a", "b", "cosine"])

    named = pairs.join(units.select(F.col(key).alias("a"), F.col(value).alias("unit_a")), "a").join(units.select(F.col(key).alias("b"), F.col(value).alias("unit_b")), "b")
    return named.select("a", "b", "unit_a", "unit_b").mapInArrow(run, "a binary, b binary, cosine double")


def mean_directions(grouped: DataFrame) -> DataFrame:
    """(hub, centre): the mean direction of the (hub, unit) rows of each hub, summed per partition first."""

    def partial(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[bytes, np.ndarray] = {}
        for batch in batches:
            for hub, unit in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                vector = np.frombuffer(unit)
                sums[hub] = sums[hub] + vector if hub in sums else vector
                if len(sums) >= 20_000:
                    yield spilled(sums)
                    sums = {}
        yield spilled(sums)

    def spilled(sums: dict[bytes, np.ndarray]) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(list(sums), pa.binary()), pa.array([v.tobytes() for v in sums.values()], pa.binary())], ["hub", "unit"])

    def final(table: pa.Table) -> pa.Table:
        total = sum(np.frombuffer(u) for u in table.column("unit").to_pylist())
        norm = float(np.linalg.norm(total))
        return pa.table({"hub": table.column("hub")[:1], "centre": pa.array([(total / norm if norm else total).tobytes()], pa.binary())})

    return grouped.select("hub", "unit").mapInArrow(partial, "hub binary, unit binary").groupBy("hub").applyInArrow(final, "hub binary, centre binary")


def link_table(vectors: DataFrame, cosine: float = COSINE) -> DataFrame:
    """(vec_id, n_links, component_id, kept) for every row of ``vectors`` (vec_id, embedding)."""
    angle = math.acos(cosine)
    k, tables = table_shape(vectors.count(), cosine)
    base = shared.durable(hashed(vectors, k, tables), "hashed")
    points = shared.durable(base.where("node is not null").groupBy("node").agg(F.first("unit").alias("unit"), F.first("keys").alias("keys"), F.count(F.lit(1)).alias("copies"), F.min("vec_id").alias("least")), "points")
    units = points.select("node", "unit")

    members = points.select("node", F.explode("keys").alias("bucket"))
    buckets = members.groupBy("bucket").agg(F.count(F.lit(1)).alias("size")).where("size > 1")
    members = shared.durable(members.join(buckets, "bucket"), "members")
    ranks = members.groupBy("node").agg(F.sum("size").alias("meets"))
    ranked = shared.durable(members.join(ranks, "node").select("bucket", "node", "meets"), "ranked")
    hubs = ranked.groupBy("bucket").agg(F.max(F.struct("meets", "node")).alias("top"))
    star = ranked.join(hubs, "bucket").select(F.col("top.node").alias("a"), F.col("node").alias("b"), F.col("top.meets").alias("meets")).groupBy("a", "b").agg(F.max("meets").alias("meets"))
    star = shared.durable(star, "star")
    near = cosines(star.where("a <> b").select("a", "b"), units).where(F.col("cosine") >= cosine).select("a", "b")
    linked = star.where("a = b").select("a", "b", "meets").unionByName(star.join(near, ["a", "b"]))
    grouped = shared.durable(linked.groupBy("b").agg(F.max(F.struct("meets", "a")).getField("a").alias("hub")).withColumnRenamed("b", "node").join(units, "node"), "grouped")

    centres = shared.durable(mean_directions(grouped), "centres")
    apart = _to_centre(grouped, centres)
    tight = apart.where(F.col("cosine") >= math.cos(angle / 2 - SAFETY)).select("node", "hub", F.acos(F.least("cosine", F.lit(1.0))).alias("turn"))
    crowded = tight.groupBy("hub").agg(F.count(F.lit(1)).alias("held"), F.max("turn").alias("radius")).where("held > 1").select("hub", "radius")
    inside = shared.durable(tight.join(crowded, "hub").select("node", F.col("hub").alias("ball")), "inside")
    placed = shared.durable(points.select("node", "copies", "least").join(inside, "node", "left").withColumn("ball", F.coalesce("ball", "node")), "placed")
    tied = placed.groupBy("ball").agg(F.sum("copies").alias("weight"), F.count(F.lit(1)).alias("held"))
    alone = points.select(F.col("node").alias("ball"), F.col("unit").alias("centre"), F.lit(0.0).alias("radius")).join(inside.select(F.col("node").alias("ball")), "ball", "left_anti")
    crowds = centres.join(crowded, "hub").select(F.col("hub").alias("ball"), "centre", "radius")
    balls = shared.durable(alone.unionByName(crowds).join(tied, "ball"), "balls")

    seen = members.select("bucket", "node").join(placed.select("node", "ball"), "node").select("bucket", "ball").distinct()
    several = seen.groupBy("bucket").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("bucket")
    seen = shared.durable(seen.join(several, "bucket", "left_semi"), "seen")
    met = seen.select("bucket", F.col("ball").alias("a")).join(seen.select("bucket", F.col("ball").alias("b")), "bucket").where("a < b").select("a", "b").distinct()
    radii = balls.select("ball", "radius")
    judged = (
        cosines(met, balls, "ball", "centre")
        .where("cosine is not null")
        .join(radii.select(F.col("ball").alias("a"), F.col("radius").alias("radius_a")), "a")
        .join(radii.select(F.col("ball").alias("b"), F.col("radius").alias("radius_b")), "b")
        .withColumn("turn", F.acos(F.greatest(F.least("cosine", F.lit(1.0)), F.lit(-1.0))))
        .withColumn("reach", F.col("radius_a") + F.col("radius_b"))
        .where(F.col("turn") <= angle + F.col("reach") + SAFETY)
    )
    both_single = (F.col("radius_a") == 0) & (F.col("radius_b") == 0)
    judged = shared.durable(judged.withColumn("certain", F.when(both_single, F.col("cosine") >= cosine).otherwise(F.col("turn") + F.col("reach") <= angle - SAFETY)).where(F.col("certain") | ~both_single).select("a", "b", "certain"), "judged")
    sides = placed.select("node", "ball")
    open_pairs = judged.where("not certain").join(sides.select(F.col("ball").alias("a"), F.col("node").alias("x")), "a").join(sides.select(F.col("ball").alias("b"), F.col("node").alias("y")), "b")
    exact = shared.durable(cosines(open_pairs.select(F.col("x").alias("a"), F.col("y").alias("b")), units).where(F.col("cosine") >= cosine).select("a", "b"), "exact")

    weights = balls.select(F.col("ball").alias("other"), "weight")
    certain = judged.where("certain").select("a", "b")
    by_ball = certain.union(certain.select("b", "a")).toDF("ball", "other").join(weights, "other").groupBy("ball").agg(F.sum("weight").alias("whole"))
    copies = placed.select(F.col("node").alias("other"), "copies")
    by_node = exact.union(exact.select("b", "a")).toDF("node", "other").join(copies, "other").groupBy("node").agg(F.sum("copies").alias("single"))
    ball_links = certain.unionByName(exact.join(sides.select(F.col("node").alias("a"), F.col("ball").alias("u")), "a").join(sides.select(F.col("node").alias("b"), F.col("ball").alias("v")), "b").select(F.col("u").alias("a"), F.col("v").alias("b")))
    label = linking.components(ball_links)
    counted = (
        placed.join(balls.select("ball", "weight"), "ball")
        .join(by_ball, "ball", "left")
        .join(by_node, "node", "left")
        .join(label.select(F.col("key").alias("ball"), "component"), "ball", "left")
        .select("node", "least", (F.col("weight") - 1 + F.coalesce("whole", F.lit(0)) + F.coalesce("single", F.lit(0))).cast("long").alias("n_links"), F.coalesce("component", "ball").alias("component"))
    )
    counted = shared.durable(counted, "counted")
    lowest = shared.durable(counted.groupBy("component").agg(F.min("least").alias("component_id")), "lowest")  # written, so that a hot component is split in the join
    of_node = counted.join(lowest, "component").select("node", "n_links", "component_id")
    return (
        base.select("vec_id", "node")
        .join(of_node, "node", "left")
        .select("vec_id", F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), F.when(F.col("node").isNull(), F.col("vec_id")).otherwise(F.col("component_id")).alias("component_id"))
        .withColumn("kept", F.col("vec_id").eqNullSafe(F.col("component_id")))
    )


def _to_centre(grouped: DataFrame, centres: DataFrame) -> DataFrame:
    """(node, hub, cosine) of each grouped vector to its group's centre."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = [float(np.frombuffer(u) @ np.frombuffer(c)) for u, c in zip(batch.column(2).to_pylist(), batch.column(3).to_pylist())]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(found, pa.float64())], ["node", "hub", "cosine"])

    return grouped.join(centres, "hub").select("node", "hub", "unit", "centre").mapInArrow(run, "node binary, hub binary, cosine double")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return link_table(shared.table(spark, sf_dir, "embeddings").select("vec_id", "embedding"))


ORACLE = """
WITH unit AS (
  SELECT vec_id, list_transform(embedding, lambda x: CAST(x AS DOUBLE)) AS v FROM embeddings
  WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0 AND len(list_filter(embedding, lambda x: x <> 0)) > 0
), pairs AS (
  SELECT a.vec_id AS a, b.vec_id AS b FROM unit a JOIN unit b ON a.vec_id <> b.vec_id AND len(a.v) = len(b.v) AND list_cosine_similarity(a.v, b.v) >= 0.95
), counts AS (
  SELECT a AS vec_id, count(*) AS n FROM pairs GROUP BY a
), reached AS (
  WITH RECURSIVE walk AS (SELECT vec_id, vec_id AS other FROM embeddings UNION SELECT w.vec_id, p.b FROM walk w JOIN pairs p ON p.a = w.other)
  SELECT vec_id, min(other) AS component_id FROM walk GROUP BY vec_id
)
SELECT r.vec_id, CAST(coalesce(c.n, 0) AS BIGINT) AS n_links, r.component_id, r.vec_id = r.component_id AS kept FROM reached r LEFT JOIN counts c USING (vec_id)
"""
