"""Mixing sources to target weights: repetition rates and hash-seeded Bernoulli copies.

1. One aggregation gives the words of every source.
2. Targets: a source may take ``share`` of all words in proportion to its weight, but
   never more than ``ceiling`` times its own words; what is cut off goes to the others
   by weight until nobody is above.  The fixed point has a closed form: order sources by
   ``cap / weight``; a source is capped exactly while the level that the rest would
   get, ``(total - caps before) / weights from here on``, reaches its ``cap / weight``.
3. A document is emitted ``floor(rate)`` times plus once more with probability equal to
   the fraction, decided by an md5 of its id, so that reruns and retries agree.

The documents never shuffle: only one row per source does.

Defined cases: null source is a source of its own (last in order); null text counts 0
words; a null id hashes as the word ``null``; rows that repeat an id share its decision;
an empty table gives no rows; columns not named here are ignored or carried along.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import shared

#: Fixed values of the production mix.
WEIGHTS = (5, 2, 1)
SHARE = 1.5
CEILING = 2
WORD = r"[^\x20\x09-\x0D]+"
SEED = "mix-1"


def word_count(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)).cast("long"), F.lit(0).cast("long"))


def source_targets(sizes: DataFrame, weights: Sequence[int] = WEIGHTS, share: float = SHARE, ceiling: int = CEILING) -> DataFrame:
    """(source, source_size, target) from (source, source_size), one row per source."""
    by_code_point = Window.orderBy(F.col("source").asc_nulls_last())
    ordered = sizes.withColumn("weight", F.element_at(F.array(*[F.lit(w).cast("double") for w in weights]), ((F.row_number().over(by_code_point) - 1) % len(weights) + 1).cast("int")))
    tight_first = Window.orderBy("level", F.col("source").asc_nulls_last())
    everyone = Window.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    ranked = ordered.withColumns({"cap": (F.col("source_size") * ceiling).cast("double"), "total": F.sum("source_size").over(everyone) * F.lit(share)}).withColumn("level", F.col("cap") / F.col("weight"))
    levelled = ranked.withColumn(
        "offer",
        (F.col("total") - F.coalesce(F.sum("cap").over(tight_first.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0.0)))
        / F.sum("weight").over(tight_first.rowsBetween(0, Window.unboundedFollowing)),
    )
    final = F.min(F.when(F.col("offer") < F.col("level"), F.struct("level", "offer"))).over(everyone)
    return levelled.withColumn("final", final).select(
        "source",
        "source_size",
        F.when(F.col("final").isNull() | (F.col("offer") >= F.col("level")), F.col("cap")).otherwise(F.col("final.offer") * F.col("weight")).alias("target"),
    )


def copies_column(doc_id: Column, target: Column, source_size: Column, seed: str = SEED) -> Column:
    """How many times a document is emitted."""
    rate = F.when(source_size > 0, target / source_size.cast("double")).otherwise(F.lit(0.0))
    draw = F.conv(F.substring(F.md5(F.concat(F.lit(f"{seed}:"), F.coalesce(doc_id.cast("string"), F.lit("null")))), 1, 13), 16, 10).cast("double") / F.lit(float(2**52))
    return F.floor(rate).cast("long") + F.when(draw < rate - F.floor(rate), 1).otherwise(0).cast("long")


def mix(docs: DataFrame, weights: Sequence[int] = WEIGHTS, share: float = SHARE, ceiling: int = CEILING, seed: str = SEED) -> DataFrame:
    """(row, mix_size, mix_source_size, mix_target, mix_copies): ``row`` holds the columns of ``docs``."""
    sized = shared.packed(docs, "doc_id", "text", "source").withColumn("mix_size", word_count(F.col("text")))
    sizes = shared.durable(sized.groupBy("source").agg(F.sum("mix_size").alias("source_size")), "mix-sources")
    targets = source_targets(sizes, weights, share, ceiling).select(F.col("source").alias("mix_key"), F.col("source_size").alias("mix_source_size"), F.col("target").alias("mix_target"))
    side = F.broadcast(targets) if shared.bounded(sizes) else targets
    joined = sized.join(side, F.col("source").eqNullSafe(F.col("mix_key"))).drop("mix_key")
    return joined.withColumn("mix_copies", copies_column(F.col("doc_id"), F.col("mix_target"), F.col("mix_source_size"), seed)).drop("doc_id", "text", "source")


def emit(docs: DataFrame, **options) -> DataFrame:
    """The mixed corpus itself: every row of ``docs`` as many times as the mix takes it."""
    mixed = mix(docs, **options).where("mix_copies > 0")
    return shared.unpacked(mixed.withColumn("mix_copy", F.explode(F.sequence(F.lit(1).cast("long"), F.col("mix_copies")))), docs.columns)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = shared.table(spark, sf_dir, "documents").select("doc_id", "text", "source")
    return mix(docs).select(
        "row.doc_id",
        F.col("mix_size").alias("size"),
        F.col("mix_source_size").alias("source_size"),
        F.col("mix_target").alias("target"),
        (F.col("mix_copies") * F.col("mix_size")).alias("taken"),
    )


ORACLE = r"""
WITH RECURSIVE sized AS (
  SELECT doc_id, source, CAST(len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) AS BIGINT) AS size FROM documents
), totals AS (
  SELECT source, CAST(sum(size) AS BIGINT) AS source_size,
         [5.0::DOUBLE, 2.0::DOUBLE, 1.0::DOUBLE][((row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 + 1)::INT] AS weight
  FROM sized GROUP BY source
), ranked AS (
  SELECT *, CAST(source_size * 2 AS DOUBLE) AS cap, CAST(source_size * 2 AS DOUBLE) / weight AS level,
         CAST(sum(source_size) OVER () AS DOUBLE) * 1.5 AS total FROM totals
), levelled AS (
  SELECT *, (total - coalesce(sum(cap) OVER (ORDER BY level, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0.0))
         / sum(weight) OVER (ORDER BY level, source NULLS LAST ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS offer FROM ranked
), water AS (
  SELECT arg_min(offer, level) AS offer FROM levelled WHERE offer < level
), targets AS (
  SELECT source, source_size, CASE WHEN w.offer IS NULL OR l.offer >= level THEN cap ELSE w.offer * weight END AS target
  FROM levelled l CROSS JOIN water w
), rated AS (
  SELECT s.doc_id, s.size, t.source_size, t.target,
         CASE WHEN t.source_size > 0 THEN t.target / CAST(t.source_size AS DOUBLE) ELSE 0.0 END AS rate,
         CAST(CAST('0x' || substr(md5('mix-1:' || coalesce(CAST(s.doc_id AS VARCHAR), 'null')), 1, 13) AS BIGINT) AS DOUBLE) / 4503599627370496.0 AS draw
  FROM sized s JOIN targets t ON s.source IS NOT DISTINCT FROM t.source
)
SELECT doc_id, size, source_size, target,
       (CAST(floor(rate) AS BIGINT) + CASE WHEN draw < rate - floor(rate) THEN 1 ELSE 0 END) * size AS taken
FROM rated
"""
