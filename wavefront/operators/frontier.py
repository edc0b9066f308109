"""Frontiers: vertex or edge sets as DataFrames, and their dense, complementary and split forms."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

ALL = None  # the frontier that is every edge of the graph


def of_vertices(spark: SparkSession, ids: list[int]) -> DataFrame:
    return spark.createDataFrame([(int(v),) for v in ids], "vid long")


def to_bitmap(frontier: DataFrame) -> DataFrame:
    """(bucket, bits): one bit per vertex, 32,768 vertices to a row.  Ids are shifted by one, as buckets start at id 1."""
    shifted = F.col("vid") + 1
    return frontier.groupBy(F.bitmap_bucket_number(shifted).alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position(shifted)).alias("bits"))


def bit_set(bits: Column, position: Column) -> Column:
    """Whether ``position`` is set in a bitmap row."""
    byte = F.conv(F.hex(F.substring(bits, (position / 8).cast("int") + 1, F.lit(1))), 16, 10).cast("int")
    return byte.bitwiseAND(F.pow(F.lit(2), position % 8).cast("int")) > 0


def complement(vertices: DataFrame, visited: DataFrame) -> DataFrame:
    """The unvisited frontier."""
    return vertices.select("vid").join(visited.select("vid"), "vid", "left_anti")


def split_priority(frontier: DataFrame, score: Column, threshold: Column | int) -> DataFrame:
    """Two-level priority: ``is_near`` marks items whose score is below the threshold; one pass, two filters."""
    return frontier.withColumn("is_near", score < threshold)


def near(frontier: DataFrame) -> DataFrame:
    return frontier.where("is_near").drop("is_near")


def far(frontier: DataFrame) -> DataFrame:
    return frontier.where("not is_near").drop("is_near")
