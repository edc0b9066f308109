import pytest
from conftest import rows
from pyspark.sql import functions as F

from wavefront.operators import blocks


def test_exclusive_scan_matches_running_sum(spark):
    df = spark.range(0, 1000).select(((F.col("id") * 7919) % 1000).alias("k"), (F.col("id") % 5).alias("m"))
    out, total = blocks.exclusive_scan(df, ["k"], F.col("m"))
    want, at = [], 0
    for k, m in sorted((r.k, r.m) for r in df.collect()):
        want.append((k, m, at))
        at += m
    assert rows(out) == sorted(want) and total == at


def test_scan_of_nothing(spark):
    out, total = blocks.exclusive_scan(spark.range(0), ["id"], F.lit(1))
    assert out.count() == 0 and total == 0


def test_balanced_expand_positions(spark):
    edges = spark.createDataFrame([(1, 5), (1, 3), (2, 9), (4, 4)], "src long, dst long")
    out = blocks.balanced_expand(spark.createDataFrame([(1,), (2,), (3,)], "vid long"), edges, need_rank=True)
    assert rows(out.select("seg", "dst", "out_pos", "rank")) == [(1, 3, 0, 0), (1, 5, 1, 1), (2, 9, 2, 0)]


@pytest.mark.parametrize("fused", [True, False])
def test_segment_reduce_has_identity(spark, fused):
    edges = spark.createDataFrame([(1, 5, 2), (1, 3, 4), (2, 9, None)], "src long, dst long, w long")
    out = blocks.segment_reduce(spark.createDataFrame([(1,), (2,), (3,)], "vid long"), edges, F.col("w"), "sum", 0, fused)
    assert rows(out) == [(1, 6), (2, 0), (3, 0)]


def test_compact_places_survivors(spark):
    df = spark.range(10)
    assert rows(blocks.compact(df, F.col("id") % 3 == 0, ["id"], with_pos=True).select("pos", "id")) == [(0, 0), (1, 3), (2, 6), (3, 9)]
    assert blocks.compact(df, F.col("id") > 7).count() == 2


def test_zip_items(spark):
    a = blocks.positions(spark.range(3).withColumnRenamed("id", "a"), ["a"])
    b = blocks.positions(spark.range(10, 13).withColumnRenamed("id", "b"), ["b"])
    assert rows(blocks.zip_items(a, b, {"s": F.col("a") + F.col("b")}).select("s")) == [(10,), (12,), (14,)]


def test_scan_does_not_sort_in_one_task(spark):
    out, _ = blocks.exclusive_scan(spark.range(1000), ["id"], F.lit(1))
    plan = out._jdf.queryExecution().executedPlan().toString()
    assert "rangepartitioning" not in plan and "hashpartitioning(scan_part" in plan
