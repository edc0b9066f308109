"""Sinks: edges bucketed by source for co-located joins, and state files."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def write_edges(df: DataFrame, path: str | None = None, buckets: int = 64, name: str | None = None, mode: str = "error") -> None:
    """With ``name``: a table bucketed and sorted by ``src``, so expansions and per-vertex merges need no exchange of it.
    With ``path``: Parquet partitioned by a hash bucket of ``src``, for pruned reads of small frontiers."""
    if name:
        df.write.bucketBy(buckets, "src").sortBy("src", "dst").mode(mode).saveAsTable(name)
    elif path:
        df.withColumn("bucket", F.pmod(F.xxhash64("src"), F.lit(buckets)).cast("int")).repartition("bucket").sortWithinPartitions("src", "dst").write.partitionBy("bucket").mode(mode).parquet(path)
    else:
        raise ValueError("give a path or a table name")


def write_state(df: DataFrame, path: str, mode: str = "overwrite") -> None:
    df.sortWithinPartitions("vid").write.mode(mode).parquet(path)
