"""Where results rest between jobs: tables, lineage cuts and counters read in the same job."""

from __future__ import annotations

import atexit
import re
import shutil
import tempfile
import uuid

from py4j.protocol import Py4JJavaError
from pyspark.sql import Column, DataFrame, Observation, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str, columns: list[str] | None = None, where: Column | str | None = None) -> DataFrame:
    """A given table, pruned and filtered at the scan."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    if where is not None:
        df = df.where(where)
    return df.select(*columns) if columns else df


def shared_dir(spark: SparkSession) -> str:
    """``spark.checkpoint.dir`` (all executors share it); a temporary folder only where it is unset."""
    configured = spark.conf.get("spark.checkpoint.dir", None)
    if configured:
        return configured.rstrip("/")
    sc = spark.sparkContext
    if sc.getCheckpointDir() is None:
        if not re.match(r"local(\[|$)", sc.master):
            raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
        own = tempfile.mkdtemp(prefix="wavefront-")
        atexit.register(shutil.rmtree, own, ignore_errors=True)
        sc.setCheckpointDir(own)
    return sc.getCheckpointDir().rstrip("/")


_MADE: list[str] = []


def fresh_path(spark: SparkSession, label: str) -> str:
    """A new folder in the shared one; local ones go when this driver process ends, as its DataFrames do."""
    path = f"{shared_dir(spark)}/{label}-{uuid.uuid4().hex}"
    _MADE.append(path)
    return path


@atexit.register
def _sweep() -> None:
    for path in _MADE:
        if path.startswith(("file:", "/")):
            shutil.rmtree("/" + path.removeprefix("file:").lstrip("/"), ignore_errors=True)


def remove(spark: SparkSession, path: str) -> None:
    """Remove a folder of ``fresh_path`` before the session ends; only where no plan handed out reads it."""
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(at, True)


def cut(df: DataFrame, label: str = "cut", **counters: Column) -> tuple[DataFrame, dict[str, int]]:
    """Write ``df`` once as Parquet in the shared folder; returns it read back, and ``counters`` seen by the same job."""
    spark = df.sparkSession
    path = fresh_path(spark, label)
    seen: dict[str, int] = {}
    if counters:
        seen = watched_write(df, path, counters)
    else:
        df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path), seen


def watched_write(df: DataFrame, path: str, counters: dict[str, Column]) -> dict[str, int]:
    """Write ``df`` and return ``counters`` over its rows, seen by the same job.

    Adaptive execution may replace a plan found empty, observation included; then the
    counters are taken from what was written.
    """
    named = [c.alias(n) for n, c in counters.items()]
    watch = Observation()
    df.observe(watch, *named).write.parquet(path)
    try:
        row = watch.get
    except Py4JJavaError:
        row = df.sparkSession.read.schema(df.schema).parquet(path).agg(*named).first().asDict()
    return {n: int(row.get(n) or 0) for n in counters}


def rows() -> Column:
    return F.count(F.lit(1))
