"""Helpers shared by the operators of this folder: tables, durable cuts, size checks."""

from __future__ import annotations

import atexit
import re
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: A side is broadcast only when its counted rows stay under this bound.
BROADCAST_ROWS = 100_000

DOCUMENT_COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share: ``spark.checkpoint.dir``; a temporary one only where it is unset."""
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


@atexit.register
def _sweep() -> None:
    """Local folders made here go when this driver process ends, as the DataFrames that read them do."""
    for path in _MADE:
        if path.startswith(("file:", "/")):
            shutil.rmtree("/" + path.removeprefix("file:").lstrip("/"), ignore_errors=True)


def durable(df: DataFrame, label: str = "cut") -> DataFrame:
    """Write ``df`` once as Parquet in the shared folder and read it back.

    Cuts the lineage: later stages survive the loss of any executor without
    recomputing what is expensive, and the file keeps its columnar compression.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{label}-{uuid.uuid4().hex}"
    _MADE.append(path)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def bounded(df: DataFrame, limit: int = BROADCAST_ROWS) -> bool:
    """True when ``df`` has at most ``limit`` rows, found without reading more than that."""
    return df.limit(limit + 1).count() <= limit


def small_side(df: DataFrame, limit: int = BROADCAST_ROWS) -> DataFrame:
    """``df`` marked for broadcast if its counted size allows, otherwise unchanged (a shuffled join)."""
    return F.broadcast(df) if bounded(df, limit) else df


def packed(df: DataFrame, *needed: str) -> DataFrame:
    """``df`` as one struct column ``row`` beside the ``needed`` ones, so no column of the caller can clash with an operator's own."""
    return df.select(F.struct(*[F.col(f"`{c}`") for c in df.columns]).alias("row"), *[F.col(f"`{c}`") for c in needed])


def unpacked(df: DataFrame, columns: list[str]) -> DataFrame:
    """The caller's columns back out of ``row``."""
    return df.select(*[F.col("row").getField(c).alias(c) for c in columns])


_OWNER: list = ["", None]


def claim_worker(name: str, clear) -> None:
    """One operator's caches at a time in a reused Python worker: whoever starts here frees what another operator kept."""
    if _OWNER[0] != name:
        if _OWNER[1] is not None:
            _OWNER[1]()
        _OWNER[:] = [name, clear]


BATCH_ROWS = 1000
_BATCH_SETTING = "spark.sql.execution.arrow.maxRecordsPerBatch"


def modest_batches(spark: SparkSession, rows: int = BATCH_ROWS) -> None:
    """Hand texts to Python in batches of at most ``rows``: a run-time setting, only ever lowered.

    Batches are limited by rows alone, and ten thousand texts of several kilobytes are held by the JVM, the pipe and
    Python at once.
    """
    now = int(spark.conf.get(_BATCH_SETTING, "10000"))
    if now <= 0 or now > rows:
        spark.conf.set(_BATCH_SETTING, rows)
