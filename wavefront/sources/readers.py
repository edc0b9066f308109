"""Sources: pruned table scans and edge lists in the usual formats."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..graph import EDGE_SCHEMA, GraphSchemaError
from ..storage import table

__all__ = ["read_edges", "table"]

SEPARATORS = {"csv": ",", "tsv": "\t", "text": None}


def read_edges(spark: SparkSession, path: str, fmt: str = "parquet", schema: T.StructType | None = EDGE_SCHEMA, comment: str = "#") -> DataFrame:
    """Edges (src, dst, w) from ``parquet``, ``orc``, ``json`` lines, ``csv``, ``tsv`` or blank-separated ``text``.

    A missing weight is 1.  ``schema=None`` infers; otherwise rows that do not parse raise.  Lines of text formats that
    start with ``comment`` are skipped.
    """
    if fmt == "text":
        parts = F.split(F.trim("value"), r"\s+")
        lines = spark.read.text(path).where(~F.trim("value").startswith(comment) & (F.trim("value") != ""))
        df = lines.select(F.get(parts, F.lit(0)).cast("long").alias("src"), F.get(parts, F.lit(1)).cast("long").alias("dst"), F.coalesce(F.get(parts, F.lit(2)).cast("long"), F.lit(1).cast("long")).alias("w"))
    elif fmt in SEPARATORS:
        reader = spark.read.options(sep=SEPARATORS[fmt], comment=comment, mode="FAILFAST" if schema else "PERMISSIVE")
        df = reader.schema(schema).csv(path) if schema else reader.option("inferSchema", True).csv(path)
        df = df.toDF(*["src", "dst", "w"][: len(df.columns)])
    elif fmt in ("parquet", "orc", "json"):
        reader = spark.read.schema(schema) if schema else spark.read
        df = reader.format(fmt).load(path)
    else:
        raise ValueError(f"no reader for {fmt!r}")
    if not {"src", "dst"} <= set(df.columns):
        raise GraphSchemaError("an edge list needs src and dst")
    weight = F.coalesce(F.col("w").cast("long"), F.lit(1).cast("long")) if "w" in df.columns else F.lit(1).cast("long")
    return df.select(F.col("src").cast("long").alias("src"), F.col("dst").cast("long").alias("dst"), weight.alias("w"))
