"""Vertex ids: fixed offsets per kind and hashes that Spark and other engines compute alike."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

KIND = 10**12


def of_kind(kind: int, key: Column) -> Column:
    return F.lit(kind * KIND) + key.cast("long")


def text_id(text: Column, digits: int = 15) -> Column:
    """The first hex digits of the md5 as a non-negative number (60 bits by default)."""
    return F.conv(F.substring(F.md5(text), 1, digits), 16, 10).cast("long")
