"""User-defined pieces, in the order they should be considered: Columns, SQL, Arrow scalars, grouped aggregates, table functions."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


@F.pandas_udf(T.LongType())
def second_largest(values: pd.Series) -> int:
    """A reducer built-in aggregates lack: the second largest distinct value, or the only one."""
    top = values.dropna().drop_duplicates().nlargest(2)
    return int(top.iloc[-1]) if len(top) else None


@F.pandas_udf(T.IntegerType())
def popcount(values: pd.Series) -> pd.Series:
    """Arrow scalar: set bits of a 64-bit number."""
    return values.map(lambda v: int(v).bit_count() if v is not None else None)


class FrontierWalk:
    """Table function: the vertices of a path written as '1>2>3', with their places."""

    def eval(self, path: str | None):
        for k, part in enumerate((path or "").split(">")):
            if part.strip():
                yield int(part), k


def connect_udfs(spark: SparkSession) -> None:
    """Make the functions callable from SQL under their names."""
    spark.udtf.register("frontier_walk", F.udtf(FrontierWalk, returnType="vid: bigint, place: int"))
    spark.udf.register("second_largest", second_largest)
    spark.udf.register("popcount", popcount)
