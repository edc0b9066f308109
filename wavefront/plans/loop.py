"""The frontier loop: rounds of operators until the frontier is empty.

Per-vertex results are appended round by round under one folder (``Rings``), so no round
rewrites what earlier rounds found.  Each round is one job whose counters are seen through
an ``Observation``; only those few numbers reach the driver.
"""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import asdict, dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import types as T

from .. import storage


@dataclass
class Round:
    """What one round did; ``rounds_frame`` makes a table of them."""

    algo: str
    graph: str
    variant: str
    round: int
    frontier_in: int
    edges_touched: int
    frontier_out: int
    wall_ms: float = 0.0

    @property
    def mteps(self) -> float:
        return self.edges_touched / self.wall_ms / 1000 if self.wall_ms else 0.0


ROUNDS_SCHEMA = "algo string, graph string, variant string, round int, frontier_in long, edges_touched long, frontier_out long, wall_ms double, mteps double"


def rounds_frame(spark: SparkSession, rounds: list[Round]) -> DataFrame:
    return spark.createDataFrame([(*asdict(r).values(), r.mteps) for r in rounds], ROUNDS_SCHEMA)


@dataclass
class Run:
    """The result of an algorithm, its rounds, and whether it ended by itself rather than by a cap."""

    result: DataFrame
    rounds: list[Round] = field(default_factory=list)
    converged: bool = True


class Rings:
    """Rows appended round by round: ``append(df, r)`` writes one partition, ``all()`` reads every one so far."""

    def __init__(self, spark: SparkSession, label: str, schema: T.StructType | str):
        self.spark, self.path = spark, storage.fresh_path(spark, label)
        schema = T._parse_datatype_string(schema) if isinstance(schema, str) else schema
        self.schema = T.StructType([*schema.fields, T.StructField("ring", T.IntegerType())])
        self.columns = [f.name for f in schema.fields]
        self.rounds: list[int] = []

    def append(self, df: DataFrame, r: int, **counters: Column) -> dict[str, int]:
        df = df.select(*self.columns)
        out = f"{self.path}/ring={r}"
        self.rounds.append(r)
        if not counters:
            df.write.parquet(out)
            return {}
        return storage.watched_write(df, out, counters)

    def ring(self, r: int) -> DataFrame:
        return self.spark.read.schema(T.StructType(self.schema.fields[:-1])).parquet(f"{self.path}/ring={r}")

    def all(self) -> DataFrame:
        return self.spark.read.schema(self.schema).parquet(self.path)

    def compacted(self, df: DataFrame, r: int) -> Rings:
        """A fresh store that begins with ``df`` as round ``r``: used when appended updates outgrow the state."""
        fresh = Rings(self.spark, "compact", T.StructType(self.schema.fields[:-1]))
        fresh.append(df, r)
        return fresh


class FrontierLoop:
    """Runs ``step(round, frontier_size) -> size of the next frontier`` until it is empty or a cap is met."""

    def __init__(self, algo: str, graph: str, variant: str = "push", max_rounds: int | None = None):
        self.algo, self.graph, self.variant, self.max_rounds = algo, graph, variant, max_rounds
        self.rounds: list[Round] = []
        self.converged = True

    def run(self, step: Callable[[int, int], int], frontier_size: int) -> FrontierLoop:
        r = 0
        while frontier_size:
            if self.max_rounds is not None and r >= self.max_rounds:
                self.converged = False
                break
            began = time.perf_counter()
            out = step(r, frontier_size)
            self.rounds.append(Round(self.algo, self.graph, self.variant, r, frontier_size, 0, out, (time.perf_counter() - began) * 1000))
            frontier_size, r = out, r + 1
        return self


def choose_direction(unvisited: int, frontier: int, alpha: float = 1.0) -> str:
    """Pull when fewer vertices remain unvisited than ``alpha`` times the frontier."""
    return "pull" if unvisited < alpha * frontier else "push"
