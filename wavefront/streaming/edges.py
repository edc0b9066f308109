"""Edge streams from the events table.

Event times are zone-less in the files and become instants here (the session zone should be
UTC), as watermarks need.  Every function also takes a static DataFrame, which is how results
are checked.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..graph import Graph
from ..operators import ops

EVENT_SCHEMA = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def event_source(spark: SparkSession, folder: str, files_per_trigger: int = 1) -> DataFrame:
    """Events of the Parquet files in ``folder`` as a stream."""
    return spark.readStream.schema(EVENT_SCHEMA).option("maxFilesPerTrigger", files_per_trigger).parquet(folder)


def edge_stream(events: DataFrame, delay: str = "10 minutes") -> DataFrame:
    """(ts, src, dst, w): user to event type (by code), weighted by ``props.k``; late rows beyond ``delay`` are dropped."""
    timed = events.withColumn("ts", F.col("ts").cast("timestamp"))
    kinds = F.conv(F.substring(F.md5("event_type"), 1, 8), 16, 10).cast("long")
    return timed.withWatermark("ts", delay).select("ts", F.col("user_id").alias("src"), kinds.alias("dst"), (1 + F.get_json_object("props", "$.k").cast("long")).alias("w"))


def degree_window(edges: DataFrame, size: str, slide: str | None = None, gap: str | None = None) -> DataFrame:
    """(window_start, window_end, src, degree, weight): tumbling, sliding (``slide``) or session (``gap``) windows."""
    frame = F.session_window("ts", gap) if gap else F.window("ts", size, slide) if slide else F.window("ts", size)
    out = edges.groupBy(frame.alias("span"), "src").agg(F.count(F.lit(1)).alias("degree"), F.sum("w").alias("weight"))
    return out.select(F.col("span.start").alias("window_start"), F.col("span.end").alias("window_end"), "src", "degree", "weight")


def _follow(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
    last = state.get[0] if state.exists else None
    rows = pd.concat(list(frames)).sort_values(["ts", "event_id"])
    ids = rows["event_id"].tolist()
    pairs = list(zip([last, *ids[:-1]], ids))
    state.update((ids[-1],))
    yield pd.DataFrame([(int(key[0]), int(a), int(b)) for a, b in pairs if a is not None], columns=["user_id", "src", "dst"])


def transitions(events: DataFrame) -> DataFrame:
    """(user_id, src, dst): each event and the user's event before it, across micro-batches (stateful, one id per user).

    Rows are put in order within a micro-batch only: a user's row that arrives in a later batch than its successor
    follows that batch's last row instead.  Sources that deliver a user's events out of order across batches should
    be windowed first.  One user's rows of a micro-batch are held by one task, so the trigger's size bounds them.
    """
    keyed = events.select("user_id", "event_id", F.col("ts").cast("timestamp").alias("ts"))
    return keyed.groupBy("user_id").applyInPandasWithState(_follow, "user_id long, src long, dst long", "last long", "append", GroupStateTimeout.NoTimeout)


def enrich(edges: DataFrame, vertices: DataFrame) -> DataFrame:
    """Stream-static join: edges with the properties of their source."""
    return edges.join(vertices.withColumnRenamed("vid", "src"), "src", "left")


def follow_ups(before: DataFrame, after: DataFrame, within: int = 3600) -> DataFrame:
    """Interval join of two edge streams: (src, before_ts, before_dst, after_ts, after_dst) for edges of one source, the second later by at most ``within`` seconds.

    Time is cut into slots of that length and joined on (src, slot), an earlier edge standing in its own slot and the next:
    each pair meets once, a busy source is split by time, and both sides' state is cleared by their watermarks.
    """
    slot = F.floor(F.unix_micros("ts") / (within * 1_000_000))
    first = before.select("src", F.col("ts").alias("before_ts"), F.col("dst").alias("before_dst"), F.explode(F.array(slot, slot + 1)).alias("slot"))
    second = after.select(F.col("src").alias("after_src"), F.col("ts").alias("after_ts"), F.col("dst").alias("after_dst"), slot.alias("after_slot"))
    soon = (F.col("after_ts") > F.col("before_ts")) & (F.col("after_ts") <= F.col("before_ts") + F.expr(f"interval {within} seconds"))
    return first.join(second, (F.col("src") == F.col("after_src")) & (F.col("slot") == F.col("after_slot")) & soon).select("src", "before_ts", "before_dst", "after_ts", "after_dst")


def refresh_levels(g: Graph, levels: DataFrame, added: DataFrame, max_rounds: int = 50) -> DataFrame:
    """Levels after the edges ``added`` joined the graph, recomputed only from vertices that got closer.

    For use in ``foreachBatch``: ``levels`` is (vid, level) of the graph before, and ``added`` its new normalised edges.
    """
    from ..storage import cut, rows

    whole = Graph(g.edges.unionByName(added.select("src", "dst", "w")), g.directed, g.name)
    current, _ = cut(levels.select("vid", "level"), "levels")
    closer = added.join(current.withColumnRenamed("vid", "src"), "src").select(F.col("dst").alias("vid"), (F.col("level") + 1).alias("level"))
    for _ in range(max_rounds):
        better = closer.groupBy("vid").agg(F.min("level").alias("level")).join(current.withColumnRenamed("level", "now"), "vid", "left").where("now is null or level < now").select("vid", "level")
        better, got = cut(better, "closer", n=rows())
        if not got["n"]:
            return current
        current, _ = cut(current.unionByName(better).groupBy("vid").agg(F.min("level").alias("level")), "levels")
        closer = ops.expand(whole, better, apply={"next": F.col("level") + 1}, emit=None).select("vid", F.col("next").alias("level"))
    raise RuntimeError("levels did not settle")


def dropped_rows(query) -> int:
    """Rows a streaming query's watermark has dropped so far."""
    return sum(int(op.get("numRowsDroppedByWatermark", 0)) for progress in query.recentProgress for op in progress["stateOperators"])
