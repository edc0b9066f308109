import pytest
from conftest import rows
from micro import PATH, make
from pyspark.sql import functions as F

from wavefront import streaming
from wavefront.algos.bfs import bfs
from wavefront.graph import Graph, GraphSchemaError
from wavefront.sources import read_edges, table, write_edges, write_state

EDGES = [(0, 1, 5), (1, 2, 7)]


@pytest.mark.parametrize("fmt", ["parquet", "orc", "json", "csv", "tsv", "text"])
def test_edge_formats(spark, tmp_path, fmt):
    path = str(tmp_path / fmt)
    df = spark.createDataFrame(EDGES, "src long, dst long, w long")
    if fmt in ("parquet", "orc", "json"):
        df.write.format(fmt).save(path)
    else:
        sep = {"csv": ",", "tsv": "\t", "text": " "}[fmt]
        tmp_path.joinpath(fmt).write_text("# a note\n" + "".join(sep.join(map(str, e)) + "\n" for e in EDGES))
    assert rows(read_edges(spark, path, fmt)) == EDGES


def test_text_without_weights_and_bad_inputs(spark, tmp_path):
    tmp_path.joinpath("a").write_text("3 4\n\n# x\n4 5\n")
    assert rows(read_edges(spark, str(tmp_path / "a"), "text")) == [(3, 4, 1), (4, 5, 1)]
    with pytest.raises(ValueError):
        read_edges(spark, "x", "xml")
    spark.range(2).write.parquet(str(tmp_path / "p"))
    with pytest.raises(GraphSchemaError):
        read_edges(spark, str(tmp_path / "p"), "parquet", schema=None)


def test_sinks(spark, tmp_path):
    g = make(spark, PATH)
    write_edges(g.edges, str(tmp_path / "edges"), buckets=4)
    assert rows(spark.read.parquet(str(tmp_path / "edges")).select("src", "dst", "w")) == rows(g.edges)
    write_state(bfs(g, 0).result, str(tmp_path / "state"))
    assert spark.read.parquet(str(tmp_path / "state")).count() == 5


def test_bucketed_edges_expand_without_moving(spark):
    g = make(spark, [(k, k + 1) for k in range(200)])
    write_edges(g.edges, buckets=4, name="bucketed_edges", mode="overwrite")
    ends = spark.table("bucketed_edges").groupBy("src").count()
    assert "Exchange" not in ends._jdf.queryExecution().executedPlan().toString() and ends.count() == 201
    spark.sql("DROP TABLE bucketed_edges")


def test_scan_is_pruned_and_pushed(spark, tiny):
    plan = table(spark, tiny, "orders", ["o_orderkey"], F.col("o_custkey") > 5)._jdf.queryExecution().executedPlan().toString()
    assert "o_totalprice" not in plan and "GreaterThan(o_custkey,5)" in plan


def run_stream(df, name, mode):
    query = df.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
    query.awaitTermination()
    return df.sparkSession.table(name)


def staged(spark, tiny, tmp_path, parts=4):
    events = table(spark, tiny, "events").orderBy("ts", "event_id").collect()
    step = -(-len(events) // parts)
    folder = tmp_path / "events"
    for k in range(parts):
        spark.createDataFrame(events[k * step : (k + 1) * step], streaming.edges.EVENT_SCHEMA).coalesce(1).write.mode("append").parquet(str(folder))
    return streaming.event_source(spark, str(folder))


def test_windowed_degrees_equal_batch(spark, tiny, tmp_path):
    stream = streaming.degree_window(streaming.edge_stream(staged(spark, tiny, tmp_path), "365 days"), "1 hour")
    batch = streaming.degree_window(streaming.edge_stream(table(spark, tiny, "events")), "1 hour")
    assert rows(run_stream(stream, "degrees", "complete")) == rows(batch)


@pytest.mark.parametrize("frame", [{"slide": "30 minutes"}, {"gap": "20 minutes"}])
def test_other_windows_have_every_edge(spark, tiny, frame):
    out = streaming.degree_window(streaming.edge_stream(table(spark, tiny, "events")), "1 hour", **frame)
    total = out.agg(F.sum("degree").alias("n")).first().n
    assert total == table(spark, tiny, "events").count() * (2 if "slide" in frame else 1)


def test_late_rows_are_counted(spark, tmp_path):
    import datetime as dt

    folder = str(tmp_path / "late")
    day = dt.datetime(2024, 1, 2)

    def put(k, at):
        spark.createDataFrame([(k, at, 1, "a", 1.0, '{"k": 1}')], streaming.edges.EVENT_SCHEMA).coalesce(1).write.mode("append").parquet(folder)

    put(1, day)
    put(2, day + dt.timedelta(hours=5))
    put(3, day - dt.timedelta(days=1))
    stream = streaming.degree_window(streaming.edge_stream(streaming.event_source(spark, folder), "10 minutes"), "1 hour")
    query = stream.writeStream.format("memory").queryName("late").outputMode("append").option("checkpointLocation", str(tmp_path / "state")).trigger(availableNow=True).start()
    query.awaitTermination()
    assert streaming.dropped_rows(query) == 1


def test_transitions_across_batches(spark, tiny, tmp_path):
    got = run_stream(streaming.transitions(staged(spark, tiny, tmp_path)), "moves", "append")
    from wavefront.graphs import event_path

    assert {(r.src, r.dst) for r in got.collect()} == {(r.src, r.dst) for r in event_path(spark, tiny).collect()}


def test_stream_static_join(spark, tiny):
    edges = streaming.edge_stream(table(spark, tiny, "events"))
    out = streaming.enrich(edges, spark.createDataFrame([(0, "zero")], "vid long, name string"))
    assert out.where("src = 0 and name is null").count() == 0 and out.count() == edges.count()


def test_interval_join_of_streams_equals_batch(spark, tiny, tmp_path):
    stream = streaming.edge_stream(staged(spark, tiny, tmp_path), "1 hour")
    other = streaming.edge_stream(streaming.event_source(spark, str(tmp_path / "events")), "1 hour")
    batch = streaming.edge_stream(table(spark, tiny, "events"))
    want = rows(streaming.follow_ups(batch, batch.alias("later"), 86_400))
    assert want and rows(run_stream(streaming.follow_ups(stream, other, 86_400), "follow", "append")) == want


def test_interval_join_borders(spark):
    edges = spark.createDataFrame([(0, 1, 7), (10, 1, 8), (20, 1, 9), (21, 1, 9), (10, 2, 8), (None, 1, 5), (5, None, 5)], "s long, src long, dst long").select(F.timestamp_seconds("s").alias("ts"), "src", "dst")
    got = streaming.follow_ups(edges, edges, 10).select("src", F.unix_seconds("before_ts"), F.unix_seconds("after_ts"))
    assert rows(got) == [(1, 0, 10), (1, 10, 20), (1, 20, 21)]


def test_levels_after_new_edges(spark):
    g = make(spark, [(k, k + 1) for k in range(8)])
    added = Graph.from_edges(spark.createDataFrame([(0, 6, 1)], "src long, dst long, w long")).edges
    got = streaming.refresh_levels(g, bfs(g, 0).result, added)
    want = bfs(make(spark, [(k, k + 1) for k in range(8)] + [(0, 6)]), 0).result
    assert rows(got) == rows(want)
