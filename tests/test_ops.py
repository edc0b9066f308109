import pytest
from conftest import rows
from micro import CYCLE, K4, MESSY, STAR, make
from pyspark.sql import functions as F

from wavefront.graph import Graph, GraphSchemaError
from wavefront.operators import frontier, ops


def ids(spark, *values):
    return frontier.of_vertices(spark, list(values))


def test_normalisation(spark):
    assert rows(make(spark, MESSY).edges) == [(0, 1, 3), (1, 0, 3), (1, 2, 2), (2, 1, 2)]
    with pytest.raises(GraphSchemaError):
        Graph.from_edges(spark.createDataFrame([("a", 1)], "src string, dst long"))


def test_expand_variants(spark):
    g = make(spark, STAR)
    assert rows(ops.expand(g, ids(spark, 0))) == [(k,) for k in range(1, 7)]
    assert ops.expand(g, ids(spark, 1, 2), dedup=False).count() == 2
    assert rows(ops.expand(g, ids(spark, 1, 2))) == [(0,)]
    assert ops.expand(g, ids(spark)).count() == 0
    assert rows(ops.expand(g, ids(spark, 0), cond=F.col("dst") > 4, apply={"x": F.col("dst") * 2}, emit=None)) == [(5, 10), (6, 12)]
    assert rows(ops.expand(g, g.edges.where("src = 1").select("src", "dst"))) == [(k,) for k in range(1, 7)]
    with pytest.raises(ValueError):
        ops.expand(g, emit="nothing")
    with pytest.raises(ValueError):
        ops.expand(g, emit=None)


@pytest.mark.parametrize("strategy", ["edges", "vertices", "classes", "salt", "auto"])
def test_balance_strategies_agree(spark, strategy):
    g = make(spark, [(0, k) for k in range(1, 400)] + [(k, k + 1) for k in range(1, 30)])
    f = ids(spark, 0, 5, 17)
    assert rows(ops.expand(g, f, emit="edge", balance=strategy).select("src", "dst", "w")) == rows(g.edges.where("src in (0, 5, 17)"))


@pytest.mark.parametrize("early_exit", ["semi", "array", "none"])
def test_pull_equals_push(spark, early_exit):
    g = make(spark, CYCLE + [(0, 7), (7, 8)])
    f, unvisited = ids(spark, 0), ids(spark, 1, 2, 3, 4, 7, 8)
    found, left = ops.pull_step(g, unvisited, f, early_exit)
    assert rows(found) == [(1,), (4,), (7,)] and rows(left) == [(2,), (3,), (8,)]


@pytest.mark.parametrize("how", ["exact", "heuristic", "global", "none"])
def test_select_keeps_every_vertex(spark, how):
    f = spark.range(0, 5000).select((F.col("id") % 37).alias("vid"))
    out = ops.select(f, F.col("vid") > 3, dedup=how, slots=8)
    assert rows(out.distinct()) == [(k,) for k in range(4, 37)]
    assert out.count() >= 33 and (how != "exact" or out.count() == 33)


def test_heuristic_culling_removes_neighbouring_repeats(spark):
    f = spark.range(0, 10_000, numPartitions=1).select((F.col("id") % 10).alias("vid"))
    assert ops.cull(f, 1 << 12).count() == 10


def test_gather(spark):
    g = make(spark, [(0, 1, 5), (0, 2, 7), (3, 0, 1)], directed=True)
    assert rows(ops.gather(g, ids(spark, 0, 1), F.col("w"), "sum", 0)) == [(0, 12), (1, 0)]
    assert rows(ops.gather(g, ops.ALL, F.col("w"), "sum", 0, direction="in")) == [(0, 1), (1, 5), (2, 7), (3, 0)]
    state = spark.createDataFrame([(1, 10), (2, 20)], "vid long, x long")
    assert rows(ops.gather(g, ids(spark, 0), F.col("x"), "max", state=state, fused=False)) == [(0, 20)]
    assert rows(ops.gather(g, ids(spark, 0), F.col("w"), emit="neighbors")) == [(0, 1), (0, 2)]


@pytest.mark.parametrize("method", ["sort_merge", "array", "bitmap"])
def test_intersection(spark, method):
    g = make(spark, K4 + [(0, 9)])
    assert rows(ops.intersect(g, g.edges.where("src < dst"), method=method)) == [(0, 1, 2), (0, 2, 2), (0, 3, 2), (0, 9, 0), (1, 2, 2), (1, 3, 2), (2, 3, 2)]


def test_bitmap_beyond_one_bucket(spark):
    g = make(spark, [(0, 40_000), (1, 40_000), (0, 32_768), (1, 32_768), (0, 32_767)])
    assert rows(ops.intersect(g, spark.createDataFrame([(0, 1)], "left_vid long, right_vid long"), method="bitmap")) == [(0, 1, 2)]


def test_plans_have_the_intended_operators(spark):
    g = make(spark, K4)
    assert "Join" not in ops.expand(g)._jdf.queryExecution().executedPlan().toString()
    pulled = ops.pull(g, ids(spark, 1), ids(spark, 0))._jdf.queryExecution().executedPlan().toString()
    assert "LeftSemi" in pulled and "Python" not in pulled


def test_priority_split(spark):
    f = spark.createDataFrame([(1, 5), (2, 9)], "vid long, d long")
    marked = frontier.split_priority(f, F.col("d"), 6)
    assert rows(frontier.near(marked)) == [(1, 5)] and rows(frontier.far(marked)) == [(2, 9)]


def test_edge_numbers(spark):
    assert rows(make(spark, [(0, 1), (1, 2)]).with_eid().select("src", "dst", "eid")) == [(0, 1, 1), (1, 0, 2), (1, 2, 3), (2, 1, 4)]


def test_visited_vertices_do_not_meet_every_edge(spark):
    g = make(spark, K4)
    plan = ops.unseen(ops.expand(g, ids(spark, 0)), ids(spark, 0, 1))
    text = plan._jdf.queryExecution().executedPlan().toString()
    assert "LeftAnti" not in text and "LeftOuter" in text and rows(plan) == [(2,), (3,)]
