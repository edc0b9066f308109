"""Block fixpoints, colouring tails, full betweenness and stored lists against the plain rounds."""

import hashlib
import os
import random
from dataclasses import replace

import numpy as np
import pytest
from conftest import rows
from micro import CYCLE, DIAMOND, K33, PATH, TWO, make
from pyspark.sql import functions as F

from wavefront import metrics, storage
from wavefront.algos import local
from wavefront.algos.bfs import bfs
from wavefront.algos.centrality import betweenness, dependency_sums, in_arrays, packed_lists, unpacked
from wavefront.algos.independent import color, remaining_rounds
from wavefront.algos.sssp import sssp
from wavefront.baselines import recursive_sql
from wavefront.digest import md5_heads
from wavefront.graph import Graph
from wavefront.graphs import BUILDERS, build, rmat_edges
from wavefront.operators import ops
from wavefront.workloads import QUERIES


def some_graph(spark, n=60, m=110, directed=False, seed=1):
    rnd = random.Random(seed)
    return make(spark, [(rnd.randrange(n), rnd.randrange(n), rnd.randrange(1, 9)) for _ in range(m)] + [(0, 1, 1)], directed)


@pytest.mark.parametrize("directed", [False, True])
@pytest.mark.parametrize("most", [25, 1 << 20])
def test_blocks_agree_with_rounds(spark, directed, most):
    g = some_graph(spark, directed=directed)
    assert rows(local.bfs_blocks(g, 0, most).result) == rows(bfs(g, 0).result)
    run = local.sssp_blocks(g, 0, most)
    assert rows(run.result) == rows(sssp(g, 0).result)
    assert (len(run.rounds) == 1) == (most > 1000)


def test_blocks_on_micro_graphs(spark):
    for pairs in (PATH, CYCLE, K33, TWO):
        g = make(spark, pairs)
        assert rows(local.bfs_blocks(g, 0, 2).result) == rows(bfs(g, 0).result)
    assert rows(local.sssp_blocks(make(spark, DIAMOND), 0, 3).result) == rows(sssp(make(spark, DIAMOND), 0).result)
    sink = make(spark, [(0, 1), (1, 2), (5, 2)], directed=True)
    assert rows(local.bfs_blocks(sink, 2).result) == [(2, 0)] and rows(local.bfs_blocks(sink, 0, 1).result) == [(0, 0), (1, 1), (2, 2)]
    with pytest.raises(ValueError):
        local.bfs_blocks(sink, 77)
    with pytest.raises(ValueError):
        local.sssp_blocks(make(spark, [(0, 1, -1)]), 0)


def test_a_long_path_is_one_round(spark):
    g = make(spark, [(k, k + 1) for k in range(3000)])
    run = local.bfs_blocks(g, 0)
    assert len(run.rounds) == 1 and run.result.agg(F.max("level")).first()[0] == 3000
    assert metrics.diameter_at_least(g, 1500) == 3000
    split = local.bfs_blocks(g, 0, 1000)
    assert split.result.agg(F.sum("level")).first()[0] == 3000 * 3001 // 2 and len(split.rounds) <= 8


@pytest.mark.parametrize("options", [{}, {"two_sided": True}, {"rehash": False}])
def test_the_tail_colours_as_the_rounds_do(spark, options):
    g = some_graph(spark, 30, 60)
    assert rows(color(g, **options).result) == rows(color(g, tail_edges=0, **options).result)


def test_remaining_rounds_of_a_lone_vertex():
    none = np.zeros(0, np.int64)
    assert remaining_rounds(none, none, np.array([7, 3]), 5, True, False).tolist() == [5, 5]


@pytest.mark.parametrize("style", ["push", "pull"])
def test_full_betweenness_in_blocks_of_sources(spark, style):
    g = some_graph(spark, 25, 45)
    everyone = [r.vid for r in g.vertices.collect()]
    whole = {v: round(b, 9) for v, b in rows(betweenness(g, everyone, style).result)}
    assert {v: round(b, 9) for v, b in rows(betweenness(g, None, style, source_block=6).result)} == whole


@pytest.mark.parametrize("balance", ["vertices", "classes", "salt", "auto"])
@pytest.mark.parametrize("direction", ["out", "in"])
def test_balance_on_directed_graphs(spark, balance, direction):
    g = some_graph(spark, directed=True)
    some = g.vertices.where("vid < 20")
    assert rows(ops.expand(g, some, emit="edge", direction=direction, balance=balance).select("src", "dst", "w")) == rows(ops.expand(g, some, emit="edge", direction=direction).select("src", "dst", "w"))


def test_lists_are_written_once(spark):
    g = some_graph(spark)
    assert g.lists() is g.lists("in") and "Aggregate" not in g.lists()._jdf.queryExecution().executedPlan().toString()
    plan = ops.expand(g, g.vertices.limit(5), emit="edge", balance="vertices")._jdf.queryExecution().executedPlan().toString()
    assert "collect_list" not in plan


def test_pull_asks_only_the_edges_of_the_unvisited(spark):
    g = make(spark, PATH)
    levels = bfs(g, 0).result
    assert rows(ops.pull(g, levels.where("level > 1"), levels.where("level = 1"))) == [(2,)]
    star = Graph.from_edges(spark.createDataFrame([(0, k) for k in range(1, 9)], "src long, dst long"))
    assert rows(ops.pull(star, star.vertices.where("vid > 0"), star.vertices.where("vid = 0"))) == [(k,) for k in range(1, 9)]


def test_rounds_out_of_levels(spark):
    g = some_graph(spark)
    run = bfs(g, 0, measure=True)
    assert rows(metrics.level_profile(g, run.result)) == [(r.round, r.frontier_in, r.edges_touched, r.frontier_out) for r in run.rounds]


def test_many_small_blocks_take_few_rounds(spark):
    g = make(spark, [(k, k + 1) for k in range(3000)])
    run = local.bfs_blocks(g, 0, 10)
    assert run.result.agg(F.sum("level")).first()[0] == 3000 * 3001 // 2
    assert len(run.rounds) <= spark.sparkContext.defaultParallelism + 2
    assert rows(local.sssp_blocks(g, 1500, 10).result) == [(k, abs(k - 1500)) for k in range(3001)]


def test_places_keep_neighbours_in_one_part(spark):
    ids = list(range(1000))
    random.Random(3).shuffle(ids)
    g = replace(make(spark, list(zip(ids, ids[1:]))), places=spark.createDataFrame(list(zip(ids, range(1000))), "vid long, place long"))
    run = local.bfs_blocks(g, ids[0], 50)
    assert rows(run.result) == sorted((v, k) for k, v in enumerate(ids))
    assert len(run.rounds) <= spark.sparkContext.defaultParallelism + 2


def test_geo_names_an_order_of_its_vertices(spark, tiny):
    g = build("geo", spark, tiny)
    assert g.places.join(g.vertices, "vid").count() == g.vertices.count()
    raw = BUILDERS["geo"](spark, tiny)
    assert raw.where("src >= dst").isEmpty() and raw.count() * 2 == g.edges.count()


@pytest.mark.parametrize("style", ["push", "pull"])
@pytest.mark.parametrize("directed", [False, True])
def test_betweenness_in_arrays_as_by_rounds(spark, style, directed):
    g = some_graph(spark, 25, 45, directed)
    by_rounds = {v: round(b, 9) for v, b in rows(betweenness(g, None, style, array_edges=0).result)}
    assert {v: round(b, 9) for v, b in rows(betweenness(g, None, style).result)} == by_rounds


@pytest.mark.parametrize("style", ["push", "pull"])
def test_sweeps_of_done_blocks_leave_the_disk(spark, style):
    g = some_graph(spark, 25, 45).stored()
    already = len(storage._MADE)
    found = betweenness(g, None, style, source_block=6, array_edges=0).result
    made = [path.removeprefix("file:") for path in storage._MADE[already:]]
    sweeps = [path for path in made if os.path.basename(path).startswith(("bc-", "delta-"))]
    assert len(sweeps) > 4 and not any(os.path.exists(path) for path in sweeps)
    assert {v: round(b, 9) for v, b in rows(found)} == {v: round(b, 9) for v, b in rows(betweenness(g, None, style).result)}


@pytest.mark.parametrize("directed", [False, True])
def test_lists_are_read_in_pieces_and_never_shuffled(spark, directed):
    g = some_graph(spark, 25, 45, directed)
    n_edges = g.edges.count()
    names, first, goal = unpacked(packed_lists(g, n_edges, 7).toArrow(), directed)  # a piece ends inside lists
    assert sorted(zip(np.repeat(names, np.diff(first)).tolist(), names[goal].tolist())) == rows(g.edges.select("src", "dst"))
    sums = in_arrays(g, None, n_edges, "push", 7)
    plan = sums._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" in plan and "Exchange" not in plan
    whole = dict(rows(sums.groupBy("vid").agg(F.round(F.sum("part"), 9))))
    assert whole == {v: round(b, 9) for v, b in rows(betweenness(g, None, "pull", halve=False, array_edges=0).result) if b}


def test_a_search_ends_when_it_met_all(spark):
    edges = np.array([(a, b) for a, b in rows(some_graph(spark, 40, 70).edges.select("src", "dst"))])
    names, ends = np.unique(edges, return_inverse=True)
    owner, goal = ends.reshape(-1, 2).T
    first = np.searchsorted(owner, np.arange(len(names) + 1))
    everyone = np.arange(len(names))
    plain = dependency_sums(first, goal, everyone, "push")
    for style in ("push", "pull"):
        for chunk in (1, 5, 1000):
            assert np.allclose(dependency_sums(first, goal, everyone, style, mutual=True, chunk=chunk), plain, rtol=1e-12)


def test_a_recursion_beyond_the_row_limit(spark):
    limit = spark.conf.get(recursive_sql.ROW_LIMIT)
    spark.conf.set(recursive_sql.ROW_LIMIT, "100")
    try:
        g = make(spark, [(0, k) for k in range(1, 400)])
        assert recursive_sql.bfs(g, 0, 3).count() == 400
        assert spark.conf.get(recursive_sql.ROW_LIMIT) == "100"
    finally:
        spark.conf.set(recursive_sql.ROW_LIMIT, limit)


def test_bitmaps_are_words_that_hold_a_neighbour(spark):
    g = make(spark, [(0, 5), (1, 5), (0, 10**12), (1, 10**12), (0, 1), (0, 64), (1, 63)])
    found = ops.intersect(g, g.edges.where("src < dst"), method="bitmap")
    assert "bitmap_construct_agg" not in found._jdf.queryExecution().optimizedPlan().toString()
    assert rows(found) == rows(ops.intersect(g, g.edges.where("src < dst"), method="sort_merge"))


@pytest.mark.parametrize("key", ["published_speedups", "udtf_frontier_walk"])
def test_queries_read_a_given_table(spark, tiny, key):
    plan = QUERIES[key](spark, tiny)._jdf.queryExecution().optimizedPlan().toString()
    assert "parquet" in plan


def test_digests_of_many_numbers_at_once():
    numbers = np.array([0, 9, 10, 99, 123456789, 10**9, 2**32, 10**18, 2**63 - 1, -1, -10, -(2**63)])
    for prefix, suffix in (("c:0:", ""), ("c:1234567:", ""), ("rmat:", ":17"), ("", ""), ("é:", "x")):
        want = [int(hashlib.md5(f"{prefix}{v}{suffix}".encode()).hexdigest()[:8], 16) for v in numbers.tolist()]
        assert md5_heads(prefix, numbers, suffix).tolist() == want
    assert len(md5_heads("c:0:", numbers[:0])) == 0
    with pytest.raises(ValueError):
        md5_heads("x" * 50, numbers)


def test_rmat_draws_are_not_repeated_in_the_plan(spark):
    raw = rmat_edges(spark, 100_000, 10).where("src <> dst")
    plan = raw.select("src", "dst")._jdf.queryExecution().executedPlan().toString()
    assert plan.count("md5(") == 0 and plan.count("MapInArrow") == 1
    draw = lambda k, b: int(hashlib.md5(f"rmat:{k}:{b}".encode()).hexdigest()[:4], 16)
    want = [(sum((draw(k, b) >= 49807) << b for b in range(10)), sum((37356 <= draw(k, b) < 49807 or draw(k, b) >= 62259) << b for b in range(10))) for k in range(200)]
    assert rows(rmat_edges(spark, 200, 10).select("src", "dst")) == sorted(want)
    assert rmat_edges(spark, 100_000, 10).count() == 100_000 and rmat_edges(spark, 0, 10).count() == 0


def test_a_dense_colouring_ends_in_one_task(spark):
    n = 760
    some = spark.range(n).select(F.col("id").alias("src")).crossJoin(spark.range(n).select(F.col("id").alias("dst"))).where("src < dst")
    run = color(Graph.from_edges(some).stored())
    assert len(run.rounds) == 1 and run.rounds[0].edges_touched == n * (n - 1) > 1 << 19
    assert sorted(c for _, c in rows(run.result)) == list(range(n))


@pytest.mark.parametrize("two_sided", [False, True])
@pytest.mark.parametrize("rehash", [False, True])
@pytest.mark.parametrize("mirrored", [False, True])
def test_asked_neighbours_decide_as_all_of_them_do(two_sided, rehash, mirrored):
    rnd = random.Random(5)
    vid = [rnd.randrange(-(2**62), 2**62) for _ in range(20)] + list(range(150))
    pairs = {(a, b) for a, b in ((rnd.choice(vid), rnd.choice(vid)) for _ in range(2500)) if a < b or (a > b and not mirrored)}
    beside = {v: set() for v in vid}
    for a, b in pairs:
        beside[a].add(b)
        if mirrored:
            beside[b].add(a)
    want, r = {}, 3
    while len(want) < len(vid):
        key = {v: (int(hashlib.md5(f"c:{r if rehash else 0}:{v}".encode()).hexdigest()[:8], 16), v) for v in vid if v not in want}
        rivals = {v: [key[u] for u in beside[v] if u in key] for v in key}
        top = {v for v in key if all(key[v] > k for k in rivals[v])}
        low = {v for v in key if two_sided and v not in top and all(key[v] < k for k in rivals[v])}
        want |= {v: 2 * r if two_sided else r for v in top} | {v: 2 * r + 1 for v in low}
        r += 1
    src, dst = np.array(sorted(pairs)).T
    got = remaining_rounds(src, dst, np.array(vid), 3, rehash, two_sided, mirrored)
    assert dict(zip(vid, got.tolist())) == want
