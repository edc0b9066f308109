import heapq
import itertools
from collections import defaultdict, deque

import pytest
from conftest import rows
from micro import CYCLE, DIAMOND, K4, K33, PATH, STAR, TWO, make
from pyspark.sql import functions as F

from wavefront import metrics
from wavefront.algos.bfs import bfs
from wavefront.algos.centrality import betweenness
from wavefront.algos.independent import color, mis
from wavefront.algos.labels import components, label_prop
from wavefront.algos.pagerank import SCALE, pagerank
from wavefront.algos.sssp import sssp
from wavefront.algos.triangles import triangles
from wavefront.graphs import build
from wavefront.plans import planner
from wavefront.plans.loop import rounds_frame


@pytest.fixture(scope="module")
def rmat(spark, tiny):
    return build("rmat", spark, tiny).stored()


@pytest.fixture(scope="module")
def links(rmat):
    out = defaultdict(list)
    for r in rmat.edges.collect():
        out[r.src].append((r.dst, r.w))
    return out


def levels_by_hand(links, sources):
    level, queue = {s: 0 for s in sources}, deque(sources)
    while queue:
        v = queue.popleft()
        for u, _ in links[v]:
            if u not in level:
                level[u] = level[v] + 1
                queue.append(u)
    return level


@pytest.mark.parametrize("options", [{}, {"direction": "pull"}, {"direction": "auto"}, {"idempotent": True}, {"idempotent": True, "culling": "global"}, {"balance": "vertices"}, {"balance": "classes"}, {"direction": "pull", "early_exit": "array"}])
def test_bfs_variants(rmat, links, options):
    run = bfs(rmat, rmat.largest_hub(), **options)
    assert dict(rows(run.result.select("vid", "level"))) == levels_by_hand(links, [rmat.largest_hub()]) and run.converged


def test_bfs_edges(spark):
    g = make(spark, TWO)
    run = bfs(g, 0, measure=True)
    assert rows(run.result) == [(0, 0), (1, 1), (2, 2)]
    assert [(r.frontier_in, r.edges_touched, r.frontier_out) for r in run.rounds] == [(1, 1, 1), (1, 2, 1), (1, 1, 0)]
    assert rows(bfs(g, 0, include_unreached=True).result.na.fill(-1)) == [(0, 0), (1, 1), (2, 2), (10, -1), (11, -1)]
    assert rows(bfs(g, [0, 10]).result) == [(0, 0), (1, 1), (2, 2), (10, 0), (11, 1)]
    assert rows(bfs(make(spark, CYCLE), 0, with_pred=True).result.na.fill(-1)) == [(0, 0, -1), (1, 1, 0), (2, 2, 1), (3, 2, 4), (4, 1, 0)]
    capped = bfs(make(spark, PATH), 0, max_rounds=2)
    assert not capped.converged and rows(capped.result) == [(0, 0), (1, 1), (2, 2)]
    assert rounds_frame(spark, run.rounds).count() == 3
    with pytest.raises(ValueError):
        bfs(g, 99)


@pytest.mark.parametrize("direction", ["push", "auto"])
def test_planned_bfs(rmat, links, direction):
    plan = planner.bfs_plan(rmat.largest_hub(), direction, idempotent=direction == "push", balance="by-degree" if direction == "push" else "edges")
    assert dict(rows(plan.run(rmat).result.select("vid", "level"))) == levels_by_hand(links, [rmat.largest_hub()])


def test_rewrites(spark):
    g = make(spark, K4)
    Step, Plan = planner.Step, planner.FrontierPlan
    done = planner.rewrite(Plan("x", None, (Step("expand", {"dedup": True}), Step("apply", {"functions": {"y": planner.F.col("vid")}}), Step("select")), idempotent=True), g)
    assert set(done.applied) == {"R1", "R6"} or set(done.applied) == {"R1", "R3", "R6"}
    assert planner.rewrite(Plan("x", (0,), (Step("expand", {"apply": {"y": planner.F.lit(1)}}),), keep_output=False), g).steps[-1].get("emit", "dst") is None


@pytest.mark.parametrize("delta", [None, 1, 8, float("inf")])
def test_sssp(rmat, links, delta):
    start = rmat.largest_hub()
    dist, heap = {}, [(0, start)]
    while heap:
        d, v = heapq.heappop(heap)
        if v not in dist:
            dist[v] = d
            for u, w in links[v]:
                heapq.heappush(heap, (d + w, u))
    assert dict(rows(sssp(rmat, start, delta=delta).result)) == dist


def test_sssp_cases(spark):
    assert rows(sssp(make(spark, DIAMOND), 0, with_pred=True).result.na.fill(-1)) == [(0, 0, -1), (1, 1, 0), (2, 1, 0), (3, 3, 1)]
    assert rows(sssp(make(spark, [(0, 1, 0), (1, 2, 0)]), 0).result) == [(0, 0), (1, 0), (2, 0)]
    with pytest.raises(ValueError):
        sssp(make(spark, DIAMOND), 0, delta=0)
    with pytest.raises(ValueError):
        sssp(make(spark, DIAMOND), 77)
    negative = make(spark, [(0, 1, 4), (0, 2, 5), (2, 1, -3)], directed=True)
    with pytest.raises(ValueError):
        sssp(negative, 0)
    assert rows(sssp(negative, 0, allow_negative=True).result) == [(0, 0), (1, 2), (2, 5)]
    assert not sssp(make(spark, [(0, 1, 1), (1, 0, -2)], directed=True), 0, allow_negative=True).converged


def test_pagerank(rmat, links):
    n = len(links)
    rank = {v: 1 / n for v in links}
    for _ in range(6):
        new = {v: 0.15 / n for v in links}
        for v, out in links.items():
            for u, _ in out:
                new[u] += 0.85 * rank[v] / len(out)
        rank = new
    pull, push = (dict(rows(pagerank(rmat, iters=6, style=s).result)) for s in ("pull", "push"))
    assert all(abs(pull[v] - rank[v]) < 1e-12 and abs(push[v] - rank[v]) < 1e-12 for v in links)
    fixed = [rows(pagerank(rmat, iters=6, style=s, arithmetic="fixed").result) for s in ("pull", "push")]
    assert fixed[0] == fixed[1] and all(abs(r / SCALE - rank[v]) < 1e-8 for v, r in fixed[0])
    settled = pagerank(rmat, iters=60, tol=1e-6)
    assert settled.converged and metrics.rank_gap(settled.result, pagerank(rmat, iters=60).result) < 1e-5
    assert metrics.rank_gap(pagerank(rmat, iters=60, tol=1e-6, active_only=True).result, settled.result) < 1e-4


def test_dangling_mass(spark):
    g = make(spark, [(0, 1), (1, 2)], directed=True)
    assert abs(sum(r for _, r in rows(pagerank(g, iters=8, dangling="spread").result)) - 1) < 1e-9
    assert sum(r for _, r in rows(pagerank(g, iters=8).result)) < 1


@pytest.mark.parametrize("options", [{}, {"two_sided": True}, {"rehash": False}])
def test_coloring_is_proper(spark, rmat, options):
    run = color(rmat, **options)
    assert run.converged and rows(metrics.color_violations(rmat, run.result)) == [(0,)]
    assert run.result.count() == rmat.vertices.count()
    if not options:
        assert {c for _, c in rows(color(make(spark, K4)).result)} == {0, 1, 2, 3}


def test_capped_coloring_and_isolated_vertices(spark):
    g = make(spark, K4)
    assert sorted(c for _, c in rows(color(g, max_rounds=1).result)) == [-1, -1, -1, 0]
    alone = spark.createDataFrame([(k,) for k in (0, 1, 2, 3, 50)], "vid long")
    assert dict(rows(color(g, vertices=alone).result))[50] == 0 and dict(rows(mis(g, vertices=alone).result))[50]


def test_mis(spark, rmat):
    run = mis(rmat)
    assert run.converged and rows(metrics.mis_violations(rmat, run.result)) == [(0, 0)]
    assert sum(s for _, s in rows(mis(make(spark, STAR)).result)) in (1, 6)


def test_labels(spark, tiny):
    assert rows(components(make(spark, TWO)).result) == [(0, 0), (1, 0), (2, 0), (10, 10), (11, 10)]
    assert {c for _, c in rows(components(make(spark, [(k, k + 1) for k in range(60)])).result)} == {0}
    assert rows(label_prop(make(spark, [(0, 1, 5), (1, 2, 1)]), rounds=1).result) == [(0, 1), (1, 0), (2, 1)]


@pytest.mark.parametrize("style", ["push", "pull"])
def test_betweenness_by_brute_force(spark, style):
    pairs = CYCLE + [(0, 5), (5, 6), (2, 6)]
    g = make(spark, pairs)
    near = defaultdict(set)
    for a, b in pairs:
        near[a].add(b)
        near[b].add(a)

    def shortest(s, t):
        best, out, queue = None, [], deque([[s]])
        while queue:
            p = queue.popleft()
            if best is not None and len(p) > best:
                break
            if p[-1] == t:
                best = len(p)
                out.append(p)
            else:
                queue.extend(p + [u] for u in near[p[-1]] if u not in p)
        return out

    want = dict.fromkeys(near, 0.0)
    for s, t in itertools.combinations(near, 2):
        paths = shortest(s, t)
        for p in paths:
            for v in p[1:-1]:
                want[v] += 1 / len(paths)
    got = dict(rows(betweenness(g, sorted(near), style).result))
    assert all(abs(got[v] - want[v]) < 1e-9 for v in near)


def test_triangles(spark, rmat, links):
    near = {v: {u for u, _ in out} for v, out in links.items()}
    want = sum(len(near[a] & near[b]) for a in near for b in near[a] if a < b) // 3
    assert rows(triangles(rmat)) == [(want,)]
    assert rows(triangles(make(spark, K33))) == [(0,)] and rows(triangles(make(spark, K4), per_vertex=True)) == [(k, 3) for k in range(4)]


def test_measures(spark, tmp_path):
    assert rows(metrics.published_speedups(spark)) == [("bfs", "all", 0.524), ("bfs", "scale-free", 1.507), ("pagerank", "all", 0.971), ("pagerank", "scale-free", 1.558)]
    assert metrics.diameter_at_least(make(spark, PATH), 2) == 4
    run = bfs(make(spark, STAR), 0, measure=True)
    top, near = metrics.peak_profile(run.rounds)
    assert top > 0 and near >= 1 and metrics.geomean_speedup([(1, 2), (2, 1)]) == pytest.approx(1)
    assert metrics.imbalance(spark.range(0, 100, numPartitions=4)) == 1.0
    assert metrics.stage_counts(spark.range(9).groupBy((F.col("id") % 3).alias("k")).count())["exchanges"] == 1
    assert 0 < metrics.code_lines(metrics.__file__) < 400
    spark.range(100).repartition(3).write.parquet(str(tmp_path / "x"))
    assert metrics.layout_bytes(str(tmp_path / "x"), spark) > 0 and metrics.shuffled_bytes(spark)["shuffle_write"] > 0
