"""Registered queries return the whole result, held against brute force."""

from collections import defaultdict

import pytest
from conftest import rows
from micro import K4, make

from wavefront import metrics
from wavefront.algos.independent import color
from wavefront.algos.pagerank import SCALE
from wavefront.graphs import build
from wavefront.workloads import QUERIES


def test_converged_ranks_keep_their_order(spark, tiny):
    links = defaultdict(list)
    for r in build("user_hop", spark, tiny).edges.collect():
        links[r.src].append(r.dst)
    n = len(links)
    rank = {v: 1 / n for v in links}
    for _ in range(200):
        new = {v: 0.15 / n for v in links}
        for v, out in links.items():
            for u in out:
                new[u] += 0.85 * rank[v] / len(out)
        rank = new
    got = {r.vid: r.rank_fx / SCALE for r in QUERIES["pr_converged_user_hop"](spark, tiny).collect()}
    assert got.keys() == rank.keys() and sum(abs(got[v] - rank[v]) for v in rank) < 6e-4


def test_uncoloured_ends_are_violations(spark):
    g = make(spark, K4)
    assert rows(metrics.color_violations(g, color(g, max_rounds=1).result)) == [(6,)]
    assert rows(metrics.color_violations(g, color(g).result.where("vid > 0"))) == [(3,)]


@pytest.mark.parametrize("key", ["color_two_sided_violations_geo", "color_fixed_hash_violations_geo"])
def test_violations_are_counted_on_full_colourings(spark, tiny, key, monkeypatch):
    seen = []
    count = metrics.color_violations
    monkeypatch.setattr(metrics, "color_violations", lambda g, colors: seen.append(colors.where("color < 0").count()) or count(g, colors))
    assert rows(QUERIES[key](spark, tiny)) == [(0,)] and seen == [0]
