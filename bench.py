"""Headline queries at ``$BENCH_SF_DIR`` on ``local[$BENCH_CPUS]``; prints one JSON line.

``value`` is the summed wall time of the headline queries.  ``measures`` holds what the paper
reports at its own scale: milliseconds and rounds of breadth-first search, milliseconds per
PageRank iteration, peak throughput, fused against multi-pass expansion, direction and
balance ablations, and lines of code.
"""

from __future__ import annotations

import json
import os
import sys
import time
from pathlib import Path

ROOT = Path(__file__).resolve().parent
sys.path.insert(0, str(ROOT))
os.environ["PYTHONPATH"] = f"{ROOT}:{os.environ.get('PYTHONPATH', '')}"

HEADLINE = ("bfs_push_buyer_seller", "bfs_push_supply", "bfs_push_rmat", "pr_pull_1_buyer_seller", "pr_pull_1_supply", "pr_pull_1_rmat", "pr_push_1_rmat", "sssp_supply", "color_coorder", "triangles_user_hop", "segment_reduce_supply", "graph_profile_buyer_seller", "bfs_push_geo", "bfs_push_part_grid", "sssp_part_grid")


def timed(action) -> float:
    began = time.perf_counter()
    action()
    return time.perf_counter() - began


def best(action, times: int = 2) -> float:
    """The shortest of some runs, so that neither side of a ratio pays for compiling code."""
    return min(timed(action) for _ in range(times))


def materialise(df) -> None:
    df.write.format("noop").mode("overwrite").save()


def main() -> None:
    from pyspark.sql import SparkSession

    sf_dir, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.ui.enabled", "false").config("spark.driver.memory", "8g")
        .config("spark.sql.session.timeZone", "UTC").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from wavefront import metrics
    from wavefront.algos.bfs import bfs
    from wavefront.algos.local import bfs_blocks
    from wavefront.algos.pagerank import pagerank
    from wavefront.baselines import multi_pass
    from wavefront.graphs import build
    from wavefront.operators import blocks, ops
    from wavefront.workloads import QUERIES
    from wavefront.workloads.graph_queries import start_of

    materialise(QUERIES["map_orders"](spark, sf_dir))  # warm-up
    queries = {key: round(timed(lambda k=key: materialise(QUERIES[k](spark, sf_dir))), 3) for key in HEADLINE}

    measures: dict[str, object] = {}
    for name in ("buyer_seller", "supply", "rmat", "geo", "part_grid"):
        g = build(name, spark, sf_dir).stored()
        start = start_of(g)
        if name in ("geo", "part_grid"):  # long diameters: whole searches by blocks, and what the frontiers of their levels hold
            run = bfs_blocks(g, start)
            ms = sum(r.wall_ms for r in run.rounds)
            series = metrics.level_profile(g, run.result).orderBy("round").collect()
            measures[f"bfs_blocks_{name}"] = {"ms": round(ms), "rounds": len(run.rounds), "levels": len(series), "mteps": round(metrics.mteps(sum(r.edges_touched for r in series), ms), 3), "largest_frontier": max(r.frontier_in for r in series)}
        else:
            for label, options in (("push", {}), ("auto", {"direction": "auto"}), ("idempotent", {"idempotent": True}), ("auto_idempotent", {"direction": "auto", "idempotent": True})):
                runs = sorted((bfs(g, start, measure=True, **options) for _ in range(3 if label == "push" else 1)), key=lambda r: sum(x.wall_ms for x in r.rounds))
                run = runs[len(runs) // 2]
                top, near = metrics.peak_profile(run.rounds)
                measures[f"bfs_{label}_{name}"] = {"ms": round(sum(r.wall_ms for r in run.rounds)), "rounds": len(run.rounds), "peak_mteps": round(top, 3), "rounds_near_peak": near, "mteps_by_round": [round(r.mteps, 4) for r in run.rounds]}
        for style in ("pull", "push"):
            measures[f"pagerank_ms_{style}_{name}"] = round(1000 * best(lambda s=style: materialise(pagerank(g, iters=1, style=s).result)))
        materialise(g.numbered), materialise(g.lists())  # layouts of the graph, as its edges are
        fused = best(lambda: materialise(blocks.balanced_expand(g.vertices, g.edges.select("src", "dst"), need_rank=True)))
        passes = best(lambda: materialise(multi_pass.expand(g, g.vertices)))
        reduce_fused = best(lambda: materialise(blocks.segment_reduce(g.vertices, g.edges, ops.F.col("w"))))
        reduce_apart = best(lambda: materialise(blocks.segment_reduce(g.vertices, g.edges, ops.F.col("w"), fused=False)))
        measures[f"speedup_fused_{name}"] = {"expand": round(passes / fused, 2), "reduce": round(reduce_apart / reduce_fused, 2)}
        measures[f"balance_ms_{name}"] = {s: round(1000 * timed(lambda w=s: materialise(ops.expand(g, g.vertices, emit="edge", balance=w)))) for s in ("edges", "vertices", "classes", "salt")}
    measures["geomean_speedup_expand"] = round(metrics.geomean_speedup([(1.0, measures[f"speedup_fused_{n}"]["expand"]) for n in ("buyer_seller", "supply", "rmat")]), 3)
    measures["code_lines"] = {p.stem: metrics.code_lines(p) for p in sorted((ROOT / "wavefront").glob("algos/*.py")) + sorted((ROOT / "wavefront").glob("operators/*.py")) if p.stem != "__init__"}
    print(json.dumps({"metric": "headline_seconds", "value": round(sum(queries.values()), 3), "unit": "sec", "queries": queries, "sf": sf_dir.rsplit("sf", 1)[-1], "measures": measures}))


if __name__ == "__main__":
    main()
