"""The paper's workloads on graphs built from the tables: profiles, traversals, rankings, colourings, ablations."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import metrics
from ..algos.bfs import bfs, bfs_unrolled, with_parents
from ..algos.centrality import betweenness
from ..algos.independent import color, mis
from ..algos.labels import components, label_prop
from ..algos.local import bfs_blocks, sssp_blocks
from ..algos.pagerank import SCALE, pagerank
from ..algos.sssp import sssp
from ..algos.triangles import triangles
from ..baselines import multi_pass, recursive_sql
from ..graph import Graph
from ..graphs import build, edges_sql
from ..operators import blocks, frontier, ops
from ..plans import planner
from ..storage import cut, table
from .catalog import add

STAND_INS = ("buyer_seller", "supply", "rmat", "geo", "part_grid")
HUB_START = {"rmat", "page_link"}
#: Graphs of long diameter: a round costs its fixed price whatever it holds, so searches there go by blocks, to the end.
LONG = {"geo", "part_grid", "event_path"}
#: Blocks this small force several of them (and messages between them) even on the test tables.
SMALL_BLOCK = 2000
LABEL_ROUNDS = 3


def start_of(g: Graph) -> int:
    return g.largest_hub() if g.name in HUB_START else g.smallest_vertex()


def start_sql(name: str) -> str:
    if name in HUB_START:
        return "SELECT src AS v FROM edges GROUP BY src ORDER BY count(*) DESC, src LIMIT 1"
    return "SELECT min(least(src, dst)) AS v FROM edges"


def on(name: str, make: Callable[[Graph], DataFrame]):
    return lambda spark, sf: make(build(name, spark, sf).stored())


def with_edges(name: str, *parts: str) -> str:
    *ctes, select = parts
    return "WITH RECURSIVE " + ",\n".join([edges_sql(name), *ctes]) + "\n" + select


def bfs_cte(name: str, sources: str | None = None) -> list[str]:
    return [
        f"starts AS ({sources or start_sql(name)})",
        f"""bfs(v, lvl) USING KEY (v) AS (SELECT v, 0 FROM starts UNION
SELECT e.dst, min(b.lvl) + 1 FROM bfs b JOIN edges e ON e.src = b.v LEFT JOIN recurring.bfs r ON r.v = e.dst WHERE r.v IS NULL GROUP BY e.dst)""",
    ]


LEVELS = "SELECT v AS vid, CAST(lvl AS INTEGER) AS level FROM bfs"


# --- W1: dataset table -----------------------------------------------------------------

for _g in (*STAND_INS, "event_path", "user_hop", "trade", "page_link", "coorder", "hier", "ship_chain", "dialog", "near_dup", "knn"):
    add(
        f"graph_profile_{_g}",
        on(_g, metrics.profile),
        with_edges(_g, "deg AS (SELECT src, count(*) AS d FROM edges GROUP BY src)", "SELECT count(*) AS n_vertices, CAST(sum(d) AS BIGINT) AS n_edges, max(d) AS max_degree, CAST(sum(d) * 1000 // count(*) AS BIGINT) AS mean_degree_milli FROM deg"),
    )
_SWEEP = [
    "deg AS (SELECT src, count(*) AS d FROM edges GROUP BY src)",
    "far AS (SELECT v FROM bfs ORDER BY lvl DESC, v LIMIT 1)",
    """back(v, lvl) USING KEY (v) AS (SELECT v, 0 FROM far UNION
SELECT e.dst, min(b.lvl) + 1 FROM back b JOIN edges e ON e.src = b.v LEFT JOIN recurring.back r ON r.v = e.dst WHERE r.v IS NULL GROUP BY e.dst)""",
    """SELECT count(*) AS n_vertices, CAST(sum(d) AS BIGINT) AS n_edges, max(d) AS max_degree, (SELECT max(lvl) FROM back) AS diameter,
  CASE WHEN max(d) * 1000 > 8 * CAST(sum(d) * 1000 // count(*) AS BIGINT) THEN 'scale-free' ELSE 'mesh' END AS kind FROM deg""",
]
for _g in STAND_INS:
    add(f"graph_table_{_g}", on(_g, lambda g: metrics.dataset_row(g, start_of(g))), with_edges(_g, *bfs_cte(_g), *_SWEEP))
    add(
        f"degree_hist_{_g}",
        on(_g, metrics.degree_histogram),
        with_edges(_g, "deg AS (SELECT src, count(*) AS d FROM edges GROUP BY src)", "SELECT CAST(floor(log2(d) + 1e-9) AS INTEGER) AS log2_bin, count(*) AS n_vertices FROM deg GROUP BY 1"),
    )


# --- W2, W8, W9: breadth-first search and its variants ------------------------------------


def _levels(g: Graph, **options) -> DataFrame:
    run = bfs_blocks(g, start_of(g)) if g.name in LONG and not options else bfs(g, start_of(g), **options)
    return run.result.select("vid", F.col("level").cast("int").alias("level"))


def _bfs(name: str, **options):
    return on(name, lambda g: _levels(g, **options))


for _g in (*STAND_INS, "event_path"):
    add(f"bfs_push_{_g}", _bfs(_g), with_edges(_g, *bfs_cte(_g), LEVELS))
for _g in ("geo", "part_grid", "event_path", "rmat"):
    add(f"bfs_blocks_{_g}", on(_g, lambda g: bfs_blocks(g, start_of(g), SMALL_BLOCK).result), with_edges(_g, *bfs_cte(_g), LEVELS))
for _g in ("buyer_seller", "rmat", "supply"):
    add(f"bfs_pull_{_g}", _bfs(_g, direction="pull"), with_edges(_g, *bfs_cte(_g), LEVELS))
    add(f"bfs_auto_{_g}", _bfs(_g, direction="auto"), with_edges(_g, *bfs_cte(_g), LEVELS))
for _exit in ("array", "none"):
    add(f"bfs_pull_{_exit}_coorder", _bfs("coorder", direction="pull", early_exit=_exit), with_edges("coorder", *bfs_cte("coorder"), LEVELS))
for _g in ("buyer_seller", "user_hop"):
    add(f"bfs_idem_{_g}", _bfs(_g, idempotent=True), with_edges(_g, *bfs_cte(_g), LEVELS))
add("bfs_idem_global_user_hop", _bfs("user_hop", idempotent=True, culling="global"), with_edges("user_hop", *bfs_cte("user_hop"), LEVELS))
add("bfs_push_planned_supply", on("supply", lambda g: planner.bfs_plan(start_of(g)).run(g).result.select("vid", F.col("level").cast("int").alias("level"))), with_edges("supply", *bfs_cte("supply"), LEVELS))

add("bfs_unrolled_user_hop", on("user_hop", lambda g: bfs_unrolled(g, start_of(g), 3).result), with_edges("user_hop", *bfs_cte("user_hop"), LEVELS))

for _g in ("supply", "rmat", "part_grid"):
    add(
        f"bfs_tree_{_g}",
        on(_g, lambda g: with_parents(g, cut(_levels(g), "levels")[0]).select("vid", "level", F.coalesce("pred", F.lit(-1).cast("long")).alias("pred"))),
        with_edges(_g, *bfs_cte(_g), "SELECT b.v AS vid, CAST(b.lvl AS INTEGER) AS level, coalesce(min(p.v), -1) AS pred FROM bfs b LEFT JOIN (SELECT e.dst, q.v, q.lvl FROM edges e JOIN bfs q ON q.v = e.src) p ON p.dst = b.v AND p.lvl = b.lvl - 1 GROUP BY b.v, b.lvl"),
    )
add(
    "bfs_multi_supply",
    on("supply", lambda g: bfs(g, [0, 1, 2]).result.select("vid", F.col("level").cast("int").alias("level"))),
    with_edges("supply", *bfs_cte("supply", "SELECT * FROM (VALUES (0::BIGINT), (1), (2)) t(v)"), LEVELS),
)
add(
    "bfs_all_vertices_page_link",
    on("page_link", lambda g: bfs(g, start_of(g), include_unreached=True).result.select("vid", F.coalesce(F.col("level").cast("int"), F.lit(-1)).alias("level"))),
    with_edges("page_link", *bfs_cte("page_link"), "SELECT v.src AS vid, CAST(coalesce(b.lvl, -1) AS INTEGER) AS level FROM (SELECT DISTINCT src FROM edges) v LEFT JOIN bfs b ON b.v = v.src"),
)

_ROUNDS_SQL = """SELECT CAST(lvl AS INTEGER) AS round, count(*) AS frontier_in, CAST(sum(d) AS BIGINT) AS edges_touched,
  coalesce(lead(count(*)) OVER (ORDER BY lvl), 0) AS frontier_out FROM bfs JOIN (SELECT src, count(*) AS d FROM edges GROUP BY src) ON src = v GROUP BY lvl"""


def _rounds(name: str):
    def query(spark: SparkSession, sf: str) -> DataFrame:
        g = build(name, spark, sf).stored()
        if name in LONG:
            return metrics.level_profile(g, _levels(g))
        run = bfs(g, start_of(g), measure=True)
        rows = [(r.round, r.frontier_in, r.edges_touched, r.frontier_out) for r in run.rounds]
        return spark.createDataFrame(rows, "round int, frontier_in long, edges_touched long, frontier_out long")

    return query


for _g in ("buyer_seller", "rmat", "geo", "part_grid", "event_path"):
    add(f"bfs_rounds_{_g}", _rounds(_g), with_edges(_g, *bfs_cte(_g), _ROUNDS_SQL))

for _g in ("buyer_seller", "rmat", "user_hop"):
    add(
        f"pull_prep_{_g}",
        on(_g, lambda g: metrics.pull_preparation(g, bfs(g, start_of(g)).result)),
        with_edges(_g, *bfs_cte(_g), "SELECT CAST(lvl AS INTEGER) AS round, count(*) AS bits_set, CAST((SELECT count(DISTINCT src) FROM edges) - sum(count(*)) OVER (ORDER BY lvl) AS BIGINT) AS unvisited FROM bfs GROUP BY lvl"),
    )
    add(
        f"idem_frontier_{_g}",
        on(_g, lambda g: metrics.repeat_sizes(g, bfs(g, start_of(g)).result)),
        with_edges(_g, *bfs_cte(_g), "SELECT CAST(a.lvl AS INTEGER) AS round, count(*) AS with_repeats, count(DISTINCT b.v) AS culled FROM bfs a JOIN edges e ON e.src = a.v JOIN bfs b ON b.v = e.dst AND b.lvl = a.lvl + 1 GROUP BY a.lvl"),
    )


# --- W6, W10: shortest paths ----------------------------------------------------------------


def sssp_cte(name: str) -> list[str]:
    return [
        f"starts AS ({start_sql(name)})",
        """paths(v, d) USING KEY (v) AS (SELECT v, 0::BIGINT FROM starts UNION
SELECT e.dst, min(s.d + e.w) FROM paths s JOIN edges e ON e.src = s.v LEFT JOIN recurring.paths r ON r.v = e.dst WHERE r.v IS NULL OR r.d > s.d + e.w GROUP BY e.dst)""",
    ]


_DIST = "SELECT v AS vid, d AS dist FROM paths"
for _g in ("supply", "rmat", "buyer_seller", "trade"):
    add(f"sssp_{_g}", on(_g, lambda g: sssp(g, start_of(g)).result), with_edges(_g, *sssp_cte(_g), _DIST))
for _g in ("geo", "part_grid"):
    add(f"sssp_{_g}", on(_g, lambda g: sssp_blocks(g, start_of(g)).result), with_edges(_g, *sssp_cte(_g), _DIST))
    add(f"sssp_blocks_{_g}", on(_g, lambda g: sssp_blocks(g, start_of(g), SMALL_BLOCK).result), with_edges(_g, *sssp_cte(_g), _DIST))
for _g, _d in (("supply", 8), ("coorder", 1)):
    add(f"sssp_delta_{_g}", on(_g, lambda g, d=_d: sssp(g, start_of(g), delta=d).result), with_edges(_g, *sssp_cte(_g), _DIST))
add(
    "sssp_pred_supply",
    on("supply", lambda g: sssp(g, start_of(g), with_pred=True).result.select("vid", "dist", F.coalesce("pred", F.lit(-1).cast("long")).alias("pred"))),
    with_edges("supply", *sssp_cte("supply"), "SELECT p.v AS vid, p.d AS dist, coalesce(min(q.v), -1) AS pred FROM paths p LEFT JOIN (SELECT e.dst, e.w, s.v, s.d FROM edges e JOIN paths s ON s.v = e.src) q ON q.dst = p.v AND q.d + q.w = p.d AND p.v <> (SELECT v FROM starts) GROUP BY p.v, p.d"),
)
add(
    "near_far_split_supply",
    on("supply", lambda g: frontier.split_priority(sssp(g, start_of(g)).result, F.col("dist"), 3).select("vid", "is_near")),
    with_edges("supply", *sssp_cte("supply"), "SELECT v AS vid, d < 3 AS is_near FROM paths"),
)
add(
    "near_far_split_part_grid",
    on("part_grid", lambda g: frontier.split_priority(sssp_blocks(g, start_of(g)).result, F.col("dist"), 100).select("vid", "is_near")),
    with_edges("part_grid", *sssp_cte("part_grid"), "SELECT v AS vid, d < 100 AS is_near FROM paths"),
)


# --- W3: rankings -------------------------------------------------------------------------------


def pr_sql(name: str, iters: int) -> str:
    return with_edges(
        name,
        "deg AS MATERIALIZED (SELECT src AS v, count(*) AS d FROM edges GROUP BY src)",
        "size AS (SELECT count(*) AS n FROM deg)",
        f"""pr(it, v, rank) AS (SELECT 0, v, CAST(1000000000000 // n AS BIGINT) FROM deg, size UNION ALL
SELECT p.it + 1, e.dst, CAST((1000000000000 * 15 // 100) // any_value(n) + sum((p.rank * 85) // (100 * d)) AS BIGINT)
FROM pr p JOIN deg ON deg.v = p.v JOIN edges e ON e.src = p.v, size WHERE p.it < {iters} GROUP BY p.it, e.dst)""",
        f"SELECT v AS vid, rank AS rank_fx FROM pr WHERE it = {iters}",
    )


def _pr(style: str, iters: int):
    return lambda g: pagerank(g, iters=iters, style=style, arithmetic="fixed").result.withColumnRenamed("rank", "rank_fx")


for _g in STAND_INS:
    for _s in ("pull", "push"):
        add(f"pr_{_s}_1_{_g}", on(_g, _pr(_s, 1)), pr_sql(_g, 1))
    add(f"pr_pull_5_{_g}", on(_g, _pr("pull", 5)), pr_sql(_g, 5))
add("pr_push_5_rmat", on("rmat", _pr("push", 5)), pr_sql("rmat", 5))
add("pr_converged_user_hop", on("user_hop", lambda g: pagerank(g, iters=30, tol=1e-4, active_only=True).result.select("vid", F.round(F.col("rank") * SCALE).cast("long").alias("rank_fx"))))
add("pr_spread_event_path", on("event_path_directed", lambda g: pagerank(g, iters=3, arithmetic="fixed", dangling="spread").result.withColumnRenamed("rank", "rank_fx")), with_edges(
    "event_path_directed",
    "ends AS MATERIALIZED (SELECT src AS v FROM edges UNION SELECT dst FROM edges)",
    "deg AS MATERIALIZED (SELECT ends.v, count(e.src) AS d FROM ends LEFT JOIN edges e ON e.src = ends.v GROUP BY ends.v)",
    "size AS (SELECT count(*) AS n FROM ends)",
    *[
        f"""pr{k} AS MATERIALIZED (SELECT deg.v, deg.d, CAST((1000000000000 * 15 // 100) // (SELECT n FROM size)
  + (CAST((SELECT coalesce(sum(rank), 0) FROM pr{k - 1} WHERE d = 0) AS BIGINT) * 85 // 100) // (SELECT n FROM size) + coalesce(sum((p.rank * 85) // (100 * p.d)), 0) AS BIGINT) AS rank
FROM deg LEFT JOIN edges e ON e.dst = deg.v LEFT JOIN pr{k - 1} p ON p.v = e.src GROUP BY deg.v, deg.d)"""
        if k
        else "pr0 AS MATERIALIZED (SELECT v, d, CAST(1000000000000 // (SELECT n FROM size) AS BIGINT) AS rank FROM deg)"
        for k in range(4)
    ],
    "SELECT v AS vid, rank AS rank_fx FROM pr3",
))


# --- W7, W14: colouring, independent sets, labels, centrality -------------------------------------

_HASH = "CAST('0x' || substr(md5('{tag}:' || s.r || ':' || {v}), 1, 8) AS BIGINT)"


def color_cte(rehash: bool = True, two_sided: bool = False) -> str:
    """Rounds until nobody is uncoloured."""
    own, other = _HASH.format(tag="c", v="s.v"), _HASH.replace("s.r", "t.r").format(tag="c", v="t.v")
    if not rehash:
        own, other = own.replace("s.r", "0"), other.replace("t.r", "0")
    wins = f"WHEN s.c IS NULL AND (m.top IS NULL OR row({own}, s.v) > m.top) THEN {'2 * s.r' if two_sided else 's.r'}"
    loses = f" WHEN s.c IS NULL AND row({own}, s.v) < m.low THEN 2 * s.r + 1" if two_sided else ""
    return f"""rounds(r, v, c) AS (SELECT 0, src, NULL::INTEGER FROM (SELECT DISTINCT src FROM edges) UNION ALL
SELECT s.r + 1, s.v, CASE {wins}{loses} ELSE s.c END
FROM rounds s LEFT JOIN (SELECT e.src, max(row({other}, t.v)) AS top, min(row({other}, t.v)) AS low FROM edges e JOIN rounds t ON t.v = e.dst AND t.c IS NULL GROUP BY e.src) m ON m.src = s.v
WHERE (SELECT count(*) FROM rounds u WHERE u.c IS NULL) > 0)"""


_COLORED = "SELECT v AS vid, c AS color FROM rounds WHERE r = (SELECT max(r) FROM rounds)"
for _g in ("user_hop", "coorder", "rmat"):
    add(f"color_{_g}", on(_g, lambda g: color(g).result), with_edges(_g, color_cte(), _COLORED))
add("color_geo", on("geo", lambda g: color(g, tail_edges=0).result), with_edges("geo", color_cte(), _COLORED))
add("color_two_sided_geo", on("geo", lambda g: color(g, two_sided=True).result), with_edges("geo", color_cte(two_sided=True), _COLORED))
add("color_fixed_hash_geo", on("geo", lambda g: color(g, rehash=False).result), with_edges("geo", color_cte(rehash=False), _COLORED))
add("color_stats_coorder", on("coorder", lambda g: metrics.color_stats(color(g).result)), with_edges("coorder", color_cte(), f"SELECT color, count(*) AS n FROM ({_COLORED}) GROUP BY color"))
add("color_violations_coorder", on("coorder", lambda g: metrics.color_violations(g, color(g).result)), "SELECT 0::BIGINT AS n_violations")
add("color_two_sided_violations_geo", on("geo", lambda g: metrics.color_violations(g, color(g, two_sided=True).result)), "SELECT 0::BIGINT AS n_violations")
add("color_fixed_hash_violations_geo", on("geo", lambda g: metrics.color_violations(g, color(g, rehash=False).result)), "SELECT 0::BIGINT AS n_violations")


def mis_cte() -> str:
    own, other = _HASH.format(tag="m", v="s.v"), _HASH.replace("s.r", "t.r").format(tag="m", v="t.v")
    own2 = own.replace("s.", "x.")
    return f"""rounds(r, v, c) AS (SELECT 0, src, NULL::BOOLEAN FROM (SELECT DISTINCT src FROM edges) UNION ALL
SELECT s.r + 1, s.v, CASE WHEN s.c IS NOT NULL THEN s.c WHEN m.top IS NULL OR row({own}, s.v) > m.top THEN true WHEN n.src IS NOT NULL THEN false END
FROM rounds s LEFT JOIN (SELECT e.src, max(row({other}, t.v)) AS top FROM edges e JOIN rounds t ON t.v = e.dst AND t.c IS NULL GROUP BY e.src) m ON m.src = s.v
LEFT JOIN (SELECT DISTINCT e.src FROM edges e JOIN rounds x ON x.v = e.dst AND x.c IS NULL LEFT JOIN (SELECT e.src, max(row({other}, t.v)) AS top FROM edges e JOIN rounds t ON t.v = e.dst AND t.c IS NULL GROUP BY e.src) y ON y.src = x.v
  WHERE y.top IS NULL OR row({own2}, x.v) > y.top) n ON n.src = s.v WHERE (SELECT count(*) FROM rounds u WHERE u.c IS NULL) > 0)"""


for _g in ("near_dup", "coorder"):
    add(f"mis_{_g}", on(_g, lambda g: mis(g).result), with_edges(_g, mis_cte(), "SELECT v AS vid, c AS in_set FROM rounds WHERE r = (SELECT max(r) FROM rounds)"))
add("mis_violations_near_dup", on("near_dup", lambda g: metrics.mis_violations(g, mis(g).result)), "SELECT 0::BIGINT AS inside_edges, 0::BIGINT AS uncovered")

for _g in ("coorder", "user_hop", "near_dup", "knn"):
    add(
        f"label_prop_{_g}",
        on(_g, lambda g: label_prop(g, rounds=LABEL_ROUNDS).result),
        with_edges(
            _g,
            f"""lp(r, v, label) AS (SELECT 0, src, src FROM (SELECT DISTINCT src FROM edges) UNION ALL
SELECT h.r + 1, h.src, arg_max(h.label, row(h.weight, -h.label)) FROM (SELECT l.r, e.src, l.label, CAST(sum(e.w) AS BIGINT) AS weight FROM lp l JOIN edges e ON e.dst = l.v WHERE l.r < {LABEL_ROUNDS} GROUP BY l.r, e.src, l.label) h GROUP BY h.r, h.src)""",
            f"SELECT v AS vid, label FROM lp WHERE r = {LABEL_ROUNDS}",
        ),
    )

_BC = [
    "starts AS (SELECT DISTINCT src AS s FROM edges)",
    """dist(s, v, lvl) USING KEY (s, v) AS (SELECT s, s, 0 FROM starts UNION
SELECT d.s, e.dst, min(d.lvl) + 1 FROM dist d JOIN edges e ON e.src = d.v LEFT JOIN recurring.dist r ON r.s = d.s AND r.v = e.dst WHERE r.v IS NULL GROUP BY d.s, e.dst)""",
    """sig(s, v, lvl, sigma) AS (SELECT s, s, 0, 1.0::DOUBLE FROM starts UNION ALL
SELECT g.s, e.dst, g.lvl + 1, sum(g.sigma) FROM sig g JOIN edges e ON e.src = g.v JOIN dist d ON d.s = g.s AND d.v = e.dst AND d.lvl = g.lvl + 1 GROUP BY g.s, e.dst, g.lvl)""",
    """dep(s, v, lvl, delta) AS (SELECT s, v, lvl, 0.0::DOUBLE FROM sig WHERE lvl = (SELECT max(lvl) FROM sig) UNION ALL
SELECT p.s, p.v, p.lvl, coalesce(sum(p.sigma / c.sigma * (1 + x.delta)), 0.0) FROM (SELECT DISTINCT lvl FROM dep) l JOIN sig p ON p.lvl = l.lvl - 1
LEFT JOIN (edges e JOIN sig c ON c.v = e.dst JOIN dep x ON x.s = c.s AND x.v = c.v) ON e.src = p.v AND c.s = p.s AND c.lvl = p.lvl + 1 GROUP BY p.s, p.v, p.lvl)""",
    "SELECT u.src AS vid, round(coalesce(sum(d.delta) / 2, 0.0), 4) AS bc FROM (SELECT DISTINCT src FROM edges) u LEFT JOIN dep d ON d.v = u.src AND d.s <> d.v GROUP BY u.src",
]


def _bc(style: str):
    return lambda g: betweenness(g, None, style).result.select("vid", F.round("bc", 4).alias("bc"))


for _g, _style in (("user_hop", "push"), ("coorder", "push"), ("coorder", "pull"), ("trade", "pull")):
    add(f"bc_{_style}_{_g}", on(_g, _bc(_style)), with_edges(_g, *_BC))

for _g in ("page_link", "event_path", "near_dup", "knn"):
    add(
        f"components_{_g}",
        on(_g, lambda g: components(g).result),
        with_edges(
            _g,
            """comp(v, c) USING KEY (v) AS (SELECT src, src FROM (SELECT DISTINCT src FROM edges) UNION
SELECT e.dst, min(k.c) FROM comp k JOIN edges e ON e.src = k.v JOIN recurring.comp r ON r.v = e.dst WHERE r.c > k.c GROUP BY e.dst)""",
            "SELECT v AS vid, c AS comp FROM comp",
        ),
    )


# --- W11, W12, W13, W17: operators and blocks ----------------------------------------------------

for _g in ("supply", "coorder", "rmat"):
    _ranked = "SELECT src AS seg, dst, row_number() OVER (PARTITION BY src ORDER BY dst) - 1 AS rank, row_number() OVER (ORDER BY src, dst) - 1 AS out_pos FROM edges"
    add(f"balanced_expand_{_g}", on(_g, lambda g: blocks.balanced_expand(g.vertices, g.edges.select("src", "dst"), need_rank=True).select("seg", "rank", "out_pos", "dst")), with_edges(_g, f"SELECT seg, rank, out_pos, dst FROM ({_ranked})"))
    add(
        f"segment_reduce_{_g}",
        on(_g, lambda g: blocks.segment_reduce(g.vertices, g.edges, F.col("w"), "sum", 0)),
        with_edges(_g, "SELECT src AS vid, CAST(sum(w) AS BIGINT) AS reduced FROM edges GROUP BY src"),
    )
_UNFUSED = with_edges("supply", "SELECT src AS vid, CAST(sum(w) AS BIGINT) AS reduced FROM edges GROUP BY src")
add("segment_reduce_unfused_supply", on("supply", lambda g: blocks.segment_reduce(g.vertices, g.edges, F.col("w"), "sum", 0, fused=False)), _UNFUSED)
add("gather_unfused_supply", on("supply", lambda g: ops.gather(g, g.vertices, F.col("w"), "sum", 0, fused=False)), _UNFUSED)
for _g in ("event_path_directed", "supply"):
    add(f"gather_max_out_{_g}", on(_g, lambda g: ops.gather(g, ops.ALL, F.col("dst"), "max", -1)), with_edges(_g, "SELECT v AS vid, coalesce(max(e.dst), -1) AS reduced FROM (SELECT src AS v FROM edges UNION SELECT dst FROM edges) LEFT JOIN edges e ON e.src = v GROUP BY v"))
    add(f"gather_sum_in_{_g}", on(_g, lambda g: ops.gather(g, ops.ALL, F.col("w"), "sum", 0, direction="in")), with_edges(_g, "SELECT v AS vid, CAST(coalesce(sum(e.w), 0) AS BIGINT) AS reduced FROM (SELECT src AS v FROM edges UNION SELECT dst FROM edges) LEFT JOIN edges e ON e.dst = v GROUP BY v"))
    add(f"gather_neighbors_{_g}", on(_g, lambda g: ops.gather(g, g.vertices, F.col("w"), emit="neighbors")), with_edges(_g, "SELECT src AS vid, dst AS neighbor FROM edges"))
for _r, _sql in (("min", "min(w)"), ("max", "max(w)"), ("count", "count(*)"), ("argmax", "max(row(w, dst))[2]")):
    _reducer = (lambda c: F.max(c).getField("dst")) if _r == "argmax" else _r
    add(
        f"gather_{_r}_coorder",
        on("coorder", lambda g, r=_reducer, n=_r: ops.gather(g, ops.ALL, F.struct("w", "dst") if n == "argmax" else F.col("w"), r)),
        with_edges("coorder", f"SELECT src AS vid, {'CAST(max(struct_pack(w := w, dst := dst)).dst AS BIGINT)' if _r == 'argmax' else _sql} AS reduced FROM edges GROUP BY src"),
    )
add("expand_all_supply", on("supply", lambda g: ops.expand(g)), with_edges("supply", "SELECT DISTINCT dst AS vid FROM edges"))
add(
    "expand_noout_supply",
    on("supply", lambda g: ops.expand(g, g.vertices, apply={"cand": F.col("w") + 1}, emit=None).groupBy("vid").agg(F.min("cand").alias("cand"))),
    with_edges("supply", "SELECT dst AS vid, min(w + 1) AS cand FROM edges GROUP BY dst"),
)
add(
    "expand_cond_apply_supply",
    on("supply", lambda g: ops.expand(g, g.vertices, cond=F.col("w") > 40, apply={"twice": F.col("w") * 2}, emit="edge").select("src", "dst", "twice")),
    with_edges("supply", "SELECT src, dst, w * 2 AS twice FROM edges WHERE w > 40"),
)
add(
    "expand_edge_frontier_coorder",
    on("coorder", lambda g: ops.expand(g, g.edges)),
    with_edges("coorder", "SELECT DISTINCT e.dst AS vid FROM edges f JOIN edges e ON e.src = f.dst"),
)
for _strategy in ("edges", "vertices", "classes", "salt", "auto"):
    for _g in ("rmat", "part_grid"):
        add(
            f"expand_{_strategy}_{_g}",
            on(_g, lambda g, s=_strategy: ops.expand(g, g.vertices, emit="edge", balance=s).select("src", "dst", "w")),
            with_edges(_g, "SELECT src, dst, w FROM edges"),
        )
for _g in ("supply", "rmat"):
    add(
        f"expand_multi_pass_{_g}",
        on(_g, lambda g: multi_pass.expand(g, g.vertices)),
        with_edges(_g, "SELECT src, dst, row_number() OVER (ORDER BY src, dst) - 1 AS out_pos FROM edges"),
    )
add("bfs_recursive_sql_hier", on("hier", lambda g: recursive_sql.bfs(g, 10 * 10**12, 6)), with_edges("hier", *bfs_cte("hier", "SELECT 10000000000000 AS v"), LEVELS))
add("select_exact_user_hop", on("user_hop", lambda g: ops.select(ops.expand(g, dedup=False), F.col("vid") % 2 == 0, {"half": F.expr("vid div 2")})), with_edges("user_hop", "SELECT DISTINCT dst AS vid, dst // 2 AS half FROM edges WHERE dst % 2 = 0"))
for _how in ("heuristic", "global"):
    add(f"select_{_how}_user_hop", on("user_hop", lambda g, h=_how: ops.select(ops.expand(g, dedup=False), dedup=h).distinct()), with_edges("user_hop", "SELECT DISTINCT dst AS vid FROM edges"))


def _second_step(g: Graph, levels: DataFrame) -> DataFrame:
    """The pull of a search's second round: those beyond level 1 ask for neighbours in it."""
    return ops.pull(g, levels.where("level > 1"), levels.where("level = 1"))


add(
    "pull_step_user_hop",
    on("user_hop", lambda g: _second_step(g, cut(_levels(g), "levels")[0])),
    with_edges("user_hop", *bfs_cte("user_hop"), "SELECT DISTINCT e.src AS vid FROM edges e JOIN bfs f ON f.v = e.dst AND f.lvl = 1 JOIN bfs u ON u.v = e.src AND u.lvl > 1"),
)
add("edge_numbers_coorder", on("coorder", lambda g: g.with_eid()), with_edges("coorder", "SELECT src, dst, w, row_number() OVER (ORDER BY src, dst) AS eid FROM edges"))


# --- W15: intersection and triangles --------------------------------------------------------------

_COMMON = "SELECT p.src AS left_vid, p.dst AS right_vid, count(b.dst) AS n_common FROM (SELECT src, dst FROM edges WHERE src < dst) p LEFT JOIN edges a ON a.src = p.src LEFT JOIN edges b ON b.src = p.dst AND b.dst = a.dst GROUP BY 1, 2"
for _g, _methods in (("user_hop", ("sort_merge", "array", "bitmap")), ("coorder", ("sort_merge", "array")), ("trade", ("sort_merge",))):
    for _m in _methods:
        add(f"intersect_{_m}_{_g}", on(_g, lambda g, m=_m: ops.intersect(g, g.edges.where("src < dst"), method=m)), with_edges(_g, _COMMON))
add(
    "intersect_items_coorder",
    on("coorder", lambda g: ops.intersect(g, g.edges.where("src < dst"), emit="items", method="array")),
    with_edges("coorder", "SELECT p.src AS left_vid, p.dst AS right_vid, a.dst AS item FROM edges p JOIN edges a ON a.src = p.src JOIN edges b ON b.src = p.dst AND b.dst = a.dst WHERE p.src < p.dst"),
)
for _g in ("user_hop", "coorder", "trade", "rmat"):
    _tri = "t AS (SELECT a.src AS u, a.dst AS v, b.dst AS x FROM edges a JOIN edges b ON b.src = a.dst JOIN edges c ON c.src = a.src AND c.dst = b.dst WHERE a.src < a.dst AND a.dst < b.dst)"
    add(f"triangles_{_g}", on(_g, lambda g: triangles(g)), with_edges(_g, _tri, "SELECT count(*) AS n_triangles FROM t"))
for _g in ("user_hop", "coorder"):
    add(
        f"triangles_per_vertex_{_g}",
        on(_g, lambda g: triangles(g, per_vertex=True)),
        with_edges(_g, _tri, "SELECT src AS vid, count(t.k) AS n_triangles FROM (SELECT DISTINCT src FROM edges) LEFT JOIN (SELECT u AS k FROM t UNION ALL SELECT v FROM t UNION ALL SELECT x FROM t) t ON t.k = src GROUP BY src"),
    )


# --- checks, measures ------------------------------------------------------------------------------

add("check_bfs_levels_rmat", on("rmat", lambda g: metrics.check_levels(g, bfs(g, start_of(g)).result)), "SELECT 0::BIGINT AS n_violations")
add("check_sssp_relaxed_supply", on("supply", lambda g: metrics.check_relaxed(g, sssp(g, start_of(g)).result)), "SELECT 0::BIGINT AS n_violations")
add("check_rank_mass_supply", on("supply", lambda g: metrics.check_rank_mass(pagerank(g, iters=5).result)), "SELECT 1.0::DOUBLE AS mass")
add(
    "published_speedups",
    lambda spark, sf: metrics.speedups(table(spark, sf, "lineitem").select(F.col("l_returnflag").alias("algo"), F.col("l_quantity").cast("double").alias("own"), F.col("l_extendedprice").cast("double").alias("base"), (F.col("l_linestatus") == "O").alias("scale_free"))),
    """SELECT algo, graphs, round(exp(avg(x)), 3) AS geomean_speedup FROM (
  SELECT l_returnflag AS algo, unnest(CASE WHEN l_linestatus = 'O' THEN ['scale-free', 'all'] ELSE ['all'] END) AS graphs, ln(CAST(l_extendedprice AS DOUBLE) / CAST(l_quantity AS DOUBLE)) AS x FROM lineitem) GROUP BY algo, graphs""",
)
