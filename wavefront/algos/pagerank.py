"""PageRank by pull (reduce over in-neighbours) or push (scatter along out-edges), in doubles or exact fixed point."""

from __future__ import annotations

import time

from pyspark.sql import functions as F

from ..graph import Graph
from ..operators import ops
from ..plans.loop import Round, Run
from ..storage import cut, rows

SCALE = 10**12
CUT_EVERY = 5


def pagerank(
    g: Graph,
    d: float = 0.85,
    iters: int = 20,
    tol: float | None = None,
    style: str = "pull",
    arithmetic: str = "double",
    dangling: str = "drop",
    active_only: bool = False,
) -> Run:
    """(vid, rank): ``(1 - d) / N + d * sum of rank / out-degree`` over in-neighbours.

    arithmetic   ``double``, or ``fixed``: ranks are whole numbers scaled by 10^12 and divisions truncate, so every
                 engine gets the same bits.
    dangling     mass of vertices without out-edges: ``drop`` or ``spread`` evenly.
    tol          stop when the L1 change falls below; ``active_only`` lets vertices that moved less than ``tol`` keep
                 sending their last value without being recomputed (a convergence filter).
    """
    if style not in ("pull", "push") or arithmetic not in ("double", "fixed") or dangling not in ("drop", "spread"):
        raise ValueError("style is pull or push, arithmetic double or fixed, dangling drop or spread")
    fixed = arithmetic == "fixed"
    percent = round(d * 100)
    base, got = cut(g.degrees.select("vid", "out_deg"), "degrees", n=rows(), m=F.sum("out_deg"))
    n, touched = max(got["n"], 1), got["m"]
    first = F.lit(SCALE // n).cast("long") if fixed else F.lit(1.0 / n)
    floor = F.lit(SCALE * (100 - percent) // 100 // n).cast("long") if fixed else F.lit((1 - d) / n)
    ranks = base.withColumn("rank", first)
    rounds: list[Round] = []
    converged = tol is None
    for r in range(iters):
        began = time.perf_counter()
        share = F.expr(f"(rank * {percent}) div (100 * out_deg)") if fixed else d * F.col("rank") / F.col("out_deg")
        sent = ranks.where("out_deg > 0").select("vid", share.alias("share"))
        if style == "pull":
            moved = ops.gather(g, ops.ALL, F.col("share"), "sum", direction="in", state=sent, emit=None).withColumnRenamed("reduced", "received")
        else:
            moved = ops.expand(g, sent, apply={"part": F.col("share")}, emit=None).groupBy("vid").agg(F.sum("part").alias("received"))
        extra = F.lit(0).cast("long") if fixed else F.lit(0.0)
        if dangling == "spread":
            lost = ranks.where("out_deg = 0").agg(F.coalesce(F.sum("rank"), F.lit(0)).alias("s")).first().s
            extra = F.lit(int(lost) * percent // 100 // n).cast("long") if fixed else F.lit(d * float(lost) / n)
        zero = F.lit(0).cast("long") if fixed else F.lit(0.0)
        value = floor + extra + F.coalesce("received", zero)
        new = ranks.join(moved, "vid", "left").select("vid", "out_deg", value.alias("rank"), F.abs(value - F.col("rank")).alias("change"))
        if active_only and tol is not None:
            old = ranks.select("vid", F.col("rank").alias("old"))
            new = new.join(old, "vid").select("vid", "out_deg", F.when(F.col("change") < tol / n, F.col("old")).otherwise(F.col("rank")).alias("rank"), "change")
        if tol is not None:
            written, seen = cut(new, "ranks", active=F.count_if(F.col("change") >= tol / n))
            total = written.agg(F.sum("change").alias("c")).first().c or 0
            ranks = written.drop("change")
            rounds.append(Round("pagerank", g.name, style, r, seen["active"], touched, seen["active"], (time.perf_counter() - began) * 1000))
            if total < tol:
                converged = True
                break
        else:
            ranks = new.drop("change")
            if (r + 1) % CUT_EVERY == 0 and r + 1 < iters:
                ranks, _ = cut(ranks, "ranks")
            rounds.append(Round("pagerank", g.name, style, r, n, touched, n))  # no action ran yet: such a round has no time of its own
    return Run(ranks.select("vid", "rank"), rounds, converged)
