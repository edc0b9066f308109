"""Frontier plans: initial state, steps, state update and stop rule, rewritten before any DataFrame exists.

Rules: R1 an all-edges frontier needs no frontier join; R2 an output nobody reads is not
produced; R3 a compute step next to a traversal is folded into it; R5 a traversal may pull
when few vertices are left; R6 an idempotent plan skips the exact dedupe; R7 the balance
strategy follows the mean degree.  Everything below is Catalyst's.
"""

from __future__ import annotations

from collections.abc import Callable, Mapping
from dataclasses import dataclass, field, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..graph import Graph
from ..operators import balance as balancing
from ..operators import frontier as fr
from ..operators import ops
from ..storage import rows
from .loop import FrontierLoop, Rings, Run, choose_direction


@dataclass(frozen=True)
class Step:
    """One operator of a round: ``expand``, ``apply``, ``select`` or ``gather`` with its options."""

    op: str
    options: Mapping[str, object] = field(default_factory=dict)

    def get(self, name: str, default=None):
        return self.options.get(name, default)

    def with_(self, **options) -> Step:
        return replace(self, options={**self.options, **options})


@dataclass(frozen=True)
class FrontierPlan:
    algo: str
    sources: tuple[int, ...] | None
    steps: tuple[Step, ...]
    idempotent: bool = False
    direction: str = "push"
    keep_output: bool = True
    applied: tuple[str, ...] = ()

    def noted(self, rule: str, **changes) -> FrontierPlan:
        return replace(self, applied=(*self.applied, rule), **changes)

    def run(self, g: Graph, max_rounds: int | None = None) -> Run:
        return lower(rewrite(self, g), g, max_rounds)


def all_edges(plan: FrontierPlan, g: Graph) -> FrontierPlan:
    """R1."""
    if plan.sources is None and any(s.op in ("expand", "gather") and s.get("frontier") != "all" for s in plan.steps):
        return plan.noted("R1", steps=tuple(s.with_(frontier="all") if s.op in ("expand", "gather") else s for s in plan.steps))
    return plan


def no_output(plan: FrontierPlan, g: Graph) -> FrontierPlan:
    """R2."""
    last = plan.steps[-1]
    if not plan.keep_output and last.op == "expand" and last.get("apply") and last.get("emit", "dst") is not None:
        return plan.noted("R2", steps=(*plan.steps[:-1], last.with_(emit=None)))
    return plan


def fused_compute(plan: FrontierPlan, g: Graph) -> FrontierPlan:
    """R3."""
    out: list[Step] = []
    fused = False
    for s in plan.steps:
        if s.op == "apply" and out and out[-1].op == "expand" and out[-1].get("emit", "dst") == "dst":
            out[-1], fused = out[-1].with_(apply={**out[-1].get("apply", {}), **s.get("functions", {})}), True
        else:
            out.append(s)
    return plan.noted("R3", steps=tuple(out)) if fused else plan


def skip_dedupe(plan: FrontierPlan, g: Graph) -> FrontierPlan:
    """R6."""
    if plan.idempotent and any(s.op == "select" and s.get("dedup", "exact") == "exact" for s in plan.steps):
        return plan.noted("R6", steps=tuple(s.with_(dedup="heuristic") if s.op == "select" else s for s in plan.steps))
    return plan


def balanced(plan: FrontierPlan, g: Graph) -> FrontierPlan:
    """R7: decided once by the graph's mean degree; ``auto`` decides per frontier instead."""
    if any(s.op == "expand" and s.get("balance") == "by-degree" for s in plan.steps):
        found = g.degrees.agg(rows().alias("n"), F.sum("out_deg").alias("m")).first()
        way = balancing.choose(found.n, found.m or 0)
        return plan.noted("R7", steps=tuple(s.with_(balance=way) if s.op == "expand" else s for s in plan.steps))
    return plan


RULES: tuple[Callable[[FrontierPlan, Graph], FrontierPlan], ...] = (all_edges, no_output, fused_compute, skip_dedupe, balanced)


def rewrite(plan: FrontierPlan, g: Graph) -> FrontierPlan:
    for rule in RULES:
        plan = rule(plan, g)
    return plan


def one_round(plan: FrontierPlan, g: Graph, frontier: DataFrame | None) -> DataFrame:
    """The steps of a round as one lazy DataFrame."""
    out = frontier
    for s in plan.steps:
        options = {k: v for k, v in s.options.items() if k != "frontier"}
        given = ops.ALL if s.get("frontier") == "all" else out
        if s.op == "expand":
            out = ops.expand(g, given, **options)
        elif s.op == "gather":
            out = ops.gather(g, given, **options)
        elif s.op == "select":
            out = ops.select(out, **options)
        elif s.op == "apply":
            out = ops.apply(out, options["functions"])
        else:
            raise ValueError(f"no operator {s.op!r}")
    return out


def lower(plan: FrontierPlan, g: Graph, max_rounds: int | None = None) -> Run:
    """Run a plan whose state is the round in which a vertex was first met (rule R5 switches its direction)."""
    if plan.sources is None:
        return Run(one_round(plan, g, ops.ALL))
    rings = Rings(g.spark, plan.algo, "vid long")
    rings.append(fr.of_vertices(g.spark, list(plan.sources)), 0)
    total = g.vertices.count() if plan.direction != "push" else 0
    met = [len(plan.sources)]

    def step(r: int, size: int) -> int:
        way = choose_direction(total - met[0], size) if plan.direction == "auto" else plan.direction
        if way == "pull":
            found = ops.pull(g, fr.complement(g.vertices, rings.all()), rings.ring(r))
        else:
            found = one_round(plan, g, rings.ring(r))
        found, visited = found.select("vid"), rings.all().select("vid")
        fresh = ops.unseen(found, visited) if plan.idempotent else ops.unseen(found.distinct(), visited)
        got = rings.append(fresh, r + 1, n=rows())["n"]
        met[0] += got
        return got

    loop = FrontierLoop(plan.algo, g.name, plan.direction, max_rounds).run(step, len(plan.sources))
    levels = rings.all().groupBy("vid").agg(F.min("ring").alias("level")) if plan.idempotent else rings.all().withColumnRenamed("ring", "level")
    return Run(levels, loop.rounds, loop.converged)


def bfs_plan(source: int, direction: str = "push", idempotent: bool = False, balance: str = "edges") -> FrontierPlan:
    return FrontierPlan("bfs", (source,), (Step("expand", {"dedup": False, "balance": balance}), Step("select", {"dedup": "exact"})), idempotent, direction)


def all_edges_plan(value: Column, reducer: str = "sum", **options) -> FrontierPlan:
    return FrontierPlan("gather", None, (Step("gather", {"value": value, "reducer": reducer, **options}),))
