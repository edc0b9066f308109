"""Labels that move along edges: weighted label propagation and connected components."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..graph import Graph
from ..operators import ops
from ..plans.loop import Round, Run
from ..storage import cut


def label_prop(g: Graph, init: DataFrame | None = None, rounds: int = 5) -> Run:
    """(vid, label): each round every vertex takes the label with the largest incident weight, the smallest of equals.

    Rounds are synchronous: they read the previous round's labels only, so two-sided graphs may oscillate and the
    number of rounds is always bounded.
    """
    labels = init if init is not None else g.vertices.withColumn("label", F.col("vid"))
    done: list[Round] = []
    for r in range(rounds):
        heard = g.edges.join(labels.withColumnRenamed("vid", "dst"), "dst").groupBy(F.col("src").alias("vid"), "label").agg(F.sum("w").alias("weight"))
        best = heard.groupBy("vid").agg(F.max(F.struct(F.col("weight"), (-F.col("label")).alias("minus"))).alias("top")).select("vid", (-F.col("top.minus")).alias("heard"))
        labels, got = cut(labels.join(best, "vid", "left").select("vid", F.coalesce("heard", "label").alias("label"), (F.col("heard") != F.col("label")).alias("moved")), "labels", n=F.count_if("moved"))
        labels = labels.drop("moved")
        done.append(Round("label_prop", g.name, "sync", r, got["n"], 0, got["n"]))
        if not got["n"]:
            break
    return Run(labels, done)


def components(g: Graph, max_rounds: int = 100) -> Run:
    """(vid, comp): the smallest id of the component; least labels of neighbours, then the label's own label."""
    labels, _ = cut(g.vertices.withColumn("comp", F.col("vid")), "comp")
    done: list[Round] = []
    for r in range(max_rounds):
        least = ops.gather(g, ops.ALL, F.col("comp"), "min", state=labels, emit=None)
        lowered = labels.join(least, "vid", "left").select("vid", F.least("comp", "reduced").alias("comp"), F.col("comp").alias("was"))
        above = labels.select(F.col("vid").alias("comp"), F.col("comp").alias("higher"))
        jumped = lowered.join(above, "comp", "left").select("vid", F.least("comp", "higher").alias("comp"), "was")
        labels, got = cut(jumped.select("vid", "comp", (F.col("comp") != F.col("was")).alias("moved")), "comp", n=F.count_if("moved"))
        labels = labels.drop("moved")
        done.append(Round("components", g.name, "min", r, got["n"], 0, got["n"]))
        if not got["n"]:
            return Run(labels, done)
    return Run(labels, done, False)
