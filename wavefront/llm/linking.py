"""Connected components of links between keys of any orderable type, shared by the near-duplicate operators."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import shared


def components(edges: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """(key, component): the smallest key reachable, for every key that has a link.

    Each round takes the least label among neighbours and then the label's own label, so
    path lengths fall geometrically and labels only fall, so the rounds end.  A round is written to the shared folder; the driver
    sees one number.
    """
    both = edges.select(F.col(a).alias("src"), F.col(b).alias("dst"))
    both = shared.durable(both.union(both.select("dst", "src")).where("src <> dst").distinct(), "links")
    labels = shared.durable(both.groupBy("src").agg(F.min("dst").alias("near")).select(F.col("src").alias("key"), F.least("src", "near").alias("component")), "labels")
    while True:
        offered = both.join(labels, both.dst == labels.key).groupBy("src").agg(F.min("component").alias("offer"))
        lowered = labels.join(offered, labels.key == offered.src).select("key", F.least("component", "offer").alias("component"), F.col("component").alias("was"))
        parents = labels.select(F.col("key").alias("parent"), F.col("component").alias("above"))
        jumped = lowered.join(parents, F.col("component") == F.col("parent"), "left").select("key", F.least("component", F.coalesce("above", "component")).alias("component"), "was")
        labels = shared.durable(jumped, "labels")
        if labels.where("component <> was").isEmpty():
            return labels.select("key", "component")
        labels = labels.select("key", "component")
