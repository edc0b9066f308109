"""What a SQL-only user would write: a recursive query.  It cannot drop repeats across rounds, so only for forests and paths."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame

from ..graph import Graph
from ..storage import cut

ROW_LIMIT = "spark.sql.cteRecursionRowLimit"


def bfs(g: Graph, source: int, max_level: int) -> DataFrame:
    """(vid, level); exact where no two shortest walks meet again, as in a forest walked away from its root.

    Spark ends a recursion with an error after a million rows unless told otherwise; ``max_level`` is what bounds this one, so the
    limit is lifted while the walk is written.
    """
    view = f"edges_{uuid.uuid4().hex}"
    g.edges.createOrReplaceTempView(view)
    walk = g.spark.sql(
        f"""WITH RECURSIVE walk(vid, came, level) AS (
              SELECT CAST({source} AS BIGINT), CAST(-1 AS BIGINT), 0
              UNION ALL SELECT e.dst, w.vid, w.level + 1 FROM walk w JOIN {view} e ON e.src = w.vid WHERE e.dst <> w.came AND w.level < {max_level})
            SELECT vid, min(level) AS level FROM walk GROUP BY vid"""
    )
    limit = g.spark.conf.get(ROW_LIMIT)
    g.spark.conf.set(ROW_LIMIT, "-1")
    try:
        return cut(walk, "walk")[0]
    finally:
        g.spark.conf.set(ROW_LIMIT, limit)
