import numpy as np
import pytest
from conftest import rows
from pyspark.sql import functions as F

from wavefront.graphs import build, edges_sql
from wavefront.operators.neighbours import CELL, NEAR, SCALE, cell_neighbours
from wavefront.storage import table
from wavefront.workloads import ORACLES, QUERIES


def vectors(spark, given):
    return spark.createDataFrame(given, "vid long, vector array<float>")


def nearest(given, near=NEAR):
    """Every pair compared, on the same whole numbers."""
    whole = {v: np.floor(np.asarray(x, np.float32).astype(np.float64) * SCALE + 0.5).astype(np.int64) for v, x in given}
    out = []
    for a, x in whole.items():
        met = sorted((-int(x @ y), b) for b, y in whole.items() if b != a and len(y) == len(x))
        out += [(a, b, -minus) for minus, b in met[:near]]
    return sorted(out)


def test_one_cell_is_exact(spark):
    rng = np.random.default_rng(3)
    given = [(k, rng.standard_normal(8 if k % 3 else 5).tolist()) for k in range(CELL // 2)]
    given += [(100 + k, given[1][1]) for k in range(6)]  # equal vectors: ties by id
    assert rows(cell_neighbours(vectors(spark, given))) == nearest(given)


def test_unusable_vectors_take_no_part(spark):
    given = [(1, [1.0, 0.0]), (2, [0.9, 0.1]), (3, None), (4, []), (5, [float("nan"), 1.0]), (6, [None, 1.0]), (7, [float("inf"), 0.0]), (None, [1.0, 0.0]), (8, [1.0]), (1, [1.0, 0.0])]
    assert {(a, b) for a, b, _ in rows(cell_neighbours(vectors(spark, given)))} == {(1, 2), (2, 1)}
    assert cell_neighbours(vectors(spark, [])).isEmpty()


def test_recall_against_all_pairs_and_small_cells(spark, tiny):
    given = [(r.vec_id, r.embedding) for r in table(spark, tiny, "embeddings").select("vec_id", "embedding").collect()]
    want = {(a, b) for a, b, _ in nearest(given)}
    found = {(r.src, r.dst) for r in cell_neighbours(vectors(spark, given)).collect()}
    assert len(found & want) / len(want) >= 0.9
    few = cell_neighbours(vectors(spark, given), tables=1, cell=8)
    assert few.groupBy("src").count().agg(F.max("count")).first()[0] <= NEAR and few.count() <= len(given) * NEAR


def test_many_copies_fill_cells_not_one_group(spark):
    given = [(k, [1.0, 0.5]) for k in range(5 * CELL)] + [(10_000, [-1.0, 0.5])]
    found = rows(cell_neighbours(vectors(spark, given), tables=2))
    assert len({a for a, _, _ in found}) == len(given) and len(found) == NEAR * len(given)


@pytest.mark.parametrize("key", ["graph_profile_knn", "label_prop_knn", "components_knn"])
def test_queries_agree_with_sql(spark, duck, tiny, key):
    if key not in QUERIES:
        pytest.skip(key)
    df = QUERIES[key](spark, tiny)
    names = sorted(df.columns)
    found = duck.execute(ORACLES[key])
    order = [d[0] for d in found.description]
    want = sorted(tuple(r[order.index(c)] for c in names) for r in found.fetchall())
    assert sorted(tuple(r[c] for c in names) for r in df.collect()) == want


def test_edges_agree_with_sql(spark, duck, tiny):
    want = sorted(duck.execute("WITH " + edges_sql("knn") + " SELECT src, dst, w FROM edges").fetchall())
    assert rows(build("knn", spark, tiny).edges.select("src", "dst", "w")) == want
