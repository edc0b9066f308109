"""Small graphs with known answers."""

from wavefront.graph import Graph


def make(spark, pairs, directed=False, combine="min"):
    rows = [(int(a), int(b), int(w[0]) if w else 1) for a, b, *w in pairs]
    return Graph.from_edges(spark.createDataFrame(rows, "src long, dst long, w long"), directed, combine, "micro").stored()


PATH = [(0, 1), (1, 2), (2, 3), (3, 4)]
STAR = [(0, k) for k in range(1, 7)]
CYCLE = [(0, 1), (1, 2), (2, 3), (3, 4), (4, 0)]
K4 = [(a, b) for a in range(4) for b in range(a)]
K33 = [(a, b) for a in range(3) for b in range(3, 6)]
TWO = [(0, 1), (1, 2), (10, 11)]
MESSY = [(0, 0), (0, 1, 5), (1, 0, 3), (0, 1, 9), (1, 2, 2)]
DIAMOND = [(0, 1, 1), (0, 2, 1), (1, 3, 2), (2, 3, 2), (0, 3, 9)]
