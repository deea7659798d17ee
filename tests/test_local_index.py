"""The local index of a square through a hub doesn't hold the hub's lists for each update."""

from contmatch.operators import engine, lindex, updates
from contmatch.operators.graph import PropertyGraph
from contmatch.plans.query import QueryGraph

#: customer 0, order 1, supplier 2, nation 3
SQUARE = QueryGraph.of((0, 1, 2, 3), ((0, 1), (1, 2), (2, 3), (0, 3)))


def test_lists_of_a_hub_are_not_made(spark, monkeypatch):
    n = 150
    labels = {0: 3} | {1000 + i: 0 for i in range(n)} | {2000 + i: 1 for i in range(n)} | {3000 + i: 2 for i in range(n)}
    edges = [(0, 1000 + i) for i in range(n)] + [(0, 3000 + i) for i in range(n)] + [(1000 + i, 2000 + i) for i in range(n)] + [(2000 + i, 3000 + i) for i in range(n)] + [(2000, 3001)]
    g = PropertyGraph(spark.createDataFrame(list(labels.items()), "v long, vlabel int"), spark.createDataFrame([(*e, 0) for e in edges], "src long, dst long, elabel int")).stored()
    u = spark.createDataFrame([(i + 1, "+", 0, 1000 + i, 0) for i in range(n)], "seq long, op string, src long, dst long, elabel int")
    stored, keep = [], lindex.written
    monkeypatch.setattr(lindex, "written", lambda df, tag: stored.append(keep(df, tag)) or stored[-1])
    got = sorted(tuple(r) for r in engine.match_delta(updates.split_base(g, u).stored(), u, SQUARE).collect())
    assert got == sorted([(i + 1, 1, 1000 + i, 2000 + i, 3000 + i, 0) for i in range(n)] + [(1, 1, 1000, 2000, 3001, 0)])
    assert max(df.count() for df in stored) < 10 * n  # the nation's suppliers for each customer are n * n rows
