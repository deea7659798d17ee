"""Candidates come from the shortest lists around: those of a hub among the known vertices are not laid out."""

from contmatch.operators import engine, lindex, updates
from contmatch.operators.graph import PropertyGraph
from contmatch.plans.query import QueryGraph

#: Edges 0-1 and 2-3 have label 2, the others any.
SQUARE = QueryGraph((0, 0, 0, 0), ((0, 1, 2), (1, 2, None), (2, 3, 2), (0, 3, None)))


def test_lists_of_a_known_hub_are_not_made(spark, monkeypatch):
    m, n, h, k = 40, 300, 1000, 1001
    late = [(2 * i, 2 * i + 1) for i in range(m)]
    edges = [(a, h, 2) for a, _ in late] + [(b, k, 2) for _, b in late] + [(a, b, 0) for a, b in late] + [(h, k, 0)]
    edges += [(end, end * 10 + j, 0) for end in (h, k) for j in range(n)] + [(h * 10 + j, k * 10 + j + 1, 2) for j in range(n - 1)]
    vertices = sorted({v for a, b, _ in edges for v in (a, b)})
    g = PropertyGraph(spark.createDataFrame([(v, 0) for v in vertices], "v long, vlabel int"), spark.createDataFrame(edges, "src long, dst long, elabel int")).stored()
    u = spark.createDataFrame([(i + 1, "+", a, b, 0) for i, (a, b) in enumerate(late)], "seq long, op string, src long, dst long, elabel int")
    stored, keep = [], lindex.written
    monkeypatch.setattr(lindex, "written", lambda df, tag: stored.append((tag, keep(df, tag))) or stored[-1][1])
    got = sorted(tuple(r) for r in engine.match_delta(updates.split_base(g, u).stored(), u, SQUARE).collect())
    assert got == sorted((i + 1, 1, *e) for i, (a, b) in enumerate(late) for e in ((h, a, b, k), (a, h, k, b), (k, b, a, h), (b, k, h, a)))
    assert max(df.count() for tag, df in stored if tag != "degrees") < 10 * m  # the hubs' lists for each update are over m * n rows
