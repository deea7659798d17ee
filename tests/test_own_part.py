"""Only edges and updates between the pattern's labels are dealt out for a batch, and tables made on the way go."""

from pathlib import Path

import pytest

from contmatch import storage
from contmatch.operators import engine, gindex, updates
from contmatch.operators.graph import PropertyGraph
from contmatch.plans.query import QueryGraph

SQUARE = QueryGraph.of((0, 1, 2, 3), ((0, 1), (1, 2), (2, 3), (0, 3)))


@pytest.mark.parametrize("strange", [gindex.STRANGE, 0])
def test_edges_to_other_labels_stay_out(spark, monkeypatch, strange):
    squares = [(4 * i + a, 4 * i + b, 0) for i in range(5) for a, b in ((0, 1), (1, 2), (2, 3), (0, 3))]
    others = [(v, 100 + i, 0) for v in range(20) for i in range(10)]
    g = PropertyGraph(
        spark.createDataFrame([(v, v % 4) for v in range(20)] + [(100 + i, 7) for i in range(10)], "v long, vlabel int"),
        spark.createDataFrame(squares + others, "src long, dst long, elabel int"),
    ).stored()
    log = [(1, "-", 0, 1, 0), (2, "+", 0, 1, 0), (3, "-", 0, 100, 0), (4, "-", 4, 7, 0), (5, "+", 0, 100, 0)]
    u = spark.createDataFrame(log, "seq long, op string, src long, dst long, elabel int")
    dealt, real = [], engine.lifetimes
    monkeypatch.setattr(engine, "lifetimes", lambda g, u: dealt.append((g.edges.count(), u.count())) or real(g, u))
    monkeypatch.setattr(gindex, "STRANGE", strange, raising=False)
    assert sorted(tuple(r) for r in engine.match_delta(g, u, SQUARE).collect()) == [(1, -1, 0, 1, 2, 3), (2, 1, 0, 1, 2, 3), (4, -1, 4, 5, 6, 7)]
    assert dealt == [(20, 3)]


def test_settled_leaves_one_table(spark):
    since = storage.mark()
    df = storage.settled(lambda: storage.written(storage.written(spark.range(10), "a"), "b"), "c")
    assert storage.mark() - since == 1
    assert df.count() == 10
    assert updates.unsampled(PropertyGraph(df, spark.createDataFrame([(0, 0, 0), (1, 2, 0)], "src long, dst long, elabel int"))).edges.count() == 1
    assert [p for _, p in storage._own[since:] if Path(p.removeprefix("file://")).exists()]
