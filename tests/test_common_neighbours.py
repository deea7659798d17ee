import random
from collections import Counter

import pytest

from contmatch import surroundings
from contmatch.operators import graph
from contmatch.operators.graph import PropertyGraph


@pytest.mark.parametrize("block, state", [(1 << 24, 1 << 22), (40, 1 << 22), (40, 3)])
def test_common_neighbours_of_each_edge(spark, monkeypatch, block, state):
    """In one block, in many with a hub's list over several turns, and by shuffles."""
    monkeypatch.setattr(graph, "BLOCK", block)
    monkeypatch.setattr(graph, "STATE", state)
    rng = random.Random(3)
    pairs = {tuple(sorted(rng.sample(range(40), 2))) for _ in range(200)} | {(x, 99) for x in range(40)} | {(200, 201)}
    edges = [(a - 7 * 10**12, b * 10**9, 0) for a, b in pairs]
    near = {}
    for a, b, _ in edges:
        near.setdefault(a, set()).add(b)
        near.setdefault(b, set()).add(a)
    df = spark.createDataFrame(edges, "src long, dst long, elabel int")
    g = PropertyGraph(spark.createDataFrame([(v, 0) for v in near], "v long, vlabel int"), df)
    out = g.common_neighbours()
    assert out.dtypes == [("src", "bigint"), ("dst", "bigint"), ("common", "int")]
    assert Counter(map(tuple, out.collect())) == Counter((a, b, len(near[a] & near[b])) for a, b, _ in edges)


def test_no_list_goes_to_an_edge(spark):
    plan = surroundings.QUERIES["ops_fn_array"](spark, "/root/testdata/sf0.001")._jdf.queryExecution().optimizedPlan().toString()
    assert "Join" not in plan and "array_intersect" not in plan
