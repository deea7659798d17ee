"""The running example: candidate sets and delta embeddings of the five-vertex pattern."""

from contmatch.functions import measures
from contmatch.operators import engine, gindex
from contmatch.operators.graph import PropertyGraph
from contmatch.operators.updates import apply, clean
from contmatch.plans.query import FIXTURES, QueryGraph

TAIL = FIXTURES["qtail"]
LABELS = {**dict.fromkeys((0, 2), 0), **dict.fromkeys((1, 3), 1), **dict.fromkeys(range(4, 10), 2), **dict.fromkeys(range(10, 14), 3)}
EDGES = "0-1,2-1,1-4,1-5,3-6,3-7,3-8,4-10,4-11,5-10,9-10,10-11,12-13,6-11,6-12,7-11,7-12,8-12,8-13"


def example(spark):
    pairs = [tuple(sorted(map(int, e.split("-")))) for e in EDGES.split(",")]
    return PropertyGraph(spark.createDataFrame(list(LABELS.items()), "v long, vlabel int"), spark.createDataFrame([(a, b, 0) for a, b in pairs], "src long, dst long, elabel int")).stored()


def test_running_example(spark):
    g = example(spark)
    u = spark.createDataFrame([(1, "+", 2, 3, 0), (2, "+", 6, 13, 0), (3, "-", 2, 3, 0)], "seq long, op string, src long, dst long, elabel int")
    sets = lambda i: {q: sorted(r.v for r in i.cand.where(f"u = {q}").collect()) for q in range(5)}
    before = sets(gindex.build(g.lives(), g.vertices, TAIL))
    after = sets(gindex.build(apply(g, clean(g, u.where("seq = 1"))).lives(), g.vertices, TAIL))
    assert before[0] == after[0] == [0, 2] and before[1] == [1] and after[1] == [1, 3]
    assert after[2] == [4, 6, 7, 8] and after[3] == after[4] == [10, 11, 12, 13]
    got = sorted(tuple(r) for r in engine.match_delta(g, u, TAIL).collect())
    first = [(2, 3, 8, 12, 13), (2, 3, 8, 13, 12)]
    second = [(2, 3, 6, 12, 13), (2, 3, 6, 13, 12)]
    assert got == sorted([(1, 1, *m) for m in first] + [(2, 1, *m) for m in second] + [(3, -1, *m) for m in first + second])


def test_expected_speedups_and_classes():
    assert measures.expected_dual_speedup(TAIL) == 1.25
    assert measures.expected_dual_speedup(TAIL, "arc") == 10 / 7
    assert QueryGraph.of((0,) * 4, ((0, 1), (0, 2), (0, 3), (1, 2), (1, 3), (2, 3))).kind == "sparse"
