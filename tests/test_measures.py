"""The time limit, logs processed in ranges, and patterns taken from a graph."""

import random
import time

import pytest

from contmatch.functions import measures
from contmatch.operators import engine
from contmatch.operators.graph import PropertyGraph
from contmatch.operators.updates import clean, relevant
from contmatch.sources import workloads
from tests.test_brute_force import QUERIES, brute_delta, case, frames


def test_ranges_of_a_log_give_the_whole(spark):
    q, (labels, edges, log) = QUERIES["labels"], case(11)
    g, u = frames(spark, labels, edges, log)
    want = sum(brute_delta(labels, edges, log, q)[0].values())
    rel = relevant(clean(g, u), q, g.vertices)
    for chunks in (1, 3):
        run = measures.run_with_budget(spark, "PM", lambda before, part: engine.match_delta(before, part, q), "labels", g, u, rel, 600, chunks)
        assert (run.results, run.processed, run.solved) == (want, run.total, True)


def test_a_run_over_its_limit_is_unsolved(spark):
    q, (labels, edges, log) = QUERIES["edge"], case(3)
    g, u = frames(spark, labels, edges, log)
    methods = {"PM": lambda before, part, q: part, "slow": lambda before, part, q: spark.range(10**14).selectExpr("sum(id) as s")}
    began = time.perf_counter()
    runs = measures.compare(g, u, {"edge": q}, methods, limit_s=3.0, chunks=1)
    assert time.perf_counter() - began < 120
    m = measures.as_metrics(spark, runs)
    assert {r.method: (r.unsolved, r.hard_unsolved) for r in measures.unsolved(m).collect()} == {"PM": (0.0, 0.0), "slow": (1.0, 1.0)}
    assert measures.within(spark, 60, lambda: spark.range(5).count()) == 5


def test_patterns_come_from_the_whole_graph(spark):
    rng = random.Random(4)
    edges = {tuple(sorted(rng.sample(range(40), 2))): 0 for _ in range(260)}
    g = PropertyGraph(spark.createDataFrame([(v, v % 3) for v in range(40)], "v long, vlabel int"), spark.createDataFrame([(*e, x) for e, x in edges.items()], "src long, dst long, elabel int")).stored()
    sets = workloads.extract_sets(g, (4, 6), count=5)
    assert {k: len(v) for k, v in sets.items()} == {("tree", 4): 5, ("tree", 6): 5, ("sparse", 4): 5, ("sparse", 6): 5, ("dense", 4): 0, ("dense", 6): 5}
    assert all(q.kind == kind and q.n == n for (kind, n), qs in sets.items() for q in qs)
    assert not engine.match_batch(g, sets["dense", 6][0]).isEmpty()
    with pytest.raises(ValueError):
        workloads.extract(g, 4, "dense", 1)
