"""Random small graphs and mixed streams: every matcher against permutation search."""

import itertools
import random
from collections import Counter

import pytest

from contmatch.operators import baselines, engine, gindex, lindex
from contmatch.operators.graph import PropertyGraph
from contmatch.operators.updates import apply, as_of, clean, lifetimes
from contmatch.plans.query import FIXTURES, QueryGraph, automorphisms, orbits, parse


def embeddings(labels, edges, q):
    out = Counter()
    for m in itertools.permutations(labels, q.n):
        if all(labels[m[u]] == q.vlabels[u] for u in range(q.n)) and all((k := (min(m[u], m[w]), max(m[u], m[w]))) in edges and (e is None or edges[k] == e) for u, w, e in q.edges):
            out[m] += 1
    return out


def brute_delta(labels, edges, log, q):
    out, now, before = Counter(), dict(edges), embeddings(labels, edges, q)
    for seq, op, a, b, e in log:
        k = min(a, b), max(a, b)
        if a == b:
            continue
        if op == "+":
            now.setdefault(k, e)
        else:
            now.pop(k, None)
        after = embeddings(labels, now, q)
        for m in after - before:
            out[seq, 1, *m] += 1
        for m in before - after:
            out[seq, -1, *m] += 1
        before = after
    return out, now


def case(seed, n=7, n_labels=2, n_elabels=2):
    rng = random.Random(seed)
    labels = {v: rng.randrange(n_labels) for v in range(n)}
    pairs = list(itertools.combinations(range(n), 2))
    edges = {p: rng.randrange(n_elabels) for p in rng.sample(pairs, 10)}
    log = []
    for s in range(1, 15):
        a, b = rng.choice(pairs)
        log.append((s, rng.choice("++-"), *rng.sample((a, b), 2), rng.randrange(n_elabels)))
    return labels, edges, log


def frames(spark, labels, edges, log):
    g = PropertyGraph(spark.createDataFrame(list(labels.items()), "v long, vlabel int"), spark.createDataFrame([(*k, e) for k, e in edges.items()], "src long, dst long, elabel int"))
    return g.stored(), spark.createDataFrame(log, "seq long, op string, src long, dst long, elabel int")


QUERIES = {
    "tail": QueryGraph.of((0, 1, 0, 1, 1), ((0, 1), (1, 2), (2, 3), (2, 4), (3, 4)), None),
    "triangle": QueryGraph.of((0, 0, 0), ((0, 1), (0, 2), (1, 2)), None),
    "star": QueryGraph.of((1, 0, 0, 0), ((0, 1), (0, 2), (0, 3)), None),
    "square": QueryGraph.of((0, 1, 0, 1), ((0, 1), (1, 2), (2, 3), (0, 3)), None),
    "labels": QueryGraph((0, 1, 0), ((0, 1, 0), (1, 2, 1))),
    "edge": QueryGraph.of((0, 0), ((0, 1),), 0),
    "apart": QueryGraph.of((0, 1, 0, 0, 1), ((0, 1), (0, 2), (1, 3), (1, 4)), None),
}


def got(df):
    return Counter(tuple(r) for r in df.collect())


@pytest.mark.parametrize("name", list(QUERIES))
def test_all_methods_equal_brute_force(spark, name):
    q = QUERIES[name]
    labels, edges, log = case(sum(map(ord, name)))
    g, u = frames(spark, labels, edges, log)
    want, end = brute_delta(labels, edges, log, q)
    assert got(engine.match_delta(g, u, q)) == want
    if name in ("tail", "star"):
        assert got(engine.match_delta(g, u, q, dual=False, order="greedy")) == want
        assert got(engine.match_delta(g, u, q, granularity="edge", order="candidates")) == want
        assert got(engine.match_delta(g, u, q, strategy="auto", filter="label")) == want
        assert got(engine.match_delta(g, u, q, reduction=False)) == want
    assert {tuple(r)[:2]: r.n for r in engine.counts(g, u, q).collect()} == Counter(k[:2] for k in want.elements())
    assert got(engine.match_batch(g, q)) == embeddings(labels, edges, q)
    assert {(min(r.src, r.dst), max(r.src, r.dst)) for r in apply(g, clean(g, u)).edges.collect()} == set(end)


@pytest.mark.parametrize("name", ["labels"])
def test_baselines_equal_brute_force(spark, name):
    q = QUERIES[name]
    labels, edges, log = case(3)
    g, u = frames(spark, labels, edges, log)
    want, _ = brute_delta(labels, edges, log, q)
    for method in (baselines.pivot_search, baselines.tree_filter, baselines.pair_filter, baselines.full_then_filter, baselines.join_tree):
        assert got(method(g, u, q)) == want, method
    assert got(baselines.pair_filter(g, u, q, rounds=None)) == want
    net = Counter()
    for k, c in want.items():
        net[k[2:]] += k[1] * c
    assert {tuple(r[c] for c in engine.columns(q)): r.sign for r in baselines.recompute_delta(g, u, q).collect()} == {k: c for k, c in net.items() if c}


def test_replay_and_first_k(spark):
    q = QUERIES["triangle"]
    labels, edges, log = case(8)
    g, u = frames(spark, labels, edges, log[:4])
    want, _ = brute_delta(labels, edges, log[:4], q)
    assert got(engine.replay(g, u, q)) == want
    for k, strategy in ((1, "task"), (2, "task"), (4, "join")):
        some, most = got(engine.match_delta(g, u, q, first_k=k, strategy=strategy)), Counter(x[:2] for x in want)
        assert all(x in want for x in some) and Counter(x[:2] for x in some) == {x: min(k, n) for x, n in most.items()}


@pytest.mark.parametrize("name", ["tail"])
def test_indices_are_complete_and_maintained(spark, name):
    q = QUERIES[name]
    labels, edges, log = case(11)
    g, u = frames(spark, labels, edges, log)
    delta = engine.match_delta(g, u, q)
    ready = engine.prepare(g, u, q, engine.plan_of(q))
    assert gindex.incomplete(ready.index, delta, q).isEmpty()
    assert lindex.incomplete(ready.local, delta, q, [o.rep for o in ready.plan.orbits]).isEmpty()
    old = gindex.build(g.lives(), g.vertices, q)
    new = gindex.refresh(old, g, clean(g, u), q)
    want = gindex.build(apply(g, clean(g, u)).lives(), g.vertices, q)
    assert got(new.cand.select("u", "v")) == got(want.cand.select("u", "v"))
    assert got(new.iarc.select("u", "w", "v", "x")) == got(want.iarc.select("u", "w", "v", "x"))


def test_lives_as_of(spark):
    labels, edges, log = case(5)
    g, u = frames(spark, labels, edges, log)
    lives = lifetimes(g, clean(g, u))
    now = dict(edges)
    for seq, op, a, b, e in log:
        k = min(a, b), max(a, b)
        assert {(r.src, r.dst) for r in as_of(lives, seq, "before").collect()} == set(now)
        if op == "+":
            now.setdefault(k, e)
        else:
            now.pop(k, None)
    assert {(r.src, r.dst) for r in as_of(lives, seq).collect()} == set(now)


def test_symmetries():
    n = lambda k: len(automorphisms(FIXTURES[k]))
    assert (n("qstar3"), n("qtri"), n("qtail"), n("qsq"), n("qk4")) == (6, 6, 2, 4, 4)
    assert len(automorphisms(QueryGraph.of((0,) * 4, ((0, 1), (1, 2), (2, 3), (0, 3))))) == 8
    tail = FIXTURES["qtail"]
    assert len(orbits(tail)) == 7 and len(orbits(tail, "edge")) == 4
    for q in FIXTURES.values():
        for granularity in ("arc", "edge"):
            members = [a for o in orbits(q, granularity) for a, _ in o.members]
            assert len(set(members)) == len(members) == len(q.edges) * (2 if granularity == "arc" else 1)
    assert parse("(a:0)-[0]-(b:1)-[0]-(c:2)-[0]-(d:3)-[0]-(e:3), (c)-[0]-(e)") == tail
    assert FIXTURES["qk6minus"].kind == "dense" and tail.kind == "sparse" and FIXTURES["qpath4"].kind == "tree"
