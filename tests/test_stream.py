"""The reachable part of a graph, and matching over batches of files against permutation search."""

from collections import Counter

from pyspark.sql import functions as F

from contmatch.operators import engine, gindex
from contmatch.operators.updates import around, clean, net
from contmatch.plans.query import FIXTURES
from contmatch.streaming.stream import Matcher
from tests.test_brute_force import QUERIES, brute_delta, case, frames, got


def test_reach():
    assert [FIXTURES[k].reach for k in ("qedge", "qpath3", "qpath4", "qtri", "qtail", "qstar3")] == [0, 1, 2, 1, 3, 1]


def test_reachable_part_is_enough(spark):
    q, (labels, edges, log) = QUERIES["labels"], case(11, n=9)
    # A far part that no update reaches.
    labels |= {v: v % 2 for v in range(20, 26)}
    edges |= {(20, 21): 0, (21, 22): 1, (23, 24): 0, (24, 25): 1}
    g, u = frames(spark, labels, edges, log)
    near = around(g, u, q).stored()
    assert near.edges.where("src >= 20").count() == 0
    assert got(engine.match_delta(near, u, q)) == brute_delta(labels, edges, log, q)[0]
    assert around(g, u, q, most=0) is g


def test_net_of_logs(spark):
    labels, edges, log = case(5)
    g, u = frames(spark, labels, edges, log)
    after = brute_delta(labels, edges, log, QUERIES["edge"])[1]
    assert {(r.src, r.dst): r.elabel for r in net(g.edges, clean(g, u)).collect()} == after
    assert net(g.edges, u.limit(0)).count() == len(edges)


def test_batches_of_files(spark, tmp_path):
    q, (labels, edges, log) = QUERIES["triangle"], case(8)
    g, u = frames(spark, labels, edges, log)
    rows = u.select("op", F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst"), "elabel", (F.lit("2024-01-01").cast("timestamp") + F.make_interval(secs=F.col("seq"))).alias("ts"), "seq")
    m = Matcher(spark, g, q, str(tmp_path / "state"), compact=2)
    for i in range(3):
        m.take(rows.where(f"seq > {5 * i} and seq <= {5 * i + 5}").drop("seq"), i)
    m.take(rows.where("seq > 10").drop("seq"), 2)  # a batch that is run again
    want, after = brute_delta(labels, edges, log, q)
    drop = lambda c: Counter({k[1:]: sum(n for j, n in c.items() if j[1:] == k[1:]) for k in c})
    assert drop(got(m.deltas())) == drop(want)
    assert {(r.src, r.dst): r.elabel for r in m.graph(3).edges.collect()} == after


def test_late_rows_are_kept_and_replayed(spark, tmp_path):
    q = QUERIES["edge"]
    g, _ = frames(spark, {v: 0 for v in range(6)}, {(0, 1): 0}, [(1, "+", 0, 1, 0)])
    log = "op string, src long, dst long, elabel int, ts string"
    rows = lambda *r: spark.createDataFrame(list(r), log).withColumn("ts", F.col("ts").cast("timestamp"))
    m = Matcher(spark, g, q, str(tmp_path / "state"))
    m.take(rows(("+", 1, 2, 0, "2024-01-01 10:00:00")), 0)
    m.take(rows(("+", 2, 3, 0, "2024-01-01 09:55:00"), ("+", 3, 4, 0, "2024-01-01 09:00:00")), 1)
    assert m.deltas().count() == 4
    m.replay(2)
    assert sorted({(min(r.u0, r.u1), max(r.u0, r.u1)) for r in m.deltas().collect()}) == [(1, 2), (2, 3), (3, 4)]
    assert m.graph(3).edges.count() == 4


def test_batches_with_a_live_index(spark):
    """Mixed batches one after another on one maintained graph and index equal permutation search; each batch's end too."""
    for name, seed in (("tail", 11), ("labels", 4)):
        q, (labels, edges, log) = QUERIES[name], case(seed)
        g, u = frames(spark, labels, edges, log)
        r = engine.Registered(g, q, settle=2)
        out = Counter()
        for lo, hi in ((0, 5), (5, 9), (9, 20)):
            out += got(r.batch(u.where(f"seq > {lo} and seq <= {hi}")))
        want, after = brute_delta(labels, edges, log, q)
        assert out == want
        assert {(x.src, x.dst): x.elabel for x in r.g.edges.collect()} == after
        fresh = gindex.build(r.g.lives(), g.vertices, q)
        assert got(r.index.cand.select("u", "v")) == got(fresh.cand.select("u", "v"))
        assert got(r.index.iarc) == got(fresh.iarc)


def test_a_batch_does_not_deal_out_the_graph(spark):
    """Edges, index arcs and candidates of the kept state meet small tables: no exchange lies over their scans."""
    labels, edges, log = case(11)
    g, u = frames(spark, labels, edges, log)
    q = QUERIES["tail"]
    index = gindex.build(g.lives(), g.vertices, q)
    plan = gindex.changes(index, g, u.limit(3), q).on(index).iarc._jdf.queryExecution().executedPlan().toString()
    assert "BroadcastHashJoin" in plan and "SortMergeJoin" not in plan


def test_a_batch_reads_what_the_pattern_joins_once(spark, monkeypatch):
    """Edges between other labels stay out of a batch, and the index during and after it come from one scan; a deletion
    under a wrong label takes the edge all the same, and the whole graph still gets every update."""
    labels = {0: 0, 1: 1, 2: 0, 3: 2, 4: 2, 5: 2}
    edges = {(0, 1): 0, (1, 2): 1, (3, 4): 0, (0, 3): 0}
    log = [(1, "-", 0, 1, 1), (2, "+", 3, 5, 0), (3, "-", 3, 4, 0), (4, "+", 1, 0, 0)]
    q = QUERIES["labels"]
    g, u = frames(spark, labels, edges, log)
    scanned, real = [], gindex.lifetimes
    monkeypatch.setattr(gindex, "lifetimes", lambda g, u: scanned.append({tuple(r) for r in g.edges.collect()}) or real(g, u))
    r = engine.Registered(g, q)
    delta = r.batch(u)
    assert scanned == [{(0, 1, 0), (1, 2, 1)}]
    want, after = brute_delta(labels, edges, log, q)
    assert len(want) == 2 and got(delta) == want
    assert {(x.src, x.dst): x.elabel for x in r.g.edges.collect()} == after
