"""Cost measures of the methods: times, partial results, candidates, updates processed, unsolved queries, speed-ups."""

from __future__ import annotations

import threading
import time
import uuid
from collections.abc import Callable
from dataclasses import dataclass
from functools import reduce

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from contmatch.operators import baselines, engine, gindex, lindex
from contmatch.operators import enumerate as enum_
from contmatch.operators.graph import PropertyGraph
from contmatch.operators.updates import apply, clean, lifetimes, pivots, relevant
from contmatch.plans.query import QueryGraph, automorphisms, orbits
from contmatch.storage import written

SCHEMA = "query_id string, method string, metric string, seq long, value double"


def timed(df: DataFrame) -> tuple[float, int]:
    """Seconds to run a plan and its rows."""
    began = time.perf_counter()
    n = df.count()
    return time.perf_counter() - began, n


@dataclass
class Run:
    query_id: str
    method: str
    seconds: float
    results: int
    processed: int
    total: int

    @property
    def solved(self) -> bool:
        return self.processed >= self.total


def within(spark: SparkSession, seconds: float, make: Callable[[], int]) -> int | None:
    """make(), or None if its Spark jobs are not over in time: they are then cancelled."""
    sc, group, done, late = spark.sparkContext, f"budget-{uuid.uuid4().hex}", threading.Event(), threading.Event()

    def watch() -> None:
        if not done.wait(max(0.0, seconds)):
            late.set()
            while not done.wait(0.05):  # a plan may begin further jobs
                sc.cancelJobGroup(group)

    before = {k: sc.getLocalProperty(k) for k in ("spark.jobGroup.id", "spark.job.description", "spark.job.interruptOnCancel")}
    watcher = threading.Thread(target=watch, daemon=True)
    sc.setJobGroup(group, "run with a time limit", True)
    watcher.start()
    try:
        out = make()
    except Exception:
        if not late.is_set():
            raise
        out = None
    finally:
        done.set()
        watcher.join()
        for k, v in before.items():
            sc.setLocalProperty(k, v)
    return None if late.is_set() else out


def run_with_budget(spark: SparkSession, method: str, run: Callable[[PropertyGraph, DataFrame], DataFrame], query_id: str, g: PropertyGraph, u: DataFrame, rel: DataFrame, limit_s: float = 60.0, chunks: int = 4) -> Run:
    """Process the log in ranges of its numbers until the time is over; the ranges done until then count.

    Each range runs on the graph that the ranges before it leave; bringing the graph there is not part of the time.
    """
    bounds = rel.agg(F.count("*").alias("n"), F.min("seq").alias("lo"), F.max("seq").alias("hi")).first()
    took, results, processed = 0.0, 0, 0
    if not bounds.n:
        return Run(query_id, method, 0.0, 0, 0, 0)
    step = (bounds.hi - bounds.lo + chunks) // chunks
    for i in range(chunks):
        lo, hi = (bounds.lo + i * step if i else None), (bounds.lo + (i + 1) * step if i < chunks - 1 else None)
        mine = (F.lit(True) if lo is None else F.col("seq") >= lo) & (F.lit(True) if hi is None else F.col("seq") < hi)
        part = written(u.where(mine), "range")
        began = time.perf_counter()
        n = within(spark, limit_s - took, lambda part=part, g=g: run(g, part).count())
        took += time.perf_counter() - began
        if n is None:
            break
        results += n
        processed += rel.where(mine).count()
        if hi is not None:
            g = apply(g, clean(g, part)).stored()
    return Run(query_id, method, took, results, processed, bounds.n)


def compare(g: PropertyGraph, u: DataFrame, queries: dict[str, QueryGraph], methods: dict[str, Callable], limit_s: float = 60.0, chunks: int = 4) -> list[Run]:
    """Each method on each pattern, over the relevant updates of one log."""
    out = []
    for query_id, q in queries.items():
        rel = written(relevant(u, q, g.vertices), "relevant")
        out += [run_with_budget(u.sparkSession, k, lambda before, part, f=f, q=q: f(before, part, q), query_id, g, u, rel, limit_s, chunks) for k, f in methods.items()]
    return out


def as_metrics(spark: SparkSession, runs: list[Run], hard: int = 10**9) -> DataFrame:
    """A row for each run and measure."""
    rows = []
    for r in runs:
        unsolved = float(not r.solved)
        rows += [(r.query_id, r.method, m, None, float(x)) for m, x in (("query_time", r.seconds), ("results", r.results), ("updates_processed", r.processed), ("relevant", r.total), ("unsolved", unsolved), ("hard_unsolved", float(unsolved and r.results < hard)), ("time_per_update", r.seconds / max(1, r.total)))]
    return spark.createDataFrame(rows, SCHEMA)


def average_query_time(m: DataFrame, denominator: str = "all") -> DataFrame:
    """By method: the time of the queries that every method solves over the number of all queries, or of those."""
    bad = m.where("metric = 'unsolved' and value > 0").select("query_id").distinct()
    size = m.select("query_id").distinct().agg(F.count("*").alias("size"))
    t = m.where("metric = 'query_time'").join(bad, "query_id", "left_anti").groupBy("method").agg(F.sum("value").alias("s"), F.count("*").alias("solved"))
    return t.crossJoin(size).select("method", (F.col("s") / F.col("size" if denominator == "all" else "solved")).alias("average_query_time"))


def speedup(m: DataFrame, method: str = "PM") -> DataFrame:
    """(query_id, other, speedup): the other's time over the method's."""
    t = m.where("metric = 'query_time'")
    a = t.where(F.col("method") == method).select("query_id", F.col("value").alias("own"))
    return t.where(F.col("method") != method).join(a, "query_id").select("query_id", F.col("method").alias("other"), (F.col("value") / F.col("own")).alias("speedup"))


def unsolved(m: DataFrame) -> DataFrame:
    return m.where("metric in ('unsolved', 'hard_unsolved')").groupBy("method").pivot("metric", ["unsolved", "hard_unsolved"]).agg(F.sum("value"))


def partials(g: PropertyGraph, u: DataFrame, q: QueryGraph, method: str = "PM", order: str = "greedy_size", dual: bool = False, filter: str = "nlf") -> DataFrame:
    """(pivot, level, n): prefixes after each vertex of the search, without the final results and without the pivot."""
    if method == "PM":
        ready = engine.prepare(g, u, q, engine.plan_of(q, dual=dual, order=order), filter)
        each = [(p, i, rows) for p, o in enumerate(ready.plan.orbits) for i, rows in enumerate(enum_.levels(ready.local, q, p, q.residual(*o.rep), ready.order(p))[:-1], 1)]
    else:
        u = written(clean(g, u), "updates")
        index = gindex.build(lifetimes(g, u), g.vertices, q, filter)
        each = [(p, i, rows) for p, a in enumerate(q.arcs()) for i, rows in enumerate(baselines.pivot_levels(u, g.vertices, index, q, a)[1:-1], 1)]
    return reduce(DataFrame.unionByName, [rows.agg(F.count("*").alias("n")).select(F.lit(p).alias("pivot"), F.lit(i).alias("level"), "n") for p, i, rows in each])


def partials_normalised(by_method: dict[str, DataFrame]) -> DataFrame:
    """(method, n, ratio_x100): all partial results by method, and their ratio to the least."""
    rows = reduce(DataFrame.unionByName, [df.agg(F.sum("n").alias("n")).select(F.lit(k).alias("method"), "n") for k, df in by_method.items()])
    return rows.withColumn("ratio_x100", F.floor(100 * F.col("n") / F.min("n").over(W.partitionBy(F.lit(1)))).cast("long"))  # a row for each method


def candidate_sizes(g: PropertyGraph, q: QueryGraph, filters=("label", "nlf", "pair")) -> DataFrame:
    """(filter, u, n): candidates of each query vertex on the graph as it stands."""
    each = [gindex.build(g.lives(), g.vertices, q, f).sizes().select(F.lit(f).alias("filter"), "u", "n") for f in filters]
    return reduce(DataFrame.unionByName, each)


def index_size(index: gindex.GlobalIndex) -> DataFrame:
    return index.cand.agg(F.count("*").alias("candidates")).crossJoin(index.iarc.agg(F.count("*").alias("arcs")))


def results_per_update(delta: DataFrame) -> DataFrame:
    return delta.groupBy("seq", "sign").agg(F.count("*").alias("n"))


def breakdown(g: PropertyGraph, u: DataFrame, q: QueryGraph) -> dict[str, float]:
    """Seconds per relevant update to bring the kept index up to date, to cut the local index, and to enumerate; and to
    have one result of each update, by searches that end there."""
    u = written(clean(g, u), "updates")
    n = max(1, relevant(u, q, g.vertices).count())
    index = gindex.build(g.lives(), g.vertices, q)
    t0 = time.perf_counter()
    gindex.changes(index, g, u, q)
    t1 = time.perf_counter()
    now = gindex.changes(index, g, u, q, during=True).on(index)
    t2 = time.perf_counter()
    plan = engine.plan_of(q)
    local = lindex.build(u, g.vertices, now, q, [o.rep for o in plan.orbits])
    ready = engine.Prepared(plan, now, local, local.sizes() if q.n > 2 else {})
    t3 = time.perf_counter()
    reduce(DataFrame.unionAll, [m.expand() for m in engine.bodies(ready)]).count()
    t4 = time.perf_counter()
    first = engine.Prepared(engine.plan_of(q, strategy="task"), now, local, ready.sizes)
    engine.limited(reduce(DataFrame.unionAll, [m.expand() for m in engine.bodies(first, first_k=1)]), q, 1).count()
    t5 = time.perf_counter()
    return {"index_update": (t1 - t0) / n, "local_index": (t3 - t2) / n, "enumeration": (t4 - t3) / n, "response": (t3 - t1 + t5 - t4) / n}


def dual_speedup(g: PropertyGraph, u: DataFrame, q: QueryGraph) -> float:
    """Time without dual matching over time with it, the global index not counted."""
    u = written(clean(g, u), "updates")
    index = gindex.build(lifetimes(g, u), g.vertices, q)
    took = []
    for dual in (False, True):
        began = time.perf_counter()
        ready = engine.prepare(g, u, q, engine.plan_of(q, dual=dual), index=index)
        reduce(DataFrame.unionAll, [m.expand() for m in engine.bodies(ready)]).count()
        took.append(time.perf_counter() - began)
    return took[0] / took[1]


def expected_dual_speedup(q: QueryGraph, granularity: str = "edge") -> float:
    """Query arcs or edges over orbits."""
    found = orbits(q, granularity)
    return sum(len(o.members) for o in found) / len(found)


def automorphism_census(spark: SparkSession, sets: dict[str, list[QueryGraph]]) -> DataFrame:
    """(query_set, queries, symmetric): how many patterns have an automorphism besides the identity."""
    rows = [(k, len(qs), sum(len(automorphisms(q)) > 1 for q in qs)) for k, qs in sets.items()]
    return spark.createDataFrame(rows, "query_set string, queries long, symmetric long")


def path_symmetry(shapes: DataFrame) -> DataFrame:
    """shapes(shape, orders) with the automorphisms, arc orbits and edge orbits of the path whose vertices have the letters for labels."""

    @F.pandas_udf("automorphisms long, arc_orbits long, edge_orbits long")
    def found(shape: pd.Series) -> pd.DataFrame:
        qs = [QueryGraph.of(map(ord, x), [(i, i + 1) for i in range(len(x) - 1)]) for x in shape]
        return pd.DataFrame([(len(automorphisms(q)), len(orbits(q)), len(orbits(q, "edge"))) for q in qs], columns=["automorphisms", "arc_orbits", "edge_orbits"])

    return shapes.withColumn("s", found("shape")).select("shape", "orders", "s.*")


def automorphisms_found(embeddings: DataFrame, q: QueryGraph) -> DataFrame:
    """(u0.., subgraphs): the permutations by which embeddings differ from the smallest one on the same subgraph, and on how many each is seen."""
    image = F.array_sort(F.array(*(F.struct(F.least(f"u{a}", f"u{b}"), F.greatest(f"u{a}", f"u{b}")) for a, b, _ in q.edges)))
    each = embeddings.groupBy(image.alias("image")).agg(F.array_sort(F.collect_list(F.array(*(f"u{i}" for i in range(q.n))))).alias("all"))
    turned = each.select(F.col("all")[0].alias("first"), F.explode("all").alias("us"))
    return turned.groupBy(*((F.array_position("first", F.col("us")[i]) - 1).alias(f"u{i}") for i in range(q.n))).agg(F.count("*").alias("subgraphs"))


def expected_searches(u: DataFrame, q: QueryGraph, vertices: DataFrame) -> DataFrame:
    """(granularity, searches, dual, ratio): seeds of a log on all query arcs, on one of each orbit, and their ratio. Of an
    edge orbit both orientations are tried, so it counts both arcs of its first edge."""
    p, rows = pivots(u, q, vertices), []
    arc = F.struct("ua", "ub")
    for k in ("edge", "arc"):
        reps = [o.rep for o in orbits(q, k)]
        mine = [F.struct(F.lit(a).alias("ua"), F.lit(b).alias("ub")) for a, b in reps + ([(b, a) for a, b in reps] if k == "edge" else [])]
        rows.append(F.struct(F.lit(k).alias("granularity"), F.col("searches"), F.col(f"on_{k}").alias("dual"), F.try_divide("searches", f"on_{k}").alias("ratio")))
        p = p.withColumn(f"is_{k}", arc.isin(mine))
    return p.agg(F.count("*").alias("searches"), F.count_if("is_edge").alias("on_edge"), F.count_if("is_arc").alias("on_arc")).select(F.inline(F.array(*rows)))
