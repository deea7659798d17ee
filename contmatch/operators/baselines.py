"""The compared methods: all begin their searches at the updated edge, or find everything and compare."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from contmatch.operators import enumerate as enum_
from contmatch.operators import gindex, lindex
from contmatch.operators.engine import columns, match_arcs, match_batch
from contmatch.operators.graph import FOREVER, PropertyGraph
from contmatch.operators.updates import apply, clean, lifetimes
from contmatch.plans.order import greedy, pivot_first
from contmatch.plans.query import QueryGraph
from contmatch.storage import written


def pivot_levels(u: DataFrame, vertices: DataFrame, index: gindex.GlobalIndex, q: QueryGraph, arc: tuple[int, int]) -> list[DataFrame]:
    """Prefixes (sid, seq, sign, u..) of the search that begins with the arc, after each further vertex."""
    a, b = arc
    s = lindex.seeds(u, vertices, index, q, arc)
    out = [s.withColumnsRenamed({"a": f"u{a}", "b": f"u{b}"})]
    phi = pivot_first({x: q.neighbours(x) for x in range(q.n)}, None, (a, b))
    for i, x in enumerate(phi[2:], 2):
        rows = out[-1]
        for k, w in enumerate(w for w in phi[:i] if w in q.neighbours(x)):
            arcs = index.arcs(w, x).select(F.col("v").alias(f"u{w}"), F.col("x").alias(f"u{x}"), "born", "died")
            rows = rows.join(arcs, [f"u{w}"] + [f"u{x}"] * (k > 0)).where(lindex.AROUND).drop("born", "died")
        out.append(rows.where(enum_.differ(q, x, list(phi[:i]))))
    return out


def framework(g: PropertyGraph, u: DataFrame, q: QueryGraph, filter: str = "nlf", rounds: int | None = 2) -> DataFrame:
    """The common frame of earlier methods: an index by some filter and one search for each query arc from its pivot."""
    u = written(clean(g, u), "updates")
    index = gindex.build(lifetimes(g, u), g.vertices, q, filter, rounds)
    each = [pivot_levels(u, g.vertices, index, q, arc)[-1].select("seq", "sign", *columns(q)) for arc in q.arcs()]
    return reduce(DataFrame.unionByName, each)


def pivot_search(g: PropertyGraph, u: DataFrame, q: QueryGraph) -> DataFrame:
    """Index-free delta joins: the arcs of the graph by labels alone."""
    u = written(clean(g, u), "updates")
    arcs = gindex.live_arcs(lifetimes(g, u), g.vertices)
    index = gindex.GlobalIndex(gindex.by_label(g.vertices, q), gindex.for_query(arcs, q))
    each = [pivot_levels(u, g.vertices, index, q, arc)[-1].select("seq", "sign", *columns(q)) for arc in q.arcs()]
    return reduce(DataFrame.unionByName, each)


def tree_filter(g: PropertyGraph, u: DataFrame, q: QueryGraph) -> DataFrame:
    """Candidates by a spanning tree of the pattern."""
    return framework(g, u, q, "tree")


def pair_filter(g: PropertyGraph, u: DataFrame, q: QueryGraph, rounds: int | None = 2) -> DataFrame:
    """Candidates with a candidate neighbour for every query neighbour."""
    return framework(g, u, q, "pair", rounds)


def recompute_delta(g: PropertyGraph, u: DataFrame, q: QueryGraph) -> DataFrame:
    """(sign, u0..) of a whole log by its definition: all embeddings before and after it, and their differences."""
    before = written(match_batch(g, q), "before")
    after = written(match_batch(apply(g, clean(g, u)), q), "after")
    return after.exceptAll(before).withColumn("sign", F.lit(1)).unionByName(before.exceptAll(after).withColumn("sign", F.lit(-1)))


def credited(rows: DataFrame, q: QueryGraph) -> DataFrame:
    """Embeddings with the time their edges share: +1 at its beginning, -1 at its end."""
    plus = rows.where("born > 0").select(F.col("born").alias("seq"), F.lit(1).alias("sign"), *columns(q))
    return plus.unionByName(rows.where(f"died < {FOREVER}").select(F.col("died").alias("seq"), F.lit(-1).alias("sign"), *columns(q)))


def full_then_filter(g: PropertyGraph, u: DataFrame, q: QueryGraph) -> DataFrame:
    """The best order over the whole graph; embeddings without an updated edge are found and thrown away."""
    index = gindex.build(lifetimes(g, written(clean(g, u), "updates")), g.vertices, q, "nlf")
    return credited(match_arcs(index, q, greedy({x: q.neighbours(x) for x in range(q.n)}), lives=True)[-1], q)


def join_tree(g: PropertyGraph, u: DataFrame, q: QueryGraph) -> DataFrame:
    """Materialised partial results: every prefix of a left-deep join is stored with its lives and extended."""
    index = gindex.build(lifetimes(g, written(clean(g, u), "updates")), g.vertices, q, "label")
    phi = greedy({x: q.neighbours(x) for x in range(q.n)})
    rows = None
    for i in range(2, q.n + 1):
        step = match_step(index, q, phi, i, rows)
        rows = written(step, "view")
    return credited(rows, q)


def match_step(index: gindex.GlobalIndex, q: QueryGraph, phi: tuple[int, ...], i: int, rows: DataFrame | None) -> DataFrame:
    """The view over the first i vertices of the order from that over i - 1."""
    if rows is None:
        rows = match_arcs(index, q, phi[:1], lives=True)[-1]
    u = phi[i - 1]
    for k, w in enumerate(w for w in phi[: i - 1] if w in q.neighbours(u)):
        arcs = index.arcs(w, u).select(F.col("v").alias(f"u{w}"), F.col("x").alias(f"u{u}"), F.col("born").alias("b2"), F.col("died").alias("d2"))
        rows = rows.join(arcs, [f"u{w}"] + [f"u{u}"] * (k > 0)).withColumns({"born": F.greatest("born", "b2"), "died": F.least("died", "d2")}).where("born < died").drop("b2", "d2")
    return rows.where(enum_.differ(q, u, list(phi[: i - 1])))
