"""The matchers: all embeddings of a pattern, and those that each update brings or takes.

match_delta: lives of the edges in the batch, the global index over them, orbits of the pattern's arcs, the local index
of one arc of each orbit, the pattern without that arc's ends enumerated in any order, the ends put back, the other
arcs of the orbit by renaming. Every update of the batch is a key in the same plans; nothing loops over updates.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from contmatch.operators import dual as dual_
from contmatch.operators import enumerate as enum_
from contmatch.operators import gindex, lindex
from contmatch.operators.graph import PropertyGraph
from contmatch.operators.updates import apply, clean, lifetimes, net
from contmatch.plans.order import ORDERS
from contmatch.plans.query import Orbit, QueryGraph, orbits
from contmatch.storage import settled, written


def columns(q: QueryGraph) -> list[str]:
    return [f"u{i}" for i in range(q.n)]


def match_arcs(index: gindex.GlobalIndex, q: QueryGraph, phi: tuple[int, ...], lives: bool = False) -> list[DataFrame]:
    """Prefixes of all embeddings in the index after each vertex of the order; lives: with the time they have in common."""
    span = ["born", "died"] if lives else []
    out = [index.of(phi[0]).select(F.col("v").alias(f"u{phi[0]}"), *([F.lit(0).cast("long").alias("born"), F.lit(2**62).cast("long").alias("died")] if lives else []))]
    for i, u in enumerate(phi[1:], 1):
        back = [w for w in phi[:i] if w in q.neighbours(u)]
        rows = out[-1]
        if not back:
            raise ValueError("the order must be connected")
        for k, w in enumerate(back):
            arcs = index.arcs(w, u).select(F.col("v").alias(f"u{w}"), F.col("x").alias(f"u{u}"), F.col("born").alias("b2"), F.col("died").alias("d2"))
            keys = [f"u{w}"] + [f"u{u}"] * (k > 0)
            if lives:
                rows = rows.join(arcs, keys).withColumns({"born": F.greatest("born", "b2"), "died": F.least("died", "d2")}).where("born < died").drop("b2", "d2")
            else:
                rows = rows.join(arcs.drop("b2", "d2"), keys, "left_semi" if k else "inner")
        out.append(rows.where(enum_.differ(q, u, list(phi[:i]))).select(*(f"u{w}" for w in phi[: i + 1]), *span))
    return out


def match_batch(g: PropertyGraph, q: QueryGraph, order: str = "greedy", index: str = "nlf", symmetry: str = "all", count_only: bool = False, built: gindex.GlobalIndex | None = None) -> DataFrame:
    """All embeddings u0.. of q in g; symmetry='break' gives one for each subgraph."""
    built = built or gindex.build(g.lives(), g.vertices, q, index)
    adjacent = {u: q.neighbours(u) for u in range(q.n)}
    sizes = {r.u: r.n for r in built.sizes().collect()} if order != "greedy" else None
    rows = match_arcs(built, q, ORDERS[order](adjacent, sizes))[-1]
    for u, w in breaks(q) if symmetry == "break" else ():
        rows = rows.where(F.col(f"u{u}") < F.col(f"u{w}"))
    return rows.agg(F.count("*").alias("n")) if count_only else rows.select(*columns(q))


def breaks(q: QueryGraph) -> list[tuple[int, int]]:
    """Orders u < w between data vertices that leave one embedding of each subgraph."""
    from contmatch.plans.query import automorphisms

    perms, out = automorphisms(q), []
    for u in range(q.n):
        images = {p[u] for p in perms}
        out += [(u, w) for w in sorted(images - {u})]
        perms = [p for p in perms if p[u] == u]
    return out


@dataclass(frozen=True)
class MatchPlan:
    """What match_delta will run, made on the driver."""

    query: QueryGraph
    orbits: list[Orbit]
    both: bool
    order: str
    strategy: str

    def explain(self) -> str:
        lines = [f"{len(self.orbits)} searches for {sum(len(o.members) for o in self.orbits)} arcs, order {self.order}, strategy {self.strategy}"]
        lines += [f"  pivot {o.rep}: residual {self.query.residual(*o.rep)}, members {[a for a, _ in o.members]}" for o in self.orbits]
        return "\n".join(lines)


def plan_of(q: QueryGraph, dual: bool = True, granularity: str = "arc", order: str = "greedy_size", strategy: str = "join") -> MatchPlan:
    found = orbits(q, granularity)
    if not dual:
        found = [Orbit(a, ((a, tuple(range(q.n))),)) for o in found for a, _ in o.members]
    return MatchPlan(q, found, granularity == "edge", order, strategy)


@dataclass(frozen=True)
class Prepared:
    """The batch's lives, global index and local index, ready to be enumerated."""

    plan: MatchPlan
    index: gindex.GlobalIndex
    local: lindex.LocalIndex
    sizes: dict[int, dict[int, int]]

    def order(self, p: int) -> tuple[int, ...]:
        adjacent = self.plan.query.residual(*self.plan.orbits[p].rep)
        return ORDERS[self.plan.order](adjacent, self.sizes.get(p, {}))


def prepare(g: PropertyGraph, u: DataFrame, q: QueryGraph, plan: MatchPlan, filter: str = "nlf", ops: str = "+-", index: gindex.GlobalIndex | None = None, during: gindex.GlobalIndex | None = None) -> Prepared:
    """index: that of g, kept from batch to batch; without one it is built from all edges that the pattern can use. during: that of every edge
    alive at any time of u, which is then clean and stored."""
    if during is None:
        log, part = u, g if index else PropertyGraph(g.vertices, gindex.own_part(g.edges, g.vertices, q))
        u = settled(lambda: clean(part, log if index else gindex.own_part(log, g.vertices, q)), "updates")
        if index:
            during = gindex.changes(index, g, u, q, filter, during=True).on(index)
        else:
            during = gindex.build(lifetimes(PropertyGraph(g.vertices, part.edges.where(gindex.own_label(q))), u.where(gindex.own_label(q))), g.vertices, q, filter)
    mine = u if ops == "+-" else u.where(F.col("op") == ops)
    local = lindex.build(mine, g.vertices, during, q, [o.rep for o in plan.orbits], plan.both)
    return Prepared(plan, during, local, local.sizes() if plan.order != "greedy" and q.n > 2 else {})


def bodies(ready: Prepared, first_k: int | None = None) -> list[dual_.MultiHeader]:
    """By orbit: one body of delta embeddings and its headers."""
    q, out = ready.plan.query, []
    for p, o in enumerate(ready.plan.orbits):
        a, b = o.rep
        s = ready.local.seeds.where(F.col("p") == p).select("sid", "seq", "sign", F.col("a").alias(f"u{a}"), F.col("b").alias(f"u{b}"))
        if q.n > 2:
            s = s.join(enum_.run(ready.local, q, p, q.residual(a, b), ready.order(p), ready.plan.strategy, first_k), "sid")
        out.append(dual_.with_headers(s.select("seq", "sign", *columns(q)), o))
    return out


def match_delta(g: PropertyGraph, u: DataFrame, q: QueryGraph, reduction: bool = True, dual: bool = True, granularity: str = "arc", order: str = "greedy_size", strategy: str = "join", ops: str = "+-", first_k: int | None = None, filter: str = "nlf", index: gindex.GlobalIndex | None = None, during: gindex.GlobalIndex | None = None) -> DataFrame:
    """(seq, sign, u0..): the embeddings that each update of the log brings (1) or takes (-1).

    reduction=False begins every search at the updated edge, as earlier methods do. first_k: at most so many of each
    update; a search in tasks ends at them. index: the index of g, if it is at hand; during: as in prepare().
    """
    if not reduction:
        from contmatch.operators.baselines import framework

        return framework(g, u, q, filter)
    ready = prepare(g, u, q, plan_of(q, dual, granularity, order, strategy), filter, ops, index, during)
    rows = reduce(DataFrame.unionAll, [m.expand() for m in bodies(ready, first_k)])
    return limited(rows, q, first_k) if first_k else rows


def limited(rows: DataFrame, q: QueryGraph, k: int) -> DataFrame:
    """At most k embeddings of each update; its searches have given at most k each."""
    w = W.partitionBy("seq", "sign").orderBy(*columns(q))
    return rows.withColumn("__k", F.row_number().over(w)).where(F.col("__k") <= k).drop("__k")


class Registered:
    """A pattern watched over batches of updates: the graph and its index live on from one batch to the next.

    Edges between labels that the pattern does not join can neither be in an embedding nor count for a candidate: a batch
    reads the others only, `part`, and its log is cut to match. It tests the ends of its updates again and lays their
    candidates and arcs over the index; part and index are scanned against tables of the batch's size. Once in `settle`
    batches the layers are written as one table. The whole graph `g` gets the logs when it is asked for.
    """

    def __init__(self, g: PropertyGraph, q: QueryGraph, filter: str = "nlf", settle: int = 8, **how) -> None:
        self.q, self.filter, self.settle, self.how, self.batches = q, filter, settle, how, 0
        self._whole, self._logs = g, []
        self.part = PropertyGraph(g.vertices, written(gindex.between_labels(g.edges, g.vertices, q), "part"))
        self.index = gindex.build(PropertyGraph(g.vertices, self.part.edges.where(gindex.own_label(q))).lives(), g.vertices, q, filter)

    @property
    def g(self) -> PropertyGraph:
        """The whole graph after all batches so far."""
        for u in self._logs:
            self._whole = PropertyGraph(self._whole.vertices, written(net(self._whole.edges, written(clean(self._whole, u), "updates")), "edges"))
        self._logs = []
        return self._whole

    def batch(self, u: DataFrame) -> DataFrame:
        """The delta of a log, which continues those before it."""
        u = written(u, "batch")
        self._logs.append(u)
        g = self.part
        u = written(clean(g, gindex.between_labels(u, g.vertices, self.q)), "updates")
        fit = written(u.where(gindex.own_label(self.q)), "fit")
        during, after = gindex.both_changes(self.index, g, fit, self.q, self.filter)
        delta = match_delta(g, fit, self.q, filter=self.filter, during=during.on(self.index).stored(), **self.how)
        self.index = after.on(self.index)
        self.part = PropertyGraph(g.vertices, net(g.edges, u))
        self.batches += 1
        if self.batches % self.settle == 0:
            self.index, self.part = self.index.stored(), PropertyGraph(g.vertices, written(self.part.edges, "part"))
        return delta


def match_many(g: PropertyGraph, u: DataFrame, queries: dict[str, QueryGraph], **how) -> DataFrame:
    """(query_id, seq, sign, vertices) for several patterns over one cleaned log."""
    u = written(clean(g, u), "updates")
    each = [match_delta(g, u, q, **how).select(F.lit(k).alias("query_id"), "seq", "sign", F.array(*columns(q)).alias("vertices")) for k, q in queries.items()]
    return reduce(DataFrame.unionByName, each)


def counts(g: PropertyGraph, u: DataFrame, q: QueryGraph, **how) -> DataFrame:
    """(seq, sign, n) from bodies and numbers of headers alone."""
    ready = prepare(g, u, q, plan_of(q, **how))
    each = reduce(DataFrame.unionByName, [m.per_update() for m in bodies(ready)])
    return each.groupBy("seq", "sign").agg(F.sum("n").alias("n"))


def replay(g: PropertyGraph, u: DataFrame, q: QueryGraph, **how) -> DataFrame:
    """One update after the other: apply, then search for an insertion; search, then apply for a deletion. For tests."""
    out = []
    for r in u.orderBy("seq").collect():
        one = u.where(F.col("seq") == r.seq)
        out.append(match_delta(g, one, q, **how))
        g = apply(g, clean(g, one)).stored()
    return reduce(DataFrame.unionByName, out)
