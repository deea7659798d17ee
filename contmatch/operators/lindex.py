"""The local index: for every update and pivot arc, candidates of the other query vertices and the arcs between them.

A seed is an update's edge laid on a query arc (sid names it; sid div 2 is the update's number). Rows are long tables
keyed by sid, so the regions of all updates of a batch are cut out of the global index together. Candidates of vertices
next to the pivot are index neighbours of its ends, without the ends; they are pruned along an ascending order of
sizes; the other vertices' candidates are reached from those that have some. Of all lists that a candidate must be in,
the shortest make the rows and the others test them. Pruning goes one way, so the index is
complete, and enumeration makes it exact.
"""

from __future__ import annotations

from collections.abc import Mapping
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from contmatch.operators.gindex import GlobalIndex
from contmatch.operators.updates import oriented
from contmatch.plans.order import delta_sequence, remote_sequence
from contmatch.plans.query import Arc, QueryGraph
from contmatch.storage import sent, small, written

#: An arc lives strictly around the update of a seed.
AROUND = "born < shiftright(sid, 1) and died > shiftright(sid, 1)"


def seeds(u: DataFrame, vertices: DataFrame, index: GlobalIndex, q: QueryGraph, arc: Arc, both: bool = False) -> DataFrame:
    """(sid, seq, sign, a, b): updates whose ends are candidates of the arc's ends and whose labels fit."""
    ua, ub = arc
    e = q.elabel[arc]
    o = oriented(u, vertices, both).where((F.col("alabel") == q.vlabels[ua]) & (F.col("blabel") == q.vlabels[ub]) & (F.lit(True) if e is None else F.col("elabel") == e))
    return o.join(index.of(ua).withColumnRenamed("v", "a"), "a", "left_semi").join(index.of(ub).withColumnRenamed("v", "b"), "b", "left_semi").select("sid", "seq", "sign", "a", "b")


def all_seeds(u: DataFrame, vertices: DataFrame, index: GlobalIndex, q: QueryGraph, arcs: list[Arc], both: bool = False) -> DataFrame:
    """(p, sid, seq, sign, a, b): the seeds of every pivot arc p, in one plan."""
    rows = [(p, a, b, q.vlabels[a], q.vlabels[b], q.elabel[a, b]) for p, (a, b) in enumerate(arcs)]
    t = F.broadcast(small(u.sparkSession, rows, "p int, ua int, ub int, la int, lb int, le int"))  # of the pattern's size
    o = oriented(u, vertices, both)
    fit = o.join(t, (o.alabel == t.la) & (o.blabel == t.lb) & (t.le.isNull() | (o.elabel == t.le))).select("p", "ua", "ub", "sid", "seq", "sign", "a", "b")
    for end, v in (("ua", "a"), ("ub", "b")):
        fit = fit.join(index.cand.select(F.col("u").alias(end), F.col("v").alias(v)), [end, v], "left_semi")
    return fit.select("p", "sid", "seq", "sign", "a", "b")


def next_to(q: QueryGraph, arcs: list[Arc]) -> list[tuple[int, int, int, int, int]]:
    """(p, side, end, u, wanted): the vertices next to the ends of each pivot p, and to how many of both each is."""
    return [(p, side, end, u, sum(e in q.neighbours(u) for e in arc)) for p, arc in enumerate(arcs) for u in q.residual(*arc) for side, end in enumerate(arc) if end in q.neighbours(u)]


def asked(s: DataFrame, steps: list[tuple[int, int, int, int, int]], *on: str) -> DataFrame:
    """s laid on the steps, v being the pivot's end that a step goes out from."""
    t = F.broadcast(small(s.sparkSession, steps, "p int, side int, end int, to int, wanted int"))  # of the pattern's size
    return s.join(t, ["p", *on]).withColumn("v", F.when(F.col("side") == 0, F.col("a")).otherwise(F.col("b")))


def adjacent(s: DataFrame, index: GlobalIndex, q: QueryGraph, arcs: list[Arc], only: list[tuple[int, int]] | None = None) -> DataFrame:
    """(p, sid, a, b, u, v): candidates of the vertices next to the pivots, of all pivot arcs p in one join; only: of these (p, u).

    A vertex next to both ends must be in the lists of both: it then comes twice.
    """
    i = index.iarc.withColumnsRenamed({"u": "end", "w": "to"})
    steps = [x for x in next_to(q, arcs) if only is None or (x[0], x[3]) in only]
    hit = asked(s, steps).join(i, ["end", "to", "v"]).where(AROUND).where("x <> a and x <> b").select("p", "sid", "a", "b", F.col("to").alias("u"), F.col("x").alias("v"), "end", "wanted").distinct()
    return hit.groupBy("p", "sid", "a", "b", "u", "v", "wanted").agg(F.count("*").alias("n")).where("n = wanted").select("p", "sid", "a", "b", "u", "v")


def degrees(index: GlobalIndex) -> DataFrame:
    """(u, w, v, n): how many arcs go from a candidate v of u to candidates of w."""
    return index.iarc.groupBy("u", "w", "v").agg(F.count("*").alias("n"))


def end_sizes(s: DataFrame, degree: DataFrame, q: QueryGraph, arcs: list[Arc]) -> dict[tuple[int, int, int], int]:
    """By (p, end, u), how many arcs go from the seeds' ends to u: counted, not made into rows."""
    steps = next_to(q, arcs)
    ends = asked(s, steps).groupBy("p", "end", "to", "v").agg(F.count("*").alias("m"))
    found = ends.join(degree.withColumnsRenamed({"u": "end", "w": "to"}), ["end", "to", "v"]).groupBy("p", "end", "to").agg(F.sum(F.col("n") * F.col("m")).alias("n"))
    return {(p, end, u): 0 for p, _, end, u, _ in steps} | {(r.p, r.end, r.to): r.n for r in found.collect()}


def known_sizes(done: DataFrame, degree: DataFrame, steps: list[tuple[int, int, int]]) -> dict[tuple[int, int, int], int]:
    """By step (p, known, u), how many arcs go from the known vertex's candidates to u."""
    t = F.broadcast(small(done.sparkSession, steps, "p int, u int, w int"))
    found = done.join(t, ["p", "u"]).groupBy("p", "u", "w", "v").agg(F.count("*").alias("m")).join(degree, ["u", "w", "v"]).groupBy("p", "u", "w").agg(F.sum(F.col("n") * F.col("m")).alias("n"))
    return dict.fromkeys(steps, 0) | {(r.p, r.u, r.w): r.n for r in found.collect()}


def pair_sizes(new: DataFrame, done: DataFrame, steps: list[tuple[int, int, int]]) -> dict[tuple[int, int, int], int]:
    """By step (p, known, u), the pairs of a candidate of the known vertex and one of u that a seed has."""
    t = F.broadcast(small(done.sparkSession, [(p, w) for p, w, _ in steps], "p int, u int"))
    known = done.join(t, ["p", "u"]).groupBy("p", "sid", "u").agg(F.count("*").alias("n"))
    found = known.join(new.groupBy("p", "sid").agg(F.count("*").alias("m")), ["p", "sid"]).groupBy("p", "u").agg(F.sum(F.col("n") * F.col("m")).alias("n"))
    sizes = {(r.p, r.u): r.n for r in found.collect()}
    return {(p, w, x): sizes.get((p, w), 0) for p, w, x in steps}


def among(index: GlobalIndex, pairs: set[tuple[int, int]]) -> DataFrame:
    """The index's arcs of these (u, w)."""
    return index.iarc.where(reduce(Column.__or__, [(F.col("u") == u) & (F.col("w") == w) for u, w in sorted(pairs)]))


def from_ends(s: DataFrame, index: GlobalIndex, q: QueryGraph, arcs: list[Arc], steps: list[tuple[int, int, int]]) -> DataFrame:
    """(p, sid, a, b, u, v): u's index neighbours of a pivot's end, for the steps (p, end, u)."""
    i = among(index, {(end, u) for _, end, u in steps}).withColumnsRenamed({"u": "end", "w": "to"})
    mine = [x for x in next_to(q, arcs) if (x[0], x[2], x[3]) in steps]
    return asked(s, mine).join(i, ["end", "to", "v"]).where(AROUND).where("x <> a and x <> b").select("p", "sid", "a", "b", F.col("to").alias("u"), F.col("x").alias("v"))


def from_known(done: DataFrame, index: GlobalIndex, steps: list[tuple[int, int, int]]) -> DataFrame:
    """(p, sid, a, b, u, w, v, x): the arcs from candidates of a known vertex u to w, for the steps (p, u, w)."""
    t = F.broadcast(small(done.sparkSession, steps, "p int, u int, w int"))
    i = among(index, {(u, w) for _, u, w in steps})
    return done.join(t, ["p", "u"]).join(i, ["u", "w", "v"]).where(AROUND).where("x <> a and x <> b").select("p", "sid", "a", "b", "u", "w", "v", "x")


def touching(new: DataFrame, index: GlobalIndex, q: QueryGraph, arcs: list[Arc], steps: list[tuple[int, int, int]]) -> DataFrame:
    """Those of the candidates (p, sid, a, b, u, v) that have arcs to the pivot's ends of the steps (p, end, u), one or two for each p."""
    i = among(index, {(end, u) for _, end, u in steps}).withColumnsRenamed({"u": "end", "w": "to"})
    mine = [(*x[:4], sum(y[0] == x[0] for y in steps)) for x in next_to(q, arcs) if (x[0], x[2], x[3]) in steps]
    met = asked(new.withColumnsRenamed({"u": "to", "v": "x"}), mine, "to").join(i, ["end", "to", "v", "x"]).where(AROUND)
    met = met.select("p", "sid", "a", "b", F.col("to").alias("u"), F.col("x").alias("v"), "wanted")
    if max(x[4] for x in mine) > 1:
        met = met.groupBy("p", "sid", "a", "b", "u", "v", "wanted").agg(F.count("*").alias("n")).where("n = wanted")
    return met.select("p", "sid", "a", "b", "u", "v")


def linked(new: DataFrame, done: DataFrame, index: GlobalIndex, steps: list[tuple[int, int, int]], arc_sizes: Mapping[tuple[int, int, int], int]) -> DataFrame:
    """(p, sid, a, b, u, w, v, x): the arcs from candidates of known vertices u to the candidates of w in the stored table
    new, for the steps (p, u, w): from all pairs of the two that a seed has, or from all arcs of the known ones, whichever are fewer."""
    spark, pairs = new.sparkSession, pair_sizes(new, done, steps)
    tested = [x for x in steps if pairs[x] <= arc_sizes[x]]
    others = [x for x in steps if x not in tested]
    to, parts = new.select("p", "sid", F.col("u").alias("w"), F.col("v").alias("x")), []
    if tested:
        t = F.broadcast(small(spark, tested, "p int, u int, w int"))
        both = done.join(t, ["p", "u"]).join(to, ["p", "sid", "w"])
        met = both.join(among(index, {x[1:] for x in tested}), ["u", "w", "v", "x"]).where(AROUND)
        parts.append(met.select("p", "sid", "a", "b", "u", "w", "v", "x"))
    if others:
        parts.append(from_known(done, index, others).join(to, ["p", "sid", "w", "x"], "left_semi").select("p", "sid", "a", "b", "u", "w", "v", "x"))
    return reduce(DataFrame.unionByName, parts)


def sequences(near: dict[int, list[int]], q: QueryGraph, arcs: list[Arc], sizes: Mapping[tuple[int, int], int]) -> list[list[int]]:
    """By pivot, the vertices in the order in which their candidates become final: near ones by size, then the others."""
    out = []
    for p, arc in enumerate(arcs):
        first = delta_sequence(near[p], {u: sizes.get((p, u), 0) for u in near[p]})
        out.append(first + remote_sequence(q.residual(*arc), first))
    return out


@dataclass(frozen=True)
class LocalIndex:
    """Of all pivot arcs p: seeds(p, sid, seq, sign, a, b), lcand(p, sid, u, v), larc(p, sid, u, w, v, x)."""

    seeds: DataFrame
    lcand: DataFrame
    larc: DataFrame

    def sizes(self) -> dict[int, dict[int, int]]:
        """Candidates by pivot and query vertex; a row for each."""
        out: dict[int, dict[int, int]] = {}
        for r in self.lcand.groupBy("p", "u").agg(F.count("*").alias("n")).collect():
            out.setdefault(r.p, {})[r.u] = r.n
        return out

    def region(self, seq: int) -> DataFrame:
        return self.larc.where(F.shiftright("sid", 1) == seq)

    def region_sizes(self) -> DataFrame:
        """Rows of the region of each pivot and seed."""
        rows = self.lcand.select("p", "sid").unionByName(self.larc.select("p", "sid"))
        return rows.groupBy("p", "sid").agg(F.count("*").alias("n"))


def build(u: DataFrame, vertices: DataFrame, index: GlobalIndex, q: QueryGraph, arcs: list[Arc], both: bool = False, delta: str = "batch") -> LocalIndex:
    """The local index of the given pivot arcs for all updates of a batch.

    delta: where the pruning order's sizes come from: 'batch' counts them, 'none' takes the query's order.
    """
    ends = written(u.select(F.explode(F.array("src", "dst")).alias("v")).distinct(), "ends")
    own = written(vertices.join(sent(ends), "v", "left_semi"), "labels")
    stored = written(all_seeds(u, own, index, q, arcs, both), "seeds")
    spark = u.sparkSession
    if q.n == 2:
        return LocalIndex(stored, small(spark, [], "p int, sid long, u int, v long"), small(spark, [], "p int, sid long, u int, w int, v long, x long"))
    # All pivots advance together: the number of joins grows with that of vertices, not of pivots.
    degree = written(degrees(index), "degrees")
    by_end = end_sizes(stored, degree, q, arcs)
    near = {p: [x for x in q.residual(*arc) if any(e in q.neighbours(x) for e in arc)] for p, arc in enumerate(arcs)}
    least = {(p, x): min(by_end[p, e, x] for e in arc if (p, e, x) in by_end) for p, arc in enumerate(arcs) for x in near[p]}
    order = sequences(near, q, arcs, least if delta == "batch" else {})
    done, links = [], []
    for r in range(q.n - 2):
        ends = {(p, arc[i], order[p][r]) for p, arc in enumerate(arcs) for i in (0, 1) if arc[i] in q.neighbours(order[p][r])}
        known = {(p, w, order[p][r]) for p, arc in enumerate(arcs) for w in q.residual(*arc)[order[p][r]] if w in order[p][:r]}
        have = reduce(DataFrame.unionByName, done) if done else None
        by_arc = known_sizes(have, degree, sorted(known)) if known else {}
        # Candidates come from the shortest lists around, those of a pivot's end or of a known vertex; the others test them.
        kinds: dict[tuple[bool, bool, bool], list[int]] = {}
        source = {}
        for p in range(len(arcs)):
            found = [(by_end[x], 0, x) for x in ends if x[0] == p] + [(by_arc[x], 1, x) for x in known if x[0] == p]
            if not found:
                raise ValueError("the pattern is not connected")
            _, of_known, source[p] = min(found)
            kinds.setdefault((bool(of_known), any(x[0] == p and (of_known or x != source[p]) for x in ends), any(x[0] == p and not (of_known and x == source[p]) for x in known)), []).append(p)
        parts = []
        for (of_known, test_ends, test_known), mine in kinds.items():
            first = [source[p] for p in mine]
            if of_known:
                link = written(from_known(have, index, first), "links")
                links.append(link)
                new = link.select("p", "sid", "a", "b", F.col("w").alias("u"), F.col("x").alias("v")).distinct()
            else:
                new = from_ends(stored, index, q, arcs, first)
            if test_ends:
                new = touching(new, index, q, arcs, sorted(x for x in ends if x[0] in mine and (of_known or x not in first)))
            if test_known:
                steps = sorted(x for x in known if x[0] in mine and not (of_known and x in first))
                link = written(linked(written(new, "new"), have, index, steps, by_arc), "links")
                links.append(link)
                wanted = F.broadcast(small(spark, [(p, sum(x[0] == p for x in steps)) for p in mine], "p int, wanted long"))
                new = link.select("p", "sid", "a", "b", "u", F.col("w").alias("to"), F.col("x").alias("v")).distinct()
                new = new.groupBy("p", "sid", "a", "b", F.col("to").alias("u"), "v").agg(F.count("*").alias("n")).join(wanted, "p").where("n = wanted")
            parts.append(new.select("p", "sid", "a", "b", "u", "v"))
        done.append(written(reduce(DataFrame.unionByName, parts), "done"))
    lcand = reduce(DataFrame.unionByName, done).select("p", "sid", "u", "v")
    # Seeds with an empty set are over.
    full = lcand.select("p", "sid", "u").distinct().groupBy("p", "sid").agg(F.count("*").alias("n")).where(f"n = {q.n - 2}").select("p", "sid")
    lcand = written(lcand.join(full, ["p", "sid"], "left_semi").select("p", "sid", "u", "v"), "lcand")
    if not links:
        return LocalIndex(stored, lcand, small(spark, [], "p int, sid long, u int, w int, v long, x long"))
    larc = reduce(DataFrame.unionByName, links).join(lcand, ["p", "sid", "u", "v"], "left_semi")
    larc = larc.join(lcand.withColumnsRenamed({"u": "w", "v": "x"}), ["p", "sid", "w", "x"], "left_semi")
    larc = written(larc.select("p", "sid", "u", "w", "v", "x"), "larc")
    back = larc.select("p", "sid", F.col("w").alias("u"), F.col("u").alias("w"), F.col("x").alias("v"), F.col("v").alias("x"))
    return LocalIndex(stored, lcand, larc.unionByName(back))


def incomplete(local: LocalIndex, delta: DataFrame, q: QueryGraph, arcs: list[Arc]) -> DataFrame:
    """Mappings of delta embeddings (of the pivots' own edges) that the local index lacks: empty if it is complete."""
    out = []
    for p, (a, b) in enumerate(arcs):
        s = local.seeds.where(F.col("p") == p)
        d = delta.join(s, (delta.seq == s.seq) & (delta[f"u{a}"] == s.a) & (delta[f"u{b}"] == s.b))
        for x in q.residual(a, b):
            have = local.lcand.where((F.col("p") == p) & (F.col("u") == x)).select("sid", "v")
            out.append(d.select("sid", F.col(f"u{x}").alias("v"), F.lit(x).alias("u")).distinct().join(have, ["sid", "v"], "left_anti"))
    return reduce(DataFrame.unionByName, out)
