"""The global index: candidates of each query vertex and the data arcs between candidates, kept as tables.

cand(u, v) holds every v that may stand for u in any embedding of the batch; iarc(u, w, v, x, born, died) every arc
between candidates of two adjacent query vertices, in both directions, with its life. Filters: 'label' (vertex labels),
'nlf' (at least as many neighbours of each label as the query vertex has), 'pair' (a candidate neighbour for each query
neighbour, in rounds or until nothing changes), 'nlf+pair', 'tree' (the pair rule along a spanning tree, leaves to root
and back).
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from contmatch.operators.graph import FOREVER, PropertyGraph, both_ways, labelled
from contmatch.operators.updates import lifetimes
from contmatch.plans.query import QueryGraph
from contmatch.storage import SENT, mark, sent, small, sweep, written

#: Vertices with labels that a pattern lacks up to which they are sent to every task; with more, edges meet all vertices' labels by shuffles.
STRANGE = 2 * SENT


def live_arcs(lives: DataFrame, vertices: DataFrame) -> DataFrame:
    """(v, x, elabel, born, died, vlabel, xlabel) of every life, in both directions."""
    return labelled(both_ways(lives, "born", "died"), vertices)


def for_query(arcs: DataFrame, q: QueryGraph) -> DataFrame:
    """arcs whose labels fit a query arc, once for each such arc (u, w): one scan against a table of the query's size."""
    rows = [(u, w, q.vlabels[u], q.vlabels[w], q.elabel[u, w]) for u, w in q.arcs()]
    t = F.broadcast(small(arcs.sparkSession, rows, "u int, w int, la int, lb int, le int"))
    return arcs.join(t, (arcs.vlabel == t.la) & (arcs.xlabel == t.lb) & (t.le.isNull() | (arcs.elabel == t.le))).select("u", "w", "v", "x", "born", "died")


def own_label(q: QueryGraph) -> Column:
    """A test of edges: a query edge asks for their label."""
    asked = {e for _, _, e in q.edges}
    return F.lit(True) if None in asked else F.col("elabel").isin(*sorted(asked))


def between_labels(edges: DataFrame, vertices: DataFrame, q: QueryGraph) -> DataFrame:
    """The edges or updates whose ends have the labels of a query edge's ends; no other is counted for a candidate or indexed."""
    own = sent(vertices.where(F.col("vlabel").isin(*sorted(set(q.vlabels)))))
    a, b = own.select(F.col("v").alias("src"), F.col("vlabel").alias("la")), own.select(F.col("v").alias("dst"), F.col("vlabel").alias("lb"))
    t = small(edges.sparkSession, sorted({(q.vlabels[u], q.vlabels[w]) for u, w in q.arcs()}), "la int, lb int")
    return edges.join(a, "src").join(b, "dst").join(F.broadcast(t), ["la", "lb"], "left_semi").select(*edges.columns)


def own_part(edges: DataFrame, vertices: DataFrame, q: QueryGraph) -> DataFrame:
    """The edges or updates without those that have an end whose label no query vertex has; other vertices' labels are
    not looked at. The strange vertices are sent to the edges while they are few."""
    strange = vertices.where(~F.col("vlabel").isin(*sorted(set(q.vlabels)))).select("v")
    n = strange.count()
    if n > STRANGE:
        return between_labels(edges, vertices, q)
    for end in ("src", "dst") if n else ():
        edges = edges.join(F.broadcast(strange.withColumnRenamed("v", end)), end, "left_anti").select(*edges.columns)
    return edges


def labelled_lives(lives: DataFrame, vertices: DataFrame, q: QueryGraph) -> DataFrame:
    """(src, dst, elabel, born, died, la, lb): the lives that fit a query edge, with the labels of both ends."""
    own = sent(vertices.where(F.col("vlabel").isin(*sorted(set(q.vlabels)))))
    a, b = own.select(F.col("v").alias("src"), F.col("vlabel").alias("la")), own.select(F.col("v").alias("dst"), F.col("vlabel").alias("lb"))
    t = small(lives.sparkSession, sorted({(q.vlabels[u], q.vlabels[w]) for u, w in q.arcs()}), "la int, lb int")
    rows = lives.where(own_label(q)).join(a, "src").join(b, "dst").join(F.broadcast(t), ["la", "lb"], "left_semi")
    return rows.select("src", "dst", "elabel", "born", "died", "la", "lb")


def arcs_of(rows: DataFrame) -> DataFrame:
    """live_arcs() of labelled_lives()."""
    one = F.struct(F.col("src").alias("v"), F.col("dst").alias("x"), F.col("la").alias("vlabel"), F.col("lb").alias("xlabel"), "elabel", "born", "died")
    two = F.struct(F.col("dst").alias("v"), F.col("src").alias("x"), F.col("lb").alias("vlabel"), F.col("la").alias("xlabel"), "elabel", "born", "died")
    return rows.select(F.inline(F.array(one, two)))


def by_label(vertices: DataFrame, q: QueryGraph) -> DataFrame:
    t = small(vertices.sparkSession, [(u, x) for u, x in enumerate(q.vlabels)], "u int, la int")
    return vertices.join(F.broadcast(t), F.col("vlabel") == F.col("la")).select("u", "v")


def by_nlf(arcs: DataFrame, q: QueryGraph, use_elabel: bool = True) -> DataFrame:
    """Candidates by label and neighbour label frequency; a wildcard edge counts neighbours of any edge label."""
    need: dict[tuple, int] = {}
    for u in range(q.n):
        for (e, x), n in q.requirements(u).items():
            k = u, q.vlabels[u], e if use_elabel else None, x
            need[k] = need.get(k, 0) + n
    rows = [(*k, n) for k, n in need.items()]
    t = F.broadcast(small(arcs.sparkSession, rows, "u int, la int, le int, lx int, need int"))
    wanted = small(arcs.sparkSession, [(u, sum(k[0] == u for k in need)) for u in range(q.n)], "u int, rules long")
    # Only an edge that is not there all the time can have several lives.
    always = F.expr(f"born = 0 and died = {FOREVER}")
    cols = ["v", "x", "vlabel", "elabel", "xlabel"]
    each = arcs.where(always).select(*cols).unionByName(arcs.where(~always).select(*cols).distinct())
    cnt = each.groupBy("v", "vlabel", "elabel", "xlabel").agg(F.count("*").alias("cnt"))
    same = (cnt.vlabel == t.la) & (cnt.xlabel == t.lx)
    exact = cnt.join(t, same & (cnt.elabel == t.le)).where("cnt >= need").select("u", "v")
    if any(k[2] is None for k in need):
        any_ = cnt.groupBy("v", "vlabel", "xlabel").agg(F.sum("cnt").alias("cnt"))
        free = any_.join(t, (any_.vlabel == t.la) & (any_.xlabel == t.lx) & t.le.isNull()).where("cnt >= need").select("u", "v")
        exact = exact.unionByName(free)
    return exact.groupBy("u", "v").agg(F.count("*").alias("met")).join(F.broadcast(wanted), "u").where("met = rules").select("u", "v")


def _prune(cand: DataFrame, fitting: DataFrame, pairs: list[tuple[int, int]]) -> DataFrame:
    """Candidates with a candidate neighbour for each of the query arcs in pairs (u needs w)."""
    t = F.broadcast(small(cand.sparkSession, pairs, "u int, w int"))
    there = fitting.join(t, ["u", "w"]).join(cand.withColumnsRenamed({"u": "w", "v": "x"}), ["w", "x"], "left_semi")
    met = there.select("u", "w", "v").distinct().groupBy("u", "v").agg(F.count("*").alias("met"))
    wanted = {u: sum(p[0] == u for p in pairs) for u, _ in pairs}
    rules = F.broadcast(small(cand.sparkSession, list(wanted.items()), "u int, rules long"))
    good = met.join(rules, "u").where("met = rules").select("u", "v")
    return cand.join(rules, "u", "left_anti").unionByName(cand.join(good, ["u", "v"], "left_semi"))


def by_pair(cand: DataFrame, fitting: DataFrame, q: QueryGraph, rounds: int | None = 2) -> DataFrame:
    """The pair rule over all query edges, rounds times or until no candidate falls."""
    before = None
    for _ in range(rounds if rounds is not None else 1_000):
        cand = written(_prune(cand, fitting, q.arcs()), "cand")
        if rounds is None:
            n = cand.count()
            if n == before:
                break
            before = n
    return cand


def spanning_levels(q: QueryGraph, root: int) -> list[list[tuple[int, int]]]:
    """(parent, child) arcs of a breadth-first spanning tree, by the parent's depth."""
    out, seen, level = [], {root}, [root]
    while level:
        arcs = []
        for u in level:
            for w in q.neighbours(u):
                if w not in seen:
                    seen.add(w)
                    arcs.append((u, w))
        if arcs:
            out.append(arcs)
        level = [w for _, w in arcs]
    return out


def by_tree(cand: DataFrame, fitting: DataFrame, q: QueryGraph) -> DataFrame:
    """The pair rule along a spanning tree from the rarest label: parents need children, then children need parents."""
    sizes = {r.u: r.n for r in cand.groupBy("u").agg(F.count("*").alias("n")).collect()}  # a row for each query vertex
    levels = spanning_levels(q, min(range(q.n), key=lambda u: (sizes.get(u, 0), u)))
    steps = levels[::-1] + [[(child, parent) for parent, child in arcs] for arcs in levels]
    for step in steps:  # each step uses the one before three times, so it is stored
        cand = written(_prune(cand, fitting, step), "cand")
    return cand


def candidates(arcs: DataFrame, vertices: DataFrame, q: QueryGraph, filter: str = "nlf", rounds: int | None = 2) -> DataFrame:
    if filter == "label":
        return by_label(vertices, q)
    if filter == "nlf":
        return by_nlf(arcs, q)
    fitting = written(for_query(arcs, q), "fitting")
    if filter == "pair":
        return by_pair(by_label(vertices, q), fitting, q, rounds)
    if filter == "nlf+pair":
        return by_pair(by_nlf(arcs, q), fitting, q, rounds)
    if filter == "tree":
        return by_tree(by_label(vertices, q), fitting, q)
    raise ValueError(filter)


def between(arcs: DataFrame, cand: DataFrame, q: QueryGraph) -> DataFrame:
    """iarc: the arcs of each query arc whose ends are candidates."""
    c = cand.select("u", "v")
    return for_query(arcs, q).join(c, ["u", "v"], "left_semi").join(c.withColumnsRenamed({"u": "w", "v": "x"}), ["w", "x"], "left_semi").select("u", "w", "v", "x", "born", "died")


def between_once(rows: DataFrame, cand: DataFrame, q: QueryGraph) -> DataFrame:
    """between() for labelled_lives() and stored candidates, each life from src to dst only: edges meet each end's query vertices as bits."""
    bits = cand.groupBy("v").agg(F.bit_or(F.expr("shiftleft(1L, u)")).alias("us"))
    bits = F.broadcast(bits) if cand.count() <= SENT else bits
    t = F.broadcast(small(rows.sparkSession, [(u, w, q.vlabels[u], q.vlabels[w], q.elabel[u, w]) for u, w in q.arcs()], "u int, w int, la int, lb int, le int"))
    met = rows.join(bits.withColumnsRenamed({"v": "src", "us": "us1"}), "src").join(bits.withColumnsRenamed({"v": "dst", "us": "us2"}), "dst")
    fit = met.join(t, ["la", "lb"]).where("(le is null or elabel = le) and shiftright(us1, u) & 1 = 1 and shiftright(us2, w) & 1 = 1")
    return fit.select("u", "w", F.col("src").alias("v"), F.col("dst").alias("x"), "born", "died")


@dataclass(frozen=True)
class GlobalIndex:
    cand: DataFrame
    iarc: DataFrame
    version: int = 0

    def arcs(self, u: int, w: int) -> DataFrame:
        return self.iarc.where((F.col("u") == u) & (F.col("w") == w)).select("v", "x", "born", "died")

    def of(self, u: int) -> DataFrame:
        return self.cand.where(F.col("u") == u).select("v")

    def sizes(self) -> DataFrame:
        return self.cand.groupBy("u").agg(F.count("*").alias("n"))

    def stored(self) -> GlobalIndex:
        return GlobalIndex(written(self.cand.select("u", "v"), "cand"), written(self.iarc, "iarc"), self.version)

    def save(self, path: str) -> None:
        """A version is a folder of its own; the pointer to it is written last."""
        self.cand.write.mode("overwrite").parquet(f"{path}/v{self.version}/cand")
        self.iarc.write.mode("overwrite").partitionBy("u", "w").parquet(f"{path}/v{self.version}/iarc")
        spark = self.cand.sparkSession
        small(spark, [(self.version,)], "version int").write.mode("overwrite").parquet(f"{path}/current")

    @classmethod
    def load(cls, spark: SparkSession, path: str) -> GlobalIndex:
        version = spark.read.parquet(f"{path}/current").first().version
        iarc = spark.read.schema("v long, x long, born long, died long, u int, w int").parquet(f"{path}/v{version}/iarc")
        return cls(spark.read.parquet(f"{path}/v{version}/cand"), iarc.select("u", "w", "v", "x", "born", "died"), version)


def build(lives: DataFrame, vertices: DataFrame, q: QueryGraph, filter: str = "nlf", rounds: int | None = 2, store: bool = True) -> GlobalIndex:
    """The index over every edge alive at any time of a batch: complete for each of its updates."""
    if not store:
        arcs = live_arcs(lives, vertices)
        cand = candidates(arcs, vertices, q, filter, rounds)
        return GlobalIndex(cand, between(arcs, cand, q))
    since = mark()
    rows = written(labelled_lives(lives, vertices, q), "lives")
    found = candidates(arcs_of(rows), vertices, q, filter, rounds)
    until = mark()
    cand = written(found, "cand")
    once = written(between_once(rows, cand, q), "iarc")
    sweep(since, until)
    back = once.select(F.col("w").alias("u"), F.col("u").alias("w"), F.col("x").alias("v"), F.col("v").alias("x"), "born", "died")
    return GlobalIndex(cand, once.unionByName(back))


@dataclass(frozen=True)
class Change:
    """What a log does to an index: vertices that were tested again, their candidate rows, and all arcs that they have."""

    ends: DataFrame
    cand: DataFrame
    iarc: DataFrame

    def on(self, index: GlobalIndex) -> GlobalIndex:
        """The index with the change laid over it: a plan, in which the index meets a table of the log's size."""
        ends = sent(self.ends)
        cand = index.cand.join(ends, "v", "left_anti").select("u", "v").unionByName(self.cand)
        other = self.ends.withColumnRenamed("v", "x")
        kept = index.iarc.join(ends, "v", "left_anti").join(sent(other), "x", "left_anti").select("u", "w", "v", "x", "born", "died")
        return GlobalIndex(cand, kept.unionByName(self.iarc), index.version + 1)

    def save(self, path: str) -> None:
        for name in ("ends", "cand", "iarc"):
            getattr(self, name).write.mode("overwrite").parquet(f"{path}/{name}")

    @classmethod
    def load(cls, spark: SparkSession, path: str) -> Change:
        return cls(spark.read.schema("v long").parquet(f"{path}/ends"), spark.read.schema("u int, v long").parquet(f"{path}/cand"), spark.read.schema(IARC).parquet(f"{path}/iarc"))


IARC = "u int, w int, v long, x long, born long, died long"


def changes(index: GlobalIndex, before: PropertyGraph, u: DataFrame, q: QueryGraph, filter: str = "nlf", during: bool = False) -> Change:
    """What the clean, stored log u does to the index of the graph before it: the index of the graph after it, or with
    during the index of every edge alive at any time of the log, with lives.

    Only the ends of updated edges that have a label of the query are tested again. The edges, the vertices and the index
    are scanned and meet tables of the log's size; they are not sorted or dealt anew. Insertions promote ends and bring
    arcs, deletions demote ends and take arcs; both are the same difference here.
    """
    one = _changes(index, before, u, q, filter)
    return one[0] if during else _after(*one, q, filter)


def both_changes(index: GlobalIndex, before: PropertyGraph, u: DataFrame, q: QueryGraph, filter: str = "nlf") -> tuple[Change, Change]:
    """changes() during the log and after it, from one scan of the edges."""
    one = _changes(index, before, u, q, filter)
    return one[0], _after(*one, q, filter)


def _changes(index: GlobalIndex, before: PropertyGraph, u: DataFrame, q: QueryGraph, filter: str) -> tuple[Change, DataFrame, DataFrame]:
    """The change during the log, all arcs at the vertices tested again, and the labels of their ends."""
    if filter not in ("label", "nlf"):
        raise ValueError("only filters that look at a vertex's own neighbours are maintained")
    u = u.where(own_label(q))
    ends = written(u.select(F.explode(F.array("src", "dst")).alias("v")).distinct(), "ends")
    keys = sent(ends)
    one, two = (keys.select(F.col("v").alias(c), F.lit(True).alias(f"has_{c}")) for c in ("src", "dst"))
    touching = before.edges.where(own_label(q)).join(one, "src", "left").join(two, "dst", "left").where("has_src or has_dst").select("src", "dst", "elabel")
    lives = written(lifetimes(PropertyGraph(before.vertices, touching), u), "lives")
    seen = written(lives.select(F.explode(F.array("src", "dst")).alias("v")).union(ends).distinct(), "seen")
    vertices = written(before.vertices.join(sent(seen), "v", "left_semi"), "vertices")
    near = written(live_arcs(lives, vertices), "near")
    fresh = written(candidates(near.join(keys, "v", "left_semi"), vertices.join(keys, "v", "left_semi"), q, filter).select("u", "v"), "fresh")
    other = index.cand.join(sent(seen), "v", "left_semi").join(keys, "v", "left_anti").select("u", "v")
    return Change(ends, fresh, written(between(near, fresh.unionByName(other), q), "iarc")), near, vertices


def _after(change: Change, near: DataFrame, vertices: DataFrame, q: QueryGraph, filter: str) -> Change:
    """The change after the log from that during it: fewer edges are left, so candidates and arcs only fall away."""
    left = near.where(f"died = {FOREVER}")
    keys = sent(change.ends)
    fresh = written(candidates(left.join(keys, "v", "left_semi"), vertices.join(keys, "v", "left_semi"), q, filter).select("u", "v"), "fresh")
    gone = written(change.cand.join(fresh, ["u", "v"], "left_anti"), "gone")
    kept = change.iarc.where(f"died = {FOREVER}").withColumn("born", F.lit(0).cast("long"))
    kept = kept.join(sent(gone), ["u", "v"], "left_anti").join(sent(gone.withColumnsRenamed({"u": "w", "v": "x"})), ["w", "x"], "left_anti")
    return Change(change.ends, fresh, written(kept.select("u", "w", "v", "x", "born", "died"), "iarc"))


def refresh(index: GlobalIndex, before: PropertyGraph, u: DataFrame, q: QueryGraph, filter: str = "nlf") -> GlobalIndex:
    """The index after the clean log u."""
    return changes(index, before, written(u, "log"), q, filter).on(index)


def incomplete(index: GlobalIndex, embeddings: DataFrame, q: QueryGraph) -> DataFrame:
    """Mappings (u, v) of embeddings that the index lacks: empty if it is complete."""
    rows = embeddings.select(F.inline(F.array(*(F.struct(F.lit(i).alias("u"), F.col(f"u{i}").alias("v")) for i in range(q.n))))).distinct()
    return rows.join(index.cand, ["u", "v"], "left_anti")
