"""Update logs: sampling, cleaning, edge lives, states as of a number, pivots and relevant updates.

An update log is updates(seq, op, src, dst, elabel) with op + or - and seq strictly increasing. An edge life is a row
(src, dst, elabel, born, died): born is 0 for edges of the base graph, died FOREVER for edges never deleted. The update
with number s belongs to the embeddings whose other edges live strictly around it: born < s < died. For an insertion
that is the graph just after it, for a deletion the graph just before it; so one plan answers a whole batch as if its
updates came one by one.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from contmatch.operators.graph import FOREVER, PropertyGraph, both_ways, labelled
from contmatch.plans.query import QueryGraph
from contmatch.storage import numbered, sent, small, written

#: One edge in ten, the same in every engine.
SAMPLE = "((src * 31 + dst * 17) % 101) % 10 = 0"


def sample_stream(g: PropertyGraph, op: str = "+", where: str = SAMPLE) -> DataFrame:
    """Updates over a sample of the edges, numbered by (src, dst)."""
    picked = g.edges.where(where).select(F.lit(op).alias("op"), "src", "dst", "elabel")
    return numbered(picked, [F.col("src"), F.col("dst")]).select("seq", "op", "src", "dst", "elabel")


def unsampled(g: PropertyGraph, where: str = SAMPLE) -> PropertyGraph:
    """The graph before a stream of insertions of its sample: a scan of the edges."""
    return PropertyGraph(g.vertices, g.edges.where(f"not ({where})"))


def split_base(g: PropertyGraph, u: DataFrame) -> PropertyGraph:
    """The graph before a stream of insertions."""
    return PropertyGraph(g.vertices, g.edges.join(u.where("op = '+'").select("src", "dst").distinct(), ["src", "dst"], "left_anti"))


def mixed_stream(g: PropertyGraph) -> DataFrame:
    """Insertions of the sample; every third edge is deleted later, every ninth inserted again after that.

    With n insertions, the update after s is s + n, and the one after that s + 2 n.
    """
    s = written(sample_stream(g), "sample")
    n = s.count()
    first = s.select("seq", "op", "src", "dst", "elabel")
    gone = s.where("seq % 3 = 0").select((F.col("seq") + n).alias("seq"), F.lit("-").alias("op"), "src", "dst", "elabel")
    again = s.where("seq % 9 = 0").select((F.col("seq") + 2 * n).alias("seq"), F.lit("+").alias("op"), "src", "dst", "elabel")
    return first.unionByName(gone).unionByName(again)


def clean(g: PropertyGraph, u: DataFrame) -> DataFrame:
    """u without loops and without updates that change nothing: inserting a present edge, deleting an absent one.

    A deletion gets the label of the edge that it takes, whatever label the log gives it.
    """
    tidy = written(u, "log").where("src <> dst").withColumns({"a": F.least("src", "dst"), "b": F.greatest("src", "dst")}).drop("src", "dst").withColumnsRenamed({"a": "src", "b": "dst"})
    pairs = written(tidy.select("src", "dst").distinct(), "pairs")
    base = g.edges.join(sent(pairs), ["src", "dst"], "left_semi").select("src", "dst", F.lit(1).alias("here"), F.col("elabel").alias("had"))
    w = W.partitionBy("src", "dst").orderBy("seq")
    state = tidy.join(base, ["src", "dst"], "left").withColumn("before", F.coalesce(F.lag("op").over(w), F.when(F.col("here").isNotNull(), "+").otherwise("-")))
    taken = F.coalesce(F.lag("elabel").over(w), "had")  # inserted by the update before, or there from the beginning
    return state.where("op <> before").select("seq", "op", "src", "dst", F.when(F.col("op") == "-", taken).otherwise(F.col("elabel")).alias("elabel"))


def lifetimes(g: PropertyGraph, u: DataFrame) -> DataFrame:
    """Edge lives of the base graph g under the clean log u."""
    w = W.partitionBy("src", "dst").orderBy("seq")
    events = u.select("src", "dst", "elabel", "seq", "op")
    base = g.edges.select("src", "dst", "elabel", F.lit(0).cast("long").alias("seq"), F.lit("+").alias("op"))
    runs = base.unionByName(events).withColumn("died", F.lead("seq").over(w))
    return runs.where("op = '+'").select("src", "dst", "elabel", F.col("seq").alias("born"), F.coalesce("died", F.lit(FOREVER)).cast("long").alias("died"))


def as_of(lives: DataFrame, seq: int, side: str = "after") -> DataFrame:
    """The edges alive just before or just after an update."""
    test = "born < {0} and died >= {0}" if side == "before" else "born <= {0} and died > {0}"
    return lives.where(test.format(seq)).select("src", "dst", "elabel")


def apply(g: PropertyGraph, u: DataFrame) -> PropertyGraph:
    """The graph after the clean log u."""
    return PropertyGraph(g.vertices, lifetimes(g, u).where(f"died = {FOREVER}").select("src", "dst", "elabel"))


def net(edges: DataFrame, logs: DataFrame) -> DataFrame:
    """edges after clean logs, by the last update of each edge: the edges meet a table of the logs' size only."""
    last = logs.groupBy("src", "dst").agg(F.max_by(F.struct("op", "elabel"), "seq").alias("last")).select("src", "dst", "last.op", "last.elabel")
    last = written(last, "last")
    kept = edges.join(sent(last.select("src", "dst")), ["src", "dst"], "left_anti").select("src", "dst", "elabel")
    return kept.unionByName(last.where("op = '+'").select("src", "dst", "elabel"))


def around(g: PropertyGraph, u: DataFrame, q: QueryGraph, most: int = 1_000_000) -> PropertyGraph:
    """The edges that embeddings through an updated edge, and the neighbour counts of their vertices, can need.

    From the ends of all updates the ball grows by as many hops as any pattern vertex is away from the nearer end of a
    pattern edge. A ball of more than `most` vertices is given up: then the whole graph comes back.
    """
    ball = written(u.select(F.explode(F.array("src", "dst")).alias("v")).distinct(), "ball")
    arcs = both_ways(g.edges).select("v", "x")
    for _ in range(q.reach):
        if ball.count() > most:
            return g
        ball = written(ball.union(arcs.join(ball, "v", "left_semi").select(F.col("x").alias("v"))).distinct(), "ball")
    if ball.count() > most:
        return g
    one, two = ball.select(F.col("v").alias("src"), F.lit(1).alias("a")), ball.select(F.col("v").alias("dst"), F.lit(1).alias("b"))
    edges = g.edges.join(one, "src", "left").join(two, "dst", "left").where("a is not null or b is not null").select("src", "dst", "elabel")
    return PropertyGraph(g.vertices, edges)


def oriented(u: DataFrame, vertices: DataFrame, both: bool = False) -> DataFrame:
    """(sid, seq, sign, a, b, alabel, blabel, elabel): updates from src to dst, or in both orientations."""
    one = F.struct((F.col("seq") * 2).alias("sid"), F.col("src").alias("v"), F.col("dst").alias("x"))
    two = F.struct((F.col("seq") * 2 + 1).alias("sid"), F.col("dst").alias("v"), F.col("src").alias("x"))
    sign = F.when(F.col("op") == "+", 1).otherwise(-1)
    rows = u.select("seq", sign.alias("sign"), "elabel", F.inline(F.array(one, two) if both else F.array(one)))
    return labelled(rows, vertices).withColumnsRenamed({"v": "a", "x": "b", "vlabel": "alabel", "xlabel": "blabel"})


def pivots(u: DataFrame, q: QueryGraph, vertices: DataFrame, literal: bool = False) -> DataFrame:
    """(seq, ua, ub): the query arcs whose labels an update's edge has; literal leaves edge labels out."""
    spark = u.sparkSession
    table = small(spark, [(a, b, q.vlabels[a], q.vlabels[b], None if literal else q.elabel[a, b]) for a, b in q.arcs()], "ua int, ub int, la int, lb int, le int")
    t = F.broadcast(table)  # one row for each query arc
    o = oriented(u, vertices)
    return o.join(t, (o.alabel == t.la) & (o.blabel == t.lb) & (t.le.isNull() | (o.elabel == t.le))).select("seq", "ua", "ub")


def relevant(u: DataFrame, q: QueryGraph, vertices: DataFrame, literal: bool = False) -> DataFrame:
    """The numbers of the updates that some query edge's labels fit."""
    return pivots(u, q, vertices, literal).select("seq").distinct()
