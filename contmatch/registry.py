"""The queries of the matching library, and the same results as independent DuckDB SQL.

Oracles join the arcs of a graph once for each pattern edge. A delta row belongs to the latest born, or the earliest
ended, of its edges' lives; no pivot, orbit or index appears in them.
"""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from contmatch.functions import measures
from contmatch.operators import baselines, engine, gindex, lindex, updates
from contmatch.operators.graph import FOREVER, PropertyGraph
from contmatch.plans.order import pivot_first
from contmatch.plans.query import FIXTURES, QueryGraph, automorphisms, orbits
from contmatch.sources import workloads
from contmatch.storage import settled, written

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}

GRAPHS = {"w1": "copurchase", "w2": "commerce30", "w3": "contacts", "w4": "commerce44", "w5": "neighbours", "w6_doc": "copies", "w6_turn": "turns", "w6_page": "hosts"}
#: Patterns on the commerce graph by kind (customer, order, supplier, nation) and on contacts (edge labels).
LOCAL = QueryGraph.of((3, 5, 4, 2), ((0, 1), (1, 2), (2, 3), (0, 3)))
RUMOUR = QueryGraph((0, 0, 0), ((0, 1, 1), (1, 2, 2)))
FLAGGED = QueryGraph((0, 0, 0), ((0, 1, 17), (1, 2, 28), (0, 2, 23)))
BASKET = QueryGraph.of((15, 0, 20), ((0, 1), (1, 2)))
TURNS = QueryGraph.of((1, 0, 1, 0), ((0, 1), (1, 2), (2, 3)))
NEAR = QueryGraph.of((0, 1, 2), ((0, 1), (1, 2)))
COPIED = QueryGraph.of((0, 0), ((0, 1),))
SKEWED = QueryGraph((0, 0, 0), ((0, 1, 0), (1, 2, 6)))
SAMPLE = updates.SAMPLE


def register(name: str, oracle: str | None = None) -> Callable[[Query], Query]:
    def keep(f: Query) -> Query:
        QUERIES[name] = f
        if oracle is not None:
            ORACLES[name] = oracle
        return f

    return keep


_kept: dict[tuple, object] = {}


def kept(spark: SparkSession, sf_dir: str, name: str, make: Callable[[], object]):
    """Something made once for a session and a folder of tables."""
    key = spark.sparkContext.applicationId, sf_dir, name
    if key not in _kept:
        _kept[key] = make()
    return _kept[key]


def stream(spark: SparkSession, sf_dir: str, mode: str, graph: str = "copurchase") -> tuple[PropertyGraph, DataFrame]:
    """The graph before a stream, and the stream: insert, delete or mixed."""
    def make():
        g = workloads.load(spark, sf_dir, graph)
        if mode == "delete":
            return g, settled(lambda: updates.sample_stream(g, "-"), "updates")
        return updates.unsampled(g), settled(lambda: updates.sample_stream(g) if mode == "insert" else updates.mixed_stream(g), "updates")

    return kept(spark, sf_dir, f"{graph}-{mode}", make)


# --- graphs ---------------------------------------------------------------------------------------------------------

for short, graph in GRAPHS.items():
    register(f"{short}_edges", f"with {workloads.oracle_ctes(graph)} select src, dst, elabel from e")(lambda s, d, graph=graph: workloads.load(s, d, graph).edges)
    register(f"{short}_label_skew", f"with {workloads.oracle_ctes(graph)}, t as (select count(*) as total from e) select elabel, count(*) as n, (10000 * count(*)) // min(total) as share from e, t group by elabel")(
        lambda s, d, graph=graph: workloads.load(s, d, graph).label_skew()
    )
    register(
        f"{short}_stats",
        f"""with {workloads.oracle_ctes(graph)}, b as (select src as x from e union all select dst from e), g as (select x, count(*) as d from b group by x)
        select count(*) as n_vertices, count(distinct vlabel) as n_vlabels, max(d) as d_max, (select count(*) from e) as n_edges,
               (select count(distinct elabel) from e) as n_elabels, (200 * (select count(*) from e)) // count(*) as d_avg_x100 from g join v on v.v = g.x""",
    )(lambda s, d, graph=graph: workloads.load(s, d, graph).stats())

W1 = workloads.oracle_ctes("copurchase")
register("w1_degree", f"with {W1} select x as v, count(*) as degree from (select src as x from e union all select dst from e) b group by x")(lambda s, d: workloads.load(s, d).degree())
register("core_number")(lambda s, d: workloads.load(s, d).core_number())
ARCS = "a as (select e.src as v, e.dst as x, elabel, p.vlabel, q.vlabel as xlabel from (select src, dst, elabel from e union all select dst, src, elabel from e) e join v p on p.v = e.src join v q on q.v = e.dst)"
register("w1_nlf", f"with {W1}, {ARCS} select v, elabel, xlabel, count(*) as cnt from a group by v, elabel, xlabel")(lambda s, d: workloads.load(s, d).nlf())

# --- updates --------------------------------------------------------------------------------------------------------

NUMBERED = f"n as (select row_number() over (order by src, dst) as seq, src, dst, elabel from e where {SAMPLE})"
MIXED = f"""{NUMBERED}, l as (
  select src, dst, elabel, 0::bigint as born, {FOREVER}::bigint as died from e where not ({SAMPLE})
  union all select src, dst, elabel, seq, case when seq % 3 = 0 then seq + (select count(*) from n) else {FOREVER} end from n
  union all select src, dst, elabel, seq + 2 * (select count(*) from n), {FOREVER} from n where seq % 9 = 0)"""
INSERT = f"{NUMBERED}, l as (select e.src, e.dst, e.elabel, coalesce(seq, 0) as born, {FOREVER}::bigint as died from e left join n on n.src = e.src and n.dst = e.dst)"
DELETE = f"{NUMBERED}, l as (select e.src, e.dst, e.elabel, 0::bigint as born, coalesce(seq, {FOREVER}) as died from e left join n on n.src = e.src and n.dst = e.dst)"
LIVES = {"insert": INSERT, "delete": DELETE, "mixed": MIXED}
LIVE_ARCS = "a as (select e.src as v, e.dst as x, elabel, born, died, p.vlabel, q.vlabel as xlabel from (select src, dst, elabel, born, died from l union all select dst, src, elabel, born, died from l) e join v p on p.v = e.src join v q on q.v = e.dst)"

register("stream_sample", f"with {W1}, {NUMBERED} select seq, '+' as op, src, dst, elabel from n")(lambda s, d: stream(s, d, "insert")[1])
register("stream_base", f"with {W1} select src, dst, elabel from e where not ({SAMPLE})")(lambda s, d: stream(s, d, "insert")[0].edges)
register("lifetimes", f"with {W1}, {MIXED} select src, dst, elabel, born, died from l")(lambda s, d: updates.lifetimes(*stream(s, d, "mixed")))
register("graph_after_stream", f"with {W1}, {MIXED} select src, dst, elabel from l where died = {FOREVER}")(lambda s, d: updates.apply(*stream(s, d, "mixed")).edges)


@register("graph_as_of", f"with {W1}, {MIXED}, t as (select count(*) + 6 as moment from n) select src, dst, elabel from l, t where born <= moment and died > moment")
def graph_as_of(spark, sf_dir):
    """The edges just after the second deletion of the mixed stream."""
    g, u = stream(spark, sf_dir, "mixed")
    return updates.as_of(updates.lifetimes(g, u), u.where("op = '-'").agg(F.min("seq")).first()[0] + 3)


@register("noop_removal", f"""with {W1}, {NUMBERED} select seq, '+' as op, src, dst, elabel from n""")
def noop_removal(spark, sf_dir):
    """Every insertion twice and a deletion of an edge that is gone: only the first insertions stay."""
    g, u = stream(spark, sf_dir, "insert")
    n, top = u.count(), g.vertices.agg(F.max("v")).first()[0] or 0
    again = u.withColumn("seq", F.col("seq") + n)
    absent = g.vertices.select((F.col("v") + 2 * n + 1).alias("seq"), F.lit("-").alias("op"), F.col("v").alias("src"), (F.col("v") + top + 1).alias("dst"), F.lit(0).alias("elabel"))
    return updates.clean(g, u.unionByName(again).unionByName(absent))


TAIL = FIXTURES["qtail"]


def pivot_sql(q: QueryGraph, literal: bool = False) -> str:
    rows = ", ".join(f"({a}, {b}, {q.vlabels[a]}, {q.vlabels[b]}, {'null' if literal or q.elabel[a, b] is None else q.elabel[a, b]}::int)" for a, b in q.arcs())
    return f"select n.seq, ua::int as ua, ub::int as ub from n join v p on p.v = n.src join v r on r.v = n.dst join (values {rows}) t(ua, ub, la, lb, le) on la = p.vlabel and lb = r.vlabel and coalesce(le = n.elabel, true)"


register("pivots", f"with {W1}, {NUMBERED} {pivot_sql(TAIL)}")(lambda s, d: updates.pivots(stream(s, d, "insert")[1], TAIL, workloads.load(s, d).vertices))
register("relevant_updates", f"with {W1}, {NUMBERED} select distinct seq from ({pivot_sql(TAIL)}) t")(lambda s, d: updates.relevant(stream(s, d, "insert")[1], TAIL, workloads.load(s, d).vertices))
register("relevant_literal", f"with {W1}, {NUMBERED} select distinct seq from ({pivot_sql(TAIL, literal=True)}) t")(lambda s, d: updates.relevant(stream(s, d, "insert")[1], TAIL, workloads.load(s, d).vertices, literal=True))

# --- the global index -----------------------------------------------------------------------------------------------


def label_cand_sql(q: QueryGraph) -> str:
    return "select u::int as u, v.v from v join (values " + ", ".join(f"({u}, {x})" for u, x in enumerate(q.vlabels)) + ") t(u, la) on la = v.vlabel"


def nlf_cand_sql(q: QueryGraph, arcs: str = "a") -> str:
    each = []
    for u in range(q.n):
        tests = [f"count(*) filter (where xlabel = {x}{'' if e is None else f' and elabel = {e}'}) >= {n}" for (e, x), n in q.requirements(u).items()]
        each.append(f"select {u}::int as u, v from {arcs} where vlabel = {q.vlabels[u]} group by v having {' and '.join(tests)}")
    return " union all ".join(each)


def pair_cand_sql(q: QueryGraph, rounds: int = 2) -> str:
    """CTEs c0..: each round keeps candidates with a candidate neighbour for every query neighbour."""
    out = [f"c0 as ({label_cand_sql(q)})"]
    for r in range(rounds):
        each = []
        for u in range(q.n):
            each.append(needs_sql(q, f"c{r}", u, q.neighbours(u)))
        out.append(f"c{r + 1} as ({' union all '.join(each)})")
    return ", ".join(out)


def needs_sql(q: QueryGraph, before: str, u: int, needed) -> str:
    """Candidates of u in a relation with a candidate neighbour for each of the needed query vertices."""
    fits = lambda w: "" if q.elabel[u, w] is None else f" and a.elabel = {q.elabel[u, w]}"
    tests = [f"exists (select 1 from a join {before} d on d.v = a.x and d.u = {w} where a.v = c.v{fits(w)})" for w in needed]
    return f"select c.u, c.v from {before} c where c.u = {u}{''.join(f' and {t}' for t in tests)}"


def tree_cand_sql(q: QueryGraph) -> str:
    """Candidates by the spanning tree from each root; the root with the fewest candidates by label counts."""
    out, last = [f"c0 as materialized ({label_cand_sql(q)})"], {}
    for root in range(q.n):
        before, levels = "c0", gindex.spanning_levels(q, root)
        for k, step in enumerate([*levels[::-1], *([(c, p) for p, c in arcs] for arcs in levels)]):
            name = f"t{root}_{k}"
            out.append(f"{name} as materialized ({' union all '.join(needs_sql(q, before, u, [w for x, w in step if x == u]) for u in range(q.n))})")
            before = name
        last[root] = before
    pick = "(select u from c0 group by u order by count(*), u limit 1)"
    return f"{', '.join(out)} {' union all '.join(f'select u, v from {t} where {pick} = {root}' for root, t in last.items())}"


def built(spark, sf_dir, filter="nlf"):
    g = workloads.load(spark, sf_dir)
    return kept(spark, sf_dir, f"index-{filter}", lambda: gindex.build(g.lives(), g.vertices, TAIL, filter))


register("cand_label", f"with {W1} {label_cand_sql(TAIL)}")(lambda s, d: gindex.by_label(workloads.load(s, d).vertices, TAIL).select("u", "v"))
register("cand_nlf", f"with {W1}, {ARCS} {nlf_cand_sql(TAIL)}")(lambda s, d: built(s, d).cand.select("u", "v"))
W4 = workloads.oracle_ctes("commerce44")
register("cand_nlf_elabel", f"with {W4}, {ARCS} {nlf_cand_sql(FLAGGED)}")(lambda s, d: gindex.build(workloads.load(s, d, "commerce44").lives(), workloads.load(s, d, "commerce44").vertices, FLAGGED).cand.select("u", "v"))
register("cand_pair", f"with {W1}, {ARCS}, {pair_cand_sql(TAIL)} select u, v from c2")(lambda s, d: built(s, d, "pair").cand.select("u", "v"))
register("cand_tree", f"with {W1}, {ARCS}, {tree_cand_sql(TAIL)}")(lambda s, d: built(s, d, "tree").cand.select("u", "v"))
register("cand_pair_fixpoint")(lambda s, d: gindex.build(workloads.load(s, d).lives(), workloads.load(s, d).vertices, TAIL, "pair", None).cand.select("u", "v"))
register(
    "cand_sizes",
    f"with {W1}, {ARCS}, {pair_cand_sql(TAIL)}, k as ({nlf_cand_sql(TAIL)}) select 'label' as filter, u, count(*) as n from c0 group by u union all select 'nlf', u, count(*) from k group by u union all select 'pair', u, count(*) from c2 group by u",
)(lambda s, d: measures.candidate_sizes(workloads.load(s, d), TAIL))


def index_arcs_sql(q: QueryGraph) -> str:
    rows = ", ".join(f"({u}, {w})" for u, w in q.arcs())
    fits = " or ".join(f"(t.u = {u} and t.w = {w}{'' if q.elabel[u, w] is None else f' and a.elabel = {q.elabel[u, w]}'})" for u, w in q.arcs())
    return f"select t.u::int as u, t.w::int as w, a.v, a.x from (values {rows}) t(u, w) join k c on c.u = t.u join a on a.v = c.v join k d on d.u = t.w and d.v = a.x where {fits}"


register("gindex_arcs", f"with {W1}, {ARCS}, k as ({nlf_cand_sql(TAIL)}) {index_arcs_sql(TAIL)}")(lambda s, d: built(s, d).iarc.select("u", "w", "v", "x"))
AFTER = "a as (select e.src as v, e.dst as x, elabel, p.vlabel, q.vlabel as xlabel from (select src, dst, elabel from f union all select dst, src, elabel from f) e join v p on p.v = e.src join v q on q.v = e.dst)"


def refreshed(mode: str):
    def run(spark, sf_dir):
        g, u = stream(spark, sf_dir, mode)
        return gindex.refresh(gindex.build(g.lives(), g.vertices, TAIL), g, updates.clean(g, u), TAIL).iarc.select("u", "w", "v", "x")

    return run


register("gindex_after_insert", f"with {W1}, {ARCS}, k as ({nlf_cand_sql(TAIL)}) {index_arcs_sql(TAIL)}")(refreshed("insert"))
register("gindex_after_delete", f"with {W1}, f as (select * from e where not ({SAMPLE})), {AFTER}, k as ({nlf_cand_sql(TAIL)}) {index_arcs_sql(TAIL)}")(refreshed("delete"))
register("index_size", f"with {W1}, {ARCS}, k as ({nlf_cand_sql(TAIL)}) select (select count(*) from k) as candidates, (select count(*) from ({index_arcs_sql(TAIL)}) t) as arcs")(lambda s, d: measures.index_size(built(s, d)))

# --- the local index ------------------------------------------------------------------------------------------------


def ready(spark, sf_dir, mode="insert"):
    def make():
        g, u = stream(spark, sf_dir, mode)
        return engine.prepare(g, u, TAIL, engine.plan_of(TAIL))

    return kept(spark, sf_dir, f"ready-{mode}", make)


SEEDS = f"with {W1}, {INSERT}, {LIVE_ARCS}, k as ({nlf_cand_sql(TAIL)}), s as (select n.seq, n.src as a, n.dst as b from n where n.elabel = 0 and exists (select 1 from k where u = 0 and k.v = n.src) and exists (select 1 from k where u = 1 and k.v = n.dst))"
register("lindex_seed", f"{SEEDS} select seq, a, b from s")(lambda s, d: ready(s, d).local.seeds.where("p = 0").select("seq", "a", "b"))


@register("lindex_adjacent", f"{SEEDS} select distinct s.seq, a.x as v from s join a on a.v = s.b and a.elabel = 0 and a.born < s.seq and a.x <> s.a join k on k.u = 2 and k.v = a.x")
def lindex_adjacent(spark, sf_dir):
    """Candidates of the vertex next to the pivot (0, 1), before any pruning."""
    r = ready(spark, sf_dir)
    return lindex.adjacent(r.local.seeds.where("p = 0"), r.index, TAIL, [(0, 1)]).select(F.shiftright("sid", 1).alias("seq"), "v")


@register("lindex_complete_check", "select 0::int as u, 0::bigint as v where false")
def lindex_complete_check(spark, sf_dir):
    r = ready(spark, sf_dir)
    delta = written(delta_of(spark, sf_dir, TAIL, "insert"), "delta")
    a = lindex.incomplete(r.local, delta, TAIL, [o.rep for o in r.plan.orbits]).select("u", "v")
    return a.unionByName(gindex.incomplete(r.index, delta, TAIL).select("u", "v"))


register("region_sizes")(lambda s, d: ready(s, d).local.region_sizes().groupBy("p").agg(F.count("*").alias("regions"), F.max("n").alias("largest"), F.sum("n").alias("rows")))

# --- batch matching -------------------------------------------------------------------------------------------------

for name, q in FIXTURES.items():
    register(f"batch_{name}", f"with {W1}, {ARCS} {q.to_sql('a')}")(lambda s, d, q=q: engine.match_batch(workloads.load(s, d), q))
register("batch_symmetry_tri", f"with {W1}, {ARCS} {FIXTURES['qtri'].to_sql('a', where='e0.v < e0.x and e0.x < e1.x')}")(lambda s, d: engine.match_batch(workloads.load(s, d), FIXTURES["qtri"], symmetry="break"))
register("batch_count_tail", f"with {W1}, {ARCS} select count(*) as n from ({TAIL.to_sql('a')}) t")(lambda s, d: engine.match_batch(workloads.load(s, d), TAIL, count_only=True))
register("batch_count_by_label", f"with {W1}, {ARCS} " + " union all ".join(f"select {x}::int as label, count(*) as n from ({QueryGraph.of((x, x, x), ((0, 1), (0, 2), (1, 2))).to_sql('a')}) t" for x in range(6)))(
    lambda s, d: reduce(DataFrame.unionByName, [engine.match_batch(workloads.load(s, d), QueryGraph.of((x, x, x), ((0, 1), (0, 2), (1, 2))), count_only=True).select(F.lit(x).alias("label"), "n") for x in range(6)])
)
register("batch_sql_surface", f"with {W1}, {ARCS} {FIXTURES['qpath3'].to_sql('a')}")(lambda s, d: batch_by_sql(s, d, FIXTURES["qpath3"]))
for graph, q in (("neighbours", NEAR), ("copies", COPIED)):
    register(f"batch_{graph}", f"with {workloads.oracle_ctes(graph)}, {ARCS} {q.to_sql('a')}")(lambda s, d, graph=graph, q=q: engine.match_batch(workloads.load(s, d, graph), q))
W2K = workloads.oracle_ctes("commerce_kinds")
register("batch_qlocal", f"with {W2K}, {ARCS} {LOCAL.to_sql('a')}")(lambda s, d: engine.match_batch(workloads.load(s, d, "commerce_kinds"), LOCAL))


def batch_by_sql(spark, sf_dir, q):
    """The pattern's SQL text over a registered view of the arcs."""
    workloads.load(spark, sf_dir).arcs().createOrReplaceTempView("graph_arcs")
    return spark.sql(q.to_sql("graph_arcs"))


# --- delta matching -------------------------------------------------------------------------------------------------


def delta_sql(ctes: str, lives: str, q: QueryGraph) -> str:
    """All embeddings with the time their edges share, credited to its beginning and its end."""
    n = len(q.edges)
    one = lambda f, c: f"{f}({', '.join(f'e{i}.{c}' for i in range(n))})" if n > 1 else f"e0.{c}"
    body = q.to_sql("a", where=f"{one('greatest', 'born')} < {one('least', 'died')}").replace("select ", f"select {one('greatest', 'born')} as born, {one('least', 'died')} as died, ", 1)
    cols = ", ".join(f"u{i}" for i in range(q.n))
    return f"with {ctes}, {lives}, {LIVE_ARCS}, m as ({body}) select born as seq, 1::int as sign, {cols} from m where born > 0 union all select died, -1, {cols} from m where died < {FOREVER}"


def delta_of(spark, sf_dir, q, mode, graph="copurchase", **how):
    g, u = stream(spark, sf_dir, mode, graph)
    return engine.match_delta(g, u, q, **how)


for name in ("qtail", "qedge", "qpath3", "qpath4", "qk4", "qk6minus", "qstar3", "qtri", "qsq", "qdiamond", "qpent", "qbowtie", "qtwo"):
    register(f"delta_{name}_insert", delta_sql(W1, INSERT, FIXTURES[name]))(lambda s, d, q=FIXTURES[name]: delta_of(s, d, q, "insert"))
for name in ("qtail", "qtri", "qpath4", "qstar3", "qsq", "qbowtie"):
    for mode in ("delete", "mixed"):
        register(f"delta_{name}_{mode}", delta_sql(W1, LIVES[mode], FIXTURES[name]))(lambda s, d, q=FIXTURES[name], mode=mode: delta_of(s, d, q, mode))
register("delta_qtail_task", delta_sql(W1, INSERT, TAIL))(lambda s, d: delta_of(s, d, TAIL, "insert", strategy="task"))
register("delta_qtail_auto", delta_sql(W1, INSERT, TAIL))(lambda s, d: delta_of(s, d, TAIL, "insert", strategy="auto"))
register("delta_qtail_edge_orbits", delta_sql(W1, INSERT, TAIL))(lambda s, d: delta_of(s, d, TAIL, "insert", granularity="edge"))
register("delta_qlocal_insert", delta_sql(W2K, INSERT, LOCAL))(lambda s, d: delta_of(s, d, LOCAL, "insert", "commerce_kinds"))
for name, graph, q in (("flagged", "commerce44", FLAGGED), ("basket", "commerce30", BASKET), ("neighbours", "neighbours", NEAR), ("turns", "turns", TURNS)):
    register(f"delta_{name}_insert", delta_sql(workloads.oracle_ctes(graph), INSERT, q))(lambda s, d, graph=graph, q=q: delta_of(s, d, q, "insert", graph))
CONTACTS = workloads.oracle_ctes("contacts")
ARRIVED = f"""r as (select row_number() over (order by ts, event_id) as seq, src, dst, elabel, ts from ({workloads.contacts_sql("duckdb")}) f where nth = 1),
l as (select src, dst, elabel::int as elabel, case when 10 * seq > 9 * (select count(*) from r) then seq else 0 end as born, {FOREVER}::bigint as died from r)"""
ORDERED = f"""o as ({workloads.arrivals44_sql("duckdb")}), r as (select row_number() over (order by day, key, src, dst) as seq, src, dst from o where day is not null),
l as (select o.src, o.dst, o.elabel, case when 10 * seq > 9 * (select count(*) from r) then seq else 0 end as born, {FOREVER}::bigint as died from o left join r on r.src = o.src and r.dst = o.dst)"""


def arriving(spark, sf_dir):
    """Contacts by arrival: the last tenth is the stream."""
    def make():
        g, u = workloads.load(spark, sf_dir, "contacts"), written(workloads.arrivals(spark, sf_dir), "arrivals")
        n = u.count()
        late = u.where(F.col("seq") * 10 > 9 * n)
        return updates.split_base(g, late).stored(), written(late, "late")

    return kept(spark, sf_dir, "arriving", make)


def ordered(spark, sf_dir):
    """The commerce graph with 44 labels; the newest tenth of the order links is the stream."""
    return kept(spark, sf_dir, "ordered", lambda: workloads.order_arrivals(spark, sf_dir))


register("delta_flagged_arrivals", delta_sql(workloads.oracle_ctes("commerce44"), ORDERED, FLAGGED))(lambda s, d: engine.match_delta(*ordered(s, d), FLAGGED))
#: A triangle and a square of users with an error among their contacts.
ANOMALIES = {"anomaly_triangle": QueryGraph((0, 0, 0), ((0, 1, 2), (1, 2, None), (0, 2, None))), "anomaly_square": QueryGraph((0, 0, 0, 0), ((0, 1, 2), (1, 2, None), (2, 3, 2), (0, 3, None)))}
for name, q in ANOMALIES.items():
    register(f"delta_{name}_arrivals", delta_sql(CONTACTS, ARRIVED, q))(lambda s, d, q=q: engine.match_delta(*arriving(s, d), q))


@register("anomaly_sessions", f"""with d as ({delta_sql(CONTACTS, ARRIVED, ANOMALIES["anomaly_triangle"])}), {ARRIVED.split("l as")[0].rstrip().rstrip(",")},
  g as (select *, case when ts - lag(ts) over (partition by user_id order by ts) < interval 30 minute then 0 else 1 end as fresh from events), k as (select *, sum(fresh) over (partition by user_id order by ts) as k from g),
  z as (select user_id, min(ts) as lo, max(ts) + interval 30 minute as hi, count(*) as n from k group by user_id, k)
  select d.seq, d.u0, d.u1, d.u2, z.n as session_events from d join r on r.seq = d.seq join z on z.user_id = d.u0 and r.ts >= z.lo and r.ts < z.hi""")
def anomaly_sessions(spark, sf_dir):
    """Each anomaly with the events of the session that its first user was in when it came."""
    g, u = arriving(spark, sf_dir)
    events = spark.read.parquet(f"{sf_dir}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    z = events.groupBy("user_id", F.session_window("ts", "30 minutes").alias("w")).agg(F.count("*").alias("session_events"))
    d = engine.match_delta(g, u, ANOMALIES["anomaly_triangle"]).join(u.select("seq", F.col("ts").cast("timestamp").alias("at")), "seq")
    return d.join(z, (F.col("user_id") == F.col("u0")) & (F.col("at") >= F.col("w.start")) & (F.col("at") < F.col("w.end"))).select("seq", "u0", "u1", "u2", "session_events")



for name, q in (("rumour", RUMOUR), ("skewed", SKEWED)):
    register(f"delta_{name}_arrivals", delta_sql(CONTACTS, ARRIVED, q))(lambda s, d, q=q: engine.match_delta(*arriving(s, d), q))


@register("delta_telescoping", f"with {W1}, {MIXED}, f as (select src, dst, elabel from l where died = {FOREVER}), {AFTER}, b as (select src, dst, elabel from l where born = 0), "
          f"a0 as (select e.src as v, e.dst as x, elabel, p.vlabel, q.vlabel as xlabel from (select src, dst, elabel from b union all select dst, src, elabel from b) e join v p on p.v = e.src join v q on q.v = e.dst) "
          f"select (select count(*) from ({TAIL.to_sql('a')}) t) - (select count(*) from ({TAIL.to_sql('a0')}) t) as net")
def delta_telescoping(spark, sf_dir):
    """Results after the stream less those before it."""
    return delta_of(spark, sf_dir, TAIL, "mixed").agg(F.sum("sign").cast("long").alias("net"))


PER_UPDATE = f"select seq, sign, count(*) as n from ({delta_sql(W1, INSERT, TAIL)}) t group by seq, sign"
register("results_per_update", PER_UPDATE)(lambda s, d: measures.results_per_update(delta_of(s, d, TAIL, "insert")))
register("dual_headers", PER_UPDATE)(lambda s, d: engine.counts(*stream(s, d, "insert"), TAIL))
register("dual_on", delta_sql(W1, INSERT, FIXTURES["qsq"]))(lambda s, d: delta_of(s, d, FIXTURES["qsq"], "insert", dual=True))
register("dual_off", delta_sql(W1, INSERT, FIXTURES["qsq"]))(lambda s, d: delta_of(s, d, FIXTURES["qsq"], "insert", dual=False))
register("delta_first_k_counts", f"select seq, least(2, count(*))::bigint as found from ({delta_sql(W1, INSERT, FIXTURES['qpath4'])}) t group by seq")(
    lambda s, d: delta_of(s, d, FIXTURES["qpath4"], "insert", first_k=2, strategy="task").groupBy("seq").agg(F.count("*").alias("found"))
)


def maintained(mode: str, q: QueryGraph):
    """Three batches one after another on one kept graph and index."""
    def run(spark, sf_dir):
        g, u = stream(spark, sf_dir, mode)
        n = u.agg(F.max("seq")).first()[0] or 0
        r = engine.Registered(g, q)
        parts = [r.batch(u.where(f"seq > {i * n // 3} and seq <= {(i + 1) * n // 3}")) for i in range(3)]
        return reduce(DataFrame.unionByName, parts)

    return run


for mode in LIVES:
    register(f"delta_qtail_{mode}_maintained", delta_sql(W1, LIVES[mode], TAIL))(maintained(mode, TAIL))


@register("delta_second_batch", f"select * from ({delta_sql(W1, INSERT, TAIL)}) t where 2 * seq > (with {W1}, {NUMBERED} select max(seq) from n)")
def delta_second_batch(spark, sf_dir):
    """The second half of the stream on the kept graph and index after the first."""
    def make():
        g, u = stream(spark, sf_dir, "insert")
        n = u.agg(F.max("seq")).first()[0] or 0
        r = engine.Registered(g, TAIL, settle=1)
        r.batch(u.where(f"2 * seq <= {n}"))
        return r.g, r.index, written(u.where(f"2 * seq > {n}"), "second")

    g, index, u = kept(spark, sf_dir, "second-batch", make)
    return engine.match_delta(g, u, TAIL, index=index)


register("match_many", f"select 'qpath3' as query_id, seq, sign, [u0, u1, u2] as vertices from ({delta_sql(W1, INSERT, FIXTURES['qpath3'])}) t union all select 'qtri', seq, sign, [u0, u1, u2] from ({delta_sql(W1, INSERT, FIXTURES['qtri'])}) t")(
    lambda s, d: engine.match_many(*stream(s, d, "insert"), {k: FIXTURES[k] for k in ("qpath3", "qtri")})
)
#: Every order as a path of its lines by number, labelled with the smallest return flag of each; and how many orders have it.
SHAPES = """shapes as (select shape, count(*) as orders from (select string_agg(f, '' order by l_linenumber) as shape from (
  select l_orderkey, l_linenumber, coalesce(substr(min(l_returnflag), 1, 1), '?') as f from lineitem group by 1, 2) l group by l_orderkey) o group by shape)"""


def order_shapes(spark, sf_dir) -> DataFrame:
    """(shape, orders): the paths that orders make, one letter for each line."""
    lines = spark.read.parquet(f"{sf_dir}/lineitem.parquet").groupBy("l_orderkey", "l_linenumber").agg(F.coalesce(F.substring(F.min("l_returnflag"), 1, 1), F.lit("?")).alias("f"))
    path = F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("l_linenumber", "f"))), lambda x: x["f"]), "")
    return lines.groupBy("l_orderkey").agg(path.alias("shape")).groupBy("shape").agg(F.count("*").alias("orders"))


@register("orbit_report", f"""with {SHAPES}, p as (select *, length(shape) as n, length(shape) > 1 and shape = reverse(shape) as same from shapes)
  select shape, orders, case when same then 2 else 1 end::bigint as automorphisms, case when same then n - 1 else 2 * (n - 1) end::bigint as arc_orbits, case when same then n // 2 else n - 1 end::bigint as edge_orbits from p""")
def orbit_report(spark, sf_dir):
    """Symmetry of the path of every order: the shapes' searches run in tasks."""
    return measures.path_symmetry(order_shapes(spark, sf_dir))


TURNED = f"select [{', '.join(f'u{i}' for i in range(TAIL.n))}] as us, list_sort([{', '.join(f'[least(u{a}, u{b}), greatest(u{a}, u{b})]' for a, b, _ in TAIL.edges)}]) as image from m"


@register("automorphisms", f"with {W1}, {ARCS}, m as ({TAIL.to_sql('a')}), k as ({TURNED}), f as (select us, min(us) over (partition by image) as first from k) select "
          + ", ".join(f"list_position(first, us[{i + 1}])::bigint - 1 as u{i}" for i in range(TAIL.n)) + ", count(*) as subgraphs from f group by all")
def automorphisms_by_matching(spark, sf_dir):
    """The pattern's automorphisms by the batch matcher: what embeddings on one subgraph of the co-purchases differ by."""
    return measures.automorphisms_found(engine.match_batch(workloads.load(spark, sf_dir), TAIL), TAIL)


def searches_sql(granularity: str, covered: str) -> str:
    return f"select '{granularity}' as granularity, count(*) as searches, count(*) filter (where (ua, ub) not in ({covered})) as dual, count(*) / nullif(count(*) filter (where (ua, ub) not in ({covered})), 0)::double as ratio from p"


@register("expected_dual_speedup", f"with {W1}, {NUMBERED}, p as ({pivot_sql(TAIL)}) {searches_sql('edge', '(2, 4), (4, 2)')} union all {searches_sql('arc', '(2, 4), (4, 2), (4, 3)')}")
def expected_dual_speedup(spark, sf_dir):
    """Searches that the insertions of the co-purchases begin, of all query arcs and of one of each orbit."""
    return measures.expected_searches(stream(spark, sf_dir, "insert")[1], TAIL, workloads.load(spark, sf_dir).vertices)

# --- baselines ------------------------------------------------------------------------------------------------------

register("base_recompute", f"select sign, u0, u1, u2, u3, u4 from (select sum(sign)::int as sign, u0, u1, u2, u3, u4 from ({delta_sql(W1, MIXED, TAIL)}) t group by u0, u1, u2, u3, u4) t where sign <> 0")(
    lambda s, d: baselines.recompute_delta(*stream(s, d, "mixed"), TAIL).select("sign", *engine.columns(TAIL))
)
for name, method in {"pivot": baselines.pivot_search, "tree": baselines.tree_filter, "pair": baselines.pair_filter, "full_then_filter": baselines.full_then_filter, "join_tree": baselines.join_tree}.items():
    register(f"base_{name}", delta_sql(W1, INSERT, TAIL))(lambda s, d, method=method: method(*stream(s, d, "insert"), TAIL))
for name in ("label", "nlf"):
    register(f"base_framework_{name}", delta_sql(W1, INSERT, TAIL))(lambda s, d, name=name: baselines.framework(*stream(s, d, "insert"), TAIL, name))

# --- measures -------------------------------------------------------------------------------------------------------

register("partials_reduction")(lambda s, d: measures.partials(*stream(s, d, "insert"), TAIL))


def partials_sql(q: QueryGraph) -> str:
    """The prefixes of pivot-first searches, counted from the candidates by neighbour labels and the arcs between them."""
    out = []
    for p, (a, b) in enumerate(q.arcs()):
        phi = pivot_first({x: q.neighbours(x) for x in range(q.n)}, None, (a, b))
        own = {a: "s.a", b: "s.b"}
        tables, tests = f"(select n.seq, x.v as a, x.x as b from n join a x on ((x.v = n.src and x.x = n.dst)) where x.vlabel = {q.vlabels[a]} and x.xlabel = {q.vlabels[b]} and x.elabel = {q.elabel[a, b]}) s", [f"exists (select 1 from k where u = {u} and k.v = {own[u]})" for u in (a, b)]
        for i, x in enumerate(phi[2:-1], 1):
            for j, w in enumerate(w for w in phi[: i + 1] if w in q.neighbours(x)):
                e = f"e{x}_{w}"
                tables += f", a {e}"
                tests += [f"{e}.v = {own[w]}", f"{e}.elabel = {q.elabel[w, x]}", f"{e}.xlabel = {q.vlabels[x]}", f"{e}.born < s.seq"]
                if j:
                    tests.append(f"{e}.x = {own[x]}")
                else:
                    own[x] = f"{e}.x"
            tests += [f"exists (select 1 from k where u = {x} and k.v = {own[x]})", *(f"{own[x]} <> {own[w]}" for w in phi[: i + 1] if q.vlabels[w] == q.vlabels[x])]
            out.append(f"select {p}::int as pivot, {i}::int as level, count(*) as n from {tables} where {' and '.join(tests)}")
    return f"with {W1}, {INSERT}, {LIVE_ARCS}, k as ({nlf_cand_sql(q)}) {' union all '.join(out)}"


register("partials_pivot", partials_sql(TAIL))(lambda s, d: measures.partials(*stream(s, d, "insert"), TAIL, "pivot"))


@register("partials_normalised")
def partials_normalised(spark, sf_dir):
    g, u = stream(spark, sf_dir, "insert")
    return measures.partials_normalised({"PM": measures.partials(g, u, TAIL), "pivot_nlf": measures.partials(g, u, TAIL, "pivot"), "B2": measures.partials(g, u, TAIL, "pivot", filter="pair")})


#: The workload graphs of the experiments, patterns of a set, and the limit in seconds. More patterns or time is a matter of these numbers.
EXPERIMENT_GRAPHS = {"w1": "copurchase", "w2": "commerce30", "w3": "contacts", "w4": "commerce44"}
PATTERNS, LIMIT_S = 1, 6.0
CLASSES = {"tree": 4, "sparse": 4, "dense": 6}
CENSUS = 100


def census(spark, sf_dir, short: str) -> dict[tuple[str, int], list[QueryGraph]]:
    """Extracted sets of a graph: six vertices, as many as the census counts."""
    return kept(spark, sf_dir, f"census-{short}", lambda: workloads.extract_sets(workloads.load(spark, sf_dir, EXPERIMENT_GRAPHS[short]), (6,), count=CENSUS))


@register("automorphism_census")
def automorphism_census(spark, sf_dir):
    """By graph and class: extracted patterns, and those with an automorphism."""
    return measures.automorphism_census(spark, {f"{w}-{kind}": qs for w in EXPERIMENT_GRAPHS for (kind, _), qs in census(spark, sf_dir, w).items()})


def experiment_stream(spark, sf_dir, short: str) -> tuple[PropertyGraph, DataFrame]:
    """A graph and its insertions: those of natural order where there are any, else one edge in ten."""
    if short == "w3":
        g, u = arriving(spark, sf_dir)
        return g, u.select("seq", "op", "src", "dst", "elabel")
    return ordered(spark, sf_dir) if short == "w4" else stream(spark, sf_dir, "insert", EXPERIMENT_GRAPHS[short])


METHODS = {"PM": engine.match_delta, "B1": baselines.tree_filter, "B2": baselines.pair_filter}


def timed_runs(spark, sf_dir, short: str) -> DataFrame:
    """The method and the two compared ones on extracted patterns of each class, within the limit."""
    def make():
        g, u = experiment_stream(spark, sf_dir, short)
        sets = workloads.extract_sets(workloads.load(spark, sf_dir, EXPERIMENT_GRAPHS[short]), tuple(sorted(set(CLASSES.values()))), count=PATTERNS)
        chosen = {f"{short}-{kind}-{n}-{i}": q for kind, n in CLASSES.items() for i, q in enumerate(sets[kind, n])}
        return measures.as_metrics(spark, measures.compare(g, u, chosen, METHODS, LIMIT_S, chunks=2))

    return kept(spark, sf_dir, f"timed-runs-{short}", make)


def all_runs(spark, sf_dir) -> DataFrame:
    return reduce(DataFrame.unionByName, [timed_runs(spark, sf_dir, w) for w in EXPERIMENT_GRAPHS])


for short in EXPERIMENT_GRAPHS:
    register(f"experiment_times_{short}")(lambda s, d, short=short: timed_runs(s, d, short))
register("experiment_average_time")(lambda s, d: measures.average_query_time(all_runs(s, d)))
register("experiment_speedup")(lambda s, d: measures.speedup(all_runs(s, d)))
register("experiment_unsolved")(lambda s, d: measures.unsolved(all_runs(s, d)))
register("experiment_updates_processed")(lambda s, d: all_runs(s, d).where("metric in ('updates_processed', 'relevant')"))


@register("experiment_breakdown")
def experiment_breakdown(spark, sf_dir):
    """Seconds per relevant update: upkeep of the global index, local index, enumeration, first result."""
    found = measures.breakdown(*stream(spark, sf_dir, "insert"), TAIL)
    return spark.createDataFrame([("qtail", "PM", k, None, v) for k, v in found.items()], measures.SCHEMA)


@register("experiment_dual")
def experiment_dual(spark, sf_dir):
    """Time without dual matching over time with it, beside the ratio that orbits predict."""
    g, u = stream(spark, sf_dir, "insert")
    rows = [(k, measures.dual_speedup(g, u, FIXTURES[k]), float(measures.expected_dual_speedup(FIXTURES[k], "arc"))) for k in ("qtri", "qsq")]
    return spark.createDataFrame(rows, "query_id string, measured double, predicted double")


SIZES = "select u, count(*) as n from ({}) t group by u"
register("experiment_candidates", " union all ".join(f"select '{k}' as query_id, '{f}' as filter, u, n from ({x}) c" for k, f, x in [
    (k, f, f"with {W1}, {ARCS}, {pair_cand_sql(FIXTURES[k])}, k as ({nlf_cand_sql(FIXTURES[k])}) " + SIZES.format({"label": "select * from c0", "nlf": "select * from k", "pair": "select * from c2"}[f]))
    for k in ("qtri", "qsq", "qpath4") for f in ("label", "nlf", "pair")]))(lambda s, d: reduce(DataFrame.unionByName, [measures.candidate_sizes(workloads.load(s, d), FIXTURES[k]).select(F.lit(k).alias("query_id"), "filter", "u", "n") for k in ("qtri", "qsq", "qpath4")]))


@register("extracted_patterns")
def extracted_patterns(spark, sf_dir):
    """Patterns of each size and class taken from the workload graph, with their symmetry."""
    sets = kept(spark, sf_dir, "extracted", lambda: workloads.extract_sets(workloads.load(spark, sf_dir), count=20))
    rows = [(n, kind, i, len(q.edges), len(automorphisms(q)), len(orbits(q, "edge"))) for (kind, n), qs in sets.items() for i, q in enumerate(qs)]
    return spark.createDataFrame(rows, "n int, kind string, nth int, edges int, automorphisms long, edge_orbits long")
