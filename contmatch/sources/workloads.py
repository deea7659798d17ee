"""Workload graphs on the given tables, the same in Spark SQL and in DuckDB, and query extraction.

copurchase: parts bought in one order, six made-up labels; an edge's label is 0 if they were since 2001, else 1 (the
patterns ask for 0). commerce30: regions, nations, customers,
suppliers, orders and parts with thirty labels. commerce_kinds: the same with the kind as label. commerce44: the same
with one vertex label and 44 edge labels, a stream by order date. contacts: users who follow each other on a key within
a time, one vertex label, seven skewed edge labels, in order of arrival. turns: conversation turns in a row.
hosts: pages and their hosts. neighbours: the six nearest of each vector. copies: near copies among the documents.
"""

from __future__ import annotations

import random

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from contmatch.operators import similar
from contmatch.operators.graph import PropertyGraph, both_ways
from contmatch.plans.query import QueryGraph
from contmatch.storage import numbered, written

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")
#: What the two dialects write differently.
WORDS = {
    "spark": {"NUMBER": f"cast({10**12} + conv(substr(md5(host), 1, 12), 16, 10) as bigint)", "K": "get_json_object(props, '$.k')", "US": "unix_micros(cast(ts as timestamp))", "HOST": "regexp_extract(url, '^https?://([^/?#]+)', 1)", "BIG": "bigint"},
    "duckdb": {"NUMBER": f"cast({10**12} + cast('0x' || substr(md5(host), 1, 12) as bigint) as bigint)", "K": "json_extract_string(props, '$.k')", "US": "epoch_us(ts)", "HOST": "regexp_extract(url, '^https?://([^/?#]+)', 1)", "BIG": "bigint"},
}
KIND = 10**12
#: Made-up vertex labels: the same in every engine.
MADE_UP = "cast(((v * 7919 + 104729) % 1000003) % {k} as int)"
#: Microseconds of a minute, and the minutes between two contacts.
MINUTE, GAP = 60_000_000, 60

COPURCHASE = """select src, dst, cast(case when max(at) >= timestamp '2001-01-01 00:00:00' then 0 else 1 end as int) as elabel from (
  select a.l_partkey as src, b.l_partkey as dst, o_orderdate as at from lineitem a join lineitem b on a.l_orderkey = b.l_orderkey and a.l_partkey < b.l_partkey
  join orders on o_orderkey = a.l_orderkey) t group by src, dst"""
#: The same for DuckDB in another way: from each order's list of parts, the recent pairs being a set of their own.
COPURCHASE_TWIN = """select src, dst, case when recent then 0 else 1 end as elabel from (
  with l as (select l_orderkey as k, list_sort(list_distinct(list(l_partkey))) as ps from lineitem group by 1),
  f as (select k, ps, unnest(range(1, len(ps))) as i from l),
  q as (select k, ps[i] as src, unnest(ps[i + 1:]) as dst from f),
  r as (select distinct src, dst from q where k in (select o_orderkey from orders where o_orderdate >= timestamp '2001-01-01 00:00:00'))
  select distinct q.src, q.dst, r.src is not null as recent from q semi join orders on o_orderkey = q.k left join r on r.src = q.src and r.dst = q.dst) t"""
PRIORITY = "cast(substr(o_orderpriority, 1, 1) as int) - 1"
STATUS = "case o_orderstatus when 'F' then 0 when 'O' then 1 else 2 end"
FLAGS = "case l_returnflag when 'A' then 0 when 'N' then 2 else 4 end + case l_linestatus when 'F' then 0 else 1 end"
TYPE = "case p_type when 'ECONOMY' then 0 when 'LARGE' then 1 when 'MEDIUM' then 2 when 'PROMO' then 3 when 'SMALL' then 4 else 5 end"
SEGMENT = "case c_mktsegment when 'AUTOMOBILE' then 0 when 'BUILDING' then 1 when 'FURNITURE' then 2 when 'HOUSEHOLD' then 3 else 4 end"


def _id(kind: int, key: str) -> str:
    return f"cast({kind * KIND} + {key} as bigint)"


#: (src, dst, elabel, born): every link of the commerce graph; several labels of a pair become the smallest.
COMMERCE_LINKS = f"""
select {_id(1, 'n_regionkey')} as src, {_id(2, 'n_nationkey')} as dst, 39 + n_regionkey as elabel from nation
union all select {_id(2, 'c_nationkey')}, {_id(3, 'c_custkey')}, 33 + {SEGMENT} from customer
union all select {_id(2, 's_nationkey')}, {_id(4, 's_suppkey')}, 38 from supplier
union all select {_id(3, 'o_custkey')}, {_id(5, 'o_orderkey')}, 3 * ({PRIORITY}) + {STATUS} from orders
union all select {_id(5, 'l_orderkey')}, {_id(6, 'l_partkey')}, 15 + {FLAGS} from lineitem
union all select {_id(4, 'l_suppkey')}, {_id(5, 'l_orderkey')}, 21 + {FLAGS} from lineitem
union all select {_id(4, 'l_suppkey')}, {_id(6, 'l_partkey')}, 27 + {TYPE} from lineitem join part on p_partkey = l_partkey"""
COMMERCE30 = f"""
select {_id(1, 'r_regionkey')} as v, 29 as vlabel from region union all select {_id(2, 'n_nationkey')}, 28 from nation
union all select {_id(3, 'c_custkey')}, 15 + {SEGMENT} from customer
union all select {_id(4, 's_suppkey')}, case when s_acctbal >= 5000 then 27 else 26 end from supplier
union all select {_id(5, 'o_orderkey')}, 3 * ({PRIORITY}) + {STATUS} from orders
union all select {_id(6, 'p_partkey')}, 20 + {TYPE} from part"""
CONTACTS = """select src, dst, elabel, row_number() over (partition by src, dst order by ts, event_id) as nth, ts, event_id from (
  select least(user_id, before) as src, greatest(user_id, before) as dst, ts, event_id,
         case when value < 62 then 0 when value >= 194 then 6 else case event_type when 'click' then 1 when 'error' then 2 when 'purchase' then 3 when 'signup' then 4 else 5 end end as elabel
  from (select *, {US} as us, lag(user_id) over (partition by {K} order by ts, event_id) as before, lag({US}) over (partition by {K} order by ts, event_id) as before_us from events) e
  where before <> user_id and us - before_us <= {GAP}) c"""
#: DuckDB twins of the commerce links and the contacts in another way: keys and labels from lookup tables, the contact
#: before by a join with the event of the next smaller number.
LABELS = """lp as (select * from (values ('1-URGENT', 0), ('2-HIGH', 1), ('3-MEDIUM', 2), ('4-NOT SPECIFIED', 3), ('5-LOW', 4)) t(k, n)),
  ls as (select * from (values ('F', 0), ('O', 1), ('P', 2)) t(k, n)), lf as (select * from (values ('AF', 0), ('AO', 1), ('NF', 2), ('NO', 3), ('RF', 4), ('RO', 5)) t(k, n)),
  lt as (select * from (values ('ECONOMY', 0), ('LARGE', 1), ('MEDIUM', 2), ('PROMO', 3), ('SMALL', 4), ('STANDARD', 5)) t(k, n)),
  lg as (select * from (values ('AUTOMOBILE', 0), ('BUILDING', 1), ('FURNITURE', 2), ('HOUSEHOLD', 3), ('MACHINERY', 4)) t(k, n))"""
COMMERCE_TWIN = f"""select least(a, b) as src, greatest(a, b) as dst, lab as elabel from (with {LABELS},
  li as (select l_orderkey as o, l_partkey as p, l_suppkey as s, lf.n as f from lineitem join lf on lf.k = l_returnflag || l_linestatus)
  select 2 * {KIND} + n_nationkey as a, {KIND} + r_regionkey as b, 39 + r_regionkey as lab from nation join region on r_regionkey = n_regionkey
  union all select 3 * {KIND} + c_custkey, 2 * {KIND} + n_nationkey, 33 + lg.n from customer join nation on n_nationkey = c_nationkey join lg on lg.k = c_mktsegment
  union all select 4 * {KIND} + s_suppkey, 2 * {KIND} + n_nationkey, 38 from supplier join nation on n_nationkey = s_nationkey
  union all select 5 * {KIND} + o_orderkey, 3 * {KIND} + o_custkey, 3 * lp.n + ls.n from orders join lp on lp.k = o_orderpriority join ls on ls.k = o_orderstatus
  union all select 6 * {KIND} + p, 5 * {KIND} + o, 15 + f from li union all select 5 * {KIND} + o, 4 * {KIND} + s, 21 + f from li
  union all select 6 * {KIND} + p, 4 * {KIND} + s, 27 + lt.n from li join part on p_partkey = p join lt on lt.k = p_type) t"""
CONTACTS_TWIN = f"""select src, dst, elabel, nth, ts, event_id from (
  with n as (select event_id, user_id, ts, value, event_type, props->>'k' as k, row_number() over (partition by props->>'k' order by ts, event_id) as i from events),
  c as (select least(a.user_id, b.user_id) as src, greatest(a.user_id, b.user_id) as dst, b.ts, b.event_id, b.value, list_position(['click', 'error', 'purchase', 'signup'], b.event_type) as code
        from n a join n b on b.k = a.k and b.i = a.i + 1 and a.user_id <> b.user_id where b.ts <= a.ts + interval {GAP} minute)
  select src, dst, ts, event_id, case when value < 62 then 0 when value >= 194 then 6 else coalesce(nullif(code, 0), 5) end as elabel, row_number() over (partition by src, dst order by ts, event_id) as nth from c) t"""

#: DuckDB twins of similar.nearest_edges and similar.copy_edges, by comparing all pairs.
NEIGHBOURS = f"""select distinct least(a, b) as src, greatest(a, b) as dst, 0 as elabel from (
  select p.vec_id as a, q.vec_id as b, row_number() over (partition by p.vec_id order by list_dot_product(p.x, q.x) desc, q.vec_id) as k
  from (select vec_id, list_transform(embedding, lambda c: floor(c::double * {similar.SCALE} + 0.5)) as x from embeddings) p
  join (select vec_id, list_transform(embedding, lambda c: floor(c::double * {similar.SCALE} + 0.5)) as x from embeddings) q on p.vec_id <> q.vec_id) t where k <= 6"""
COPIES = r"""select src, dst, elabel from (
  with o as (select doc_id, text, min(doc_id) over (partition by text) as head from documents where text is not null),
  w as (select doc_id, regexp_extract_all(text, '[^\x20\x09-\x0D]+') as w from o where doc_id = head),
  s as (select distinct doc_id, array_to_string(w[i:i + 4], ' ') as g from (select doc_id, w, unnest(range(1, len(w) - 3)) as i from w where len(w) >= 5) t),
  z as (select doc_id, count(*) as n from s group by doc_id)
  select head as src, doc_id as dst, 1 as elabel from o where head < doc_id
  union all select c.a, c.b, 0 from (select p.doc_id as a, q.doc_id as b, count(*) as common from s p join s q on p.g = q.g and p.doc_id < q.doc_id group by 1, 2) c
  join z x on x.doc_id = c.a join z y on y.doc_id = c.b where 100 * common >= 80 * (x.n + y.n - common)) t"""


def edges_sql(name: str, dialect: str) -> str:
    """src, dst, elabel of a workload."""
    w, twin = WORDS[dialect] | {"GAP": str(GAP * MINUTE)}, dialect == "duckdb"
    links = COMMERCE_TWIN if twin else COMMERCE_LINKS
    if name == "copurchase":
        return COPURCHASE_TWIN if twin else COPURCHASE
    if name in ("commerce30", "commerce_kinds"):
        return f"select distinct src, dst, 0 as elabel from ({links}) l"
    if name == "commerce44":
        return f"select src, dst, cast(min(elabel) as int) as elabel from ({links}) l group by src, dst"
    if name == "contacts":
        return f"select src, dst, cast(elabel as int) as elabel from ({contacts_sql(dialect)}) f where nth = 1"
    if name == "turns":
        return "select src, dst, 0 as elabel from (select conv_id * 4294967296 + turn as src, lead(conv_id * 4294967296 + turn) over (partition by conv_id order by turn) as dst from conversations) t where dst is not null"
    if name == "hosts":
        return f"select page_id as src, dst, 0 as elabel from (select page_id, {w['NUMBER']} as dst from (select page_id, {w['HOST']} as host from pages) p where host <> '') h"
    if name == "neighbours":
        return NEIGHBOURS
    if name == "copies":
        return COPIES
    raise ValueError(name)


def contacts_sql(dialect: str) -> str:
    return CONTACTS_TWIN if dialect == "duckdb" else CONTACTS.format(**WORDS[dialect], GAP=GAP * MINUTE)


def arrivals44_sql(dialect: str) -> str:
    """(src, dst, elabel, day, key): the commerce links with labels and the first order that brings each; null day: no order."""
    links = COMMERCE_TWIN if dialect == "duckdb" else COMMERCE_LINKS
    o, k = 5 * KIND, KIND
    return f"""select l.src, l.dst, l.elabel, o_orderdate as day, o_orderkey as key from (select src, dst, cast(min(elabel) as int) as elabel from ({links}) l group by src, dst) l
left join orders on o_orderkey = case when l.src >= {o} and l.src < {o + k} then l.src - {o} when l.dst >= {o} and l.dst < {o + k} then l.dst - {o} end"""


def vertices_sql(name: str) -> str | None:
    """v, vlabel of a workload; None: every end of an edge, labelled by label_sql()."""
    if name == "commerce30":
        return f"select v, cast(vlabel as int) as vlabel from ({COMMERCE30}) x"
    if name == "commerce_kinds":
        return f"select v, cast((v - v % {KIND}) / {KIND} as int) as vlabel from ({COMMERCE30}) x"
    if name == "neighbours":
        return "select vec_id as v, label as vlabel from embeddings"
    if name == "copies":
        return "select doc_id as v, case lang when 'en' then 0 when 'fr' then 1 when 'de' then 2 when 'es' then 3 else 4 end as vlabel from documents"
    return None


def label_sql(name: str) -> str:
    if name == "copurchase":
        return MADE_UP.format(k=6)
    return {"turns": "cast(v % 2 as int)", "hosts": f"case when v >= {KIND} then 1 else 0 end"}.get(name, "0")


def oracle_ctes(name: str) -> str:
    """DuckDB: e(src, dst, elabel) and v(v, vlabel)."""
    ends = f"select v, {label_sql(name)} as vlabel from (select src as v from e union select dst from e) t"
    return f"e as ({edges_sql(name, 'duckdb')}), v as ({vertices_sql(name) or ends})"


_graphs: dict[tuple[str, str, str], PropertyGraph] = {}


def views(spark: SparkSession, sf_dir: str) -> None:
    for t in TABLES:
        spark.read.parquet(f"{sf_dir}/{t}.parquet").createOrReplaceTempView(t)


def load(spark: SparkSession, sf_dir: str, name: str = "copurchase") -> PropertyGraph:
    """The workload's graph, stored once for a session."""
    key = spark.sparkContext.applicationId, sf_dir, name
    if key not in _graphs:
        views(spark, sf_dir)
        found = {"neighbours": lambda: similar.nearest_edges(spark.table("embeddings")), "copies": lambda: similar.copy_edges(spark.table("documents"))}
        edges = written(found[name]() if name in found else spark.sql(edges_sql(name, "spark")), "edges")
        sql = vertices_sql(name)
        if sql:
            vertices = spark.sql(sql)
        else:
            vertices = both_ways(edges).select("v").distinct().select("v", F.expr(label_sql(name)).alias("vlabel"))
        _graphs[key] = PropertyGraph(written(vertices, "vertices"), edges)
    return _graphs[key]


def arrivals(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The contacts in order of arrival as a log of insertions: (seq, op, src, dst, elabel, ts)."""
    views(spark, sf_dir)
    rows = spark.sql(f"select src, dst, cast(elabel as int) as elabel, ts, event_id from ({contacts_sql('spark')}) f where nth = 1")
    return numbered(rows, [F.col("ts"), F.col("event_id")]).select("seq", F.lit("+").alias("op"), "src", "dst", "elabel", "ts")


def order_arrivals(spark: SparkSession, sf_dir: str) -> tuple[PropertyGraph, DataFrame]:
    """The commerce graph with 44 labels before the newest tenth of the orders, and these orders' links by date as insertions."""
    g = load(spark, sf_dir, "commerce44")
    views(spark, sf_dir)
    links = written(spark.sql(arrivals44_sql("spark")), "links")
    n = links.where("day is not null").count()
    seq = numbered(links.where("day is not null"), [F.col("day"), F.col("key"), F.col("src"), F.col("dst")])
    late = written(seq.where(F.col("seq") * 10 > 9 * n).select("seq", F.lit("+").alias("op"), "src", "dst", "elabel"), "arrivals")
    return PropertyGraph(g.vertices, written(g.edges.join(late.select("src", "dst"), ["src", "dst"], "left_anti"), "before")), late


def grown(g: PropertyGraph, n: int, walks: int, dense: bool, seed: int) -> list[tuple[list[tuple[int, int]], dict[tuple[int, int], int]]]:
    """Connected vertex sets of the graph: each as ((vertex, label), ...) in order of growth, with the labels of its induced edges.

    Walks start from edges drawn by hash over the whole graph and take a neighbour of what they have in each step, drawn
    by hash, or with dense the one with the most edges into it; the steps are joins over all arcs. The driver gets the
    walks' vertices and edges only.
    """
    arcs = written(both_ways(g.edges).select("v", "x", "elabel"), "arcs")
    pick = lambda *by: F.xxhash64(*by, F.lit(seed))
    first = arcs.orderBy(pick("v", "x"), "v", "x").limit(walks).select(F.xxhash64("v", "x").alias("walk"), F.array("v", "x").alias("have"))
    have = written(first, "walks")
    for i in range(2, n):
        border = have.select("walk", "have", F.explode("have").alias("v")).join(arcs, "v").where(~F.array_contains("have", F.col("x")))
        links = border.groupBy("walk", "x").agg(F.count("*").alias("links"))
        chosen = links.groupBy("walk").agg(F.max_by("x", F.struct(*([F.col("links")] if dense else []), pick("walk", "x", F.lit(i)), "x")).alias("x"))
        have = written(have.join(chosen, "walk").select("walk", F.concat("have", F.array("x")).alias("have")), "walks")
    spread = have.select("walk", F.posexplode("have").alias("i", "v"))
    inner = spread.join(arcs, "v").join(spread.select("walk", F.col("i").alias("j"), F.col("v").alias("x")), ["walk", "x"]).where("i < j")
    pairs: dict[int, dict[tuple[int, int], int]] = {}
    for r in inner.select("walk", "i", "j", "elabel").collect():  # at most walks * n^2 / 2
        pairs.setdefault(r.walk, {})[r.i, r.j] = r.elabel
    sets: dict[int, dict[int, tuple[int, int]]] = {}
    for r in spread.join(g.vertices, "v").collect():  # walks * n
        sets.setdefault(r.walk, {})[r.i] = (r.v, r.vlabel)
    return [([own[i] for i in range(n)], pairs[w]) for w, own in sorted(sets.items()) if len(own) == n]


def thinned(found, n: int, kind: str, rng: random.Random) -> QueryGraph | None:
    """A pattern of a class from the first n vertices of a grown set, if they give one."""
    vertices, induced = found
    pairs = [(i, j, e) for (i, j), e in sorted(induced.items()) if j < n]
    tree = [next(p for p in pairs if p[1] == j) for j in range(1, n)]
    if kind == "tree":
        pairs = tree
    elif kind == "sparse":
        more = [p for p in pairs if p not in tree]
        rng.shuffle(more)
        most = 3 * n // 2 - (n - 1)
        pairs = tree + more[: rng.randint(1, most) if most > 0 else 0]
    q = QueryGraph(tuple(x for _, x in vertices[:n]), tuple(pairs))
    return q if q.kind == kind else None


def extract_sets(g: PropertyGraph, sizes=(4, 6, 8, 10, 12), kinds=("tree", "sparse", "dense"), count: int = 100, seed: int = 1, tries: int = 4) -> dict[tuple[str, int], list[QueryGraph]]:
    """By class and size, up to count patterns taken from the whole graph. A set is short only if tries * count grown
    vertex sets have no more of its class (a graph may have no dense part at all, and four vertices never are dense)."""
    out, rng = {}, random.Random(seed)
    for dense in (False, True):
        mine = [k for k in kinds if (k == "dense") == dense]
        found = grown(g, max(sizes), tries * count, dense, seed) if mine else []
        for kind in mine:
            for n in sizes:
                got = (thinned(f, n, kind, rng) for f in found)
                out[kind, n] = [q for q in got if q is not None][:count]
    return out


def extract(g: PropertyGraph, n: int, kind: str, count: int, seed: int = 1) -> list[QueryGraph]:
    """Patterns of one size and class; an error if the graph gives fewer than count."""
    if kind == "dense" and n <= 4:
        raise ValueError("no pattern of this size is dense")
    found = extract_sets(g, (n,), (kind,), count, seed)[kind, n]
    if len(found) < count:
        raise ValueError(f"{len(found)} of {count} {kind} patterns of {n} vertices found")
    return found
