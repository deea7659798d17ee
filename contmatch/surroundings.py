"""Operators that users of the matcher need around it, each on the given tables and each with its DuckDB twin."""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from contmatch import registry
from contmatch.operators.graph import both_ways
from contmatch.operators.updates import SAMPLE
from contmatch.sources import workloads
from contmatch.sources.workloads import oracle_ctes
from contmatch.storage import shared_dir

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}
W1 = oracle_ctes("copurchase")
ARCS = "a as (select e.src as v, e.dst as x, elabel, p.vlabel, q.vlabel as xlabel from (select src, dst, elabel from e union all select dst, src, elabel from e) e join v p on p.v = e.src join v q on q.v = e.dst)"
G = f"with {W1}, {ARCS}"


def op(name: str, oracle: str | None = None):
    def keep(f):
        QUERIES[f"ops_{name}"] = f
        if oracle:
            ORACLES[f"ops_{name}"] = oracle
        return f

    return keep


def table(spark, sf_dir, name):
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def graph(spark, sf_dir):
    return workloads.load(spark, sf_dir)


@op("parquet_pruned", "select o_orderkey, o_orderpriority from orders where o_orderdate >= timestamp '2001-01-01' and o_orderdate < timestamp '2002-01-01'")
def _(s, d):
    return table(s, d, "orders").where("o_orderdate >= timestamp_ntz'2001-01-01 00:00:00' and o_orderdate < timestamp_ntz'2002-01-01 00:00:00'").select("o_orderkey", "o_orderpriority")


@op("json_csv_roundtrip", f"with {W1} select src, dst, elabel from e union all select src, dst, elabel from e")
def _(s, d):
    g, to = graph(s, d).edges, shared_dir(s)
    g.write.json(f"{to}/json")
    g.write.option("header", True).csv(f"{to}/csv")
    schema = "src long, dst long, elabel int"
    return s.read.schema(schema).json(f"{to}/json").unionByName(s.read.schema(schema).option("header", True).csv(f"{to}/csv"))


@op("partitioned_sink", f"{G} select v, x, vlabel from a where vlabel = 3")
def _(s, d):
    to = shared_dir(s)
    graph(s, d).arcs().select("v", "x", "vlabel").write.partitionBy("vlabel").parquet(f"{to}/arcs")
    return s.read.parquet(f"{to}/arcs").where("vlabel = 3").select("v", "x", F.col("vlabel").cast("int").alias("vlabel"))


@op("canonical_edge", "select least(l_partkey, l_suppkey) as a, greatest(l_partkey, l_suppkey) as b, count(*) as n from lineitem group by 1, 2")
def _(s, d):
    return table(s, d, "lineitem").groupBy(F.least("l_partkey", "l_suppkey").alias("a"), F.greatest("l_partkey", "l_suppkey").alias("b")).agg(F.count("*").alias("n"))


@op("filter_predicates", "select event_id from events where event_type in ('click', 'view') and value between 10 and 50 and props like '%1%' and user_id is not null and (event_type is not distinct from 'click' or value > 30)")
def _(s, d):
    c = F.col
    return table(s, d, "events").where(c("event_type").isin("click", "view") & c("value").between(10, 50) & c("props").like("%1%") & c("user_id").isNotNull() & (c("event_type").eqNullSafe("click") | (c("value") > 30))).select("event_id")


@op("join_broadcast", "select n_name, count(*) as n from customer join nation on n_nationkey = c_nationkey group by n_name")
def _(s, d):
    n = F.broadcast(table(s, d, "nation"))  # one row for each nation
    c = table(s, d, "customer")
    return c.join(n, c.c_nationkey == n.n_nationkey).groupBy("n_name").agg(F.count("*").alias("n"))


PATHS = f"{G} select p.vlabel as la, p.xlabel as lb, q.xlabel as lc, count(*) as n from a p join a q on q.v = p.x where q.x <> p.v group by 1, 2, 3"


def _paths(s, d, hint):
    a = graph(s, d).arcs().select("v", "x", "vlabel", "xlabel")
    b = a.select(F.col("v").alias("x"), F.col("x").alias("y"), F.col("xlabel").alias("lc"))
    return a.join(b.hint(hint), "x").where("y <> v").groupBy(F.col("vlabel").alias("la"), F.col("xlabel").alias("lb"), "lc").agg(F.count("*").alias("n"))


op("join_shuffle_hash", PATHS)(lambda s, d: _paths(s, d, "shuffle_hash"))
op("join_sort_merge", PATHS)(lambda s, d: _paths(s, d, "merge"))


@op("join_nested_loop", "select a.r_name as a, b.r_name as b from region a join region b on a.r_regionkey < b.r_regionkey")
def _(s, d):
    r = table(s, d, "region")
    return r.alias("a").join(r.alias("b"), F.col("a.r_regionkey") < F.col("b.r_regionkey")).select(F.col("a.r_name").alias("a"), F.col("b.r_name").alias("b"))


@op("join_interval", "select a.event_id as a, b.event_id as b from events a join events b on a.user_id = b.user_id and b.ts > a.ts and b.ts <= a.ts + interval 60 minute")
def _(s, d):
    e = table(s, d, "events").select("event_id", "user_id", "ts")
    a, b = e.alias("a"), e.alias("b")
    return a.join(b, (F.col("a.user_id") == F.col("b.user_id")) & (F.col("b.ts") > F.col("a.ts")) & (F.col("b.ts") <= F.col("a.ts") + F.expr("interval 60 minutes"))).select(F.col("a.event_id").alias("a"), F.col("b.event_id").alias("b"))


@op("join_asof", "select p.event_id, max(e.event_id) as before from events p left join events e on e.user_id = p.user_id and (e.ts < p.ts) where p.event_type = 'purchase' group by p.event_id")
def _(s, d):
    e = table(s, d, "events").withColumn("us", F.unix_micros(F.col("ts").cast("timestamp")))
    w = W.partitionBy("user_id").orderBy("us").rangeBetween(W.unboundedPreceding, -1)
    return e.withColumn("before", F.max("event_id").over(w)).where("event_type = 'purchase'").select("event_id", "before")


TRIANGLE = "select 1 from a b join a c on c.v = b.x where b.v = a.x and c.x = a.v"


@op("join_semi", f"{G} select distinct v from a where exists ({TRIANGLE})")
def _(s, d):
    return graph(s, d).in_triangles()


@op("join_anti", f"{G} select v from v where v not in (select v from a where exists ({TRIANGLE}))")
def _(s, d):
    return graph(s, d).vertices.select("v").join(QUERIES["ops_join_semi"](s, d), "v", "left_anti")


@op("join_outer_diff", f"with {W1}, f as (select x, count(*) as n from (select src as x from e union all select dst from e) t group by x), g as (select x, count(*) as n from (select src as x from e where not (((src * 31 + dst * 17) % 101) % 10 = 0) union all select dst from e where not (((src * 31 + dst * 17) % 101) % 10 = 0)) t group by x) select f.x as v, f.n - coalesce(g.n, 0) as gained from f left join g on g.x = f.x where f.n <> coalesce(g.n, 0)")
def _(s, d):
    deg = lambda e, c: both_ways(e).groupBy("v").agg(F.count("*").alias(c))
    e = graph(s, d).edges
    out = deg(e, "n").join(deg(e.where(f"not ({SAMPLE})"), "m"), "v", "full_outer")
    return out.select("v", (F.coalesce("n", F.lit(0)) - F.coalesce("m", F.lit(0))).alias("gained")).where("gained <> 0")


@op("agg_hash", f"with {W1}, g as (select x, count(*) as d from (select src as x from e union all select dst from e) t group by x) select vlabel, count(*) as n, sum(d)::bigint as total, min(d) as lo, max(d) as hi from g join v on v.v = g.x group by vlabel")
def _(s, d):
    g = graph(s, d)
    return g.degree().join(g.vertices, "v").groupBy("vlabel").agg(F.count("*").alias("n"), F.sum("degree").alias("total"), F.min("degree").alias("lo"), F.max("degree").alias("hi"))


@op("agg_lists", f"{G} select v, array_to_string(list_sort(list(x)), ',') as near from a group by v")
def _(s, d):
    return graph(s, d).arcs().groupBy("v").agg(F.array_join(F.array_sort(F.collect_list("x")), ",").alias("near"))


@op("agg_distinct", f"{G} select count(distinct v) as vs, count(distinct vlabel) as ls, count(distinct (vlabel, xlabel)) as pairs from a")
def _(s, d):
    return graph(s, d).arcs().agg(F.countDistinct("v").alias("vs"), F.countDistinct("vlabel").alias("ls"), F.countDistinct("vlabel", "xlabel").alias("pairs"))


@op("agg_approx")
def _(s, d):
    return graph(s, d).degree().agg(F.approx_count_distinct("v").alias("vs"), F.percentile_approx("degree", 0.5).alias("median"))


LEVELS = "select vlabel, xlabel, count(*) as n from a group by "
op("agg_rollup", f"{G} {LEVELS} rollup (vlabel, xlabel)")(lambda s, d: graph(s, d).arcs().rollup("vlabel", "xlabel").agg(F.count("*").alias("n")))
op("agg_cube", f"{G} {LEVELS} cube (vlabel, xlabel)")(lambda s, d: graph(s, d).arcs().cube("vlabel", "xlabel").agg(F.count("*").alias("n")))


@op("agg_grouping_sets", f"{G} {LEVELS} grouping sets ((vlabel), (xlabel), ())")
def _(s, d):
    graph(s, d).arcs().createOrReplaceTempView("graph_arcs")
    return s.sql("select vlabel, xlabel, count(*) as n from graph_arcs group by grouping sets ((vlabel), (xlabel), ())")


@op("agg_pivot", f"{G} select vlabel, " + ", ".join(f"nullif(count(*) filter (where xlabel = {i}), 0) as l{i}" for i in range(6)) + " from a group by vlabel")
def _(s, d):
    out = graph(s, d).arcs().groupBy("vlabel").pivot("xlabel", list(range(6))).agg(F.count("v"))
    return out.withColumnsRenamed({str(i): f"l{i}" for i in range(6)})


@op("agg_filter_clause", f"{G} select vlabel, count(*) filter (where xlabel = 0) as zero, count(*) filter (where xlabel > 2) as high from a group by vlabel")
def _(s, d):
    return graph(s, d).arcs().groupBy("vlabel").agg(F.count_if(F.col("xlabel") == 0).alias("zero"), F.count_if(F.col("xlabel") > 2).alias("high"))


@op("agg_max_by", f"{G}, c as (select v, xlabel, count(*) as n from a group by v, xlabel) select v, xlabel as label from (select *, row_number() over (partition by v order by n desc, xlabel) as k from c) t where k = 1")
def _(s, d):
    c = graph(s, d).arcs().groupBy("v", "xlabel").agg(F.count("*").alias("n"))
    return c.groupBy("v").agg(F.max_by("xlabel", F.struct("n", -F.col("xlabel"))).alias("label"))


DEG = f"with {W1}, g as (select x, count(*) as d from (select src as x from e union all select dst from e) t group by x), h as (select g.x as v, d, vlabel from g join v on v.v = g.x)"


def _deg(s, d):
    g = graph(s, d)
    return g.degree().join(g.vertices, "v").withColumnRenamed("degree", "d")


@op("win_rank", f"{DEG} select v, rank() over w as r, dense_rank() over w as dr, row_number() over (partition by vlabel order by d desc, v) as n, ntile(4) over (partition by vlabel order by d desc, v) as q from h window w as (partition by vlabel order by d desc)")
def _(s, d):
    w, t = W.partitionBy("vlabel").orderBy(F.desc("d")), W.partitionBy("vlabel").orderBy(F.desc("d"), "v")
    return _deg(s, d).select("v", F.rank().over(w).alias("r"), F.dense_rank().over(w).alias("dr"), F.row_number().over(t).alias("n"), F.ntile(4).over(t).alias("q"))


@op("win_analytic", "select event_id, lag(event_id) over w as before, lead(event_id) over w as after, first_value(event_type) over w as first_type from events window w as (partition by user_id order by ts, event_id)")
def _(s, d):
    w = W.partitionBy("user_id").orderBy("ts", "event_id")
    return table(s, d, "events").select("event_id", F.lag("event_id").over(w).alias("before"), F.lead("event_id").over(w).alias("after"), F.first("event_type").over(w).alias("first_type"))


@op("win_frames", "select event_id, ten, running::bigint as running from (select event_id, count(*) over (partition by user_id order by ts, event_id rows between 9 preceding and current row) as ten, sum(case when event_type = 'click' then 1 else -1 end) over (partition by user_id order by ts, event_id) as running from events) t")
def _(s, d):
    w = W.partitionBy("user_id").orderBy("ts", "event_id")
    return table(s, d, "events").select("event_id", F.count("*").over(w.rowsBetween(-9, 0)).alias("ten"), F.sum(F.when(F.col("event_type") == "click", 1).otherwise(-1)).over(w.rowsBetween(W.unboundedPreceding, 0)).alias("running"))


@op("win_range_time", "select event_id, count(*) over (partition by user_id order by ts range between interval 24 hour preceding and current row) as day from events")
def _(s, d):
    us = F.unix_micros(F.col("ts").cast("timestamp"))
    return table(s, d, "events").select("event_id", F.count("*").over(W.partitionBy("user_id").orderBy(us).rangeBetween(-86_400_000_000, 0)).alias("day"))


op("topk_global", f"{DEG} select v, d from h order by d desc, v limit 10")(lambda s, d: _deg(s, d).select("v", "d").orderBy(F.desc("d"), "v").limit(10))
op("topk_group", f"{DEG} select v, d, vlabel from (select *, row_number() over (partition by vlabel order by d desc, v) as k from h) t where k <= 3")(
    lambda s, d: _deg(s, d).withColumn("k", F.row_number().over(W.partitionBy("vlabel").orderBy(F.desc("d"), "v"))).where("k <= 3").select("v", "d", "vlabel")
)
EVEN, LOW = "select v from h where d % 2 = 0", "select v from h where d < 8"
for _name, _sql, _how in (("set_union", "union", lambda a, b: a.union(b).distinct()), ("set_union_all", "union all", lambda a, b: a.unionAll(b)), ("set_intersect", "intersect", lambda a, b: a.intersect(b)), ("set_except", "except", lambda a, b: a.exceptAll(b))):
    op(_name, f"{DEG} {EVEN} {_sql} {LOW}")(lambda s, d, how=_how: how(_deg(s, d).where("d % 2 = 0").select("v"), _deg(s, d).where("d < 8").select("v")))


@op("fn_string", "select page_id, regexp_extract(url, '^https?://([^/?#]+)', 1) as host, lower(substr(url, 1, 12)) as head, lpad(cast(page_id as varchar), 6, '0') as padded, length(html) as n from pages")
def _(s, d):
    return table(s, d, "pages").select("page_id", F.regexp_extract("url", "^https?://([^/?#]+)", 1).alias("host"), F.lower(F.substring("url", 1, 12)).alias("head"), F.lpad(F.col("page_id").cast("string"), 6, "0").alias("padded"), F.length("html").cast("long").alias("n"))


@op("fn_date", "select year(o_orderdate)::int as y, month(o_orderdate)::int as m, count(*) as n from orders group by 1, 2")
def _(s, d):
    return table(s, d, "orders").groupBy(F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m")).agg(F.count("*").alias("n"))


@op("fn_math", f"{DEG} select v, cast(floor(log2(d)) as bigint) as bucket, greatest(d, 4) as g, (v * 7919 + 104729) % 1000003 % 7 as r from h")
def _(s, d):
    return _deg(s, d).select("v", F.floor(F.log2("d")).alias("bucket"), F.greatest("d", F.lit(4)).alias("g"), F.expr("(v * 7919 + 104729) % 1000003 % 7").alias("r"))


@op("fn_array", f"{G}, l as (select v, list(x) as xs from a group by v) select e.src, e.dst, len(list_intersect(p.xs, q.xs))::int as common from e join l p on p.v = e.src join l q on q.v = e.dst")
def _(s, d):
    return graph(s, d).common_neighbours()


@op("fn_map", f"{G} select v, count(*) filter (where xlabel = 2) as twos from a group by v")
def _(s, d):
    m = graph(s, d).nlf(use_elabel=False).groupBy("v").agg(F.map_from_entries(F.collect_list(F.struct("xlabel", "cnt"))).alias("m"))
    return m.select("v", F.coalesce(F.try_element_at("m", F.lit(2)), F.lit(0)).cast("long").alias("twos"))


op("fn_json", "select event_id, cast(json_extract_string(props, '$.k') as int) as k from events")(lambda s, d: table(s, d, "events").select("event_id", F.from_json("props", "k int")["k"].alias("k")))
op("fn_explode", f"with {W1} select src as v, dst as x from e union all select dst, src from e")(lambda s, d: both_ways(graph(s, d).edges).select("v", "x"))


@op("subquery_correlated", f"{DEG} select v from h where d > (select avg(d) from h i where i.vlabel = h.vlabel)")
def _(s, d):
    _deg(s, d).createOrReplaceTempView("graph_degrees")
    return s.sql("select v from graph_degrees h where d > (select avg(d) from graph_degrees i where i.vlabel = h.vlabel)")


@op("reach_three_hops", f"{G}, r0 as (select min(v) as v from v), r1 as (select x as v from a where v in (select v from r0)), r2 as (select x as v from a where v in (select v from r1)), r3 as (select x as v from a where v in (select v from r2)) select v from r0 union select v from r1 union select v from r2 union select v from r3")
def _(s, d):
    g = graph(s, d)
    arcs, out = both_ways(g.edges).select("v", "x"), g.vertices.agg(F.min("v").alias("v"))
    near = out
    for _ in range(3):
        near = arcs.join(near, "v", "left_semi").select(F.col("x").alias("v")).distinct()
        out = out.union(near)
    return out.distinct()


@op("tumbling", "select date_trunc('hour', ts) as hour, count(*) as n from events group by 1")
def _(s, d):
    return table(s, d, "events").groupBy(F.window("ts", "1 hour")["start"].alias("hour")).agg(F.count("*").alias("n"))


@op("session", "with g as (select *, case when ts - lag(ts) over (partition by user_id order by ts) < interval 30 minute then 0 else 1 end as fresh from events), k as (select *, sum(fresh) over (partition by user_id order by ts) as k from g) select user_id, count(*) as n, min(event_id) as first_event from k group by user_id, k")
def _(s, d):
    return table(s, d, "events").groupBy("user_id", F.session_window("ts", "30 minutes")).agg(F.count("*").alias("n"), F.min("event_id").alias("first_event")).select("user_id", "n", "first_event")


@op("udf_pandas", f"with {W1} select src, dst, (src * 31 + dst * 17) % 101 as h from e")
def _(s, d):
    @F.pandas_udf("long")
    def mixed(a, b):
        return (a * 31 + b * 17) % 101

    return graph(s, d).edges.select("src", "dst", mixed("src", "dst").alias("h"))


@op("udtf_match", f"with {registry.SHAPES}, p as (select *, length(shape)::int as n, (length(shape) > 2 and shape[1] = shape[-1])::int as closed from shapes) select shape, orders, case closed when 1 then 'sparse' else 'tree' end as kind, n, n - 1 + closed as m from p")
def _(s, d):
    """A table function over pattern text: each order's path of lines, closed to a ring where its ends have one flag."""
    from pyspark.sql.functions import udtf

    @udtf(returnType="kind string, n int, m int")
    class Describe:
        def eval(self, text: str):
            from contmatch.plans.query import parse

            q = parse(text)
            yield q.kind, q.n, len(q.edges)

    s.udtf.register("describe_pattern", Describe)
    letters = F.filter(F.split("shape", ""), lambda c: c != "")
    path = F.array_join(F.transform(letters, lambda c, i: F.concat(F.lit("(l"), i.cast("string"), F.lit(":"), F.ascii(c).cast("string"), F.lit(")"))), "-[0]-")
    closed = (F.length("shape") > 2) & (F.substring("shape", 1, 1) == F.substring("shape", -1, 1))
    text = F.concat(path, F.when(closed, F.concat(F.lit(", (l0)-[*]-(l"), (F.length("shape") - 1).cast("string"), F.lit(")"))).otherwise(""))
    registry.order_shapes(s, d).withColumn("text", text).createOrReplaceTempView("order_patterns")
    return s.sql("select shape, orders, kind, n, m from order_patterns, lateral describe_pattern(text)")


@op("stream_delta", f"select sign, u0, u1, u2 from ({registry.delta_sql(registry.W1, registry.INSERT, registry.FIXTURES['qtri'])}) t")
def _(s, d):
    """The stream in two micro-batches of files: the rows of the delta sink."""
    from contmatch.streaming.stream import Matcher

    g, u = registry.stream(s, d, "insert")
    q, to = registry.FIXTURES["qtri"], shared_dir(s)
    log = u.select("op", "src", "dst", "elabel", (F.lit("2024-01-01").cast("timestamp") + F.make_interval(secs=F.col("seq"))).alias("ts"), "seq")
    half = u.count() // 2
    for i, part in enumerate((log.where(F.col("seq") <= half), log.where(F.col("seq") > half))):
        part.drop("seq").coalesce(1).write.parquet(f"{to}/log/b={i}")
    m = Matcher(s, g, q, f"{to}/state")
    m.start(f"{to}/log/b=*").awaitTermination()
    return m.deltas().select("sign", "u0", "u1", "u2")


@op("bucketed_sink", f"{G} select v, count(*) as n from a group by v")
def _(s, d):
    """Arcs in a table bucketed and sorted by v: the aggregation over v has no exchange."""
    name = "contmatch_arcs_" + shared_dir(s).rsplit("-", 1)[1]
    graph(s, d).arcs().select("v", "x").write.bucketBy(8, "v").sortBy("v").option("path", shared_dir(s)).saveAsTable(name)
    return s.table(name).groupBy("v").agg(F.count("*").alias("n"))


@op("join_cross_by_key", f"{G}, p as (select v, x from a where xlabel = 0), q as (select v, x from a where xlabel = 1) select p.v, p.x as a, q.x as b from p join q on q.v = p.v")
def _(s, d):
    """The product of two unconnected parts of a pattern, within each key."""
    a = graph(s, d).arcs()
    return a.where("xlabel = 0").select("v", F.col("x").alias("a")).join(a.where("xlabel = 1").select("v", F.col("x").alias("b")), "v")


@op("win_first_value", "select event_id, first_value(event_type) over w as first_type, nth_value(event_type, 2) over w as second_type, last_value(event_type) over w as last_type from events window w as (partition by user_id order by ts, event_id rows between unbounded preceding and unbounded following)")
def _(s, d):
    w = W.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(W.unboundedPreceding, W.unboundedFollowing)
    return table(s, d, "events").select("event_id", F.first("event_type").over(w).alias("first_type"), F.nth_value("event_type", 2).over(w).alias("second_type"), F.last("event_type").over(w).alias("last_type"))


@op("agg_partial_final", f"{G} select vlabel, elabel, xlabel, count(*) as n, count(distinct v) as vs from a group by vlabel, elabel, xlabel")
def _(s, d):
    return graph(s, d).arcs().groupBy("vlabel", "elabel", "xlabel").agg(F.count("*").alias("n"), F.countDistinct("v").alias("vs"))


op("set_except_distinct", f"{DEG} {EVEN} except {LOW}")(lambda s, d: _deg(s, d).where("d % 2 = 0").select("v").subtract(_deg(s, d).where("d < 8").select("v")))


@op("fn_array_higher_order", f"{G}, l as (select v, list_sort(list(x)) as xs from a group by v) select v, len(list_filter(xs, lambda x: x % 2 = 0)) as evens, list_sum(xs)::bigint as total, len(xs) > 3 as hub from l")
def _(s, d):
    near = graph(s, d).arcs().groupBy("v").agg(F.sort_array(F.collect_list("x")).alias("xs"))
    return near.select("v", F.size(F.filter("xs", lambda x: x % 2 == 0)).cast("long").alias("evens"), F.aggregate("xs", F.lit(0).cast("long"), lambda a, x: a + x).alias("total"), (F.size("xs") > 3).alias("hub"))


@op("reach_recursive", f"{G}, r as (select x, row_number() over (order by x) as k from (select distinct x from a) t), h(v, depth) as (select min(v), 0 from v) select v, min(depth)::int as depth from (select v, 0 as depth from h union select a.x, 1 from a where a.v in (select v from h) union select b.x, 2 from a join a b on b.v = a.x where a.v in (select v from h)) t group by v")
def _(s, d):
    """Hops from one vertex, the nearest two levels, by a recursive table expression."""
    g = graph(s, d)
    both_ways(g.edges).select("v", "x").createOrReplaceTempView("graph_hops")
    g.vertices.createOrReplaceTempView("graph_vertices")
    return s.sql("with recursive h(v, depth) as (select min(v), 0 from graph_vertices union all select x, depth + 1 from h join graph_hops using (v) where depth < 2) select v, min(depth) as depth from h group by v")


@op("sliding", "select hour, count(*) as n from (select date_trunc('hour', ts) as hour from events union all select date_trunc('hour', ts) - interval 1 hour from events) t group by hour")
def _(s, d):
    return table(s, d, "events").groupBy(F.window("ts", "2 hours", "1 hour")["start"].alias("hour")).agg(F.count("*").alias("n"))


@op("udf_arrow", f"with {W1} select src, dst from e where (src + dst) % 3 = 0")
def _(s, d):
    """An Arrow batch map: record batches in, record batches out."""
    def keep(batches):
        import pyarrow as pa
        import pyarrow.compute as pc

        for b in batches:
            total = pc.add(b.column("src"), b.column("dst"))
            rest = pc.subtract(total, pc.multiply(pc.divide(total, 3), 3))
            yield pa.RecordBatch.from_arrays([b.column("src"), b.column("dst")], ["src", "dst"]).filter(pc.equal(rest, 0))

    return graph(s, d).edges.mapInArrow(keep, "src long, dst long")


@op("udf_grouped", f"{G} select vlabel, count(*) as n, max(x) as top from a group by vlabel")
def _(s, d):
    """A grouped map over groups salted to a bounded size, then a final fold."""
    def fold(pdf):
        return pdf.groupby("vlabel").agg(n=("x", "size"), top=("x", "max")).reset_index()

    a = graph(s, d).arcs().select("vlabel", "x", F.pmod(F.xxhash64("v", "x"), F.lit(16)).alias("salt"))
    parts = a.groupBy("vlabel", "salt").applyInPandas(fold, "vlabel int, n long, top long")
    return parts.groupBy("vlabel").agg(F.sum("n").alias("n"), F.max("top").alias("top"))


@op("udaf_pandas", f"{DEG} select vlabel, max(d)::bigint as peak from h group by vlabel")
def _(s, d):
    """A grouped aggregate in pandas over counts of each degree, which are few."""
    @F.pandas_udf("long")
    def peak(x: pd.Series) -> int:
        return int(x.max())

    return _deg(s, d).select("vlabel", "d").distinct().groupBy("vlabel").agg(peak("d").alias("peak"))


def _streamed(s, d, make, mode="append", batches=2):
    """Rows of a streaming query over the events, written as files in batches, read once to the end."""
    to = shared_dir(s)
    rows = table(s, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    top = rows.agg(F.max("event_id").alias("m")).first().m or 0
    for i in range(batches):  # event ids rise with time
        lo, hi = i * (top + 1) // batches, (i + 1) * (top + 1) // batches
        rows.where(f"event_id >= {lo} and event_id < {hi}").coalesce(1).write.parquet(f"{to}/in/b={i}")
    source = s.readStream.schema(rows.schema).option("maxFilesPerTrigger", 1).parquet(f"{to}/in/b=*")
    out = make(source)
    sink = out.writeStream.format("parquet").option("path", f"{to}/out").option("checkpointLocation", f"{to}/ck").outputMode(mode).trigger(availableNow=True).start()
    sink.awaitTermination()
    return s.read.schema(out.schema).parquet(f"{to}/out")


CLOSED = "(select max(ts) from events) - interval 10 minute"


@op("stream_tumbling", f"select hour, n from (select date_trunc('hour', ts) as hour, count(*) as n from events group by 1) t where hour + interval 1 hour <= {CLOSED}")
def _(s, d):
    """Windows that the watermark has closed."""
    def make(e):
        return e.withWatermark("ts", "10 minutes").groupBy(F.window("ts", "1 hour")).agg(F.count("*").alias("n")).select(F.col("window.start").alias("hour"), "n")

    return _streamed(s, d, make)


@op("stream_dedup", "select distinct event_id from events")
def _(s, d):
    """Every event comes twice; copies within the watermark go."""
    def make(e):
        twice = e.select("event_id", "ts", F.explode(F.array(F.lit(1), F.lit(2))).alias("nth"))
        return twice.withWatermark("ts", "10 minutes").dropDuplicatesWithinWatermark(["event_id"]).select("event_id")

    return _streamed(s, d, make)


@op("stream_interval_join", "select a.event_id as a, b.event_id as b from events a join events b on a.user_id = b.user_id and a.event_type = 'click' and b.event_type = 'purchase' and b.ts >= a.ts and b.ts <= a.ts + interval 60 minute")
def _(s, d):
    """Clicks and the purchases of the same user within an hour, both streams with watermarks."""
    def make(e):
        a = e.where("event_type = 'click'").select(F.col("event_id").alias("a"), F.col("user_id").alias("ua"), F.col("ts").alias("ta")).withWatermark("ta", "10 minutes")
        b = e.where("event_type = 'purchase'").select(F.col("event_id").alias("b"), F.col("user_id").alias("ub"), F.col("ts").alias("tb")).withWatermark("tb", "10 minutes")
        return a.join(b, F.expr("ua = ub and tb >= ta and tb <= ta + interval 60 minutes")).select("a", "b")

    return _streamed(s, d, make)


@op("stream_stateful", "select user_id, count(*) as n from events group by user_id")
def _(s, d):
    """Running counts by user kept in state; the last of each user."""
    def count(key, pdfs, state):
        n = state.get[0] if state.exists else 0
        n += sum(len(p) for p in pdfs)
        state.update((n,))
        yield pd.DataFrame({"user_id": [key[0]], "n": [n]})

    def make(e):
        return e.select("user_id", "event_id").groupBy("user_id").applyInPandasWithState(count, "user_id long, n long", "n long", "append", "NoTimeout")

    return _streamed(s, d, make).groupBy("user_id").agg(F.max("n").alias("n"))


@op("stream_sliding", f"select hour, count(*) as n from (select date_trunc('hour', ts) as hour from events union all select date_trunc('hour', ts) - interval 1 hour from events) t where hour + interval 2 hour <= {CLOSED} group by hour")
def _(s, d):
    """Windows of two hours, one each hour, that the watermark has closed."""
    def make(e):
        return e.withWatermark("ts", "10 minutes").groupBy(F.window("ts", "2 hours", "1 hour")).agg(F.count("*").alias("n")).select(F.col("window.start").alias("hour"), "n")

    return _streamed(s, d, make)


@op("stream_session", f"with g as (select *, case when ts - lag(ts) over (partition by user_id order by ts) < interval 30 minute then 0 else 1 end as fresh from events), k as (select *, sum(fresh) over (partition by user_id order by ts) as k from g) select user_id, n, first_event from (select user_id, count(*) as n, min(event_id) as first_event, max(ts) + interval 30 minute as until from k group by user_id, k) t where until <= {CLOSED}")
def _(s, d):
    """Sessions of each user that the watermark has closed."""
    def make(e):
        return e.withWatermark("ts", "10 minutes").groupBy("user_id", F.session_window("ts", "30 minutes")).agg(F.count("*").alias("n"), F.min("event_id").alias("first_event")).select("user_id", "n", "first_event")

    return _streamed(s, d, make)


@op("stream_watermark_late", f"select sign, u0, u1, u2 from ({registry.delta_sql(registry.W1, registry.INSERT, registry.FIXTURES['qtri'])}) t")
def _(s, d):
    """Half of the updates come two hours late: they are put aside, then replayed as a batch of their own; the deltas add
    up to those of the whole log, whatever the order."""
    from contmatch.streaming.stream import Matcher

    g, u = registry.stream(s, d, "insert")
    noon = F.lit("2024-01-01 12:00:00").cast("timestamp")
    rows = u.select("op", "src", "dst", "elabel", F.when(F.col("seq") % 2 == 0, noon).otherwise(noon - F.expr("interval 2 hours")).alias("ts"))
    m = Matcher(s, g, registry.FIXTURES["qtri"], shared_dir(s))
    m.take(rows.limit(0), 0)
    m.take(rows.where(F.col("ts") == noon).limit(1), 1)
    m.take(rows, 2)
    m.replay(3)
    return m.deltas().select("sign", "u0", "u1", "u2")


@op("catalog_statistics", "select count(*) as n from nation")
def _(s, d):
    """Row count that the catalogue knows after ANALYZE TABLE."""
    name = f"nation_{abs(hash(shared_dir(s)))}"
    table(s, d, "nation").write.saveAsTable(name)
    try:
        s.sql(f"analyze table {name} compute statistics")
        text = s.sql(f"describe extended {name}").where("col_name = 'Statistics'").first().data_type
    finally:
        s.sql(f"drop table {name}")
    return s.createDataFrame([(int(text.split(",")[1].split()[0]),)], "n long")


@op("observed_counts", "select count(*) as n, max(l_quantity) as most from lineitem")
def _(s, d):
    """Metrics gathered while a plan runs, without a pass of their own."""
    from pyspark.sql import Observation

    seen = Observation("lines")
    table(s, d, "lineitem").observe(seen, F.count("*").alias("n"), F.max("l_quantity").alias("most")).write.format("noop").mode("overwrite").save()
    return s.createDataFrame([(seen.get["n"], seen.get["most"])], "n long, most double")
