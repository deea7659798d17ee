"""Mixing sources to target weights as a curriculum whose weights change over the training run.

Targets: each source has a weight and a size (words of its documents). Together sources shall give a share of all
sizes, split by weight; a target stops at a multiple of its source's size and the excess goes to the others by weight.
Order: a source's documents lie one after another, in the order of a hash of doc_id, on a line of words that repeats
until the target is used up; the last document may be cut there. Time: a source's schedule says how its rate changes
from the start of training (tilt < 0: early, > 0: late); its integral is the source's cumulative demand. A document
trains where the demand of its source, inverted, meets the document's place on the line. Documents are range-sorted by
that position.

Cumulative words come from two levels of sums, so that one source may hold any share of the rows: sums over hash
buckets within a source, and sums within a bucket. Sources stay a table, however many there are: which of them stop at
their limit is found in rounds, each a sum over that table, in whole numbers.

Defined results: a null text has size 0; sources sort by code point, a null source is one of its own and comes last;
rows with equal ids are documents each, in the order of their sizes and a hash of their texts (rows equal in all that
are alike and share their words in any order); other columns are ignored by mix() and kept by mixed(); an empty table gives an
empty result.
"""

from __future__ import annotations

import math
from fractions import Fraction

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from contmatch.llm.common import WORD, documents, fresh, ranges, written
from contmatch.storage import numbered

WEIGHTS = (5, 2, 1)
#: How a source's rate changes over training, repeating like the weights: the heavy sources early, the light ones late.
TILTS = (-0.5, 0.0, 0.5)
REPEATS = 3


def targets(sums: DataFrame, weights=WEIGHTS, share=1, repeats: int = REPEATS, tilts=TILTS) -> DataFrame:
    """(source, source_size, target, words, rounds, tilt) from (source, size); words: the target in whole words.

    A target is level * weight or, if that is more, repeats * source_size; the level is what the other sources' weights
    leave of the words that are left. Each round holds the sources that the level before put over their limit.
    """
    ranked = numbered(sums, [F.col("source").isNull(), F.col("source")], "nth")
    pick = lambda xs, kind: F.element_at(F.array(*(F.lit(x).cast(kind) for x in xs)), ((F.col("nth") - 1) % len(xs) + 1).cast("int"))
    plan = written(ranked.select("source", F.col("size").alias("source_size"), pick(weights, "long").alias("weight"), pick(tilts, "double").alias("tilt")), "sources")
    limit, share, num, den = F.col("source_size") * repeats, Fraction(share), None, None
    total = plan.agg(F.sum("source_size")).first()[0] or 0
    while True:
        # Compared in whole numbers: a source is held if its limit is under the level, num / den, times its weight.
        held = F.lit(False) if num is None else limit.cast("decimal(38,0)") * F.lit(den).cast("decimal(19,0)") < F.col("weight").cast("decimal(38,0)") * F.lit(num).cast("decimal(19,0)")
        r = plan.agg(F.sum(F.when(held, limit).otherwise(0)).alias("used"), F.sum(F.when(held, 0).otherwise(F.col("weight"))).alias("free")).first()
        left = share * total - (r.used or 0)
        now = (left.numerator, left.denominator * r.free) if r.free else None
        if now is None or now == (num, den):
            break
        num, den = now
    if num is None:
        return plan.select("source", "source_size", F.lit(0.0).alias("target"), F.lit(0).cast("long").alias("words"), F.lit(0).cast("long").alias("rounds"), "tilt")
    level = F.col("weight") * F.lit(num)
    target = F.when(held, limit.cast("double")).otherwise(level.cast("double") / F.lit(den).cast("double"))
    words = F.when(held, limit).otherwise(F.expr(f"weight * {num}L div {den}L"))
    return plan.select("source", "source_size", target.alias("target"), words.cast("long").alias("words"), F.when(F.col("source_size") > 0, F.floor(words / F.col("source_size"))).otherwise(0).cast("long").alias("rounds"), "tilt")


def sized(docs: DataFrame) -> DataFrame:
    """doc_id, source, size, the hash that orders documents and one of the text."""
    return docs.select(F.col("doc_id").cast("long"), F.col("source").cast("string"), F.coalesce(F.regexp_count("text", F.lit(WORD)), F.lit(0)).cast("long").alias("size"), F.md5(F.coalesce(F.col("doc_id").cast("string"), F.lit(""))).alias("turn"), F.xxhash64("text").alias("tie"))


def mix(docs: DataFrame, weights=WEIGHTS, share=1, repeats: int = REPEATS, tilts=TILTS, buckets: int | None = None) -> DataFrame:
    """doc_id, source, turn, size, source_size, target, taken, passes and position of each row's first word.

    tilts: between -1 and 1, repeating: the rate of a source runs in a line from 1 - tilt to 1 + tilt of its mean.
    position: 0 (start of training) to 1, null for a row that lies behind its source's target.
    """
    rows = written(sized(docs), "sizes")
    plan = targets(rows.groupBy("source").agg(F.sum("size").alias("size")), weights, share, repeats, tilts)
    # As many buckets to a source as rows to a bucket: both levels of sums grow with the root of the rows.
    buckets = buckets or max(1, math.isqrt(rows.count()))
    rows = rows.withColumn("bucket", (F.conv(F.substring("turn", 1, 7), 16, 10).cast("long") * buckets / (16**7)).cast("int"))
    per = rows.groupBy("source", "bucket").agg(F.sum("size").alias("n"))
    same = lambda a, b, *c: [a["source"].eqNullSafe(b["source"]), *(a[x] == b[x] for x in c)]
    before = per.select("source", "bucket", (F.sum("n").over(W.partitionBy("source").orderBy("bucket")) - F.col("n")).alias("offset"))
    before = before.join(plan, same(before, plan)).drop(plan["source"])
    within = F.sum("size").over(W.partitionBy("source", "bucket").orderBy("turn", "doc_id", "size", "tie").rowsBetween(W.unboundedPreceding, -1))
    placed = rows.withColumn("inner", F.coalesce(within, F.lit(0)))
    out = placed.join(before, same(placed, before, "bucket")).drop(before["source"], before["bucket"]).withColumn("start", F.col("inner") + F.col("offset"))
    rest = F.col("words") - F.col("rounds") * F.col("source_size")
    part = F.greatest(F.lit(0), F.least(F.col("size"), rest - F.col("start")))
    place = F.when(F.col("start") < F.col("words"), F.col("start") / F.col("words"))
    return out.select(
        "doc_id", "source", "turn", "size", "source_size", "target", (F.col("rounds") * F.col("size") + part).cast("long").alias("taken"),
        (F.col("rounds") + (part > 0).cast("long")).alias("passes"), "start", "words", "tilt", invert(place, F.col("tilt")).alias("position"),
    )


def invert(x, tilt):
    """Where in training (0 to 1) a source with this tilt has used the share x of its words.

    The rate 1 - c + 2 c t integrates to (1 - c) t + c t^2, which is solved for t.
    """
    b = 1 - tilt
    root = F.sqrt(b * b + 4 * tilt * x)
    return F.when(x <= 0, F.lit(0.0)).otherwise(2 * x / (b + root))


def schedule(docs: DataFrame, **how) -> DataFrame:
    """One row for each pass of each document: doc_id, source, pass, words, position; range-sorted by position."""
    m = mix(docs, **how).where("passes > 0")
    each = m.withColumn("pass", F.explode(F.sequence(F.lit(0).cast("long"), F.col("passes") - 1)))
    words = F.when(F.col("pass") < F.floor(F.col("words") / F.col("source_size")), F.col("size")).otherwise(F.col("taken") - F.col("pass") * F.col("size"))
    at = invert((F.col("pass") * F.col("source_size") + F.col("start")) / F.col("words"), F.col("tilt"))
    out = each.select("doc_id", "source", "pass", words.alias("words"), at.alias("position"), "turn")
    return in_order(out, "position", "turn", "pass").drop("turn")


def in_order(rows: DataFrame, *by: str) -> DataFrame:
    """rows range-sorted by training position, those without one at the end."""
    rows, order = written(rows, "unsorted"), [F.asc_nulls_last(c) for c in by]
    return rows.repartitionByRange(ranges(rows), *order).sortWithinPartitions(*order)


def mixed(docs: DataFrame, **how) -> DataFrame:
    """The documents of the mix with the columns of docs: each row as often as its passes, by training position.

    Texts stay whole: a last pass that would be cut counts if at least half of the document is in it.
    """
    times, at, id_ = fresh(docs, "times", "at", "id")
    m = mix(docs, **how).withColumn(times, F.when(F.col("size") > 0, F.round(F.col("taken") / F.col("size"))).otherwise(0).cast("int"))
    # The share of rows with equal ids differs by a word at most: each takes the mean.
    m = m.groupBy("doc_id").agg(F.round(F.avg(times)).cast("int").alias(times), F.min("position").alias(at)).where(F.col(times) > 0).withColumnRenamed("doc_id", id_)
    both = docs.join(m, docs.doc_id.cast("long").eqNullSafe(m[id_]))
    out = both.withColumn(times, F.explode(F.sequence(F.lit(1), F.col(times))))
    return out.repartitionByRange(ranges(docs), at, id_, times).sortWithinPartitions(at, id_, times).select(docs.columns)


def op6_curriculum_mix(spark, sf_dir: str) -> DataFrame:
    out = in_order(mix(documents(spark, sf_dir).select("doc_id", "source", "text")), "position", "turn", "doc_id", "size", "taken")
    return out.select("doc_id", "size", "source_size", "target", "taken", "source", "position")


ORACLE = r"""
with d as (select doc_id, source, coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0)::bigint as size,
                  md5(coalesce(doc_id::varchar, '')) as turn from documents),
s as (select source, sum(size)::bigint as n, [5, 2, 1][1 + (row_number() over (order by source nulls last) - 1) % 3] as w from d group by source),
o as (select *, coalesce(sum(3 * n) over (order by 3 * n / w, source nulls last rows between unbounded preceding and 1 preceding), 0) as used,
             sum(w) over () - coalesce(sum(w) over (order by 3 * n / w, source nulls last rows between unbounded preceding and 1 preceding), 0) as free,
             sum(n) over () as total, row_number() over (order by 3 * n / w, source nulls last) as i from s),
f as (select min(i) as i from o where (total - used) * w <= 3 * n * free),
l as (select (total - used) as num, free as den, i from o where i = (select i from f)),
t as (select o.source, n as source_size, case w when 5 then -0.5 when 2 then 0.0 else 0.5 end::double as tilt,
             case when o.i < l.i then (3 * n)::double else (l.num * w)::double / l.den::double end as target,
             case when o.i < l.i then 3 * n else ((l.num * w)::bigint // l.den::bigint) end::bigint as words from o, l),
p as (select d.*, t.source_size, t.target, t.words, t.tilt,
             (coalesce(sum(size) over (partition by d.source order by turn, doc_id, size rows between unbounded preceding and 1 preceding), 0))::bigint as start
      from d join t on d.source is not distinct from t.source)
select doc_id, source, size, source_size, target, case when start = 0 and words > 0 then 0.0
            when start < words then 2 * (start::double / words::double) / (1 - tilt + sqrt((1 - tilt) * (1 - tilt) + 4 * tilt * (start::double / words::double))) end as position,
       ((case when source_size > 0 then words // source_size else 0 end) * size
        + greatest(0, least(size, words - (case when source_size > 0 then words // source_size else 0 end) * source_size - start)))::bigint as taken
from p
"""
