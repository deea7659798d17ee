"""Quality rules as a ledger: every rule once, its measurements and failure bits stored, policies applied afterwards.

ledger() reads each text once and gives a row of integer measurements and a bit mask of the rules that fail. A policy
is a named, versioned mask of the rules that count; verdicts, ablations (what a rule alone decides) and the overlap of
rules then come from bit operations on the masks, without the texts.

Rules compare integers, so results are exact. Words are [^\\x20\\x09-\\x0D]+.

Defined results: a null text has no words and fails the length rule; an empty one likewise; each row is a document;
other columns are ignored; an empty table gives an empty ledger.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from contmatch.llm.common import documents, let, written

#: name: failure as SQL over the measurements. A rule's bit is its place here; new rules go to the end.
RULES = {
    "few_words": "n_words < 50",
    "repeated_words": "100 * n_repeat_words > 50 * n_words",
    "symbols": "10 * n_symbols > 3 * n_words",
    "repeated_lines": "100 * n_dup_lines > 50 * n_lines and n_lines >= 4",
    "long_words": "word_chars > 20 * n_words",
    "short_words": "word_chars < 2 * n_words",
    "upper_case": "100 * n_upper > 60 * word_chars",
}
#: version: the rules that reject. Version 1 is the base alone.
POLICIES = {1: ("few_words", "repeated_words"), 2: ("few_words", "repeated_words", "symbols", "repeated_lines", "long_words", "short_words", "upper_case")}
SPACE_CHARS, SYMBOLS = " \t\n\x0b\x0c\r", "#*$%&|<>"
UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"


def mask(*rules: str) -> int:
    names = list(RULES)
    return sum(1 << names.index(r) for r in rules)


def covered(words):
    """How many words lie in a window of three that stands at least twice in the text.

    Windows are sorted with their places; equal neighbours repeat. Their places are put in order again, and each adds
    the words that the one before does not cover.
    """
    window = F.transform(F.slice(words, 1, F.size(words) - 2), lambda w, i: F.struct(F.concat_ws(" ", w, F.get(words, i + 1), F.get(words, i + 2)).alias("w"), i.alias("i")))
    places = let(
        F.array_sort(window),
        lambda s: F.array_sort(F.transform(F.filter(s, lambda x, k: (x["w"] == F.coalesce(F.get(s, k - 1)["w"], F.lit(""))) | (x["w"] == F.coalesce(F.get(s, k + 1)["w"], F.lit("")))), lambda x: x["i"])),
    )
    added = let(places, lambda p: F.aggregate(F.transform(p, lambda x, k: F.least(F.lit(3), x - F.coalesce(F.get(p, k - 1), F.lit(-3)))), F.lit(0), lambda a, x: a + x))
    return F.when(F.size(words) >= 3, added).otherwise(0)


def measured(docs: DataFrame) -> DataFrame:
    """doc_id and the measurements of each row."""
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    without = lambda chars: F.length(F.translate(text, chars, ""))
    words = F.filter(F.split(text, r"[\x20\x09-\x0D]+"), lambda w: w != "")
    lines = F.filter(F.split(text, "\n"), lambda x: x.rlike(r"[^\x20\x09-\x0D]"))
    out = docs.select(
        F.col("doc_id").cast("long").alias("doc_id"),
        let(words, lambda w: F.struct(F.size(w).alias("n"), covered(w).alias("r"))).alias("w"),
        let(lines, lambda x: F.struct(F.size(x).alias("n"), (F.size(x) - F.size(F.array_distinct(x))).alias("d"))).alias("l"),
        without(SPACE_CHARS).cast("long").alias("word_chars"),
        (F.length(text) - without(SYMBOLS)).cast("long").alias("n_symbols"),
        (F.length(text) - without(UPPER)).cast("long").alias("n_upper"),
    )
    return out.select(
        "doc_id", F.col("w.n").cast("long").alias("n_words"), "word_chars", "n_symbols", F.col("l.d").cast("long").alias("n_dup_lines"),
        F.col("w.r").cast("long").alias("n_repeat_words"), F.col("l.n").cast("long").alias("n_lines"), "n_upper",
    )


def ledger(docs: DataFrame) -> DataFrame:
    """doc_id, the measurements and failed, the bit mask of the rules that fail."""
    bits = [F.when(F.expr(rule), F.lit(1 << i)).otherwise(F.lit(0)) for i, rule in enumerate(RULES.values())]
    out = bits[0]
    for b in bits[1:]:
        out = out.bitwiseOR(b)
    return measured(docs).withColumn("failed", out.cast("long"))


def verdict(version: int = max(POLICIES)):
    """Whether a ledger row is kept under a policy."""
    return F.col("failed").bitwiseAND(F.lit(mask(*POLICIES[version]))) == 0


def ablation(book: DataFrame, version: int = max(POLICIES)) -> DataFrame:
    """By rule of a policy: rows that fail it, and rows that only it rejects; from masks, counted once each."""
    rules = POLICIES[version]
    held = F.col("failed").bitwiseAND(F.lit(mask(*rules)))
    counts = book.groupBy(held.alias("held")).agg(F.count("*").alias("n"))  # at most a row for each mask
    each = F.explode(F.array(*(F.struct(F.lit(r).alias("rule"), F.lit(mask(r)).alias("bit")) for r in rules))).alias("r")
    flat = counts.select("held", "n", each).select("held", "n", "r.rule", "r.bit")
    sole = F.when(F.col("held") == F.col("bit"), F.col("n")).otherwise(0)
    fails = F.when(F.col("held").bitwiseAND(F.col("bit")) != 0, F.col("n")).otherwise(0)
    return flat.groupBy("rule").agg(F.sum(fails).alias("failed"), F.sum(sole).alias("alone"))


def stored(spark, sf_dir: str) -> DataFrame:
    """The ledger of documents as a table: texts are read once, whatever is asked of it afterwards."""
    return written(ledger(documents(spark, sf_dir)), "ledger")


def op2_rule_ledger(spark, sf_dir: str) -> DataFrame:
    base = F.col("failed").bitwiseAND(F.lit(mask(*POLICIES[1]))) != 0
    return stored(spark, sf_dir).select(
        "doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", base.alias("base_failed"), verdict().alias("kept"), "failed",
    )


def ledger_ablation(spark, sf_dir: str) -> DataFrame:
    """By policy version and rule: rows that fail the rule, and rows that it alone rejects; one pass over the masks each."""
    book = stored(spark, sf_dir)
    return reduce(DataFrame.unionByName, [ablation(book, v).select(F.lit(v).alias("version"), "rule", "failed", "alone") for v in POLICIES])


ORACLE = r"""
with d as (select row_number() over () as r, doc_id, coalesce(text, '') as text from documents),
w as (select r, unnest(ws) as word, generate_subscripts(ws, 1) as i from (select r, regexp_extract_all(text, '[^\x20\x09-\x0D]+') as ws from d)),
g as (select r, i, word || ' ' || lead(word) over o || ' ' || lead(word, 2) over o as g from w window o as (partition by r order by i)),
rep as (select r, i from (select r, i, count(*) over (partition by r, g) as n from g where g is not null) where n > 1),
cov as (select r, count(distinct i + k) as n_repeat from rep, (values (0), (1), (2)) t(k) group by r),
l as (select r, count(*) as n_lines, count(*) - count(distinct line) as dup
      from (select r, unnest(string_split(text, chr(10))) as line from d) where regexp_matches(line, '[^\x20\x09-\x0D]') group by r),
m as (select d.doc_id, len(regexp_extract_all(text, '[^\x20\x09-\x0D]+'))::bigint as n_words,
             length(regexp_replace(text, '[\x20\x09-\x0D]', '', 'g'))::bigint as word_chars,
             (length(text) - length(regexp_replace(text, '[#*$%&|<>]', '', 'g')))::bigint as n_symbols,
             (length(text) - length(regexp_replace(text, '[A-Z]', '', 'g')))::bigint as n_upper,
             coalesce(l.n_lines, 0)::bigint as n_lines, coalesce(dup, 0)::bigint as n_dup_lines, coalesce(n_repeat, 0)::bigint as n_repeat_words
      from d left join l using (r) left join cov using (r)),
f as (select *, ((n_words < 50)::int + 2 * (100 * n_repeat_words > 50 * n_words)::int + 4 * (10 * n_symbols > 3 * n_words)::int
             + 8 * (100 * n_dup_lines > 50 * n_lines and n_lines >= 4)::int + 16 * (word_chars > 20 * n_words)::int
             + 32 * (word_chars < 2 * n_words)::int + 64 * (100 * n_upper > 60 * word_chars)::int)::bigint as failed from m)
select doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, failed & 3 <> 0 as base_failed, failed = 0 as kept, failed from f
"""

#: The same ablations from the rules themselves, without masks.
ABLATION_ORACLE = ORACLE[: ORACLE.rindex("select doc_id, n_words")] + " union all ".join(
    f"select {v} as version, '{rule}' as rule, count_if(failed // {mask(rule)} % 2 = 1)::bigint as failed, "
    f"count_if(failed // {mask(rule)} % 2 = 1 and {' and '.join(f'failed // {mask(r)} % 2 = 0' for r in rules if r != rule)})::bigint as alone from f"
    for v, rules in POLICIES.items() for rule in rules
)
