"""Personal data by weak supervision, in DataFrame and SQL functions alone.

Candidates: matches of patterns for e-mail, ip, card and phone numbers, and long strings of letters and digits.
Labelers vote on each (yes, no, nothing): the strict format (check digits, ranges), gazetteers (domain ends, issuer
and country prefixes), cue words to the left, words that speak against it, what touches the match, and its shape.
Candidates with the same votes are counted together, so what follows is of a fixed size whatever the corpus: first
expectation-maximisation estimates how reliable each labeler is and how likely each candidate is personal data, then a
logistic span classifier is trained on these likelihoods over votes, kinds and lengths. Both run as one SQL expression
each. Candidates that fit the base definitions are spans in any case; the classifier adds others: "account" (card-like
numbers without a valid check digit), "secret" (keys and tokens), and "number" (phone-like ones of another length).

Patterns scan in linear time: runs are possessive and begin where no earlier match could have begun.

Defined results: a null text counts as empty; positions are code points, ends exclusive; each row is a document; other
columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from contmatch.llm.common import documents, let, written

#: The patterns of the kinds, matched leftmost and without overlaps.
PATTERNS = {
    "email": r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    "card": r"[0-9](?:[\x20-]?[0-9])++",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
    "secret": r"(?<![A-Za-z0-9])[A-Za-z0-9]{20,}+",
}
#: A cheap test that each kind's texts pass.
NEEDS = {"email": "@", "ip": ".", "card": None, "phone": "+", "secret": None}
KINDS = list(PATTERNS)
BASE = KINDS[:4]
#: Names of the spans that the classifier adds, by kind.
ADDED = ["email", "address", "account", "number", "secret"]
#: Gazetteers and cue words.
DOMAIN_ENDS = "com|org|net|edu|gov|io|info|biz|de|fr|es|uk|eu|us|ch|at|it|nl"
ISSUERS = r"^(4|5[1-5]|2[2-7]|3[47]|6(011|5))"
COUNTRIES = r"^\+(1|7|2[07]|3[0-469]|4[013-9]|5[1-8]|6[0-6]|8[1246]|9[0-58])"
CUES = {
    "email": r"(mail|contact|kontakt|correo|courriel)\W*$", "ip": r"(ip|host|server|adress|address|adresse)\W*$",
    "card": r"(card|karte|carte|tarjeta|visa|account|konto|compte|cuenta)\W*$", "phone": r"(tel|phone|call|mobile|fax|telefon|appel|llame)\W*$",
    "secret": r"(token|key|secret|password|passwd|pwd|api)\W*$",
}
AGAINST = r"(version|v|section|chapter|release|isbn|cc by(-[a-z]{2})*)[ .:]*$"
CONTEXT = 24
VOTERS, ROUNDS, STEPS = 6, 30, 300
#: Lengths of a match that begin a new bucket.
LENGTHS = (12, 16, 20, 32, 40)
THRESHOLD = 0.5


def luhn(digits):
    """The check sum of a string of digits is 0 mod 10."""
    twice = lambda d: F.when(d > 4, 2 * d - 9).otherwise(2 * d)
    figures = F.transform(F.split(F.reverse(digits), ""), lambda c, i: F.when(c == "", 0).otherwise(F.when(i % 2 == 1, twice(c.cast("int"))).otherwise(c.cast("int"))))
    return F.aggregate(figures, F.lit(0), lambda a, x: a + x) % 10 == 0


def fits(kind: str, match, digits):
    """Whether a match is a base span."""
    if kind == "email":
        return F.lit(True)
    if kind == "ip":
        return F.forall(F.split(match, r"\."), lambda p: (F.length(F.ltrim(p, F.lit("0"))) <= 3) & (F.coalesce(F.substring(F.ltrim(p, F.lit("0")), 1, 3).cast("int"), F.lit(0)) <= 255))
    if kind == "card":
        return F.when(F.length(digits).between(12, 19), luhn(digits)).otherwise(False)
    if kind == "phone":
        return F.length(digits).between(9, 15)
    return F.lit(False)


def votes(kind: str, match, digits, fit, before, after):
    """The labelers' votes as a string of + - 0, a character each."""
    yes_no = lambda c: F.when(c, "+").otherwise("-")
    yes = lambda c: F.when(c, "+").otherwise("0")
    no = lambda c: F.when(c, "-").otherwise("0")
    strict = {
        "email": yes_no(match.rlike(r"\.[A-Za-z]{2,}$")), "ip": yes_no(fit), "card": yes(fit), "phone": yes_no(fit),
        "secret": yes_no(match.rlike("[0-9]") & match.rlike("[A-Za-z]")),
    }[kind]
    listed = {
        "email": yes(match.rlike(rf"\.({DOMAIN_ENDS})$")), "ip": no(match.rlike(r"^0*(0|127|255)\.")), "card": yes(digits.rlike(ISSUERS)),
        "phone": yes(match.rlike(COUNTRIES)), "secret": yes(match.rlike("^([0-9a-f]+|[0-9A-F]+)$")),
    }[kind]
    left = F.lower(before)
    cue = yes_no(left.rlike(CUES[kind])) if kind == "secret" else yes(left.rlike(CUES[kind]))
    touched = before.rlike(r"[\p{L}\p{N}_]$") | after.rlike(r"^[\p{L}\p{N}_]")
    shaped = {
        "email": yes(match.rlike("^[A-Za-z]")), "ip": no(match.rlike("^0")), "card": F.when(digits.rlike(r"^(.)\1+$"), "-").otherwise(yes(F.length(digits).isin(15, 16))),
        "phone": yes(match.rlike(r"^\+[0-9]{1,3}[ (.-]")), "secret": yes(F.length(match).isin(32, 40, 64)),
    }[kind]
    return F.concat(strict, listed, cue, no(left.rlike(AGAINST)), F.when(touched, "-").otherwise("+"), shaped)


def candidates_of(text, kind: str):
    """Candidates of one kind in a text: k, s, e, base, votes, long (a bucket of length)."""
    pattern, k = PATTERNS[kind], KINDS.index(kind)
    shape = "array<struct<k:int,s:int,e:int,base:boolean,votes:string,long:int>>"
    none = F.array().cast(shape)

    def step(z):
        gaps, found = z["g"], z["m"]

        def add(acc, i):
            match = F.get(found, i)
            start = acc["at"] + F.length(F.get(gaps, i))
            digits = F.regexp_replace(match, "[^0-9]", "") if kind in ("card", "phone") else match
            fit = fits(kind, match, digits)
            before, after = F.right(F.get(gaps, i), F.lit(CONTEXT)), F.left(F.get(gaps, i + 1), F.lit(2))
            bucket = sum((F.when(F.length(match) >= n, 1).otherwise(0) for n in LENGTHS), F.lit(0))
            one = F.struct(F.lit(k).alias("k"), start.alias("s"), (start + F.length(match)).alias("e"), fit.alias("base"), votes(kind, match, digits, fit, before, after).alias("votes"), bucket.alias("long"))
            worth = F.length(digits).between(12, 19) if kind == "card" else F.lit(True)
            return F.struct((start + F.length(match)).alias("at"), F.when(worth, F.concat(acc["out"], F.array(one).cast(shape))).otherwise(acc["out"]).alias("out"))

        start = F.struct(F.lit(0).alias("at"), none.alias("out"))
        return F.when(F.size(found) > 0, F.aggregate(F.sequence(F.lit(0), F.size(found) - 1), start, add)["out"]).otherwise(none)

    both = F.struct(F.split(text, pattern, -1).alias("g"), F.regexp_extract_all(text, F.lit(pattern), F.lit(0)).alias("m"))
    test = F.contains(text, F.lit(NEEDS[kind])) if NEEDS[kind] else text.rlike("[0-9]") if kind == "card" else text.rlike(pattern)
    return F.when(test, let(both, step)).otherwise(none)


def candidates(docs: DataFrame) -> DataFrame:
    """doc_id and its candidates, for each row; texts are read once."""
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.concat(*(candidates_of(text, k) for k in KINDS)).alias("c"))


def patterns(found: DataFrame) -> DataFrame:
    """k, votes, long and how many candidates have them; a fixed number of rows at most, whatever the corpus."""
    return found.select(F.explode("c").alias("c")).groupBy("c.k", "c.votes", "c.long").agg(F.count("*").cast("double").alias("n"))


def _array(*values) -> F.Column:
    return F.array(*(F.lit(float(v)) for v in values))


def _votes_array(votes):
    return F.transform(F.split(votes, ""), lambda c: F.when(c == "+", 1.0).when(c == "-", -1.0).otherwise(0.0))


def _sum(rows, width: int, part):
    """The sums of part(row), arrays of one width, over rows."""
    return F.aggregate(rows, F.array_repeat(F.lit(0.0), width), lambda a, p: F.zip_with(a, part(p), lambda x, y: x + y))


def _logistic(x):
    return 1 / (1 + F.exp(-x))


def reliabilities(rows):
    """Expectation-maximisation over an array of (k, v, n): [yes-rate if personal] + [yes-rate if not] + [prior by kind]."""
    j, k = VOTERS, len(KINDS)

    def likely(p, t):
        each = F.transform(p["v"], lambda x, i: F.when(x > 0, F.log(F.get(t, i) / F.get(t, i + j))).when(x < 0, F.log((1 - F.get(t, i)) / (1 - F.get(t, i + j)))).otherwise(0.0))
        prior = F.get(t, F.lit(2 * j) + p["k"])
        return _logistic(F.log(prior / (1 - prior)) + F.aggregate(each, F.lit(0.0), lambda a, x: a + x))

    def part(p, t):
        def gathered(r):
            said = lambda w, test: F.transform(p["v"], lambda x: F.when(test(x), w * p["n"]).otherwise(0.0))
            plus, any_ = (lambda x: x > 0), (lambda x: x != 0)
            kinds = lambda w: F.transform(F.sequence(F.lit(0), F.lit(k - 1)), lambda i: F.when(i == p["k"], w * p["n"]).otherwise(0.0))
            return F.concat(said(r, plus), said(1 - r, plus), said(r, any_), said(1 - r, any_), kinds(r), kinds(F.lit(1.0)))

        return let(likely(p, t), gathered)

    def again(t):
        sums = _sum(rows, 4 * j + 2 * k, lambda p: part(p, t))
        # Each rate starts from a few imagined votes: labelers are better than chance, priors even.
        return let(sums, lambda s: F.transform(F.sequence(F.lit(0), F.lit(2 * j + k - 1)), lambda i: F.when(i < j, (F.get(s, i) + 8) / (F.get(s, i + 2 * j) + 10)).when(i < 2 * j, (F.get(s, i) + 2) / (F.get(s, i + 2 * j) + 10)).otherwise((F.get(s, i + 2 * j) + 5) / (F.get(s, i + 2 * j + k) + 10))))

    start = _array(*[0.8] * j, *[0.2] * j, *[0.5] * k)
    return F.aggregate(F.sequence(F.lit(1), F.lit(ROUNDS)), start, lambda t, _: again(t)), likely


def _features(p):
    """Votes (yes and no apart), kind, length bucket and a constant."""
    kinds = F.transform(F.sequence(F.lit(0), F.lit(len(KINDS) - 1)), lambda i: F.when(i == p["k"], 1.0).otherwise(0.0))
    longs = F.transform(F.sequence(F.lit(0), F.lit(len(LENGTHS))), lambda i: F.when(i == p["long"], 1.0).otherwise(0.0))
    return F.concat(F.transform(p["v"], lambda x: F.when(x > 0, 1.0).otherwise(0.0)), F.transform(p["v"], lambda x: F.when(x < 0, 1.0).otherwise(0.0)), kinds, longs, _array(1.0))


WIDTH = 2 * VOTERS + len(KINDS) + len(LENGTHS) + 1 + 1


def _dot(a, b):
    return F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)


def classifier(counted: DataFrame) -> tuple[list[float], list[float]]:
    """The span classifier's weights, and the labelers' reliabilities and kinds' priors, from the counts of patterns."""
    rows = counted.select(F.sort_array(F.collect_list(F.struct("k", "votes", "long", "n"))).alias("rows"))
    rows = rows.select(F.transform("rows", lambda p: F.struct(p["k"].alias("k"), _votes_array(p["votes"]).alias("v"), p["long"].alias("long"), p["n"].alias("n"))).alias("rows"))
    rates, likely = reliabilities(F.col("rows"))
    learnt = rows.select("rows", rates.alias("rates"))
    marked = learnt.select("rates", let(F.col("rates"), lambda t: F.transform("rows", lambda p: F.struct(_features(p).alias("f"), likely(p, t).alias("y"), F.log1p(p["n"]).alias("n")))).alias("m"))

    def descend(w, m):
        total = F.aggregate(m, F.lit(0.0), lambda a, p: a + p["n"])
        slope = _sum(m, WIDTH, lambda p: let((_logistic(_dot(w, p["f"])) - p["y"]) * p["n"] / total, lambda e: F.transform(p["f"], lambda x: x * e)))
        return F.zip_with(w, slope, lambda x, g: x - 2.0 * (g + 1e-3 * x))

    trained = marked.select("rates", let(F.col("m"), lambda m: F.aggregate(F.sequence(F.lit(1), F.lit(STEPS)), F.array_repeat(F.lit(0.0), WIDTH), lambda w, _: descend(w, m))).alias("w"))
    got = trained.first()
    return list(got.w), list(got.rates)


def spans(found: DataFrame, weights: list[float]) -> DataFrame:
    """doc_id, base (an array of s, k, e) and spans (s, name order, e, name), each in order."""
    w = _array(*weights)

    def good(c):
        p = F.struct(c["k"].alias("k"), _votes_array(c["votes"]).alias("v"), c["long"].alias("long"))
        return c["base"] | let(p, lambda p: _logistic(_dot(w, _features(p))) >= THRESHOLD)

    names, added = (F.array(*map(F.lit, x)) for x in (KINDS, ADDED))
    base = F.array_sort(F.transform(F.filter("c", lambda c: c["base"]), lambda c: F.struct(c["s"].alias("s"), c["k"].alias("k"), c["e"].alias("e"), F.get(names, c["k"]).alias("name"))))
    # Added spans come after base ones that begin at the same place.
    every = F.array_sort(F.transform(F.filter("c", good), lambda c: F.struct(c["s"].alias("s"), (c["k"] + F.when(c["base"], 0).otherwise(len(KINDS))).alias("k"), c["e"].alias("e"), F.when(c["base"], F.get(names, c["k"])).otherwise(F.get(added, c["k"])).alias("name"))))
    return found.select("doc_id", base.alias("base"), every.alias("spans"))


def written_out(column):
    return F.array_join(F.transform(column, lambda x: F.concat_ws(":", x["name"], x["s"].cast("string"), x["e"].cast("string"))), ",")


def private_spans(docs: DataFrame) -> DataFrame:
    """doc_id, base and spans of each row, by the whole method."""
    found = written(candidates(docs), "candidates")
    weights, _ = classifier(patterns(found))
    return spans(found, weights)


def op1_private_spans(spark, sf_dir: str) -> DataFrame:
    out = private_spans(documents(spark, sf_dir))
    count = lambda i: F.size(F.filter("base", lambda x: x["k"] == i)).cast("long")
    return out.select("doc_id", *(count(i).alias(f"n_{k}") for i, k in enumerate(BASE)), F.sha2(written_out(F.col("base")).cast("binary"), 256).alias("base_sha256"), written_out(F.col("spans")).alias("spans"))
