"""A hashed maximum-entropy language model with a class-factored softmax.

Outcomes: the most frequent training words, the end of a text, and buckets of all other words by their last bytes;
OUTCOMES in all, in CLASSES classes. The probability of an outcome is that of its class times that of the outcome in
its class, each a softmax whose logits are log counts plus hashed weights of the features: the word before, the word
before that (a skip), and the pair of them. A word in a bucket has the bucket's probability times its own smoothed
share of the bucket's training count.

Training: rounds of gradient steps. In each round every task takes its share of the training texts in small batches
with its own copy of the weights; the changes are summed by block of weights and averaged. Each training text is used
once, in the round that its id's hash names. Counts come from all training texts: words are counted in the tasks, then
by shuffle. Scoring: numpy batches gather the few weights of each token's features. Counts of the HEAD most frequent
words (a fixed bound; a word of over HEAD_BYTES bytes goes by a digest) are sent to the tasks; every other word meets its
count in a join.

Defined results: a null text counts as empty and is one end token; a null id is in training and not held out; each row
is a document; tables without training rows score by the smoothing alone; other columns are ignored; an empty table
gives an empty result.
"""

from __future__ import annotations

import zlib
from collections import Counter
from hashlib import blake2b

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from contmatch.llm.common import documents, texts, written

CLASSES, MEMBERS = 32, 32
OUTCOMES = CLASSES * MEMBERS
TAIL = 320
#: Frequent words that are outcomes of their own; one more is the end.
OWN = OUTCOMES - TAIL - 1
END = OWN
HEAD, HEAD_BYTES = 1 << 17, 64
#: Bits of the feature tables, weights in a block, rounds, step and tokens of a batch.
BITS, BLOCK, ROUNDS, STEP, BATCH = 14, 1 << 13, 2, 0.25, 32768
#: Tokens that are scored together: few enough for a processor's cache.
SCORED = 2048
LN10 = float(np.log(10))
#: Words that a task counts before it hands them on.
COUNTED = 500_000
_P1, _P2, _P3 = np.uint32(0x9E3779B1), np.uint32(0x85EBCA6B), np.uint32(0xC2B2AE3D)
HELD_OUT = "coalesce(crc32(cast(doc_id as string)) % 5 = 1, false)"


def words_of(text: bytes) -> list[bytes]:
    return text.lower().split()  # of bytes: A-Z and ASCII white space only


def short(word: bytes) -> bytes:
    """What stands for a word: itself, or if it is long a digest and its last bytes; no text has the byte 255."""
    return word if len(word) <= HEAD_BYTES else b"\xff" + blake2b(word, digest_size=24).digest() + word[-3:]


def bucket(word: bytes) -> int:
    return OWN + 1 + zlib.crc32(word[-3:]) % TAIL


def counts(docs: DataFrame) -> DataFrame:
    """(word, c) over the training rows of docs; the end of texts is not in it."""

    def run(batches):
        seen: Counter[bytes] = Counter()

        def out():
            return pa.RecordBatch.from_arrays([pa.array(map(short, seen), pa.binary()), pa.array(list(seen.values()), pa.int64())], ["word", "c"])

        for b in batches:
            for text in texts(b):
                seen.update(words_of(text))
                if len(seen) >= COUNTED:
                    yield out()
                    seen.clear()
        if seen:
            yield out()

    return docs.where(f"not {HELD_OUT}").select(F.col("text").cast("string")).mapInArrow(run, "word binary, c long").groupBy("word").agg(F.sum("c").alias("c"))


class Vocabulary:
    """What every task knows: totals, outcomes of frequent words, counts of the head, totals of the buckets."""

    def __init__(self, head: list[tuple[bytes, int]], ends: int, words: int, types: int, tails: dict[int, tuple[int, int]]) -> None:
        self.total = words + ends
        self.types = types + (ends > 0)
        self.spread = self.total + 0.5 * (self.types + 1)
        self.ends = ends
        self.tail_n, self.tail_v = np.zeros(TAIL), np.zeros(TAIL)
        for b, (n, v) in tails.items():
            self.tail_n[b], self.tail_v[b] = n, v
        for w, c in head[:OWN]:  # the rest of a bucket is what its own words leave
            self.tail_n[bucket(w) - OWN - 1] -= c
            self.tail_v[bucket(w) - OWN - 1] -= 1
        self.log_spread = np.log10(self.tail_n + 0.5 * (self.tail_v + 1))
        #: Head words by place; by place, the outcome, the base's log10 and log10 of the share of the bucket.
        self.head: dict[bytes, int] = {w: i for i, (w, _) in enumerate(head)}
        c = np.array([c for _, c in head], float)
        self.outcome = np.array([i if i < OWN else bucket(w) for i, (w, _) in enumerate(head)], np.uint32)
        self.base_log = np.log10((c + 0.5) / self.spread)
        self.share_log = np.zeros(len(head))
        self.share_log[OWN:] = np.log10(c[OWN:] + 0.5) - self.log_spread[self.outcome[OWN:].astype(int) - OWN - 1]
        n = np.zeros(OUTCOMES)
        n[: len(head[:OWN])] = [c for _, c in head[:OWN]]
        n[END], n[OWN + 1 :] = ends, self.tail_n
        n = (n + 0.5).reshape(CLASSES, MEMBERS)
        self.class_bias = np.log(n.sum(1) / n.sum()).astype(np.float32)
        self.member_bias = np.log(n / n.sum(1, keepdims=True)).astype(np.float32)

    def base(self, c: float) -> float:
        return float(np.log10((c + 0.5) / self.spread))


def vocabulary(counted: DataFrame, ends: int) -> Vocabulary:
    """counted: written counts."""
    tail = F.pmod(F.crc32(F.expr("substring(word, greatest(length(word) - 2, 1), 3)")), F.lit(TAIL)).cast("int")
    by = counted.groupBy(tail.alias("b")).agg(F.sum("c").alias("n"), F.count("*").alias("v")).collect()  # TAIL rows
    # The head is every word at least as frequent as some step of a log scale: the lowest at which it has room.
    steps = sorted(counted.groupBy(F.floor(F.log2("c") * 64).alias("step")).agg(F.count("*").alias("n")).collect(), reverse=True)  # a few thousand rows at most
    room, least = HEAD, None
    for r in steps:
        room -= r.n
        if room < 0:
            break
        least = r.step
    head = counted.where(F.floor(F.log2("c") * 64) >= least).collect() if least is not None else []
    head.sort(key=lambda r: (-r.c, bytes(r.word)))
    tails = {r.b: (r.n, r.v) for r in by}
    words, types = sum(n for n, _ in tails.values()), sum(v for _, v in tails.values())
    return Vocabulary([(bytes(r.word), r.c) for r in head], ends, words, types, tails)


class Model:
    """Weights of the class table and the member table, one after the other."""

    SIZE = (1 << BITS) * (CLASSES + MEMBERS)

    def __init__(self, words: Vocabulary, weights: np.ndarray) -> None:
        self.words, self.weights = words, weights
        half = (1 << BITS) * CLASSES
        self.by_class, self.by_member = weights[:half].reshape(-1, CLASSES), weights[half:].reshape(-1, MEMBERS)

    @staticmethod
    def features(outcomes: np.ndarray, starts: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Of each token: three hashes of the outcomes before it; a text begins with two ends before it."""
        one, two = np.full(len(outcomes), END, np.uint32), np.full(len(outcomes), END, np.uint32)
        one[1:], two[2:] = outcomes[:-1], outcomes[:-2]
        one[starts], two[starts] = END, END
        after = starts[starts + 1 < len(outcomes)] + 1
        two[after] = END
        return one * _P1, (one * _P3 + two + np.uint32(7)) * _P2, (two + np.uint32(500_000)) * _P1

    @staticmethod
    def rows(feature: np.ndarray, salt: np.ndarray | None = None) -> np.ndarray:
        """The rows of a table that a feature's hashes name."""
        if salt is not None:
            feature = (feature ^ salt) * _P1
        return (feature >> np.uint32(32 - BITS)).astype(np.uint16)

    @staticmethod
    def logits(bias: np.ndarray, table: np.ndarray, rows: list[np.ndarray]) -> np.ndarray:
        z = np.take(table, rows[0], axis=0, mode="clip")
        for r in rows[1:]:
            z += np.take(table, r, axis=0, mode="clip")
        z += bias
        return np.minimum(z, 60, out=z)  # within what exp() can hold; trained logits are far below

    def both(self, outcomes: np.ndarray, features):
        """Class and member of each token, the rows of its features, and the logits, in each table."""
        c, m = outcomes // MEMBERS, outcomes % MEMBERS
        salt = (c + np.uint32(1)) * np.uint32(0xC2B2AE35)
        cr, mr = [self.rows(f) for f in features], [self.rows(f, salt) for f in features]
        return (c, cr, self.logits(self.words.class_bias, self.by_class, cr)), (m, mr, self.logits(self.words.member_bias[c], self.by_member, mr))

    def log10(self, outcomes: np.ndarray, starts: np.ndarray) -> np.ndarray:
        """log10 of each token's outcome."""
        f, out, every, one = self.features(outcomes, starts), np.zeros(len(outcomes)), np.arange(SCORED), np.ones(max(CLASSES, MEMBERS), np.float32)
        for at in range(0, len(outcomes), SCORED):
            part = slice(at, at + SCORED)
            for goal, _, z in self.both(outcomes[part], [x[part] for x in f]):
                hit = z[every[: len(goal)], goal]
                np.exp(z, out=z)
                out[part] += (hit - np.log(z @ one[: z.shape[1]])) / LN10
        return out

    def learn(self, outcomes: np.ndarray, starts: np.ndarray, seen: list[np.ndarray]) -> None:
        """Steps of gradient ascent, each row of weights at a rate that falls with what it has seen."""
        f, one = self.features(outcomes, starts), np.ones(max(CLASSES, MEMBERS), np.float32)
        for at in range(0, len(outcomes), BATCH):
            part = slice(at, at + BATCH)
            sides = self.both(outcomes[part], [x[part] for x in f])
            for (goal, rows, p), table, past in zip(sides, (self.by_class, self.by_member), seen, strict=True):
                np.exp(p, out=p)
                p *= (-1 / (p @ one[: p.shape[1]]))[:, None]
                p[np.arange(len(goal)), goal] += 1
                width = np.arange(p.shape[1])
                g = np.zeros(table.size)
                for r in rows:  # the gradient of the whole table: it fits a processor's cache
                    g += np.bincount((r.astype(np.int64)[:, None] * len(width) + width).ravel(), p.ravel(), table.size)
                g = g.reshape(table.shape)
                past += np.einsum("ij,ij->i", g, g) / len(width)
                table += g * (STEP / np.sqrt(past + 1.0))[:, None]


def outcomes_of(words: Vocabulary, text_words: list[list[bytes]]) -> tuple[np.ndarray, np.ndarray, np.ndarray, list[list[bytes]]]:
    """Of texts one after another, an end after each: outcomes, where each text begins, places in the head (-1: none), and
    the words of each text that have none."""
    get, places, starts = words.head.get, [], []
    for ws in text_words:
        starts.append(len(places))
        places += [get(w, -1) for w in ws]
        places.append(-2)
    place = np.array(places, np.int64)
    ends = np.append(np.array(starts, np.int64)[1:], len(place)) - 1
    rare, other, codes = [], [], {}
    for t, start in enumerate(starts):
        own = []
        for i in np.flatnonzero(place[start : ends[t]] == -1).tolist():
            w = text_words[t][i]
            if len(w) > HEAD_BYTES and (at := get(w := short(w), -1)) >= 0:
                place[start + i] = at
                continue
            own.append(w)
            rare.append(start + i)
            codes[start + i] = bucket(w)
        other.append(own)
    out = words.outcome[place] if len(words.outcome) else np.zeros(len(place), np.uint32)
    out[ends] = END
    out[rare] = [codes[i] for i in rare]
    return out, np.array(starts, np.int64), place, other


def trained(docs: DataFrame, sent, start: np.ndarray) -> np.ndarray:
    """Weights after ROUNDS rounds over the training rows of docs; sent: the vocabulary, broadcast."""
    weights = start
    blocks = Model.SIZE // BLOCK
    for turn in range(ROUNDS):
        now = docs.sparkSession.sparkContext.broadcast(weights)

        def run(batches, now=now):
            words, w = sent.value, now.value.copy()
            model, seen, tokens = Model(words, w), [np.zeros(1 << BITS, np.float32), np.zeros(1 << BITS, np.float32)], 0
            for whole in batches:
                for at in range(0, whole.num_rows, 256):
                    o, starts, _, _ = outcomes_of(words, [words_of(t) for t in texts(whole.slice(at, 256))])
                    model.learn(o, starts, seen)
                    tokens += len(o)
            if tokens:
                change = ((w - now.value) * np.float32(tokens)).reshape(blocks, BLOCK)
                yield pa.RecordBatch.from_arrays([pa.array(np.arange(blocks, dtype=np.int32)), pa.array([x.astype("<f4").tobytes() for x in change], pa.binary()), pa.array(np.full(blocks, tokens, np.int64))], ["block", "change", "tokens"])

        def add(batches):
            total: dict[int, list] = {}
            for b in batches:
                for block, change, tokens in zip(b.column("block").to_pylist(), b.column("change").to_pylist(), b.column("tokens").to_pylist(), strict=True):
                    sums = total.setdefault(block, [np.zeros(BLOCK), 0])
                    sums[0] += np.frombuffer(change, "<f4")
                    sums[1] += tokens
            if total:
                yield pa.RecordBatch.from_arrays([pa.array(list(total), pa.int32()), pa.array([(s / n).astype("<f4").tobytes() for s, n in total.values()], pa.binary())], ["block", "change"])

        mine = docs.where(f"not {HELD_OUT} and pmod(xxhash64(doc_id), {ROUNDS}) = {turn}").select(F.col("text").cast("string"))
        sums = mine.mapInArrow(run, "block int, change binary, tokens long").repartition(blocks, "block").mapInArrow(add, "block int, change binary")
        weights = weights.copy().reshape(blocks, BLOCK)
        for r in sums.collect():  # of the model's size, whatever the corpus
            weights[r.block] += np.frombuffer(r.change, "<f4")
        weights = weights.ravel()
        now.unpersist()
    return weights


def language_scores(docs: DataFrame) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score and score of each row."""
    spark = docs.sparkSession
    rows = docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string"))
    counted = written(counts(rows), "counts")
    ends = rows.where(f"not {HELD_OUT}").count()
    words = vocabulary(counted, ends)
    sent = spark.sparkContext.broadcast(words)
    weights = trained(rows, sent, np.zeros(Model.SIZE, np.float32))
    final = spark.sparkContext.broadcast(weights)

    def run(batches):
        from pyspark import TaskContext

        words, row = sent.value, TaskContext.get().partitionId() << 40
        model, end = Model(words, final.value), words.base(words.ends)
        for whole in batches:
            for at in range(0, whole.num_rows, 256):
                b = whole.slice(at, 256)
                split = [words_of(t) for t in texts(b)]
                o, starts, place, rare_words = outcomes_of(words, split)
                known_word = place >= 0
                at = np.where(known_word, place, 0)
                base_log = np.where(known_word, words.base_log[at], 0.0) if len(words.head) else np.zeros(len(o))
                share_log = np.where(known_word, words.share_log[at], 0.0) if len(words.head) else np.zeros(len(o))
                total = lambda x, starts=starts: np.add.reduceat(x, starts)
                n, known = [len(ws) + 1 for ws in split], total(known_word.astype(np.int64)) + int(words.ends > 0)
                base, score = total(base_log) + end, total(model.log10(o, starts) + share_log)
                rare, times = [], []
                for own in rare_words:
                    counted_ = Counter(own)
                    rare.append(list(counted_))
                    times.append(list(counted_.values()))
                yield pa.RecordBatch.from_arrays(
                    [b.column("doc_id"), pa.array(range(row, row + len(n)), pa.int64()), pa.array(n, pa.int64()), pa.array(known, pa.int64()), pa.array(base, pa.float64()), pa.array(score, pa.float64()), pa.array(rare, pa.list_(pa.binary())), pa.array(times, pa.list_(pa.int64()))],
                    ["doc_id", "row", "n_tokens", "known", "base", "score", "rare", "times"],
                )
                row += len(n)

    part = written(rows.mapInArrow(run, "doc_id long, row long, n_tokens long, known long, base double, score double, rare array<binary>, times array<long>"), "scored")
    # Rare words meet their counts; words of the tail are spread over many keys, the frequent ones are in the head.
    tail = F.pmod(F.crc32(F.expr("substring(word, greatest(length(word) - 2, 1), 3)")), F.lit(TAIL)).cast("int")
    spread = F.element_at(F.array(*(F.lit(float(x)) for x in words.log_spread)), tail + 1)
    each = part.select("row", F.explode(F.arrays_zip("rare", "times")).alias("x")).select("row", F.col("x.rare").alias("word"), F.col("x.times").alias("n"))
    met = each.join(counted, "word", "left").withColumn("c", F.coalesce("c", F.lit(0)))
    sums = met.groupBy("row").agg(
        F.sum(F.when(F.col("c") > 0, F.col("n")).otherwise(0)).alias("k"),
        F.sum(F.col("n") * F.log10((F.col("c") + 0.5) / F.lit(words.spread))).alias("b"),
        F.sum(F.col("n") * (F.log10(F.col("c") + 0.5) - spread)).alias("s"),
    )
    return part.drop("rare", "times").join(sums, "row", "left").select(
        "doc_id", F.expr(HELD_OUT).alias("held_out"), "n_tokens", (F.col("known") + F.coalesce("k", F.lit(0))).alias("n_known"), F.lit(words.total).cast("long").alias("train_tokens"),
        (F.col("base") + F.coalesce("b", F.lit(0.0))).alias("base_score"), (F.col("score") + F.coalesce("s", F.lit(0.0))).alias("score"),
    )


def op4_maxent_scores(spark, sf_dir: str) -> DataFrame:
    return language_scores(documents(spark, sf_dir))
