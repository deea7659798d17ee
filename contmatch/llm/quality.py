"""A quality classifier: logistic regression over hashed word n-grams, trained by follow-the-regularised-leader.

Features: words, pairs of words, the words' shapes (kinds of characters in a row) and pairs of shapes, hashed to
2^BITS weights, each with its share of the text's n-grams as value; and, hashed likewise, buckets of the text's length,
of the share of its word triples that are new, of the share of words equal to the one before, and of the share of its lines that repeat. Training takes a sample of at
most SAMPLE labelled documents in the order of a hash of their ids, in one task; the weights (a fixed size) go to every
task that scores. A score is the logistic function of a sparse dot product.

Defined results: a null text counts as empty, which has features too; each row is a document; a null id has
no label and is not held out; of rows with one id the text that sorts first trains; a document with several labels has
the largest; null labels are none; with no labels every score is 0.5; columns but doc_id and text are
ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from contmatch.llm.common import documents, fresh, held, sliced, texts

BITS = 18
#: The most labelled documents that training takes.
SAMPLE = 12_000
EPOCHS = 3
ALPHA, BETA, L1, L2 = 0.1, 1.0, 1e-5, 1e-4
#: What the n-gram part of a text is scaled to, beside its buckets of value 1.
SCALE = 6.0
THRESHOLD = 0.3
#: Longer words are hashed anew each time, so that the table stays small.
KEPT_BYTES = 256
_A, _B, _C = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F), np.uint64(64 - BITS)
_kinds = [(re.compile(p), s) for p, s in ((rb"[a-z\x80-\xff]+", b"a"), (rb"[A-Z]+", b"A"), (rb"[0-9]+", b"0"))]


def shape(word: bytes) -> bytes:
    for pattern, sign in _kinds:
        word = pattern.sub(sign, word)
    return word


class Features:
    """Hashes of words and shapes, kept for a worker's life in a table of bounded size."""

    def __init__(self, most: int = 100_000) -> None:
        self.most, self.kept = most, {}

    def _hash(self, word: bytes) -> tuple[int, int]:
        from xxhash import xxh64_intdigest

        got = (xxh64_intdigest(word, 1), xxh64_intdigest(shape(word), 2))
        if len(word) <= KEPT_BYTES:
            if len(self.kept) > self.most:
                self.kept.clear()
            self.kept[word] = got
        return got

    def of(self, text: bytes) -> tuple[np.ndarray, np.ndarray]:
        """Indices of the n-grams, with repeats, and of the buckets."""
        from xxhash import xxh64_intdigest

        words = text.split()
        n = len(words)
        kept, new = self.kept, self._hash
        pairs = np.array([kept.get(w) or new(w) for w in words], dtype=np.uint64).reshape(-1, 2)
        h, s = pairs[:, 0], pairs[:, 1]
        grams = np.concatenate([h * _A, (h[:-1] * _B + h[1:]) * _A, s * _A, (s[:-1] * _B + s[1:]) * _A]) >> _C
        fresh_ = 10
        if n >= 3:
            triple = (h[:-2] * _B + h[1:-1]) * _B + h[2:]
            fresh_ = int(10 * len(np.unique(triple)) / len(triple))
        lines = [x for x in text.split(b"\n") if x.strip()]
        again = int(10 * (1 - len(set(lines)) / len(lines))) if lines else -1
        same = int(np.ceil(10 * np.mean(h[1:] == h[:-1]))) if n > 1 else -1
        names = (b"length %d" % n.bit_length(), b"same %d" % same, b"new %d" % fresh_, b"again %d" % again, b"any")
        return grams, np.array([xxh64_intdigest(x, 3) for x in names], dtype=np.uint64) >> _C


def vector(features: Features, text: bytes) -> tuple[np.ndarray, np.ndarray]:
    """Distinct indices and values of a text."""
    grams, buckets = features.of(text)
    idx, count = np.unique(grams, return_counts=True)
    idx = np.concatenate([idx, buckets]).astype(np.int32)
    return idx, np.concatenate([count * (SCALE / max(1, len(grams))), np.ones(len(buckets))]).astype(np.float32)


class Ftrl:
    """Follow the regularised leader, one rate for each coordinate."""

    def __init__(self, size: int) -> None:
        self.z, self.n = np.zeros(size), np.zeros(size)

    def weights(self, at=slice(None)) -> np.ndarray:
        z, n = self.z[at], self.n[at]
        return np.where(np.abs(z) <= L1, 0.0, -(z - np.sign(z) * L1) / ((BETA + np.sqrt(n)) / ALPHA + L2))

    def learn(self, idx: np.ndarray, x: np.ndarray, y: int) -> None:
        w = self.weights(idx)
        g = (1 / (1 + np.exp(-np.clip(w @ x, -35, 35))) - y) * x
        n = self.n[idx]
        # An index may stand twice where a bucket meets an n-gram; the sums below then still add up.
        np.add.at(self.z, idx, g - (np.sqrt(n + g * g) - np.sqrt(n)) / ALPHA * w)
        np.add.at(self.n, idx, g * g)


def train(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE) -> np.ndarray:
    """Weights from the labelled rows whose crc32(doc_id as text) mod 5 is not 0."""
    known = labels.where("quality is not null and doc_id is not null and crc32(cast(doc_id as string)) % 5 <> 0").groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg(F.max("quality").cast("int").alias("y"))
    chosen = known.withColumn("turn", F.xxhash64("doc_id")).orderBy("turn", "doc_id").limit(sample)
    rows = docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).join(F.broadcast(chosen), "doc_id")  # at most sample rows
    # Of rows with one id a single one trains, so that the sample bounds what a task gets.
    rows = rows.groupBy("doc_id", "turn", "y").agg(F.min("text").alias("text"))

    def extract(batches):
        features = Features()
        for b in batches:
            got = [vector(features, t) for t in texts(b)]
            yield pa.RecordBatch.from_arrays([b.column("turn"), b.column("y"), pa.array([i for i, _ in got], pa.list_(pa.int32())), pa.array([x for _, x in got], pa.list_(pa.float32()))], ["turn", "y", "idx", "x"])

    def fit(batches):
        rows = [(y, idx, x) for b in batches for y, idx, x in zip(b.column("y").to_pylist(), (np.asarray(v.values) for v in b.column("idx")), (np.asarray(v.values) for v in b.column("x")), strict=True)]
        model = Ftrl(1 << BITS)
        for _ in range(EPOCHS):
            for y, idx, x in rows:
                model.learn(idx, x, y)
        yield pa.RecordBatch.from_arrays([pa.array([model.weights().astype(np.float32).tobytes()])], ["w"])

    drawn = rows.mapInArrow(extract, "turn long, y int, idx array<int>, x array<float>")
    got = drawn.repartition(1).sortWithinPartitions("turn").mapInArrow(fit, "w binary").collect()
    return np.frombuffer(got[0].w, np.float32) if got else np.zeros(1 << BITS, np.float32)


def scored(docs: DataFrame, weights: np.ndarray) -> tuple[DataFrame, str]:
    """docs with the score in a further column, and that column's name."""
    (name,) = fresh(docs, "score")
    sent = docs.sparkSession.sparkContext.broadcast(weights)
    schema = T.StructType([*docs.schema.fields, T.StructField(name, T.DoubleType())])

    def run(batches):
        w, features = sent.value.astype(np.float64), worker_features()
        for b in sliced(batches):
            out = []
            for text in texts(b):
                grams, buckets = features.of(text)
                out.append((w[grams].sum() * (SCALE / max(1, len(grams))) + w[buckets].sum()))
            score = 1 / (1 + np.exp(-np.clip(np.array(out), -35, 35)))
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(score)], [*b.schema.names, name])

    return docs.mapInArrow(run, schema), name


def worker_features() -> Features:
    return held(("quality",), Features)


def labels_of(spark, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/labels.parquet").select("doc_id", "quality")


def accepted(docs: DataFrame, labels: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """docs with a score of at least threshold."""
    out, name = scored(docs, train(docs, labels))
    return out.where(F.col(name) >= threshold).select(docs.columns)


def op10_quality_ftrl(spark, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir).select("doc_id", "text")
    out, name = scored(docs, train(docs, labels_of(spark, sf_dir)))
    return out.select("doc_id", F.expr("coalesce(crc32(cast(doc_id as string)) % 5 = 0, false)").alias("held_out"), F.col(name).alias("score"), (F.col(name) >= THRESHOLD).cast("int").alias("predicted"))
