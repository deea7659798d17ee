"""Links of likeness: exact nearest vectors and texts that share most of their word shingles.

Both are exact. Vectors are pruned by balls, so a row is compared with those alone that lie in balls whose bound reaches
its own k-th score. Texts are joined on the rarest shingles of each, enough of them that no pair over the threshold is lost.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from contmatch.storage import written

#: Coordinates as whole multiples of 1 / SCALE: products of 64 of them are exact in a double, so every engine agrees.
SCALE = 2**20
#: Cell centres are a bounded sample: they fit the driver and each task. Rows that are compared at once: PART against SIDE.
CENTRES, PART, SIDE = 1024, 2_000, 1_024
#: Rows that one task finds neighbours for while all others stream past it.
QUERIES = 8_192
WORD = r"[^\x20\x09-\x0D]+"


class Best:
    """The k largest products of each row of q with the rows seen so far but itself, ties by the smaller id."""

    def __init__(self, ids: np.ndarray, q: np.ndarray, k: int) -> None:
        self.ids, self.q, self.k, self.length = ids, q, k, np.linalg.norm(q, axis=1)
        self.b, self.score = np.full((len(ids), k), np.iinfo(np.int64).max), np.full((len(ids), k), -np.inf)

    def see(self, ids: np.ndarray, x: np.ndarray, centres: np.ndarray, radius: np.ndarray) -> None:
        """Rows within balls; rows of q whose k-th product no ball can reach are left out."""
        for at in range(0, len(self.ids), SIDE):
            rows = np.arange(at, min(at + SIDE, len(self.ids)))
            most = self.q[rows] @ centres.T + self.length[rows, None] * radius[None, :]
            rows = rows[(most * (1 + 1e-9 * np.sign(most)) + 1 >= self.score[rows, -1:]).any(axis=1)]
            if len(rows):
                self._merge(rows, ids, x)

    def _merge(self, rows: np.ndarray, ids: np.ndarray, x: np.ndarray) -> None:
        scores = self.q[rows] @ x.T
        scores[self.ids[rows, None] == ids[None, :]] = -np.inf
        low = self.score[rows, -1]
        if len(ids) > self.k and not np.isfinite(low).all():
            low = np.maximum(low, np.partition(scores, len(ids) - self.k, axis=1)[:, len(ids) - self.k])
        i, j = np.nonzero((scores >= low[:, None]) & (scores > -np.inf))
        if not len(i):
            return
        here = np.unique(i)
        i = np.concatenate([i, np.repeat(here, self.k)])
        score = np.concatenate([scores[i[: len(j)], j], self.score[rows[here]].ravel()])
        b = np.concatenate([ids[j], self.b[rows[here]].ravel()])
        order = np.lexsort((b, -score, i))
        first = np.searchsorted(i[order], here)
        best = order[first[:, None] + np.arange(self.k)[None, :]]
        self.b[rows[here]], self.score[rows[here]] = b[best], score[best]

    def found(self) -> pa.RecordBatch:
        i, j = np.nonzero(self.score > -np.inf)
        return pa.RecordBatch.from_arrays([pa.array(self.ids[i]), pa.array(self.b[i, j]), pa.array(self.score[i, j])], ["a", "b", "score"])


def _packed(x: np.ndarray) -> pa.Array:
    """A row of bytes for each row of x."""
    x = np.ascontiguousarray(x)
    ends = np.arange(len(x) + 1, dtype=np.int32) * (x.shape[1] * x.itemsize)
    return pa.Array.from_buffers(pa.binary(), len(x), [None, pa.py_buffer(ends.tobytes()), pa.py_buffer(x.tobytes())])


def nearest(df: DataFrame, key: str = "vec_id", vector: str = "embedding", k: int = 6) -> DataFrame:
    """(a, b, score): for each row the k rows with the largest dot product, ties by the smaller id.

    Rows with a null key, vector or coordinate have no neighbours. score counts in units of 1 / SCALE ** 2. A task holds
    QUERIES rows of neighbouring cells and meets all rows, its own cells first, in a stream: nothing grows with the number
    of rows that a bound lets through, and what is dealt out is each row once for each task.
    """
    clean = df.where(F.col(key).isNotNull() & F.col(vector).isNotNull() & F.forall(vector, lambda c: c.isNotNull() & ~F.isnan(c)))
    rows = written(clean.select(F.col(key).cast("long").alias("id"), F.transform(vector, lambda c: F.floor(c.cast("double") * SCALE + 0.5).cast("double")).alias("x")), "vectors")
    n, top = rows.agg(F.count("*"), F.max(F.array_max(F.transform("x", F.abs)))).first()
    if not n:
        return df.sparkSession.createDataFrame([], "a long, b long, score double")
    kind = np.dtype("<f4" if (top or 0) <= 2**24 else "<f8")  # whole numbers up to 2 ** 24 are exact in either
    first = rows.orderBy(F.xxhash64("id"), "id").limit(min(CENTRES, math.ceil(math.sqrt(n)))).collect()  # at most CENTRES rows
    centres = np.array([r.x for r in first])
    width = centres.shape[1]

    def cells(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for at in range(0, whole.num_rows, SIDE):
                b = whole.slice(at, SIDE)
                x = b.column("x").flatten().to_numpy().reshape(b.num_rows, -1)
                square = (x * x).sum(1)[:, None] - 2 * x @ centres.T + (centres * centres).sum(1)[None, :]
                near = square.argmin(1)
                away = np.linalg.norm(x - centres[near], axis=1)
                yield pa.RecordBatch.from_arrays([b.column("id"), pa.array(near.astype(np.int32)), pa.array(away), _packed(x.astype(kind))], ["id", "cell", "away", "x"])

    placed = written(rows.mapInArrow(cells, "id long, cell int, away double, x binary"), "cells")
    sizes = placed.groupBy("cell").agg(F.count("*").alias("n"), F.max("away").alias("radius")).orderBy("cell").collect()  # a row for each centre
    radius, before, start = np.full(len(centres), -np.inf), {}, 0
    for r in sizes:
        radius[r.cell], before[r.cell] = r.radius, (start, r.n)
        start += r.n
    groups = math.ceil(n / QUERIES)
    begins = {min(groups - 1, (at + i * QUERIES) // QUERIES): c for c, (at, m) in reversed(before.items()) for i in range(m // QUERIES + 1)}
    place = F.create_map(*[F.lit(v) for c, (at, _) in before.items() for v in (c, at)])
    size = F.create_map(*[F.lit(v) for c, (_, m) in before.items() for v in (c, m)])
    own = F.floor((F.element_at(place, F.col("cell")) + F.pmod(F.xxhash64("id"), F.element_at(size, F.col("cell")))) / QUERIES).cast("int")
    begin = F.create_map(*[F.lit(v) for g in range(groups) for v in (g, begins.get(g, 0))])
    asked = placed.select(own.alias("group"), F.lit(-1).alias("turn"), "cell", "id", "x")
    each = placed.withColumn("group", F.explode(F.sequence(F.lit(0), F.lit(groups - 1))))
    held = each.select("group", F.pmod(F.col("cell") - F.element_at(begin, F.col("group")), F.lit(len(centres))).alias("turn"), "cell", "id", "x")

    def search(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, best, queries, wait = None, None, [], []

        def taken(parts: list[pa.RecordBatch]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
            x = np.frombuffer(b"".join(v for p in parts for v in p.column("x").to_pylist()), kind).reshape(-1, width).astype(np.float64)
            return np.concatenate([p.column("id").to_numpy() for p in parts]), x, np.unique(np.concatenate([p.column("cell").to_numpy() for p in parts]))

        def compare() -> None:
            nonlocal best
            if best is None and queries:
                best = Best(*taken(queries)[:2], k)
            if wait and best is not None:
                ids, x, met = taken(wait)
                best.see(ids, x, centres[met], radius[met])
            wait.clear()

        for whole in batches:
            for at in range(0, whole.num_rows, PART):
                b = whole.slice(at, PART)
                group, turn = b.column("group").to_numpy(), b.column("turn").to_numpy()
                cuts = np.flatnonzero((group[1:] != group[:-1]) | ((turn[1:] < 0) != (turn[:-1] < 0))) + 1
                for lo, hi in zip([0, *cuts], [*cuts, len(group)], strict=True):
                    if group[lo] != now:
                        compare()
                        if best is not None:
                            yield best.found()
                        now, best = group[lo], None
                        queries.clear()
                    (queries if turn[lo] < 0 else wait).append(b.slice(lo, hi - lo))
                    if sum(p.num_rows for p in wait) >= PART:
                        compare()
        compare()
        if best is not None:
            yield best.found()

    dealt = asked.unionByName(held).repartitionById(groups, "group").sortWithinPartitions("group", "turn", "cell")
    return dealt.mapInArrow(search, "a long, b long, score double")


def nearest_edges(df: DataFrame, k: int = 6) -> DataFrame:
    """The undirected union of nearest(): src, dst, elabel."""
    return nearest(df, k=k).select(F.least("a", "b").alias("src"), F.greatest("a", "b").alias("dst"), F.lit(0).alias("elabel")).distinct()


def copy_edges(docs: DataFrame, words: int = 5, percent: int = 80) -> DataFrame:
    """src, dst, elabel: texts whose sets of shingles have a Jaccard likeness of percent or more, label 0.

    Rows of one text hang on its smallest id by edges of label 1 and only that id is linked with other texts. Texts with
    fewer words than a shingle has are linked to their equals alone; null texts not at all.
    """
    texts = docs.where("doc_id is not null and text is not null").select("doc_id", "text", F.sha2("text", 256).alias("h"))
    heads = texts.groupBy("h").agg(F.min("doc_id").alias("src"))
    stars = texts.select("h", F.col("doc_id").alias("dst")).join(heads, "h").where("src < dst").select("src", "dst", F.lit(1).alias("elabel"))
    one = texts.join(heads, "h").where("doc_id = src")
    tokens = one.select("src", F.regexp_extract_all("text", F.lit(WORD), F.lit(0)).alias("w")).where(F.size("w") >= words)
    shingles = F.transform(F.sequence(F.lit(1), F.size("w") - (words - 1)), lambda i: F.xxhash64(F.array_join(F.slice("w", i, words), " ")))
    sets = written(tokens.select("src", F.array_distinct(shingles).alias("s")), "shingles")
    each = sets.select("src", F.size("s").alias("n"), F.explode("s").alias("g"))
    # A shingle of one text joins nothing; the rest rank by rarity, and any pair over the threshold shares one of the
    # first n - ceil(percent * n / 100) + 1 of each side.
    shared = each.groupBy("g").agg(F.count("*").alias("df"))
    by_rarity = W.partitionBy("src").orderBy("df", "g")
    ranked = each.join(shared, "g").withColumn("r", F.row_number().over(by_rarity))
    prefix = written(ranked.where(F.col("r") <= F.col("n") - F.ceil(F.col("n") * percent / 100) + 1).where("df > 1").select("g", "src", "n"), "prefixes")
    other = prefix.select("g", F.col("src").alias("dst"), F.col("n").alias("m"))
    fits = (F.col("src") < F.col("dst")) & (100 * F.least("n", "m") >= percent * F.greatest("n", "m"))
    pairs = prefix.join(other, "g").where(fits).select("src", "dst").distinct()
    left, right = sets.select("src", F.col("s").alias("p")), sets.select(F.col("src").alias("dst"), F.col("s").alias("q"))
    common = F.size(F.array_intersect("p", "q"))
    close = 100 * common >= percent * (F.size("p") + F.size("q") - common)
    return stars.unionByName(pairs.join(left, "src").join(right, "dst").where(close).select("src", "dst", F.lit(0).alias("elabel")))
