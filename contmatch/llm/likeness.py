"""Near copies by exact likeness: texts whose sets of word shingles have a Jaccard likeness of PERCENT or more.

Words are those of simhash.py (A-Z in lower case, ASCII white space between them); texts of equal words are one node. Two
nodes are linked where their sets of five-word shingles are alike enough; shorter texts have no shingles and only equal
ones. A pair over the threshold shares one of the first n - ceil(PERCENT * n / 100) + 1 shingles of each side in any
common order of all shingles. The order here puts shingles that tasks saw often last (the COMMON most frequent ones, found
from each task's most frequent), others by hash: it decides how many candidates there are and never which pairs are found.

Candidates are sifted by a SimHash of BITS bits over the shingles: sets of FEW shingles or more that are alike enough
differ in about 0.15 of the bits, unrelated ones in half; ERRORS is six standard deviations from the former, so the
chance to lose a link is about 1e-9 at the threshold and less above it. Every candidate that is left is verified on the whole sets.

A shingle's place in a text's order bounds what a pair can have in common from it on; a pair is a candidate only by
shingles whose places leave enough, as those of the first shingle in common do.

A group of many near copies is not compared pair by pair. First come the pairs of op8's join: three-word SimHashes within
two bits, found by the trie; each text is compared with the least of its class there. Then in STARS rounds each text is compared with one hub alone, a
text that shares a shingle: at first the one with the fewest rarer shingles, which is nearest to what a group has in
common, then one by hash. The last round compares every candidate pair that is not yet in one component, so components
are those of all pairs.

Defined results: as those of simhash.near_dedup, with the key of a text for its fingerprint.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from contmatch.llm import simhash
from contmatch.llm.common import let_go, sliced, texts, written

WIDTH, PERCENT = 5, 80
#: Shingles that stand last in the order, and how many of its most frequent a task names.
COMMON, NAMED = 1 << 17, 1 << 12
#: Bits of the sieve, the bits that likes may differ in, and the shingles from which it is used.
BITS, ERRORS, FEW = 1024, 225, 64
#: The same of the first marks alone, which few candidates pass.
FIRST, FIRST_ERRORS = 4, 73
#: Ids that are sent to the tasks; more go by a shuffle.
SENT = 1 << 20
#: Rounds in which a text is compared with one hub alone.
STARS = 2
#: Word hashes that a task keeps, and the bytes of the longest word among them.
KEPT, KEPT_BYTES = 100_000, 64
#: Shingles that are counted together.
COUNTED = 1 << 20
_M = np.uint64(0x9E3779B97F4A7C15)
#: What is added to a hash to make BITS / 64 of it.
_SALTS = np.array([(2 * i + 1) * 0xD1342543DE82EF95 % 2**64 for i in range(BITS // 64)], np.uint64)
MARKS = [f"s{i}" for i in range(BITS // 64)]


def key(words: list[bytes]) -> int:
    """A signed 64-bit name of a text's words."""
    return int.from_bytes(hashlib.blake2b(b" ".join(words), digest_size=8).digest(), "little", signed=True)


class Shingles:
    """Sets of shingle hashes, with a bounded table of word hashes."""

    def __init__(self) -> None:
        self.kept: dict[bytes, int] = {}

    def _hash(self, word: bytes) -> int:
        from xxhash import xxh64_intdigest

        got = xxh64_intdigest(word, simhash.SEED)
        if len(word) <= KEPT_BYTES:
            if len(self.kept) >= KEPT:
                self.kept.clear()
            self.kept[word] = got
        return got

    def of(self, words: list[bytes]) -> np.ndarray:
        """Distinct hashes of the shingles, in order."""
        n = len(words) - WIDTH + 1
        if n < 1:
            return np.empty(0, np.uint64)
        get, new = self.kept.get, self._hash
        h = np.array([get(w) or new(w) for w in words], np.uint64)
        g = h[:n].copy()
        for i in range(1, WIDTH):
            g = (g ^ (g >> np.uint64(29))) * _M + h[i : n + i]
        return np.unique((g ^ (g >> np.uint64(32))) * _M)


def mark(g: np.ndarray) -> np.ndarray:
    """The SimHash of a set of shingle hashes, as signed 64-bit integers.

    Set bits are counted in planes: numbers of as many bits as needed, one for each place, are added pair by pair.
    """
    total = np.zeros(BITS, np.int64)
    for at in range(0, len(g), 1 << 13):
        h = g[at : at + (1 << 13), None] + _SALTS
        h = (h ^ (h >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        h = (h ^ (h >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
        planes = [h ^ (h >> np.uint64(31))]
        while len(planes[0]) > 1:
            if len(planes[0]) % 2:
                planes = [np.concatenate([p, np.zeros((1, len(_SALTS)), np.uint64)]) for p in planes]
            added, carry = [], np.uint64(0)
            for p in planes:
                a, b = p[0::2], p[1::2]
                x = a ^ b
                added.append(x ^ carry)
                carry = (a & b) | (x & carry)
            planes = [*added, carry]
        bits = np.unpackbits(np.concatenate(planes).view(np.uint8), axis=1, bitorder="little")
        total += (1 << np.arange(len(planes))) @ bits.astype(np.int64)
    return np.packbits(2 * total > len(g), bitorder="little").view(np.int64)


def _keys(docs: DataFrame) -> DataFrame:
    """doc_id, fp and sim (op8's fingerprint) of each row; and, where g is not null, shingles that a task saw often."""

    def run(batches):
        let_go()
        shingles, often, held, size = Shingles(), {}, [], 0

        def count():
            g, c = np.unique(np.concatenate(held), return_counts=True)
            for x, k in zip(g[c > 1].tolist(), c[c > 1].tolist(), strict=True):
                often[x] = often.get(x, 0) + k
            held.clear()
            if len(often) > 16 * NAMED:
                top = sorted(often.items(), key=lambda x: (-x[1], x[0]))[: 8 * NAMED]
                often.clear()
                often.update(top)

        for b in sliced(batches):
            fp, sim = [], []
            for t in texts(b):
                words = t.lower().split()
                fp.append(key(words))
                sim.append(simhash.fingerprint(t))
                held.append(shingles.of(words))
                size += len(held[-1])
            n = len(fp)
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(fp, pa.int64()), pa.array(np.array(sim, np.uint64).view(np.int64)), pa.nulls(n, pa.int64()), pa.nulls(n, pa.int64())], ["doc_id", "fp", "sim", "g", "c"])
            if size >= COUNTED:
                count()
                size = 0
        if held:
            count()
        top = sorted(often.items(), key=lambda x: (-x[1], x[0]))[:NAMED]
        if top:
            n, g = len(top), np.array([x for x, _ in top], np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays([pa.nulls(n, pa.int64()), pa.nulls(n, pa.int64()), pa.nulls(n, pa.int64()), pa.array(g), pa.array([c for _, c in top], pa.int64())], ["doc_id", "fp", "sim", "g", "c"])

    return docs.mapInArrow(run, "doc_id long, fp long, sim long, g long, c long")


def sliced_map(df: DataFrame, make, schema: str) -> DataFrame:
    """Map slices of Arrow batches through make()(slice); make runs once in each task."""

    def run(batches):
        let_go()
        one = make()
        for b in sliced(batches):
            if (out := one(b)).num_rows:
                yield out

    return df.mapInArrow(run, schema)


def _common(found: DataFrame) -> tuple[np.ndarray, np.ndarray]:
    """The COMMON shingles that tasks saw most often, in order of their hashes, and their ranks."""
    sums = found.where("g is not null").groupBy("g").agg(F.sum("c").alias("c"))
    top = [(r.c, r.g) for r in sums.orderBy(F.desc("c"), "g").limit(COMMON).collect()]  # at most COMMON rows
    g = np.array([x for _, x in top], np.int64).view(np.uint64)
    order = np.argsort(g)
    return g[order], np.array([c for c, _ in top], np.int64)[order]


def _prefixes(docs: DataFrame, common: tuple[np.ndarray, np.ndarray]) -> DataFrame:
    """(fp, n, s0.., g): of each text the size of its set, its mark and its first shingles."""
    sent = docs.sparkSession.sparkContext.broadcast(common)

    def make():
        shingles, (names, ranks) = Shingles(), sent.value

        def one(b: pa.RecordBatch) -> pa.RecordBatch:
            fp, sizes, marks, first = [], [], [], []
            for t in texts(b):
                words = t.lower().split()
                g = shingles.of(words)
                n = len(g)
                if not n:
                    continue
                some = n - (PERCENT * n + 99) // 100 + 1
                if len(names):
                    at = np.minimum(np.searchsorted(names, g), len(names) - 1)
                    g_rank = np.where(names[at] == g, ranks[at], 0)
                    head = g[np.argsort(g_rank, kind="stable")[:some]]  # g is in order already
                else:
                    head = g[:some]
                fp.append(key(words))
                sizes.append(n)
                marks.append(mark(g))
                first.append(head.view(np.int64))
            cols = np.array(marks, np.int64).reshape(-1, len(MARKS))
            return pa.RecordBatch.from_arrays([pa.array(fp, pa.int64()), pa.array(sizes, pa.int32()), *(pa.array(cols[:, i]) for i in range(len(MARKS))), pa.array(first, pa.list_(pa.int64()))], ["fp", "n", *MARKS, "g"])

        return one

    schema = f"fp long, n int, {', '.join(f'{m} long' for m in MARKS)}, g array<long>"
    return sliced_map(docs.select("text"), make, schema).dropDuplicates(["fp"])


def _sets(docs: DataFrame, wanted: DataFrame, heads: DataFrame) -> DataFrame:
    """(fp, s): the sets of the wanted texts, one row each."""

    def make():
        shingles = Shingles()

        def one(b: pa.RecordBatch) -> pa.RecordBatch:
            split = [t.lower().split() for t in texts(b)]
            return pa.RecordBatch.from_arrays([pa.array([key(w) for w in split], pa.int64()), pa.array([shingles.of(w).view(np.int64) for w in split], pa.list_(pa.int64()))], ["fp", "s"])

        return one

    ids = written(heads.join(wanted, "fp", "left_semi").select(F.col("least").alias("doc_id")).where("doc_id is not null").distinct(), "ids")
    few = ids.count() <= SENT
    rows = docs.where("doc_id is not null").join(F.broadcast(ids) if few else ids, "doc_id", "left_semi").select("text").unionByName(docs.where("doc_id is null").select("text"))
    found = sliced_map(rows, make, "fp long, s array<long>")
    return found.join(F.broadcast(wanted) if few else wanted, "fp", "left_semi").dropDuplicates(["fp"])


def by_trie(found: DataFrame) -> DataFrame:
    """(a, b), a > b: each text with the least of those that op8's trie join puts in one class with it."""
    sims = written(found.where("g is null").select("fp", "sim").distinct(), "sims")
    roots = simhash.components(simhash.links(sims.select(F.col("sim").alias("fp")).distinct()))
    named = written(sims.join(roots, sims.sim == roots.node, "left").select("fp", F.coalesce("root", "sim").alias("root")), "classes")
    least = named.groupBy("root").agg(F.min("fp").alias("b"), F.count("*").alias("n")).where("n > 1")
    return named.join(least, "root").where("fp > b").select(F.col("fp").alias("a"), "b")


def _alike(pairs: DataFrame, marks: DataFrame, docs: DataFrame, heads: DataFrame) -> DataFrame:
    """Those of the candidate pairs (a, b) that are alike, by the sieve and then by their whole sets."""
    for names, most in ((MARKS[:FIRST], FIRST_ERRORS), (MARKS, ERRORS)):  # narrow rows for the many
        side = lambda x, names=names: marks.select(F.col("fp").alias(x), F.col("n").alias(f"n{x}"), *(F.col(m).alias(f"{m}{x}") for m in names))
        errors = sum((F.bit_count(F.col(f"{m}a").bitwiseXOR(F.col(f"{m}b"))) for m in names), F.lit(0))
        near = (F.least("na", "nb") < FEW) | (errors <= most)
        pairs = written(pairs.join(side("a"), "a").join(side("b"), "b").where(near).select("a", "b"), "near")
    left = pairs
    sets = written(_sets(docs, left.select(F.explode(F.array("a", "b")).alias("fp")).distinct(), heads), "sets")
    common = F.size(F.array_intersect("p", "q"))
    alike = 100 * common >= PERCENT * (F.size("p") + F.size("q") - common)
    return left.join(sets.select(F.col("fp").alias("a"), F.col("s").alias("p")), "a").join(sets.select(F.col("fp").alias("b"), F.col("s").alias("q")), "b").where(alike).select("a", "b")


def links(docs: DataFrame, found: DataFrame, heads: DataFrame) -> DataFrame:
    """Links (a, b), a > b, that span the components of texts that are alike; heads: (fp, least)."""
    first = written(_prefixes(docs, _common(found)), "prefixes")
    marks = first.select("fp", "n", *MARKS)
    each = first.select("fp", "n", F.posexplode("g").alias("i", "g"))
    often = each.groupBy("g").agg(F.count("*").alias("df")).where("df > 1").select("g")
    shared = written(each.join(often, "g", "left_semi"), "shared")
    # What both have from the shingle on, against what they must have in common.
    fits = 100 * (100 + PERCENT) * F.least(F.col("n") - F.col("i"), F.col("m") - F.col("j")) >= 100 * PERCENT * (F.col("n") + F.col("m"))
    every = _alike(written(by_trie(found), "by_trie"), marks, docs, heads)
    root = simhash.components(every)
    for turn in range(STARS + 1):
        own = written(shared.join(root, shared.fp == root.node, "left").select("fp", "n", "i", "g", F.coalesce("root", "fp").alias("root")), "rooted")
        rank = F.struct(F.floor(1000 * F.col("i") / F.col("n")) if turn == 0 else F.lit(0).cast("long"), F.xxhash64("fp", F.lit(turn)))
        open_ = own.groupBy("g").agg(F.min("root").alias("lo"), F.max("root").alias("hi"), F.min_by(F.struct("fp", "n", "i", "root", rank.alias("rank")), rank).alias("hub")).where("lo <> hi")
        if turn < STARS:
            met = own.join(open_.select("g", F.col("hub.fp").alias("other"), F.col("hub.n").alias("m"), F.col("hub.i").alias("j"), F.col("hub.root").alias("their"), "hub.rank"), "g")
            pairs = met.where(fits & (F.col("root") != F.col("their"))).groupBy("fp").agg(F.min_by("other", F.struct("rank", "other")).alias("other"))
        else:
            # Of each pair one text at least is outside the component that most of the shingle's texts are in.
            live = written(own.join(open_.select("g"), "g", "left_semi"), "open")
            most = live.groupBy("g", "root").agg(F.count("*").alias("c")).groupBy("g").agg(F.max_by("root", F.struct("c", "root")).alias("most"))
            few = live.join(most, "g").where("root <> most")
            theirs = live.select("g", F.col("fp").alias("other"), F.col("n").alias("m"), F.col("i").alias("j"), F.col("root").alias("their"))
            pairs = few.join(theirs, "g").where(fits & ((F.col("their") == F.col("most")) | (F.col("their") < F.col("root"))))
        pairs = pairs.select(F.greatest("fp", "other").alias("a"), F.least("fp", "other").alias("b")).distinct()
        new = _alike(pairs, marks, docs, heads)
        every = written(every.unionByName(new), "links")
        if turn < STARS:
            root = simhash.components(every)
    return every


def without_copies(docs: DataFrame) -> DataFrame:
    """docs with one document of each component of near copies: the one with the smallest doc_id."""
    rows = docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string"))
    found = written(_keys(rows), "keys")
    marked = found.where("g is null").select("doc_id", "fp")
    named = simhash._named(marked, lambda least: links(rows, found, least))
    return simhash._kept(docs, marked, named, lambda text: key(text.lower().split()))
