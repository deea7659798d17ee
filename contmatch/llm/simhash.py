"""Near-duplicate documents by SimHash, joined by a binary trie that is traversed against itself.

Fingerprint: lower-case A-Z, take words, hash each shingle with XXH64 and set a bit where more than half of the hashes
set it. Join: equal fingerprints collapse first. A pair within k bits agrees on at least one of k+1 blocks, so each
distinct fingerprint goes to k+1 shards, one for each block, rotated so that the block leads. In a shard the sorted
fingerprints are a binary trie (a node is a range); node pairs descend together one bit at a time, gather the bits in
which they differ, and end when these exceed k. Links are reduced to a spanning forest before they leave a shard.
Components: star contractions over the links, each round written to the shared folder.

Defined results: a null text counts as empty, an empty text has fingerprint zero and links like any other; each row is
a document, rows with equal ids stay separate rows and share a component; a null id never names a component (a
component of null ids only has a null name); other columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import math
from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from contmatch.llm.common import arrow_map, fresh, parts, texts, written

#: The seed of the shingle hash.
SEED = 42
#: Rows of a trie shard that one task is meant to hold.
SHARD_ROWS = 1 << 20


def fingerprint(text: bytes, width: int = 3) -> int:
    """The 64-bit fingerprint of one UTF-8 text."""
    from xxhash import xxh64_intdigest

    words = text.lower().split()  # of bytes: A-Z only, ASCII white space only
    if not words:
        return 0
    if len(words) <= width:
        return xxh64_intdigest(b" ".join(words), SEED)
    join = b" ".join
    hashes = [xxh64_intdigest(join(s), SEED) for s in zip(*(words[i:] for i in range(width)), strict=False)]
    return majority(np.array(hashes, dtype="<u8"))


def majority(hashes: np.ndarray) -> int:
    """Bits set in over half of the hashes."""
    total = np.zeros(64, dtype=np.int64)
    for at in range(0, len(hashes), 1 << 14):
        block = hashes[at : at + (1 << 14)]
        total += np.unpackbits(block.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(total * 2 > len(hashes), bitorder="little").view("<u8")[0])


def fingerprints(docs: DataFrame, width: int = 3) -> DataFrame:
    """doc_id and fp, the fingerprint as a signed 64-bit integer, for each row."""

    def make():
        def one(batch: pa.RecordBatch) -> pa.RecordBatch:
            fp = np.array([fingerprint(t, width) for t in texts(batch)], dtype=np.uint64).view(np.int64)
            return pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(fp)], ["doc_id", "fp"])

        return one

    return arrow_map(docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")), make, "doc_id long, fp long")


def trie_pairs(keys: np.ndarray, top: int, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Index pairs of the sorted distinct uint64 keys that agree on the top bits and differ in at most k others."""
    found: list[tuple[np.ndarray, np.ndarray]] = []
    none = np.empty(0, dtype=np.int64)
    if len(keys) < 2:
        return none, none
    head = keys >> np.uint64(64 - top)
    cut = np.flatnonzero(np.concatenate([[True], head[1:] != head[:-1], [True]]))
    lo, hi = cut[:-1], cut[1:]
    keep = hi - lo > 1
    self_lo, self_hi = lo[keep], hi[keep]  # a node against itself
    a_lo = a_hi = b_lo = b_hi = none  # a node against another
    err = np.empty(0, dtype=np.int8)

    def split(lo: np.ndarray, bit: int) -> np.ndarray:
        """Where the child with this bit set begins."""
        shift = np.uint64(bit)
        return np.searchsorted(keys, ((keys[lo] >> shift) | np.uint64(1)) << shift)

    for bit in range(63 - top, -1, -1):
        if not len(self_lo) and not len(a_lo):
            break
        s_mid = np.clip(split(self_lo, bit), self_lo, self_hi) if len(self_lo) else none
        a_mid = np.clip(split(a_lo, bit), a_lo, a_hi) if len(a_lo) else none
        b_mid = np.clip(split(b_lo, bit), b_lo, b_hi) if len(b_lo) else none
        al = np.concatenate([a_lo, a_mid, a_lo, a_mid, self_lo])
        ah = np.concatenate([a_mid, a_hi, a_mid, a_hi, s_mid])
        bl = np.concatenate([b_lo, b_mid, b_mid, b_lo, s_mid])
        bh = np.concatenate([b_mid, b_hi, b_hi, b_mid, self_hi])
        e = np.concatenate([err, err, err + 1, err + 1, np.ones(len(self_lo), np.int8)])
        ok = (al < ah) & (bl < bh) & (e <= k)
        al, ah, bl, bh, e = al[ok], ah[ok], bl[ok], bh[ok], e[ok]
        leaf = (ah - al == 1) & (bh - bl == 1)
        if leaf.any():
            i, j = al[leaf], bl[leaf]
            near = np.bitwise_count(keys[i] ^ keys[j]) <= k
            found.append((i[near], j[near]))
        a_lo, a_hi, b_lo, b_hi, err = (x[~leaf] for x in (al, ah, bl, bh, e))
        self_lo, self_hi = np.concatenate([self_lo, s_mid]), np.concatenate([s_mid, self_hi])
        many = self_hi - self_lo > 1
        self_lo, self_hi = self_lo[many], self_hi[many]
    if len(a_lo):  # ranges of equal keys cannot be: keys are distinct
        raise AssertionError("trie keys must be distinct")
    return (np.concatenate([x[0] for x in found]), np.concatenate([x[1] for x in found])) if found else (none, none)


def forest(i: np.ndarray, j: np.ndarray) -> dict[int, int]:
    """Each linked index with the smallest index of its component."""
    up: dict[int, int] = {}

    def root(x: int) -> int:
        while up.setdefault(x, x) != x:
            up[x] = x = up[up[x]]
        return x

    for x, y in zip(i.tolist(), j.tolist(), strict=True):
        x, y = root(x), root(y)
        if x != y:
            up[max(x, y)] = min(x, y)
    return {x: root(x) for x in up}


def links(distinct: DataFrame, k: int = 2) -> DataFrame:
    """Links (a, b) that span the components of fingerprints within k bits; distinct: one column fp, no repeats."""
    widths = [64 // (k + 1) + (i < 64 % (k + 1)) for i in range(k + 1)]
    starts = [sum(widths[:i]) for i in range(k + 1)]
    turned = [
        F.struct(F.lit(i).alias("copy"), (F.shiftleft("fp", s).bitwiseOR(F.shiftrightunsigned("fp", 64 - s)) if s else F.col("fp")).alias("turned"), F.lit(w).alias("w"))
        for i, (s, w) in enumerate(zip(starts, widths, strict=True))
    ]
    spread = distinct.select(F.inline(F.array(*turned))).withColumn("block", F.expr("shiftrightunsigned(turned, 64 - w)"))
    n = max(parts(distinct), math.ceil((k + 1) * distinct.count() / SHARD_ROWS))

    def run(batches):
        got: dict[int, list[np.ndarray]] = {}
        for b in batches:
            copy, turned = b.column("copy").to_numpy(), b.column("turned").to_numpy().view(np.uint64)
            for c in np.unique(copy):
                got.setdefault(int(c), []).append(turned[copy == c])
        for c, arrays in got.items():
            keys = np.sort(np.concatenate(arrays))
            up = forest(*trie_pairs(keys, widths[c], k))
            pairs = np.array([(x, r) for x, r in up.items() if x != r], dtype=np.int64).reshape(-1, 2)
            if len(pairs):
                back = np.uint64(starts[c])
                fps = keys if not starts[c] else (keys >> back) | (keys << (np.uint64(64) - back))
                a, b = (fps[pairs[:, x]].view(np.int64) for x in (0, 1))
                yield pa.RecordBatch.from_arrays([pa.array(np.maximum(a, b)), pa.array(np.minimum(a, b))], ["a", "b"])

    return spread.repartition(n, "copy", "block").select("copy", "turned").mapInArrow(run, "a long, b long").distinct()


def components(edges: DataFrame, rounds: int = 60) -> DataFrame:
    """(node, root) for each node of the links (a, b), a > b; root is the smallest node of its component."""
    edges = written(edges, "edges")
    before = None
    for _ in range(rounds):
        both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        low = both.groupBy("a").agg(F.min("b").alias("m"))
        large = both.join(low, "a").where("b > a").select(F.col("b").alias("a"), F.least("a", "m").alias("b")).distinct()
        least = large.groupBy("a").agg(F.min("b").alias("m"))
        small = large.join(least, "a").select(F.inline(F.array(F.struct(F.col("b").alias("a"), F.col("m").alias("b")), F.struct(F.col("a"), F.col("m").alias("b")))))
        edges = written(small.where("a <> b").distinct(), "edges")
        now = edges.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if now == before:
            break
        before = now
    else:
        raise RuntimeError("components did not settle")
    return edges.select(F.col("a").alias("node"), F.col("b").alias("root"))


def classes(docs: DataFrame, width: int = 3, k: int = 2) -> DataFrame:
    """doc_id, fp and component_id (the smallest doc_id that links reach) for each row."""
    marked = written(fingerprints(docs, width), "fingerprints")
    return marked.join(_named(marked, lambda least: links(least.select("fp"), k)).drop("root"), "fp").select("doc_id", "fp", "component_id")


def _named(marked: DataFrame, find: Callable[[DataFrame], DataFrame]) -> DataFrame:
    """(fp, root, component_id) for each distinct fingerprint of marked; find: the links of (fp, least)."""
    least = written(marked.groupBy("fp").agg(F.min("doc_id").alias("least")), "distinct")
    roots = components(find(least))
    joined = least.join(roots, least.fp == roots.node, "left").select("fp", "least", F.coalesce("root", "fp").alias("root"))
    # A fingerprint with no link, and a root, name themselves: only linked ones meet in a group.
    linked = roots.select(F.col("node").alias("fp"), "root").unionByName(roots.select(F.col("root").alias("fp"), "root").distinct())
    named = linked.join(least, "fp").groupBy("root").agg(F.min("least").alias("name"))
    # Where a component has a name its own least id may be null, never the other way round.
    return written(joined.join(named, "root", "left").select("fp", "root", F.coalesce("name", "least").alias("component_id")), "named")


def near_dedup(docs: DataFrame, width: int = 3, k: int = 2) -> DataFrame:
    """docs with one document of each component: the one with the smallest doc_id.

    Equal rows of one id become one; rows of one id with different texts stay. A row with a null id stays only if its
    component has no id, one for each such component.
    """
    marked = written(fingerprints(docs, width), "fingerprints")
    return _kept(docs, marked, _named(marked, lambda least: links(least.select("fp"), k)), lambda text: fingerprint(text, width))


def _kept(docs: DataFrame, marked: DataFrame, named: DataFrame, mark: Callable[[bytes], int]) -> DataFrame:
    """The rows of docs that near_dedup keeps; mark: the fingerprint of a text as marked has it."""
    tag, root, name, kept = fresh(docs, "fp", "root", "name", "kept")
    stay = marked.join(named, "fp").where("doc_id = component_id").select(F.col("doc_id").alias(kept)).distinct()
    whole = docs.join(stay, docs.doc_id == stay[kept], "left_semi").dropDuplicates(["doc_id", "text"])
    nameless = docs.where("doc_id is null")
    if nameless.isEmpty():
        return whole
    tagged = _with_fingerprint(nameless, mark, tag).join(named.withColumnsRenamed({"fp": tag, "root": root, "component_id": name}), tag)
    return whole.unionByName(tagged.where(F.col(name).isNull()).dropDuplicates([root]).select(docs.columns))


def _with_fingerprint(docs: DataFrame, mark: Callable[[bytes], int], name: str) -> DataFrame:
    """docs with their fingerprints in a further column."""
    schema = T.StructType([*docs.schema.fields, T.StructField(name, T.LongType())])

    def run(batches):
        for b in batches:
            fp = np.array([mark(t) & (2**64 - 1) for t in texts(b)], dtype=np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(fp)], [*b.schema.names, name])

    return docs.mapInArrow(run, schema)


def op8_simhash_trie(spark, sf_dir: str) -> DataFrame:
    from contmatch.llm.common import documents

    return classes(documents(spark, sf_dir)).select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")
