"""Document fingerprints by locally consistent parsing.

A text is parsed into phrases, level by level. On a level, runs of one name become one name; deterministic coin tossing
shrinks each name to a label below 6 that depends on the four names before it and differs from its neighbours' labels;
a phrase begins at each local maximum of the labels, and its name is a hash of the names in it. Where a phrase begins
depends on a few neighbours only, so a substring has the same phrases inside wherever it stands, but for its edges.

Fingerprint: a minimum hash in each of 64 slots over the names of level 1 (16 slots), level 2 (16) and all levels above
(32). The likeness of two fingerprints is the share of slots with the same minimum, by group of slots.

Edits: each text is compared with itself after its last third was replaced from the next document in descending order
of doc_id. Texts are range-sorted once and stream through their task; only the rows at the ends of ranges meet by a
join, one to a range.

Defined results: a null text counts as empty; empty texts have the empty fingerprint, which is like itself only; rows
with equal ids follow each other by text; null ids come last; a lone document follows itself; other columns are
ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from contmatch.llm.common import documents, ranges, written

#: First slot, slots and weight of the groups: level 1, level 2, the levels above.
GROUPS = ((0, 16, 0.15), (16, 16, 0.25), (32, 32, 0.6))
EMPTY = np.uint64(0xFFFFFFFFFFFFFFFF)
_K1, _K2, _K3 = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)
#: Texts and code points that are parsed together.
TEXTS, CHARS = 512, 1 << 20


def mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * _K2
    x = (x ^ (x >> np.uint64(27))) * _K3
    return x ^ (x >> np.uint64(31))


def tossed(labels: np.ndarray, first: np.ndarray) -> np.ndarray:
    """One round of coin tossing: twice the lowest bit in which a label differs from the one before, plus that bit."""
    before = np.empty_like(labels)
    before[1:] = labels[:-1]
    before[first] = ~labels[first]
    d = labels ^ before
    at = np.bitwise_count((d & (~d + labels.dtype.type(1))) - labels.dtype.type(1)).astype(labels.dtype)
    return (at << labels.dtype.type(1)) | ((labels >> at) & labels.dtype.type(1))


def level(names: np.ndarray, owner: np.ndarray, depth: int) -> tuple[np.ndarray, np.ndarray]:
    """The phrases' names and owners, one level up; owner: the text of each name, in order."""
    edge = np.concatenate([[True], owner[1:] != owner[:-1]])
    starts = np.flatnonzero(edge | np.concatenate([[True], names[1:] != names[:-1]]))
    runs = np.diff(np.append(starts, len(names)))
    x, owner, first = names[starts], owner[starts], edge[starts]
    many = runs > 1
    if many.any():
        x = x.copy()
        x[many] = mixed(x[many] + runs[many].astype(np.uint64) * _K1)
    label = tossed(x, first).astype(np.uint8)
    for _ in range(3):
        label = tossed(label, first)
    last = np.concatenate([first[1:], [True]])
    begins = first.copy()
    begins[1:-1] |= (label[1:-1] > label[:-2]) & (label[1:-1] > label[2:]) & ~last[1:-1] & ~first[1:-1]
    at = np.flatnonzero(begins)
    size = np.diff(np.append(at, len(x)))
    place = np.arange(len(x)) - np.repeat(at, size)
    total = np.add.reduceat(mixed(x + (place.astype(np.uint64) + np.uint64(1)) * _K1), at)
    return mixed(total + size.astype(np.uint64) * _K2 + np.uint64(depth)), owner[at]


def signatures(texts: list[str]) -> np.ndarray:
    """The 64 slots of each text as 16-bit numbers, 0 where a slot is empty."""
    slots = np.full(len(texts) * 64, EMPTY)
    raw = b"".join(t.encode("utf-32-le", "surrogatepass") for t in texts)
    names = np.frombuffer(raw, "<u4").astype(np.uint64)
    owner = np.repeat(np.arange(len(texts)), [len(t) for t in texts])
    names = mixed(names + _K1)
    depth = 0
    while len(names):
        depth += 1
        names, owner = level(names, owner, depth)
        start, n, _ = GROUPS[min(depth, 3) - 1]
        h = mixed(names ^ _K3)
        slot = start + (h >> np.uint64(59 if n == 32 else 60)).astype(np.int64)
        np.minimum.at(slots, owner * 64 + slot, h)
        count = np.bincount(owner, minlength=len(texts))
        more = count[owner] > 1
        if not more.all():
            names, owner = names[more], owner[more]
    short = (mixed(slots) & np.uint64(0xFFFF)).astype(np.uint16)
    short = np.where(slots == EMPTY, 0, np.maximum(short, 1)).astype("<u2")
    return short.reshape(-1, 64)


def in_blocks(texts: list[str]) -> np.ndarray:
    """signatures() over blocks of bounded size."""
    out, block, chars = [], [], 0
    for t in texts:
        block.append(t)
        chars += len(t)
        if len(block) >= TEXTS or chars >= CHARS:
            out.append(signatures(block))
            block, chars = [], 0
    if block:
        out.append(signatures(block))
    return np.concatenate(out) if out else np.zeros((0, 64), "<u2")


def likeness(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """The likeness of each two signatures, 0 to 1."""
    total, weights = np.zeros(len(a)), np.zeros(len(a))
    for start, n, weight in GROUPS:
        x, y = a[:, start : start + n], b[:, start : start + n]
        full = ((x | y) != 0).sum(1)
        same = ((x == y) & (x != 0)).sum(1)
        total += weight * np.divide(same, full, out=np.zeros(len(a)), where=full > 0)
        weights += weight * (full > 0)
    return np.where(weights > 0, total / np.where(weights > 0, weights, 1), 1.0)


def written_out(signature: np.ndarray) -> list[str]:
    return [row.tobytes().hex() for row in signature]


def read_back(prints: list[str]) -> np.ndarray:
    return np.frombuffer(bytes.fromhex("".join(prints)), "<u2").reshape(-1, 64)


def fingerprints(docs: DataFrame) -> DataFrame:
    """doc_id, n_chars and fingerprint of each row."""

    def run(batches):
        for b in batches:
            texts = [t or "" for t in b.column("text").to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array([len(t) for t in texts], pa.int64()), pa.array(written_out(in_blocks(texts)), pa.string())], ["doc_id", "n_chars", "fingerprint"])

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(run, "doc_id long, n_chars long, fingerprint string")


def edited(text: str, other: str) -> str:
    """text with its last third replaced from the beginning of the other."""
    k = len(text) // 3
    return text[: len(text) - k] + other[:k]


COLUMNS = "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"


def compared(ids: list, texts: list[str], prints: np.ndarray, others: list[str], other_prints: np.ndarray) -> list[pa.Array]:
    changed = [edited(t, o) for t, o in zip(texts, others, strict=True)]
    marks = in_blocks(changed)
    return [
        pa.array(ids, pa.int64()), pa.array([len(t) for t in texts], pa.int64()),
        pa.array([hashlib.sha256(t.encode("utf-8", "surrogatepass")).hexdigest() for t in changed], pa.string()),
        pa.array(written_out(prints), pa.string()), pa.array(written_out(marks), pa.string()),
        pa.array(likeness(prints, marks)), pa.array(likeness(prints, other_prints)),
    ]


def neighbours(docs: DataFrame) -> DataFrame:
    """Each row's fingerprint, its edited text's, and the likeness to that and to the next row in descending order."""
    names = [c.split()[0] for c in COLUMNS.split(", ")]

    def run(batches):
        from pyspark import TaskContext

        part = TaskContext.get().partitionId()
        pending, opening = None, True  # pending: the last row seen, whose next is not known yet

        def batch(columns: list[pa.Array], head=None, tail=None) -> pa.RecordBatch:
            n = len(columns[0])
            ends = [pa.array([part] * n, pa.int32()), pa.array([head] * n, pa.string()), pa.array([tail] * n, pa.string())]
            return pa.RecordBatch.from_arrays([*columns, *ends], [*names, "part", "head", "tail"])

        for whole in batches:
            for at in range(0, whole.num_rows, TEXTS):
                b = whole.slice(at, TEXTS)
                ids, texts = b.column("doc_id").to_pylist(), [t or "" for t in b.column("text").to_pylist()]
                prints = in_blocks(texts)
                if opening:  # a row of its own offers the first text to the range before
                    opening = False
                    yield batch([pa.array([None], pa.int64())] * 2 + [pa.array([None], pa.string()), pa.array(written_out(prints[:1])), pa.array([None], pa.string()), pa.array([None], pa.float64()), pa.array([None], pa.float64())], head=texts[0])
                else:
                    ids, texts, prints = [pending[0], *ids], [pending[1], *texts], np.concatenate([pending[2], prints])
                pending = ids[-1], texts[-1], prints[-1:]
                if len(ids) > 1:
                    yield batch(compared(ids[:-1], texts[:-1], prints[:-1], texts[1:], prints[1:]))
        if pending is not None:
            yield batch([pa.array([pending[0]], pa.int64()), pa.array([len(pending[1])], pa.int64()), pa.array([None], pa.string()), pa.array(written_out(pending[2])), pa.array([None], pa.string()), pa.array([None], pa.float64()), pa.array([None], pa.float64())], tail=pending[1])

    def meet(batches):
        for b in batches:
            texts, others = b.column("tail").to_pylist(), b.column("next_head").to_pylist()
            prints, marks = (read_back(b.column(c).to_pylist()) for c in ("fingerprint", "next_print"))
            yield pa.RecordBatch.from_arrays(compared(b.column("doc_id").to_pylist(), texts, prints, others, marks), names)

    rows = docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string"))
    order = [F.desc_nulls_last("doc_id"), F.col("text")]
    ranged = rows.repartitionByRange(ranges(docs), order[0]).sortWithinPartitions(*order)
    out = written(ranged.mapInArrow(run, f"{COLUMNS}, part int, head string, tail string"), "ranges")
    inner = out.where("head is null and tail is null").select(names)
    heads = out.where("head is not null").select(F.col("part").alias("next_part"), F.col("head").alias("next_head"), F.col("fingerprint").alias("next_print"))
    full = sorted(r.part for r in out.where("head is not null").select("part").collect())  # a number for each range
    follow = docs.sparkSession.createDataFrame(list(zip(full, full[1:] + full[:1], strict=True)), "part int, next_part int")
    tails = out.where("tail is not null").join(F.broadcast(follow), "part").join(heads, "next_part")
    return inner.unionByName(tails.select("doc_id", "tail", "fingerprint", "next_head", "next_print").mapInArrow(meet, COLUMNS))


def op5_phrase_fingerprints(spark, sf_dir: str) -> DataFrame:
    return neighbours(documents(spark, sf_dir))
