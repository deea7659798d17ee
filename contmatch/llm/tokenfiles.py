"""Token ids in Parquet files: list columns with dictionary or delta encoding, set row groups, page indexes.

Documents are range-sorted by doc_id, encoded and written by Spark's writer, one file to each range, so that file names,
rows in a file and ids in a row are all in ascending order; a lost executor's files are written anew by the commit
protocol. Integers are dictionary-encoded, or with dictionary=False delta-packed (writer version 2). Column and offset
indexes let a reader of a few doc_ids, or of doc_id and n_tokens alone, skip pages and the id column.

Encoding: a token never spans the place before a space that a non-space follows, so texts are cut there and each cut
is encoded once in a worker by the tokenizers library and kept in a table of bounded size.

File columns: doc_id, part (the range), at (ids before the row in its range), n_tokens, ids (with the end id). start (ids
of all documents before) is at and the sums of the ranges before, one row to a range. Ranges grow in number with the
rows, and a repeated or null id may go over several: they are cut by doc_id and a hash of the text.

Defined results: a null text counts as empty and has the end id only; rows with equal ids follow each other by that hash,
then by text; null ids come first; special tokens' strings are ordinary text; other columns are ignored; an empty table gives files
without rows.
"""

from __future__ import annotations

import os
import re
import zlib
from array import array
from functools import cache
from pathlib import Path

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from contmatch.llm.common import arrow_map, documents, fresh, ranges, shared_dir
from contmatch.llm.pieces import tokenizer_path

END = 0
#: Cuts in a table, of which a worker keeps two for each lead, and the longest worth keeping.
KEPT, KEPT_CHARS = 300_000, 48
#: What may follow a word in a cut: a run of these is a piece of its own to the splitter.
TAIL = "!\"#$%&()*+,-./:;<=>?@[]^_{|}~"
ROW_GROUP, PAGE = 16 << 20, 64 << 10
#: Rows that a range is meant to hold.
RANGE_ROWS = 1 << 19
FILES = "doc_id long, part int, at long, n_tokens long, ids array<int>"
#: Where a text is cut; whether it has other spaces than those.
_inner, _outer = re.compile(r" (?=\S)").split, re.compile(r" (?!\S)").search


class Cuts(dict):
    """Ids of cuts as bytes, found when first asked for; lead is what stands before each key.

    A full table becomes the old one, from which cuts that are asked for again come back: frequent cuts are found once.
    """

    def __init__(self, coder: CutEncoder, lead: str) -> None:
        self.coder, self.lead, self.old = coder, lead, {}

    def __missing__(self, cut: str) -> bytes:
        if "\n" in cut and (lines := self.coder.lines(self, cut)) is not None:
            return lines
        if (ids := self.old.get(cut)) is None:
            ids = self.coder.one(self.lead + cut)
        if len(cut) <= KEPT_CHARS:
            if len(self) >= KEPT:
                self.old = dict(self)
                self.clear()
            self[cut] = ids
        return ids


class CutEncoder:
    """Ids of texts by the tokenizers library, cut by cut."""

    def __init__(self, path: str) -> None:
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokens = Tokenizer.from_str(Path(path).read_text())
        self.tokens.encode_special_tokens = True
        self.merge = self.tokens.model.tokenize
        self.first, self.rest = Cuts(self, ""), Cuts(self, " ")
        # The model's characters for bytes: printable ones stand for themselves, others follow from U+0100.
        shown = [*range(33, 127), *range(161, 173), *range(174, 256)]
        hidden = [b for b in range(256) if b not in shown]
        self.signs = {b: b for b in shown} | {b: 256 + i for i, b in enumerate(hidden)}
        self.tails: dict[str, bytes] = {}
        self.space = chr(self.signs[32])
        self.line = self.whole("\n")

    def whole(self, text: str) -> bytes:
        return array("I", self.tokens.encode(text, add_special_tokens=False).ids).tobytes()

    def one(self, cut: str) -> bytes:
        """A cut's ids. Latin letters after at most a space are one token to the splitter: they go to the merger alone."""
        body = cut.removeprefix(" ")
        if body.isalpha() and (body.isascii() or max(body) < "\u0250"):
            if not body.isascii():
                body = body.encode().decode("latin-1").translate(self.signs)
            return array("I", [t.id for t in self.merge(self.space + body if cut[0] == " " else body)]).tobytes()
        if (word := body.rstrip(TAIL)) != body and word.isalpha():
            tail = body[len(word) :]
            if (ids := self.tails.get(tail)) is None:
                ids = self.whole(tail)
                if len(tail) <= KEPT_CHARS and len(self.tails) < KEPT:
                    self.tails[tail] = ids
            return (self.rest if cut[0] == " " else self.first)[word] + ids
        return self.whole(cut)

    def lines(self, cuts: Cuts, cut: str) -> bytes | None:
        """The ids of a cut with single line ends between other characters: each line end is a token."""
        head, *rest = cut.split("\n")
        if " " in cut or not head or head[-1].isspace() or not all(r and not r[0].isspace() and not r[-1].isspace() for r in rest):
            return None
        return self.line.join([cuts[head], *map(self.first.__getitem__, rest)])

    def encode(self, text: str) -> bytes:
        """A text's ids as little-endian unsigned 32-bit integers."""
        if not text:
            return b""
        pieces = _inner(text) if _outer(text) else text.split(" ")
        ids = self.first[pieces[0]] if pieces[0] else b""
        return ids + b"".join(map(self.rest.__getitem__, pieces[1:]))


@cache
def cut_encoder(path: str) -> CutEncoder:
    """One for each Python worker."""
    return CutEncoder(path)


def write_tokens(docs: DataFrame, folder: str, path: str, end: int = END, dictionary: bool = True) -> None:
    """Write the ids of docs to folder in ascending doc_id order."""
    tail = end.to_bytes(4, "little")

    def run(batches):
        from pyspark import TaskContext

        part, at, coder = TaskContext.get().partitionId(), 0, cut_encoder(path)
        for whole in batches:
            for i in range(0, whole.num_rows, 256):
                b = whole.slice(i, 256)
                ids = [coder.encode(t) + tail if t else tail for t in b.column("text").to_pylist()]
                n = np.array([len(x) // 4 for x in ids], np.int64)
                ends = np.cumsum(n)
                lists = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], ends]), pa.int32()), pa.array(np.frombuffer(b"".join(ids), "<i4")))
                yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(np.full(len(n), part, np.int32)), pa.array(at + ends - n), pa.array(n), lists], ["doc_id", "part", "at", "n_tokens", "ids"])
                at += int(ends[-1])

    tie, = fresh(docs, "tie")
    rows = docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).withColumn(tie, F.xxhash64("text"))
    order = [F.asc_nulls_first("doc_id"), F.asc(tie)]
    ranged = rows.repartitionByRange(ranges(docs, RANGE_ROWS), *order).sortWithinPartitions(*order, "text").drop(tie)
    (
        ranged.mapInArrow(run, FILES)
        .write.option("parquet.enable.dictionary", str(dictionary).lower()).option("parquet.writer.version", "v1" if dictionary else "v2")
        .option("parquet.compression.codec.zstd.level", "1").option("parquet.block.size", ROW_GROUP).option("parquet.page.size", PAGE).option("compression", "zstd")
        .parquet(folder)
    )


def read_tokens(spark, folder: str, ids: list[int] | None = None) -> DataFrame:
    """The columns of the files; of some doc_ids only, whose pages alone are then read."""
    files = spark.read.schema(FILES).parquet(folder)
    return files if ids is None else files.where(F.col("doc_id").isin(ids))


def token_digests(spark, folder: str) -> DataFrame:
    """doc_id, start, n_tokens and the crc32 of the ids' bytes for each row of the files."""

    def make():
        def one(b: pa.RecordBatch) -> pa.RecordBatch:
            lists = b.column("ids")
            flat, ends = np.asarray(lists.values, dtype="<u4"), np.asarray(lists.offsets)
            crc = [zlib.crc32(flat[i:j]) for i, j in zip(ends[:-1], ends[1:], strict=True)]
            return pa.RecordBatch.from_arrays([*(b.column(c) for c in ("doc_id", "part", "at", "n_tokens")), pa.array(crc, pa.int64())], ["doc_id", "part", "at", "n_tokens", "ids_crc32"])

        return one

    files = read_tokens(spark, folder)
    digests = arrow_map(files, make, "doc_id long, part int, at long, n_tokens long, ids_crc32 long")
    return starts(files, digests).select("doc_id", "start", "n_tokens", "ids_crc32")


def starts(files: DataFrame, rows: DataFrame) -> DataFrame:
    """rows (part, at, ...) of the files with start."""
    sums = files.groupBy("part").agg(F.max(F.col("at") + F.col("n_tokens")).alias("n"))
    # One row to a range, never to a document.
    before = sums.select("part", (F.sum("n").over(W.orderBy("part")) - F.col("n")).alias("__before"))
    return rows.join(F.broadcast(before), "part").withColumn("start", F.col("at") + F.col("__before")).drop("__before")


def op7_token_files(spark, sf_dir: str) -> DataFrame:
    folder = f"{shared_dir(spark)}/tokens"
    write_tokens(documents(spark, sf_dir), folder, tokenizer_path("byte_bpe_50k.json"))
    return token_digests(spark, folder)
