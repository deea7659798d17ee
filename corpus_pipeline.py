"""The corpus pipeline: documents to token ids in five stages, each an operator of contmatch.llm.

quality: documents whose score is under the threshold go. lines: lines that many documents share go from all but one of
them. copies: of each group of near copies (sets of five-word shingles with a Jaccard likeness of 0.8 or more) the document
with the smallest id stays; pairs come from op8's trie join over SimHashes and are checked exactly, then shared shingles
find those whose SimHashes are further apart. mix: documents stand as often as the mix takes them, in training order. pieces: each row's
token ids and digests.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from contmatch.llm import likeness, linededup, mixing, pieces, quality
from contmatch.llm.common import documents, small_batches, written


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    small_batches(spark)
    return quality.accepted(docs, quality.labels_of(spark, sf_dir))


def line_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    small_batches(spark)
    out = linededup.dedup_lines(docs)
    return out.withColumn("n_chars", F.length("text").cast("long")) if "n_chars" in docs.columns else out


def copies_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    small_batches(spark)
    return likeness.without_copies(docs)


def mix_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    small_batches(spark)
    return mixing.mixed(docs)


def piece_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    small_batches(spark)
    return pieces.encoded(docs, pieces.tokenizer_path("piece_bpe_32k.model"))


STAGES = [("quality", quality_stage), ("lines", line_stage), ("copies", copies_stage), ("mix", mix_stage), ("pieces", piece_stage)]
#: The classifier's scores cannot be had in SQL; tests/llm holds the result against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    for i, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs if i == 0 else written(docs, name), sf_dir)
    return docs
