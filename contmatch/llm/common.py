"""What the text operators share: the library's scratch tables, Arrow maps, fixed patterns."""

from __future__ import annotations

import ctypes
import gc
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from contmatch.storage import ranges, shared_dir, written

__all__ = ["ranges", "shared_dir", "written"]

#: The ASCII white space that separates words, and the letters that lower-casing touches.
SPACES = " \t\n\x0b\x0c\r"
UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
LOWER = "abcdefghijklmnopqrstuvwxyz"
#: The same words as a Java pattern.
WORD = r"[^\x20\x09-\x0D]+"

#: Rows of an Arrow batch between Spark and Python; Spark's own 10,000 are 20 MB of usual texts, in both at once.
BATCH = 1000
_held: dict[tuple, object] = {}


def held(key: tuple, make: Callable[[], object]):
    """A table that a Python worker keeps from task to task, made when first asked for. A worker holds that of one
    operator alone: Spark hands the same workers on from stage to stage, and tables of all of them would add up."""
    if key not in _held:
        let_go()
        _held[key] = make()
    return _held[key]


def let_go() -> None:
    """Drop a worker's table of an operator before, and give back what that and earlier tasks have freed."""
    if _held:
        _held.clear()
        gc.collect()
    trim()


def trim() -> None:
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):  # another C library
        pass


def small_batches(spark: SparkSession) -> None:
    """Have Spark hand texts to Python in batches of BATCH rows at most."""
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if not 0 < int(spark.conf.get(name, "10000")) <= BATCH:
        spark.conf.set(name, str(BATCH))


def arrow_map(df: DataFrame, make: Callable[[], Callable[[pa.RecordBatch], pa.RecordBatch | None]], schema: str) -> DataFrame:
    """Map Arrow batches through make()(batch); make runs once in each task."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        one = make()
        for batch in batches:
            if batch.num_rows and (out := one(batch)) is not None and out.num_rows:
                yield out
        trim()

    return df.mapInArrow(run, schema)


#: Rows that are held as Python objects at a time.
SLICE = 256


def sliced(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Batches of at most SLICE rows, so that long texts do not add up."""
    for b in batches:
        for i in range(0, b.num_rows, SLICE):
            yield b.slice(i, SLICE)
    trim()


def let(value, body):
    """Bind value once inside an expression: body(value) without evaluating value again for each use."""
    return F.transform(F.array(value), body).getItem(0)


def texts(batch: pa.RecordBatch, name: str = "text") -> list[bytes]:
    """A string column as UTF-8 bytes, null as empty."""
    return [b"" if x is None else x for x in batch.column(name).cast(pa.binary()).to_pylist()]


def parts(df: DataFrame) -> int:
    """The session's number of shuffle partitions."""
    return int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))


def fresh(df: DataFrame, *names: str) -> list[str]:
    """Column names like these that df does not have, in any case of letters."""
    taken, out = {c.lower() for c in df.columns}, []
    for name in names:
        name = f"__{name}"
        while name.lower() in taken:
            name += "_"
        taken.add(name.lower())
        out.append(name)
    return out


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")
