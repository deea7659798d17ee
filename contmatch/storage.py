"""Tables in the cluster's shared folder: they cut lineage and survive lost executors."""

from __future__ import annotations

import atexit
import tempfile
import time
import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window as W

_own: list[tuple[SparkSession, str]] = []


def scratch_top(spark: SparkSession) -> str:
    """spark.checkpoint.dir, or where that is unset and all tasks run on this machine, a temporary folder."""
    top = spark.conf.get("spark.checkpoint.dir", None) or getattr(spark, "_contmatch_scratch", None)
    if not top:
        if not spark.sparkContext.master.startswith("local") or spark.sparkContext.master.startswith("local-cluster"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        top = spark._contmatch_scratch = tempfile.mkdtemp(prefix="contmatch-")
    return top.rstrip("/")


def shared_dir(spark: SparkSession) -> str:
    """A new scratch folder that the driver and all executors share; it goes at the end of the process."""
    path = f"{scratch_top(spark)}/contmatch-{uuid.uuid4().hex}"
    _own.append((spark, path))
    return path


def _delete(spark: SparkSession, path: str) -> None:
    try:
        p = spark._jvm.org.apache.hadoop.fs.Path(path)
        p.getFileSystem(spark._jsc.hadoopConfiguration()).delete(p, True)
    except Exception:  # noqa: BLE001  the session is gone already: the folder stays for its owner to clear
        pass


def mark() -> int:
    """What sweep() takes to free the scratch folders made from now on."""
    return len(_own)


def sweep(since: int = 0, until: int | None = None) -> None:
    """Delete the scratch folders made since a mark, or between two; no plan may read them any more."""
    for spark, path in _own[since:until]:
        _delete(spark, path)
    del _own[since:until]


atexit.register(sweep)


#: Seconds between two calls of release() that do anything.
RELEASE_S = 5.0
_released = [0.0]


def release(spark: SparkSession) -> None:
    """Let go of the shuffle files of plans that have been stored: Spark deletes them once the driver's JVM has collected
    the plans, which it otherwise does only when its heap is full, long after the disk is."""
    if time.monotonic() - _released[0] >= RELEASE_S:
        spark._jvm.System.gc()
        _released[0] = time.monotonic()


def written(df: DataFrame, tag: str = "part") -> DataFrame:
    """df as a Parquet table of the shared folder."""
    path = f"{shared_dir(df.sparkSession)}/{tag}"
    df.write.option("compression", "zstd").parquet(path)
    release(df.sparkSession)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def settled(make: Callable[[], DataFrame], tag: str = "part") -> DataFrame:
    """What make() gives, as written() has it, without the tables that were stored on the way to it."""
    since = mark()
    df = make()
    until = mark()
    out = written(df, tag)
    sweep(since, until)
    return out


#: Rows of keys that are sent to every task; more keys go by a shuffle.
SENT = 1 << 20


def sent(keys: DataFrame) -> DataFrame:
    """A stored table of keys for a join with a far larger table: broadcast while it has at most SENT rows."""
    return F.broadcast(keys) if keys.count() <= SENT else keys


def ranges(df: DataFrame, rows: int = 1 << 20) -> int:
    """Ranges to sort df by: the session's number of shuffle partitions, or more where each would hold over `rows` rows."""
    return max(int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")), -(-df.count() // rows))


def numbered(df: DataFrame, order: list, name: str = "seq") -> DataFrame:
    """df with 1, 2, ... in order: sorted by ranges, numbered inside each, shifted by the sizes of those before.

    Only one row for each range meets in one task. The order must be total over distinct rows.
    """
    df = written(df, "rows")
    ranged = df.repartitionByRange(ranges(df), *order).withColumn("__part", F.spark_partition_id())
    ranged = written(ranged, "ranges")
    sizes = ranged.groupBy("__part").agg(F.count("*").alias("__n"))
    before = sizes.select("__part", (F.sum("__n").over(W.orderBy("__part")) - F.col("__n")).alias("__before"))
    inner = F.row_number().over(W.partitionBy("__part").orderBy(*order))
    out = ranged.withColumn("__inner", inner).join(F.broadcast(before), "__part")  # a row for each range
    return out.withColumn(name, (F.col("__inner") + F.col("__before")).cast("long")).drop("__part", "__inner", "__before")


def small(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    """A table of the pattern's size as SQL literals: it is part of the plan, no task makes it."""
    if not rows:
        return spark.createDataFrame([], schema)
    fields = [f.split() for f in schema.split(", ")]
    text = lambda x: "null" if x is None else str(x)  # noqa: E731  numbers only
    values = ", ".join(f"({', '.join(map(text, r))})" for r in rows)
    return spark.sql(f"select {', '.join(f'cast({n} as {t}) as {n}' for n, t in fields)} from values {values} as t({', '.join(n for n, _ in fields)})")
