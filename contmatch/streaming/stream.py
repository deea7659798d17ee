"""Matching over a stream of update files: each micro-batch is one batch of the set-at-a-time matcher.

A batch is numbered by (ts, src, dst, op, elabel) behind all batches before it. State lies in the folder by batch: the
edges and the pattern's global index of every `compact`-th batch, and between them what each batch changed, its clean log
and its index change, which are of the batch's size. A batch reads the last stored edges and index against tables of
that size; it writes its delta rows, log and change under its number, so a batch that is run again overwrites its own
output. Rows that are older than the watermark allows go to late/; replay() takes them in as one further batch.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from contmatch import storage
from contmatch.operators import gindex
from contmatch.operators.engine import match_delta
from contmatch.operators.graph import PropertyGraph
from contmatch.operators.updates import clean, net
from contmatch.plans.query import QueryGraph
from contmatch.storage import numbered

LOG = "op string, src long, dst long, elabel int, ts timestamp"
UPDATES = "seq long, op string, src long, dst long, elabel int"
#: Numbers of a batch begin at its number times this.
STRIDE = 10**12


class Matcher:
    """State and sink of one registered pattern."""

    def __init__(self, spark: SparkSession, g: PropertyGraph, q: QueryGraph, folder: str, lateness: str = "10 minutes", compact: int = 16) -> None:
        self.spark, self.q, self.folder, self.lateness, self.compact = spark, q, folder.rstrip("/"), lateness, compact
        self.vertices = g.vertices
        g.edges.write.mode("overwrite").parquet(f"{self.folder}/graph/v=-1")
        self._store(gindex.build(g.lives(), g.vertices, q, store=False), -1)

    def _store(self, index: gindex.GlobalIndex, batch: int) -> None:
        index.cand.select("u", "v").write.mode("overwrite").parquet(f"{self.folder}/index/v={batch}/cand")
        index.iarc.write.mode("overwrite").parquet(f"{self.folder}/index/v={batch}/iarc")

    def _since(self, batch: int) -> tuple[int, range]:
        """The last stored version before a batch, and the batches between them."""
        stored = batch // self.compact * self.compact - 1
        return stored, range(stored + 1, batch)

    def graph(self, batch: int) -> PropertyGraph:
        """The graph before a batch."""
        stored, later = self._since(batch)
        edges = self.spark.read.schema("src long, dst long, elabel int").parquet(f"{self.folder}/graph/v={stored}")
        logs = [f"{self.folder}/log/v={i}" for i in later]
        return PropertyGraph(self.vertices, net(edges, self.spark.read.schema(UPDATES).parquet(*logs)) if logs else edges)

    def index(self, batch: int) -> gindex.GlobalIndex:
        """The index of the graph before a batch."""
        stored, later = self._since(batch)
        read = self.spark.read
        out = gindex.GlobalIndex(read.schema("u int, v long").parquet(f"{self.folder}/index/v={stored}/cand"), read.schema(gindex.IARC).parquet(f"{self.folder}/index/v={stored}/iarc"))
        for i in later:
            out = gindex.Change.load(self.spark, f"{self.folder}/change/v={i}").on(out)
        return out

    def take(self, rows: DataFrame, batch: int, late: bool = False) -> None:
        """foreachBatch: match a batch, then store its delta and what it changes. late: rows may be of any age."""
        since = storage.mark()
        newest = self.spark.read.schema("newest timestamp").parquet(f"{self.folder}/newest/v={batch - 1}").first() if batch else None
        if newest is not None and newest.newest is not None and not late:
            old = F.col("ts") < F.lit(newest.newest) - F.expr(f"interval {self.lateness}")
            rows.where(old).write.mode("overwrite").parquet(f"{self.folder}/late/v={batch}")
            rows = rows.where(~old)
        top = rows.agg(F.max("ts").alias("newest"))
        if newest is not None:
            top = top.select(F.greatest("newest", F.lit(newest.newest)).alias("newest"))
        top.write.mode("overwrite").parquet(f"{self.folder}/newest/v={batch}")
        order = [F.col(c) for c in ("ts", "src", "dst", "op", "elabel")]
        u = numbered(rows, order).withColumn("seq", F.col("seq") + F.lit(batch) * F.lit(STRIDE)).select("seq", "op", "src", "dst", "elabel")
        g, index = self.graph(batch), self.index(batch)
        clean(g, u).write.mode("overwrite").parquet(f"{self.folder}/log/v={batch}")
        log = self.spark.read.schema(UPDATES).parquet(f"{self.folder}/log/v={batch}")
        match_delta(g, log, self.q, index=index).write.mode("overwrite").parquet(f"{self.folder}/delta/v={batch}")
        change = gindex.changes(index, g, log, self.q)
        change.save(f"{self.folder}/change/v={batch}")
        if (batch + 1) % self.compact == 0:
            net(g.edges, log).write.mode("overwrite").parquet(f"{self.folder}/graph/v={batch}")
            self._store(change.on(index), batch)
        storage.sweep(since)

    def replay(self, batch: int) -> None:
        """Take the late rows of all batches so far as this batch."""
        self.take(self.spark.read.schema(LOG).option("basePath", f"{self.folder}/late").parquet(f"{self.folder}/late/v=*").select("op", "src", "dst", "elabel", "ts"), batch, late=True)

    def start(self, source: str, files: int = 1):
        """A streaming query over Parquet files of the log, all that is there now."""
        stream = self.spark.readStream.schema(LOG).option("maxFilesPerTrigger", files).parquet(source)
        return stream.writeStream.foreachBatch(self.take).option("checkpointLocation", f"{self.folder}/checkpoint").trigger(availableNow=True).start()

    def deltas(self) -> DataFrame:
        return self.spark.read.option("basePath", f"{self.folder}/delta").parquet(f"{self.folder}/delta").drop("v")
