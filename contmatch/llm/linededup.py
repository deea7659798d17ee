"""Reversible line de-duplication: exact reference-count tables with sharded cuckoo filters in front of them.

A line's key is the line stripped of ASCII white space and lower-cased (A-Z). A posting says that a document holds a
key of min_chars code points or more; the reference table counts the postings of a key and keeps the largest doc_id.
Keys with min_docs postings or more lose their lines in every document but that one. In front of the exact tables stand
cuckoo filters, one for each shard of the key space: a document's keys that no filter knows need no look at the tables.
Filters may err to one side only, and what passes them is joined with the exact table, so decisions are exact. Filters
travel to the tasks only while they are under a checked size; beyond it every key goes to the join.

LineStore keeps postings, reference rows and filters on disk as one small table for each change, so that a change
writes what it touched and no more. Documents go in (insert): a key unknown to the filters is new and is not looked up;
new keys are put into their shards' filters in place. Documents go out (delete): counts fall, keepers move, keys without
postings leave their filter, and cleaning gives lines back. One change in COMPACT writes the tables anew. Shards double
as keys grow, so that a shard's filter stays small enough for a task. op9 is an insertion into an empty store.

Defined results: null and empty texts are one empty line; each row is a document; rows with equal ids count apart but
lose lines alike (a row whose id is the largest keeps its lines); a null id is smaller than any other; other columns
stay as they are; an empty table gives an empty result.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from contmatch.llm.common import documents, fresh, let_go, shared_dir, sliced, texts, written

#: Filters are sent to the tasks up to this many bytes in all.
FILTER_BYTES = 64 << 20
SHARDS = 64
#: Keys that a shard is meant to hold, and changes between two compactions.
SHARD_KEYS, COMPACT = 1 << 20, 16
#: Keys in the most documents, whose keepers are sent to the tasks: a fixed bound. Others meet theirs in a join.
HOT = 1 << 16


def line_key(line: bytes) -> bytes:
    return line.strip().lower()  # of bytes: ASCII white space and A-Z only


def long_enough(key: bytes, least: int) -> bool:
    return len(key) >= least and (len(key) >= 4 * least or len(key.decode("utf-8", "replace")) >= least)


def digest(key: bytes) -> bytes:
    from xxhash import xxh3_128_digest

    return xxh3_128_digest(key)


class CuckooFilter:
    """A cuckoo filter with four 16-bit slots to a bucket; items are 16-byte digests (n x 2 uint64)."""

    SLOTS = 4

    def __init__(self, capacity: int, table: np.ndarray | None = None) -> None:
        n = 1
        while n * self.SLOTS * 0.85 < capacity:
            n *= 2
        self.table = np.zeros((n, self.SLOTS), np.uint16) if table is None else table
        self.mask = np.uint64(len(self.table) - 1)

    @staticmethod
    def items(keys: list[bytes]) -> np.ndarray:
        return np.frombuffer(b"".join(keys), dtype="<u8").reshape(-1, 2)

    def _places(self, items: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        tag = ((items[:, 1] >> np.uint64(48)).astype(np.uint16)) | np.uint16(1)
        first = items[:, 0] & self.mask
        return tag, first, self._other(first, tag)

    def _other(self, bucket: np.ndarray, tag: np.ndarray) -> np.ndarray:
        return (bucket ^ (tag.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(20))) & self.mask

    def contains(self, items: np.ndarray) -> np.ndarray:
        tag, a, b = self._places(items)
        return (self.table[a] == tag[:, None]).any(1) | (self.table[b] == tag[:, None]).any(1)

    def insert(self, items: np.ndarray) -> bool:
        """False if it is too full; the caller then builds a larger one from the exact table."""
        tag, a, b = self._places(items)
        for place in (0, 1):
            if not len(tag):
                return True
            place = b if place else a
            order = np.argsort(place, kind="stable")
            p = place[order]
            rank = np.arange(len(p)) - np.searchsorted(p, p)
            free = np.argsort(self.table[p] != 0, axis=1, kind="stable")
            ok = rank < (self.table[p] == 0).sum(1)
            self.table[p[ok], free[ok, rank[ok]]] = tag[order[ok]]
            left = np.sort(order[~ok])
            tag, a, b = tag[left], a[left], b[left]
        rng = np.random.default_rng(1)
        for t, bucket in zip(tag, b, strict=True):
            for _ in range(500):
                row = self.table[bucket]
                if (gap := np.flatnonzero(row == 0)).size:
                    row[gap[0]] = t
                    break
                slot = int(rng.integers(self.SLOTS))
                row[slot], t = t, row[slot]
                bucket = self._other(np.array([bucket]), np.array([t]))[0]
            else:
                return False
        return True

    def delete(self, items: np.ndarray) -> None:
        """Take out items that are in the filter, one slot each."""
        for tag, a, b in zip(*self._places(items), strict=True):
            for bucket in (a, b):
                if (at := np.flatnonzero(self.table[bucket] == tag)).size:
                    self.table[bucket, at[0]] = 0
                    break

    def dump(self) -> bytes:
        return self.table.tobytes()

    @classmethod
    def load(cls, blob: bytes) -> CuckooFilter:
        return cls(0, np.frombuffer(blob, np.uint16).reshape(-1, cls.SLOTS).copy())

    @classmethod
    def of(cls, keys: list[bytes]) -> CuckooFilter:
        capacity, items = len(keys), cls.items(keys)
        while True:
            made = cls(capacity)
            if made.insert(items):
                return made
            capacity = 2 * len(made.table) * cls.SLOTS


class ShardedFilter:
    """Cuckoo filters by shard; a key's shard comes from bits that its filter does not use."""

    def __init__(self, blobs: dict[int, bytes], shards: int = SHARDS) -> None:
        self.shards, self.filters = shards, {s: CuckooFilter.load(b) for s, b in blobs.items()}

    def contains(self, keys: list[bytes]) -> np.ndarray:
        out = np.zeros(len(keys), bool)
        if keys:
            items = CuckooFilter.items(keys)
            shard = (items[:, 1] & np.uint64(0xFFFFFF)) % np.uint64(self.shards)
            for s in np.unique(shard):
                if (f := self.filters.get(int(s))) is not None:
                    at = np.flatnonzero(shard == s)
                    out[at] = f.contains(items[at])
        return out


def shard_of(shards: int):
    """A key's shard: little-endian bytes 9 to 11 are the lowest bits of the second half."""
    low = F.concat(*(F.substring("key", i, 1) for i in (11, 10, 9)))
    return (F.conv(F.hex(low), 16, 10).cast("int") % shards).alias("shard")


def filter_blobs(keys: DataFrame, shards: int = SHARDS) -> DataFrame:
    """(shard, filter) built from distinct keys; each shard in a task of its own."""

    def run(tables: pa.Table) -> pa.Table:
        let_go()
        got = tables.column("key").to_pylist()
        return pa.table({"shard": pa.array([tables.column("shard")[0].as_py()], pa.int32()), "filter": pa.array([CuckooFilter.of(got).dump()], pa.binary())})

    return keys.select("key", shard_of(shards)).groupBy("shard").applyInArrow(run, "shard int, filter binary")


def postings(docs: DataFrame, min_chars: int = 20, known: dict[int, bytes] | None = None, shards: int = SHARDS) -> DataFrame:
    """(key, doc_id): each long key of each row once, if known filters are given only those that pass them."""
    sent = docs.sparkSession.sparkContext.broadcast(known) if known is not None else None

    def run(batches):
        let_go()
        sieve = None
        for b in sliced(batches):
            if sent is not None and sieve is None:
                sieve = ShardedFilter(sent.value, shards)
            ids, keys, counts = b.column("doc_id"), [], []
            for text in texts(b):
                own = {digest(k) for k in map(line_key, text.split(b"\n")) if long_enough(k, min_chars)}
                keys.extend(own)
                counts.append(len(own))
            row = np.repeat(np.arange(len(counts)), counts)
            if sieve is not None:
                hit = np.flatnonzero(sieve.contains(keys))
                keys, row = [keys[i] for i in hit], row[hit]
            if keys:
                yield pa.RecordBatch.from_arrays([pa.array(keys, pa.binary()), ids.take(pa.array(row))], ["key", "doc_id"])

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(run, "key binary, doc_id long")


def reference_table(posted: DataFrame) -> DataFrame:
    """(key, n_docs, keeper): exact counts and the largest doc_id of each key; combined before the shuffle."""
    return posted.groupBy("key").agg(F.count("*").alias("n_docs"), F.max("doc_id").alias("keeper"))


def small_filters(refs: DataFrame, shards: int = SHARDS) -> dict[int, bytes] | None:
    """The filters over the keys of refs, or None where they would be larger than FILTER_BYTES."""
    if refs.count() * 2 / 0.4 > FILTER_BYTES:
        return None
    return {r.shard: bytes(r["filter"]) for r in filter_blobs(refs.select("key"), shards).collect()}


def decided(docs: DataFrame, refs: DataFrame, sieve: dict[int, bytes] | None, min_chars: int) -> DataFrame:
    """(doc_id, keys): the keys whose lines each document loses; documents that lose none have no row."""
    asked = postings(docs, min_chars, sieve)
    hot = refs.orderBy(F.desc("n_docs"), "key").limit(HOT).select("key", F.lit(True).alias("hot"), F.col("keeper").alias("theirs"))
    met = asked.join(F.broadcast(hot), "key", "left")  # at most HOT rows
    # A key that is in many documents is settled already: a key of its document's own spreads it over the join's tasks.
    at = F.when(F.col("hot"), F.unhex(F.md5(F.coalesce(F.col("doc_id").cast("string"), F.lit(""))))).otherwise(F.col("key"))
    rest = refs.select(F.col("key").alias("own"), "keeper")
    met = met.withColumn("at", at).join(rest, F.col("at") == F.col("own"), "left").where("hot or own is not null")
    lost = met.where(~F.col("doc_id").eqNullSafe(F.when(F.col("hot"), F.col("theirs")).otherwise(F.col("keeper"))))
    return lost.groupBy("doc_id").agg(F.collect_set("key").alias("keys"))


def apply_decisions(docs: DataFrame, lost: DataFrame, min_chars: int = 20) -> tuple[DataFrame, str, str, str]:
    """docs with three more columns, and their names: the text without the lost lines, its lines before, those dropped."""
    id_, keys_, *more = fresh(docs, "id", "keys", "kept", "n_lines", "n_dropped")
    lost = lost.withColumnsRenamed({"doc_id": id_, "keys": keys_})
    both = docs.join(lost, docs.doc_id.cast("long").eqNullSafe(lost[id_]), "left").drop(id_)
    names = docs.columns
    schema = T.StructType([*docs.schema.fields, *(T.StructField(c, t) for c, t in zip(more, (T.StringType(), T.LongType(), T.LongType()), strict=True))])

    def run(batches):
        let_go()
        for b in sliced(batches):
            kept, n, dropped = [], [], []
            for text, keys in zip(texts(b), b.column(keys_).to_pylist(), strict=True):
                lines = text.split(b"\n")
                n.append(len(lines))
                if keys:
                    gone = set(keys)
                    lines = [x for x in lines if not (long_enough(k := line_key(x), min_chars) and digest(k) in gone)]
                    text = b"\n".join(lines)
                kept.append(text)
                dropped.append(n[-1] - len(lines))
            out = [pa.array(kept, pa.binary()).cast(pa.string()), pa.array(n, pa.int64()), pa.array(dropped, pa.int64())]
            yield pa.RecordBatch.from_arrays([*(b.column(c) for c in names), *out], [*names, *more])

    return both.mapInArrow(run, schema), *more


def without_lines(docs: DataFrame, lost: DataFrame, min_chars: int = 20) -> DataFrame:
    out, kept, _, _ = apply_decisions(docs, lost, min_chars)
    return out.select(*(F.col(kept).alias("text") if c == "text" else F.col(c) for c in docs.columns))


def dedup_lines(docs: DataFrame, min_chars: int = 20, min_docs: int = 3) -> DataFrame:
    """docs with the repeated lines taken out of their texts."""
    return filled(docs, min_chars, min_docs).clean(docs)


def filled(docs: DataFrame, min_chars: int = 20, min_docs: int = 3) -> LineStore:
    """A scratch store that holds docs."""
    store = LineStore(docs.sparkSession, shared_dir(docs.sparkSession), min_chars, min_docs)
    store.insert(docs)
    return store


class LineStore:
    """Postings, reference counts and filters under a folder, a table of each for every change (b=0, 1, ...).

    A change is made when its row in state is written, last; what a change that failed has left is written over. A
    reference row is the state of its key since its change, a filter that of its shard; gone holds deleted documents.
    """

    SCHEMAS = {
        "postings": "key binary, doc_id long", "gone": "doc_id long", "refs": "key binary, n_docs long, keeper long",
        "filters": "shard int, filter binary", "state": "change int, base int, shards int, deletes int",
    }

    def __init__(self, spark: SparkSession, path: str, min_chars: int = 20, min_docs: int = 3, shards: int = SHARDS) -> None:
        """A store at path: the one that is there, or a new one."""
        self.spark, self.path, self.min_chars, self.min_docs = spark, path.rstrip("/"), min_chars, min_docs
        at = spark._jvm.org.apache.hadoop.fs.Path(f"{self.path}/state")
        if at.getFileSystem(spark._jsc.hadoopConfiguration()).exists(at):
            row = self._files("state").orderBy(F.desc("change")).first()
            self.change, self.base, self.shards, self.deletes = row.change, row.base, row.shards, row.deletes
        else:
            self.change, self.base, self.shards, self.deletes = -1, 0, shards, 0
            self._commit()

    def _files(self, name: str) -> DataFrame:
        return self.spark.read.schema(f"{self.SCHEMAS[name]}, b int").parquet(f"{self.path}/{name}")

    def _table(self, name: str) -> DataFrame:
        """The rows of the changes since the last compaction, b is the change."""
        return self._files(name).where(F.col("b").between(self.base, self.change))

    def _put(self, name: str, rows: DataFrame) -> DataFrame:
        """Write a table of the change that is being made."""
        path = f"{self.path}/{name}/b={self.change + 1}"
        rows.write.mode("overwrite").parquet(path)
        return self.spark.read.schema(self.SCHEMAS[name]).parquet(path)

    def _commit(self, base: int | None = None, shards: int | None = None, **tables: DataFrame) -> None:
        for name in ("postings", "gone", "refs", "filters"):
            if name not in tables:
                self._put(name, self.spark.createDataFrame([], self.SCHEMAS[name]))
        now = (self.change + 1, self.base if base is None else base, shards or self.shards, self.deletes)
        self._put("state", self.spark.createDataFrame([now], self.SCHEMAS["state"]))
        self.change, self.base, self.shards, _ = now

    def refs(self) -> DataFrame:
        """(key, n_docs, keeper): the latest state of each key that a document has."""
        rows = self._table("refs")
        if self.base < self.change:
            rows = rows.groupBy("key").agg(F.max_by(F.struct("n_docs", "keeper"), "b").alias("x")).select("key", "x.n_docs", "x.keeper")
        return rows.where("n_docs > 0").select("key", "n_docs", "keeper")

    def filters(self) -> DataFrame:
        return self._table("filters").groupBy("shard").agg(F.max_by("filter", "b").alias("filter"))

    def postings(self) -> DataFrame:
        """(key, doc_id) of the documents that are in."""
        rows = self._table("postings")
        if self.deletes:
            out = self._table("gone").groupBy("doc_id").agg(F.max("b").alias("until"))
            rows = rows.join(out, "doc_id", "left").where("until is null or until < b")
        return rows.select("key", "doc_id")

    def _through(self, keys: DataFrame, do, schema: str) -> DataFrame:
        """do(keys of a shard, its filter or None) for each shard of the keys: filters stay where they are."""

        def run(left: pa.Table, right: pa.Table) -> pa.Table:
            got = left.column("key").to_pylist()
            return do(left.column("shard")[0].as_py(), got, CuckooFilter.load(right.column("filter")[0].as_py()) if right.num_rows else None) if got else None

        empty = schema_of(schema).empty_table()
        safe = lambda left, right: out if (out := run(left, right)) is not None else empty
        return keys.select("key", shard_of(self.shards)).groupBy("shard").cogroup(self.filters().groupBy("shard")).applyInArrow(safe, schema)

    def _known(self, keys: DataFrame) -> DataFrame:
        """Those of the keys that the filters know, and perhaps a few others."""

        def do(shard, got, sieve):
            hit = sieve.contains(CuckooFilter.items(got)) if sieve else np.zeros(len(got), bool)
            return pa.table({"key": pa.array(got, pa.binary()).filter(pa.array(hit))})

        return self._through(keys, do, "key binary")

    def _added(self, keys: DataFrame) -> DataFrame:
        """(shard, filter) of the shards of new keys, with them; filter is null where it had no room."""

        def do(shard, got, sieve):
            if sieve is None:
                sieve = CuckooFilter.of(got)
            elif not sieve.insert(CuckooFilter.items(got)):
                sieve = None
            return pa.table({"shard": pa.array([shard], pa.int32()), "filter": pa.array([sieve.dump() if sieve else None], pa.binary())})

        return self._through(keys, do, "shard int, filter binary")

    def _removed(self, keys: DataFrame) -> DataFrame:
        """(shard, filter) of the shards of keys that no document has any more, without them."""

        def do(shard, got, sieve):
            sieve.delete(CuckooFilter.items(got))
            return pa.table({"shard": pa.array([shard], pa.int32()), "filter": pa.array([sieve.dump()], pa.binary())})

        return self._through(keys, do, "shard int, filter binary")

    def insert(self, docs: DataFrame) -> int:
        """Take documents in; the number of keys that were looked up in the exact table."""
        new = self._put("postings", postings(docs, self.min_chars))
        if self.change == self.base == 0:  # an empty store: all is new, and the change is a compaction too
            refs = self._put("refs", reference_table(new))
            shards = self._room(refs.count())
            self._commit(1, shards, postings=new, refs=refs, filters=self._put("filters", filter_blobs(refs.select("key"), shards)))
            return 0
        counts = written(reference_table(new), "counts")
        known = written(self._known(counts.select("key")), "known")
        touched = written(self.refs().join(known, "key", "left_semi"), "touched")
        refs = self._put("refs", counts.unionByName(touched).groupBy("key").agg(F.sum("n_docs").alias("n_docs"), F.max("keeper").alias("keeper")))
        added = written(self._added(counts.select("key").join(touched.select("key"), "key", "left_anti")), "added")
        full = added.where("filter is null").select("shard")
        whole = self.refs().select("key").unionByName(refs.select("key")).distinct()
        again = filter_blobs(whole.withColumn("s", shard_of(self.shards)).join(F.broadcast(full.withColumnRenamed("shard", "s")), "s", "left_semi").select("key"), self.shards)  # a row for each shard
        self._commit(postings=new, refs=refs, filters=self._put("filters", added.where("filter is not null").unionByName(again)))
        looked = known.count()
        if self.change - self.base >= COMPACT or self.shards < self._room(self.refs().count()):
            self.compact()
        return looked

    def delete(self, ids: DataFrame) -> None:
        """Take documents out by doc_id: counts fall, keepers move to the next largest id, keys without postings go."""
        gone = self._put("gone", ids.select(F.col("doc_id").cast("long")).where("doc_id is not null").distinct())
        posted = self.postings()
        touched = written(posted.join(gone, "doc_id", "left_semi").select("key").distinct(), "touched")
        left = reference_table(posted.join(gone, "doc_id", "left_anti").join(touched, "key", "left_semi"))
        refs = self._put("refs", touched.join(left, "key", "left").select("key", F.coalesce("n_docs", F.lit(0)).cast("long").alias("n_docs"), "keeper"))
        filters = self._put("filters", self._removed(refs.where("n_docs = 0").select("key")))
        self.deletes += 1
        self._commit(gone=gone, refs=refs, filters=filters)
        if self.change - self.base >= COMPACT:
            self.compact()

    def _room(self, keys: int) -> int:
        """Shards for so many keys."""
        shards = self.shards
        while keys > shards * SHARD_KEYS:
            shards *= 2
        return shards

    def compact(self) -> None:
        """Write the live rows of all tables as one change, with as many shards as the keys need."""
        refs, posted = self._put("refs", self.refs()), self._put("postings", self.postings())
        shards = self._room(refs.count())
        filters = self._put("filters", self.filters() if shards == self.shards else filter_blobs(refs.select("key"), shards))
        self.deletes = 0
        self._commit(self.change + 1, shards, postings=posted, refs=refs, filters=filters)

    def _lost(self, docs: DataFrame) -> DataFrame:
        refs = written(self.refs().where(F.col("n_docs") >= self.min_docs), "repeated")
        return decided(docs, refs, small_filters(refs), self.min_chars)

    def clean(self, docs: DataFrame) -> DataFrame:
        """docs without the lines that the store's present counts drop."""
        return without_lines(docs, self._lost(docs), self.min_chars)

    def explained(self, docs: DataFrame) -> tuple[DataFrame, str, str, str]:
        """docs with the cleaned text, its lines before and those dropped in further columns, and their names."""
        return apply_decisions(docs, self._lost(docs), self.min_chars)


def schema_of(text: str) -> pa.Schema:
    kinds = {"binary": pa.binary(), "int": pa.int32()}
    return pa.schema([(n, kinds[k]) for n, k in (f.split() for f in text.split(", "))])


def digested(out: DataFrame, kept: str, n: str, dropped: str) -> DataFrame:
    return out.select("doc_id", F.col(n).alias("n_lines"), F.col(dropped).alias("n_dropped"), F.sha2(F.col(kept).cast("binary"), 256).alias("kept_sha256"))


def op9_line_dedup(spark, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir).select("doc_id", "text")
    return digested(*filled(docs).explained(docs))


def line_store_reversal(spark, sf_dir: str) -> DataFrame:
    """Two thirds of the documents go in, then the others, then every third goes out again: what is left is cleaned."""
    docs = documents(spark, sf_dir).select("doc_id", "text")
    store = filled(docs.where("doc_id % 3 <> 1"))
    store.insert(docs.where("doc_id % 3 = 1"))
    store.delete(docs.where("doc_id % 3 = 0").select("doc_id"))
    return digested(*store.explained(docs.where("doc_id % 3 <> 0")))


ORACLE = r"""
with d as (select row_number() over () as r, doc_id, string_split(coalesce(text, ''), chr(10)) as ls from documents),
l as (select r, doc_id, generate_subscripts(ls, 1) as i, unnest(ls) as line from d),
k as (select r, doc_id, i, line,
        translate(regexp_replace(line, '^[\x20\x09-\x0D]+|[\x20\x09-\x0D]+$', '', 'g'),
                  'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') as key from l),
c as (select key, count(distinct r) as n, max(doc_id) as keeper from k where length(key) >= 20 group by key),
m as (select k.*, coalesce(c.n >= 3 and k.doc_id is distinct from c.keeper, false) as gone from k left join c using (key))
select doc_id, count(*)::bigint as n_lines, count_if(gone)::bigint as n_dropped,
       sha256(coalesce(string_agg(line, chr(10) order by i) filter (where not gone), '')) as kept_sha256
from m group by r, doc_id
"""

REVERSAL_ORACLE = ORACLE.replace("from documents)", "from documents where doc_id % 3 <> 0)")
