import itertools
import random

import numpy as np
import pytest
from xxhash import xxh64_intdigest

from contmatch.llm import linededup, simhash

SCHEMA = "doc_id long, text string, __fp string, key int"


def brute_fp(text):
    lower = "".join(c.lower() if "A" <= c <= "Z" else c for c in text or "")
    import re

    words = re.findall(r"[^ \t-\r]+", lower)
    if not words:
        return 0
    shingles = [" ".join(words[i : i + 3]) for i in range(max(1, len(words) - 2))]
    hs = [xxh64_intdigest(s.encode(), 42) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hs) > len(hs))


def brute_components(rows):
    fps = [brute_fp(t) for _, t in rows]
    up = list(range(len(rows)))

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    for i, j in itertools.combinations(range(len(rows)), 2):
        if (fps[i] ^ fps[j]).bit_count() <= 2:
            up[root(i)] = root(j)
    least = {}
    for i, (d, _) in enumerate(rows):
        if d is not None:
            least[root(i)] = min(least.get(root(i), d), d)
    return sorted((str(d), f"{fps[i]:016x}", str(least.get(root(i)))) for i, (d, _) in enumerate(rows))


def some_rows():
    rng = random.Random(4)
    rows = []
    for i in range(60):
        words = [rng.choice("one two Three fOUR é ññ six".split()) for _ in range(rng.choice([0, 1, 2, 3, 30, 200]))]
        rows.append((i, " ".join(words)))
        if i % 3 == 0 and len(words) > 20:
            words[5] = "other"
            rows.append((100 + i, "\t".join(words)))
    return [*rows, (7, None), (None, "x"), (None, "x"), (500, rows[6][1]), (6, rows[6][1]), (800, "word " * 50_000)]


def test_components_equal_brute_force(spark):
    rows = some_rows()
    df = spark.createDataFrame([(d, t, "x", 1) for d, t in rows], SCHEMA).repartition(5)
    got = simhash.classes(df).collect()
    assert sorted((str(r.doc_id), f"{r.fp & (2**64 - 1):016x}", str(r.component_id)) for r in got) == brute_components(rows)
    assert simhash.classes(df.limit(0)).count() == 0


@pytest.mark.parametrize("k", [1, 2, 4])
def test_trie_finds_every_close_pair(k):
    rng = np.random.default_rng(k)
    base = rng.integers(0, 2**63, 40, dtype=np.uint64)
    keys = [base]
    for _ in range(4):
        flip = np.uint64(1) << rng.integers(0, 52, 40).astype(np.uint64)
        keys.append(keys[-1] ^ flip)
    keys = np.unique(np.concatenate(keys))
    i, j = simhash.trie_pairs(keys, 12, k)
    want = {(a, b) for a, b in itertools.combinations(range(len(keys)), 2) if (int(keys[a]) ^ int(keys[b])).bit_count() <= k and keys[a] >> np.uint64(52) == keys[b] >> np.uint64(52)}
    assert {tuple(sorted(p)) for p in zip(i.tolist(), j.tolist())} == want
    assert len(i) == len(want)


def test_components_of_a_chain(spark):
    edges = spark.createDataFrame([(i + 1, i) for i in range(50)] + [(101, 100)], "a long, b long")
    got = {r.node: r.root for r in simhash.components(edges).collect()}
    assert got == {**{i: 0 for i in range(1, 51)}, 101: 100}


def test_near_dedup_keeps_one_of_a_group(spark):
    text = " ".join(f"w{i}" for i in range(300))
    df = spark.createDataFrame([(3, text, "a", 1), (5, text, "b", 2), (5, text, "b", 2), (9, "other words here now", "c", 1), (None, text, "d", 1), (None, "alone", "e", 1)], SCHEMA)
    kept = simhash.near_dedup(df)
    assert kept.columns == df.columns
    assert sorted((str(r.doc_id), r["__fp"]) for r in kept.collect()) == [("3", "a"), ("9", "c"), ("None", "e")]


def brute_lines(rows):
    def key(line):
        k = line.strip(" \t\n\r\x0b\x0c")
        return "".join(c.lower() if "A" <= c <= "Z" else c for c in k)

    has = {}
    for i, (d, t) in enumerate(rows):
        for k in {key(x) for x in (t or "").split("\n")}:
            if len(k) >= 20:
                has.setdefault(k, []).append(d)
    out = []
    for d, t in rows:
        kept = []
        for x in (t or "").split("\n"):
            docs = has.get(key(x), [])
            if len(docs) >= 3 and d != max((y for y in docs if y is not None), default=None):
                continue
            kept.append(x)
        out.append((str(d), "\n".join(kept)))
    return sorted(out)


LONG = "A line of more than twenty letters"


def line_rows():
    return [
        (1, f"{LONG}\nshort\n{LONG}"), (2, f"  {LONG.lower()}\t\nown words that nobody else has"), (3, LONG), (4, None), (5, ""),
        (6, "ééééééééééééééééééé\nx"), (7, "ééééééééééééééééééé"), (8, "ééééééééééééééééééé"), (9, "ÉÉééééééééééééééééééé"), (10, "\n".join(["y"] * 100_000)),
        (3, LONG), (None, f"{LONG}\nz"),
    ]


def test_lines_equal_brute_force(spark):
    rows = line_rows()
    df = spark.createDataFrame([(d, t, "x", 1) for d, t in rows], SCHEMA).repartition(4)
    out = linededup.dedup_lines(df)
    assert out.columns == df.columns
    assert sorted((str(r.doc_id), r.text) for r in out.collect()) == brute_lines(rows)
    assert linededup.dedup_lines(df.limit(0)).count() == 0


def test_lines_without_filters_are_the_same(spark, monkeypatch):
    monkeypatch.setattr(linededup, "FILTER_BYTES", -1)
    df = spark.createDataFrame([(d, t, "x", 1) for d, t in line_rows()], SCHEMA)
    assert sorted((str(r.doc_id), r.text) for r in linededup.dedup_lines(df).collect()) == brute_lines(line_rows())


def test_cuckoo_filter():
    keys = [linededup.digest(str(i).encode()) for i in range(20_000)]
    f = linededup.CuckooFilter.of(keys)
    items = linededup.CuckooFilter.items(keys)
    assert f.contains(items).all()
    others = linededup.CuckooFilter.items([linededup.digest(b"no%d" % i) for i in range(20_000)])
    assert f.contains(others).mean() < 0.01
    f.delete(items[:5000])
    assert f.contains(items[5000:]).all()
    assert f.contains(items[:5000]).mean() < 0.01
    again = linededup.CuckooFilter.load(f.dump())
    assert (again.contains(items) == f.contains(items)).all()


def test_store_is_reversible(spark, tmp_path):
    rows = [r for r in line_rows() if r[0] is not None and r[0] < 10][:9]
    df = spark.createDataFrame([(d, t, "x", 1) for d, t in rows], SCHEMA)
    store = linededup.LineStore(spark, str(tmp_path / "store"))
    store.insert(df.where("doc_id < 3"))
    first = sorted(map(tuple, store.refs().collect()))
    assert sorted((str(r.doc_id), r.text) for r in store.clean(df.where("doc_id < 3")).collect()) == brute_lines(rows[:2])
    looked = store.insert(df.where("doc_id >= 3"))
    assert looked >= 1
    assert sorted((str(r.doc_id), r.text) for r in store.clean(df).collect()) == brute_lines(rows)
    store.delete(df.where("doc_id >= 3").select("doc_id"))
    assert sorted(map(tuple, store.refs().collect())) == first
    assert sorted((str(r.doc_id), r.text) for r in store.clean(df.where("doc_id < 3")).collect()) == brute_lines(rows[:2])


def test_store_filters_follow_the_counts(spark, tmp_path, monkeypatch):
    """After each of many changes the filters know every key that is in, and the tables equal those made from nothing."""
    monkeypatch.setattr(linededup, "SHARD_KEYS", 4)
    monkeypatch.setattr(linededup, "COMPACT", 3)
    rng, rows = random.Random(2), {}
    store = linededup.LineStore(spark, str(tmp_path / "store"), shards=2)
    for turn in range(5):
        new = {i: "\n".join(f"a line with more than twenty letters {rng.randint(0, 30)}" for _ in range(4)) for i in range(10 * turn, 10 * turn + 6)}
        store.insert(spark.createDataFrame(list(new.items()), "doc_id long, text string"))
        rows |= new
        out = rng.sample(sorted(rows), 3)
        store.delete(spark.createDataFrame([(i,) for i in out], "doc_id long"))
        rows = {i: t for i, t in rows.items() if i not in out}
        store = linededup.LineStore(spark, str(tmp_path / "store"))
        df = spark.createDataFrame(list(rows.items()), "doc_id long, text string")
        whole = {bytes(r.key): (r.n_docs, r.keeper) for r in linededup.reference_table(linededup.postings(df)).collect()}
        assert {bytes(r.key): (r.n_docs, r.keeper) for r in store.refs().collect()} == whole
        sieve = linededup.ShardedFilter({r.shard: bytes(r["filter"]) for r in store.filters().collect()}, store.shards)
        assert sieve.contains(list(whole)).all()
        assert sum((f.table != 0).sum() for f in sieve.filters.values()) == len(whole)
        assert sorted((str(r.doc_id), r.text) for r in store.clean(df).collect()) == brute_lines(list(rows.items()))
    assert store.shards > 2 and store.base > 1
