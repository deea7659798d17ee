import random

from contmatch.llm import likeness


def shingles(text):
    words = "".join(c.lower() if "A" <= c <= "Z" else c for c in text or "").split()
    return frozenset(zip(*(words[i:] for i in range(5)), strict=False)), " ".join(words)


def brute_kept(rows):
    """The smallest id of each component, by comparing all pairs."""
    sets, up = [shingles(t) for _, t in rows], list(range(len(rows)))

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    near = 0
    for i, (s, a) in enumerate(sets):
        for j, (t, b) in enumerate(sets[:i]):
            common = len(s & t)
            if a == b or (s and t and 5 * common >= 4 * (len(s) + len(t) - common)):
                up[root(i)] = root(j)
                near += a != b
    least = {}
    for i, (d, _) in enumerate(rows):
        least[root(i)] = min(d, least.get(root(i), d))
    return sorted(least.values()), near


def near_copies(n=60):
    """Texts, with copies in which some words in a row differ, around the threshold; one group has many."""
    rng, rows = random.Random(3), []
    for i in range(n):
        words = [f"w{rng.randint(0, 3000)}" for _ in range(120 if i == 8 else rng.choice([3, 5, 6, 40, 120, 300]))]
        if i % 4 == 0:
            words[1:1] = [f"common{x}" for x in range(12)]
        rows.append((i, " ".join(words)))
        for k in range(40 if i == 8 else 3 if i % 3 == 0 else 0):
            other = list(words)
            for _ in range(rng.choice([1, 1, 2, 3])):
                other[rng.randrange(len(other))] = f"x{rng.randint(0, 9)}"
            rows.append((1000 * (k + 1) + i, "  ".join(other).upper() if k == 1 else " ".join(other)))
    return [*rows, (50_000, ""), (50_001, None), (50_002, "a b"), (50_003, "A  b"), (50_004, "word " * 3000), (50_005, "word " * 30)]


def test_every_near_copy_is_found(spark):
    rows = near_copies()
    kept, near = brute_kept(rows)
    assert near > 100
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(5)
    assert sorted(r.doc_id for r in likeness.without_copies(df).collect()) == kept


def test_the_stage_removes_copies_that_differ_in_many_bits(spark):
    import corpus_pipeline

    words = [f"w{i}" for i in range(60)]
    rows = [(1, " ".join(words)), (2, " ".join([*words[:30], "other", *words[31:]])), (3, " ".join([*words[:30], "x", "y", "z", *words[33:]]))]
    assert brute_kept(rows)[0] == [1, 3]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    assert sorted(r.doc_id for r in corpus_pipeline.copies_stage(spark, df, "").collect()) == [1, 3]


def test_null_ids_and_empty_tables(spark):
    text = " ".join(f"w{i}" for i in range(300))
    df = spark.createDataFrame([(3, text), (5, text + " more"), (None, text + " end"), (None, "alone"), (None, "Alone")], "doc_id long, text string")
    assert sorted(str(r.doc_id) for r in likeness.without_copies(df).collect()) == ["3", "None"]
    assert likeness.without_copies(df.limit(0)).count() == 0


def test_pairs_of_the_trie_come_first_and_are_checked(spark, monkeypatch):
    import corpus_pipeline

    words = [f"w{i}" for i in range(2000)]
    near = [*words[:1000], "other", *words[1001:]]
    assert (likeness.simhash.fingerprint(" ".join(words).encode()) ^ likeness.simhash.fingerprint(" ".join(near).encode())).bit_count() <= 2
    rows = [(7, " ".join(near)), (4, " ".join(words)), (9, "a b c d e f"), (2, ""), (3, "one two")]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    seen, links = [], likeness.simhash.links
    monkeypatch.setattr(likeness.simhash, "links", lambda distinct, k=2: seen.append(distinct.count()) or links(distinct, k))
    assert sorted(r.doc_id for r in corpus_pipeline.copies_stage(spark, df, "").collect()) == [2, 3, 4, 9]
    assert seen == [5]
    found = likeness.by_trie(likeness._keys(df)).collect()
    keys = {likeness.key(t.lower().encode().split()) for _, t in rows[:2]}
    assert [{r.a, r.b} for r in found] == [keys]
