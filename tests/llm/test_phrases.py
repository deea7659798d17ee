import hashlib
import random

import numpy as np

from contmatch.llm import phrases

SCHEMA = "doc_id long, text string, fingerprint string, part int, head string"


def some_texts():
    rng = random.Random(7)
    word = lambda: "".join(rng.choice("abcdefghé日") for _ in range(rng.randint(1, 8)))
    return [" ".join(word() for _ in range(rng.choice([0, 1, 2, 30, 400]))) for _ in range(80)]


def test_batches_do_not_matter():
    texts = [*some_texts(), "", "a", "aa", "ab", "aaaa" * 1000, "ab" * 5000]
    together = phrases.signatures(texts)
    alone = np.concatenate([phrases.signatures([t]) for t in texts])
    assert (together == alone).all()


def names_of(text, depth):
    names, owner = phrases.mixed(np.frombuffer(text.encode("utf-32-le"), "<u4").astype(np.uint64) + phrases._K1), np.zeros(len(text), int)
    for d in range(1, depth + 1):
        names, owner = phrases.level(names, owner, d)
    return set(names.tolist())


def test_equal_substrings_share_phrases_at_any_offset():
    rng = random.Random(1)
    core = "".join(rng.choice("abcdefgh ") for _ in range(5000))
    for left in ("", "x", "some other text ", "yz" * 77):
        for depth in (1, 2, 3, 4):
            a, b = names_of(core, depth), names_of(left + core + "tail", depth)
            assert len(a & b) >= 0.9 * len(a) - 8


def test_labels_differ_and_phrases_shrink():
    rng = np.random.default_rng(1)
    x = rng.integers(0, 4, 3000).astype(np.uint64)
    x = x[np.concatenate([[True], x[1:] != x[:-1]])]
    first = np.zeros(len(x), bool)
    first[0] = True
    label = phrases.tossed(x, first).astype(np.uint8)
    for _ in range(3):
        label = phrases.tossed(label, first)
    assert label.max() < 6 and (label[1:] != label[:-1]).all()
    names, owner = phrases.level(x, np.zeros(len(x), int), 1)
    assert len(x) / 8 < len(names) <= len(x) / 2 + 1


def test_rows_equal_brute_force(spark):
    rows = [(i, t) for i, t in enumerate(some_texts())] + [(3, "twice"), (3, None), (None, "no id"), (90, "long " * 30_000), (91, "")]
    df = spark.createDataFrame([(d, t, "x", 1, "h") for d, t in rows], SCHEMA).repartition(5)
    got = phrases.neighbours(df).collect()
    order = sorted(rows, key=lambda r: (r[0] is None, -(r[0] or 0), r[1] is not None, r[1] or ""))
    want = []
    for (d, t), (_, o) in zip(order, order[1:] + order[:1], strict=True):
        t, o = t or "", o or ""
        k = len(t) // 3
        e = t[: len(t) - k] + o[:k]
        a, b, c = phrases.signatures([t]), phrases.signatures([e]), phrases.signatures([o])
        want.append((str(d), len(t), hashlib.sha256(e.encode()).hexdigest(), a.tobytes().hex(), b.tobytes().hex(), float(phrases.likeness(a, b)[0]), float(phrases.likeness(a, c)[0])))
    assert sorted((str(r.doc_id), *r[1:]) for r in got) == sorted(want)
    assert sorted(r.fingerprint for r in phrases.fingerprints(df).collect()) == sorted(w[3] for w in want)
    long = [r for r in got if r.n_chars > 300]
    assert np.mean([r.near_edited for r in long]) > 0.4 > 0.3 > np.mean([r.near_next for r in long])


def test_small_tables(spark):
    assert phrases.neighbours(spark.createDataFrame([], SCHEMA)).count() == 0
    (only,) = phrases.neighbours(spark.createDataFrame([(1, "abcdef", "x", 1, "h")], SCHEMA)).collect()
    assert only.near_next == 1.0 and only.edited_sha256 == hashlib.sha256(b"abcdab").hexdigest()
