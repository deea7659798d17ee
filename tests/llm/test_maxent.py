import math
import random
import re
import zlib
from collections import Counter

import numpy as np

from contmatch.llm import maxent

SCHEMA = "doc_id long, text string, score double, word string, c int"


def held(d):
    return d is not None and zlib.crc32(str(d).encode()) % 5 == 1


def tokens(text):
    lower = "".join(c.lower() if "A" <= c <= "Z" else c for c in text or "")
    return [*re.findall(r"[^ \t-\r]+", lower), None]


def brute(rows):
    c = Counter(t for d, text in rows if not held(d) for t in tokens(text))
    n, v = sum(c.values()), len(c)
    return sorted((str(d), held(d), len(tokens(t)), sum(c[x] > 0 for x in tokens(t)), n, round(sum(math.log10((c[x] + 0.5) / (n + 0.5 * (v + 1))) for x in tokens(t)), 6)) for d, t in rows)


def two_languages(n=400):
    rng = random.Random(2)
    rows = []
    for i in range(n):
        suffix = "tion" if i % 2 else "lich"
        words = [f"w{rng.randint(0, 80)}{suffix}" for _ in range(rng.randint(5, 60))]
        rows.append((i, " ".join(words)))
    return rows


def test_base_equals_brute_force_and_the_model_is_better(spark, monkeypatch):
    monkeypatch.setattr(maxent, "HEAD", 50)  # most words then meet their counts in the join
    rows = [*two_languages(), (7, None), (None, "W1Tion new"), (1000, ""), (3, "same\tid É"), (3, "same\tid É"), (1001, "w1tion " * 40_000), (1002, " ".join(["x" * 500] * 300 + ["x" * 499 + "y", "é" * 70])), (1003, "X" * 500)]
    df = spark.createDataFrame([(d, t, 0.0, "w", 1) for d, t in rows], SCHEMA).repartition(4)
    got = maxent.language_scores(df).collect()
    assert sorted((str(r.doc_id), r.held_out, r.n_tokens, r.n_known, r.train_tokens, round(r.base_score, 6)) for r in got) == brute(rows)
    out = [r for r in got if r.held_out]
    assert sum(r.score for r in out) > sum(r.base_score for r in out)
    assert all(math.isfinite(r.score) and r.score < 0 for r in got)


def test_probabilities_sum_to_one():
    words = maxent.Vocabulary([(b"w%d" % i, 50 - i) for i in range(40)], 10, 90_000, 9000, {b: (500, 50) for b in range(maxent.TAIL)})
    rng = np.random.default_rng(1)
    model = maxent.Model(words, rng.normal(0, 0.3, maxent.Model.SIZE).astype(np.float32))
    # The last token only is varied, so what stands before it does not change.
    total = sum(10 ** model.log10(np.array([3, 500, 7, x], np.uint32), np.array([0]))[3] for x in range(maxent.OUTCOMES))
    assert abs(total - 1) < 1e-4


def test_gradient_raises_likelihood():
    words = maxent.Vocabulary([(b"a", 50), (b"b", 50)], 10, 100, 2, {maxent.bucket(w) - maxent.OWN - 1: (50, 1) for w in (b"a", b"b")})
    model = maxent.Model(words, np.zeros(maxent.Model.SIZE, np.float32))
    o = np.array([0, 1] * 500 + [maxent.END], np.uint32)
    before = model.log10(o, np.array([0])).sum()
    seen = [np.zeros(1 << maxent.BITS, np.float32) for _ in range(2)]
    for _ in range(20):
        model.learn(o, np.array([0]), seen)
    assert model.log10(o, np.array([0])).sum() > before / 5


def test_empty_tables(spark):
    empty = spark.createDataFrame([], SCHEMA)
    assert maxent.language_scores(empty).count() == 0
    only = next(i for i in range(100) if held(i))
    (r,) = maxent.language_scores(spark.createDataFrame([(only, "a b", 0.0, "w", 1)], SCHEMA)).collect()
    assert (r.n_tokens, r.n_known, r.train_tokens) == (3, 0, 0) and math.isfinite(r.score)


def test_scores_equal_a_plain_sum_over_tokens(spark, monkeypatch):
    """With some weights given, each score is the sum of what the definition says, token by token."""
    weights = np.random.default_rng(5).normal(0, 0.2, maxent.Model.SIZE).astype(np.float32)
    monkeypatch.setattr(maxent, "trained", lambda *_: weights)
    monkeypatch.setattr(maxent, "HEAD", 900)
    rng = random.Random(9)
    rows = [(i, " ".join(f"t{int(rng.expovariate(0.004))}" for _ in range(rng.randint(0, 90)))) for i in range(300)] + [(301, "q" * 200 + " t1 " + "q" * 200), (302, None)]
    train = Counter(w for d, t in rows if not held(d) for w in tokens(t))
    ends = train.pop(None)
    order = [w for w, _ in sorted(train.items(), key=lambda x: (-x[1], maxent.short(x[0].encode())))]
    # The head ends at the last step of a log scale that fits in whole.
    step = {w: math.floor(math.log2(c) * 64) for w, c in train.items()}
    fits = [s for s in sorted(set(step.values())) if sum(x >= s for x in step.values()) <= maxent.HEAD]
    head = [w for w in order if fits and step[w] >= fits[0]]
    own, end = {w: i for i, w in enumerate(head[: maxent.OWN])}, maxent.END
    tail = lambda w: maxent.OWN + 1 + zlib.crc32(w.encode()[-3:]) % maxent.TAIL
    outcome = lambda w: end if w is None else own.get(w, tail(w))
    n, kinds = np.zeros(maxent.OUTCOMES), np.zeros(maxent.OUTCOMES)
    for w, c in train.items():
        n[outcome(w)] += c
        kinds[outcome(w)] += 1
    n[end] = ends
    prior = (n + 0.5).reshape(maxent.CLASSES, maxent.MEMBERS)
    by_class, by_member = weights[: (1 << maxent.BITS) * maxent.CLASSES].reshape(-1, maxent.CLASSES), weights[(1 << maxent.BITS) * maxent.CLASSES :].reshape(-1, maxent.MEMBERS)
    m32 = 2**32 - 1

    def log10(text):
        total, one, two = 0.0, end, end
        for w in tokens(text):
            o = outcome(w)
            c, m = divmod(o, maxent.MEMBERS)
            hashes = [one * 0x9E3779B1 & m32, (one * 0xC2B2AE3D + two + 7) * 0x85EBCA6B & m32, (two + 500_000) * 0x9E3779B1 & m32]
            inner = [(h ^ ((c + 1) * 0xC2B2AE35 & m32)) * 0x9E3779B1 & m32 for h in hashes]
            zc = np.log(prior.sum(1) / prior.sum()) + sum(by_class[h >> (32 - maxent.BITS)].astype(float) for h in hashes)
            zm = np.log(prior[c] / prior[c].sum()) + sum(by_member[h >> (32 - maxent.BITS)].astype(float) for h in inner)
            total += (zc[c] - np.log(np.exp(zc).sum()) + zm[m] - np.log(np.exp(zm).sum())) / math.log(10)
            if w is not None and w not in own:
                total += math.log10((train[w] + 0.5) / (n[o] + 0.5 * (kinds[o] + 1)))
            one, two = o, one
        return total

    df = spark.createDataFrame([(d, t, 0.0, "w", 1) for d, t in rows], SCHEMA).repartition(3)
    got = {r.doc_id: r.score for r in maxent.language_scores(df).collect()}
    assert len(order) > 1000 and maxent.OWN < len(head) < len(order)
    for d, t in rows:
        assert abs(got[d] - log10(t)) < 1e-3 * (1 + abs(got[d])), d
