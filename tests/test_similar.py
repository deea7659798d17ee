"""Exact nearest vectors and near copies against comparisons of all pairs."""

import random

import numpy as np

from contmatch.operators import similar


def test_nearest_vectors(spark, monkeypatch):
    monkeypatch.setattr(similar, "PART", 7)
    rng = random.Random(5)
    rows = [(i, [rng.choice((-0.5, 0.25, 0.75)) for _ in range(4)]) for i in range(60)] + [(100, None), (None, [1.0] * 4), (101, [1.0, None, 0.0, 0.0])]
    got = similar.nearest(spark.createDataFrame(rows, "vec_id long, embedding array<float>"), k=3).collect()
    clean = rows[:60]
    want = []
    for i, x in clean:
        best = sorted((-sum(a * b for a, b in zip(x, y)), j) for j, y in clean if j != i)[:3]
        want += [(i, j, -s * similar.SCALE**2) for s, j in best]
    assert sorted((r.a, r.b, r.score) for r in got) == sorted(want)


def test_rows_are_dealt_once_a_task_and_not_once_a_cell(spark, monkeypatch):
    monkeypatch.setattr(similar, "QUERIES", 100, raising=False)
    monkeypatch.setattr(similar, "PART", 64)
    stored, keep = [], similar.written
    monkeypatch.setattr(similar, "written", lambda df, tag: stored.append(keep(df, tag)) or stored[-1])
    rng = np.random.default_rng(7)
    x = rng.normal(size=(400, 16))
    x[300:] = x[:100] * 0.5
    x = np.floor((x / np.linalg.norm(x, axis=1)[:, None]).astype(np.float32).astype(np.float64) * similar.SCALE + 0.5)
    rows = [(3 * i, (v / similar.SCALE).tolist()) for i, v in enumerate(x)]
    got = sorted((r.a, r.b, r.score) for r in similar.nearest(spark.createDataFrame(rows, "vec_id long, embedding array<double>")).collect())
    scores = x @ x.T
    np.fill_diagonal(scores, -np.inf)
    assert got == sorted((3 * i, 3 * int(j), scores[i, j]) for i in range(400) for j in np.lexsort((np.arange(400), -scores[i]))[:6])
    assert all(df.count() <= 400 for df in stored)


def test_nearest_of_few_rows(spark):
    schema = "vec_id long, embedding array<float>"
    assert similar.nearest(spark.createDataFrame([], schema)).count() == 0
    assert similar.nearest(spark.createDataFrame([(1, [1.0, 0.0])], schema)).count() == 0
    two = similar.nearest_edges(spark.createDataFrame([(1, [1.0, 0.0]), (2, [0.0, 1.0])], schema))
    assert [tuple(r) for r in two.collect()] == [(1, 2, 0)]


def test_near_copies(spark):
    rng = random.Random(3)
    base = [[f"w{rng.randrange(40)}" for _ in range(30)] for _ in range(4)]
    texts = []
    for i in range(60):
        words = list(rng.choice(base))
        for _ in range(rng.choice((0, 0, 1, 3))):
            words[rng.randrange(30)] = f"x{rng.randrange(5)}"
        texts.append(" ".join(words))
    texts += [None, "", "", "one two", "one two", "a b c d e", "a  b c d\ne"]
    rows = [(i, t, 0) for i, t in enumerate(texts)]
    got = sorted(tuple(r) for r in similar.copy_edges(spark.createDataFrame(rows, "doc_id long, text string, n int")).collect())
    first, want, sets = {}, [], {}
    for i, t in enumerate(texts):
        if t is None:
            continue
        if t in first:
            want.append((first[t], i, 1))
            continue
        first[t] = i
        w = t.split()
        sets[i] = {tuple(w[j : j + 5]) for j in range(len(w) - 4)}
    for i, a in sets.items():
        want += [(i, j, 0) for j, b in sets.items() if i < j and a and b and 100 * len(a & b) >= 80 * len(a | b)]
    assert got == sorted(want) and any(r[2] == 0 for r in got)
