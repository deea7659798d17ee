import math
import random
import re
from collections import defaultdict
from fractions import Fraction

import pytest

from contmatch.llm import mixing, pieces

SCHEMA = "doc_id long, text string, source string, size string, position string"


@pytest.fixture(scope="module")
def library():
    import sentencepiece

    return sentencepiece.SentencePieceProcessor(model_file=pieces.tokenizer_path("piece_bpe_32k.model"))


def test_encoding_equals_the_library(library):
    import numpy as np

    model = pieces.piece_model(pieces.tokenizer_path("piece_bpe_32k.model"))
    rng = random.Random(2)
    pool = ["▁", "  ", " ", "\n", "\t", "a", "the", "ing", "é", "日", "😀", "\x00", "<s>", "<0x41>", "x" * 30, "er", "▁▁", "\xa0", "ab" * 9, "____"]
    for _ in range(1500):
        text = "".join(rng.choice(pool) for _ in range(rng.randint(0, 12)))
        want = library.encode(text, add_bos=True, add_eos=True)
        got = np.frombuffer(model.encode(text), "<u4")
        assert got.tolist() == want
        assert model.decode(got) == library.decode(want)


def test_backtracking_steps_back(library):
    """Cuts in which the longest piece leads nowhere."""
    model = pieces.piece_model(pieces.tokenizer_path("piece_bpe_32k.model"))
    rng = random.Random(5)
    letters = "aeinorst"
    back = 0
    for _ in range(3000):
        cut = "".join(rng.choice(letters) for _ in range(rng.randint(2, 25)))
        got = [model.strings[i] for i in model.backtrack(cut)]
        assert got == model.merged(cut)
        greedy, at = [], 0
        while at < len(cut):
            n = next(n for n in range(min(16, len(cut) - at), 0, -1) if cut[at : at + n] in model.ids)
            greedy.append(cut[at : at + n])
            at += n
        back += greedy != got
    assert back > 100


def test_encoded_rows(spark):
    rows = [(1, "Some text", "x", "y", "z"), (1, "Some text", "x", "y", "z"), (2, None, "x", "y", "z"), (3, "", "x", "y", "z"), (None, "a\nb", "x", "y", "z"), (4, "wordé " * 60_000, "x", "y", "z")]
    got = pieces.encoded(spark.createDataFrame(rows, SCHEMA), pieces.tokenizer_path("piece_bpe_32k.model")).collect()
    assert sorted(r.n_tokens for r in got)[:2] == [2, 2] and len(got) == 6
    assert pieces.encoded(spark.createDataFrame([], SCHEMA), pieces.tokenizer_path("piece_bpe_32k.model")).count() == 0


def reshared(sizes, weights=(5, 2, 1), repeats=3):
    """Targets by resharing the excess again and again."""
    order = sorted(sizes, key=lambda s: (s is None, s or ""))
    weight = {s: weights[i % 3] for i, s in enumerate(order)}
    done, left = {}, Fraction(sum(sizes.values()))
    while True:
        free = sum(weight[s] for s in order if s not in done)
        over = [s for s in order if s not in done and left * weight[s] / free > repeats * sizes[s]]
        if not over:
            return done | {s: left * weight[s] / free for s in order if s not in done}
        for s in over:
            done[s] = Fraction(repeats * sizes[s])
        left = sum(sizes.values()) - sum(done.values())


def test_targets_equal_resharing(spark):
    rng = random.Random(3)
    for turn in range(6):
        names = [None, "a", "b", "B", "é", "z", "\U0001f600", "￮"] if turn < 4 else [None, *(f"s{i}" for i in range(300))]
        sizes = {s: rng.choice([0, 1, 5, 100, 10_000]) for s in rng.sample(names, rng.randint(len(names) // 2, len(names)))}
        rows = mixing.targets(spark.createDataFrame(list(sizes.items()), "source string, size long")).collect()
        got, want = {r.source: r for r in rows}, reshared(sizes)
        assert len(rows) == len(sizes)
        assert all(abs(got[s].target - want[s]) < 1e-9 and got[s].words == math.floor(want[s]) for s in sizes)
        assert abs(sum(r.target for r in rows) - sum(sizes.values())) < 1e-6


def mix_rows():
    rng = random.Random(6)
    rows = [(i, " ".join(["w"] * rng.choice([0, 1, 40, 900])), rng.choice(["a", "a", "a", "b", "c", None]), "x", "y") for i in range(300)]
    return [*rows, (7, None, "a", "x", "y"), (None, "one two", "b", "x", "y"), (5, rows[5][1], rows[5][2], "x", "y")]


def test_mix(spark):
    rows = mix_rows()
    df = spark.createDataFrame(rows, SCHEMA)
    got = mixing.mix(df).collect()
    assert len(got) == len(rows)
    sizes = defaultdict(int)
    for _, t, s, *_ in rows:
        sizes[s] += len(re.findall(r"[^ \t-\r]+", t or ""))
    want, taken = reshared(sizes), defaultdict(int)
    for r in got:
        assert r.source_size == sizes[r.source] and abs(r.target - float(want[r.source])) < 1e-9
        assert 0 <= r.taken <= 3 * r["size"]
        taken[r.source] += r.taken
    assert all(taken[s] == math.floor(want[s]) for s in sizes)
    key = lambda r: (str(r.doc_id), r["size"], str(r.source), r.taken)
    for buckets in (1, 50):
        assert sorted(map(key, mixing.mix(df.repartition(7), buckets=buckets).collect())) == sorted(map(key, got))
    assert mixing.mix(df.limit(0)).count() == 0


def test_schedule_runs_by_position(spark):
    df = spark.createDataFrame([r for r in mix_rows() if r[0] is not None][:200], SCHEMA)
    out = mixing.schedule(df).collect()
    assert [r.position for r in out] == sorted(r.position for r in out)
    taken = {(r.doc_id, r.source): r.taken for r in mixing.mix(df).collect()}
    words = defaultdict(int)
    for r in out:
        words[r.doc_id, r.source] += r.words
    assert {k: v for k, v in words.items() if v} == {k: v for k, v in taken.items() if v}
    early = [r.position for r in out if r.source == "a"]
    assert sum(early) / len(early) < 0.5


def test_demand_is_inverted(spark):
    for tilt in (-1.0, -0.5, 0.0, 0.5, 1.0):
        t = spark.range(21).selectExpr("id / 20 as x", f"double({tilt}) as c").select("x", mixing.invert(mixing.F.col("x"), mixing.F.col("c")).alias("t"))
        for r in t.collect():
            assert abs((1 - tilt) * r.t + tilt * r.t**2 - r.x) < 1e-9


def test_mixed_repeats_rows(spark):
    df = spark.createDataFrame(mix_rows(), SCHEMA)
    out = mixing.mixed(df)
    assert out.columns == df.columns
    times = defaultdict(int)
    for r in out.collect():
        times[r.doc_id] += 1
    assert max(times.values()) <= 6
    assert mixing.mixed(df.limit(0)).count() == 0


def test_equal_ids_of_unlike_sizes_take_the_same_each_time(spark):
    rows = [(1, " ".join(["w"] * n), "a", "x", "y") for n in (3, 70, 11, 500, 2)] + [(2, "w " * 90, "a", "x", "y"), (3, "v " * 1000, "b", "x", "y")]
    key = lambda r: (r["doc_id"], r["size"], r["taken"])
    got = [sorted(map(key, mixing.mix(spark.createDataFrame(rows[i:] + rows[:i], SCHEMA).repartition(i + 1)).collect())) for i in range(4)]
    assert all(g == got[0] for g in got)
