import random
import re
import zlib
from collections import Counter

import numpy as np
import pytest

from contmatch.llm import ledger, private, quality, tokenfiles

SCHEMA = "doc_id long, text string, base string, w string, c string, failed string"


def frame(spark, texts):
    return spark.createDataFrame([(i, t, "x", "y", "z", "f") for i, t in enumerate(texts)], SCHEMA)


def luhn(d):
    return sum(sum(divmod(2 * int(c), 10)) if i % 2 else int(c) for i, c in enumerate(reversed(d))) % 10 == 0


def brute_base(text):
    out = []
    rules = {
        "email": (r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", lambda m: True),
        "ip": (r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", lambda m: all(int(p) <= 255 for p in m.split("."))),
        "card": (r"[0-9]([\x20-]?[0-9])+", lambda m: 12 <= len(d := re.sub("[^0-9]", "", m)) <= 19 and luhn(d)),
        "phone": (r"\+[0-9][\x20().0-9-]+[0-9]", lambda m: 9 <= len(re.sub("[^0-9]", "", m)) <= 15),
    }
    for k, (name, (pattern, ok)) in enumerate(rules.items()):
        out += [(m.start(), k, m.end(), name) for m in re.finditer(pattern, text or "") if ok(m[0])]
    return sorted(out)


def odd_texts():
    rng = random.Random(9)
    pool = ["a@b.c", "%x@d.e", "..", "1.2.3.4", "300.1.1.1", "0001.02.3.255", "4111 1111 1111 1111", "4111-1111-1111-1112", "+1 (555) 234-5678", "+12", " ", " ", "é", "😀", "x", "\n", "@", ".", "5", "-", "79927398713", "378282246310005", "word", "token = \"0123456789abcdef0123456789abcdef\""]
    texts = ["".join(rng.choice(pool) for _ in range(rng.randint(0, 14))) for _ in range(600)]
    return [*texts, None, "", "1" * 50_000, "1 " * 60_000, "a." * 60_000 + "@", "a@b" + ".c" * 60_000, "+1" + "(" * 60_000, "x" * 100_000, "1." * 50_000]


def test_base_spans_equal_brute_force(spark):
    texts = odd_texts()
    got = private.private_spans(frame(spark, texts).repartition(6)).collect()
    assert len(got) == len(texts)
    for r in got:
        want = brute_base(texts[r.doc_id])
        assert [(x.s, x.k, x.e, x.name) for x in r.base] == want
        every = [(x.s, x.name, x.e) for x in r.spans]
        assert all((s, n, e) in every for s, _, e, n in want)
    assert private.private_spans(frame(spark, ["a"]).limit(0)).count() == 0


def test_added_spans(spark):
    clean = [f"It was version 2.0 of the text, page {i}, in 19{i:02d}, and nothing else happened." for i in range(40)]
    secret = [f'the token = "{i:040x}" is here' for i in range(7**15, 7**15 + 20)]
    account = [f"see {4000123412340000 + i} now" for i in range(40)]
    got = {r.doc_id: r.spans for r in private.private_spans(frame(spark, [*clean, *secret, *account, *["mail a.b@c.com or 10.1.2.3 or +1 (555) 234-5678"] * 30])).collect()}
    assert not any(got[i] for i in range(40))
    assert all([x.name for x in got[i]] == ["secret"] for i in range(40, 60))
    assert all([x.name for x in got[i]] in (["account"], ["card"]) for i in range(60, 100))


def test_reliabilities_are_found(spark):
    """Votes drawn from known rates."""
    rng = np.random.default_rng(3)
    truth = rng.random(20_000) < 0.4
    rates = [(0.9, 0.1), (0.8, 0.3), (0.95, 0.2), (0.7, 0.1), (0.85, 0.15), (0.6, 0.4)]
    said = np.stack([np.where(rng.random(20_000) < np.where(truth, a, b), "+", "-") for a, b in rates], 1)
    counts = Counter("".join(x) for x in said)
    df = spark.createDataFrame([(0, v, 0, float(n)) for v, n in counts.items()], "k int, votes string, long int, n double")
    _, got = private.classifier(df)
    for j, (a, b) in enumerate(rates):
        assert abs(got[j] - a) < 0.05 and abs(got[6 + j] - b) < 0.05
    assert abs(got[12] - 0.4) < 0.05


def brute_measures(text):
    words = re.findall(r"[^ \t-\r]+", text or "")
    windows = [tuple(words[i : i + 3]) for i in range(len(words) - 2)]
    n = Counter(windows)
    inside = {i + k for i, w in enumerate(windows) if n[w] > 1 for k in range(3)}
    lines = [x for x in (text or "").split("\n") if re.search(r"[^ \t-\r]", x)]
    return (len(words), sum(map(len, words)), sum((text or "").count(c) for c in "#*$%&|<>"), len(lines) - len(set(lines)), len(inside))


def test_measures_equal_brute_force(spark):
    rng = random.Random(8)
    texts = ["".join(rng.choice(["a ", "b ", "c\n", "| ", "é\t", "dd ", "\n", "$", "\xa0", "\x1f"]) for _ in range(rng.randint(0, 60))) for _ in range(400)]
    texts += [None, "", " ", "a", "a b", "a b c", "a a a a", "word " * 30_000, "A B C " * 40 + "\n" + "A B C " * 40]
    book = ledger.ledger(frame(spark, texts).repartition(4))
    got = {r.doc_id: r for r in book.collect()}
    for i, t in enumerate(texts):
        r = got[i]
        assert (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) == brute_measures(t)
        assert bool(r.failed & 3) == (r.n_words < 50 or 100 * r.n_repeat_words > 50 * r.n_words)
    for rule, row in {r.rule: r for r in ledger.ablation(book).collect()}.items():
        bit, held = ledger.mask(rule), ledger.mask(*ledger.POLICIES[2])
        assert row.failed == sum(bool(r.failed & bit) for r in got.values())
        assert row.alone == sum(r.failed & held == bit for r in got.values())
    assert ledger.ledger(frame(spark, ["a"]).limit(0)).count() == 0


@pytest.fixture(scope="module")
def coder():
    return tokenfiles.CutEncoder(tokenfiles.tokenizer_path("byte_bpe_50k.json"))


def test_cuts_keep_the_ids(coder):
    rng = random.Random(1)
    pool = ["\n\n", "  ", " ", "\n", "\t", "a", "the", "'s", ".", ",", "ª", "ɐ", "Words", "é", "日", "😀", "\x00", "<|endoftext|>", "12", "\x1c", "\x85", "'", "x" * 30, "\xa0", "\r\n", "　", "\x0b"]
    for _ in range(5000):
        text = "".join(rng.choice(pool) for _ in range(rng.randint(0, 9)))
        assert np.frombuffer(coder.encode(text), "<u4").tolist() == coder.tokens.encode(text, add_special_tokens=False).ids


@pytest.mark.parametrize("dictionary", [True, False])
def test_files_round_trip(spark, coder, tmp_path, dictionary):
    rows = [(9, "one two"), (3, None), (5, ""), (None, "no id"), (5, "more\ntext"), (1, "long " * 40_000), (5, ""), (7, "é 日本")]
    df = spark.createDataFrame([(d, t, "x", "y", "z", "f") for d, t in rows], SCHEMA).repartition(3)
    tokenfiles.write_tokens(df, str(tmp_path / "f"), tokenfiles.tokenizer_path("byte_bpe_50k.json"), dictionary=dictionary)
    got = sorted(tokenfiles.token_digests(spark, str(tmp_path / "f")).collect(), key=lambda r: r.start)
    want = sorted(rows, key=lambda r: (r[0] is not None, r[0] or 0))
    assert [r.doc_id for r in got] == [d for d, _ in want]
    total = 0
    for r in got:
        assert r.start == total
        total += r.n_tokens
    # The order of the rows in the files is that of their starts, for rows of one id too.
    files = sorted(tokenfiles.read_tokens(spark, str(tmp_path / "f")).collect(), key=lambda r: (r.part, r.at))
    assert [(r.doc_id, zlib.crc32(np.array(r.ids, "<u4").tobytes())) for r in files] == [(r.doc_id, r.ids_crc32) for r in got]
    physical = [r.doc_id for r in spark.read.parquet(str(tmp_path / "f")).collect()]
    assert sorted(map(str, physical)) == sorted(str(d) for d, _ in rows)
    crc = sorted((str(d), zlib.crc32(np.array([*coder.tokens.encode(t or "", add_special_tokens=False).ids, 0], "<u4").tobytes())) for d, t in rows)
    assert sorted((str(r.doc_id), r.ids_crc32) for r in got) == crc
    some = tokenfiles.read_tokens(spark, str(tmp_path / "f"), [7]).collect()
    assert [r.doc_id for r in some] == [7] and some[0].ids[-1] == 0
    import pyarrow.parquet as pq

    file = next(p for p in sorted((tmp_path / "f").glob("*.parquet")) if pq.ParquetFile(p).metadata.num_rows)
    column = pq.ParquetFile(file).metadata.row_group(0).column(4)
    assert column.has_offset_index and ("DICTIONARY" in str(column.encodings)) == dictionary and ("DELTA" in str(column.encodings)) != dictionary
    tokenfiles.write_tokens(df.limit(0), str(tmp_path / "e"), tokenfiles.tokenizer_path("byte_bpe_50k.json"))
    assert tokenfiles.token_digests(spark, str(tmp_path / "e")).count() == 0


def test_queries_take_repeated_and_null_ids(spark, tmp_path):
    rows = [(1, "ten tokens of text are in the first of these rows"), (1, "two"), (1, "two"), (None, "some words"), (None, None), (2, "")]
    spark.createDataFrame([(d, t, "en", "s", 1) for d, t in rows], "doc_id long, text string, lang string, source string, n_chars long").repartition(3).write.parquet(str(tmp_path / "documents.parquet"))
    spark.createDataFrame([(1, 1, 0), (1, 0, 0), (None, 1, 0), (7, 1, 0)], "doc_id long, quality int, toxic int").write.parquet(str(tmp_path / "labels.parquet"))
    got = sorted(tokenfiles.op7_token_files(spark, str(tmp_path)).collect(), key=lambda r: r.start)
    assert [r.doc_id for r in got] == [None, None, 1, 1, 1, 2] and got[0].start == 0
    assert all(a.start + a.n_tokens == b.start for a, b in zip(got, got[1:], strict=False))
    scores = quality.op10_quality_ftrl(spark, str(tmp_path)).collect()
    assert len(scores) == 6 and all(r.held_out is not None and 0 <= r.score <= 1 for r in scores)
    assert [r.held_out for r in scores if r.doc_id is None] == [False, False]


def quality_rows():
    rng = random.Random(4)
    rows, labels = [], []
    for i in range(600):
        good = rng.random() < 0.8
        words = [rng.choice("alpha beta gamma delta of the and to".split()) + ("" if good else "$$$") for _ in range(rng.randint(5, 80))]
        rows.append((i, " ".join(words), "x", "y", "z", "f"))
        labels.append((i, int(good)))
    return rows, labels


def test_quality_held_out(spark):
    rows, labels = quality_rows()
    rows += [(None, "alpha beta", "x", "y", "z", "f"), (1000, None, "x", "y", "z", "f"), (1001, "", "x", "y", "z", "f"), (1002, "of " * 50_000, "x", "y", "z", "f"), (3, rows[3][1], "x", "y", "z", "f")]
    docs, marks = spark.createDataFrame(rows, SCHEMA), spark.createDataFrame([*labels, (None, 1), (5, None)], "doc_id long, quality int")
    out, name = quality.scored(docs, quality.train(docs, marks))
    got = out.collect()
    assert len(got) == len(rows) and out.columns[:-1] == docs.columns
    known = dict(labels)
    held = [(known[r.doc_id], r[name]) for r in got if r.doc_id in known and zlib.crc32(str(r.doc_id).encode()) % 5 == 0]
    assert np.mean([(s >= 0.3) == y for y, s in held]) > 0.95
    assert all(0 <= r[name] <= 1 for r in got)
    assert quality.accepted(docs, marks).columns == docs.columns
    # Without labels nothing is learnt; an empty table stays empty.
    assert quality.train(docs, marks.limit(0)).any() == False  # noqa: E712
    assert quality.accepted(docs.limit(0), marks).count() == 0


def test_labels_of_held_out_rows_are_not_used(spark):
    rows, labels = quality_rows()
    docs = spark.createDataFrame(rows, SCHEMA)
    turned = [(d, 1 - y if zlib.crc32(str(d).encode()) % 5 == 0 else y) for d, y in labels]
    a, b = (quality.train(docs, spark.createDataFrame(x, "doc_id long, quality int")) for x in (labels, turned))
    assert (a == b).all()
