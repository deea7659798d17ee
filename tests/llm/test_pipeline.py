import hashlib
import math
import re
from collections import Counter, defaultdict

import pytest

from contmatch.llm import mixing, pieces, quality
from tests.llm.test_pieces_mixing import reshared
from tests.llm.test_likeness import brute_kept
from tests.llm.test_simhash_lines import brute_lines

SF = "/root/testdata/sf0.001"


def brute(rows, library):
    """Lines, copies, mix and pieces of accepted (doc_id, text, source) rows."""
    source = {d: s for d, _, s in rows}
    lines = [(int(d), t) for d, t in brute_lines([(d, t) for d, t, _ in rows])]
    kept = brute_kept(lines)[0]
    text = dict(lines)
    sizes, size = defaultdict(int), {}
    for d in kept:
        size[d] = len(re.findall(r"[^ \t-\r]+", text[d]))
        sizes[source[d]] += size[d]
    target, out = reshared(sizes), Counter()
    for s in sizes:
        words, start = math.floor(target[s]), 0
        rounds = words // sizes[s] if sizes[s] else 0
        for d in sorted((d for d in kept if source[d] == s), key=lambda d: hashlib.md5(str(d).encode()).hexdigest()):
            taken = rounds * size[d] + max(0, min(size[d], words - rounds * sizes[s] - start))
            start += size[d]
            if size[d]:
                out[d] = math.floor(taken / size[d] + 0.5)
    ids = {d: library.encode(text[d], add_bos=True, add_eos=True) for d in out}
    return Counter((d, len(i), hashlib.sha256(b"".join(x.to_bytes(4, "little") for x in i)).hexdigest(), hashlib.sha256(library.decode(i).encode()).hexdigest()) for d, i in ids.items() for _ in range(out[d]))


def test_pipeline_equals_brute_force(spark):
    pipeline = pytest.importorskip("corpus_pipeline")
    import sentencepiece

    docs = spark.read.parquet(f"{SF}/documents.parquet")
    accepted = quality.accepted(docs, quality.labels_of(spark, SF)).collect()
    assert len(accepted) > 100
    library = sentencepiece.SentencePieceProcessor(model_file=pieces.tokenizer_path("piece_bpe_32k.model"))
    got = pipeline.run(spark, SF).collect()
    assert Counter((r.doc_id, r.n_tokens, r.ids_sha256, r.decoded_sha256) for r in got) == brute([(r.doc_id, r.text, r.source) for r in accepted], library)


def test_stages_keep_the_columns_and_take_odd_rows(spark):
    pipeline = pytest.importorskip("corpus_pipeline")
    schema = "doc_id long, text string, lang string, source string, n_chars long, __kept string, size int"
    rows = [(1, None, None, None, None, None, None), (None, "a b", "en", "s", 3, "k", 1), (2, "", "en", "s", 0, "k", 1), (3, "word " * 20_000, "en", "t", 9, "k", 1), (4, "a b c d e", "en", None, 9, "k", 1), (4, "a b c d e", "en", None, 9, "k", 1)]
    for data in (rows, []):
        docs = spark.createDataFrame(data, schema)
        for name, stage in pipeline.STAGES:
            out = stage(spark, docs, SF)
            assert name == "pieces" or out.columns == docs.columns
            assert out.count() >= 0
            docs = spark.createDataFrame(out.collect(), out.schema) if name != "pieces" else out
    assert mixing.WEIGHTS == (5, 2, 1)
