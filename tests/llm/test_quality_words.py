from contmatch.llm import quality


def test_long_words_count_whole():
    features = quality.Features()
    same = "é漢字".encode() * 60
    a, b = same + b"one", same + b"two"
    assert len(same) > 256
    assert set(features.of(a)[0]) != set(features.of(b)[0])  # the word
    assert set(features.of(same + b"x")[0]) & set(features.of(same + b"y")[0])  # the shape is one
    assert quality.shape(b"a1" * 6 + b"B") != quality.shape(b"a1" * 6 + b"-")
    assert all(len(w) <= quality.KEPT_BYTES for w in features.kept)
    assert features.of(b"w" * 300)[0].tolist() == quality.Features().of(b"w" * 300)[0].tolist()
