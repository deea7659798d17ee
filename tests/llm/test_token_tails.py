import numpy as np

from contmatch.llm import tokenfiles


def test_words_with_tails_are_merged_once(monkeypatch):
    """A word and the signs after it are found apart, and are what the library gives."""
    coder = tokenfiles.CutEncoder(tokenfiles.tokenizer_path("byte_bpe_50k.json"))
    asked, whole = [], coder.whole
    monkeypatch.setattr(coder, "whole", lambda text: asked.append(text) or whole(text))
    words = [f"{a}{b}{c}" for a in ("tree", "é", "Na") for b in "abcdefg" for c in "hijklm"]
    for tail in ("%%%", "!!", ".", ").", '"?'):
        text = " ".join(w + tail for w in words)
        assert np.frombuffer(coder.encode(text), "<u4").tolist() == coder.tokens.encode(text, add_special_tokens=False).ids
    assert len(asked) <= 5
    for text in ("a' b'. c's. 中。。 x%% y\n. <|endoftext|> z_1_", "ª.. ǅ!! ͅ?"):
        assert np.frombuffer(coder.encode(text), "<u4").tolist() == coder.tokens.encode(text, add_special_tokens=False).ids
