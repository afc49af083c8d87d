"""Letter runs through the merge model alone give the library's ids."""

import random

import pytest

from patternscope.llm.queries import vocabulary
from patternscope.llm import tokens
from patternscope.llm.tokens import PieceEncoder


@pytest.mark.parametrize("kind, name", [("byte", "byte_bpe_50k.json"), ("word", "word_bpe_49k.json")])
def test_direct_runs_are_exact(kind, name):
    enc, rng = PieceEncoder(vocabulary(name), kind), random.Random(3)
    assert enc.direct and tokens._PARTS("größe") and tokens._PARTS("\rgröße,")
    for odd in ("中文", "İstanbul", "don't", "a1", "", " ", "ª"):
        assert not tokens._PARTS(odd)
    alphabet = "abcdefghijklmnopqrstuvwxyzABCÀÉÖßàéñöüÿ"
    words = ["".join(rng.choice(alphabet) for _ in range(rng.randint(1, 14))) for _ in range(4000)]
    texts = [" ".join(words[i : i + 40]) for i in range(0, 4000, 40)] + ["", " ", "ÀÉ  été\n ß", "don't naïve's İstanbul ſ ª µm ﬁ", "Ａ中文 word", "x" * 5000]
    assert [x.tolist() for x in enc.encode(texts)] == [e.ids for e in enc.lib.encode_batch_fast(texts, add_special_tokens=False)]


@pytest.mark.parametrize("kind, name", [("byte", "byte_bpe_50k.json"), ("word", "word_bpe_49k.json")])
def test_any_text_is_exact(kind, name, monkeypatch):
    monkeypatch.setattr(tokens, "PIECES_KEPT", 300)
    monkeypatch.setattr(tokens, "CHARS", 2000)
    enc, rng = PieceEncoder(vocabulary(name), kind), random.Random(11)
    parts = ["word", "Größe", "don't", "'s", "!!", "a.", "b,.", "$$$", "x_y", "<|endoftext|>", "<|", "|>", "12", "½", "é", "e\u0301", "中文", "\u00ad", "\u200b", "😀", "\r", "\n", "\n\n", "\t", " ", "  ", "\u00a0", "İ", "ß.", "A!!"]
    texts = ["".join(rng.choice(parts) + rng.choice(["", " ", " ", " ", "\n"]) for _ in range(rng.randint(0, 60))) for _ in range(600)]
    assert [x.tolist() for x in enc.encode(texts)] == [e.ids for e in enc.lib.encode_batch_fast(texts, add_special_tokens=False)]
    assert list(enc.encode([])) == []
