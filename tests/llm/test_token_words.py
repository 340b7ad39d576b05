"""Words and what follows them are learnt apart: ids stay those of the library, and a word is asked for once."""

import random

import pytest

from rangedraw.llm import tokens
from rangedraw.llm.tokens import Encoder, vocabulary_path

FILES = ("byte_bpe_50k.json", "word_bpe_49k.json")
BITS = ["a", "Word", "éÀ", "ß", "œ", "Ÿ", "Σ", "İ", "1", "²", ",", ".", "$$$", "'", "'s", "_", "\n", "\n\n", "\t", " ", "  ", "̸", "=", "<", "|", "🙂", "中", "\xa0", "x.\nY", "<|endoftext|>"]


@pytest.mark.parametrize("name", FILES)
def test_ids_are_those_of_whole_texts(name, monkeypatch):
    pick = random.Random(5)
    texts = ["".join(pick.choice(BITS) for _ in range(pick.randrange(40))) for _ in range(1500)]
    texts += [" ".join("".join(pick.choice(BITS[:20]) for _ in range(pick.randrange(1, 5))) for _ in range(60)) for _ in range(300)]
    e = Encoder(vocabulary_path(name))
    assert e.encode == e.by_pieces and e.by_pieces(texts) == e.by_library(texts)
    monkeypatch.setattr(tokens, "PIECES_KEPT", 40)  # the memory turns over again and again
    for lo in range(0, len(texts), 50):
        assert e.by_pieces(texts[lo : lo + 50]) == e.by_library(texts[lo : lo + 50])
    assert len(e.known[0]) < 5000


@pytest.mark.parametrize("name", FILES)
def test_a_word_is_asked_for_once(name, monkeypatch):
    e, asked = Encoder(vocabulary_path(name)), []
    whole = e.by_library
    monkeypatch.setattr(e, "by_library", lambda texts: asked.extend(list(texts)) or whole(texts))
    words = ["qzxv", "brénk", "wlopq"]
    e.by_pieces(["go " + " ".join(w + s for w in words for s in ("", ",", ".", "!!", ");"))])
    assert all(sum(str(t).count(w) for t in asked) == 1 for w in words)
    asked.clear()
    monkeypatch.setattr(tokens, "PIECES_KEPT", 12)  # a full half gives way, what it held is still known
    e.by_pieces(["go " + " ".join(w + "?," for w in words)])
    assert not any(w in str(t) for t in asked for w in words)
