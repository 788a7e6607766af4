"""The fast path to token ids equals the library."""
import random

import numpy as np
import pytest

from geotwin.llm import tokens

LETTERS = "abcXYZ éÉßÿ×÷ÀİKÅſΣσς''..,,!?-\"()*$#@0123½²ª日本é́ \t\n\r\x0b\x0c\x1c\x85\xa0　"
PARTS = ["'s", "'re", "'LL", "don't", " ", "\n", "word", "The", "end.", "e.g.", "x,y", "...", "--", "á", "É", "ǆ", "ά", "Ⅷ", "ﬁ", "<|endoftext|>", "<|x", "İstanbul", "42", "3.14", "“q”", "—"]


@pytest.mark.parametrize("pieces", [200, 600_000])
def test_random_texts(pieces, monkeypatch):
    """A small store of pieces turns over again and again."""
    monkeypatch.setattr(tokens, "CACHE_PIECES", pieces)
    e, rng = tokens.Encoder(tokens.tokenizer_path()), random.Random(1)
    for _ in range(300):
        texts = ["".join(rng.choice(PARTS) if rng.random() < 0.5 else rng.choice(LETTERS) for _ in range(rng.randint(0, 14))) for _ in range(20)]
        want = [x.ids for x in e.library.encode_batch(texts, add_special_tokens=False)]
        assert [np.frombuffer(x, np.uint32).tolist() for x in e.encode_many(texts)] == want


def test_other_tokenizers_go_to_the_library():
    from geotwin import _tokenizer_assets

    e = tokens.Encoder(_tokenizer_assets.path("byte_bpe_50k.json"))
    assert not e.by_piece
    texts = ["Two words, twice.", "", "é日本", "Two words, twice."]
    assert [np.frombuffer(x, np.uint32).tolist() for x in e.encode_many(texts)] == [x.ids for x in e.library.encode_batch(texts, add_special_tokens=False)]
