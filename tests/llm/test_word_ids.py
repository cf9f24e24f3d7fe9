"""Token ids by words against the library on whole texts: letters, signs, marks and special strings at random."""

import random

import numpy as np
from revnn import _tokenizer_assets

from revnn.llm import packing

PARTS = [*"abcXYZ .,'!<|>st\n09-_éÉñß÷×İſ̸́…’ª²中한", "<|endoftext|>", "'s", "'re", "≠"]


def test_word_ids_equal_the_library(monkeypatch):
    monkeypatch.setattr(packing, "REMEMBERED", 500)  # the memory fills many times
    ids, rng = packing.WordIds(_tokenizer_assets.path("word_bpe_49k.json")), random.Random(5)
    for _ in range(5_000):
        text = "".join(rng.choices(PARTS, k=rng.randint(0, 40)))
        got = np.frombuffer(ids.encode(ids.words(text)), "<u4").tolist()
        assert got == ids.tokenizer.encode(text, add_special_tokens=False).ids
        assert len(ids) <= packing.REMEMBERED
