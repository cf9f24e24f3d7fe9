"""Spliced chunks against the library's count of the whole text, on texts of a megabyte and more, with and without spaces."""

import random
import time

from revnn import _tokenizer_assets
import pytest

from revnn.llm import token_count

PATH = _tokenizer_assets.path("piece_bpe_32k.model")


@pytest.fixture(scope="module")
def counter():
    return token_count.SegmentCounter(PATH)


def made(kind, n):
    rng = random.Random(kind)
    words = ["alpha", "beta", "straße", "日本語", "ﬁ①", "é", "  ", "\n", "x" * 300, "don't", "3.14", "▁", "</s>", "🙂"]
    if kind == "words":
        return " ".join(rng.choice(words) for _ in range(n // 6))[:n]
    alphabet = {"letters": "abcdefghij", "base64": "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/", "cjk": "日本語文字列漢字中国話書", "one": "y", "spaces": " ", "mixed": "aé日🙂 ́\n▁1"}[kind]
    return "".join(rng.choices(alphabet, k=n))


@pytest.mark.parametrize("kind", ["words", "letters", "base64", "cjk", "one", "spaces", "mixed"])
def test_splices_equal_the_library(counter, kind):
    text = made(kind, 1_000_000)
    want = len(counter.model.encode(text))
    parts = token_count.splice(text, counter, 32_768, 512)
    assert sum(n for _, _, n in parts) == want
    assert [a for a, _, _ in parts] == [0, *[b for _, b, _ in parts[:-1]]] and parts[-1][1] == len(text)
    assert len(parts) > 20 or kind in ("one", "spaces")
    for chunk, overlap in ((1000, 3), (97, 1), (5000, 4000)):
        some = text[:60_000]
        assert sum(n for _, _, n in token_count.splice(some, counter, chunk, overlap)) == len(counter.model.encode(some))


def test_each_part_is_encoded_as_by_itself_in_place(counter):
    """The parts' boundaries are boundaries of the whole encoding."""
    text = made("words", 200_000)
    whole = set(counter.begins(text).tolist())
    parts = token_count.splice(text, counter, 4096, 64)
    assert len(parts) > 40 and all(a in whole for a, _, _ in parts)


def test_a_model_without_stable_spaces(counter):
    """Short texts go whole to the library, long ones by places that no piece spans."""
    odd = token_count.SegmentCounter(PATH)
    odd.stable = False
    odd.pairs = odd.pairs | {c + token_count.MARK for c in "abcdefghijklmnopqrstuvwxyz"}
    for kind in ("words", "mixed", "base64"):
        text = made(kind, 120_000)
        assert token_count.splice_count(text, odd, 4096, 64) == len(odd.model.encode(text))
        assert odd.count(text[:500]) == len(odd.model.encode(text[:500]))
    no_place = token_count.SegmentCounter(PATH)
    no_place.stable_at = lambda *_: False
    text = made("words", 100_000)
    assert token_count.splice(text, no_place, 4096, 64) == [(0, len(text), len(no_place.model.encode(text)))]


def test_time_follows_the_length(counter):
    """Ten times the text without a space takes far less than a hundred times as long."""
    def took(text):
        at = time.process_time()
        token_count.splice_count(text, counter, 32_768, 512)
        return time.process_time() - at

    for kind in ("one", "cjk"):
        short, long = made(kind, 400_000), made(kind, 4_000_000)
        assert took(long) < 40 * max(took(short), 0.05)
