"""Token counts of whole texts: overlapping chunks of huge documents are encoded with offsets and spliced where both encodings provably agree."""

from __future__ import annotations

import re
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from revnn.llm.common import documents, table, text_slices

MARK = "▁"
#: Counts of this many segments, of at most so many code points, are remembered in a worker; then the memory starts anew.
REMEMBERED, LONGEST = 500_000, 128


class SegmentCounter:
    """Counts by a sentencepiece model that writes spaces as marks.

    Stable boundaries: every token is a piece of the vocabulary (or a byte of a character), so between two neighbouring characters that no
    piece holds side by side each encoding of each context has a boundary, and what lies on one side has no influence on the other.
    Where no piece has a mark behind another character, that goes for every run of spaces behind another character. Then a text is a
    row of segments, each a run of spaces with what follows, and a segment's count, asked of the library once, holds wherever it occurs."""

    def __init__(self, model_path: str):
        import sentencepiece

        self.model = sentencepiece.SentencePieceProcessor(model_file=model_path)
        special = lambda i: self.model.is_byte(i) or self.model.is_control(i) or self.model.is_unknown(i)
        pieces = [self.model.id_to_piece(i) for i in range(self.model.vocab_size()) if not special(i)]
        #: Neighbouring characters of any piece.
        self.pairs = {a + b for p in pieces for a, b in zip(p, p[1:])}
        #: Characters that are no piece and have no bytes either run together into one unknown token.
        self.known_characters = None if self.model.is_byte(self.model.piece_to_id("<0x00>")) else {p for p in pieces if len(p) == 1}
        self.stable = not any(MARK in p.lstrip(MARK) for p in pieces) and self._plain()
        self.known: dict[str, int] = {}
        self.lone = len(self.model.encode("a ")) - len(self.model.encode("a"))

    def _plain(self) -> bool:
        """The normaliser keeps runs of spaces and puts one mark ahead; else segments would not stand for themselves."""
        same = lambda t, *parts: self.model.encode(t) == [i for p in parts for i in self.model.encode(p)]
        return same("ab  cd", "ab", " cd") and same(" ab cd", " ab", "cd")

    def tokens(self, text: str) -> int:
        return len(self.model.encode(text))

    def learn(self, segments: set[str]) -> None:
        new = [s for s in segments if s not in self.known and len(s) <= LONGEST]
        if len(self.known) + len(new) > REMEMBERED:
            self.known = {}
            new = [s for s in segments if len(s) <= LONGEST]
        self.known.update(zip(new, map(len, self.model.encode(new, num_threads=1))))
        self.known[""] = self.lone

    def segments(self, text: str) -> list[str]:
        """Each without its first mark, which the model puts ahead by itself. A literal mark in the text is a space to the model."""
        text = text.replace(MARK, " ")
        words = text.split(" ")
        if "" not in words:
            return words
        return [s[1:] for s in re.findall(r" +[^ ]*", " " + text)]

    def count(self, text: str) -> int:
        if not text:
            return 0
        if not self.stable:
            return self.tokens(text)
        parts = self.segments(text)
        self.learn(set(parts))
        return sum(self.known[s] if len(s) <= LONGEST else self.tokens(s) for s in parts)

    def begins(self, text: str) -> np.ndarray:
        """The library's offset of each token of a text encoded by itself."""
        return np.array([a for a, _ in self.model.encode(text, return_type="offset_mapping")["offsets"]], np.int64)

    def kept(self, text: str) -> bool:
        """Whether the normaliser leaves the text as it is but for marks."""
        return self.model.normalize(text) == MARK + text.replace(" ", MARK)

    def stable_at(self, text: str, place: int, kept: bool) -> bool:
        """Whether a boundary before text[place] is proven. Characters that the normaliser changes may join others, so among them only plain neighbours count."""
        a, b = (MARK if c == " " else c for c in text[place - 1 : place + 1])
        if a + b in self.pairs or self.known_characters is not None and not {a, b} <= self.known_characters:
            return False
        return kept or (a != MARK and text[place - 1 : place + 2].isascii())


def splice(text: str, counter: SegmentCounter, chunk: int, overlap: int) -> list[tuple[int, int, int]]:
    """(start, end, tokens) of consecutive parts of the text, each from one encoding of a chunk with offsets.

    The next chunk starts `overlap` before the end of the last one. Both are cut at the last place in their overlap where both have a token
    boundary and it is proven stable. If there is none, the overlap is doubled, and once it takes up the chunk, the chunk itself: so the
    work stays in proportion to the text, and a text without any such place is encoded whole."""
    out, start, done, size = [], 0, 0, chunk  # the chunk's start; the place up to which tokens are counted
    here = None
    while True:
        end = min(len(text), start + size)
        here = start + counter.begins(text[start:end]) if here is None else here
        if end == len(text):
            return [*out, (done, end, int((here >= done).sum()))]
        wide, found = overlap, None
        while found is None and wide < end - done:
            back = end - wide
            there = back + counter.begins(text[back : back + chunk])
            both = np.intersect1d(here[(here > max(back, done)) & (here < end)], there)
            kept = len(both) > 0 and counter.kept(text[back:end])
            found = next((p for p in both[::-1].tolist() if counter.stable_at(text, p, kept)), None)
            wide *= 2
        if found is None:
            here, size = None, 2 * size
            continue
        out.append((done, found, int(((here >= done) & (here < found)).sum())))
        start, done, here, size = back, found, there, chunk


def splice_count(text: str, counter: SegmentCounter, chunk: int, overlap: int) -> int:
    """Tokens of the whole text: texts up to `chunk` at once, longer ones from overlapping chunks."""
    return counter.count(text) if len(text) <= chunk else sum(n for _, _, n in splice(text, counter, chunk, overlap))


@lru_cache(maxsize=2)
def _counter(model_path: str) -> SegmentCounter:
    return SegmentCounter(model_path)


def token_counts(docs: DataFrame, model_path: str, limit: int = 4096, chunk: int = 32_768, overlap: int = 512) -> DataFrame:
    """doc_id, n_bytes, n_tokens, over_limit for every row, over the whole text. Null or empty text: 0 and 0; no documents, no rows.

    `chunk` and `overlap` are code points; texts up to `chunk` are one chunk. Memory follows the batch, and one text where that is longer."""

    def step(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counter = _counter(model_path)
        for batch in batches:
            for part, texts in text_slices(batch):
                if counter.stable:  # one call of the library for the new segments of a slice
                    counter.learn({s for t in texts if t and len(t) <= chunk for s in counter.segments(t)})
                n = [splice_count(t, counter, chunk, overlap) for t in texts]
                yield pa.record_batch({
                    "doc_id": part.column("doc_id"), "n_bytes": pa.array([len(t.encode("utf-8", "replace")) for t in texts], pa.int64()),
                    "n_tokens": pa.array(n, pa.int64()), "over_limit": pa.array([x > limit for x in n]),
                })

    return documents(docs).mapInArrow(step, "doc_id long, n_bytes long, n_tokens long, over_limit boolean")


def op2(spark: SparkSession, sf_dir: str) -> DataFrame:
    from revnn import _tokenizer_assets

    return token_counts(table(spark, sf_dir, "documents"), _tokenizer_assets.path("piece_bpe_32k.model"))
