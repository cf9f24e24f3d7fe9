"""Sequence packing: non-negative least squares over shallow length combinations against the histogram, then greedy packing of the residuals."""

from __future__ import annotations

import os
import re
import string
import sys
import zlib
from array import array
from collections import Counter, defaultdict
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from revnn.llm.common import cut, documents, partitions, table, text_slices

WINDOW = 4096
END_ID = 2
#: Lengths are planned in steps of this many tokens, rounded up: a plan never overfills, and the histogram has WINDOW / GRAIN cells.
GRAIN = 16
#: Shares of the solved repeat counts that are tried before the greedy step.
SHARES = (1.0, 0.9, 0.75, 0.5, 0.25, 0.1)
#: Ids of at most this many words are remembered in a worker; when it is full, words up to KEPT_BYTES stay if they leave half of it free (frequent ones are short).
REMEMBERED, KEPT_BYTES = 200_000, 6
#: Letters that no normalizer changes but by lower-casing one to one: a-z, and U+00C0 to U+00FF but for the two signs, in UTF-8.
LETTERS = re.compile(rb"(?:[a-z]|\xc3[\x80-\x96\x98-\xb6\xb8-\xbf])+")
SIGNS = string.punctuation.encode()


def byte_letters() -> dict[int, int]:
    """The characters that stand for bytes in byte-level vocabularies: printable Latin-1 ones stand for themselves, the rest are numbered from 256."""
    own = {*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)}
    rest = (b for b in range(256) if b not in own)
    return {b: 256 + k for k, b in enumerate(rest)}


class WordIds(dict):
    """Word (UTF-8 bytes) -> its token ids as little-endian 32-bit integers, by a tokenizers file whose pre-tokenizer drops white space:
    words between ASCII white space never share a token. The pre-tokenizer also parts letters from the signs that follow them, so plain
    words go to the model in these two parts, each remembered by itself; others go through the whole tokenizer."""

    def __init__(self, path: str):
        super().__init__()
        os.environ["TOKENIZERS_PARALLELISM"] = "false"  # a task has one core
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.model, self.stand_in = self.tokenizer.model, byte_letters()

    @staticmethod
    def words(text: str) -> list[bytes]:
        """UTF-8 words. The model lower-cases, so A-Z may be lower-cased here, but in texts that may spell a special token, which is matched before."""
        raw = text.encode("utf-8", "replace")
        return (raw if b"<|" in raw else raw.lower()).split()

    def __missing__(self, word: bytes) -> bytes:
        letters = word.rstrip(SIGNS)
        if letters != word and letters and LETTERS.fullmatch(letters):
            ids = self[letters] + self[word[len(letters) :]]
        elif LETTERS.fullmatch(word) or not letters:
            plain = word if word.isascii() else word.decode().lower().encode()
            ids = array("I", [t.id for t in self.model.tokenize(plain.decode("latin-1").translate(self.stand_in))]).tobytes()
        else:
            ids = array("I", self.tokenizer.encode(word.decode(), add_special_tokens=False).ids).tobytes()
        if len(self) >= REMEMBERED:
            short = {w: v for w, v in self.items() if len(w) <= KEPT_BYTES}
            self.clear()
            if len(short) <= REMEMBERED // 2:
                self.update(short)
        self[word] = ids
        return ids

    def encode(self, words: list[bytes]) -> bytes:
        return b"".join(map(self.__getitem__, words))


if sys.byteorder != "little" or array("I").itemsize != 4:
    raise ImportError("ids are kept as native 32-bit little-endian integers")


@lru_cache(maxsize=2)
def _ids(path: str) -> WordIds:
    return WordIds(path)


def pieces(docs: DataFrame, tokenizer_path: str, window: int = WINDOW) -> DataFrame:
    """doc_id, start, length, ids_crc32, doc_tokens: documents with their end id, cut at multiples of the window. An empty document is its end id."""

    def step(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model, end = _ids(tokenizer_path), np.array([END_ID], "<u4").tobytes()
        for batch in batches:
            for part, texts in text_slices(batch):
                rows = []
                for i, text in zip(part.column("doc_id").to_pylist(), texts):
                    ids = model.encode(model.words(text)) + end
                    n = len(ids) // 4
                    rows += [(i, a, min(window, n - a), zlib.crc32(ids[4 * a : 4 * (a + window)]), n) for a in range(0, n, window)]
                yield pa.record_batch([pa.array(x, pa.int64()) for x in zip(*rows)], ["doc_id", "start", "length", "ids_crc32", "doc_tokens"])

    return documents(docs).mapInArrow(step, "doc_id long, start long, length long, ids_crc32 long, doc_tokens long")


# ---- the plan: on the driver, over a histogram of fixed size ------------------------------------------------------------------


def nnls(a: np.ndarray, b: np.ndarray, rounds: int | None = None) -> np.ndarray:
    """Least squares of a x = b with x >= 0, by active sets (dense; the histogram has few cells)."""
    n = a.shape[1]
    x, free = np.zeros(n), np.zeros(n, bool)
    gram, target = a.T @ a if n <= 2048 else None, a.T @ b
    tolerance = 1e-9 * max(1.0, float(np.abs(target).max(initial=0)))
    for _ in range(rounds or 3 * a.shape[0]):
        gain = target - (gram @ x if gram is not None else a.T @ (a @ x))
        gain[free] = -np.inf
        j = int(np.argmax(gain))
        if gain[j] <= tolerance:
            break
        free[j] = True
        while True:
            at = np.flatnonzero(free)
            s = np.linalg.lstsq(a[:, at], b, rcond=None)[0]
            if (s > 0).all():
                x[:] = 0
                x[at] = s
                break
            bad = s <= 0
            step = np.min(x[at][bad] / np.maximum(x[at][bad] - s[bad], 1e-300))
            x[at] = np.maximum(x[at] + step * (s - x[at]), 0)
            free[at[(x[at] <= 1e-12)]] = False
            if not free.any():
                break
    return x


def combinations_filling(cells: int, present: np.ndarray, depth: int) -> list[tuple[int, ...]]:
    """Descending tuples of at most `depth` present sizes (1..cells) that sum to `cells`."""
    out: list[tuple[int, ...]] = []
    have = set(present.tolist())

    def go(left: int, most: int, taken: tuple[int, ...]) -> None:
        if left == 0:
            out.append(taken)
            return
        if len(taken) == depth:
            return
        if len(taken) == depth - 1:
            if left in have and left <= most:
                out.append((*taken, left))
            return
        for s in range(min(left, most), 0, -1):
            if s in have:
                go(left - s, s, (*taken, s))

    go(cells, cells, ())
    # shallow also in distinct sizes: copies of one size with one other, for sizes that hold much of the histogram
    many = [(int(s),) * k + ((cells - k * int(s),) if cells > k * s else ()) for s in present for k in range(depth, cells // int(s) + 1) if cells == k * s or cells - k * int(s) in have]
    return [*out, *[c for c in many if len(c) > depth]]


def greedy(counts: np.ndarray, cells: int) -> list[tuple[tuple[int, ...], int]]:
    """Best fit by decreasing size over the histogram: each pattern takes the largest size left, then the largest that fits, and is repeated while its sizes last."""
    left, plan = counts.copy(), []
    while left.any():
        room, taken = cells, defaultdict(int)
        while room:
            fits = np.flatnonzero(left[: room + 1] - np.array([taken.get(i, 0) for i in range(room + 1)]) > 0)
            if not len(fits):
                break
            s = int(fits[-1])
            n = min(room // s, int(left[s]) - taken[s])
            taken[s] += n
            room -= n * s
        times = min(int(left[s]) // n for s, n in taken.items())
        for s, n in taken.items():
            left[s] -= n * times
        plan.append((tuple(s for s in sorted(taken, reverse=True) for _ in range(taken[s])), times))
    return plan


def plan(histogram: dict[int, int], cells: int, depth: int = 3) -> list[tuple[tuple[int, ...], int]]:
    """Patterns of sizes with repeat counts that use every item of the histogram (size in cells -> items) once."""
    counts = np.zeros(cells + 1, np.int64)
    for s, n in histogram.items():
        counts[s] = n
    present = np.flatnonzero(counts)
    found = combinations_filling(cells, present, depth)
    if not found:
        return greedy(counts, cells)
    row = {int(s): i for i, s in enumerate(present)}
    a = np.zeros((len(present), len(found)))
    for j, c in enumerate(found):
        for s in c:
            a[row[s], j] += 1
    solved = nnls(a, counts[present].astype(float), rounds=2 * len(present))

    def rounded(share: float) -> list[tuple[tuple[int, ...], int]]:
        left, out = counts.copy(), []
        repeat = np.floor(solved * share + 1e-6).astype(np.int64)
        for j in np.argsort(-repeat, kind="stable"):
            need = Counter(found[j])
            n = min(int(repeat[j]), *[int(left[s]) // k for s, k in need.items()])
            if n > 0:
                for s, k in need.items():
                    left[s] -= n * k
                out.append((found[j], n))
        return out + greedy(left, cells)

    # full repeats can take the small fillers that a crowded size needs in the residual; the share with the fewest sequences is kept
    return min((rounded(share) for share in SHARES), key=lambda p: sum(n for _, n in p))


def pack(docs: DataFrame, tokenizer_path: str, window: int = WINDOW, grain: int = GRAIN, depth: int = 3) -> DataFrame:
    """doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset: each piece's place; sequence ids from 0, offsets gapless.

    Documents are cut at multiples of the window; whole windows are sequences of their own. The driver gets the histogram of the other
    pieces (window / grain cells) and plans it; the plan's rows are bounded by the cells too, not by the data. Items of a size get
    ordinals by salted counts, so that one size with a third of all pieces is dealt to many tasks; an ordinal is an item's place in the plan.
    A sequence has at most `window` pieces. Null text: empty; repeated rows are documents of their own; no documents, no rows."""
    spark, salts = docs.sparkSession, 4 * partitions(docs.sparkSession)
    cells = window // grain
    cell = F.ceil(F.col("length") / grain).cast("int")
    # the salt deals rows evenly and, being written down, stays when a task runs again
    cutting = cut(pieces(docs, tokenizer_path, window).withColumn("cell", cell).withColumn("salt", F.pmod(F.xxhash64("doc_id", "start", "ids_crc32"), F.lit(salts)).cast("int")))
    per_salt = cut(cutting.groupBy("cell", "salt").agg(F.count("*").alias("n")))
    histogram = {r.cell: r.n for r in per_salt.groupBy("cell").agg(F.sum("n").alias("n")).collect()}
    patterns = [((cells,), histogram.pop(cells))] if cells in histogram else []
    patterns += plan(histogram, cells, depth)
    used, base, slots = defaultdict(int), 0, []
    for sizes, times in patterns:
        for slot, s in enumerate(sizes):
            slots.append((s, used[s], used[s] + times, base, slot))
            used[s] += times
        base += times
    # at most one row for each pattern and slot: bounded by cells, whatever the input
    places = F.broadcast(spark.createDataFrame(slots or [(0, 0, 0, 0, 0)], "cell int, low long, high long, base long, slot int"))
    before = W.partitionBy("cell").orderBy("salt").rowsBetween(W.unboundedPreceding, -1)
    offsets = per_salt.withColumn("skip", F.coalesce(F.sum("n").over(before), F.lit(0))).drop("n")
    order = W.partitionBy("cell", "salt").orderBy("doc_id", "start", "ids_crc32")
    ranked = cutting.withColumn("rank", F.row_number().over(order)).join(offsets, ["cell", "salt"]).withColumn("ordinal", F.col("skip") + F.col("rank") - 1)
    placed = ranked.join(places, "cell").where("ordinal >= low and ordinal < high").withColumn("sequence_id", F.col("base") + F.col("ordinal") - F.col("low"))
    ahead = W.partitionBy("sequence_id").orderBy("slot").rowsBetween(W.unboundedPreceding, -1)
    return placed.select("doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", F.coalesce(F.sum("length").over(ahead), F.lit(0)).alias("offset"))


def op7(spark: SparkSession, sf_dir: str) -> DataFrame:
    from revnn import _tokenizer_assets

    return pack(table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"))
