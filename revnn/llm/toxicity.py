"""Toxicity by the nearest labelled examples: exact TF-IDF cosine over a block-max inverted index of all terms, distance-weighted votes, calibrated scores, evidence."""

from __future__ import annotations

import binascii
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from revnn.llm.common import small_batches, table, text_slices
from revnn.llm.words import MARKS, Words

U = np.uint64
#: Labelled rows that the model is fitted on, in a fixed hash order of their ids: a bound on what is broadcast and kept. All of them are in the index, with all their terms.
MAX_TRAINING = 20_000
#: Examples, in the same order, that are scored without themselves to calibrate the votes.
MAX_CALIBRATED = 4096
#: Added to the weight of every term: what one that does not speak for toxicity has.
LEAST_WEIGHT = 0.1
#: The terms that most examples hold: their longest posting lists are kept by blocks of examples, with the largest weight of each term in each block.
COMMON_TERMS, BLOCK = 256, 4
#: Texts whose bounds are computed by one product.
TOGETHER = 64
#: Posting lists up to this length are gathered together.
LONG_LIST = 100
#: Postings that are worked on at once while fitting.
PART = 1 << 19
#: Blocks of the highest bounds whose examples are compared first, for a threshold that skips most blocks.
SEEDS = 32
NEIGHBOURS, SHARPNESS = 15, 4
THRESHOLD = 0.3


def held_out(doc_id: Column) -> Column:
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 4 == 2, F.lit(False))


def counts(w: Words) -> list[tuple[np.ndarray, np.ndarray]]:
    """Distinct terms of each text and how often they stand there."""
    return [np.unique(w.hash[a:b], return_counts=True) for a, b in zip(w.first[:-1], w.first[1:])]


@dataclass
class Postings:
    """A sparse matrix of terms and examples: the examples of term t are example[start[t] : start[t + 1]]. Example and weight lie side by side, so that a list is one copy."""

    start: np.ndarray
    pairs: np.ndarray  # 8 bytes each
    examples: int

    @classmethod
    def of(cls, start: np.ndarray, example: np.ndarray, weight: np.ndarray, examples: int) -> Postings:
        pairs = np.empty(len(example), np.int64)
        pairs.view(np.int32)[::2], pairs.view(np.float32)[1::2] = example, weight
        return cls(start, pairs, examples)

    @property
    def example(self) -> np.ndarray:
        return self.pairs.view(np.int32)[::2]

    @property
    def weight(self) -> np.ndarray:
        return self.pairs.view(np.float32)[1::2]

    def dot(self, terms: np.ndarray, x: np.ndarray, length: int) -> np.ndarray:
        """Sums of all examples, followed by zeros up to `length`. Short lists are gathered at once, long ones copied one by one."""
        first = self.start[terms]
        size = self.start[terms + 1] - first
        order = np.argsort(size > LONG_LIST, kind="stable")
        first, size, x = first[order], size[order], x[order]
        short = np.count_nonzero(size <= LONG_LIST)
        ends = np.cumsum(size[:short])
        at = np.arange(ends[-1] if short else 0) + np.repeat(first[:short] - ends + size[:short], size[:short])
        found = np.concatenate([self.pairs[at], *[self.pairs[a : a + n] for a, n in zip(first[short:].tolist(), size[short:].tolist())]])
        return np.bincount(found.view(np.int32)[::2], found.view(np.float32)[1::2] * np.repeat(x, size), length)


@dataclass
class Model:
    """Vocabulary, labelled examples by rising number of terms (so that blocks hold examples alike in length), and their TF-IDF vectors by term."""

    base: float
    nothing: float
    terms: np.ndarray  # sorted hashes
    idf: np.ndarray  # times what the term says about the label
    ids: np.ndarray
    labels: np.ndarray
    texts: np.ndarray  # a hash of each example's text
    weights: Postings  # terms x examples, columns of length 1
    common: np.ndarray  # sorted numbers of the commonest terms
    of_common: np.ndarray  # examples x common terms, as in weights
    common_length: np.ndarray  # of each example's part in the common terms
    block_length: np.ndarray  # the largest of them in each block
    block_most: np.ndarray  # blocks x common terms: the largest weight in the block
    knots: np.ndarray
    values: np.ndarray

    def vector(self, hashes: np.ndarray, n: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        at = np.minimum(np.searchsorted(self.terms, hashes), max(len(self.terms) - 1, 0))
        hit = np.flatnonzero(self.terms[at] == hashes) if len(self.terms) else np.zeros(0, np.int64)
        x = (1 + np.log(n[hit])) * self.idf[at[hit]] if len(hit) else np.zeros(0)
        return at[hit], x / np.sqrt((x * x).sum()) if len(hit) else x

    def vectors(self, texts: list[str]) -> list[tuple[np.ndarray, np.ndarray]]:
        """Terms of the vocabulary and their TF-IDF weights (length 1) for each text."""
        return [self.vector(h, n) for h, n in counts(Words(texts, MARKS))]

    def parted(self, vectors: list[tuple[np.ndarray, np.ndarray]]) -> Iterator[tuple]:
        """For each vector its rarer terms and their weights, its weights of all common terms, and the most that these can add in each block of examples (one product for TOGETHER vectors)."""
        for first in range(0, len(vectors), TOGETHER):
            some = vectors[first : first + TOGETHER]
            rest, rarer = np.zeros((len(some), len(self.common))), []
            for i, (terms, x) in enumerate(some):
                place = np.minimum(np.searchsorted(self.common, terms), max(len(self.common) - 1, 0))
                often = self.common[place] == terms if len(self.common) else np.zeros(len(terms), bool)
                rest[i, place[often]] = x[often]
                rarer.append((terms[~often], x[~often]))
            adds = rest.astype(np.float32) @ self.block_most.T * np.float32(1 + 1e-4)
            yield from ((*r, rest[i], adds[i]) for i, r in enumerate(rarer))

    def nearest(self, terms: np.ndarray, x: np.ndarray, same: int | None = None) -> tuple[np.ndarray, np.ndarray]:
        return self.closest(*next(self.parted([(terms, x)])), same)

    def closest(self, terms: np.ndarray, x: np.ndarray, rest: np.ndarray, adds: np.ndarray, same: int | None = None) -> tuple[np.ndarray, np.ndarray]:
        """The NEIGHBOURS examples of largest positive cosine, exactly (ties: smaller id), for a vector as `parted` gives it. Examples of the text hash `same` do not count.

        Rarer terms are summed from their postings. What the common ones can add is bounded by the block's largest weights and by both lengths;
        examples of the blocks of highest bounds are compared first, and blocks and examples below the NEIGHBOURS-th of these are skipped."""
        n, blocks = self.weights.examples, len(self.block_most)
        part, length = self.weights.dot(terms, x, blocks * BLOCK), np.sqrt((rest * rest).sum())
        bound = part[::BLOCK]
        for i in range(1, BLOCK):
            bound = np.maximum(bound, part[i::BLOCK])
        bound = bound + np.minimum(adds, length * self.block_length)

        def members(of: np.ndarray) -> np.ndarray:
            """Examples of some blocks that count."""
            at = (of[:, None] * BLOCK + np.arange(BLOCK)).ravel()
            at = at[at < n]
            return at if same is None else at[self.texts[at] != same]

        def exact(at: np.ndarray) -> np.ndarray:
            return np.round(part[at] + self.of_common[at] @ rest, 12)

        least = 0.0
        if blocks > SEEDS:
            known = exact(members(np.argpartition(bound, -SEEDS)[-SEEDS:]))
            if len(known) >= NEIGHBOURS:
                least = np.partition(known, -NEIGHBOURS)[-NEIGHBOURS]
        at = members(np.flatnonzero((bound >= least - 1e-6) & (bound > 0)))
        most = part[at] + np.minimum(adds[at // BLOCK], length * self.common_length[at])
        at = at[(most >= least - 1e-6) & (most > 0)]
        s = exact(at)
        at, s = at[s > 0], s[s > 0]
        first = np.lexsort((self.ids[at], -s))[:NEIGHBOURS]
        return at[first], s[first]

    def vote(self, at: np.ndarray, cosine: np.ndarray) -> float:
        """Weights fall with distance (1 - cosine); the base rate counts as one weak neighbour."""
        w = cosine**SHARPNESS
        return float(((w * self.labels[at]).sum() + 0.25 * self.base) / (w.sum() + 0.25))

    def calibrate(self, raw: float) -> float:
        return float(0.98 * np.interp(raw, self.knots, self.values) + 0.02 * raw) if len(self.knots) else raw

    def score(self, texts: list[str]) -> list[tuple[float, list]]:
        """Score and evidence by nothing but the text. Examples of the very same text do not vote: no row's own label enters its score."""
        vectors = self.vectors(texts)
        wanted = {text: v for text, v in zip(texts, vectors) if len(v[0]) and len(self.ids)}
        known = {}
        for text, v in zip(wanted, self.parted(list(wanted.values()))):
            at, cosine = self.closest(*v, text_hash(text))
            known[text] = (self.calibrate(self.vote(at, cosine)) if len(at) else self.nothing, [{"doc_id": int(self.ids[i]), "similarity": float(c), "toxic": int(self.labels[i])} for i, c in zip(at[:3], cosine[:3])])
        return [known.get(text, (self.nothing, [])) for text in texts]


def text_hash(text: str) -> int:
    return xxhash.xxh3_64_intdigest(text.encode("utf-8", "replace")) >> 1


def _isotonic(x: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Pool adjacent violators; knots at the pools' mean places."""
    order = np.argsort(x, kind="stable")
    pools: list[list[float]] = []
    for a, b in zip(x[order], y[order]):
        pools.append([b, 1.0, a])
        while len(pools) > 1 and pools[-2][0] / pools[-2][1] >= pools[-1][0] / pools[-1][1]:
            last = pools.pop()
            pools[-1] = [p + q for p, q in zip(pools[-1], last)]
    return np.array([p[2] / p[1] for p in pools]), np.array([(p[0] + 0.5) / (p[1] + 1) for p in pools])


def vocabulary(hashes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct hashes, and the number of each hash among them; part by part, so that working copies stay small."""
    terms, term = np.unique(hashes), np.empty(len(hashes), np.int32)
    for a in range(0, len(term), PART):
        term[a : a + PART] = np.searchsorted(terms, hashes[a : a + PART])
    return terms, term


def build(ids: np.ndarray, labels: np.ndarray, texts: np.ndarray, size: np.ndarray, terms: np.ndarray, term: np.ndarray, n_times: np.ndarray, order: np.ndarray, max_calibrated: int = MAX_CALIBRATED) -> Model:
    """The model of labelled examples (size[i] distinct terms each, as numbers in `terms`, with their counts, one example after the other; texts: their hashes); `order` ranks them for calibration.

    A term's weight is its idf times the sum of LEAST_WEIGHT and the square of what it surely says: its log odds ratio of toxic to clean examples less two standard
    errors, where that is positive. So no term is left out, however few the examples. A term of one example only links it to none, and weighs the least."""
    n, toxic = len(ids), int(labels.sum())
    base = (toxic + 0.5) / (n + 1)
    by_size = np.argsort(size, kind="stable")
    number = np.empty(n, np.int32)
    number[by_size] = np.arange(n, dtype=np.int32)
    owner = np.repeat(number, size)
    ids, labels, texts = ids[by_size], labels[by_size], texts[by_size]
    docs, hits = np.bincount(term, minlength=len(terms)), sum(np.bincount(term[a : a + PART], labels[owner[a : a + PART]], len(terms)) for a in range(0, max(len(term), 1), PART))
    says = np.zeros(len(terms))
    if 0 < toxic < n and len(terms):
        yes, no = hits + 0.5, docs - hits + 0.5
        least = np.log(yes / no * (n - toxic + 1) / (toxic + 1)) - 2 * np.sqrt(1 / yes + 1 / no)
        says = np.where(docs > 1, np.maximum(least, 0), 0) ** 2
    idf = np.log(1 + n / np.maximum(docs, 1)) * (says + LEAST_WEIGHT)
    weight, length = np.empty(len(term), np.float32), np.zeros(n)
    for a in range(0, len(term), PART):
        part = slice(a, a + PART)
        x = (1 + np.log(n_times[part])) * idf[term[part]]
        weight[part], length = x, length + np.bincount(owner[part], x * x, n)
    length = np.sqrt(length)
    for a in range(0, len(term), PART):
        weight[a : a + PART] /= length[owner[a : a + PART]]
    by = np.argsort(term, kind="stable").astype(np.int32)
    weights = Postings.of(np.concatenate([[0], np.cumsum(docs)]), owner[by], weight[by], n)
    del by
    common = np.sort(np.argsort(-docs, kind="stable")[:COMMON_TERMS])
    blocks = -(-n // BLOCK)
    of_common = np.zeros((blocks * BLOCK, len(common)), np.float32)
    for i, t in enumerate(common):
        of_common[weights.example[weights.start[t] : weights.start[t + 1]], i] = weights.weight[weights.start[t] : weights.start[t + 1]]
    block_most = of_common.reshape(blocks, BLOCK, len(common)).max(1)
    length = np.sqrt(np.einsum("ij,ij->i", of_common, of_common, dtype=float)) if len(common) else np.zeros(blocks * BLOCK)
    block_length, of_common, length = length.reshape(blocks, BLOCK).max(1), of_common[:n], length[:n]
    model = Model(base, base, terms, idf, ids, labels.astype(float), texts, weights, common, of_common, length, block_length, block_most, np.zeros(0), np.zeros(0))
    plain = size == 0
    if plain.any():
        model.nothing = (labels[number[plain]].sum() + 0.5) / (plain.sum() + 1)
    use, first = order[~plain[order]][:max_calibrated], np.concatenate([[0], np.cumsum(size)])
    if len(use) > NEIGHBOURS:
        raw = []
        for a in range(0, len(use), TOGETHER):
            some = use[a : a + TOGETHER]
            parted = model.parted([(term[first[j] : first[j + 1]], weight[first[j] : first[j + 1]].astype(float)) for j in some])
            raw += [model.vote(*model.closest(*v, texts[number[j]])) for v, j in zip(parted, some)]
        model.knots, model.values = _isotonic(np.array(raw), model.labels[number[use]])
    return model


def fit(docs: DataFrame, labels: DataFrame, max_training: int = MAX_TRAINING) -> Model:
    """Fits on max_training labelled ids outside the held-out quarter, all of which are in the index with all their terms.

    The ids are broadcast, so documents pass once and only the texts wanted are read on.

    Labels that repeat an id count by their largest; rows without label, id or text teach nothing. Without labelled rows every score is 0.5,
    without toxic or clean ones near the smoothed base rate."""
    small_batches(docs.sparkSession)
    marked = labels.where("toxic is not null and doc_id is not null").groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg(F.max("toxic").cast("int").alias("toxic"))
    marked = marked.where(~held_out(F.col("doc_id"))).orderBy(F.xxhash64("doc_id"), "doc_id").limit(max_training)
    own = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text")).where("text is not null")
    training = own.join(F.broadcast(marked), "doc_id").withColumn("place", F.xxhash64("doc_id"))

    def step(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part, texts in text_slices(batch):
                found = counts(Words(texts, MARKS))
                yield pa.record_batch({**{c: part.column(c) for c in ("doc_id", "toxic", "place")}, "same": pa.array([text_hash(t) for t in texts], pa.int64()), "terms": pa.array([h.tobytes() for h, _ in found], pa.binary()), "counts": pa.array([n.astype(np.int32).tobytes() for _, n in found], pa.binary())})

    rows = training.select("doc_id", "text", "toxic", "place").mapInArrow(step, "doc_id long, toxic int, place long, same long, terms binary, counts binary").toArrow()
    ids, toxic, place, same = (rows.column(c).to_numpy() for c in ("doc_id", "toxic", "place", "same"))
    by = np.lexsort((same, ids))  # an order of their own, however the tasks ended
    size = (np.asarray(pa.compute.binary_length(rows.column("terms"))).astype(np.int64) // 8)[by]
    ids, toxic, place, same = ids[by].astype(np.int64), (toxic[by] > 0).astype(np.int64), place[by], same[by]
    terms, term = vocabulary(_in_order(_flat(rows.column("terms"), U), by, size))
    times = _in_order(_flat(rows.column("counts"), np.int32), by, size)
    del rows
    return build(ids, toxic, same, size, terms, term, times, np.lexsort((ids, place)))


def _in_order(flat: np.ndarray, by: np.ndarray, size: np.ndarray) -> np.ndarray:
    """Runs of `size` (given in the new order) values, run by[i] at place i."""
    own = np.empty(len(by), np.int64)
    own[by] = size
    end = np.cumsum(own)
    return np.concatenate([np.zeros(0, flat.dtype), *[flat[end[i] - own[i] : end[i]] for i in by.tolist()]])


def _flat(column: pa.ChunkedArray, kind: type) -> np.ndarray:
    """All values of a binary column one after the other, without copies of each."""
    parts = [np.zeros(0, np.uint8)]
    for c in column.chunks:
        _, ends, data = c.buffers()
        if data is not None and len(c):
            ends = np.frombuffer(ends, np.int64 if pa.types.is_large_binary(c.type) else np.int32)[c.offset : c.offset + len(c) + 1]
            parts.append(np.frombuffer(data, np.uint8)[ends[0] : ends[-1]])
    return (parts[1] if len(parts) == 2 else np.concatenate(parts)).view(kind)


def score(docs: DataFrame, model: Model, columns: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, held_out, score (0 to 1), predicted, evidence (up to three nearest examples) and the given columns, for every row over its whole text.

    Null and empty texts, and texts without a term of the vocabulary, get the smoothed rate of such training rows. No documents, no rows."""
    held = docs.sparkSession.sparkContext.broadcast(model)
    small_batches(docs.sparkSession)
    text = [] if "_row" in columns else [F.col("text").alias("_text")]  # a whole row brings its text along
    source = docs.select(F.col("doc_id").cast("long").alias("_id"), held_out(F.col("doc_id")).alias("_held"), *text, *[F.col(c) for c in columns])
    kinds = "".join(f", `{f.name}` {f.dataType.simpleString()}" for f in source.schema.fields[2 + len(text) :])
    where = "_text" if text else "_row.text"
    evidence = pa.list_(pa.struct([("doc_id", pa.int64()), ("similarity", pa.float64()), ("toxic", pa.int32())]))

    def step(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = held.value
        try:
            for batch in batches:
                for part, texts in text_slices(batch, where):
                    found = m.score(texts)
                    s = [x for x, _ in found]
                    own = [part.column("_id"), part.column("_held"), pa.array(s, pa.float64()), pa.array([int(x >= THRESHOLD) for x in s], pa.int32()), pa.array([e for _, e in found], evidence)]
                    yield pa.record_batch([*own, *[part.column(c) for c in columns]], ["doc_id", "held_out", "score", "predicted", "evidence", *columns])
        finally:
            # workers outlive their task: the model must not stay with them while other stages run; the next task reads it again
            vars(held).pop("_value", None)

    return source.mapInArrow(step, f"doc_id long, held_out boolean, score double, predicted int, evidence array<struct<doc_id:bigint,similarity:double,toxic:int>>{kinds}")


def keep_clean(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """docs without the rows predicted toxic; columns stay as they are."""
    rows = docs.select("doc_id", "text", F.struct(*[F.col(c) for c in docs.columns]).alias("_row"))
    return score(rows, fit(docs, labels), columns=("_row",)).where("predicted = 0").select(*[F.col("_row").getField(c).alias(c) for c in docs.columns])


def op10(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return score(docs, fit(docs, table(spark, sf_dir, "labels")))


def crc_held_out(doc_id: int) -> bool:
    return binascii.crc32(str(doc_id).encode()) % 4 == 2
