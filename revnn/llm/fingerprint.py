"""Document fingerprints: SimHash of weighted terms, and likeness along the order of ids."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from revnn.llm.common import cut, documents, partitions, slices, table
from revnn.llm.hamming import radius_counts
from revnn.llm.words import Words, hex16, mix, pack_bits, votes

#: A term's vote grows with its length up to this many bytes: short words are mostly function words.
FULL_WEIGHT_BYTES = 8
#: Votes of a pair of neighbouring words beside those of single words.
PAIR_WEIGHT = 2.0


def fingerprint(texts: list[str]) -> np.ndarray:
    """64 signed votes of weighted term hashes; terms are words and pairs of neighbours, lower-cased in ASCII. Texts without a word: zero."""
    w = Words(texts)
    weight = np.minimum(w.end - w.start, FULL_WEIGHT_BYTES) / FULL_WEIGHT_BYTES
    pair, at = w.shingles(2)
    total = votes(w.hash, w.text, len(texts), weight) + votes(pair, w.text[at], len(texts), PAIR_WEIGHT * (weight[at] + weight[at + 1]) / 2)
    return pack_bits(total > 0)


def likeness(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return 1 - np.bitwise_count(a ^ b) / 64


def fingerprints(docs: DataFrame) -> DataFrame:
    """doc_id, fp (signed long) for every row; null or empty text: fingerprint zero."""

    def step(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = batch.column("text").to_pylist()
            for a, b in slices([len(t) for t in texts]):
                yield pa.record_batch({"doc_id": batch.column("doc_id").slice(a, b - a), "fp": pa.array(fingerprint(texts[a:b]).view(np.int64))})

    return documents(docs).mapInArrow(step, "doc_id long, fp long")


def in_order(docs: DataFrame) -> DataFrame:
    """bucket, ghost, key, doc_id, text: documents dealt by ranges of doc_id, sorted in each, and ended by the next range's first document as a ghost.

    The bounds are quantiles of doc_id (a number for each range, on the driver) that become literals: a task that runs again deals alike.
    The last range ends with the first document of all. Null ids come first; equal ids are ordered by text."""
    spark, n = docs.sparkSession, 2 * partitions(docs.sparkSession)
    own = documents(docs).withColumn("key", F.coalesce("doc_id", F.lit(-(2**63))))
    bounds = sorted({int(b) for b in own.select(F.col("key").cast("double").alias("k")).approxQuantile("k", [i / n for i in range(1, n)], 0.2 / n)})
    width = max(1, int(len(bounds) ** 0.5))
    coarse, fine = F.array(*[F.lit(b) for b in bounds[::width]]), F.array(*[F.lit(b) for b in bounds])
    if bounds:
        above = F.size(F.filter(coarse, lambda x: x <= F.col("key"))).alias("coarse")
        own = own.withColumn("coarse", above).withColumn("bucket", F.greatest(F.col("coarse") - 1, F.lit(0)) * width + F.size(F.filter(F.slice(fine, F.greatest(F.col("coarse") - 1, F.lit(0)) * width + 1, width), lambda x: x <= F.col("key"))))
    else:
        own = own.withColumn("bucket", F.lit(0))
    firsts = sorted((r.bucket, r.key) for r in own.groupBy("bucket").agg(F.min("key").alias("key")).collect())
    before = [(k, firsts[i - 1][0]) for i, (_, k) in enumerate(firsts)] or [(0, 0)]
    # a row for each range: at most 2 x shuffle partitions
    edges = F.broadcast(spark.createDataFrame(before, "key long, before int"))
    copies = F.array(F.struct(F.col("bucket"), F.lit(False).alias("ghost")), F.struct(F.col("before").alias("bucket"), F.lit(True).alias("ghost")))
    rows = own.join(edges, "key", "left").select("key", "doc_id", "text", F.explode(F.filter(copies, lambda x: x["bucket"].isNotNull())).alias("x"))
    return rows.select("x.bucket", "x.ghost", "key", "doc_id", "text").repartition(n, "bucket").sortWithinPartitions("bucket", "ghost", "key", "text")


def with_next(docs: DataFrame, step, schema: str) -> DataFrame:
    """step(ids, texts, next texts) -> record batch, over documents with their successors; the last document's is the first."""

    def stream(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: tuple | None = None
        for batch in batches:
            bucket, ghost = batch.column("bucket").to_pylist(), batch.column("ghost").to_pylist()
            ids, size = batch.column("doc_id").to_pylist(), np.asarray(pa.compute.binary_length(batch.column("text")))
            for a, b in slices(size):
                texts = batch.column("text").slice(a, b - a).to_pylist()
                rows = list(zip(bucket[a:b], ghost[a:b], ids[a:b], texts))
                pairs = [(x, y) for x, y in zip([held, *rows] if held else rows, rows if held else rows[1:]) if not x[1]]
                held = rows[-1]
                if pairs:
                    yield step([x[2] for x, _ in pairs], [x[3] for x, _ in pairs], [y[3] for _, y in pairs])

    return in_order(docs).mapInArrow(stream, schema)


def edited(text: str, following: str) -> str:
    """The last quarter of the code points gives way to the first as many of the following text."""
    n = len(text) // 4
    return text[: len(text) - n] + following[:n]


def compare_with_next(ids: list, texts: list[str], following: list[str]) -> pa.RecordBatch:
    changed = [edited(t, f) for t, f in zip(texts, following)]
    own, other = fingerprint(texts), fingerprint(changed)
    # the next document is mostly the next row, whose fingerprint is there already
    near = np.append(own[1:], np.uint64(0))
    missing = [i for i, f in enumerate(following) if i + 1 == len(texts) or f is not texts[i + 1]]
    near[missing] = fingerprint([following[i] for i in missing])
    return pa.record_batch({
        "doc_id": pa.array(ids, pa.int64()), "n_chars": pa.array([len(t) for t in texts], pa.int64()),
        "edited_sha256": pa.array([hashlib.sha256(t.encode("utf-8", "replace")).hexdigest() for t in changed]),
        "fp": pa.array(own.view(np.int64)), "fingerprint": pa.array(hex16(own)), "edited_fingerprint": pa.array(hex16(other)),
        "near_edited": pa.array(likeness(own, other)), "near_next": pa.array(likeness(own, near)),
    })


#: Fingerprints count as near up to this many differing bits.
RADIUS = 3
COMPARED = "doc_id long, n_chars long, edited_sha256 string, fp long, fingerprint string, edited_fingerprint string, near_edited double, near_next double"


def with_near(rows: DataFrame, radius: int = RADIUS) -> DataFrame:
    """rows with n_near: how many other rows have a fingerprint (column fp) within the radius, found by block tables.

    Equal fingerprints become one value with a count first. Values of more than a thousandth of all rows, of which there are less than a
    thousand, come back by broadcast; the others by a join that no value can dominate. Null fingerprints have none; no rows, no rows."""
    rows = cut(rows)
    values = cut(rows.where("fp is not null").groupBy("fp").agg(F.count("*").alias("n")))
    near = values.join(radius_counts(values, radius), "fp", "left").select("fp", "n", (F.coalesce("near", F.lit(0).cast("long")) + F.col("n") - 1).alias("n_near"))
    near = cut(near.where("n_near > 0"))
    often = F.broadcast(near.where(F.col("n") * 1000 > rows.count()).select("fp", "n_near"))
    rest = rows.join(often.select("fp"), "fp", "left_anti").join(near.where(F.col("n") * 1000 <= rows.count()).select("fp", "n_near"), "fp", "left")
    return rows.join(often, "fp").unionByName(rest.withColumn("n_near", F.coalesce("n_near", F.lit(0).cast("long"))))


def op1(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A row for each row of documents. A single document follows itself; no documents, no rows. n_near counts the other documents within RADIUS bits."""
    return with_near(with_next(table(spark, sf_dir, "documents"), compare_with_next, COMPARED)).drop("fp")
