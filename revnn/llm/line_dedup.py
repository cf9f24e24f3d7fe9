"""Line dedup: hashes dealt by range, sorted by document and position and streamed; documents get compressed keep bitmaps, not text."""

from __future__ import annotations

import hashlib
import zlib
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from revnn.llm.common import cut, documents, partitions, small_batches, table, text_slices

U = np.uint64
#: Repeated keys up to this many (8 bytes each) go to every worker as a sorted array; more are joined by hash.
BROADCAST_KEYS = 1_000_000
_BLANK = b" \t\n\x0b\x0c\r"


def line_keys(text: str) -> np.ndarray:
    """64-bit hash of each line's key: ASCII white space off both ends, A-Z lower-cased; an empty key: zero."""
    digest, out = xxhash.xxh64_intdigest, []
    for line in text.encode("utf-8", "replace").split(b"\n"):
        key = line.strip(_BLANK).lower()
        out.append((digest(key) or 1) if key else 0)
    return np.array(out, U)


def _partials(docs: DataFrame) -> DataFrame:
    """hash, n_docs, first_id, first_at for each hash of a slice of texts: pre-aggregated before the exchange, so a line in a third of all documents costs one row a slice."""

    def step(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part, texts in text_slices(batch):
                ids = part.column("doc_id").to_pylist()
                own = [np.unique(line_keys(t), return_index=True) for t in texts]
                if not own:
                    continue
                h, at = np.concatenate([k for k, _ in own]), np.concatenate([i for _, i in own])
                doc = np.repeat(np.array([-(2**63) if i is None else i for i in ids], np.int64), [len(k) for k, _ in own])
                order = np.lexsort((at, doc, h))
                order = order[h[order] != 0]
                h, at, doc = h[order], at[order], doc[order]
                new = np.flatnonzero(np.concatenate([[True], h[1:] != h[:-1]])) if len(h) else np.zeros(0, np.int64)
                yield pa.record_batch({"hash": h[new].view(np.int64), "n_docs": np.diff(np.append(new, len(h))).astype(np.int64), "first_id": doc[new], "first_at": at[new].astype(np.int64)})

    return documents(docs).mapInArrow(step, "hash long, n_docs long, first_id long, first_at long")


def repeated_lines(docs: DataFrame, min_docs: int) -> DataFrame:
    """hash, n_docs, first_id, first_at of the line keys found in at least min_docs documents (rows).

    Partial rows go to equal ranges of the hash (known bounds: no sampling pass), are sorted by document and position, and streamed; the
    first row of a hash is its first occurrence."""
    n = partitions(docs.sparkSession)
    dealt = _partials(docs).repartitionById(n, (F.shiftrightunsigned("hash", 33) * n / F.lit(1 << 31)).cast("int")).sortWithinPartitions("hash", "first_id", "first_at")

    def step(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[np.ndarray] | None = None
        for batch in batches:
            cols = [np.asarray(batch.column(c)) for c in range(4)]
            if held is not None:
                cols = [np.concatenate(x) for x in zip(held, cols)]
            if not len(cols[0]):
                continue
            new = np.flatnonzero(np.concatenate([[True], cols[0][1:] != cols[0][:-1]]))
            total = np.add.reduceat(cols[1], new)
            held = [c[new[-1] : new[-1] + 1].copy() for c in cols]
            held[1][0] = total[-1]
            yield out(cols, new[:-1], total[:-1])
        if held is not None:
            yield out(held, np.array([0]), held[1])

    def out(cols: list[np.ndarray], at: np.ndarray, total: np.ndarray) -> pa.RecordBatch:
        keep = total >= min_docs
        return pa.record_batch({"hash": cols[0][at][keep], "n_docs": total[keep], "first_id": cols[2][at][keep], "first_at": cols[3][at][keep]})

    return dealt.mapInArrow(step, "hash long, n_docs long, first_id long, first_at long")


def _mark(texts: list[str], ids: list, keys: np.ndarray, first_id: np.ndarray, first_at: np.ndarray, keep_first: bool) -> list[np.ndarray]:
    """Which lines of each text stay. keys are sorted."""
    out = []
    for t, i in zip(texts, ids):
        h = line_keys(t)
        if len(keys):
            at = np.minimum(np.searchsorted(keys, h), len(keys) - 1)
            drop = keys[at] == h
            if keep_first:
                drop &= ~((first_id[at] == (-(2**63) if i is None else i)) & (first_at[at] == np.arange(len(h))))
        else:
            drop = np.zeros(len(h), bool)
        out.append(~drop)
    return out


def bitmap(keep: np.ndarray) -> bytes:
    return zlib.compress(np.packbits(keep).tobytes(), 1)


def unpacked(packed: bytes, n_lines: int) -> np.ndarray:
    return np.unpackbits(np.frombuffer(zlib.decompress(packed), np.uint8), count=n_lines).astype(bool)


def kept_lines(text: str, keep: np.ndarray) -> str:
    return text if keep.all() else "\n".join([x for x, k in zip(text.split("\n"), keep.tolist()) if k])


def keep_bitmaps(docs: DataFrame, min_docs: int = 10, keep_first: bool = False, columns: tuple[str, ...] = (), broadcast_keys: int = BROADCAST_KEYS, extra: tuple[str, Callable] | None = None) -> DataFrame:
    """doc_id, n_lines, n_dropped, keep_bitmap (zlib of packed bits) and the given columns of docs, for every row.

    `extra`: a column more, (name and type, function of texts and keep flags), made in the same pass: a pass of its own would need workers of its own.

    A document is a row. Keys of one code point or more in at least min_docs documents lose all their lines, or all but the first occurrence
    (least doc_id, then position; of rows that repeat an id and a line's place, each keeps it). Null or empty text: one empty line, kept.
    The repeated keys are counted first: up to `broadcast_keys` they go to the workers, else lines are joined by hash and bitmaps by document."""
    spark = docs.sparkSession
    found = cut(repeated_lines(docs, min_docs))
    small_batches(spark)
    own = {"_id": F.col("doc_id").cast("long").alias("_id"), "_text": F.coalesce(F.col("text"), F.lit("")).alias("_text")}
    source = docs.select(*own.values(), *[F.col(c) for c in columns])
    kinds = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in source.schema.fields[2:])
    out_schema = "doc_id long, n_lines long, n_dropped long, keep_bitmap binary" + (f", {kinds}" if kinds else "") + (f", {extra[0]}" if extra else "")

    def answer(part: pa.RecordBatch, texts: list[str], keeps: list[np.ndarray]) -> pa.RecordBatch:
        own = [part.column("_id"), pa.array([len(k) for k in keeps], pa.int64()), pa.array([int(len(k) - k.sum()) for k in keeps], pa.int64()), pa.array([bitmap(k) for k in keeps], pa.binary())]
        more = [pa.array(extra[1](texts, keeps))] if extra else []
        return pa.record_batch([*own, *[part.column(c) for c in columns], *more], ["doc_id", "n_lines", "n_dropped", "keep_bitmap", *columns, *[extra[0].split()[0] for _ in more]])

    if found.count() <= broadcast_keys:
        rows = found.select("hash", "first_id", "first_at").toPandas()
        order = np.argsort(rows["hash"].to_numpy().view(U), kind="stable")
        held = spark.sparkContext.broadcast(tuple(rows[c].to_numpy()[order] for c in ("hash", "first_id", "first_at")))

        whole = "_row" in columns  # a whole row brings its text along
        if whole:
            source = docs.select(own["_id"], *[F.col(c) for c in columns])

        def step(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            keys, first_id, first_at = held.value
            for batch in batches:
                for part, texts in text_slices(batch, "_row.text" if whole else "_text"):
                    yield answer(part, texts, _mark(texts, part.column("_id").to_pylist(), keys.view(U), first_id, first_at, keep_first))

        return source.mapInArrow(step, out_schema)

    def lines(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part, texts in text_slices(batch, "_text"):
                keys = [line_keys(t) for t in texts]
                n = [len(k) for k in keys]
                yield pa.record_batch({"hash": np.concatenate(keys).view(np.int64), "id": pa.array(np.repeat(np.asarray(part.column("_id").fill_null(-(2**63))), n)), "same": pa.array(np.repeat(np.asarray(part.column("_same")), n)), "at": np.concatenate([np.arange(x) for x in n])})

    source = source.withColumn("_same", F.xxhash64("_text"))
    each = source.select("_id", "_text", "_same").dropDuplicates(["_id", "_same"]).mapInArrow(lines, "hash long, id long, same long, at long")
    dropped = each.join(found, "hash")
    if keep_first:
        dropped = dropped.where("not (id = first_id and at = first_at)")
    # a document's dropped places are bounded by its own lines
    places = dropped.groupBy("id", "same").agg(F.collect_list("at").alias("_places"))
    joined = source.join(places, (F.coalesce("_id", F.lit(-(2**63))) == places["id"]) & (source["_same"] == places["same"]), "left").select("_id", "_text", "_places", *columns)

    def mark(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part, texts in text_slices(batch, "_text"):
                keeps = []
                for t, p in zip(texts, part.column("_places").to_pylist()):
                    keep = np.ones(t.count("\n") + 1, bool)
                    keep[p or []] = False
                    keeps.append(keep)
                yield answer(part, texts, keeps)

    return joined.mapInArrow(mark, out_schema)


def drop_lines(docs: DataFrame, min_docs: int = 10, keep_first: bool = True) -> DataFrame:
    """docs with the texts' repeated lines gone and n_chars, where there is one, counted anew; columns and rows stay as they are."""
    # the whole row travels as one struct: no column of docs can clash with the operator's
    rows = docs.select("doc_id", "text", F.struct(*[F.col(c) for c in docs.columns]).alias("_row"))
    rest = lambda texts, keeps: pa.array([None if k.all() else kept_lines(t, k) for t, k in zip(texts, keeps)], pa.string())
    out = keep_bitmaps(rows, min_docs, keep_first, columns=("_row",), extra=("_new string", rest))
    changed = F.col("n_dropped") > 0
    fresh = {"text": F.when(changed, F.col("_new")).otherwise(F.col("_row.text")), "n_chars": F.when(changed, F.length("_new").cast("long")).otherwise(F.col("_row.n_chars").cast("long")) if "n_chars" in docs.columns else None}
    return out.select(*[(fresh[c] if fresh.get(c) is not None else F.col("_row").getField(c)).alias(c) for c in docs.columns])


def op6(spark: SparkSession, sf_dir: str) -> DataFrame:
    digest = lambda texts, keeps: [hashlib.sha256(kept_lines(t, k).encode("utf-8", "replace")).hexdigest() for t, k in zip(texts, keeps)]
    marked = keep_bitmaps(table(spark, sf_dir, "documents"), extra=("kept_sha256 string", digest))
    return marked.select("doc_id", "n_lines", "n_dropped", "kept_sha256")


_BLANKS = "chr(32) || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)"
ORACLE = f"""
WITH d AS (SELECT doc_id, row_number() OVER () AS r, string_split(coalesce(text, ''), chr(10)) AS lines FROM documents),
k AS (SELECT *, list_transform(lines, lambda x: translate(trim(x, {_BLANKS}), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')) AS keys FROM d),
u AS (SELECT r, unnest(list_distinct(keys)) AS key FROM k),
f AS (SELECT list(key) AS often FROM (SELECT key FROM u WHERE key <> '' GROUP BY key HAVING count(*) >= 10)),
m AS (SELECT doc_id, lines, list_filter(lines, lambda x, i: NOT list_contains(coalesce(often, CAST([] AS VARCHAR[])), keys[i])) AS kept FROM k, f)
SELECT doc_id, CAST(len(lines) AS BIGINT) AS n_lines, CAST(len(lines) - len(kept) AS BIGINT) AS n_dropped, sha256(array_to_string(kept, chr(10))) AS kept_sha256 FROM m
"""
