"""Benchmark decontamination: SimHash of item-sized windows, multi-index Hamming blocks, then exact weighted-shingle similarity."""

from __future__ import annotations

from bisect import bisect_left
from collections import Counter, defaultdict
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from revnn.llm.common import cut, partitions, slices, small_batches, table, text_slices
from revnn.llm.words import MARKS, SIGNS, Words, mix, pack_bits, votes

U = np.uint64
SHINGLE, SIMILARITY = 5, 0.8
#: At similarity 0.8 fingerprints differ in 10 bits on average (deviation 3). A pair within 23 of 64 differs in at most 2 in one of 8 octets.
RADIUS, OCTETS = 23, 8
#: Items of one block of the benchmark, about: its octet table has 8 x 256 flags an item.
ITEMS_AT_ONCE = 2_048
#: Candidate documents of one group, about; a block with more of them goes to several groups, each with a copy of its items.
DOCUMENTS_AT_ONCE = 4_096
#: Bits of the filter of benchmark shingles: 64 a word, between these bounds (32 MB at most), and bits that a shingle sets: one shingle in 10^7 passes
#: by chance. Beyond the upper bound more documents are candidates, and no leak is lost.
LEAST_BITS, MOST_BITS, PROBES = 1 << 16, 1 << 28, 6
#: Windows that are compared with a block's items at once.
WINDOWS = 1_024
_NEAR = [np.array([v for v in range(256) if bin(u ^ v).count("1") <= RADIUS // OCTETS]) for u in range(256)]


def _weights(w: Words, at: np.ndarray, size: int) -> np.ndarray:
    """A shingle weighs as much as its words have bytes: long words say more than function words."""
    total = np.concatenate([[0], np.cumsum(w.end - w.start)])
    return (total[at + size] - total[at]).astype(float)


@dataclass
class Items:
    """One block of the benchmark. Items shorter than a shingle are compared whole, as one shingle of their own size."""

    ids: list[int]
    words: np.ndarray
    fingerprints: np.ndarray
    bags: list[dict]
    shingles: dict[int, tuple[np.ndarray, np.ndarray, np.ndarray]]  # size: sorted hashes, flags by low bits, items that have them
    octets: np.ndarray  # OCTETS x 256 x items


_FLAGS = 1 << 20


def _signs(h: np.ndarray) -> np.ndarray:
    return SIGNS[h.astype(">u8").view(np.uint8).reshape(-1, 8)].reshape(-1, 64)


def build(items: list[tuple[int, str]]) -> Items:
    w = Words([t.lower() for _, t in items], MARKS)
    n = np.diff(w.first)
    good = np.flatnonzero(n)
    size = np.minimum(n, SHINGLE)
    bags: list[dict] = [{} for _ in items]
    total = np.zeros((len(items), 64))
    shingles = {}
    for s in sorted(set(size[good].tolist())):
        h, at = w.shingles(s)
        mine = size[w.text[at]] == s
        h, at = h[mine], at[mine]
        owner, weight = w.text[at], _weights(w, at, s)
        total += votes(h, owner, len(items), weight)
        for x, i, y in zip(h.tolist(), owner.tolist(), weight.tolist()):
            bags[i][x] = bags[i].get(x, 0.0) + y
        order = np.argsort(h, kind="stable")
        flags = np.zeros(_FLAGS, bool)
        flags[(h & U(_FLAGS - 1)).astype(np.int64)] = True
        shingles[s] = (h[order], flags, owner[order])
    fp = pack_bits(total > 0)
    octets = np.zeros((OCTETS, 256, len(items)), bool)
    for i in good:
        for k, u in enumerate(fp[i : i + 1].astype(">u8").view(np.uint8)):
            octets[k, _NEAR[u], i] = True
    return Items([i for i, _ in items], n, fp, bags, shingles, octets)


def similarity(a: dict, b: dict) -> float:
    """Weighted Jaccard of two bags of shingles."""
    both = sum(min(x, b[k]) for k, x in a.items() if k in b)
    return both / max(sum(a.values()) + sum(b.values()) - both, 1e-12)


def _in_document(items: Items, s: int, h: np.ndarray, weight: np.ndarray, hits: np.ndarray, n_words: int, radius: int = RADIUS) -> list[tuple]:
    """(item, first word, end word, distance, similarity) of the windows of one document near places that share a shingle with the benchmark.

    A window as similar as 0.8 shares a shingle, so windows without one need no fingerprint."""
    keys, _, owners = items.shingles[s]
    around: dict[int, list[int]] = defaultdict(list)
    for p in hits.tolist():
        a, b = np.searchsorted(keys, h[p], "left"), np.searchsorted(keys, h[p], "right")
        for w in {int(items.words[i]) for i in owners[a:b]}:
            around[w].append(p)
    found = []
    for size, places in around.items():
        span = min(size, n_words) - s + 1  # shingles of a window
        last = len(h) - span
        starts = np.unique(np.concatenate([np.arange(max(0, p - span + 1), min(p, last) + 1) for p in places]))
        # runs of neighbouring starts share one running sum
        for run in np.split(starts, np.flatnonzero(np.diff(starts) > 1) + 1):
            lo, hi = run[0], run[-1] + span
            sums = np.zeros((hi - lo + 1, 64))
            np.cumsum(_signs(h[lo:hi]) * weight[lo:hi, None], axis=0, out=sums[1:])
            fp = pack_bits(sums[run - lo + span] - sums[run - lo] > 0)
            octet = fp.astype(">u8").view(np.uint8).reshape(-1, 8)
            own = np.flatnonzero(items.words == size)
            for first in range(0, len(run), WINDOWS):
                part = slice(first, first + WINDOWS)
                near = np.zeros((len(run[part]), len(own)), bool)
                for k in range(OCTETS):
                    near |= items.octets[k][octet[part, k][:, None], own]
                near &= np.bitwise_count(fp[part][:, None] ^ items.fingerprints[own]) <= radius
                for x, j in zip(*np.nonzero(near)):
                    x, i = x + first, own[j]
                    distance = int(np.bitwise_count(fp[x] ^ items.fingerprints[i]))
                    bag: dict = Counter()
                    for key, y in zip(h[run[x] : run[x] + span].tolist(), weight[run[x] : run[x] + span].tolist()):
                        bag[key] += y
                    if (close := similarity(items.bags[i], bag)) >= SIMILARITY:
                        found.append((int(i), int(run[x]), int(run[x]) + min(size, n_words), distance, close))
    return found


def _best(found: list[tuple]) -> list[tuple]:
    """Of overlapping windows for one item the most similar (then the first)."""
    out: list[tuple] = []
    taken: dict[int, list[tuple[int, int]]] = defaultdict(list)  # of each item: windows kept so far, apart from each other, by place
    for x in sorted(found, key=lambda x: (x[0], -x[4], x[1])):
        held = taken[x[0]]
        at = bisect_left(held, (x[1], x[2]))
        if (at == len(held) or held[at][0] >= x[2]) and (not at or held[at - 1][1] <= x[1]):
            held.insert(at, (x[1], x[2]))
            out.append(x)
    return out


def _key(h: np.ndarray, size: int) -> np.ndarray:
    """Shingles of different sizes share no key but by chance."""
    return mix(h ^ U(size))


def _sizes(n_words: np.ndarray) -> np.ndarray:
    return np.minimum(n_words, SHINGLE)


def _item_keys(texts: list[str]) -> list[np.ndarray]:
    """Distinct keys of each item's shingles."""
    w = Words([t.lower() for t in texts], MARKS)
    n, out = np.diff(w.first), [np.zeros(0, U)] * len(texts)
    for s in sorted(set(_sizes(n[n > 0]).tolist())):
        h, at = w.shingles(s)
        for i in np.flatnonzero(_sizes(n) == s):
            out[i] = np.unique(_key(h[w.text[at] == i], s))
    return out


def _probe(keys: np.ndarray, i: int, bits: int) -> np.ndarray:
    """The i-th bit of each key in a filter of `bits` (a power of two)."""
    with np.errstate(over="ignore"):
        return ((keys + U(i) * (keys >> U(32) | U(1))) & U(bits - 1)).astype(np.int64)


def _filter(items: DataFrame) -> tuple[list[int], np.ndarray]:
    """Shingle sizes of the benchmark, and PROBES bits for each key: at most MOST_BITS in all, whatever the benchmark."""
    words = items.agg(F.sum(F.length("text"))).first()[0] or 0
    bits = min(max(1 << int(np.ceil(np.log2(64 * words / 6 + 1))), LEAST_BITS), MOST_BITS)

    def step(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for _, texts in text_slices(batch):
                w = Words([t.lower() for t in texts], MARKS)
                n = np.diff(w.first)
                keys = np.concatenate([np.zeros(0, U), *_item_keys(texts)])
                keys = np.unique(np.concatenate([_probe(keys, i, bits) for i in range(PROBES)]))
                word, new = np.unique(keys >> 6, return_index=True)
                on = np.bitwise_or.reduceat(U(1) << (keys & 63).astype(U), new) if len(new) else np.zeros(0, U)
                sizes = np.unique(_sizes(n[n > 0])).astype(np.int64)
                yield pa.record_batch({"word": np.concatenate([word, -sizes]), "bits": np.concatenate([on.view(np.int64), np.zeros(len(sizes), np.int64)])})

    rows = items.select("text").mapInArrow(step, "word long, bits long").groupBy("word").agg(F.bit_or("bits").alias("bits")).toArrow()
    word, on = rows.column("word").to_numpy(), rows.column("bits").to_numpy()
    flags = np.zeros(bits >> 6, np.int64)
    flags[word[word >= 0]] = on[word >= 0]
    return sorted((-word[word < 0]).tolist()), flags.view(np.uint8)


def _candidates(rows: DataFrame, items: DataFrame) -> DataFrame:
    """row, id, text, keys of the documents that share a shingle with the benchmark (or, by chance, the filter's bit of one)."""
    held = rows.sparkSession.sparkContext.broadcast(_filter(items))

    def step(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sizes, flags = held.value
        bits = len(flags) * 8
        for batch in batches:
            for part, texts in text_slices(batch):
                w, keys, owner = Words([t.lower() for t in texts], MARKS), [np.zeros(0, U)], [np.zeros(0, np.int64)]
                for s in sizes:
                    h, at = w.shingles(s)
                    k = _key(h, s)
                    hit = np.arange(len(k))
                    for i in range(PROBES):  # few are left after the first
                        bit = _probe(k[hit], i, bits)
                        hit = hit[(flags[bit >> 3] >> (bit & 7).astype(np.uint8) & 1).astype(bool)]
                    keys.append(k[hit])
                    owner.append(w.text[at[hit]])
                key, own = np.concatenate(keys), np.concatenate(owner)
                docs = np.unique(own)
                if len(docs):
                    found = [np.unique(key[own == d]).view(np.int64) for d in docs]
                    yield pa.record_batch([*[part.column(c).take(pa.array(docs)) for c in ("id", "text")], pa.array(found, pa.list_(pa.int64()))], ["id", "text", "keys"])

    return rows.mapInArrow(step, "id long, text string, keys array<long>").withColumn("row", F.monotonically_increasing_id())


def _matches(items: Items, ids: list, texts: list[str], radius: int) -> list[tuple]:
    """(id, item, first word, end word, distance, similarity) of the leaks in some documents."""
    rows = []
    w = Words([t.lower() for t in texts], MARKS)
    for s, (keys, flags, _) in items.shingles.items():
        h, at = w.shingles(s)
        maybe = np.flatnonzero(flags[(h & U(_FLAGS - 1)).astype(np.int64)])
        maybe = maybe[keys[np.minimum(np.searchsorted(keys, h[maybe]), len(keys) - 1)] == h[maybe]]
        owner = w.text[at]
        weight = _weights(w, at, s) if len(maybe) else None
        for d in np.unique(owner[maybe]).tolist():
            a, b = np.searchsorted(owner, d, "left"), np.searchsorted(owner, d, "right")
            hits = maybe[(maybe >= a) & (maybe < b)] - a
            for i, lo, hi, distance, close in _best(_in_document(items, s, h[a:b], weight[a:b], hits, int(w.first[d + 1] - w.first[d]), radius)):
                rows.append((ids[d], items.ids[i], lo, hi, distance, close))
    return rows


LEAK = "id long, item_id long, word_start long, word_end long, distance long, similarity double"


def _find(rows: DataFrame, benchmark: DataFrame, items_at_once: int, documents_at_once: int, radius: int) -> DataFrame:
    """The columns of LEAK, a row for each leak. Input: id, text.

    Documents pass once, through a filter of benchmark shingles of bounded size. What it lets through is written down and dealt to the blocks of
    the benchmark that hold one of its shingles, by an equi-join on them; a block with many documents is copied to several groups. A task
    streams its groups: first the items of a block, then documents."""
    spark = rows.sparkSession
    small_batches(spark)
    items = benchmark.select(F.col("item_id").cast("long").alias("id"), "text").where("text is not null and text <> ''")
    blocks = max(1, -(-items.count() // items_at_once))
    items = items.withColumn("block", F.pmod(F.xxhash64("id", "text"), F.lit(blocks)))
    found = cut(_candidates(rows, items))

    def keys_of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part, texts in text_slices(batch):
                own = _item_keys(texts)
                yield pa.record_batch({"key": np.concatenate(own).view(np.int64), "block": np.repeat(np.asarray(part.column("block")), [len(k) for k in own])})

    if blocks == 1:
        pairs = found.select("row", F.lit(0).cast("long").alias("block"))
    else:
        where = items.select("text", "block").mapInArrow(keys_of, "key long, block long").distinct()
        pairs = cut(found.select("row", F.explode("keys").alias("key")).join(where, "key").select("row", "block").distinct())
    # a row for each block: the benchmark's size over items_at_once
    groups = F.broadcast(pairs.groupBy("block").agg(F.ceil(F.count("*") / documents_at_once).alias("groups")))
    texts = found.select("row", "id", "text").join(pairs, "row") if blocks > 1 else found.select("row", "id", "text", F.lit(0).cast("long").alias("block"))
    docs = texts.join(groups, "block").select("block", F.pmod(F.xxhash64("row"), "groups").alias("salt"), F.lit(True).alias("is_doc"), "id", "text")
    copies = items.join(groups, "block").select("block", F.explode(F.sequence(F.lit(0).cast("long"), F.col("groups") - 1)).alias("salt"), F.lit(False).alias("is_doc"), "id", "text")
    dealt = docs.unionByName(copies).repartition(partitions(spark), "block", "salt").sortWithinPartitions("block", "salt", "is_doc", "id", "text")

    def step(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        group, waiting, known = None, [], None
        for batch in batches:
            place = list(zip(batch.column("block").to_pylist(), batch.column("salt").to_pylist(), batch.column("is_doc").to_pylist()))
            cuts = [0, *[i for i in range(1, len(place)) if place[i] != place[i - 1]], len(place)]
            for a, b in zip(cuts[:-1], cuts[1:]):
                if a == b:
                    continue
                if place[a][:2] != group:
                    group, waiting, known = place[a][:2], [], None
                part = batch.slice(a, b - a)
                ids, size = part.column("id").to_pylist(), np.asarray(pa.compute.binary_length(part.column("text")))
                if not place[a][2]:
                    waiting += zip(ids, part.column("text").to_pylist())
                    continue
                known = known or build(waiting)
                for lo, hi in slices(size):
                    if out := _matches(known, ids[lo:hi], part.column("text").slice(lo, hi - lo).to_pylist(), radius):
                        yield pa.record_batch([pa.array(x, k) for x, k in zip(zip(*out), [pa.int64()] * 5 + [pa.float64()])], ["id", "item_id", "word_start", "word_end", "distance", "similarity"])

    return dealt.mapInArrow(step, LEAK)


def leaks(docs: DataFrame, benchmark: DataFrame, items_at_once: int = ITEMS_AT_ONCE, documents_at_once: int = DOCUMENTS_AT_ONCE, radius: int = RADIUS) -> DataFrame:
    """A row for each leak: doc_id, item_id, word_start, word_end, distance, similarity; documents without one have no row.

    Words are runs of letters and digits, lower-cased. Null or empty texts, on either side, match nothing; repeated rows, on either side, each
    count; null ids stay null; no documents or no items, no rows; other columns are left out."""
    rows = docs.select(F.col("doc_id").cast("long").alias("id"), F.coalesce("text", F.lit("")).alias("text"))
    return _find(rows, benchmark, items_at_once, documents_at_once, radius).withColumnRenamed("id", "doc_id")


#: Numbers of leaking rows up to this many go to every worker; more are joined by hash.
BROADCAST_ROWS = 1_000_000


def drop_leaking(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """docs without the rows whose text holds a benchmark item; columns stay. Rows get numbers of their own, so rows without an id, or of one id, are told apart."""
    rows = cut(docs.select(F.monotonically_increasing_id().alias("row"), F.struct(*[F.col(c) for c in docs.columns]).alias("_row")))
    texts = rows.select(F.col("row").alias("id"), F.coalesce("_row.text", F.lit("")).alias("text"))
    bad = cut(_find(texts, benchmark, ITEMS_AT_ONCE, DOCUMENTS_AT_ONCE, RADIUS).select(F.col("id").alias("row")).distinct())
    bad = F.broadcast(bad) if bad.count() <= BROADCAST_ROWS else bad
    return rows.join(bad, "row", "left_anti").select(*[F.col("_row").getField(c).alias(c) for c in docs.columns])


def op4(spark: SparkSession, sf_dir: str) -> DataFrame:
    return leaks(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
