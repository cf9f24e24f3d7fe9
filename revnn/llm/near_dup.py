"""Near-duplicates. op9: SimHash fingerprints of word shingles, pigeonhole block tables, Hamming check, components. keep_one: shingle sets, several fingerprints of each in block tables, Hamming check, exact similarity, components."""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from revnn.llm.common import cut, documents, partitions, small_batches, table, text_slices
from revnn.llm.components import components, thinned
from revnn.llm.hamming import near_links, star_links
from revnn.llm.words import SPACES, Words, hex16, mix, pack_bits, votes

SEED = 42
U = np.uint64
#: SimHash fingerprints of a set, each under hashes of its own, and the blocks of each: every block is a table. Equal sizes at a Jaccard similarity of 0.8 differ in 15.1 % of the bits,
#: so such a pair agrees on none of the 80 blocks with probability 4e-5, and differs in more than RADIUS of the first CHECKED fingerprints' 192 bits with probability 7e-6. Unlike sets agree so far with probability 8e-11 (38 of 128 bits: 3e-6, and 2e-4 where a block is among them, which joined thousands of unlike sets in one group at 0.5 GB).
FINGERPRINTS, BLOCKS, CHECKED, RADIUS = 16, 5, 3, 52
#: Sets this small have too few values for their fingerprints to be near: they meet by their least values instead, which finds all similar pairs.
TINY = 16
_EDGES = [round(64 * i / BLOCKS) for i in range(BLOCKS + 1)]
_KEYS = mix(np.arange(1, 2 * FINGERPRINTS + 1, dtype=U) * U(0x9E3779B97F4A7C15))
_FLIPS, _FACTORS = _KEYS[::2], _KEYS[1::2] | U(1)
#: Row numbers up to this many (8 to 24 bytes each) go to every worker; more are joined by hash.
BROADCAST_ROWS = 1_000_000


def simhash(texts: list[str], shingle: int) -> np.ndarray:
    """A bit is 1 if it is set in over half of the XXH64 values of the text's shingles, repeats included.

    Only A-Z are lower-cased, only ASCII white space parts words; fewer words than a shingle: the whole sequence; no word: zero."""
    digest, hashes, sizes = xxhash.xxh64_digest, [], []
    for t in texts:
        w = t.encode("utf-8", "replace").lower().split()
        if not w:
            sizes.append(0)
            continue
        if len(w) <= shingle:
            hashes.append(digest(b" ".join(w), SEED))
            sizes.append(1)
            continue
        whole = b" ".join(w)
        ends = np.cumsum([len(x) + 1 for x in w]) - 1
        last = ends[shingle - 1 :].tolist()
        hashes += [digest(whole[a:b], SEED) for a, b in zip([0, *(ends[: -shingle] + 1).tolist()], last)]
        sizes.append(len(last))
    h = np.frombuffer(b"".join(hashes), ">u8").astype(np.uint64)
    return pack_bits(votes(h, np.repeat(np.arange(len(texts)), sizes), len(texts)) > 0)


def fingerprints(docs: DataFrame, shingle: int = 3) -> DataFrame:
    """doc_id, fp (signed long)."""

    def step(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part, texts in text_slices(batch):
                yield pa.record_batch({"doc_id": part.column("doc_id"), "fp": pa.array(simhash(texts, shingle).view(np.int64))})

    return documents(docs).mapInArrow(step, "doc_id long, fp long")


def near_duplicates(docs: DataFrame, shingle: int = 3, radius: int = 2, blocks: int = 6) -> DataFrame:
    """doc_id, fp, component_id (smallest doc_id reachable over fingerprints within `radius` bits), one row for each row of docs.

    Equal fingerprints become one node before any exchange by block, so copies, however many, cost one row. Empty texts share
    fingerprint zero; rows repeated in docs are repeated here; a null doc_id counts as the largest, and as id only where all are null; no documents, no rows."""
    marked = cut(fingerprints(docs, shingle))
    nodes = marked.groupBy("fp").agg(F.min("doc_id").alias("node"))
    nodes = cut(nodes.withColumn("node", F.coalesce("node", F.lit(2**63 - 1))))
    roots = components(star_links(nodes, radius, blocks))
    named = nodes.join(roots, "node", "left").select("fp", F.coalesce("root", "node").alias("component_id"))
    return marked.join(named, "fp").select("doc_id", "fp", "component_id")


def shingle_sets(texts: list[str], shingle: int) -> list[np.ndarray]:
    """Sorted distinct hashes of each text's runs of `shingle` words (A-Z lower-cased, parted by ASCII white space); fewer words: the whole sequence; no word: none."""
    w = Words(texts, SPACES)
    h, at = w.shingles(shingle)
    ends = np.searchsorted(at, w.first)
    out = []
    for i, (a, b) in enumerate(zip(w.first[:-1], w.first[1:])):
        if 0 < b - a < shingle:
            out.append(np.array([xxhash.xxh64_intdigest(w.hash[a:b].tobytes(), SEED)], U))
        else:
            out.append(np.unique(h[ends[i] : ends[i + 1]]))
    return out


def set_fingerprints(sets: list[np.ndarray]) -> np.ndarray:
    """FINGERPRINTS SimHash values of each set: a bit is 1 if it is set in over half of the values' hashes. The others' bits of a pair tell nothing of each other but how alike the sets are."""
    values, owner = np.concatenate([np.zeros(0, U), *sets]), np.repeat(np.arange(len(sets)), [len(s) for s in sets])
    out = np.empty((len(sets), FINGERPRINTS), U)
    with np.errstate(over="ignore"):
        for i in range(FINGERPRINTS):
            out[:, i] = pack_bits(votes(mix((values ^ _FLIPS[i]) * _FACTORS[i]), owner, len(sets)) > 0)
    return out


def least_values(s: np.ndarray, similarity: float) -> np.ndarray:
    """So many least values of a tiny (sorted) set that any set as similar has one of them among its own; none of larger sets."""
    return s[: len(s) - math.ceil(similarity * len(s) - 1e-9) + 1] if len(s) * similarity <= TINY else s[:0]


def candidates(nodes: DataFrame) -> DataFrame:
    """Links (a, b) whose components hold all candidate pairs. Input: node, fps, least.

    A fingerprint's block with its place is a key; values of one key that differ in RADIUS bits at most are linked. Tiny sets are linked by shared least values too."""
    blocks = lambda fp: F.array(*[F.shiftrightunsigned(fp, a).bitwiseAND(F.lit((1 << (b - a)) - 1)) for a, b in zip(_EDGES[:-1], _EDGES[1:])])
    rows = nodes.where(F.size("fps") > 0).select(F.flatten(F.transform("fps", blocks)).alias("key"), "node", *[F.get("fps", F.lit(i)).alias(f"sketch_{i}") for i in range(CHECKED)])
    near = near_links(rows, RADIUS)
    each = nodes.select("node", F.explode("least").alias("value"))
    shared = each.groupBy("value").agg(F.min("node").alias("b"), F.max("node").alias("most")).where("b < most").select("value", "b")
    return near.unionByName(each.join(shared, "value").where("node > b").select(F.col("node").alias("a"), "b"))


def classes(sets: list[np.ndarray], similarity: float) -> np.ndarray:
    """For each set the first one reachable over pairs whose Jaccard similarity is at least `similarity`, exactly.

    A search from each set not yet reached: a set is compared with those that are still unreached and fit in size, by its postings or by their elements, whichever are fewer."""
    n = len(sets)
    size = np.array([len(s) for s in sets])
    first = np.concatenate([[0], np.cumsum(size)])
    seen, ids = np.unique(np.concatenate(sets), return_inverse=True)
    order = np.argsort(ids, kind="stable")
    owner, start = np.repeat(np.arange(n), size)[order], np.searchsorted(ids[order], np.arange(len(seen) + 1))
    mark, label = np.zeros(len(seen), bool), np.full(n, -1)
    for i in range(n):
        if label[i] >= 0:
            continue
        label[i] = i
        stack = [i]
        while stack:
            p = stack.pop()
            left = np.flatnonzero((label < 0) & (size >= similarity * size[p] - 1e-6) & (size * similarity <= size[p] + 1e-6))
            if not len(left):
                continue
            own = ids[first[p] : first[p + 1]]
            if size[left].sum() < (start[own + 1] - start[own]).sum():
                mark[own] = True
                both = np.array([np.count_nonzero(mark[ids[first[q] : first[q + 1]]]) for q in left])
                mark[own] = False
            else:
                both = np.bincount(np.concatenate([owner[start[o] : start[o + 1]] for o in own]), minlength=n)[left]
            near = left[both / (size[left] + size[p] - both) >= similarity]
            label[near] = i
            stack += near.tolist()
    return label


def _small(df: DataFrame) -> DataFrame:
    """Marked for broadcast where it is counted to be small."""
    return F.broadcast(df) if df.count() <= BROADCAST_ROWS else df


def _exact_links(members: DataFrame, similarity: float) -> DataFrame:
    """node, root of every member that is not the first of its class. Input: root, node, shingles (binary); a group of one root is compared in one task, which holds its sets."""
    dealt = members.repartition(partitions(members.sparkSession), "root").sortWithinPartitions("root", "node")

    def out(nodes: list[int], sets: list[bytes]) -> pa.RecordBatch:
        at = classes([np.frombuffer(s, U) for s in sets], similarity)
        moved = np.flatnonzero(at != np.arange(len(at)))
        own = np.array(nodes, np.int64)
        return pa.record_batch({"node": own[moved], "root": own[at[moved]]})

    def step(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        root, nodes, sets = None, [], []
        for batch in batches:
            for r, n, s in zip(*[batch.column(c).to_pylist() for c in ("root", "node", "shingles")]):
                if r != root and nodes:
                    yield out(nodes, sets)
                    nodes, sets = [], []
                root = r
                nodes.append(n)
                sets.append(s)
        if nodes:
            yield out(nodes, sets)

    return dealt.select("root", "node", "shingles").mapInArrow(step, "node long, root long")


def similar_rows(rows: DataFrame, shingle: int = 5, similarity: float = 0.8) -> DataFrame:
    """row, doc_id, node (a hash of the set), component (a node) for every row: components over pairs of texts whose sets of `shingle`-word runs have a Jaccard similarity of at least `similarity`.

    Input: row (a stable long), _row (a struct with doc_id and text). Equal sets become one node before any exchange by block; texts without a
    word are one node. Nodes whose fingerprints are near are candidates; the sets of linked candidates only are made again and compared exactly."""
    small_batches(rows.sparkSession)

    def step(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part, texts in text_slices(batch):
                sets = shingle_sets(texts, shingle)
                full = [i for i, s in enumerate(sets) if len(s)]
                fps: list = [[] for _ in sets]
                for i, x in zip(full, set_fingerprints([sets[i] for i in full]).view(np.int64)):
                    fps[i] = x
                least = [least_values(s, similarity).view(np.int64) for s in sets]
                key = np.array([xxhash.xxh64_intdigest(s.tobytes(), SEED) for s in sets], U).view(np.int64)
                longs = pa.list_(pa.int64())
                yield pa.record_batch({"row": part.column("row"), "doc_id": part.column("doc_id"), "node": key, "fps": pa.array(fps, longs), "least": pa.array(least, longs)})

    source = rows.select("row", F.col("_row.doc_id").cast("long").alias("doc_id"), F.col("_row.text").alias("text"))
    marked = cut(source.mapInArrow(step, "row long, doc_id long, node long, fps array<long>, least array<long>"))
    nodes = cut(marked.groupBy("node").agg(F.min("row").alias("row"), F.first("fps").alias("fps"), F.first("least").alias("least")))
    loose = cut(components(thinned(candidates(nodes))))
    loose = loose.unionByName(loose.select(F.col("root").alias("node"), "root").distinct())
    wanted = cut(loose.join(nodes.select("node", "row"), "node"))

    def again(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part, texts in text_slices(batch):
                yield pa.record_batch({"root": part.column("root"), "node": part.column("node"), "shingles": pa.array([s.tobytes() for s in shingle_sets(texts, shingle)], pa.binary())})

    texts = source.select("row", "text").join(_small(wanted), "row").select("root", "node", "text")
    exact = cut(_exact_links(texts.mapInArrow(again, "root long, node long, shingles binary"), similarity))
    return marked.join(exact, "node", "left").select("row", "doc_id", "node", F.coalesce("root", "node").alias("component"))


def keep_one(docs: DataFrame, shingle: int = 5, similarity: float = 0.8) -> DataFrame:
    """docs without all but one row of each group of similar texts: that of smallest doc_id (a null one is the largest), then of the smallest hash of its shingles, then the first; columns stay as they are.

    Rows get numbers of their own, so rows without a doc_id, or of one doc_id, are told apart."""
    rows = cut(docs.select(F.monotonically_increasing_id().alias("row"), F.struct(*[F.col(c) for c in docs.columns]).alias("_row")))
    found = cut(similar_rows(rows, shingle, similarity))
    place = F.struct(F.col("doc_id").isNull().alias("no_id"), "doc_id", "node", "row")
    groups = found.groupBy("component").agg(F.min(place).alias("least"), F.count("*").alias("n")).where("n > 1").select("component", F.col("least.row").alias("kept"))
    gone = cut(found.join(groups, "component").where("row <> kept").select("row"))
    return rows.join(_small(gone), "row", "left_anti").select(*[F.col("_row").getField(c).alias(c) for c in docs.columns])


def op9(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = near_duplicates(table(spark, sf_dir, "documents"))
    return found.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")
