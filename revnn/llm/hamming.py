"""Block tables over 64-bit fingerprints: pairs within a Hamming radius agree on whole blocks, so an equi-join on blocks finds all of them."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType

from revnn.llm.common import cut, partitions
from revnn.llm.words import mix

U = np.uint64


def block_masks(blocks: int, radius: int) -> list[int]:
    """Bit masks of the kept blocks, one a table. A pair within radius touches at most `radius` blocks, so it agrees on the others in one table at least."""
    edges = [round(64 * i / blocks) for i in range(blocks + 1)]
    one = [((1 << edges[i + 1]) - (1 << edges[i])) for i in range(blocks)]
    return [sum(one[i] for i in kept) for kept in combinations(range(blocks), blocks - radius)]


def signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def keyed(df: DataFrame, fingerprint: str, masks: list[int]) -> DataFrame:
    """A row for each table: block_table and block_key beside the columns of df."""
    key: Column = F.array(*[F.struct(F.lit(i).alias("block_table"), F.col(fingerprint).bitwiseAND(F.lit(signed(m))).alias("block_key")) for i, m in enumerate(masks)])
    return df.withColumn("_block", F.explode(key)).select(*df.columns, "_block.block_table", "_block.block_key")


def search_radius(index: DataFrame, queries: DataFrame, radius: int = 3, blocks: int = 6) -> DataFrame:
    """All pairs (query_fp, fp, distance) of distinct values within the radius; both inputs have a long column fp.

    Values are made distinct first, so copies cost one row; members are found by joining the value. Empty inputs give no rows, null values are left out."""
    masks = block_masks(blocks, radius)
    left = keyed(queries.select(F.col("fp").alias("query_fp")).where("query_fp is not null").distinct(), "query_fp", masks)
    right = keyed(index.select("fp").where("fp is not null").distinct(), "fp", masks)
    near = F.bit_count(F.col("query_fp").bitwiseXOR(F.col("fp")))
    return left.join(right, ["block_table", "block_key"]).where(near <= radius).select("query_fp", "fp", near.cast("int").alias("distance")).distinct()


def least_roots(n: int, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Smallest index connected to each of n indices by the links a-b."""
    root = np.arange(n)
    while True:
        low = np.minimum(root[a], root[b])
        before = root.copy()
        np.minimum.at(root, a, low)
        np.minimum.at(root, b, low)
        root = root[root]
        if (root == before).all():
            return root


def _links(fp: np.ndarray, free: int, radius: int) -> tuple[np.ndarray, np.ndarray]:
    """Links of one large group, without its pairs: values that agree outside at most `radius` masked free bits lie within the radius of each other, and each pair within it agrees under one such mask."""
    bits = [U(1 << i) for i in range(64) if free >> i & 1]
    masks = [U(0)] + [sum(c, U(0)) for r in range(1, radius + 1) for c in combinations(bits, r)]
    out_a, out_b = [], []
    for m in masks:
        rest = fp & ~m
        order = np.argsort(rest, kind="stable")
        same = np.flatnonzero(rest[order][1:] == rest[order][:-1])
        out_a.append(order[same])
        out_b.append(order[same + 1])
    return np.concatenate(out_a), np.concatenate(out_b)


#: Groups up to this size compare all their pairs inside numpy; larger ones go by masks. Both are exact.
PAIRWISE = 128


def _differ(sketch: np.ndarray, p: np.ndarray, q: np.ndarray) -> np.ndarray:
    """Differing bits of columns p and q: 255 at most are counted, which up to three longs cannot exceed."""
    return sum(np.bitwise_count(s[p] ^ s[q]) for s in sketch)


def _spread(sketch: np.ndarray, radius: int) -> tuple[np.ndarray, np.ndarray]:
    """Links of one large group: each member to the first one it reaches. Members that are reached are not compared again, so near ones, however many, cost little."""
    left, out_a, out_b = np.arange(sketch.shape[1]), [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
    while len(left):
        seed, left = left[0], left[1:]
        stack = [seed]
        while stack and len(left):
            near = _differ(sketch, left, stack.pop()) <= radius
            found = left[near]
            if len(found):
                left = left[~near]
                out_a.append(found)
                out_b.append(np.full(len(found), seed))
                stack += found.tolist()
    return np.concatenate(out_a), np.concatenate(out_b)


def _step_pairs(size: np.ndarray, near: Callable[[np.ndarray, np.ndarray], np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """Pairs of rows inside groups of at most PAIRWISE rows (size: of each, one group after the other) that are near."""
    group = np.repeat(np.arange(len(size)), size)
    a, b = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
    left, step = np.flatnonzero(((size <= PAIRWISE) & (size > 1))[group]), 1
    while len(left):
        left = left[left + step < len(group)]
        left = left[group[left + step] == group[left]]
        found = left[near(left, left + step)]
        a.append(found)
        b.append(found + step)
        step += 1
    return np.concatenate(a), np.concatenate(b)


def _least_reached(node: np.ndarray, i: np.ndarray, j: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Nodes of the rows that are linked, and the smallest node each reaches. Links stay inside a group, where a node has one row."""
    order = np.argsort(node, kind="stable")
    rank = np.empty(len(node), np.int64)
    rank[order] = np.arange(len(node))
    root = order[least_roots(len(node), rank[i], rank[j])]
    rows = np.unique(np.concatenate([i, j]))
    return node[rows], node[root[rank[rows]]]


#: Nodes whose entries are packed at once, and entries that a bucket of a table's keys has on average at most.
PACKED_NODES, BUCKET = 4096, 1 << 18


def near_links(df: DataFrame, radius: int) -> DataFrame:
    """Links (a, b), a > b, whose components are those of all pairs that share a key in a table and differ in at most `radius` bits of their sketches.
    Input: key (0 to 2^16 - 1, or an array of such, one for each table), node, then one to three longs of a sketch. A node stands once under a key.

    Each table has partitions of its own, and buckets of keys in them. A row of the exchange is what some thousand nodes have in one bucket, packed: 10 bytes an entry and those of its sketch,
    whatever the number of nodes and partitions. A task takes its buckets one after the other and holds one. Work is at most that of a group's pairs, in numpy."""
    sketches = [c for c in df.columns if c not in ("key", "node")]
    if not 1 <= len(sketches) <= 3:
        raise ValueError("a sketch has one to three longs")
    layout = np.dtype([("key", "<u2"), ("node", "<i8"), ("sketch", "<u8", (len(sketches),))])
    keys = F.col("key") if isinstance(df.schema["key"].dataType, ArrayType) else F.array("key")
    nodes = df.select(keys.alias("key"), "node", *sketches)
    size = nodes.agg(F.coalesce(F.max(F.size("key")), F.lit(1)).alias("tables"), F.count("*").alias("nodes")).first()
    tables = max(1, size.tables)
    n = tables * -(-partitions(df.sparkSession) // tables)
    per = max(n // tables, -(-size.nodes // BUCKET))

    def packed(batches: list[pa.RecordBatch]) -> pa.RecordBatch:
        flat = np.concatenate([np.asarray(b.column(0).flatten()) for b in batches]).astype(U)
        length = np.concatenate([np.asarray(b.column(0).value_lengths()) for b in batches])
        owner = np.repeat(np.arange(len(length)), length)
        table = np.arange(len(flat)) - np.repeat(np.cumsum(length) - length, length)
        bucket = (mix(flat + U(1)) % U(per)).astype(np.int64) * tables + table
        order = np.argsort(bucket, kind="stable")
        rows, at = np.empty(len(order), layout), owner[order]
        rows["key"] = flat[order]
        rows["node"] = np.concatenate([np.asarray(b.column(1)) for b in batches])[at]
        for i in range(len(sketches)):
            rows["sketch"][:, i] = np.concatenate([np.asarray(b.column(2 + i)) for b in batches]).view(U)[at]
        own, first = np.unique(bucket[order], return_index=True)
        ends = (np.append(first, len(order)) * layout.itemsize).astype(np.int32)
        entries = pa.Array.from_buffers(pa.binary(), len(own), [None, pa.py_buffer(ends), pa.py_buffer(rows)])
        return pa.record_batch({"bucket": pa.array(own.astype(np.int32)), "entries": entries})

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        for batch in batches:
            held.append(batch)
            if sum(b.num_rows for b in held) >= PACKED_NODES:
                yield packed(held)
                held = []
        if held:
            yield packed(held)

    dealt = nodes.mapInArrow(pack, "bucket int, entries binary").repartitionById(n, F.col("bucket") % n).sortWithinPartitions("bucket")

    def links(parts: list[np.ndarray]) -> Iterator[pa.RecordBatch]:
        rows = np.concatenate(parts)
        rows = rows[np.argsort(rows["key"], kind="stable")]
        key, node, sketch = rows["key"], rows["node"].copy(), rows["sketch"].T.copy()
        new = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]]))
        size = np.diff(np.append(new, len(key)))
        i, j = _step_pairs(size, lambda p, q: _differ(sketch, p, q) <= radius)
        for g in np.flatnonzero(size > PAIRWISE):
            a, b = _spread(sketch[:, new[g] : new[g] + size[g]], radius)
            i, j = np.append(i, a + new[g]), np.append(j, b + new[g])
        if len(i):
            a, b = _least_reached(node, i, j)
            yield pa.record_batch({"a": pa.array(a[a != b], pa.int64()), "b": pa.array(b[a != b], pa.int64())})

    def step(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bucket, held = None, []
        for batch in batches:
            for own, entries in zip(batch.column(0).to_pylist(), batch.column(1)):
                if own != bucket and held:
                    yield from links(held)
                    held = []
                bucket = own
                held.append(np.frombuffer(entries.as_buffer(), layout))
        if held:
            yield from links(held)

    return dealt.mapInArrow(step, "a long, b long")


def star_links(df: DataFrame, radius: int = 2, blocks: int = 6) -> DataFrame:
    """Links (a, b), a > b, whose components are those of all pairs of fingerprints within the radius. Input: fp, node (longs; fp distinct).

    Rows are dealt by block table and key and sorted; a task streams them group by group. A group of one key holds distinct
    values that differ in the free blocks only, so it has at most 2^(free bits) of them whatever the input: with 6 blocks and radius 2,
    32 MB at most. It emits a link from each member to the smallest one it reaches, never its pairs."""
    masks = block_masks(blocks, radius)
    spark = df.sparkSession
    dealt = keyed(df, "fp", masks).repartition(partitions(spark), "block_table", "block_key").sortWithinPartitions("block_table", "block_key", "fp")
    frees = [~m & ((1 << 64) - 1) for m in masks]

    def groups(table: np.ndarray, key: np.ndarray, fp: np.ndarray, node: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Whole groups only, sorted."""
        new = np.flatnonzero(np.concatenate([[True], (table[1:] != table[:-1]) | (key[1:] != key[:-1])]))
        size = np.diff(np.append(new, len(key)))
        group = np.repeat(np.arange(len(new)), size)
        small = (size <= PAIRWISE)[group]
        a, b = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
        left = np.flatnonzero(small & (size > 1)[group])
        step = 1
        while len(left):
            left = left[left + step < len(key)]
            left = left[group[left + step] == group[left]]
            near = left[np.bitwise_count(fp[left] ^ fp[left + step]) <= radius]
            a.append(near)
            b.append(near + step)
            step += 1
        for g in np.flatnonzero(size > PAIRWISE):
            x, y = _links(fp[new[g] : new[g] + size[g]], frees[table[new[g]]], radius)
            a.append(x + new[g])
            b.append(y + new[g])
        i, j = np.concatenate(a), np.concatenate(b)
        if not len(i):
            return i, j
        order = np.argsort(node, kind="stable")
        rank = np.empty(len(node), np.int64)
        rank[order] = np.arange(len(node))
        # components inside each group: a node has one row a group here, so roots never leave it
        root = order[least_roots(len(node), rank[i], rank[j])]
        rows = np.unique(np.concatenate([i, j]))
        return node[rows], node[root[rank[rows]]]

    def step(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[np.ndarray] | None = None
        for batch in batches:
            cols = [np.asarray(batch.column(c)) for c in ("block_table", "block_key", "fp", "node")]
            if held is not None:
                cols = [np.concatenate(x) for x in zip(held, cols)]
            if not len(cols[0]):
                continue
            tail = np.flatnonzero((cols[0] != cols[0][-1]) | (cols[1] != cols[1][-1]))
            whole = tail[-1] + 1 if len(tail) else 0
            held = [c[whole:] for c in cols]
            if whole:
                yield from links([c[:whole] for c in cols])
        if held is not None and len(held[0]):
            yield from links(held)

    def links(cols: list[np.ndarray]) -> Iterator[pa.RecordBatch]:
        a, b = groups(cols[0], cols[1], cols[2].view(U), cols[3])
        keep = a != b
        yield pa.record_batch({"a": pa.array(a[keep], pa.int64()), "b": pa.array(b[keep], pa.int64())})

    return dealt.select("block_table", "block_key", "fp", "node").mapInArrow(step, "a long, b long")


#: A block's key that more values share is split by finer blocks of its free bits.
SPLIT, FINER = 4096, 8
#: Split keys up to this many go to every worker; more are joined by hash.
BROADCAST_KEYS = 100_000


def finer_masks(mask: int, radius: int, parts: int = FINER) -> list[int]:
    """As block_masks, over the bits outside `mask` only."""
    bits = [i for i in range(64) if not mask >> i & 1]
    edges = [round(len(bits) * i / parts) for i in range(parts + 1)]
    one = [sum(1 << b for b in bits[a:z]) for a, z in zip(edges[:-1], edges[1:])]
    return [sum(one[i] for i in kept) for kept in combinations(range(parts), parts - radius)]


def radius_counts(values: DataFrame, radius: int = 3, blocks: int = 5, split: int = SPLIT) -> DataFrame:
    """fp, near: the sum of n over all other values within the radius, for values that have any. Input: fp, n (longs; fp distinct, no nulls).

    Each value stands in every block table under its kept blocks; a pair is counted in the first table where it agrees, so nothing is made
    distinct. Keys are dealt to tasks, sorted and streamed. A key of more than `split` values is split again by blocks of its free bits, of
    which a split key leaves 15 at most: so a group has at most max(split, 2^15) values whatever the input. No values, no rows."""
    masks, spark = block_masks(blocks, radius), values.sparkSession
    finer = [finer_masks(m, radius) for m in masks]
    keys = ["block_table", "block_key"]
    rows = keyed(values.select("fp", "n"), "fp", masks)
    full = cut(rows.groupBy(*keys).agg(F.count("*").alias("held")).where(F.col("held") > split).select(*keys))
    split_keys = full.count()
    whole = lambda df: df.select(*keys, F.lit(-1).alias("finer_table"), F.lit(0).cast("long").alias("finer_key"), "fp", "n")
    if split_keys:
        full = F.broadcast(full) if split_keys <= BROADCAST_KEYS else full
        table = F.array(*[F.array(*[F.lit(signed(m)) for m in of]) for of in finer])
        parted = F.transform(F.element_at(table, F.col("block_table") + 1), lambda m, i: F.struct(i.alias("t"), F.col("fp").bitwiseAND(m).alias("k")))
        dense = rows.join(full, keys, "left_semi").withColumn("x", F.explode(parted))
        dealt = whole(rows.join(full, keys, "left_anti")).unionByName(dense.select(*keys, F.col("x.t").alias("finer_table"), F.col("x.k").alias("finer_key"), "fp", "n"))
    else:
        dealt = whole(rows)
    by = [*keys, "finer_table", "finer_key"]
    dealt = dealt.repartition(partitions(spark), *by).sortWithinPartitions(*by, "fp")
    first_masks, first_finer = np.array(masks, U), np.array(finer, U)

    def first(table: np.ndarray, finer_table: np.ndarray, differ: np.ndarray) -> np.ndarray:
        """Whether a pair that agrees here agrees in no earlier table."""
        earlier = ((differ[:, None] & first_masks) == 0) & (np.arange(len(masks)) < table[:, None])
        out = ~earlier.any(1)
        at = np.flatnonzero(out & (finer_table > 0))
        if len(at):
            out[at] = ~(((differ[at, None] & first_finer[table[at]]) == 0) & (np.arange(first_finer.shape[1]) < finer_table[at, None])).any(1)
        return out

    def counted(cols: list[np.ndarray]) -> pa.RecordBatch:
        """Whole groups only, sorted."""
        fp, n, near = cols[4].view(U), cols[5], np.zeros(len(cols[5]), np.int64)
        new = np.any([c[1:] != c[:-1] for c in cols[:4]], axis=0)
        group = np.concatenate([[0], np.cumsum(new)])
        left, step = np.arange(len(fp)), 1
        while len(left):
            left = left[left + step < len(fp)]
            left = left[group[left + step] == group[left]]
            differ = fp[left] ^ fp[left + step]
            close = np.flatnonzero(np.bitwise_count(differ) <= radius)
            close = close[first(cols[0][left[close]], cols[2][left[close]], differ[close])]
            a, b = left[close], left[close] + step
            near[a] += n[b]
            near[b] += n[a]
            step += 1
        at = np.flatnonzero(near)
        return pa.record_batch({"fp": cols[4][at], "near": near[at]})

    def stream(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[np.ndarray] | None = None
        for batch in batches:
            cols = [np.asarray(batch.column(c)) for c in range(6)]
            if held is not None:
                cols = [np.concatenate(x) for x in zip(held, cols)]
            if not len(cols[0]):
                continue
            tail = np.flatnonzero(np.any([c != c[-1] for c in cols[:4]], axis=0))
            whole_to = tail[-1] + 1 if len(tail) else 0
            held = [c[whole_to:] for c in cols]
            if whole_to:
                yield counted([c[:whole_to] for c in cols])
        if held is not None and len(held[0]):
            yield counted(held)

    found = dealt.select(*by, "fp", "n").mapInArrow(stream, "fp long, near long")
    return found.groupBy("fp").agg(F.sum("near").alias("near"))
