"""Connected components of links in a table, by alternating star contractions; nothing is collected."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from revnn.llm.common import cut
from revnn.llm.hamming import least_roots

#: Links that a worker holds at most while it thins them out (16 bytes each, and some numbers of 8).
HELD_LINKS = 1 << 20


def _both(links: DataFrame) -> DataFrame:
    return links.select(F.explode(F.array(F.struct("a", "b"), F.struct(F.col("b").alias("a"), F.col("a").alias("b")))).alias("x")).select("x.a", "x.b")


def _large_star(links: DataFrame) -> DataFrame:
    """Each larger neighbour of a node is linked to the smallest one around that node."""
    around = _both(links)
    least = around.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("m"))
    return around.where("b > a").join(least, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).where("a <> b").distinct()


def _small_star(links: DataFrame) -> DataFrame:
    """Each smaller neighbour of a node, and the node, are linked to the smallest of them."""
    least = links.groupBy("a").agg(F.min("b").alias("m"))
    moved = links.join(least, "a").select(F.col("b").alias("a"), F.col("m").alias("b"))
    return moved.unionByName(least.select("a", F.col("m").alias("b"))).where("a <> b").distinct()


def components(links: DataFrame, max_rounds: int = 64) -> DataFrame:
    """node, root (smallest node reachable) for every node that is not its own root. Input: links a, b (longs, any direction).

    Loops, repeats and nulls count for nothing; no links give no rows. Each round halves the depth of the trees and is written to the
    shared folder; the rounds end when a checksum of the links stays. Least values are pre-aggregated before the exchange; a hub's rows
    meet one row of its own in a join that can be split."""
    now = cut(links.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct())
    seen = None
    for _ in range(max_rounds):
        mark = now.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if mark[0] == 0 or mark == seen:
            break
        seen = mark
        now = cut(_small_star(_large_star(now)))
    else:
        raise RuntimeError("links did not settle")
    return now.select(F.col("a").alias("node"), F.col("b").alias("root"))


def thinned(links: DataFrame, held_links: int = HELD_LINKS) -> DataFrame:
    """Links (a, b) with the components of those given, of which many may join the same nodes: runs of up to `held_links` become stars around their least nodes, so no more than a link a node of the run is left."""
    links = cut(links)

    def stars(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        nodes, at = np.unique(np.concatenate([a, b]), return_inverse=True)
        root = nodes[least_roots(len(nodes), at[: len(a)], at[len(a) :])]
        return nodes[nodes != root], root[nodes != root]

    def step(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, n = [(np.zeros(0, np.int64), np.zeros(0, np.int64))], 0
        for batch in batches:
            held.append((np.asarray(batch.column(0)), np.asarray(batch.column(1))))
            n += batch.num_rows
            if n >= held_links:
                held = [stars(*map(np.concatenate, zip(*held)))]
                n = len(held[0][0])
                if n > held_links // 2:
                    yield pa.record_batch(list(held[0]), ["a", "b"])
                    held, n = [(np.zeros(0, np.int64), np.zeros(0, np.int64))], 0
        if n:
            yield pa.record_batch(list(stars(*map(np.concatenate, zip(*held)))), ["a", "b"])

    return links.select("a", "b").coalesce(max(1, -(-links.count() // held_links))).mapInArrow(step, "a long, b long")
