"""Cost measures: page traces, LRU cache, IO cost, simulated response time, memory and accuracy. Traces follow our reading where details are not public."""

from __future__ import annotations

import math
from collections import OrderedDict
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from revnn.plans.index import running_max, running_total

# Fixed values of the experiments.
PAGE_BYTES = 32_768
RATIO = 10
SEQUENTIAL_MS, RANDOM_MS = 1, 10
CACHE_SHARE = 0.05


def rows_per_page(m: int, page_bytes: int = PAGE_BYTES) -> int:
    return max(1, page_bytes // (4 * m + 8))


def cache_pages(pages: int, share: float = CACHE_SHARE) -> int:
    return max(1, math.ceil(pages * share))


def scan_pages(scanned: DataFrame, per_page: int, cache: int) -> DataFrame:
    """s, pages, sequential, random of one scan for each object in turn, by a closed form of the LRU cache of `cache` pages.

    A scan reads pages 0..last. One longer than the cache floods it, and the next finds nothing; after the last flood the cache holds the
    prefix that the longest scan since has read. The first miss is random, the others sequential; the object itself is in hand."""
    rows = scanned.select("s", (F.floor((F.col("visited") - 1) / per_page) + 1).cast("bigint").alias("pages"))
    # eras lie apart: a running maximum over era and pages together is one within the era
    eras = running_total(rows.withColumn("flood", (F.col("pages") > cache).cast("bigint")), "s", "flood", "era")
    had = running_max(eras.withColumn("reach", F.struct("era", "pages")), "s", "reach", "before")
    missed = had.withColumn("missed", F.greatest(F.col("pages") - F.when(F.col("before.era") == F.col("era"), F.col("before.pages")).otherwise(0), F.lit(0)))
    return missed.select("s", "pages", F.greatest(F.col("missed") - 1, F.lit(0)).cast("bigint").alias("sequential"), F.when(F.col("missed") > 0, 1).otherwise(0).cast("bigint").alias("random"))


def block_pages(blocks: DataFrame, per_page: int) -> DataFrame:
    """block, sequential, random: the block's own pages and the shared scan, each begun by a random access. Blocks fill the memory, so nothing is cached."""
    own = F.ceil(F.col("members") / per_page)
    scan = F.floor((F.col("visited") - 1) / per_page) + 1
    return blocks.select("block", (own - 1 + scan - 1).cast("bigint").alias("sequential"), F.lit(2).cast("bigint").alias("random"))


def index_pages(leaves: DataFrame, m: int, page_bytes: int = PAGE_BYTES) -> DataFrame:
    """pages of the packed index and the two-pass cost: each pass is one sequential scan begun by a random access, whatever k."""
    size = leaves.agg((F.count("*") * (4 * m + 8) + 8 * F.sum("cnt")).alias("bytes"))
    return size.selectExpr(f"CAST(ceil(bytes / {page_bytes}.0) AS BIGINT) AS pages").selectExpr("pages", "2 * (pages - 1) AS sequential", "CAST(2 AS BIGINT) AS random")


def io_cost(pages: DataFrame, ratio: int = RATIO) -> DataFrame:
    out = pages.agg(F.sum("sequential").alias("sequential"), F.sum("random").alias("random"))
    return out.withColumn("cost", F.col("sequential") + F.lit(ratio) * F.col("random"))


def io_sensitivity(pages_by_share: dict[int, DataFrame], ratios: list[int]) -> DataFrame:
    """Cost for each share of memory (percent) and cost ratio."""
    out = None
    for share, pages in pages_by_share.items():
        total = pages.agg(F.sum("sequential").alias("sequential"), F.sum("random").alias("random"))
        rows = total.select(F.lit(share).cast("bigint").alias("cache_percent"), F.explode(F.array(*[F.lit(r).cast("bigint") for r in ratios])).alias("ratio"), "sequential", "random")
        out = rows if out is None else out.unionByName(rows)
    return out.withColumn("cost", F.col("sequential") + F.col("ratio") * F.col("random"))


def response_ms(compute_ms: float, sequential: int, random: int) -> float:
    return compute_ms + SEQUENTIAL_MS * sequential + RANDOM_MS * random


def lru_replay(trace: DataFrame, cache_pages: int) -> DataFrame:
    """query_id, sequential, random, hits by replaying a trace (query_id, step, page, and scan if it has several) with an LRU cache; a query's trace is one group. The first page that a scan reads from disk is random."""

    def replay(rows: pd.DataFrame) -> pd.DataFrame:
        cache: OrderedDict = OrderedDict()
        last, sequential, random, hits, scan = None, 0, 0, 0, None
        rows = rows.sort_values("step")
        for page, own in zip(rows["page"], rows["scan"] if "scan" in rows else [0] * len(rows)):
            if own != scan:
                last, scan = None, own
            if page in cache:
                cache.move_to_end(page)
                hits += 1
            else:
                cache[page] = True
                if len(cache) > cache_pages:
                    cache.popitem(last=False)
                sequential, random = (sequential + 1, random) if last is not None and page == last + 1 else (sequential, random + 1)
                last = page
        return pd.DataFrame([(rows["query_id"].iloc[0], sequential, random, hits)], columns=["query_id", "sequential", "random", "hits"])

    return trace.groupBy("query_id").applyInPandas(replay, "query_id long, sequential long, random long, hits long")


def lru_replay_scans(scans: DataFrame, cache_pages: int) -> DataFrame:
    """As lru_replay, for one query whose scans (s, pages) each read pages 0 to pages - 1 in the order of s. Scans are streamed, so no page becomes a row; the cache makes the order one task's.

    Once a scan has read as many pages as the cache holds, the cache holds these and nothing else, so the rest of the scan comes from disk: it is counted at once."""

    def replay(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        cache: OrderedDict = OrderedDict()
        last, sequential, random, hits = None, 0, 0, 0
        for batch in batches:
            for pages in batch["pages"].tolist():
                last = -2  # the disk has been elsewhere: a scan's first page from it is random
                for page in range(min(pages, cache_pages)):
                    if page in cache:
                        cache.move_to_end(page)
                        hits += 1
                        continue
                    cache[page] = True
                    if len(cache) > cache_pages:
                        cache.popitem(last=False)
                    sequential, random = (sequential + 1, random) if page == last + 1 else (sequential, random + 1)
                    last = page
                rest = pages - cache_pages
                if rest > 0:
                    begun = int(last != cache_pages - 1)  # the first of the rest is random if the page before it was in the cache
                    sequential, random, last = sequential + rest - begun, random + begun, pages - 1
                    cache = OrderedDict.fromkeys(range(pages - cache_pages, pages), True)
        if last is not None:
            yield pd.DataFrame([(0, sequential, random, hits)], columns=["query_id", "sequential", "random", "hits"])

    return scans.select("s", "pages").repartition(1).sortWithinPartitions("s").mapInPandas(replay, "query_id long, sequential long, random long, hits long")


def accuracy(found: DataFrame, truth: DataFrame) -> DataFrame:
    """missing and wrong rows; both 0 for an exact method."""
    missing, wrong = truth.exceptAll(found).agg(F.count("*").alias("missing")), found.exceptAll(truth).agg(F.count("*").alias("wrong"))
    return missing.join(F.broadcast(wrong))
