"""The experiments: two passes over the tree beside the sequential and the block scan, by counts, simulated page accesses and measured time."""

from __future__ import annotations

from concurrent.futures import ThreadPoolExecutor

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from revnn.operators import baselines, costs, trial, two_pass
from revnn.plans import index as ix
from revnn.plans.index import columns
from revnn.sources.workloads import WORKLOADS, Workload, generated, read

# Fixed values of the experiments.
KS, QUERIES = (1, 5, 10, 15, 20), 100
SWEEP_KS, SIZES, DOMAINS, ATTRIBUTES = (1, 5), range(1, 13), range(45, 71, 5), range(3, 8)
SWEEP_ATTRIBUTES, SWEEP_VALUES, SWEEP_SIZE = 5, 50, 10
#: Queries averaged in a sweep: one takes seconds to minutes there, not milliseconds.
SWEEP_QUERIES = 2
#: Small tables fill a few real pages only: they get pages of 64 objects.
SMALL_PAGE_ROWS = 64


def sampled(encoded: DataFrame, w: Workload, n: int) -> DataFrame:
    """n objects in a pseudo-random order that any engine repeats."""
    return encoded.orderBy(F.expr("(o_1 * 7919 + 17) % 100003"), *columns(w.orders, "o_")).limit(n)


def measured(spark: SparkSession, sf_dir: str, w: Workload, ks: tuple[int, ...], n_queries: int = QUERIES, page_bytes: int = costs.PAGE_BYTES, timed: bool = False) -> DataFrame:
    """trial.sums over n_queries random objects as queries, for each k, with the number of objects and of leaves."""
    m, a = w.m, columns(w.m)
    encoded = ix.cut(ix.encode(ix.cut(read(spark, sf_dir, w.sql)), m))  # dictionaries go over the values many times, so joins are made once
    top = encoded.agg(*[F.max(x).alias(x) for x in a], F.count("*").alias("n"), F.count_distinct(*a).alias("leaves")).first()
    picked = [tuple(r) for r in sampled(encoded, w, n_queries).select(*a).collect()]
    rows = [(i, *codes, k, list(w.weights)) for k in ks for i, codes in enumerate(picked)]
    queries = spark.createDataFrame(rows, "query_id long, " + ", ".join(f"{x} long" for x in a) + ", k int, w array<long>")
    positioned = baselines.with_position(encoded, columns(w.orders, "o_"))
    matrices = [two_pass.scrambled_matrix(int(top[x] or 0)) for x in a]
    found = trial.sums(trial.trials(positioned, queries, m, matrices, page_bytes, timed=timed))
    return found.select("k", F.lit(top.n).alias("objects"), F.lit(top.leaves).alias("leaves"), *[c for c in found.columns if c != "k"])


def page_of(w: Workload, small: bool) -> int:
    return SMALL_PAGE_ROWS * (4 * w.m + 8) if small else costs.PAGE_BYTES


def by_k(key: str, small: bool = False, timed: bool = False, n_queries: int = QUERIES):
    """All counts as k grows, summed over random queries."""
    return lambda spark, sf_dir: measured(spark, sf_dir, WORKLOADS[key], KS, n_queries, page_bytes=page_of(WORKLOADS[key], small), timed=timed)


SCAN_COUNTS = ("answer", "scan_visited", "block_visited", "scan_sequential", "scan_random", "block_sequential", "block_random")


def scans_by_k(key: str, small: bool = True):
    return lambda spark, sf_dir: by_k(key, small)(spark, sf_dir).select("k", "queries", *SCAN_COUNTS)


def memory_by_k(key: str, n_queries: int = QUERIES):
    """The largest candidate set of the filter pass over all queries, and its share of the objects in millionths."""
    return lambda spark, sf_dir: by_k(key, n_queries=n_queries)(spark, sf_dir).select("k", "objects", "peak", F.expr("1000000 * peak div objects").alias("share_ppm"))


def with_response(found: DataFrame) -> DataFrame:
    """Mean response in ms: what the computation took, and simulated page accesses."""
    for x in ("pass", "scan", "block"):
        io = (costs.SEQUENTIAL_MS * F.col(f"{x}_sequential") + costs.RANDOM_MS * F.col(f"{x}_random")) / F.col("queries")
        found = found.withColumn(f"{x}_io_ms", io).withColumn(f"{x}_response_ms", F.col(f"{x}_ms") + io)
    return found


def response_by_k(key: str, n_queries: int = QUERIES):
    return lambda spark, sf_dir: with_response(by_k(key, timed=True, n_queries=n_queries)(spark, sf_dir))


# ---- sweeps over generated normal data ----------------------------------------------------------------------------------------


def unit(spark: SparkSession, sf_dir: str) -> int:
    """Rows that stand for 0.1 million: a sixtieth of lineitem, so that scale factor 1 has the published sizes."""
    return max(1, spark.read.parquet(f"{sf_dir}/lineitem.parquet").count() // 60)


def sweep(spark: SparkSession, sf_dir: str, points: list[tuple[int, Workload]], name: str, ks: tuple[int, ...] = SWEEP_KS, n_queries: int = SWEEP_QUERIES) -> DataFrame:
    """Counts, times and responses for each point and k. Points run side by side; a point has a few queries only, so its tasks are few."""
    with ThreadPoolExecutor(4) as pool:
        frames = pool.map(lambda p: (p[0], with_response(measured(spark, sf_dir, p[1], ks, n_queries, timed=True)).toPandas()), points)
        rows = [(value, *r) for value, df in frames for r in df.itertuples(index=False)]
        names = [name, *df_columns(timed=True)]
    kinds = ", ".join(f"`{c}` {'double' if c.endswith('_ms') else 'int' if c == 'k' else 'long'}" for c in names)
    return spark.createDataFrame([tuple(float(x) if n.endswith("_ms") else int(x) for x, n in zip(r, names)) for r in rows], kinds)


def df_columns(timed: bool) -> list[str]:
    """Columns of measured, with responses if `timed`."""
    counts = ["k", "objects", "leaves", "queries", "agree", "peak", *[c for c in trial.COUNTS if c not in ("agree", "peak")]]
    return counts + ([*trial.TIMES, *[f"{x}_{y}" for x in ("pass", "scan", "block") for y in ("io_ms", "response_ms")]] if timed else [])


def by_attributes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Three to seven attributes of 50 values."""
    rows = SWEEP_SIZE * unit(spark, sf_dir)
    return sweep(spark, sf_dir, [(m, generated(rows, m, SWEEP_VALUES, "id")) for m in ATTRIBUTES], "attributes")


def by_size(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One to twelve units of rows, five attributes of 50 values."""
    one = unit(spark, sf_dir)
    return sweep(spark, sf_dir, [(n * one, generated(n * one, SWEEP_ATTRIBUTES, SWEEP_VALUES, "id")) for n in SIZES], "rows")


def by_domain(spark: SparkSession, sf_dir: str) -> DataFrame:
    """45 to 70 values an attribute in steps of five, ten units of rows, five attributes."""
    rows = SWEEP_SIZE * unit(spark, sf_dir)
    return sweep(spark, sf_dir, [(v, generated(rows, SWEEP_ATTRIBUTES, v, "id")) for v in DOMAINS], "cells")


def attribute_order(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Counts of the two passes with few values on top (place 1), and with many (place 2), over 100 queries."""
    w = WORKLOADS["part3"]
    turned = Workload(w.sql.replace("v_1", "v_x").replace("v_3", "v_1").replace("v_x", "v_3"), w.m, w.orders, w.weights[::-1])
    both = [measured(spark, sf_dir, x, (5,), page_bytes=page_of(x, True)).select(F.lit(i).alias("order_place"), "*") for i, x in ((1, w), (2, turned))]
    return both[0].unionByName(both[1])
