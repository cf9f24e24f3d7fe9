"""The value-space index: leaf table, prefix levels, chain compression, packing, persistence, maintenance. Plain DataFrames of codes and counts."""

from __future__ import annotations

import json
from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from revnn.functions.space import Space
from revnn.plans.lineage import cut

#: A dictionary with more values than this is no categorical attribute; it is joined, and never collected beyond this.
MAX_DOMAIN = 100_000


def columns(m: int, prefix: str = "a_") -> list[str]:
    return [f"{prefix}{i}" for i in range(1, m + 1)]


def fit_dictionaries(objects: DataFrame, m: int) -> list[DataFrame]:
    """value, code for each attribute: codes from 1 in ascending order of the values; a null has no row (code 0). Sizes are checked."""
    out = []
    for v in columns(m, "v_"):
        values = objects.select(F.col(v).alias("value")).where(F.col(v).isNotNull()).distinct()
        kept = sorted(r.value for r in values.limit(MAX_DOMAIN + 1).collect())
        if len(kept) > MAX_DOMAIN:
            raise ValueError(f"{v} has more than {MAX_DOMAIN} values; bucket it first")
        out.append(objects.sparkSession.createDataFrame([(x, i) for i, x in enumerate(kept, 1)], f"value {objects.schema[v].dataType.simpleString()}, code bigint"))
    return out


def encode(objects: DataFrame, m: int, dictionaries: list[DataFrame] | None = None) -> DataFrame:
    """Objects with codes a_1..a_m in place of values; other columns stay. Dictionaries are broadcast: their size was checked."""
    out = objects
    for i, d in enumerate(dictionaries or fit_dictionaries(objects, m), 1):
        d = d.select(F.col("value").alias(f"v_{i}"), F.col("code").alias(f"a_{i}"))
        out = out.join(F.broadcast(d), f"v_{i}", "left").withColumn(f"a_{i}", F.coalesce(f"a_{i}", F.lit(0).cast("bigint")))
    return out.drop(*columns(m, "v_"))


def query_codes(dictionaries: list[DataFrame], values: tuple, unknown: str = "max") -> tuple[int, ...]:
    """Codes of a query's values. Null and, with unknown='max', values that the dictionary lacks get code 0, as far as can be from all; 'error' raises for the latter."""
    out = []
    for i, (d, v) in enumerate(zip(dictionaries, values), 1):
        row = None if v is None else d.where(F.col("value") == F.lit(v)).select("code").first()
        if row is None and v is not None and unknown != "max":
            raise ValueError(f"attribute {i} has no value {v!r}")
        out.append(0 if row is None else row.code)
    return tuple(out)


def ceilings(leaves: DataFrame, space: Space) -> list[int]:
    """For each attribute the largest dissimilarity among the values present (pairs of one domain, which dictionaries bound)."""
    out = []
    for i, d in enumerate(space.dissimilarities, 1):
        if d.bounds is not None:
            out.append(d.ceiling)
            continue
        x = leaves.select(F.col(f"a_{i}").alias("x")).distinct()
        pairs = x.join(F.broadcast(x.withColumnRenamed("x", "y")))
        out.append(int(pairs.agg(F.max(F.expr(d.sql("x", "y")))).first()[0] or 0))
    return out


def order_attributes(objects: DataFrame, m: int, how: str = "asc_distinct") -> list[int]:
    """Attribute numbers, fewest distinct values first by default: larger subtrees on top give more group-level pruning."""
    n = objects.agg(*[F.count_distinct(v).alias(v) for v in columns(m, "v_")]).first()
    by = sorted(range(1, m + 1), key=lambda i: (n[i - 1], i))
    return {"asc_distinct": by, "desc_distinct": by[::-1], "given": list(range(1, m + 1))}[how]


def build_leaves(encoded: DataFrame, m: int) -> DataFrame:
    """One row for each distinct combination: duplicates, however many, become a count before the exchange."""
    return encoded.groupBy(*columns(m)).agg(F.count("*").alias("cnt"))


def build_levels(leaves: DataFrame, m: int, counts: tuple[str, ...] = ("cnt",)) -> list[DataFrame]:
    """Levels 1..m, each summed from the finer one (a chain of shrinking exchanges, no Expand)."""
    out = [leaves.withColumn("n_leaves", F.lit(1).cast("bigint"))]
    for n in range(m - 1, 0, -1):
        out.append(out[-1].groupBy(*columns(n)).agg(*[F.sum(c).alias(c) for c in counts], F.sum("n_leaves").alias("n_leaves")))
    return out[::-1]


def tree(leaves: DataFrame, m: int, compress: bool = True, counts: tuple[str, ...] = ("cnt",)) -> DataFrame:
    """All nodes below the root: level, a_1..a_m (null where free), cnt (or the counts named), n_leaves, is_leaf.

    With compression a prefix over a single leaf becomes that leaf, at its own level, with all codes; what lies deeper in the chain goes."""
    levels, a = build_levels(leaves, m, counts), columns(m)
    out = None
    for n, level in enumerate(levels, 1):
        rows = level.select(F.lit(n).alias("level"), *[F.col(c) if i < n else F.lit(None).cast("bigint").alias(c) for i, c in enumerate(a)], *counts, "n_leaves", (F.col("n_leaves") == 1 if compress else F.lit(n == m)).alias("is_leaf"))
        if compress and n > 1:  # only below prefixes that branch
            parent = levels[n - 2].where("n_leaves > 1").select(*a[: n - 1])
            rows = rows.join(parent, a[: n - 1], "left_semi").select(rows.columns)
        if compress and n < m:  # a head takes the codes of its only leaf
            heads = rows.where("is_leaf").select("level", *a[:n], *counts, "n_leaves", "is_leaf")
            full = heads.join(leaves.select(*a), a[:n]).select(rows.columns)
            rows = rows.where("not is_leaf").unionByName(full)
        out = rows if out is None else out.unionByName(rows)
    return out


@dataclass
class Index:
    """Leaves and nodes of one attribute set. Built once for all weights, dissimilarities and combining functions."""

    leaves: DataFrame
    nodes: DataFrame
    m: int
    _sizes: dict[int, int] = field(default_factory=dict)

    def sizes(self) -> dict[int, int]:
        """Nodes in the antichain of each depth; counted once."""
        if not self._sizes:
            n = {(r.level, r.is_leaf): r.n for r in self.nodes.groupBy("level", "is_leaf").agg(F.count("*").alias("n")).collect()}  # two rows a level
            for depth in range(1, self.m + 1):
                self._sizes[depth] = n.get((depth, False), 0) + sum(n.get((above, True), 0) for above in range(1, depth + 1))
        return self._sizes

    def level(self, n: int) -> DataFrame:
        """The antichain at depth n: nodes of that level and leaves that ended above; each object is below exactly one."""
        return self.nodes.where((F.col("level") == n) | (F.col("is_leaf") & (F.col("level") < n)))


def build(objects: DataFrame, m: int, compress: bool = True) -> Index:
    return from_leaves(build_leaves(encode(objects, m), m), m, compress)


def from_leaves(leaves: DataFrame, m: int, compress: bool = True) -> Index:
    """Both tables are written down once: methods go over them many times."""
    leaves = cut(leaves)
    return Index(leaves, cut(tree(leaves, m, compress)), m)


def two_class(targets: DataFrame, rivals: DataFrame, m: int, compress: bool = True) -> Index:
    """One tree over both classes, given as leaves: each node counts its targets and its rivals (the query's class) apart."""
    zero, a = F.lit(0).cast("bigint"), columns(m)
    both = targets.select(*a, F.col("cnt").alias("cnt_target"), zero.alias("cnt_rival")).unionByName(rivals.select(*a, zero.alias("cnt_target"), F.col("cnt").alias("cnt_rival")))
    counts = ("cnt_target", "cnt_rival")
    leaves = cut(both.groupBy(*a).agg(*[F.sum(c).alias(c) for c in counts]))
    return Index(leaves, cut(tree(leaves, m, compress, counts)), m)


def _running(rows: DataFrame, by: str | list[str], value: str, name: str, fold: Callable[[str], Column], join: Callable[[Column, Column], Column]) -> DataFrame:
    """rows with the fold of `value` over all rows ahead in the order of `by`, which must tell rows apart (null for the first).

    Rows are dealt by ranges of `by`; each range starts with the fold of the ranges ahead, of which there are as many as partitions: no window spans all rows."""
    by = [by] if isinstance(by, str) else by
    dealt = cut(rows.repartitionByRange(*by).withColumn("_part", F.spark_partition_id()))
    parts = dealt.groupBy("_part").agg(fold(value).alias("_fold"))
    ahead = parts.select("_part", fold("_fold").over(W.orderBy("_part").rowsBetween(W.unboundedPreceding, -1)).alias("_ahead"))
    inside = fold(value).over(W.partitionBy("_part").orderBy(*by).rowsBetween(W.unboundedPreceding, -1))
    return dealt.withColumn(name, inside).join(F.broadcast(ahead), "_part").withColumn(name, join(F.col(name), F.col("_ahead"))).drop("_part", "_ahead")


def running_total(rows: DataFrame, by: str | list[str], value: str, name: str) -> DataFrame:
    """rows with the sum of `value` over all rows ahead (0 for the first)."""
    zero = F.lit(0).cast("bigint")
    return _running(rows, by, value, name, F.sum, lambda x, y: (F.coalesce(x, zero) + F.coalesce(y, zero)).cast("bigint"))


def running_max(rows: DataFrame, by: str | list[str], value: str, name: str) -> DataFrame:
    """rows with the largest `value` of all rows ahead (null for the first)."""
    return _running(rows, by, value, name, F.max, lambda x, y: F.greatest(x, y))


def save_index(index: Index, path: str) -> None:
    """Leaves are range-sorted in depth-first order, so a prefix is a run of few files and row groups; nodes are kept by level."""
    index.leaves.repartitionByRange(*columns(index.m)).sortWithinPartitions(*columns(index.m)).write.mode("overwrite").parquet(f"{path}/leaves")
    index.nodes.write.mode("overwrite").partitionBy("level").parquet(f"{path}/nodes")
    index.leaves.sparkSession.createDataFrame([(json.dumps({"m": index.m}),)], "value string").coalesce(1).write.mode("overwrite").text(f"{path}/manifest")


def load_index(spark: SparkSession, path: str) -> Index:
    m = json.loads(spark.read.text(f"{path}/manifest").first().value)["m"]
    return Index(spark.read.parquet(f"{path}/leaves"), spark.read.parquet(f"{path}/nodes"), m)


def merge_delta(leaves: DataFrame, delta: DataFrame, m: int) -> DataFrame:
    """Counts are additive: new objects' leaves (negative counts take objects away) are summed in; empty leaves go."""
    return leaves.unionByName(delta).groupBy(*columns(m)).agg(F.sum("cnt").alias("cnt")).where("cnt > 0")


def pack_depth_first(leaves: DataFrame, m: int, entry_bytes: int | None = None, page_bytes: int = 32_768, seed: int | None = 7) -> DataFrame:
    """Leaves with ordinal (from 0, depth-first, siblings in an order fixed by the seed: a keyed hash of the path) and page.

    Ordinals are running counts over range partitions of the whole path, so neither a window nor a task holds more than its range."""
    a = columns(m)
    # the mixing is arithmetic that any engine repeats: 31-bit, keyed by the seed and the codes down to that level
    path = [_mixed(seed, a[: i + 1]) for i in range(m)] if seed is not None else []
    keyed = leaves.select("*", F.lit(1).cast("bigint").alias("_one"), *[F.expr(k).alias(f"_k{i}") for i, k in enumerate(path)])
    by = [x for i in range(m) for x in ([f"_k{i}"] if path else []) + [a[i]]]
    per_page = max(1, page_bytes // (entry_bytes or 4 * m + 16))
    return running_total(keyed, by, "_one", "ordinal").select(*a, "cnt", "ordinal", F.floor(F.col("ordinal") / per_page).alias("page"))


def _mixed(seed: int, path: list[str]) -> str:
    """A pseudo-random number below 2^31 - 1 of a path of codes, as SQL."""
    out = str(seed)
    for x in path:
        out = f"(({out}) * 48271 + {x} * 69621 + 12345) % 2147483647"
    return f"({out}) * 48271 % 2147483647"


def density(objects: DataFrame, m: int) -> DataFrame:
    """n, product of domain sizes, and objects per million combinations (an integer, so that engines agree)."""
    n = objects.agg(F.count("*").alias("n"), *[F.count_distinct(v).alias(v) for v in columns(m, "v_")])
    product = " * ".join(columns(m, "v_"))
    return n.selectExpr("n", f"{product} AS cells", f"CAST(floor(n * 1000000.0 / ({product})) AS BIGINT) AS per_million")
