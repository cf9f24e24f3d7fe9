"""Dissimilarities derived from data: sets, strings, co-occurrence; and evidence that a matrix is not metric."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from revnn.functions.space import UNIT


def jaccard_pairs(sets: DataFrame, code: str, items: str) -> DataFrame:
    """a, b, d for all pairs of distinct sets (a domain, so few): UNIT less the share of common items."""
    x, y = sets.select(F.col(code).alias("a"), F.col(items).alias("x")), sets.select(F.col(code).alias("b"), F.col(items).alias("y"))
    pairs = x.join(F.broadcast(y), F.col("a") != F.col("b"))
    return pairs.select("a", "b", F.expr(f"{UNIT} - CAST({UNIT} * size(array_intersect(x, y)) AS BIGINT) div greatest(size(array_union(x, y)), 1)").alias("d"))


def edit_pairs(values: DataFrame, code: str, text: str) -> DataFrame:
    x, y = values.select(F.col(code).alias("a"), F.col(text).alias("x")), values.select(F.col(code).alias("b"), F.col(text).alias("y"))
    return x.join(F.broadcast(y), F.col("a") != F.col("b")).select("a", "b", F.expr(f"CAST({UNIT} * levenshtein(x, y) AS BIGINT) div greatest(length(x), length(y), 1)").alias("d"))


def profile_pairs(rows: DataFrame, value: str, other: str) -> DataFrame:
    """Half the L1 difference of the shares of `other` beside each value, in thousandths."""
    pair = rows.groupBy(F.col(value).alias("a"), F.col(other).alias("o")).agg(F.count("*").alias("n"))
    share = pair.join(F.broadcast(pair.groupBy("a").agg(F.sum("n").alias("t"))), "a").select("a", "o", F.expr(f"CAST({UNIT} * n AS BIGINT) div t").alias("p"))
    values, others = share.select("a").distinct(), share.select("o").distinct()
    full = values.join(F.broadcast(others), F.expr("true")).join(share, ["a", "o"], "left").select("a", "o", F.coalesce("p", F.lit(0)).alias("p"))
    x, y = full, full.select(F.col("a").alias("b"), "o", F.col("p").alias("p2"))
    return x.join(y, "o").where("a <> b").groupBy("a", "b").agg((F.sum(F.abs(F.col("p") - F.col("p2"))).cast("bigint")).alias("l1")).select("a", "b", F.expr("least(l1 div 2, 1000)").alias("d"))


def triangle_violations(pairs: DataFrame) -> DataFrame:
    """n: triples with d(a, c) > d(a, b) + d(b, c). pairs: a, b, d of one domain."""
    ab, bc, ac = (pairs.select(F.col("a").alias(x), F.col("b").alias(y), F.col("d").alias(d)) for x, y, d in (("x", "y", "d1"), ("y", "z", "d2"), ("x", "z", "d3")))
    return ab.join(bc, "y").where("x <> z").join(ac, ["x", "z"]).where("d3 > d1 + d2").agg(F.count("*").alias("n"))
