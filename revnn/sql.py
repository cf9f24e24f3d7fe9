"""The SQL surface: temporary views of an index, query texts over them, and a table function for calls from SQL."""

from __future__ import annotations

import numpy as np
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from revnn.functions.space import Space
from revnn.operators.two_pass import Measure, answer, grow, scrambled_matrix
from revnn.plans.index import Index, columns


def register(spark: SparkSession, index: Index, name: str) -> None:
    """Views leaves_<name> and levels_<name>."""
    index.leaves.createOrReplaceTempView(f"leaves_{name}")
    index.nodes.createOrReplaceTempView(f"levels_{name}")


def rknn_text(name: str, space: Space, codes: tuple[int, ...], k: int) -> str:
    """The definition as a query over leaves_<name>: for leaves that can be broadcast."""
    a = ", ".join(columns(space.m))
    own = ", ".join(f"c.{x}" for x in columns(space.m))
    same = " AND ".join(f"c.{x} <=> r.{x}" for x in columns(space.m))
    return (
        f"WITH c AS (SELECT n.*, {space.low_to_query('n', codes)} AS low, {space.high_within('n')} AS itself FROM leaves_{name} n) "
        f"SELECT {a}, cnt FROM (SELECT {own}, c.cnt, c.low, c.itself, coalesce(sum(r.cnt), 0) AS spt FROM c LEFT JOIN leaves_{name} r ON {space.distance('r', 'c')} < c.low AND NOT ({same}) "
        f"GROUP BY {own}, c.cnt, c.low, c.itself) WHERE spt + CASE WHEN low > itself THEN cnt - 1 ELSE 0 END < {k}"
    )


def register_function(spark: SparkSession, index: Index, weights: tuple[int, ...], name: str = "rknn", limit: int = 200_000) -> None:
    """A table function <name>(codes array<bigint>, k int) that answers one query over this index, by the two passes; default dissimilarities.

    The leaves go with the function, so they are counted first: at most `limit`."""
    m, a = index.m, columns(index.m)
    if index.leaves.count() > limit:
        raise ValueError("the index is too large for a table function: use rknn_levels or rknn_dual")
    own = index.leaves.select(*a, "cnt").orderBy(*a).toPandas()
    codes, counts = own[a].to_numpy(np.int64), own["cnt"].to_numpy(np.int64)

    class Rknn:
        def eval(self, query, k):
            if not len(codes) or query is None or k is None:
                return
            size = max(int(codes.max()), *[int(x) for x in query])
            tree = grow(codes, counts, m)
            found, _ = answer(tree, Measure([scrambled_matrix(size)] * m, weights, tuple(int(x) for x in query)), int(k))
            for f in found:
                yield (*[int(x) - 1 for x in tree.codes[f]], int(tree.cnt[f]))

    made = F.udtf(Rknn, returnType=", ".join(f"{x} bigint" for x in a) + ", cnt bigint")
    spark.udtf.register(name, made)
