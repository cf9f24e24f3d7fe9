"""Choice of method: group-level pruning pays while combinations repeat; at very low density object scans do as well."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from revnn.functions.space import Space
from revnn.operators.rknn import BROADCAST_ROWS, Query, rknn_dual, rknn_exact, rknn_levels
from revnn.plans.index import Index, columns

#: Objects a leaf (in hundredths) under which leaves are as good as objects, and the index only adds work.
LEAST_OBJECTS_A_LEAF = 105


@dataclass(frozen=True)
class Choice:
    method: str
    leaves: int
    objects: int


def choose(leaves: DataFrame, m: int) -> Choice:
    """One pass over the leaf table."""
    r = leaves.agg(F.count("*").alias("l"), F.coalesce(F.sum("cnt"), F.lit(0)).alias("n")).first()
    if r.l > BROADCAST_ROWS:
        return Choice("dual", r.l, r.n)
    return Choice("definition" if 100 * r.n < LEAST_OBJECTS_A_LEAF * r.l and m > 3 else "levels", r.l, r.n)


def rknn(index: Index, space: Space, q: Query, strategy: str = "auto", exclude_query: bool = False) -> DataFrame:
    """Facade over the methods: 'auto', 'definition', 'levels', 'levels_all', 'dual'. exclude_query takes the query's own combination out of the answer."""
    method = choose(index.leaves, index.m).method if strategy == "auto" else strategy
    run = {
        "definition": lambda: rknn_exact(index.leaves, space, q), "levels": lambda: rknn_levels(index, space, q),
        "levels_all": lambda: rknn_levels(index, space, q, keep_pruned=True), "dual": lambda: rknn_dual(index, space, q),
    }
    out = run[method]()
    if exclude_query:
        out = out.where("NOT (" + " AND ".join(f"{a} <=> {c}" for a, c in zip(columns(index.m), q.codes)) + ")")
    return out
