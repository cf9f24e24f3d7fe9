"""Attribute sets on the given tables. A source is one SELECT that Spark and DuckDB both run: sort columns first (o_1..), then values (v_1..v_m)."""

from __future__ import annotations

import re
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession


@dataclass(frozen=True)
class Workload:
    sql: str
    m: int
    orders: int
    weights: tuple[int, ...]


_LINE = "SELECT l_orderkey AS o_1, l_linenumber AS o_2, l_partkey AS o_3, l_linestatus AS v_1, l_returnflag AS v_2, l_linenumber AS v_3"
_EVENT = "SELECT event_id AS o_1, event_type AS v_1, CAST(floor(ln(1 + abs(value))) AS INT) AS v_2, CAST(extract(hour FROM ts) AS INT) AS v_3"
WORKLOADS = {
    "cust2": Workload("SELECT c_custkey AS o_1, c_mktsegment AS v_1, c_nationkey AS v_2 FROM customer", 2, 1, (3, 1)),
    "part3": Workload("SELECT p_partkey AS o_1, p_type AS v_1, p_brand AS v_2, p_size AS v_3 FROM part", 3, 1, (1, 1, 1)),
    "ord2": Workload("SELECT o_orderkey AS o_1, o_orderstatus AS v_1, o_orderpriority AS v_2 FROM orders", 2, 1, (3, 1)),
    "li4": Workload(f"{_LINE}, CAST(l_discount * 100 + 0.5 AS INT) AS v_4 FROM lineitem", 4, 3, (1, 1, 1, 1)),
    "li5": Workload(f"{_LINE}, CAST(floor(l_tax * 100 + 0.5) AS INT) AS v_4, CAST(floor(l_discount * 100 + 0.5) AS INT) AS v_5 FROM lineitem", 5, 3, (3, 1, 2, 1, 1)),
    "li6": Workload(f"{_LINE}, CAST(floor(l_tax * 100 + 0.5) AS INT) AS v_4, CAST(floor(l_discount * 100 + 0.5) AS INT) AS v_5, CAST(l_quantity AS INT) AS v_6 FROM lineitem", 6, 3, (1,) * 6),
    "ev3": Workload(f"{_EVENT} FROM events", 3, 1, (2, 1, 1)),
    "doc4": Workload("SELECT doc_id AS o_1, lang AS v_1, CAST(floor(ln(1 + n_chars)) AS INT) AS v_2, source AS v_3, CAST(n_chars % 5 AS INT) AS v_4 FROM documents", 4, 1, (2, 1, 1, 1)),
    "conv3": Workload("SELECT conv_id * 1000 + turn AS o_1, role AS v_1, CAST(turn AS INT) AS v_2, CAST(floor(ln(1 + length(text))) AS INT) AS v_3 FROM conversations", 3, 1, (1, 1, 1)),
}
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
WORKLOADS["li4"] = Workload(WORKLOADS["li4"].sql.replace("CAST(l_discount * 100 + 0.5 AS INT)", "CAST(floor(l_discount * 100 + 0.5) AS INT)"), 4, 3, (1, 1, 1, 1))
# Heavier skew: codes of the last two attributes fall together towards the low end.
WORKLOADS["li5s"] = Workload(WORKLOADS["li5"].sql.replace("CAST(floor(l_tax * 100 + 0.5) AS INT)", "CAST(floor(sqrt(floor(l_tax * 100 + 0.5))) AS INT)").replace("CAST(floor(l_discount * 100 + 0.5) AS INT)", "CAST(floor(sqrt(floor(l_discount * 100 + 0.5))) AS INT)"), 5, 3, (3, 1, 2, 1, 1))

_FIVE = WORKLOADS["li5"].sql.removesuffix(" FROM lineitem")
WORKLOADS["lio7"] = Workload(f"{_FIVE}, o_orderstatus AS v_6, o_orderpriority AS v_7 FROM lineitem JOIN orders ON l_orderkey = o_orderkey", 7, 3, (3, 1, 2, 1, 1, 1, 1))
# The day of the week is a number from Sunday on, the count of its start is the engine's own; codes come from ranks.
WORKLOADS["ev5"] = Workload("SELECT event_id AS o_1, event_type AS v_1, CAST(extract(dow FROM ts) AS INT) AS v_2, CAST(floor(ln(1 + abs(value))) AS INT) AS v_3, CAST(extract(hour FROM ts) AS INT) AS v_4, regexp_extract(props, '[0-9]+', 0) AS v_5 FROM events", 5, 1, (2, 1, 1, 1, 1))
WORKLOADS["doc5"] = Workload("SELECT d.doc_id AS o_1, CAST(coalesce(quality, -1) AS INT) AS v_1, CAST(coalesce(toxic, -1) AS INT) AS v_2, lang AS v_3, CAST(floor(ln(1 + n_chars)) AS INT) AS v_4, source AS v_5 FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id", 5, 1, (2, 1, 1, 1, 1))


def norm(m: int, cells: int) -> Workload:
    """Components of the normal embeddings, each cut into cells over [-0.4, 0.4]."""
    cut = lambda i: f"CAST(least(greatest(floor((e_{i} + 0.4) * {cells} / 0.8), 0), {cells - 1}) AS INT)"
    inner = "SELECT vec_id, " + ", ".join(f"CAST(element_at(embedding, {i}) AS DOUBLE) AS e_{i}" for i in range(1, m + 1)) + " FROM embeddings"
    return Workload(f"SELECT vec_id AS o_1, {', '.join(f'{cut(i)} AS v_{i}' for i in range(1, m + 1))} FROM ({inner}) AS e", m, 1, (1,) * m)


def drawn(ids: str, m: int, cells: int) -> Workload:
    """Near-normal integers from sums of 12 congruential draws for each id of a source; integers only, so every engine makes the same rows. ids: a SELECT of `id`."""

    def draw(i: int) -> str:
        parts = [f"((id * {7919 + 2 * (12 * i + j) * 104_729 + 1} + {(12 * i + j) * 15_485_863 + 12_345}) % 1000003 * {48_271 + 2 * j} % 1000003) % 1000" for j in range(12)]
        return f"CAST(least(greatest(floor((({' + '.join(parts)}) - 4000) * {cells} / 4000), 0), {cells - 1}) AS INT)"

    return Workload(f"SELECT id AS o_1, {', '.join(f'{draw(i)} AS v_{i + 1}' for i in range(m))} FROM ({ids}) AS g", m, 1, (1,) * m)


def generated(rows: int, m: int, cells: int, relation: str = "range") -> Workload:
    """The same for the ids 0 to rows - 1."""
    return drawn(f"SELECT {'range AS ' if relation == 'range' else ''}id FROM range({rows})", m, cells)


WORKLOADS["norm3"] = norm(3, 10)
WORKLOADS["norm5"] = norm(5, 10)


def read(spark: SparkSession, sf_dir: str, sql: str) -> DataFrame:
    """Runs a source on the Parquet tables; only the tables and columns named are read."""
    named = {t: spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in TABLES if re.search(rf"\b(?:FROM|JOIN) {t}\b", sql)}
    return spark.sql(re.sub(r"\b(FROM|JOIN) (" + "|".join(TABLES) + r")\b", r"\1 {\2}", sql) if named else sql, **named)


def objects(spark: SparkSession, sf_dir: str, key: str) -> DataFrame:
    return read(spark, sf_dir, WORKLOADS[key].sql)
