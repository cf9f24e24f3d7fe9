"""SQL of the definitions, for checks: no bounds, no index, only distances over leaves."""

from __future__ import annotations

import re

from revnn.functions.space import Space
from revnn.plans.index import columns
from revnn.sources.workloads import WORKLOADS


def duck(sql: str) -> str:
    return re.sub(r"element_at\(embedding, (\d+)\)", r"embedding[\1]", sql)


def base(key: str, codes: tuple[int, ...] | None = None) -> str:
    """CTEs enc, leaves and q (the object of smallest order, or the given codes)."""
    w = WORKLOADS[key]
    a, order = columns(w.m), columns(w.orders, "o_")
    codes_sql = ", ".join(f"dense_rank() OVER (ORDER BY v_{i}) AS a_{i}" for i in range(1, w.m + 1))
    q = f"SELECT {', '.join(f'{c} AS {x}' for c, x in zip(codes, a))}" if codes else f"SELECT {', '.join(a)} FROM enc ORDER BY {', '.join(order)} LIMIT 1"
    return f"src AS ({duck(w.sql)}), enc AS (SELECT {', '.join(order)}, {codes_sql} FROM src), leaves AS (SELECT {', '.join(a)}, count(*) AS cnt FROM enc GROUP BY {', '.join(a)}), q AS ({q})"


def closer(space: Space) -> str:
    """CTE t: each leaf with low, its distance to itself, and n, the objects closer to it than the query (itself among them if it is)."""
    a = ", ".join(f"s.{x}" for x in columns(space.m))
    low, self_d, d = space.distance("q", "l"), space.distance("l", "l"), space.distance("u", "s")
    return f"s AS (SELECT l.*, {low} AS low, {self_d} AS self_d FROM leaves l, q), t AS (SELECT {a}, s.cnt, s.low, s.self_d, coalesce(sum(u.cnt), 0) AS n FROM s LEFT JOIN leaves u ON {d} < s.low GROUP BY {a}, s.cnt, s.low, s.self_d)"


def answer(key: str, space: Space, k: int, codes: tuple[int, ...] | None = None, what: str | None = None) -> str:
    a = ", ".join(columns(space.m))
    return f"WITH {base(key, codes)}, {closer(space)} SELECT {what or f'{a}, cnt'} FROM t WHERE n - CASE WHEN low > self_d THEN 1 ELSE 0 END < {k}"


def answer_in_two_steps(key: str, space: Space, k: int, shared: int) -> str:
    """The definition again, for many leaves: first those go to which k objects are closer even among leaves that share the first `shared` codes
    (found by equal keys); what is left meets all leaves."""
    m = space.m
    a = ", ".join(columns(m))
    same = " AND ".join(f"u.{x} = s.{x}" for x in columns(shared))
    low, itself, d = space.distance("q", "l"), space.distance("l", "l"), space.distance("u", "s")
    own = ", ".join(f"s.{x}" for x in columns(m))
    step = lambda name, left, on: f"{name} AS (SELECT {own}, s.cnt, s.low, s.self_d, coalesce(sum(u.cnt), 0) AS n FROM {left} s LEFT JOIN leaves u ON {on} GROUP BY {own}, s.cnt, s.low, s.self_d)"
    inside = f"n - CASE WHEN low > self_d THEN 1 ELSE 0 END < {k}"
    return (
        f"WITH {base(key)}, s0 AS (SELECT l.*, {low} AS low, {itself} AS self_d FROM leaves l, q), {step('t1', 's0', f'{same} AND {d} < s.low')}, "
        f"s1 AS (SELECT {a}, cnt, low, self_d FROM t1 WHERE {inside}), {step('t2', 's1', f'{d} < s.low')} SELECT {a}, cnt FROM t2 WHERE {inside}"
    )
