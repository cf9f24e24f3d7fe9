"""Baselines that look at objects one by one: a scan for each object, and a scan shared by a block of objects. Block details are our reconstruction."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from revnn.functions.space import Space
from revnn.operators.rknn import BROADCAST_ROWS, Query, _counted, _hint, _parts, _same, _spread, _union
from revnn.operators.trial import stops
from revnn.operators.two_pass import Measure
from revnn.plans.index import columns, running_total
from revnn.plans.lineage import cut

#: Combinations, by their first places, that scans meet before all others.
EARLY = 256


def with_position(encoded: DataFrame, order: list[str]) -> DataFrame:
    """pos from 0 in storage order: counts inside range partitions and an offset for each, so no window spans all rows. `order` must tell rows apart."""
    return running_total(encoded.withColumn("_one", F.lit(1).cast("bigint")), order, "_one", "pos").drop("_one")


def combinations(positioned: DataFrame, m: int, k: int) -> DataFrame:
    """a_1..a_m of each distinct combination with cnt and `places`: up to k + 1 of its least places, in order. Copies beyond those leave before the exchange."""
    a = columns(m)
    early = positioned.select(*a, "pos").withColumn("i", F.row_number().over(W.partitionBy(*a).orderBy("pos"))).where(F.col("i") <= k + 1)
    places = early.groupBy(*a).agg(F.sort_array(F.collect_list("pos")).alias("places"))
    n = positioned.groupBy(*a).agg(F.count("*").alias("cnt"))
    return n.alias("n").join(places.alias("p"), F.expr(_same(m, "n", "p"))).select(*[F.col(f"n.{x}") for x in a], "cnt", "places")


def first_closer(held: DataFrame, space: Space, q: Query) -> DataFrame:
    """a_1..a_m of each combination with `near`: the up to k + 1 least places of objects closer to it than the query, its own copies among them if they are.

    A theta join of combinations, with one side broadcast in parts of a checked size. Only the k + 1 combinations that come first in storage order
    can hold those places, and only with their own first k + 1: ranks are limited in each part before the exchange. One more than k is kept,
    since an object does not count itself. As a scan stops early, so does this: combinations meet the EARLY first ones, and more only if these do not settle them."""
    m, a, most = space.m, columns(space.m), q.k + 1
    theta = F.expr(f"{space.distance('u', 's')} < s.low")
    held = held.select(*a, "places", F.col("places")[0].alias("first"))
    left = held.alias("n").selectExpr(*[f"n.{x}" for x in a], f"{space.low_to_query('n', q.codes)} AS low")

    def ranked(part: DataFrame) -> DataFrame:
        pairs = _spread(left).alias("s").join(part.alias("u"), theta).select(*[F.col(f"s.{x}").alias(x) for x in a], "u.places", "u.first")
        return pairs.withColumn("i", F.row_number().over(W.partitionBy(*a).orderBy("first"))).where(F.col("i") <= most)

    frames, reach, n = [], EARLY, held.count()
    while reach <= min(n // 4, BROADCAST_ROWS):
        got = cut(ranked(F.broadcast(held.orderBy("first").limit(reach))))
        settled = got.where(F.col("i") == most).select(*a)
        frames.append(got.join(settled, a, "left_semi").select(got.columns))
        left, reach = cut(left.join(settled, a, "left_anti").select(left.columns)), 16 * reach
    each = _union([*frames, *[ranked(part) for part in _parts(held, a)]]).select(*a, F.explode("places").alias("place"))
    return each.groupBy(*a).agg(F.slice(F.sort_array(F.collect_list("place")), 1, most).alias("near"))


def theta_join_rknn(positioned: DataFrame, space: Space, q: Query) -> DataFrame:
    """pos of the answer's objects, as one writes it without an index: all pairs, counted. Copies are joined once, as a combination with a count."""
    m, a = space.m, columns(space.m)
    positioned = cut(positioned.select("pos", *a))
    held = cut(positioned.groupBy(*a).agg(F.count("*").alias("cnt")))
    s = held.alias("n").selectExpr(*[f"n.{x}" for x in a], f"{space.low_to_query('n', q.codes)} AS low", f"CAST({space.distance('n', 'n')} < {space.low_to_query('n', q.codes)} AS BIGINT) AS own")
    keys = [*a, "low", "own"]
    pairs = [_spread(s).alias("c").join(part.alias("r"), F.expr(f"{space.distance('r', 'c')} < c.low")) for part in _parts(held, a)]
    # an object that is closer to itself than the query does not count itself
    won = _counted(s.select(*keys), pairs).where(f"spt - own < {q.k}").select(*a)
    return positioned.alias("o").join(_hint(won).alias("w"), F.expr(_same(m, "o", "w")), "left_semi").select("pos")


def scan_rknn(positioned: DataFrame, space: Space, q: Query) -> DataFrame:
    """s, closer (up to k), visited (objects read until the k-th closer one, else all but itself counted by position), in_result.

    Objects of one combination have the same closer ones but for themselves, so these are found by combination; each object takes itself out of them."""
    m, a = space.m, columns(space.m)
    positioned = cut(positioned.select("pos", *a))
    n = positioned.count()
    near = first_closer(cut(combinations(positioned, m, q.k)), space, q) if q.k > 0 else positioned.limit(0).select(*a, F.array("pos").alias("near"))
    rows = positioned.alias("o").join(_hint(cut(near)).alias("c"), F.expr(_same(m, "o", "c")), "left")
    others = rows.select(F.col("o.pos").alias("s"), F.coalesce(F.expr("array_remove(c.near, o.pos)"), F.expr("array()").cast("array<bigint>")).alias("others"))
    closer = F.least(F.size("others"), F.lit(q.k)).cast("bigint")
    out = others.select("s", closer.alias("closer"), (F.try_element_at("others", F.lit(max(q.k, 1))) + 1).alias("stop"))
    return out.select("s", "closer", F.coalesce("stop", F.lit(n).cast("bigint")).alias("visited"), (F.col("closer") < q.k).alias("in_result"))


def block_rknn(scanned: DataFrame, block_rows: int) -> DataFrame:
    """block, members, visited by the shared scan (it ends when no member is left), results; from the scans of the members."""
    return scanned.groupBy((F.floor(F.col("s") / block_rows)).cast("bigint").alias("block")).agg(F.count("*").alias("members"), F.max("visited").alias("visited"), F.sum("visited").alias("tests"), F.sum(F.col("in_result").cast("bigint")).alias("results"))


def _scanner(positioned: DataFrame, matrices: list[np.ndarray], weights: tuple[int, ...], q: Query, max_rows: int):
    """A function of (places, codes) to (closer, visited), with the objects broadcast: at most max_rows, counted."""
    m, a = len(weights), columns(len(weights))
    if positioned.count() > max_rows:
        raise ValueError("too many objects to hold in a worker: use scan_rknn")
    own = positioned.select("pos", *a).toPandas().sort_values("pos")
    held = positioned.sparkSession.sparkContext.broadcast(own[a].to_numpy(np.int64))

    def scan(pos: np.ndarray, codes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        data, measure = held.value, Measure(matrices, weights, q.codes)
        low = measure.low(codes + 1)
        stop = stops(data, codes, low, measure, q.k, skip=pos)[:, 0]
        left = np.flatnonzero(stop == len(data))  # fewer than k: how many there are in all
        closer = np.full(len(pos), q.k)
        for x in left.tolist():
            near = sum(w[data[:, i], codes[x, i]] for i, w in enumerate(measure.w)) < low[x]
            closer[x] = int(near.sum() - near[pos[x]])
        return closer, np.minimum(stop + 1, len(data))

    return scan


def early_stop_scan(positioned: DataFrame, space_matrices: list[np.ndarray], weights: tuple[int, ...], q: Query, max_rows: int = 5_000_000) -> DataFrame:
    """The scans with a real early stop, in numpy over a broadcast copy of the objects (at most max_rows of them)."""
    a, scan = columns(len(weights)), _scanner(positioned, space_matrices, weights, q, max_rows)

    def step(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            pos = batch["pos"].to_numpy(np.int64)
            closer, visited = scan(pos, batch[a].to_numpy(np.int64))
            yield pd.DataFrame({"s": pos, "closer": closer, "visited": visited, "in_result": closer < q.k})

    return positioned.select("pos", *a).mapInPandas(step, "s long, closer long, visited long, in_result boolean")


def block_scan(positioned: DataFrame, space_matrices: list[np.ndarray], weights: tuple[int, ...], q: Query, block_rows: int, max_rows: int = 5_000_000) -> DataFrame:
    """block, members, visited, tests, results of shared scans as they run: the members of a block read the objects together, each leaves at its
    k-th closer one, and the scan ends with the last. A block of block_rows objects is one task's group."""
    a, scan = columns(len(weights)), _scanner(positioned, space_matrices, weights, q, max_rows)

    def shared(members: pd.DataFrame) -> pd.DataFrame:
        closer, visited = scan(members["pos"].to_numpy(np.int64), members[a].to_numpy(np.int64))
        row = (int(members["block"].iloc[0]), len(members), int(visited.max()), int(visited.sum()), int((closer < q.k).sum()))
        return pd.DataFrame([row], columns=["block", "members", "visited", "tests", "results"])

    dealt = positioned.select(F.floor(F.col("pos") / block_rows).cast("bigint").alias("block"), "pos", *a)
    return dealt.groupBy("block").applyInPandas(shared, "block long, members long, visited long, tests long, results long")
