"""All three methods on the same queries, measured side by side: two passes over the tree, a scan for each object, a scan for each block of objects.

Leaves and objects, these as numbers of leaves, go to each task whole (their size is checked) by an exchange, packed: what these trials measure is the methods' cost on one machine,
as the experiments do. The driver gets the queries only."""

from __future__ import annotations

import time
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from revnn.operators import costs
from revnn.operators.two_pass import Measure, Tree, answer, grow
from revnn.operators.rknn import _hint
from revnn.plans.index import build_leaves, columns, running_total
from revnn.plans.lineage import cut

#: Objects that a worker holds at most (4 bytes each); timed scans hold their codes too (4 bytes for each attribute).
MAX_OBJECTS, MAX_TIMED = 100_000_000, 10_000_000
#: Objects that a step in storage order holds in numbers of 8 bytes.
SLICE = 1 << 18
#: Distances that a scan holds at once.
PAIRS = 1 << 20
COUNTS = (
    "answer", "agree", "tests", "survivors", "peak", "scanned", "scan_visited", "block_visited", "pass_sequential", "pass_random",
    "scan_sequential", "scan_random", "block_sequential", "block_random",
)
TIMES = ("pass_ms", "scan_ms", "block_ms")


def stops(data: np.ndarray, codes: np.ndarray, low: np.ndarray, measure: Measure, k: int, skip: np.ndarray | None = None, second: bool = False) -> np.ndarray:
    """Places in storage order of the k-th object closer than `low` to each row of codes (len(data): fewer); with `second`, also of the next one.

    Rows read the objects run by run and leave once they are settled. skip: the place of each row's own object, which does not count."""
    n, want = len(data), k + second
    out, have = np.full((len(codes), 1 + second), n), np.zeros(len(codes), np.int32)
    alive, first, width = np.flatnonzero(low > 0) if k > 0 else np.zeros(0, np.int64), 0, 64
    while len(alive) and first < n:
        last = min(n, first + min(width, max(16, PAIRS // len(alive))))
        part = data[first:last]
        closer = sum(w[np.ix_(part[:, i], codes[alive, i])] for i, w in enumerate(measure.w)) < low[alive]
        if skip is not None:
            mine = (skip[alive] >= first) & (skip[alive] < last)
            closer[skip[alive[mine]] - first, np.flatnonzero(mine)] = False
        total = np.cumsum(closer, axis=0, dtype=np.int32)
        total += have[alive]
        for j, goal in enumerate((k, k + 1)[: 1 + second]):
            now = (total[-1] >= goal) & (have[alive] < goal)
            out[alive[now], j] = first + np.argmax(total[:, now] >= goal, axis=0)
        have[alive] = total[-1]
        alive, first, width = alive[total[-1] < want], last, 2 * width
    return out


@dataclass
class Objects:
    """Objects in storage order, as numbers of leaves, and what scans depend on: the first few places of each leaf, and the leaves of each block."""

    leaf: np.ndarray
    counts: np.ndarray  # objects of each leaf
    places: np.ndarray  # the first places of a leaf, one leaf after the other
    start: np.ndarray  # where a leaf's places begin
    by_first: np.ndarray  # leaves in the order of their first places
    block: int
    members: np.ndarray  # leaves of each block, one block after the other
    blocks: np.ndarray  # where a block's leaves begin

    @classmethod
    def of(cls, leaf: np.ndarray, counts: np.ndarray, k: int, block: int) -> Objects:
        """k: the most closer objects asked for. One more place of each leaf is kept, since an object does not count itself."""
        n, have, kept, owners, members = len(leaf), np.zeros(len(counts), np.int64), [], [], []
        for a in range(0, n, SLICE):  # leaves that have their places leave the slices that follow
            part = leaf[a : a + SLICE]
            at = np.flatnonzero(have[part] <= k)
            at = at[np.argsort(part[at], kind="stable")]
            own = part[at]
            new = np.bincount(own, minlength=len(counts))
            rank = np.arange(len(own)) - (np.cumsum(new) - new)[own] + have[own]
            kept.append(a + at[rank <= k])
            owners.append(own[rank <= k])
            have += new
        places, owner = np.concatenate([np.zeros(0, np.int64), *kept]), np.concatenate([np.zeros(0, np.int32), *owners])
        places = places[np.argsort(owner, kind="stable")]
        start = np.append(0, np.cumsum(np.minimum(counts, k + 1)))
        for a in range(0, n, block):
            there = np.zeros(len(counts), bool)
            there[leaf[a : a + block]] = True
            members.append(np.flatnonzero(there).astype(np.int32))
        ends = np.cumsum([0, *map(len, members)])
        return cls(leaf, counts, places, start, np.argsort(places[start[:-1]]), block, np.concatenate([np.zeros(0, np.int32), *members]), ends[:-1])


def closer_places(objects: Objects, codes: np.ndarray, low: np.ndarray, measure: Measure, want: int) -> np.ndarray:
    """The places of the first `want` objects that are closer than `low` to each leaf, in order (the number of objects: no more). A leaf's own objects are among them.

    The first places of the first `want` closer leaves, and what later places of these leaves come before the last of them."""
    n, first = len(objects.leaf), objects.places[objects.start[:-1]]
    out = np.full((len(codes), want), n, np.int64)
    met = [(w, x, x[objects.by_first]) for w, x in measure.joined(codes)]
    near = low.astype(met[0][0].dtype)
    todo = np.flatnonzero(low > 0)
    for a in range(0, len(todo), PAIRS // 32):
        mine = todo[a : a + PAIRS // 32]
        alive, have, at, width = mine, np.zeros(len(mine), np.int64), 0, 32
        while len(alive) and at < len(codes):
            last = min(len(codes), at + min(width, max(32, PAIRS // len(alive))))
            far = np.take(met[0][0][met[0][2][at:last]], met[0][1][alive], axis=1)
            for w, x, y in met[1:]:
                far += np.take(w[y[at:last]], x[alive], axis=1)
            s, u = np.divmod(np.flatnonzero((far < near[alive]).T), last - at)  # by leaf, then by place
            new = np.bincount(s, minlength=len(alive))
            total = have + new
            rank = np.arange(len(s)) - (np.cumsum(new) - new - have)[s]
            s, u, rank = (x[rank < want] for x in (s, u, rank))
            out[alive[s], rank] = first[objects.by_first[at + u]]
            open_ = total < want
            alive, have, at, width = alive[open_], total[open_], last, 2 * width
        _later_places(objects, out, mine)
    return out


def _later_places(objects: Objects, out: np.ndarray, rows: np.ndarray) -> None:
    """Puts the later places of closer leaves into rows of `out`, which hold first places."""
    n, want = len(objects.leaf), out.shape[1]
    r, j = np.nonzero(out[rows] < n)
    r = rows[r]
    leaf = objects.leaf[out[r, j]]
    found = []
    for rank in range(1, want):
        there = objects.start[leaf] + rank < objects.start[leaf + 1]
        r, leaf = r[there], leaf[there]
        place = objects.places[objects.start[leaf] + rank]
        ahead = place < out[r, -1]
        r, leaf = r[ahead], leaf[ahead]
        if not len(r):
            break
        found.append((r, place[ahead]))
    if not found:
        return
    more = np.unique(np.concatenate([r for r, _ in found]))
    place = np.concatenate([out[more].ravel(), *[p for _, p in found]])
    row = np.concatenate([np.repeat(np.arange(len(more)), want), *[np.searchsorted(more, r) for r, _ in found]])
    order = np.lexsort((place, row))
    at = np.searchsorted(row[order], np.arange(len(more)))
    out[more] = place[order][at[:, None] + np.arange(want)]


def themselves(objects: Objects, leaves: np.ndarray, stop: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Objects, by leaf and place, of `leaves` that lie no later than the leaf's `stop`: those scans pass over themselves."""
    out, leaf, rank = [(np.zeros(0, np.int64),) * 2], leaves, 0
    while len(leaf):
        leaf = leaf[objects.start[leaf] + rank < objects.start[leaf + 1]]
        place = objects.places[objects.start[leaf] + rank]
        leaf, place = leaf[place <= stop[leaf]], place[place <= stop[leaf]]
        out.append((leaf, place))
        rank += 1
    return np.concatenate([x for x, _ in out]), np.concatenate([x for _, x in out])


def scan_io(objects: Objects, visited: np.ndarray, place: np.ndarray, other: np.ndarray, per_page: int, cache: int) -> tuple[int, int]:
    """Sequential and random pages of one scan for each object in turn; costs.scan_pages in slices of arrays. visited: by leaf; the objects at `place` have `other`.

    A scan misses pages if it goes beyond all scans since the last flood: so it is if the running maximum of flood and page rises. Misses of an era add up to its last page."""
    pages, other = ((visited - 1) // per_page + 1).astype(np.int32), (other - 1) // per_page + 1
    far = max(int(pages.max()), int(other.max(initial=0))) + 1
    order = np.argsort(place)
    place, other = place[order], other[order]
    era, top, missed, random = 0, 0, 0, 0
    for a in range(0, len(objects.leaf), SLICE):
        part = pages[objects.leaf[a : a + SLICE]]
        x, y = np.searchsorted(place, [a, a + len(part)])
        part[place[x:y] - a] = other[x:y]
        for _ in range(3):  # one right after a scan as long, which was no flood, misses nothing
            part = part[np.append(True, (part[1:] > part[:-1]) | (part[:-1] > cache))]
        flood = part > cache
        eras = np.cumsum(flood, dtype=np.int64)
        missed += int(part[flood].sum())
        eras -= flood
        eras += era
        era = int(eras[-1] + flood[-1])
        eras *= far
        eras += part
        random += int(eras[0] > top)
        eras[0] = max(int(eras[0]), top)
        most = np.maximum.accumulate(eras)
        random += int(np.count_nonzero(most[1:] > most[:-1]))
        top = int(most[-1])
    missed += max(top - era * far, 0)
    return missed - random, random


def block_io(objects: Objects, visited: np.ndarray, place: np.ndarray, other: np.ndarray, per_page: int) -> tuple[int, int, int]:
    """Objects read by the shared scans, sequential and random pages; costs.block_pages in arrays."""
    longest = np.maximum.reduceat(visited[objects.members], objects.blocks)
    np.maximum.at(longest, place // objects.block, other)
    members = np.minimum(objects.block, len(objects.leaf) - np.arange(len(longest)) * objects.block)
    return int(longest.sum()), int((-(-members // per_page) - 1 + (longest - 1) // per_page).sum()), 2 * len(longest)


def each(tree: Tree, objects: Objects, matrices: list, weights: tuple, query: tuple, ks: list[int], page_bytes: int, share: float, timed: bool) -> Iterator[tuple]:
    """COUNTS (and TIMES) of one query for each k: the closer objects are found once, for the largest."""
    n, m, leaves = len(objects.leaf), tree.m, np.arange(len(tree.leaf_codes))
    per_page = costs.rows_per_page(m, page_bytes)
    cache = costs.cache_pages(-(-n // per_page), share)
    index = -(-(len(leaves) * (4 * m + 8) + 8 * n) // page_bytes)
    measure = Measure(matrices, weights, query)
    low = measure.low(tree.leaf_codes + 1)
    itself = low > sum(w[tree.leaf_codes[:, i], tree.leaf_codes[:, i]] for i, w in enumerate(measure.w))
    at = closer_places(objects, tree.leaf_codes, low, measure, max([*ks, 0]) + 1)
    for k in ks:
        began = time.perf_counter()
        measure = Measure(matrices, weights, query)
        found, got = answer(tree, measure, k)
        pass_ms = 1000 * (time.perf_counter() - began)
        # with no k, a scan has nothing to find and reads on
        stop, after = (at[:, k - 1], at[:, k]) if k > 0 else (np.full(len(leaves), n),) * 2
        owner, place = themselves(objects, leaves[itself & (stop < n)], stop)
        visited, other = np.minimum(stop + 1, n), np.minimum(after[owner] + 1, n)
        held = np.zeros(len(leaves), bool)
        held[tree.first[found]] = True
        # an object is in the answer if its scan ends without k closer ones: settled by the places, not by the tree
        rest = objects.counts - np.bincount(owner, minlength=len(leaves))
        inside, late = stop == n, after[owner] == n
        agree = (held == inside)[rest > 0].all() and (held[owner] == late).all()
        reads, *pages = block_io(objects, visited, place, other, per_page)
        row = [int(rest[inside].sum() + late.sum()), int(agree), got["tests"], got["survivors"], got["peak"], got["scanned"], int((rest * visited).sum() + other.sum()), reads, 2 * (index - 1), 2, *scan_io(objects, visited, place, other, per_page, cache), *pages]
        if not timed:
            yield tuple(row)
            continue
        took, leaf, data = [], objects.leaf, tree.leaf_codes[objects.leaf]
        for size in (1024, objects.block):  # objects one by one: the runs of many objects stand for as many single scans; then block by block
            began = time.perf_counter()
            for a in range(0, n, size):
                own = np.arange(a, min(n, a + size))
                stops(data, data[own], low[leaf[own]], measure, k, skip=own)
            took.append(1000 * (time.perf_counter() - began))
        yield (*row, pass_ms, *took)


def runs(rows: DataFrame, by: str, values: list[str]) -> DataFrame:
    """first, run: the values of some thousand rows in the order of `by`, four bytes each."""

    def packed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                run = np.stack([c.to_numpy().astype(np.int32) for c in batch.columns[1:]], axis=1)
                yield pa.record_batch([pa.array([batch.column(0)[0].as_py()]), pa.array([run.tobytes()])], ["first", "run"])

    return rows.select(by, *values).repartitionByRange(by).sortWithinPartitions(by).mapInArrow(packed, "first long, run binary")


def leaf_numbers(rows: DataFrame) -> np.ndarray:
    """The leaves of the objects (pos, leaf) in the order of pos, on the driver: for small tables."""
    found = runs(rows, "pos", ["leaf"]).toArrow().sort_by("first")
    return np.concatenate([np.zeros(0, np.int32), *[np.frombuffer(x.as_buffer(), np.int32) for x in found.column("run")]])


def trials(positioned: DataFrame, queries: DataFrame, m: int, matrices: list[np.ndarray], page_bytes: int = costs.PAGE_BYTES, share: float = costs.CACHE_SHARE, timed: bool = False) -> DataFrame:
    """query_id, k, COUNTS (longs) and, if `timed`, TIMES, for each row of queries (query_id, a_1..a_m, k, w). positioned: pos, a_1..a_m.

    answer: objects in it; agree: 1 if the tree and the scans name the same; tests: bounds tested by the two passes; *_visited: objects read by
    the scans (the block scan's are shared by a block of `share` of the objects). No objects, no rows."""
    a = columns(m)
    positioned = cut(positioned.select("pos", *a))
    n = positioned.count()
    if n > (MAX_TIMED if timed else MAX_OBJECTS):
        raise ValueError("the objects exceed a worker: use scan_rknn and rknn_levels")
    numbered = cut(running_total(build_leaves(positioned, m).withColumn("_one", F.lit(1).cast("bigint")), a, "_one", "leaf").drop("_one"))
    asked: dict[tuple, list[int]] = {}
    for q in queries.select("query_id", *a, "k", "w").collect():
        asked.setdefault((q.query_id, tuple(int(q[x]) for x in a), tuple(int(x) for x in q.w)), []).append(int(q.k))
    tasks = max(1, min(len(asked), positioned.sparkSession.sparkContext.defaultParallelism))
    names = [*COUNTS, *(TIMES if timed else ())]
    parts = (runs(numbered, "leaf", ["cnt", *a]), runs(positioned.join(_hint(numbered.drop("cnt")), a).select("pos", "leaf"), "pos", ["leaf"]))
    both = parts[0].select("first", "run", F.lit(0).alias("kind")).unionByName(parts[1].select("first", "run", F.lit(1).alias("kind")))
    dealt = both.withColumn("task", F.explode(F.sequence(F.lit(0), F.lit(tasks - 1)))).repartitionById(tasks, F.col("task")).sortWithinPartitions("kind", "first")

    def step(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own, table, leaf, at = None, [], np.empty(n, np.int32), 0
        for batch in batches:
            for own, kind, run in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2)):
                got = np.frombuffer(run.as_buffer(), np.int32)
                if kind:
                    leaf[at : at + len(got)] = got
                    at += len(got)
                else:
                    table.append(got.copy())
        if own is None:
            return
        table = np.concatenate(table).reshape(-1, m + 1)
        leaf_codes, counts = table[:, 1:].copy(), table[:, 0].astype(np.int64)
        mine = list(asked.items())[own::tasks]
        tree, objects = grow(leaf_codes, counts, m), Objects.of(leaf, counts, max(k for _, ks in mine for k in ks), max(1, int(n * share)))
        for (query_id, codes, w), ks in mine:
            for k, row in zip(ks, each(tree, objects, matrices, w, codes, ks, page_bytes, share, timed)):
                yield pa.record_batch([pa.array([x], t) for x, t in zip((query_id, k, *row), types)], ["query_id", "k", *names])

    types = [pa.int64(), pa.int32(), *[pa.int64() for _ in COUNTS], *[pa.float64() for _ in TIMES if timed]]
    kinds = ", ".join([f"{c} long" for c in COUNTS] + [f"{c} double" for c in TIMES if timed])
    return dealt.select("task", "kind", "run").mapInArrow(step, f"query_id long, k int, {kinds}")


def sums(found: DataFrame) -> DataFrame:
    """One row for each k: queries and the sums of all counts, the largest peak; times as means."""
    timed = [c for c in TIMES if c in found.columns]
    return found.groupBy("k").agg(F.count("*").alias("queries"), F.min("agree").alias("agree"), F.max("peak").alias("peak"), *[F.sum(c).alias(c) for c in COUNTS if c not in ("agree", "peak")], *[F.avg(c).alias(c) for c in timed])
