"""The two-pass method in its depth-first form, one query a row: for indexes that fit an executor, and for faithful counters. Tree and passes are arrays."""

from __future__ import annotations

import time
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame

from revnn.functions.space import UNIT
from revnn.plans.index import columns

#: Leaves that are sent to each executor at most (8 (m + 1) bytes each).
MAX_LEAVES = 2_000_000
#: Candidate-leaf pairs that the second pass holds at once.
PAIRS = 1 << 20


@dataclass
class Tree:
    """Compressed tree over leaves sorted in packing order: nodes level by level, the root first, children of a node one after the other."""

    codes: np.ndarray  # nodes x m, plus 1; a leaf has all its codes, an inner node those of its path (the rest is free: 0)
    length: np.ndarray  # codes that are fixed: depth of an inner node, m for a leaf
    depth: np.ndarray
    cnt: np.ndarray
    child: np.ndarray  # first child and number of children (0: a leaf)
    children: np.ndarray
    first: np.ndarray  # ordinal of the first leaf below
    leaf_codes: np.ndarray
    leaf_cnt: np.ndarray

    @property
    def m(self) -> int:
        return self.leaf_codes.shape[1]


def grow(codes: np.ndarray, counts: np.ndarray, m: int) -> Tree:
    """The tree of distinct leaves, at least one, in an order that keeps equal prefixes together."""
    n = len(codes)
    differs = np.argmax(codes[1:] != codes[:-1], axis=1) if n > 1 else np.zeros(0, np.int64)
    total = np.concatenate([[0], np.cumsum(counts)])
    start, end = [np.array([0])], [np.array([n])]  # the root; then of each level the nodes below prefixes that branch
    for level in range(1, m + 1):
        s = np.concatenate([[0], np.flatnonzero(differs < level) + 1])
        e = np.append(s[1:], n)
        up = np.searchsorted(start[-1], s, "right") - 1
        good = up >= 0
        good[good] = (s[good] < end[-1][up[good]]) & (end[-1][up[good]] - start[-1][up[good]] > 1)
        start.append(s[good])
        end.append(e[good])
    depth = np.repeat(np.arange(m + 1), [len(s) for s in start])
    base = np.concatenate([[0], np.cumsum([len(s) for s in start])])
    child, children = [], []
    for level in range(m + 1):
        below = start[level + 1] if level < m else np.zeros(0, np.int64)
        a, b = np.searchsorted(below, start[level]), np.searchsorted(below, end[level])
        b = np.where(end[level] - start[level] > 1, b, a)
        child.append(base[level] + len(start[level]) + a)
        children.append(b - a)
    s, e = np.concatenate(start), np.concatenate(end)
    leaf = e - s == 1
    length = np.where(leaf, m, depth)
    full = np.where(np.arange(m) < length[:, None], codes[s] + 1, 0)
    return Tree(full, length, depth, total[e] - total[s], np.concatenate(child), np.concatenate(children), s, codes, counts)


class Measure:
    """Weighted sums over explicit matrices d[i][other][s], for one query.

    All matrices lie in one flat table, with a row and a column of zeros before each for free attributes: a bound is one lookup for each attribute."""

    def __init__(self, matrices: list[np.ndarray], weights: tuple[int, ...], query: tuple[int, ...]):
        # half the width where no sum can need more
        kind = np.int32 if sum(w * int(d.max(initial=0)) for w, d in zip(weights, matrices)) + UNIT * sum(weights) < 2**31 else np.int64
        self.w = [(w * d.astype(np.int64)).astype(kind) for w, d in zip(weights, matrices)]
        self.m, self.tests = len(weights), 0
        self.width = np.array([len(d) + 1 for d in matrices])
        self.base = np.concatenate([[0], np.cumsum(self.width**2)[:-1]])
        self.flat = np.concatenate([np.pad(w, ((1, 0), (1, 0))).ravel() for w in self.w])
        self.rest = np.array([UNIT * sum(weights[i:]) for i in range(self.m + 1)])
        self.query = self.row(np.array(query) + 1)

    def row(self, codes: np.ndarray) -> np.ndarray:
        """Where the rows of some objects (codes plus 1) begin in the table."""
        return self.base + codes * self.width

    def joined(self, codes: np.ndarray, most: int = 512) -> list[tuple[np.ndarray, np.ndarray]]:
        """Matrices over neighbouring attributes taken together, as long as they have at most `most` values, and the codes of objects in them: fewer lookups for a distance."""
        out, kind = [], np.int16 if sum(int(w.max(initial=0)) for w in self.w) < 2**15 else self.w[0].dtype
        for i, w in enumerate(w.astype(kind) for w in self.w):
            if out and len(out[-1][0]) * len(w) <= most:
                d, x = out[-1]
                side = len(d) * len(w)
                out[-1] = (d[:, None, :, None] + w[None, :, None, :]).reshape(side, side), x * len(w) + codes[:, i]
            else:
                out.append((w, codes[:, i].astype(np.int64)))
        return out

    def low(self, codes: np.ndarray) -> np.ndarray:
        """Least distance from the query to anything below nodes: free attributes count nothing."""
        return self.flat[self.query + codes].sum(-1)

    def high(self, node: np.ndarray, length: np.ndarray, other_row: np.ndarray, other_length: np.ndarray) -> np.ndarray:
        """Greatest distance from anything below `other` to anything below `node`; the sides broadcast against each other."""
        return self.flat[other_row + node].sum(-1) + self.rest[np.minimum(length, other_length)]


def filter_pass(tree: Tree, measure: Measure, k: int, budget: int | None = None) -> tuple[np.ndarray, dict]:
    """Depth-first expansion of the latest inner candidate. Children inherit the parent's support count and add only supporters that the parent
    did not have; older candidates gain children that support them where the parent did not. What k objects rule out goes at once.

    With a budget, leaf candidates beyond it are spilled (they neither support nor are tested again before the second pass).
    Returns the leaves' nodes that are left, and counters."""
    t, none = tree, np.zeros(0, np.int64)
    low, spt = np.zeros(len(t.cnt), np.int64), np.zeros(len(t.cnt), np.int64)
    codes, length, row = t.codes, t.length, measure.row(t.codes)
    itself = measure.high(codes, length, row, length)
    stays = lambda x: spt[x] + np.where(low[x] > itself[x], t.cnt[x] - 1, 0) < k
    inner, leaves, kept, spilled, peak, peak_before = np.array([0]), none, [], 0, 1, 1
    if not t.children[0]:
        low[:1] = measure.low(codes[:1])
        inner, leaves = none, np.array([0])
    while len(inner):
        parent, inner = inner[-1], inner[:-1]
        older = np.concatenate([inner, leaves])
        fresh = np.arange(t.child[parent], t.child[parent] + t.children[parent])
        low[fresh], spt[fresh] = measure.low(codes[fresh]), spt[parent]
        c, f = older, fresh[:, None]
        had = low[c] > measure.high(codes[c], length[c], row[parent], length[parent])
        gave = low[parent] > measure.high(codes[parent], length[parent], row[c], length[c])
        lacks, open_ = c[~had], c[~gave]
        measure.tests += 2 * len(c) + len(fresh) * (len(lacks) + len(open_) + len(fresh) - 1)
        if len(lacks):
            spt[lacks] += t.cnt[fresh] @ (low[lacks] > measure.high(codes[lacks], length[lacks], row[f], length[f]))
        if len(open_):
            spt[fresh] += (low[f] > measure.high(codes[f], length[f], row[open_], length[open_])) @ t.cnt[open_]
        among = low[f] > measure.high(codes[f], length[f], row[fresh], length[fresh])
        np.fill_diagonal(among, False)
        spt[fresh] += among @ t.cnt[fresh]
        peak_before = max(peak_before, len(older) + len(fresh))
        fresh = fresh[stays(fresh)]
        branch = t.children[fresh] > 0
        inner = np.concatenate([inner[stays(inner)], fresh[branch][::-1]])
        leaves = np.concatenate([leaves[stays(leaves)], fresh[~branch]])
        if budget is not None and len(inner) + len(leaves) > budget and len(leaves):
            n = min(len(leaves), len(inner) + len(leaves) - budget)
            kept.append(leaves[:n])
            leaves, spilled = leaves[n:], spilled + n
        peak = max(peak, len(inner) + len(leaves))
    return np.concatenate([*kept, leaves]), {"peak": peak, "peak_before": peak_before, "spilled": spilled}


def refine_pass(tree: Tree, cands: np.ndarray, measure: Measure, k: int, budget: int | None = None) -> tuple[np.ndarray, dict]:
    """Loads of candidates, each against all leaves in packing order, until the load is empty: a candidate leaves it at the leaf that brings its
    k-th closer object, at once if its own duplicates do. Leaves are taken in runs; what a run would have cost leaf by leaf is counted."""
    n, m = len(tree.leaf_codes), measure.m
    out, scanned, scans = [], 0, 0
    size = budget or max(len(cands), 1)
    for at in range(0, len(cands), size):
        load = cands[at : at + size]
        codes, own = tree.leaf_codes[tree.first[load]], tree.first[load]
        low = measure.low(codes + 1)
        have = np.where(low > sum(measure.w[i][codes[:, i], codes[:, i]] for i in range(m)), tree.cnt[load] - 1, 0)
        stop = np.where(have >= k, 0, n)  # leaves read with the candidate in the load
        alive, first = np.flatnonzero(have < k), 0
        while len(alive) and first < n:
            last = min(n, first + max(64, PAIRS // len(alive)))
            leaf = tree.leaf_codes[first:last]
            closer = sum(measure.w[i][np.ix_(leaf[:, i], codes[alive, i])] for i in range(m)) < low[alive]
            mine = (own[alive] >= first) & (own[alive] < last)
            closer[own[alive[mine]] - first, np.flatnonzero(mine)] = False
            total = np.cumsum(closer * tree.leaf_cnt[first:last, None], axis=0) + have[alive]
            done = total[-1] >= k
            stop[alive[done]] = first + np.argmax(total[:, done] >= k, axis=0) + 1
            have[alive], first = total[-1], last
            alive = alive[~done]
        measure.tests += int((stop - (own < stop)).sum())
        scanned, scans = scanned + int(stop.max(initial=0)), scans + 1
        out.append(load[have < k])
    return np.concatenate([np.zeros(0, np.int64), *out]), {"scanned": scanned, "scans": scans}


COUNTERS = ("peak", "peak_before", "spilled", "survivors", "tests", "scanned", "scans")


def answer(tree: Tree | None, measure: Measure, k: int, budget: int | None = None, phase: str = "both") -> tuple[np.ndarray, dict]:
    """Nodes of the answer's leaves (of the survivors in phase 'filter') and all counters of one query."""
    found, got = np.zeros(0, np.int64), dict.fromkeys(COUNTERS, 0)
    if tree is not None and k > 0:
        found, one = filter_pass(tree, measure, k, budget)
        got |= one | {"survivors": len(found)}
        if phase != "filter":
            found, two = refine_pass(tree, found, measure, k, budget)
            got |= two
        got["tests"] = measure.tests
    return found, got


def two_pass(leaves: DataFrame, queries: DataFrame, m: int, matrices: list[np.ndarray], budget: int | None = None, phase: str = "both", timed: bool = False) -> DataFrame:
    """queries: query_id, a_1..a_m, k, w (array of weights). Returns query_id, a_1..a_m, cnt of the answer's leaves, with the query's counters:
    peak and peak_before (candidates held), spilled, survivors of the filter, tests, scanned leaves, scans; `timed`: and the milliseconds it took.
    A query with no answer has one row of null codes. A task grows the tree once, for all its queries."""
    a = columns(m)
    if leaves.count() > MAX_LEAVES:
        raise ValueError("the index exceeds an executor: use rknn_levels or rknn_dual")
    own = leaves.select(*a, "cnt").orderBy(*a).toPandas()
    held = leaves.sparkSession.sparkContext.broadcast((own[a].to_numpy(np.int64), own["cnt"].to_numpy(np.int64), matrices))

    def step(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        codes, counts, d = held.value
        tree = grow(codes, counts, m) if len(codes) else None
        for batch in batches:
            rows = []
            for q in batch.itertuples(index=False):
                began = time.perf_counter()
                measure = Measure(d, tuple(int(x) for x in q.w), tuple(int(getattr(q, x)) for x in a))
                found, got = answer(tree, measure, int(q.k), budget, phase)
                tail = [got[c] for c in COUNTERS] + [1000 * (time.perf_counter() - began)] * timed
                rows += [(q.query_id, *(tree.codes[f] - 1).tolist(), int(tree.cnt[f]), *tail) for f in found] or [(q.query_id, *[None] * m, 0, *tail)]
            yield pd.DataFrame(rows, columns=["query_id", *a, "cnt", *COUNTERS, *["ms"] * timed]).astype({x: "Int64" for x in a})

    schema = f"query_id long, {', '.join(f'{x} long' for x in a)}, cnt long, " + ", ".join(f"{c} long" for c in COUNTERS) + ", ms double" * timed
    return queries.select("query_id", *a, "k", "w").mapInPandas(step, schema)


def scrambled_matrix(n: int) -> np.ndarray:
    """The integers of functions.space.scrambled for codes 0..n."""
    a, b = np.meshgrid(np.arange(n + 1), np.arange(n + 1), indexing="ij")
    lo, hi = np.minimum(a, b), np.maximum(a, b)
    return np.where(a == b, 0, np.where(lo == 0, UNIT, 1 + (271 * lo * lo + 59 * hi * hi + 37 * lo * hi + 53) % UNIT))
