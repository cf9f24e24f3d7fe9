"""The two passes once more, object by object and without arrays: what the kernel's answers and counters are held against."""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np

from revnn.functions.space import UNIT


@dataclass
class Node:
    codes: tuple[int, ...]
    cnt: int
    leaf: bool
    low: int = 0
    children: list[Node] = field(default_factory=list)
    spt: int = 0
    first: int = 0  # ordinal of its first leaf in packing order


def grow(codes: np.ndarray, counts: np.ndarray, m: int) -> tuple[Node, int]:
    """Compressed tree over leaves sorted in packing order, and the number of its nodes."""
    made = 0

    def make(lo: int, hi: int, depth: int) -> Node:
        nonlocal made
        made += 1
        if hi - lo == 1:
            return Node(tuple(codes[lo].tolist()), int(counts[lo]), True, first=lo)
        node = Node(tuple(codes[lo, :depth].tolist()), int(counts[lo:hi].sum()), False, first=lo)
        at = np.flatnonzero(np.diff(codes[lo:hi, depth])) + lo + 1
        edges = [lo, *at.tolist(), hi]
        node.children = [make(a, b, depth + 1) for a, b in zip(edges[:-1], edges[1:])]
        return node

    return make(0, len(codes), 0), made


class Measure:
    """Weighted sums over explicit matrices d[i][other][s]."""

    def __init__(self, matrices: list[np.ndarray], weights: tuple[int, ...], query: tuple[int, ...]):
        self.d, self.w, self.q, self.m = matrices, weights, query, len(weights)
        self.rest = [UNIT * sum(weights[i:]) for i in range(self.m + 1)]
        self.tests = 0

    def low(self, codes: tuple[int, ...]) -> int:
        return sum(self.w[i] * int(self.d[i][self.q[i], c]) for i, c in enumerate(codes))

    def high(self, node: tuple[int, ...], other: tuple[int, ...]) -> int:
        n = min(len(node), len(other))
        return sum(self.w[i] * int(self.d[i][other[i], node[i]]) for i in range(n)) + self.rest[n]

    def supports(self, other: Node, node: Node) -> bool:
        self.tests += 1
        return node.low > self.high(node.codes, other.codes)


def _closer(x: Node, measure: Measure) -> int:
    """Supporters, and its own others where the node bounds itself."""
    return x.spt + (x.cnt - 1 if x.low > measure.high(x.codes, x.codes) else 0)


def filter_pass(root: Node, measure: Measure, k: int, budget: int | None = None) -> tuple[list[Node], dict]:
    """Depth-first expansion of the latest inner candidate. Children inherit the parent's support count and add only supporters that the parent
    did not have; older candidates gain children that support them where the parent did not. What k objects rule out goes at once.

    With a budget, leaf candidates beyond it are spilled (they neither support nor are tested again before the second pass)."""
    inner, leaves, spilled, peak, peak_before = [root], [], 0, 1, 1
    if root.leaf:
        inner, leaves = [], [root]
    kept: list[Node] = []
    while inner:
        parent = inner.pop()
        older = [*inner, *leaves]
        to_older = [measure.supports(parent, s) for s in older]
        from_older = [measure.supports(s, parent) for s in older]
        fresh = []
        for child in parent.children:
            child.low, child.spt = measure.low(child.codes), parent.spt
            fresh.append(child)
        for child in fresh:
            for s, had, gave in zip(older, to_older, from_older):
                if not had and measure.supports(child, s):
                    s.spt += child.cnt
                if not gave and measure.supports(s, child):
                    child.spt += s.cnt
            for other in fresh:
                if other is not child and measure.supports(other, child):
                    child.spt += other.cnt
        peak_before = max(peak_before, len(older) + len(fresh))
        stays = lambda x: _closer(x, measure) < k
        inner = [x for x in inner if stays(x)] + [x for x in reversed(fresh) if not x.leaf and stays(x)]
        leaves = [x for x in leaves if stays(x)] + [x for x in fresh if x.leaf and stays(x)]
        if budget is not None and len(inner) + len(leaves) > budget and leaves:
            n = min(len(leaves), len(inner) + len(leaves) - budget)
            kept, leaves, spilled = kept + leaves[:n], leaves[n:], spilled + n
        peak = max(peak, len(inner) + len(leaves))
    return kept + leaves, {"peak": peak, "peak_before": peak_before, "spilled": spilled}


def refine_pass(cands: list[Node], all_leaves: list[Node], measure: Measure, k: int, budget: int | None = None) -> tuple[list[Node], dict]:
    """Loads of candidates, each against all leaves in packing order, until the load is empty."""
    out, scanned, scans = [], 0, 0
    size = budget or max(len(cands), 1)
    for at in range(0, len(cands), size):
        load = cands[at : at + size]
        scans += 1
        for c in load:
            c.spt = 0
        load = [c for c in load if _closer(c, measure) < k]
        for leaf in all_leaves:
            if not load:
                break
            scanned += 1
            for c in load:
                if leaf.codes != c.codes and measure.supports(leaf, c):
                    c.spt += leaf.cnt
            load = [c for c in load if _closer(c, measure) < k]
        out += load
    return out, {"scanned": scanned, "scans": scans}
