"""Trials of many objects: what a worker holds and does follows leaves, not objects."""

import numpy as np
import pytest

from revnn.operators import costs, trial, two_pass


def plain_counts(data, d, w, q, k, per_page, cache, block):
    """answer, visited, the block scan's, and sequential and random pages, one object at a time."""
    far = sum(x * y[np.ix_(data[:, i], data[:, i])] for i, (x, y) in enumerate(zip(w, d)))  # other, s
    low = sum(x * y[q[i], data[:, i]] for i, (x, y) in enumerate(zip(w, d)))
    closer = far < low
    np.fill_diagonal(closer, False)
    places = [np.flatnonzero(closer[:, s]) for s in range(len(data))]
    visited = [int(p[k - 1]) + 1 if len(p) >= k else len(data) for p in places]
    had = sequential = random = 0
    for v in visited:
        pages = (v - 1) // per_page + 1
        missed = max(pages - had, 0)
        sequential, random = sequential + max(missed - 1, 0), random + (missed > 0)
        had = 0 if pages > cache else max(had, pages)
    blocks = [max(visited[a : a + block]) for a in range(0, len(data), block)]
    return sum(len(p) < k for p in places), sum(visited), sum(blocks), sequential, random


@pytest.mark.parametrize("case", range(8))
def test_each_k_against_plain_scans(monkeypatch, case):
    """All k of a query at once, over many slices; copies, zero and non-zero self distances, sums that need more than 16 bits."""
    monkeypatch.setattr(trial, "SLICE", 16)
    monkeypatch.setattr(trial, "PAIRS", 1 << 10)
    rng = np.random.default_rng(case)
    sizes, w = [3, 4, 2], (3, 1, 2 if case < 6 else 40)
    d = [rng.integers(1, 1000, (n + 1, n + 1)) for n in sizes]
    for x in d:
        np.fill_diagonal(x, rng.integers(0, 300, len(x)) if case % 2 else 0)
    data = np.stack([rng.integers(1, n + 1, 300) for n in sizes], axis=1)
    leaves, leaf, counts = np.unique(data, axis=0, return_inverse=True, return_counts=True)
    tree, objects = two_pass.grow(leaves, counts, 3), trial.Objects.of(leaf.ravel().astype(np.int32), counts, 20, 30)
    ks, page, q = [1, 5, 20], 7 * 20, tuple(map(int, data[5]))
    for k, row in zip(ks, trial.each(tree, objects, d, w, q, ks, page, 0.1, False)):
        r = dict(zip(trial.COUNTS, row))
        want = plain_counts(data, d, w, q, k, 7, costs.cache_pages(43, 0.1), 30)
        assert (r["answer"], r["scan_visited"], r["block_visited"], r["scan_sequential"], r["scan_random"]) == want and r["agree"] == 1


def test_closer_objects_are_found_once_for_all_k(monkeypatch):
    leaf = np.random.default_rng(3).integers(0, 20, 2000).astype(np.int32)
    codes, counts = np.arange(1, 21)[:, None], np.bincount(leaf)
    calls = []
    monkeypatch.setattr(trial, "closer_places", lambda *x, real=trial.closer_places: calls.append(1) or real(*x))
    objects = trial.Objects.of(leaf, counts, 20, 100)
    assert len(list(trial.each(two_pass.grow(codes, counts, 1), objects, [two_pass.scrambled_matrix(20)], (1,), (7,), [1, 5, 10, 15, 20], 4096, 0.05, False))) == 5
    assert calls == [1]


def test_a_worker_holds_four_bytes_an_object():
    """36,000,000 objects (lineitem 60 times sf0.1) are within the limit, and nothing but their leaf numbers grows with them."""
    assert trial.MAX_OBJECTS >= 36_000_000
    leaf = np.random.default_rng(4).integers(0, 50, 1_000_000).astype(np.int32)
    objects = trial.Objects.of(leaf, np.bincount(leaf), 20, 50_000)
    assert objects.leaf.nbytes == 4_000_000 and sum(x.nbytes for x in vars(objects).values() if isinstance(x, np.ndarray)) < 4_100_000


def test_joins_of_a_source_are_made_once(spark, monkeypatch):
    from revnn import experiments
    from revnn.sources.workloads import WORKLOADS

    seen = []
    real = experiments.ix.encode
    monkeypatch.setattr(experiments.ix, "encode", lambda rows, m: seen.append(rows._jdf.queryExecution().analyzed().toString()) or real(rows, m))
    experiments.measured(spark, "/root/testdata/sf0.001", WORKLOADS["lio7"], (1,), 1)
    assert seen and "Join" not in seen[0]


def test_memory_is_taken_over_all_queries(spark, monkeypatch):
    import __spark_entry__ as e
    from revnn import experiments

    asked = []
    monkeypatch.setattr(experiments, "measured", lambda s, d, w, ks, n, **rest: asked.append((ks, n)) or s.sql("SELECT 1 AS k, 1 AS objects, 1 AS peak"))
    for key in ("lio7", "ev5", "part3"):
        e.queries()[f"memory_by_k_{key}"](spark, "/root/testdata/sf0.001")
    assert asked == [(experiments.KS, experiments.QUERIES)] * 3


def test_dual_descent_narrows_numeric_buckets(spark, monkeypatch):
    """Prices of few copies: answers as by definition, below zero too, while few of a bucket's values meet a candidate, and candidates of far buckets none."""
    from revnn.functions.space import Space, buckets, numeric
    from revnn.operators import rknn
    from revnn.plans import index as ix

    rng = np.random.default_rng(6)
    values = rng.choice(np.arange(-1200, 3000), 1500, replace=False)
    copies = rng.integers(1, 3, len(values))
    space, k, q = Space((buckets(), numeric(400, 1000)), (1, 3)), 40, 777
    assert [w for w, _ in space.finer(2)] == [50, 5] and space.finer(1) == []
    leaves = spark.createDataFrame([(int(v // 400), int(v), int(n)) for v, n in zip(values, copies)], "a_1 long, a_2 long, cnt long")
    far = lambda u, s: 3 * np.minimum(1000 * abs(u - s) // 1000, 1000)
    want = [int(s) for s, n in zip(values, copies) if copies[far(values, s) < far(q, s)].sum() - (far(q, s) > 0) < k]
    rows = []
    monkeypatch.setattr(rknn, "measured_cut", lambda df, real=rknn.measured_cut, **x: rows.append(df.count()) or real(df, **x))
    got = rknn.rknn_dual(ix.from_leaves(leaves, 2), space, rknn.Query((q // 400, q), k)).collect()
    assert sorted(r.a_2 for r in got) == sorted(want) and 0 < len(want) < 500
    assert sum(rows) < 15_000
    monkeypatch.setattr(rknn, "START_NODES", 0)
    got = rknn.rknn_dual(ix.from_leaves(leaves, 2), space, rknn.Query((q // 400, q), k)).collect()
    assert sorted(r.a_2 for r in got) == sorted(want)
