"""The running example with all its bounds, and every method against the definition on random instances."""

import numpy as np
import plain_passes
import pytest

from revnn.functions.space import Space, default_space, matrix, scrambled_one_way, weighted_max, weighted_sum
from revnn.operators import baselines, costs, rknn, trial, two_pass
from revnn.plans import index as ix

# Codes: os MSW 1, RHL 2, SL 3; db DB2 1, Informix 2, Oracle 3.
OS = {(1, 2): 800, (1, 3): 1000, (2, 3): 100}
DB = {(2, 1): 500, (2, 3): 900, (1, 3): 500}
both = lambda d: d | {(b, a): x for (a, b), x in d.items()}
EXAMPLE = Space((matrix(both(OS)), matrix(both(DB))), (1, 1), weighted_sum())
LEAVES = [(1, 2, 1), (1, 3, 1), (2, 3, 1), (3, 1, 2)]
Q = rknn.Query((1, 2), 1)


def frame(spark, rows, m):
    return spark.createDataFrame(rows, ", ".join(f"a_{i} long" for i in range(1, m + 1)) + ", cnt long")


@pytest.fixture(scope="module")
def example(spark):
    return ix.from_leaves(frame(spark, LEAVES, 2), 2)


def test_running_example_bounds(example):
    nodes = {(r.level, r.a_1, r.a_2): (r.is_leaf, r.cnt, r.low, r.high) for r in rknn.with_low(example.nodes, EXAMPLE, Q).collect()}
    assert nodes == {(1, 1, None): (False, 2, 0, 1000), (2, 1, 2): (True, 1, 0, 0), (2, 1, 3): (True, 1, 900, 0), (1, 2, 3): (True, 1, 1700, 0), (1, 3, 1): (True, 2, 1500, 0)}
    assert [(r.a_1, r.a_2) for r in rknn.prune_simple(example.nodes, EXAMPLE, Q).collect()] == [(3, 1)]
    pairs = {((r.c_a_1, r.c_a_2), (r.r_a_1, r.r_a_2)) for r in rknn.support_pairs(example.leaves, EXAMPLE, Q).collect()}
    assert {(c, r) for c, r in pairs if c == (2, 3)} == {((2, 3), (3, 1)), ((2, 3), (1, 3))} and ((1, 3), (2, 3)) in pairs and ((3, 1), (2, 3)) in pairs
    assert {(r.a_1, r.a_2) for r in rknn.prune_by_set(example.leaves, EXAMPLE, Q).collect()} == {(1, 3), (2, 3), (3, 1)}


def test_running_example_answers(example):
    got = lambda df: sorted(tuple(r) for r in df.select("a_1", "a_2", "cnt").collect())
    assert got(rknn.rknn_levels(example, EXAMPLE, Q, phase="filter", start=1)) == [(1, 2, 1), (1, 3, 1)]
    for method in (rknn.rknn_exact(example.leaves, EXAMPLE, Q), rknn.rknn_levels(example, EXAMPLE, Q), rknn.rknn_levels(example, EXAMPLE, Q, keep_pruned=True), rknn.rknn_dual(example, EXAMPLE, Q), rknn.rknn_by_radius(example.leaves, EXAMPLE, Q)):
        assert got(method) == [(1, 2, 1)]
    assert rknn.rknn_levels(example, EXAMPLE, rknn.Query((1, 2), 0)).count() == 0
    assert got(rknn.rknn_levels(example, EXAMPLE, rknn.Query((1, 2), 9))) == LEAVES


def brute(rows, d, w, q, k):
    out = []
    dist = lambda u, s: sum(w[i] * int(d[i][u[i], s[i]]) for i in range(len(w)))
    for s in rows:
        low = dist(q, s[:-1])
        n = sum(u[-1] for u in rows if dist(u[:-1], s[:-1]) < low) - (1 if dist(s[:-1], s[:-1]) < low else 0)
        if n < k:
            out.append(tuple(s))
    return sorted(out)


def instance(rng):
    m = int(rng.integers(1, 5))
    sizes = rng.integers(1, 6, m)
    d = []
    for n in sizes:
        x = rng.integers(0, 1001, (n + 1, n + 1))
        np.fill_diagonal(x, 0)
        d.append(x)
    codes = np.stack([rng.integers(1, n + 1, 60) for n in sizes], axis=1)
    rows, counts = np.unique(codes[: int(rng.integers(1, 61))], axis=0, return_counts=True)
    return m, d, [(*r, int(c)) for r, c in zip(rows.tolist(), counts)], tuple(int(x) for x in rng.integers(1, 10, m)), tuple(int(rng.integers(1, n + 1)) for n in sizes), int(rng.integers(1, 8))


@pytest.mark.parametrize("budget", [None, 3])
def test_depth_first_passes(budget):
    """Answers against the definition, counters against passes written without arrays. Also fails if a node's own objects count where it does
    not bound itself, or if a candidate meets itself in the second pass."""
    rng = np.random.default_rng(11)
    for _ in range(300):
        m, d, rows, w, q, k = instance(rng)
        codes, counts = np.array([r[:-1] for r in rows]), np.array([r[-1] for r in rows])
        measure = plain_passes.Measure(d, w, q)
        root, made = plain_passes.grow(codes, counts, m)
        root.low = measure.low(root.codes)
        survivors, one = plain_passes.filter_pass(root, measure, k, budget)
        left = len(survivors)
        found, two = plain_passes.refine_pass(survivors, [plain_passes.Node(tuple(r[:-1]), r[-1], True) for r in rows], measure, k, budget)
        want = brute(rows, d, w, q, k)
        assert sorted((*x.codes, x.cnt) for x in found) == want
        tree = two_pass.grow(codes, counts, m)
        assert len(tree.cnt) == made
        at, got = two_pass.answer(tree, two_pass.Measure(d, w, q), k, budget)
        assert got == one | two | {"survivors": left, "tests": measure.tests}
        assert sorted((*(tree.codes[x] - 1).tolist(), int(tree.cnt[x])) for x in at) == want
        assert budget or two["scans"] <= 1


def plain_scan(data, d, w, q, k):
    """closer, visited of each object's scan, one object at a time."""
    dist = lambda u, s: sum(w[i] * int(d[i][u[i], s[i]]) for i in range(len(w)))
    out = []
    for i, s in enumerate(data):
        low, closer, visited = dist(q, s), 0, len(data)
        for j, u in enumerate(data):
            if j != i and dist(u, s) < low:
                closer += 1
                if closer == k:
                    visited = j + 1
                    break
        out.append((closer, visited))
    return out


def test_trials_against_plain_scans(spark):
    """All counts of all three methods on random objects in random order, with non-zero self distances in half of them."""
    rng = np.random.default_rng(12)
    for case in range(6):
        m, d, _, w, q, k = instance(rng)
        for x in d:
            if case % 2:
                np.fill_diagonal(x, rng.integers(0, 300, len(x)))
        data = np.stack([rng.integers(1, len(x), 90) for x in d], axis=1)
        df = spark.createDataFrame([(i, *map(int, r)) for i, r in enumerate(data)], "pos long, " + ", ".join(f"a_{i + 1} long" for i in range(m)))
        asked = spark.createDataFrame([(0, *q, k, list(w))], "query_id long, " + ", ".join(f"a_{i + 1} long" for i in range(m)) + ", k int, w array<long>")
        page = 7 * (4 * m + 8)
        r = trial.trials(df, asked, m, d, page_bytes=page, share=0.1, timed=True).first()
        plain = plain_scan(data.tolist(), d, w, q, k)
        visited = [v for _, v in plain]
        scans = spark.createDataFrame([(i, v, c < k) for i, (c, v) in enumerate(plain)], "s long, visited long, in_result boolean")
        blocks = baselines.block_rknn(scans.withColumn("closer", scans.s), 9)
        io = costs.scan_pages(scans, 7, costs.cache_pages(13, 0.1)).agg({"sequential": "sum", "random": "sum"}).first()
        bio = costs.block_pages(blocks, 7).agg({"sequential": "sum", "random": "sum"}).first()
        assert (r.answer, r.scan_visited, r.scan_sequential, r.scan_random) == (sum(c < k for c, _ in plain), sum(visited), io["sum(sequential)"], io["sum(random)"])
        assert (r.block_visited, r.block_sequential, r.block_random) == (sum(max(visited[i : i + 9]) for i in range(0, 90, 9)), bio["sum(sequential)"], bio["sum(random)"])
        # the tree assumes nothing about self distances but what its bounds test, so both agree
        assert r.agree == 1 and min(r.pass_ms, r.scan_ms, r.block_ms) > 0


@pytest.mark.parametrize("limits", [{}, {"START_NODES": 1, "BROADCAST_ROWS": 60}, {"START_NODES": 1, "MAX_PAIRS": 200}])
def test_methods_agree(spark, monkeypatch, limits):
    """Also beyond the limits: sides too large for a broadcast, levels with too many pairs, filter passes from the first level on."""
    for name, value in limits.items():
        monkeypatch.setattr(rknn, name, value)
    rng = np.random.default_rng(4)
    rows = sorted({tuple(int(x) for x in r) for r in rng.integers(1, 6, (70, 3))})
    leaves = [(*r, int(rng.integers(1, 4))) for r in rows]
    for space in (default_space((2, 1, 3)), default_space((1, 1, 2), kind=scrambled_one_way), default_space((1, 2, 1), weighted_max()))[: 3 if not limits else 1]:
        index = ix.from_leaves(frame(spark, leaves, 3), 3)
        q = rknn.Query((2, 3, 9), 6)
        low = lambda s: Plain(space).distance(q.codes, s)
        want = [s for s in leaves if sum(u[3] for u in leaves if Plain(space).distance(u, s) < low(s)) - (low(s) > 0) < 6]
        assert 0 < len(want) < len(leaves)
        methods = [rknn.rknn_exact(index.leaves, space, q), rknn.rknn_levels(index, space, q), rknn.rknn_levels(index, space, q, keep_pruned=True), rknn.rknn_dual(index, space, q), rknn.rknn_by_radius(index.leaves, space, q), rknn.rknn_pairwise(index, space, q, level=2), rknn.rknn_pairwise(index, space, q, level=2, rules="one"), rknn.rknn_levels(index, space, q, budget=2)]
        for method in methods if not limits else methods[:7]:
            assert sorted(tuple(r) for r in method.collect()) == want
            assert "CartesianProduct" not in method._jdf.queryExecution().toString()


class Plain:
    """Distances of the default matrices, once more in Python."""

    def __init__(self, space):
        self.w, self.kind, self.max = space.weights, space.dissimilarities[0].name, space.combiner.name == "max"

    def distance(self, u, s):
        d = []
        for a, b in zip(u[:3], s[:3]):
            lo, hi = (a, b) if self.kind == "scrambled_one_way" else (min(a, b), max(a, b))
            d.append(0 if a == b else 1 + (271 * lo * lo + 59 * hi * hi + 37 * lo * hi + 53) % 1000)
        terms = [w * x for w, x in zip(self.w, d)]
        return max(terms) if self.max else sum(terms)


@pytest.mark.parametrize("parts", [200_000, 30])
def test_two_classes_and_influence(spark, monkeypatch, parts):
    monkeypatch.setattr(rknn, "BROADCAST_ROWS", parts)
    monkeypatch.setattr(rknn, "START_NODES", 4)
    rng = np.random.default_rng(5)
    some = lambda n: [(*map(int, r), int(rng.integers(1, 4))) for r in np.unique(rng.integers(1, 6, (n, 3)), axis=0)]
    targets, rivals, space, q = some(60), some(40), default_space((2, 1, 3)), rknn.Query((2, 3, 4), 5)
    d = Plain(space).distance
    want = [t for t in targets if sum(u[3] for u in rivals if d(u, t) < d(q.codes, t)) < 5]
    t, r = frame(spark, targets, 3), frame(spark, rivals, 3)
    assert 0 < len(want) < len(targets)
    index = ix.two_class(t, r, 3)
    assert sorted(tuple(x) for x in rknn.rknn_bichromatic(t, r, space, q).collect()) == want
    assert sorted(tuple(x) for x in rknn.rknn_bichromatic_levels(index, space, q).collect()) == want
    got = {x[:3]: x[4] for x in map(tuple, rknn.influence(t, r, space, 5).collect())}
    assert got == {u[:3]: sum(s[3] for s in targets if sum(v[3] for v in rivals if d(v, s) < d(u, s)) < 5) for u in rivals}


def test_running_totals_and_packing(spark):
    rows = [(int(a), int(b), int(c)) for a, b, c in np.unique(np.random.default_rng(1).integers(1, 9, (300, 3)), axis=0)]
    df = spark.createDataFrame(rows, "a_1 long, a_2 long, cnt long").groupBy("a_1", "a_2").sum("cnt").withColumnRenamed("sum(cnt)", "cnt").repartition(5)
    every = sorted(tuple(r) for r in df.collect())
    got = {r[:2]: r[3] for r in map(tuple, ix.running_total(df, ["a_1", "a_2"], "cnt", "ahead").select("a_1", "a_2", "cnt", "ahead").collect())}
    assert got == {r[:2]: sum(x[2] for x in every[:i]) for i, r in enumerate(every)}
    packed = sorted(map(tuple, ix.pack_depth_first(df, 2, seed=7).select("ordinal", "a_1", "a_2").collect()))
    assert [p[0] for p in packed] == list(range(len(every)))
    tops = [p[1] for p in packed]
    assert [x for i, x in enumerate(tops) if not i or tops[i - 1] != x] != sorted(set(tops)) and len({x for i, x in enumerate(tops) if not i or tops[i - 1] != x}) == sum(1 for i, x in enumerate(tops) if not i or tops[i - 1] != x)


def test_lru_closed_form(spark):
    rng = np.random.default_rng(2)
    for cache in (1, 3, 6):
        scans = [(i, int(x)) for i, x in enumerate(rng.integers(1, 10, 60))]
        got = costs.scan_pages(spark.createDataFrame(scans, "s long, visited long"), 1, cache).agg({"pages": "sum", "sequential": "sum", "random": "sum"}).first()
        trace = spark.createDataFrame([(0, 1000 * i + p, p) for i, n in scans for p in range(n)], "query_id long, step long, page long")
        replay = costs.lru_replay(trace, cache).first()
        assert got["sum(pages)"] - got["sum(sequential)"] - got["sum(random)"] == replay.hits


def test_streamed_index_equals_batch(spark, tmp_path):
    from revnn.streaming.maintain import maintain_leaves

    rows = spark.createDataFrame([(x % 3, x % 5) for x in range(60)], "v_1 long, v_2 long")
    for i in range(3):
        rows.where(f"v_1 = {i}").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    names = ix.fit_dictionaries(rows, 2)
    stream = spark.readStream.schema(rows.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    query = maintain_leaves(stream, 2, names, str(tmp_path / "leaves"), str(tmp_path / "cp"))
    query.processAllAvailable()
    query.stop()
    last = max(int(p.name) for p in (tmp_path / "leaves").iterdir() if p.name.isdigit())
    got = sorted(tuple(r) for r in spark.read.parquet(str(tmp_path / f"leaves/{last}")).collect())
    assert got == sorted(tuple(r) for r in ix.build_leaves(ix.encode(rows, 2, names), 2).collect())


def test_empty_and_saved_index(spark, tmp_path):
    empty = ix.from_leaves(frame(spark, [], 2), 2)
    assert rknn.rknn_levels(empty, EXAMPLE, Q).count() == 0 and rknn.rknn_dual(empty, EXAMPLE, Q).count() == 0
    index = ix.from_leaves(frame(spark, LEAVES, 2), 2)
    ix.save_index(index, str(tmp_path / "index"))
    again = ix.load_index(spark, str(tmp_path / "index"))
    assert again.m == 2 and rknn.rknn_dual(again, EXAMPLE, Q).count() == 1


def test_lru_replay_reads_every_scan(spark):
    from pyspark.sql import functions as F

    from revnn import catalogue
    from revnn.operators import costs

    sf = "/root/testdata/sf0.01"
    scans = costs.scan_pages(catalogue.scanned(spark, sf, "cust2", 20), catalogue.SMALL_PAGE, 2).select("s", "pages").cache()
    trace = scans.select(F.lit(0).cast("bigint").alias("query_id"), "s", F.posexplode(F.sequence(F.lit(0), F.col("pages") - 1)).alias("p", "page")).select("query_id", F.col("s").alias("scan"), (F.col("s") * 1_000_000 + F.col("p")).alias("step"), "page")
    assert scans.count() > 200
    assert catalogue.queries()["lru_replay_cust2"](spark, sf).collect() == costs.lru_replay(trace, 2).collect()


def duplicated(spark, copies):
    """Objects of few combinations in random order, as encoded rows with places, and the same as a list."""
    data = [tuple(map(int, r)) for r in np.random.default_rng(21).integers(1, 5, (copies, 2))]
    return spark.createDataFrame([(i, *r) for i, r in enumerate(data)], "pos long, a_1 long, a_2 long").repartition(3), data


@pytest.mark.parametrize("limits", [{}, {"EARLY": 2}, {"EARLY": 99, "parts": 3}])
def test_scans_by_combination(spark, monkeypatch, limits):
    """Each object's scan, one at a time, whether its own copies are closer to it than the query or not; also in rounds and in parts."""
    monkeypatch.setattr(baselines, "EARLY", limits.get("EARLY", 256))
    monkeypatch.setattr(rknn, "BROADCAST_ROWS", limits.get("parts", 200_000))
    rows, data = duplicated(spark, 150)
    space, d = default_space((2, 1)), [two_pass.scrambled_matrix(9)] * 2
    for codes, k in (((2, 3), 7), ((9, 1), 1), ((1, 1), 140), ((1, 1), 0)):
        got = [tuple(r) for r in baselines.scan_rknn(rows, space, rknn.Query(codes, k)).orderBy("s").collect()]
        want = plain_scan(data, d, (2, 1), codes, k)
        assert got == [(i, c, v, c < k) for i, (c, v) in enumerate(want)] if k else not any(r[3] for r in got)
        won = sorted(r.pos for r in baselines.theta_join_rknn(rows, space, rknn.Query(codes, k)).collect())
        assert won == [i for i, (c, _) in enumerate(want) if c < k]


def test_scans_join_combinations_not_objects(spark):
    """A hundred thousand objects of 16 combinations: pairs of objects would be ten billion."""
    import time

    base = spark.range(100_000).selectExpr("id AS pos", "1 + id % 4 AS a_1", "1 + id div 4 % 4 AS a_2")
    began = time.perf_counter()
    space, q = default_space((2, 1)), rknn.Query((2, 3), 7)
    inside = baselines.scan_rknn(base, space, q).where("in_result").count()
    assert inside == baselines.theta_join_rknn(base, space, q).count() > 0 and time.perf_counter() - began < 60


def test_lru_replay_counts_long_scans_at_once(spark):
    """As page by page, for scans shorter and longer than the cache; one of a billion pages takes no time."""
    from pyspark.sql import functions as F

    rng = np.random.default_rng(3)
    for cache in (1, 2, 5):
        df = spark.createDataFrame([(i, int(x)) for i, x in enumerate(rng.integers(1, 12, 80))], "s long, pages long")
        trace = df.select(F.lit(0).cast("bigint").alias("query_id"), F.col("s").alias("scan"), F.posexplode(F.sequence(F.lit(0), F.col("pages") - 1)).alias("p", "page")).withColumn("step", F.expr("scan * 100 + p"))
        assert costs.lru_replay_scans(df, cache).collect() == costs.lru_replay(trace, cache).collect()
    assert tuple(costs.lru_replay_scans(spark.createDataFrame([(0, 10**9)], "s long, pages long"), 2).first()) == (0, 10**9 - 1, 1, 0)


def test_dual_descent_leaves_out_what_copies_rule_out(spark, monkeypatch):
    rows = [(a, b, 9 if a < 4 else 2) for a in range(1, 6) for b in range(1, 6)]
    space, q, sizes = default_space((2, 1)), rknn.Query((2, 3), 8), []
    index = ix.from_leaves(frame(spark, rows, 2), 2)
    monkeypatch.setattr(rknn, "cut", lambda df, real=rknn.cut: (lambda out: sizes.append(out.count()) or out)(real(df)))
    got = sorted(tuple(r) for r in rknn.rknn_dual(index, space, q).collect())
    assert got == brute(rows, [two_pass.scrambled_matrix(5)] * 2, (2, 1), q.codes, q.k)
    assert sizes[0] == 11  # ten leaves of two copies, and the query's own
