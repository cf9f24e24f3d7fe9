"""Sweeps: exact answers at every point, and the ways the measures move."""

import pytest
from pyspark.sql import functions as F

from revnn.experiments import measured, with_response
from revnn.functions import joins
from revnn.functions.space import custom, default_space
from revnn.operators import rknn
from revnn.plans import index as ix
from revnn.plans.index import columns
from revnn.sources.workloads import generated, read

def test_measures_of_a_dense_set(spark):
    found = measured(spark, "", generated(400, 2, 8, "id"), (1, 5), n_queries=10, page_bytes=64 * 16, timed=True)
    one, five = (r.asDict() for r in with_response(found).orderBy("k").collect())
    assert one["agree"] == five["agree"] == 1 and one["queries"] == 10 and one["objects"] == 400
    # the index is read twice whatever k is; scans read on until k closer objects are found
    assert one["pass_io_ms"] == five["pass_io_ms"] < one["scan_io_ms"] < five["scan_io_ms"]
    assert one["scan_visited"] < five["scan_visited"] and one["block_visited"] < one["scan_visited"]
    assert one["peak"] <= five["peak"] < one["objects"]
    assert all(r[f"{x}_response_ms"] == r[f"{x}_ms"] + r[f"{x}_io_ms"] and r[f"{x}_ms"] > 0 for r in (one, five) for x in ("pass", "scan", "block"))


def test_combining_functions_are_checked():
    sql = lambda t, w: "0"
    custom("fine", sql, lambda d, w: max(d), (1, 1))
    with pytest.raises(ValueError, match="not monotone"):
        custom("odd", sql, lambda d, w: d[0] - d[1], (1, 1))


def test_unknown_values_and_nulls(spark):
    rows = spark.createDataFrame([("x", 1), ("y", None), (None, 2)], "v_1 string, v_2 int")
    names = ix.fit_dictionaries(rows, 2)
    assert ix.query_codes(names, ("y", 2)) == (2, 2) and ix.query_codes(names, (None, 9)) == (0, 0)
    with pytest.raises(ValueError, match="attribute 2"):
        ix.query_codes(names, ("x", 9), unknown="error")
    index = ix.build(rows, 2)
    assert index.leaves.count() == 3 and rknn.rknn_dual(index, default_space((1, 1)), rknn.Query((0, 0), 9)).count() == 3


def test_joins_with_ties_nulls_and_empty_sides(spark):
    left = spark.createDataFrame([(1, 10, "a"), (1, 20, "b"), (2, 5, "c"), (None, 7, "d")], "u int, t int, name string")
    right = spark.createDataFrame([(1, 10, 7), (1, 9, 3), (1, 10, 8), (2, 6, 1)], "u int, t int, v int")
    got = lambda strict, r=right: {x.name: x.v for x in joins.asof_join(left, r, "u", "t", "v", strict).collect()}
    assert got(True) == {"a": 3, "b": 8, "c": None, "d": None} and got(False) == {"a": 8, "b": 8, "c": None, "d": None}
    assert set(got(True, right.limit(0)).values()) == {None}
    spans = spark.createDataFrame([(1, 0, 100, "p"), (1, 95, 96, "q"), (1, 9, 9, "none"), (2, -7, 3, "r")], "u int, a int, b int, span string")
    points = spark.createDataFrame([(1, x) for x in (0, 50, 95, 99, 100)] + [(2, -7), (2, 3), (2, -1)], "u int, x int")
    pairs = joins.interval_join(spans, points, "u", F.col("a"), F.col("b"), F.col("x"), 10).select("span", "x").collect()
    assert sorted(map(tuple, pairs)) == [("p", 0), ("p", 50), ("p", 95), ("p", 99), ("q", 95), ("r", -7), ("r", -1)]


def test_a_batch_equals_its_queries(spark):
    w, space = generated(300, 2, 8, "id"), default_space((1, 1))
    encoded = ix.encode(read(spark, "", w.sql), 2)
    leaves = ix.build_leaves(encoded, 2).persist()
    picked = ix.build_leaves(encoded.where("o_1 < 4"), 2)
    got = {(r.a_1, r.a_2): (r.queries, r.answer) for r in rknn.batch_sizes(leaves, picked, space, 7).collect()}
    assert sum(n for n, _ in got.values()) == 4
    for codes, (_, answer) in got.items():
        alone = rknn.rknn_exact(leaves, space, rknn.Query(codes, 7)).select(*columns(2), "cnt").collect()
        assert answer == sum(r.cnt for r in alone)


def test_knn_join_by_combination(spark, monkeypatch):
    """Ties by id, copies on both sides, also in parts; the pairs that meet are combinations, not rows."""
    space, d = default_space((2, 1)), lambda u, s: sum(w * (0 if a == b else 1 + (271 * min(a, b) ** 2 + 59 * max(a, b) ** 2 + 37 * a * b + 53) % 1000) for w, a, b in zip((2, 1), u, s))
    shops, clients = [(i, 1 + i % 3, 1 + i % 2) for i in range(40)], [(i, 1 + i % 4, 1 + i // 4 % 3) for i in range(200)]
    p, c = spark.createDataFrame(shops, "shop long, a_1 long, a_2 long"), spark.createDataFrame(clients, "client long, a_1 long, a_2 long")
    want = sorted((s[0], o, x, n) for s in shops for n, (x, o) in enumerate(sorted((d(u[1:], s[1:]), u[0]) for u in clients)[:20], 1))
    for rows in (200_000, 3):
        monkeypatch.setattr(rknn, "BROADCAST_ROWS", rows)
        assert sorted(map(tuple, rknn.knn_join(p, c, space, 20, "shop", "client").collect())) == want
    monkeypatch.setattr(rknn, "BROADCAST_ROWS", 200_000)
    sides = []
    monkeypatch.setattr(rknn, "_parts", lambda side, keys, real=rknn._parts: sides.append(side.count()) or real(side, keys))
    rknn.knn_join(p, c, space, 20, "shop", "client")
    assert sides == [6]


def test_generated_attributes_belong_to_the_customers(spark):
    import __spark_entry__ as e

    sf = "/root/testdata/sf0.001"
    keys = {r.c_custkey for r in spark.read.parquet(f"{sf}/customer.parquet").select("c_custkey").collect()}
    by_sql, by_source = (sorted(map(tuple, e.queries()[x](spark, sf).collect())) for x in ("gen_normal", "gen_source_normal"))
    assert by_sql == by_source and {r[0] for r in by_sql} == keys and len(by_sql) == len(keys)


def test_each_run_of_a_query_reads_its_table(spark, monkeypatch):
    """Whatever ran before in the session: an index is kept for one run only."""
    from revnn import catalogue

    sf, seen = "/root/testdata/sf0.001", []
    monkeypatch.setattr(catalogue, "objects", lambda s, d, key, real=catalogue.objects: seen.append(key) or real(s, d, key))
    for name in ("bounds_cust2", "rknn_exact_cust2", "rknn_exact_cust2"):
        before = len(seen)
        catalogue.queries()[name](spark, sf)
        assert seen[before:] == ["cust2"]


def test_trials_bring_numbers_to_the_driver_not_objects(spark, monkeypatch):
    """Rows of objects as Python or pandas rows filled the driver; the same counts come from leaf numbers, packed in runs, in the order of places."""
    import numpy as np
    from pyspark.sql import DataFrame

    from revnn.operators import trial

    data = np.random.default_rng(5).integers(0, 9, 5000)
    rows = spark.createDataFrame([(i, int(x)) for i, x in enumerate(data)], "pos long, leaf long").repartition(7)
    for batch in ("100", "10000"):
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", batch)
        assert (trial.leaf_numbers(rows) == data).all()
    assert len(trial.leaf_numbers(rows.limit(0))) == 0
    sent = []
    real = DataFrame.toArrow
    monkeypatch.setattr(DataFrame, "toArrow", lambda df: (lambda t: sent.append(t.nbytes) or t)(real(df)))
    monkeypatch.setattr(DataFrame, "toPandas", lambda df: pytest.fail("objects go to the driver as rows"))
    measured(spark, "", generated(20_000, 2, 8, "id"), (1, 5), n_queries=2).collect()
    assert sum(sent) < 20_000 * 6


def test_trials_send_no_objects_through_the_driver(spark, monkeypatch):
    """Leaves and objects reach the tasks by an exchange, in order over several runs; the driver collects the queries alone."""
    import numpy as np

    from revnn.operators import trial, two_pass

    rng = np.random.default_rng(8)
    data = rng.integers(1, 6, (500, 2))
    df = spark.createDataFrame([(i, *map(int, r)) for i, r in enumerate(data)], "pos long, a_1 long, a_2 long").repartition(5)
    asked = spark.createDataFrame([(q, *map(int, data[q]), k, [1, 2]) for q in range(3) for k in (1, 40)], "query_id long, a_1 long, a_2 long, k int, w array<long>")
    before = spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "37")
    for name in ("toArrow", "toPandas"):
        monkeypatch.setattr(type(df), name, lambda self: pytest.fail("rows reach the driver"))
    d = [two_pass.scrambled_matrix(5)] * 2
    got = {(r.query_id, r.k): r for r in trial.trials(df, asked, 2, d).collect()}
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", before)
    assert len(got) == 6 and all(r.agree == 1 for r in got.values())
    for (q, k), r in got.items():
        far = lambda s, o: d[0][o[0]][s[0]] + 2 * d[1][o[1]][s[1]]
        inside = [sum(far(s, o) < far(s, data[q]) for j, o in enumerate(data) if j != i) < k for i, s in enumerate(data)]
        assert r.answer == sum(inside)
    assert trial.trials(df.limit(0), asked, 2, d).count() == 0
