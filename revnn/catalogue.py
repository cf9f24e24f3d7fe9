"""The registered queries: every method, variant, baseline, measure and workload, each with its SQL where there is one."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from revnn import experiments, oracle, sql
from revnn.functions import extra
from revnn.functions import joins
from revnn.functions.space import Space, buckets, custom, default_space, numeric, overlap, scrambled, scrambled_one_way, sum_of_top, weighted_max, weighted_power, weighted_sum
from revnn.operators import baselines, costs, rknn, two_pass
from revnn.plans import index as ix
from revnn.plans import planner
from revnn.plans.index import columns
from revnn.sources.workloads import WORKLOADS, drawn, objects, read
from revnn.streaming import maintain

Made = Callable[[SparkSession, str], DataFrame]
_QUERIES: dict[str, Made] = {}
_SQL: dict[str, str] = {}
_built: dict[tuple, tuple] = {}


def add(name: str, made: Made, sql: str | None = None) -> None:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        _built.clear()  # no query lives on what another has read
        return made(spark, sf_dir)

    _QUERIES[name] = run
    if sql:
        _SQL[name] = sql


def prepared(spark: SparkSession, sf_dir: str, key: str) -> tuple[ix.Index, tuple[int, ...], DataFrame]:
    """Index, the codes of the default query (the first object) and the encoded objects; built from the tables once in each run of a query."""
    at = (spark.sparkContext.applicationId, sf_dir, key)
    got = _built.get(at)
    if got is None:
        w = WORKLOADS[key]
        encoded = ix.encode(objects(spark, sf_dir, key), w.m)
        first = encoded.orderBy(*columns(w.orders, "o_")).select(*columns(w.m)).first()
        got = _built[at] = (ix.from_leaves(ix.build_leaves(encoded, w.m), w.m), tuple(first), encoded)
    return got


def space_of(key: str, **more) -> Space:
    return default_space(WORKLOADS[key].weights, **more)


def leaf_frame(spark: SparkSession, rows: list, m: int) -> DataFrame:
    return spark.createDataFrame(rows, ", ".join(f"a_{i} long" for i in range(1, m + 1)) + ", cnt long")


def by_kernel(spark: SparkSession, sf_dir: str, key: str, k: int, budget: int | None = None, phase: str = "both", weights: tuple[int, ...] | None = None) -> DataFrame:
    index, codes, _ = prepared(spark, sf_dir, key)
    w = weights or WORKLOADS[key].weights
    queries = spark.createDataFrame([(0, *codes, k, list(w))], "query_id long, " + ", ".join(f"{a} long" for a in columns(index.m)) + ", k int, w array<long>")
    top = index.leaves.agg(*[F.max(a) for a in columns(index.m)]).first()
    return two_pass.two_pass(index.leaves, queries, index.m, [two_pass.scrambled_matrix(max(int(t or 0), c)) for t, c in zip(top, codes)], budget, phase)


METHODS: dict[str, Callable] = {
    "exact": lambda i, s, q: rknn.rknn_exact(i.leaves, s, q),
    "pairwise": lambda i, s, q: rknn.rknn_pairwise(i, s, q),
    "pairwise_self": lambda i, s, q: rknn.rknn_pairwise(i, s, q, rules="self"),
    "pairwise_one": lambda i, s, q: rknn.rknn_pairwise(i, s, q, rules="one"),
    "pairwise_upper": lambda i, s, q: rknn.rknn_pairwise(i, s, q, level=1),
    "levels": lambda i, s, q: rknn.rknn_levels(i, s, q),
    "levels_all": lambda i, s, q: rknn.rknn_levels(i, s, q, keep_pruned=True),
    "budget": lambda i, s, q: rknn.rknn_levels(i, s, q, budget=10),
    "dual": lambda i, s, q: rknn.rknn_dual(i, s, q),
    "radius": lambda i, s, q: rknn.rknn_by_radius(i.leaves, s, q),
    "auto": lambda i, s, q: planner.rknn(i, s, q),
}


def _method(key: str, k: int, method: str, space: Space | None = None, codes: tuple[int, ...] | None = None) -> Made:
    def made(spark: SparkSession, sf_dir: str) -> DataFrame:
        index, first, _ = prepared(spark, sf_dir, key)
        return METHODS[method](index, space or space_of(key), rknn.Query(codes or first, k)).select(*columns(index.m), "cnt")

    return made


# ---- methods on workloads -----------------------------------------------------------------------------------------------------

KS = {"cust2": 200, "part3": 20, "ord2": 1500, "li4": 500, "li5": 100, "li5s": 100, "doc4": 10, "doc5": 10, "conv3": 10, "ev3": 20, "norm3": 10, "norm5": 5}
for _key, _k in KS.items():
    _sql = oracle.answer(_key, space_of(_key), _k)
    for _name in METHODS if _key in ("cust2", "part3", "ord2") else ("levels", "levels_all", "dual"):
        add(f"rknn_{_name}_{_key}", _method(_key, _k, _name), _sql)
# The stand-ins of the real sets: dense (lio7, li6) and sparse (ev5). Their SQL rules most leaves out by those that share the first attributes, which equal keys find.
for _key, _k, _with in (("lio7", 20, 4), ("li6", 20, 4), ("ev5", 20, 2)):
    _sql = oracle.answer_in_two_steps(_key, space_of(_key), _k, _with)
    for _name in ("levels", "dual") if _key != "li6" else ("levels",):
        add(f"rknn_{_name}_{_key}", _method(_key, _k, _name), _sql)
    _a = columns(WORKLOADS[_key].m)
    add(f"rknn_two_pass_{_key}", lambda spark, d, key=_key, k=_k, a=_a: by_kernel(spark, d, key, k).where("cnt > 0").select(*a, "cnt"), _sql)
for _key in ("cust2", "part3", "ord2", "li4", "norm3"):
    _a = columns(WORKLOADS[_key].m)
    add(f"rknn_two_pass_{_key}", lambda spark, d, key=_key, a=_a: by_kernel(spark, d, key, KS[key]).where("cnt > 0").select(*a, "cnt"), oracle.answer(_key, space_of(_key), KS[_key]))
add("rknn_two_pass_budget_part3", lambda spark, d: by_kernel(spark, d, "part3", 20, budget=8).where("cnt > 0").select(*columns(3), "cnt"), oracle.answer("part3", space_of("part3"), 20))
for _k in (0, 1, 5, 50):
    add(f"rknn_k{_k}_part3", _method("part3", _k, "levels"), oracle.answer("part3", space_of("part3"), _k))
for _name, _combiner in (("max", weighted_max()), ("power", weighted_power(2)), ("top2", sum_of_top(2)), ("custom", custom("largest_twice", lambda t, w: f"({' + '.join(f'{x} * ({y})' for y, x in zip(t, w))} + greatest({', '.join(t)}))", lambda d, w: sum(x * y for x, y in zip(w, d)) + max(d), (1, 1, 1)))):
    _space = space_of("part3", combiner=_combiner)
    add(f"rknn_{_name}_part3", _method("part3", 20, "levels", _space), oracle.answer("part3", _space, 20))
    add(f"rknn_{_name}_dual_part3", _method("part3", 20, "dual", _space), oracle.answer("part3", _space, 20))
_space = default_space((3, 1, 2))
for _k in (5, 20, 100):
    add(f"rknn_weights_k{_k}_part3", _method("part3", _k, "levels", _space), oracle.answer("part3", _space, _k))
_space = default_space((3, 1), kind=scrambled_one_way)
for _name in ("levels", "levels_all", "dual", "radius"):
    add(f"rknn_asymmetric_{_name}_cust2", _method("cust2", 200, _name, _space), oracle.answer("cust2", _space, 200))
add("rknn_outside_query_part3", _method("part3", 20, "levels", codes=(2, 3, 4)), oracle.answer("part3", space_of("part3"), 20, codes=(2, 3, 4)))


def _tight(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ceilings lowered to what the values present can reach."""
    index, codes, _ = prepared(spark, sf_dir, "part3")
    space = space_of("part3")
    return rknn.rknn_levels(index, space.tight(ix.ceilings(index.leaves, space)), rknn.Query(codes, 20), start=1)


add("rknn_tight_part3", _tight, oracle.answer("part3", space_of("part3"), 20))
add("rknn_overlap_part3", _method("part3", 60, "levels", default_space((1, 1, 1), kind=overlap)), oracle.answer("part3", default_space((1, 1, 1), kind=overlap), 60))
add("rknn_unknown_query_part3", _method("part3", 20, "levels", codes=(2, 0, 4)), oracle.answer("part3", space_of("part3"), 20, codes=(2, 0, 4)))
add("rknn_exclude_query_part3", lambda spark, d: planner.rknn(prepared(spark, d, "part3")[0], space_of("part3"), rknn.Query(prepared(spark, d, "part3")[1], 20), exclude_query=True),
    f"WITH {oracle.base('part3')}, {oracle.closer(space_of('part3'))} SELECT t.a_1, t.a_2, t.a_3, t.cnt FROM t, q WHERE n - CASE WHEN low > self_d THEN 1 ELSE 0 END < 20 AND NOT (t.a_1 = q.a_1 AND t.a_2 = q.a_2 AND t.a_3 = q.a_3)")


def _by_sql(spark: SparkSession, sf_dir: str) -> DataFrame:
    index, codes, _ = prepared(spark, sf_dir, "part3")
    sql.register(spark, index, "part3")
    return spark.sql(sql.rknn_text("part3", space_of("part3"), codes, 20))


def _by_function(spark: SparkSession, sf_dir: str) -> DataFrame:
    index, codes, _ = prepared(spark, sf_dir, "part3")
    sql.register_function(spark, index, WORKLOADS["part3"].weights, "rknn_part3")
    return spark.sql(f"SELECT * FROM rknn_part3(array({', '.join(f'CAST({c} AS BIGINT)' for c in codes)}), 20)")


add("rknn_sql_part3", _by_sql, oracle.answer("part3", space_of("part3"), 20))
add("rknn_table_function_part3", _by_function, oracle.answer("part3", space_of("part3"), 20))
for _key in ("cust2", "part3"):
    _space, _k = space_of(_key), KS[_key]
    add(f"node_fates_{_key}", lambda spark, d, key=_key, s=_space, k=_k: rknn.node_fates(prepared(spark, d, key)[0].leaves, s, rknn.Query(prepared(spark, d, key)[1], k)),
        f"WITH {oracle.base(_key)}, {oracle.closer(_space)} SELECT CASE WHEN low > self_d AND cnt - 1 >= {_k} THEN 'own' WHEN n - CASE WHEN low > self_d THEN 1 ELSE 0 END >= {_k} THEN 'others' ELSE 'answer' END AS fate, count(*) AS nodes, CAST(sum(cnt) AS BIGINT) AS objects FROM t GROUP BY 1")


def _objects_of(spark: SparkSession, sf_dir: str) -> DataFrame:
    index, codes, encoded = prepared(spark, sf_dir, "cust2")
    return rknn.to_objects(encoded, rknn.rknn_levels(index, space_of("cust2"), rknn.Query(codes, 200)), 2).select("o_1", "a_1", "a_2")


add("rknn_objects_cust2", _objects_of, f"WITH r AS ({oracle.answer('cust2', space_of('cust2'), 200)}), {oracle.base('cust2')} SELECT o_1, enc.a_1, enc.a_2 FROM enc JOIN r ON enc.a_1 = r.a_1 AND enc.a_2 = r.a_2")


def _accuracy(spark: SparkSession, sf_dir: str) -> DataFrame:
    got = [_method("part3", 20, x)(spark, sf_dir) for x in ("levels", "exact")]
    return costs.accuracy(*got)


_two_ways = f"WITH x AS ({oracle.answer('part3', space_of('part3'), 20)}), y AS ({oracle.answer_in_two_steps('part3', space_of('part3'), 20, 1)})"
add("accuracy_part3", _accuracy, f"{_two_ways} SELECT (SELECT count(*) FROM (SELECT * FROM y EXCEPT ALL SELECT * FROM x)) AS missing, (SELECT count(*) FROM (SELECT * FROM x EXCEPT ALL SELECT * FROM y)) AS wrong")

# ---- index, bounds, pruning rules ---------------------------------------------------------------------------------------------

for _key in ("cust2", "part3", "li5", "doc4", "doc5", "li6", "lio7", "ev5"):
    _a = ", ".join(columns(WORKLOADS[_key].m))
    add(f"leaves_{_key}", lambda spark, d, key=_key: prepared(spark, d, key)[0].leaves, f"WITH {oracle.base(_key)} SELECT {_a}, cnt FROM leaves")
    add(f"density_{_key}", lambda spark, d, key=_key: ix.density(objects(spark, d, key), WORKLOADS[key].m),
        f"WITH n AS (SELECT count(*) AS n, {' * '.join(f'count(DISTINCT v_{i})' for i in range(1, WORKLOADS[_key].m + 1))} AS cells FROM ({oracle.duck(WORKLOADS[_key].sql)}) AS e) SELECT n, cells, CAST(floor(n * 1000000.0 / cells) AS BIGINT) AS per_million FROM n")


def _tree_sql(key: str, compress: bool) -> str:
    m = WORKLOADS[key].m
    a = columns(m)
    parts = []
    for n in range(1, m + 1):
        free = ", ".join(f"CAST(NULL AS BIGINT) AS {x}" for x in a[n:])
        parts.append(f"SELECT {n} AS level, {', '.join(a[:n])}{', ' + free if free else ''}, CAST(sum(cnt) AS BIGINT) AS cnt, count(*) AS n_leaves FROM leaves GROUP BY {', '.join(a[:n])}")
    every = " UNION ALL ".join(f"({p})" for p in parts)
    if not compress:
        return f"WITH {oracle.base(key)}, p AS ({every}) SELECT *, level = {m} AS is_leaf FROM p"
    # a leaf's own level is the first at which it is alone
    alone = " ".join(f"WHEN count(*) OVER (PARTITION BY {', '.join(a[:n])}) = 1 THEN {n}" for n in range(1, m + 1))
    inner = f"SELECT *, false AS is_leaf FROM p WHERE n_leaves > 1 AND level < {m}"
    return f"WITH {oracle.base(key)}, p AS ({every}), f AS (SELECT CASE {alone} END AS level, {', '.join(a)}, cnt, CAST(1 AS BIGINT) AS n_leaves, true AS is_leaf FROM leaves) {inner} UNION ALL SELECT * FROM f"


for _key in ("cust2", "part3"):
    add(f"tree_{_key}", lambda spark, d, key=_key: prepared(spark, d, key)[0].nodes, _tree_sql(_key, True))
    add(f"tree_plain_{_key}", lambda spark, d, key=_key: ix.tree(prepared(spark, d, key)[0].leaves, WORKLOADS[key].m, False), _tree_sql(_key, False))
add("attr_order_li5", lambda spark, d: spark.createDataFrame(list(enumerate(ix.order_attributes(objects(spark, d, "li5"), 5), 1)), "place long, attribute long"),
    f"WITH n AS (SELECT unnest([1, 2, 3, 4, 5]) AS attribute, unnest([{', '.join(f'count(DISTINCT v_{i})' for i in range(1, 6))}]) AS n FROM ({WORKLOADS['li5'].sql}) AS e) SELECT row_number() OVER (ORDER BY n, attribute) AS place, CAST(attribute AS BIGINT) AS attribute FROM n")
_s5, _sc = space_of("li5"), space_of("cust2")


def _bounds(key: str) -> Made:
    def made(spark: SparkSession, sf_dir: str) -> DataFrame:
        index, codes, _ = prepared(spark, sf_dir, key)
        return rknn.with_low(ix.tree(index.leaves, index.m, False), space_of(key), rknn.Query(codes, 1)).select("level", *columns(index.m), "cnt", "low", "high")

    return made


def _bounds_sql(key: str, compress: bool = False) -> str:
    space = space_of(key)
    a = columns(space.m)
    return f"WITH j AS ({_tree_sql(key, compress)}), {oracle.base(key)} SELECT level, {', '.join(f'j.{x}' for x in a)}, cnt, {space.low_to_query('j', 'q')} AS low, {space.high_within('j')} AS high FROM j, q"


for _key in ("cust2", "li5"):
    add(f"bounds_{_key}", _bounds(_key), _bounds_sql(_key))
add("prune_simple_li5", lambda spark, d: _bounds("li5")(spark, d).where("low > high AND cnt > 5").select("level", *columns(5), "cnt"), f"SELECT level, a_1, a_2, a_3, a_4, a_5, cnt FROM ({_bounds_sql('li5')}) AS b WHERE low > high AND cnt > 5")
_pairs = f"WITH {oracle.base('cust2')}, s AS (SELECT l.*, {_sc.distance('q', 'l')} AS low FROM leaves l, q), p AS (SELECT s.a_1 AS c_a_1, s.a_2 AS c_a_2, u.a_1 AS r_a_1, u.a_2 AS r_a_2, s.cnt AS c_cnt, u.cnt AS r_cnt, s.low AS c_low FROM s JOIN leaves u ON {_sc.distance('u', 's')} < s.low AND NOT (u.a_1 = s.a_1 AND u.a_2 = s.a_2))"


def _on_leaves(rule: Callable) -> Made:
    def made(spark: SparkSession, sf_dir: str) -> DataFrame:
        index, codes, _ = prepared(spark, sf_dir, "cust2")
        return rule(index.leaves, _sc, rknn.Query(codes, 20))

    return made


add("support_pairs_cust2", _on_leaves(rknn.support_pairs), f"{_pairs} SELECT * FROM p")
add("prune_one_cust2", _on_leaves(rknn.prune_by_one), f"{_pairs} SELECT DISTINCT c_a_1 AS a_1, c_a_2 AS a_2, c_cnt AS cnt FROM p WHERE c_cnt + r_cnt > 20")
add("prune_set_cust2", _on_leaves(rknn.prune_by_set), f"{_pairs} SELECT c_a_1 AS a_1, c_a_2 AS a_2, c_cnt AS cnt FROM p GROUP BY c_a_1, c_a_2, c_cnt, c_low HAVING sum(r_cnt) + c_cnt - 1 >= 20")
add("packed_part3", lambda spark, d: ix.pack_depth_first(prepared(spark, d, "part3")[0].leaves, 3, seed=None).select("a_1", "a_2", "a_3", "cnt", "ordinal", "page"),
    f"WITH {oracle.base('part3')}, r AS (SELECT *, row_number() OVER (ORDER BY a_1, a_2, a_3) - 1 AS ordinal FROM leaves) SELECT a_1, a_2, a_3, cnt, ordinal, ordinal // 1170 AS page FROM r")
add("packed_random_part3", lambda spark, d: ix.pack_depth_first(prepared(spark, d, "part3")[0].leaves, 3, seed=7).select("a_1", "a_2", "a_3", "cnt", "ordinal", "page"),
    f"WITH {oracle.base('part3')}, r AS (SELECT *, row_number() OVER (ORDER BY {', '.join(f'{ix._mixed(7, columns(3)[: i + 1])}, a_{i + 1}' for i in range(3))}) - 1 AS ordinal FROM leaves) SELECT a_1, a_2, a_3, cnt, ordinal, ordinal // 1170 AS page FROM r")
add("merge_delta_cust2", lambda spark, d: ix.merge_delta(prepared(spark, d, "cust2")[0].leaves, prepared(spark, d, "cust2")[0].leaves.where("a_1 = 1").withColumn("cnt", -F.col("cnt")), 2), f"WITH {oracle.base('cust2')} SELECT a_1, a_2, cnt FROM leaves WHERE a_1 <> 1")

# ---- baselines and costs ------------------------------------------------------------------------------------------------------


def scanned(spark: SparkSession, sf_dir: str, key: str, k: int) -> DataFrame:
    index, codes, encoded = prepared(spark, sf_dir, key)
    return baselines.scan_rknn(baselines.with_position(encoded, columns(WORKLOADS[key].orders, "o_")), space_of(key), rknn.Query(codes, k))


def _scan_sql(key: str, k: int) -> str:
    space, a, order = space_of(key), ", ".join(columns(WORKLOADS[key].m)), ", ".join(columns(WORKLOADS[key].orders, "o_"))
    return f"""{oracle.base(key)}, o AS (SELECT {a}, row_number() OVER (ORDER BY {order}) - 1 AS pos FROM enc), s AS (SELECT l.*, {space.distance('q', 'l')} AS low FROM o l, q),
      p AS (SELECT s.pos AS s, u.pos, row_number() OVER (PARTITION BY s.pos ORDER BY u.pos) AS i FROM s JOIN o u ON u.pos <> s.pos AND {space.distance('u', 's')} < s.low),
      c AS (SELECT s, count(*) FILTER (i <= {k}) AS closer, min(CASE WHEN i = {k} THEN pos + 1 END) AS stop FROM p GROUP BY s),
      scan AS (SELECT o.pos AS s, coalesce(closer, 0) AS closer, coalesce(stop, (SELECT count(*) FROM o)) AS visited, coalesce(closer, 0) < {k} AS in_result FROM o LEFT JOIN c ON c.s = o.pos)"""


def _blocks_sql(rows: int) -> str:
    return f"block AS (SELECT s // {rows} AS block, count(*) AS members, max(visited) AS visited, CAST(sum(visited) AS BIGINT) AS tests, CAST(sum(CASE WHEN in_result THEN 1 ELSE 0 END) AS BIGINT) AS results FROM scan GROUP BY s // {rows})"


def _pages_sql(per_page: int, cache: int) -> str:
    return f"""pg AS (SELECT s, (visited - 1) // {per_page} + 1 AS pages FROM scan),
      era AS (SELECT *, coalesce(sum(CASE WHEN pages > {cache} THEN 1 ELSE 0 END) OVER (ORDER BY s ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS era FROM pg),
      had AS (SELECT *, coalesce(max(pages) OVER (PARTITION BY era ORDER BY s ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS had FROM era),
      io AS (SELECT s, pages, greatest(greatest(pages - had, 0) - 1, 0) AS sequential, CASE WHEN pages > had THEN 1 ELSE 0 END AS random FROM had)"""


SMALL_PAGE = 64  # rows; the given tables are a few real pages only
for _key, _k in (("cust2", 20), ("part3", 5)):
    add(f"scan_cost_{_key}", lambda spark, d, key=_key, k=_k: scanned(spark, d, key, k), f"WITH {_scan_sql(_key, _k)} SELECT * FROM scan")
    add(f"block_cost_{_key}", lambda spark, d, key=_key, k=_k: baselines.block_rknn(scanned(spark, d, key, k), 100), f"WITH {_scan_sql(_key, _k)}, {_blocks_sql(100)} SELECT * FROM block")
    add(f"io_scan_{_key}", lambda spark, d, key=_key, k=_k: costs.io_cost(costs.scan_pages(scanned(spark, d, key, k), SMALL_PAGE, 2)).select(*[F.col(c).cast("bigint").alias(c) for c in ("sequential", "random", "cost")]),
        f"WITH {_scan_sql(_key, _k)}, {_pages_sql(SMALL_PAGE, 2)} SELECT CAST(sum(sequential) AS BIGINT) AS sequential, CAST(sum(random) AS BIGINT) AS random, CAST(sum(sequential) + 10 * sum(random) AS BIGINT) AS cost FROM io")
    add(f"io_block_{_key}", lambda spark, d, key=_key, k=_k: costs.io_cost(costs.block_pages(baselines.block_rknn(scanned(spark, d, key, k), 100), SMALL_PAGE)),
        f"WITH {_scan_sql(_key, _k)}, {_blocks_sql(100)}, io AS (SELECT (members + {SMALL_PAGE - 1}) // {SMALL_PAGE} - 1 + (visited - 1) // {SMALL_PAGE} AS sequential, 2 AS random FROM block) SELECT CAST(sum(sequential) AS BIGINT) AS sequential, CAST(sum(random) AS BIGINT) AS random, CAST(sum(sequential) + 10 * sum(random) AS BIGINT) AS cost FROM io")


def _early(spark: SparkSession, sf_dir: str) -> DataFrame:
    index, codes, encoded = prepared(spark, sf_dir, "part3")
    d = [two_pass.scrambled_matrix(64)] * 3
    return baselines.early_stop_scan(baselines.with_position(encoded, ["o_1"]), d, space_of("part3").weights, rknn.Query(codes, 5))


def _block_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    index, codes, encoded = prepared(spark, sf_dir, "part3")
    return baselines.block_scan(baselines.with_position(encoded, ["o_1"]), [two_pass.scrambled_matrix(64)] * 3, space_of("part3").weights, rknn.Query(codes, 5), 100)


add("block_scan_part3", _block_scan, f"WITH {_scan_sql('part3', 5)}, {_blocks_sql(100)} SELECT * FROM block")
for _key, _k in (("cust2", 200), ("part3", 20)):
    add(f"theta_join_{_key}", lambda spark, d, key=_key, k=_k: baselines.theta_join_rknn(baselines.with_position(prepared(spark, d, key)[2], ["o_1"]), space_of(key), rknn.Query(prepared(spark, d, key)[1], k)), f"WITH {_scan_sql(_key, _k)} SELECT s AS pos FROM scan WHERE in_result")
add("scan_early_part3", _early, f"WITH {_scan_sql('part3', 5)} SELECT * FROM scan")
add("io_two_pass_li5", lambda spark, d: costs.index_pages(prepared(spark, d, "li5")[0].leaves, 5), f"WITH {oracle.base('li5')}, b AS (SELECT CAST(ceil((count(*) * 28 + 8 * sum(cnt)) / 32768.0) AS BIGINT) AS pages FROM leaves) SELECT pages, 2 * (pages - 1) AS sequential, CAST(2 AS BIGINT) AS random FROM b")


def _sensitivity(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = scanned(spark, sf_dir, "part3", 5).persist()
    total = -(-rows.count() // SMALL_PAGE)
    return costs.io_sensitivity({p: costs.scan_pages(rows, SMALL_PAGE, costs.cache_pages(total, p / 100)) for p in (1, 2, 5, 10, 20)}, [1, 5, 10, 20, 50])


_cache = lambda p: f"greatest(1, CAST(ceil(((SELECT count(*) FROM o) + {SMALL_PAGE - 1}) // {SMALL_PAGE} * {p} / 100.0) AS BIGINT))"
_io_of = lambda i, p: _pages_sql(SMALL_PAGE, 0).replace("pages > 0", f"pages > {_cache(p)}").replace("pg AS", f"pg{i} AS").replace("FROM pg)", f"FROM pg{i})").replace("era AS (", f"era{i} AS (").replace("FROM era)", f"FROM era{i})").replace("had AS (", f"had{i} AS (").replace("FROM had)", f"FROM had{i})").replace("io AS (", f"io{i} AS (")
add("io_sensitivity_part3", _sensitivity,
    f"WITH {_scan_sql('part3', 5)}, " + ", ".join(_io_of(i, p) for i, p in enumerate((1, 2, 5, 10, 20))) + ", every AS (" + " UNION ALL ".join(f"SELECT CAST({p} AS BIGINT) AS cache_percent, CAST(sum(sequential) AS BIGINT) AS sequential, CAST(sum(random) AS BIGINT) AS random FROM io{i}" for i, p in enumerate((1, 2, 5, 10, 20)))
    + ") SELECT cache_percent, CAST(ratio AS BIGINT) AS ratio, sequential, random, sequential + ratio * random AS cost FROM every, (SELECT unnest([1, 5, 10, 20, 50]) AS ratio) r")
add("two_pass_counters_part3", lambda spark, d: by_kernel(spark, d, "part3", 20))
add("two_pass_filter_part3", lambda spark, d: by_kernel(spark, d, "part3", 20, phase="filter"))


def _levels_stats(spark: SparkSession, sf_dir: str) -> DataFrame:
    index, codes, _ = prepared(spark, sf_dir, "li5")
    stats: list = []
    rknn.rknn_levels(index, _s5, rknn.Query(codes, 5), phase="filter", stats=stats, start=1)
    return spark.createDataFrame(stats, "level long, candidates long, tested_pairs long, alive long")


add("levels_stats_li5", _levels_stats)


def _replay(spark: SparkSession, sf_dir: str) -> DataFrame:
    return costs.lru_replay_scans(costs.scan_pages(scanned(spark, sf_dir, "cust2", 20), SMALL_PAGE, 2), 2)


add("lru_replay_cust2", _replay, f"WITH {_scan_sql('cust2', 20)}, {_pages_sql(SMALL_PAGE, 2)} SELECT CAST(0 AS BIGINT) AS query_id, CAST(sum(sequential) AS BIGINT) AS sequential, CAST(sum(random) AS BIGINT) AS random, CAST(sum(pages - sequential - random) AS BIGINT) AS hits FROM io")

# ---- sweeps: two passes beside both scans, by counts and simulated IO ---------------------------------------------------------

for _name, _sweep in (("attributes", experiments.by_attributes), ("size", experiments.by_size), ("domain", experiments.by_domain), ("attr_order", experiments.attribute_order)):
    add(f"sweep_{_name}", _sweep)
def _many_scans_sql(key: str, page: int) -> str:
    """What 100 random queries cost both scans and what they answer, for each k, by the definition of the scans over raw objects."""
    space, m = space_of(key), WORKLOADS[key].m
    a, order, ks = columns(m), ", ".join(columns(WORKLOADS[key].orders, "o_")), experiments.KS
    cols = ", ".join(a)
    stops = ", ".join(f"min(CASE WHEN i = {k} THEN pos + 1 END) AS stop_{k}" for k in ks)
    block = f"greatest(1, CAST(floor((SELECT count(*) FROM o) * {costs.CACHE_SHARE}) AS BIGINT))"
    cache = f"greatest(1, CAST(ceil((((SELECT count(*) FROM o) + {page - 1}) // {page}) * {costs.CACHE_SHARE}) AS BIGINT))"
    each = " UNION ALL ".join(f"SELECT z, pos AS s, {k} AS k, coalesce(stop_{k}, (SELECT count(*) FROM o)) AS visited, stop_{k} IS NULL AS inside FROM every" for k in ks)
    return f"""WITH {oracle.base(key)}, o AS (SELECT {cols}, row_number() OVER (ORDER BY {order}) - 1 AS pos FROM enc),
      z AS (SELECT {cols}, row_number() OVER (ORDER BY (o_1 * 7919 + 17) % 100003, {order}) AS z FROM enc QUALIFY z <= {experiments.QUERIES}),
      s AS (SELECT z.z, l.*, {space.distance('z', 'l')} AS low FROM o l, z),
      p AS (SELECT s.z, s.pos AS s, u.pos, row_number() OVER (PARTITION BY s.z, s.pos ORDER BY u.pos) AS i FROM s JOIN o u ON u.pos <> s.pos AND {space.distance('u', 's')} < s.low QUALIFY i <= {max(ks)}),
      c AS (SELECT z, s, {stops} FROM p GROUP BY z, s), every AS (SELECT s.z, s.pos, c.* EXCLUDE (z, s) FROM s LEFT JOIN c ON c.z = s.z AND c.s = s.pos), scan AS ({each}),
      pg AS (SELECT *, (visited - 1) // {page} + 1 AS pages FROM scan),
      era AS (SELECT *, coalesce(sum(CASE WHEN pages > {cache} THEN 1 ELSE 0 END) OVER (PARTITION BY z, k ORDER BY s ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS era FROM pg),
      had AS (SELECT *, greatest(pages - coalesce(max(pages) OVER (PARTITION BY z, k, era ORDER BY s ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0), 0) AS missed FROM era),
      one AS (SELECT k, count(DISTINCT z) AS queries, sum(CASE WHEN inside THEN 1 ELSE 0 END) AS answer, sum(visited) AS scan_visited, sum(greatest(missed - 1, 0)) AS scan_sequential, sum(CASE WHEN missed > 0 THEN 1 ELSE 0 END) AS scan_random FROM had GROUP BY k),
      b AS (SELECT k, z, s // {block} AS block, max(visited) AS visited, count(*) AS members FROM scan GROUP BY k, z, s // {block}),
      two AS (SELECT k, sum(visited) AS block_visited, sum((members + {page - 1}) // {page} - 1 + (visited - 1) // {page}) AS block_sequential, sum(2) AS block_random FROM b GROUP BY k)
      SELECT CAST(one.k AS INT) AS k, queries, {', '.join(f'CAST({c} AS BIGINT) AS {c}' for c in experiments.SCAN_COUNTS)} FROM one JOIN two ON one.k = two.k"""


for _key in ("cust2", "part3"):
    add(f"scans_by_k_{_key}", experiments.scans_by_k(_key), _many_scans_sql(_key, experiments.SMALL_PAGE_ROWS))
for _key in ("cust2", "part3"):
    add(f"costs_by_k_{_key}", experiments.by_k(_key, small=True))
# Queries averaged: a hundred where that takes a minute or less at scale factor 0.01.
for _key, _n in (("lio7", 20), ("li6", 20), ("ev5", experiments.QUERIES)):
    add(f"costs_by_k_{_key}", experiments.by_k(_key, n_queries=_n))
for _key, _n in (("lio7", 20), ("ev5", experiments.QUERIES), ("part3", experiments.QUERIES)):
    add(f"memory_by_k_{_key}", experiments.memory_by_k(_key))
    add(f"response_by_k_{_key}", experiments.response_by_k(_key, _n))


def _batch(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The mean answer of 100 objects taken as queries, all in one pass over the distances."""
    encoded = prepared(spark, sf_dir, "cust2")[2]
    picked = encoded.orderBy(F.expr("(o_1 * 7919 + 17) % 100003"), "o_1").limit(100)
    leaves = ix.build_leaves(encoded, 2)
    return rknn.batch_sizes(leaves, ix.build_leaves(picked, 2), _sc, 20)


_picked = "picked AS (SELECT a_1, a_2 FROM enc ORDER BY (o_1 * 7919 + 17) % 100003, o_1 LIMIT 100), pq AS (SELECT a_1, a_2, count(*) AS cnt FROM picked GROUP BY a_1, a_2)"
add("batch_queries_cust2", _batch,
    f"WITH {oracle.base('cust2')}, {_picked}, s AS (SELECT pq.a_1 AS q_1, pq.a_2 AS q_2, pq.cnt AS queries, l.a_1, l.a_2, l.cnt, {_sc.distance('pq', 'l')} AS low, {_sc.distance('l', 'l')} AS self_d FROM leaves l, pq), "
    f"t AS (SELECT q_1, q_2, queries, s.a_1, s.a_2, s.cnt, low, self_d, coalesce(sum(u.cnt), 0) AS n FROM s LEFT JOIN leaves u ON {_sc.distance('u', 's')} < s.low GROUP BY q_1, q_2, queries, s.a_1, s.a_2, s.cnt, low, self_d) "
    f"SELECT q_1 AS a_1, q_2 AS a_2, queries, CAST(coalesce(sum(CASE WHEN n - CASE WHEN low > self_d THEN 1 ELSE 0 END < 20 THEN cnt END), 0) AS BIGINT) AS answer FROM t GROUP BY q_1, q_2, queries")  # fmt: skip

# ---- two classes, influence, kNN ----------------------------------------------------------------------------------------------

_TWO = {
    "supplier": "SELECT s_suppkey AS o_1, n_regionkey + 1 AS a_1, n_nationkey + 1 AS a_2, CAST(floor((s_acctbal + 1000) / 1100) AS BIGINT) + 1 AS a_3 FROM supplier JOIN nation ON s_nationkey = n_nationkey",
    "customer": "SELECT c_custkey AS o_1, n_regionkey + 1 AS a_1, n_nationkey + 1 AS a_2, CAST(floor((c_acctbal + 1000) / 1100) AS BIGINT) + 1 AS a_3 FROM customer JOIN nation ON c_nationkey = n_nationkey",
}
_TWO = {k: f"SELECT o_1, CAST(a_1 AS BIGINT) AS a_1, CAST(a_2 AS BIGINT) AS a_2, a_3 FROM ({v}) AS x" for k, v in _TWO.items()}
_s3 = default_space((1, 2, 1))


def two_classes(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame, tuple[int, ...]]:
    shops, clients = read(spark, sf_dir, _TWO["supplier"]), read(spark, sf_dir, _TWO["customer"])
    first = shops.orderBy("o_1").select(*columns(3)).first()
    return clients, shops, tuple(first)


def _bichromatic(levels: bool) -> Made:
    def made(spark: SparkSession, sf_dir: str) -> DataFrame:
        clients, shops, codes = two_classes(spark, sf_dir)
        t, r = ix.build_leaves(clients, 3), ix.build_leaves(shops, 3)
        q = rknn.Query(codes, 10)
        out = rknn.rknn_bichromatic_levels(ix.two_class(t, r, 3), _s3, q) if levels else rknn.rknn_bichromatic(t, r, _s3, q)
        return out.select(*columns(3), "cnt")

    return made


_two_sql = f"c AS ({_TWO['customer']}), p AS ({_TWO['supplier']}), t AS (SELECT a_1, a_2, a_3, count(*) AS cnt FROM c GROUP BY a_1, a_2, a_3), q AS (SELECT * FROM p ORDER BY o_1 LIMIT 1)"
_bi_sql = f"WITH {_two_sql}, s AS (SELECT t.*, {_s3.distance('q', 't')} AS low FROM t, q) SELECT s.a_1, s.a_2, s.a_3, s.cnt FROM s LEFT JOIN p u ON {_s3.distance('u', 's')} < s.low GROUP BY s.a_1, s.a_2, s.a_3, s.cnt HAVING count(u.o_1) < 10"
add("bichromatic_supplier_customer", _bichromatic(False), _bi_sql)
add("bichromatic_levels_supplier_customer", _bichromatic(True), _bi_sql)


def influence_of_suppliers(spark: SparkSession, sf_dir: str, k: int = 10) -> DataFrame:
    clients, shops, _ = two_classes(spark, sf_dir)
    by_leaf = rknn.influence(ix.build_leaves(clients, 3), ix.build_leaves(shops, 3), _s3, k)
    return shops.join(by_leaf.drop("cnt"), columns(3)).select("o_1", "influence")


_inf_sql = f"WITH {_two_sql}, d AS (SELECT t.cnt, p.o_1, rank() OVER (PARTITION BY t.a_1, t.a_2, t.a_3 ORDER BY {_s3.distance('p', 't')}) AS place FROM t, p), i AS (SELECT p.o_1, CAST(coalesce(sum(d.cnt), 0) AS BIGINT) AS influence FROM p LEFT JOIN d ON d.o_1 = p.o_1 AND d.place <= @k GROUP BY p.o_1)"
for _k in (1, 3, 10):
    add(f"influence_suppliers_k{_k}", lambda spark, d, k=_k: influence_of_suppliers(spark, d, k), _inf_sql.replace("@k", str(_k)) + " SELECT * FROM i")
add("best_location", lambda spark, d: influence_of_suppliers(spark, d, 3).orderBy(F.desc("influence"), "o_1").limit(5), _inf_sql.replace("@k", "3") + " SELECT * FROM i ORDER BY influence DESC, o_1 LIMIT 5")
add("influence_skew", lambda spark, d: rknn.influence_distribution(influence_of_suppliers(spark, d, 10), "o_1"),
    _inf_sql.replace("@k", "10") + ", n AS (SELECT count(*) AS n, sum(influence) AS total, max(influence) AS largest FROM i), r AS (SELECT influence, row_number() OVER (ORDER BY influence, o_1) AS i FROM i), g AS (SELECT n, total, largest, sum(CASE WHEN i > n - ceil(n / 10) THEN influence ELSE 0 END) AS top, sum(i * influence) AS weighted FROM r, n GROUP BY n, total, largest) SELECT n, CAST(total AS BIGINT) AS total, largest, CAST(floor(1000000 * top / total) AS BIGINT) AS top_tenth, CAST(floor(1000000 * (2 * weighted - (n + 1) * total) / (n * total)) AS BIGINT) AS gini FROM g")


def _attrition(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Influence of all suppliers before and after the most influential one leaves."""
    clients, shops, _ = two_classes(spark, sf_dir)
    before = influence_of_suppliers(spark, sf_dir, 3)
    top = before.orderBy(F.desc("influence"), "o_1").first().o_1
    rest = shops.where(F.col("o_1") != top)
    after = rknn.influence(ix.build_leaves(clients, 3), ix.build_leaves(rest, 3), _s3, 3)
    return before.where(F.col("o_1") != top).withColumnRenamed("influence", "before").join(rest.join(after.drop("cnt"), columns(3)).select("o_1", F.col("influence").alias("after")), "o_1")


_i3 = _inf_sql.replace("@k", "3")
add("attrition_effect", _attrition,
    _i3 + f", top AS (SELECT o_1 FROM i ORDER BY influence DESC, o_1 LIMIT 1), p2 AS (SELECT * FROM p WHERE o_1 <> (SELECT o_1 FROM top)), d2 AS (SELECT t.cnt, p2.o_1, rank() OVER (PARTITION BY t.a_1, t.a_2, t.a_3 ORDER BY {_s3.distance('p2', 't')}) AS place FROM t, p2) SELECT i.o_1, i.influence AS before, CAST(coalesce(sum(d2.cnt), 0) AS BIGINT) AS after FROM i JOIN p2 ON i.o_1 = p2.o_1 LEFT JOIN d2 ON d2.o_1 = i.o_1 AND d2.place <= 3 GROUP BY i.o_1, i.influence")
def _knn_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    clients, shops, _ = two_classes(spark, sf_dir)
    return rknn.knn_join(shops.withColumnRenamed("o_1", "shop"), clients.withColumnRenamed("o_1", "client"), _s3, 5, "shop", "client")


add("knn_join_supplier_customer", _knn_join,
    f"WITH c AS ({_TWO['customer']}), p AS ({_TWO['supplier']}), d AS (SELECT p.o_1 AS shop, c.o_1 AS client, {_s3.distance('c', 'p')} AS distance FROM p, c) SELECT shop, client, distance, CAST(row_number() OVER (PARTITION BY shop ORDER BY distance, client) AS INT) AS place FROM d QUALIFY place <= 5")
add("knn_part3", lambda spark, d: rknn.knn(*prepared(spark, d, "part3")[::2], space_of("part3"), rknn.Query(prepared(spark, d, "part3")[1], 10), "o_1").select("o_1", "distance"),
    f"WITH {oracle.base('part3')} SELECT e.o_1, {space_of('part3').distance('q', 'e')} AS distance FROM enc e, q ORDER BY distance, o_1 LIMIT 10")

# Customers' preferred type, brand and size of parts; a part's influence is who has it among their k best parts.
_PREF = "SELECT o_custkey, p_type, p_brand, p_size, l_quantity FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey"


def _preferences(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = read(spark, sf_dir, _PREF)
    out = None
    for c in ("p_type", "p_brand", "p_size"):
        n = rows.groupBy("o_custkey", c).agg(F.count("*").alias("n"))
        best = n.groupBy("o_custkey").agg(F.min_by(c, F.struct(-F.col("n"), F.col(c))).alias(c))
        out = best if out is None else out.join(best, "o_custkey")
    return out


_best = lambda c: f"(SELECT o_custkey, {c} FROM (SELECT o_custkey, {c}, row_number() OVER (PARTITION BY o_custkey ORDER BY count(*) DESC, {c}) AS i FROM r GROUP BY o_custkey, {c}) AS x WHERE i = 1)"
_pref_sql = f"r AS ({_PREF}), pref AS (SELECT t.o_custkey, p_type, p_brand, p_size FROM {_best('p_type')} t JOIN {_best('p_brand')} b ON t.o_custkey = b.o_custkey JOIN {_best('p_size')} z ON t.o_custkey = z.o_custkey)"
add("customer_preferences", _preferences, f"WITH {_pref_sql} SELECT * FROM pref")


def _mailing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customers to mail about the first part: it is among their 20 best parts, with weight on the brand."""
    index, codes, _ = prepared(spark, sf_dir, "part3")
    space = default_space((1, 3, 1))
    names = ix.fit_dictionaries(objects(spark, sf_dir, "part3"), 3)
    people = ix.encode(_preferences(spark, sf_dir).select("o_custkey", F.col("p_type").alias("v_1"), F.col("p_brand").alias("v_2"), F.col("p_size").alias("v_3")), 3, names)
    won = rknn.rknn_bichromatic(ix.build_leaves(people, 3), index.leaves, space, rknn.Query(codes, 20))
    return rknn.to_objects(people, won, 3).select("o_custkey")


_mail = default_space((1, 3, 1))
add("mailing_part_customer", _mailing,
    f"WITH {_pref_sql}, {oracle.base('part3')}, dict AS (SELECT DISTINCT v_1, v_2, v_3, a_1, a_2, a_3 FROM (SELECT v_1, v_2, v_3, dense_rank() OVER (ORDER BY v_1) AS a_1, dense_rank() OVER (ORDER BY v_2) AS a_2, dense_rank() OVER (ORDER BY v_3) AS a_3 FROM src) AS x), "
    f"d1 AS (SELECT DISTINCT v_1, a_1 FROM dict), d2 AS (SELECT DISTINCT v_2, a_2 FROM dict), d3 AS (SELECT DISTINCT v_3, a_3 FROM dict), "
    f"c AS (SELECT o_custkey, a_1, a_2, a_3 FROM pref JOIN d1 ON p_type = v_1 JOIN d2 ON p_brand = v_2 JOIN d3 ON p_size = v_3), t AS (SELECT c.*, {_mail.distance('q', 'c')} AS low FROM c, q) "
    f"SELECT t.o_custkey FROM t LEFT JOIN leaves u ON {_mail.distance('u', 't')} < t.low GROUP BY t.o_custkey HAVING coalesce(sum(u.cnt), 0) < 20")  # fmt: skip

# ---- dissimilarities, other attributes, generators ----------------------------------------------------------------------------


def _nationalities(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = read(spark, sf_dir, "SELECT o_custkey, o_orderpriority FROM orders").groupBy("o_custkey").agg(F.sort_array(F.collect_set("o_orderpriority")).alias("items"))
    sets = rows.select("items").distinct()
    return extra.jaccard_pairs(sets.withColumn("code", F.array_join("items", "|")), "code", "items")


add("jaccard_sets_customer", _nationalities,
    "WITH s AS (SELECT o_custkey, list_sort(list(DISTINCT o_orderpriority)) AS items FROM orders GROUP BY o_custkey), u AS (SELECT DISTINCT items, array_to_string(items, '|') AS code FROM s) SELECT x.code AS a, y.code AS b, CAST(1000 - (1000 * len(list_intersect(x.items, y.items))) // greatest(len(list_distinct(list_concat(x.items, y.items))), 1) AS BIGINT) AS d FROM u x, u y WHERE x.code <> y.code")
add("edit_pairs_brand", lambda spark, d: extra.edit_pairs(read(spark, d, "SELECT DISTINCT p_type FROM part"), "p_type", "p_type"), "WITH t AS (SELECT DISTINCT p_type FROM part) SELECT x.p_type AS a, y.p_type AS b, CAST((1000 * levenshtein(x.p_type, y.p_type)) // greatest(length(x.p_type), length(y.p_type), 1) AS BIGINT) AS d FROM t x, t y WHERE x.p_type <> y.p_type")
_profile = "WITH g AS (SELECT p_brand AS a, p_type AS o, count(*) AS n FROM part GROUP BY p_brand, p_type), t AS (SELECT a, sum(n) AS t FROM g GROUP BY a), s AS (SELECT g.a, g.o, CAST((1000 * n) // t AS BIGINT) AS p FROM g JOIN t ON g.a = t.a), f AS (SELECT x.a, y.o, coalesce(s.p, 0) AS p FROM (SELECT DISTINCT a FROM g) x CROSS JOIN (SELECT DISTINCT o FROM g) y LEFT JOIN s ON s.a = x.a AND s.o = y.o), d AS (SELECT x.a, y.a AS b, CAST(least(CAST(sum(abs(x.p - y.p)) AS BIGINT) // 2, 1000) AS BIGINT) AS d FROM f x JOIN f y ON x.o = y.o AND x.a <> y.a GROUP BY x.a, y.a)"
add("profile_pairs_brand", lambda spark, d: extra.profile_pairs(read(spark, d, "SELECT p_brand, p_type FROM part"), "p_brand", "p_type"), f"{_profile} SELECT * FROM d")
add("triangle_violations_brand", lambda spark, d: extra.triangle_violations(_scrambled_pairs(spark, 25)), f"WITH v AS (SELECT unnest(range(1, 26)) AS a_1), d AS (SELECT x.a_1 AS a, y.a_1 AS b, {scrambled().sql('x.a_1', 'y.a_1')} AS d FROM v x, v y WHERE x.a_1 <> y.a_1) SELECT count(*) AS n FROM d ab JOIN d bc ON ab.b = bc.a AND ab.a <> bc.b JOIN d ac ON ac.a = ab.a AND ac.b = bc.b WHERE ac.d > ab.d + bc.d")


def _scrambled_pairs(spark: SparkSession, n: int) -> DataFrame:
    d = two_pass.scrambled_matrix(n)
    return spark.createDataFrame([(a, b, int(d[a, b])) for a in range(1, n + 1) for b in range(1, n + 1) if a != b], "a long, b long, d long")


# Near-normal attributes for the customers, by their keys: as SQL, and as rows of a data source that the customers pick by key.
_gen = drawn("SELECT c_custkey AS id FROM customer", 3, 20)
add("gen_normal", lambda spark, d: read(spark, d, _gen.sql), _gen.sql)
WORKLOADS["num2"] = type(_gen)("SELECT o_orderkey AS o_1, o_orderstatus AS v_1, o_orderpriority AS v_2, CAST(floor(o_totalprice / 25000) AS INT) AS v_3 FROM orders", 3, 1, (2, 1, 1))


def _numeric_space() -> Space:
    """Bucket numbers as plain values."""
    from revnn.functions.space import scaled

    return Space((scrambled(), scrambled(), scaled(20)), (2, 1, 1), weighted_sum())


add("numeric_bucket_orders", _method("num2", 2000, "levels", _numeric_space()), oracle.answer("num2", _numeric_space(), 2000))

# Exact prices below buckets: bounds come from the buckets' intervals, distances from the prices.
_PRICES = "SELECT o_orderkey AS o_1, CAST(CASE o_orderstatus WHEN 'F' THEN 1 WHEN 'O' THEN 2 ELSE 3 END AS BIGINT) AS a_1, CAST(substr(o_orderpriority, 1, 1) AS BIGINT) AS a_2, CAST(floor(floor(o_totalprice) / 25000) AS BIGINT) AS a_3, CAST(floor(o_totalprice) AS BIGINT) AS a_4 FROM orders"
_prices = Space((scrambled(), scrambled(), buckets(), numeric(25_000, 500_000)), (2, 1, 1, 3), weighted_sum())


def _numeric(method: str) -> Made:
    def made(spark: SparkSession, sf_dir: str) -> DataFrame:
        rows = read(spark, sf_dir, _PRICES)
        q = rknn.Query(tuple(rows.orderBy("o_1").select(*columns(4)).first()), 50)
        return METHODS[method](ix.from_leaves(ix.build_leaves(rows, 4), 4), _prices, q).select(*columns(4), "cnt")

    return made


for _name in ("levels", "levels_all", "dual"):
    add(f"numeric_{_name}_orders", _numeric(_name),
        f"WITH enc AS ({_PRICES}), leaves AS (SELECT a_1, a_2, a_3, a_4, count(*) AS cnt FROM enc GROUP BY a_1, a_2, a_3, a_4), q AS (SELECT a_1, a_2, a_3, a_4 FROM enc ORDER BY o_1 LIMIT 1), {oracle.closer(_prices)} SELECT a_1, a_2, a_3, a_4, cnt FROM t WHERE n - CASE WHEN low > self_d THEN 1 ELSE 0 END < 50")


def _source(spark: SparkSession, sf_dir: str) -> DataFrame:
    from revnn.sources.generator import NormalObjects

    spark.dataSource.register(NormalObjects)
    keys = read(spark, sf_dir, "SELECT c_custkey AS o_1 FROM customer")
    rows = (keys.agg(F.max("o_1")).first()[0] or 0) + 1
    made = spark.read.format("normal_objects").option("rows", rows).option("attributes", 3).option("cells", 20).load()
    return made.join(keys, "o_1")


add("gen_source_normal", _source, _gen.sql)
# Attributes from time stamps and JSON together.
_MIXED = "SELECT event_id AS o_1, event_type AS v_1, CAST(extract(dow FROM ts) AS INT) AS v_2, CAST(substr(regexp_extract(props, '[0-9]+', 0), 1, 1) AS INT) AS v_3 FROM events"
WORKLOADS["mix3"] = type(_gen)(_MIXED, 3, 1, (2, 1, 1))
for _name in ("levels", "dual"):
    add(f"mixed_{_name}_events", _method("mix3", 300, _name, default_space((2, 1, 1))), oracle.answer("mix3", default_space((2, 1, 1)), 300))

# ---- surrounding operators ----------------------------------------------------------------------------------------------------

add("op_window_counts", lambda spark, d: maintain.windowed_combinations(read(spark, d, "SELECT ts, event_type FROM events"), ["event_type"]).withColumn("window_start", F.date_format("window_start", "yyyy-MM-dd")),
    "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d') AS window_start, event_type, count(*) AS cnt FROM events GROUP BY 1, 2")
add("op_subset_rknn", lambda spark, d: _subset(spark, d), "WITH " + oracle.base("part3").replace("FROM part)", "FROM part WHERE p_size BETWEEN 10 AND 30)", 1) + f", {oracle.closer(space_of('part3'))} SELECT a_1, a_2, a_3, cnt FROM t WHERE n - CASE WHEN low > self_d THEN 1 ELSE 0 END < 10")


def _subset(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A predicate on attributes reaches the scan before the index is built."""
    encoded = ix.encode(read(spark, sf_dir, WORKLOADS["part3"].sql + " WHERE p_size BETWEEN 10 AND 30"), 3)
    q = rknn.Query(tuple(encoded.orderBy("o_1").select(*columns(3)).first()), 10)
    return rknn.rknn_levels(ix.from_leaves(ix.build_leaves(encoded, 3), 3), space_of("part3"), q)


def _asof(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each purchase with the user's last click before it."""
    events = read(spark, sf_dir, "SELECT event_id, user_id, ts, event_type FROM events")
    clicks = events.where("event_type = 'click'").select("user_id", "ts", F.col("event_id").alias("click"))
    return joins.asof_join(events.where("event_type = 'purchase'").select("event_id", "user_id", "ts"), clicks, "user_id", "ts", "click").select("event_id", "click")


add("op_events_asof", _asof, "SELECT p.event_id, c.event_id AS click FROM (SELECT * FROM events WHERE event_type = 'purchase') p ASOF LEFT JOIN (SELECT user_id, ts, max(event_id) AS event_id FROM events WHERE event_type = 'click' GROUP BY user_id, ts) c ON p.user_id = c.user_id AND p.ts > c.ts")


def _within(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Errors of a user within six hours after each signup."""
    events = read(spark, sf_dir, "SELECT event_id, user_id, CAST(floor(unix_timestamp(ts)) AS BIGINT) AS at, event_type FROM events")
    left = events.where("event_type = 'signup'").select("user_id", F.col("event_id").alias("signup"), F.col("at").alias("since"))
    right = events.where("event_type = 'error'").select("user_id", F.col("event_id").alias("error"), "at")
    return joins.interval_join(left, right, "user_id", F.col("since"), F.col("since") + 21_600, F.col("at"), 21_600).select("signup", "error")


add("op_interval_join", _within, "WITH e AS (SELECT event_id, user_id, CAST(floor(epoch(ts)) AS BIGINT) AS at, event_type FROM events) SELECT l.event_id AS signup, r.event_id AS error FROM e l JOIN e r ON l.user_id = r.user_id AND l.event_type = 'signup' AND r.event_type = 'error' AND r.at >= l.at AND r.at < l.at + 21600")
add("op_sessions", lambda spark, d: maintain.sessions(read(spark, d, "SELECT user_id, ts FROM events"), "user_id", gap="8 hours").withColumn("session_start", F.expr("unix_micros(CAST(session_start AS TIMESTAMP))")),
    "WITH g AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 8 HOUR THEN 0 ELSE 1 END AS fresh FROM events), n AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS n FROM g) SELECT user_id, epoch_us(min(ts)) AS session_start, count(*) AS cnt FROM n GROUP BY user_id, n.n")


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two passes by level over line items."""
    return _method("li5", 100, "levels")(spark, sf_dir)


def queries() -> dict[str, Made]:
    return dict(_QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(_SQL)
