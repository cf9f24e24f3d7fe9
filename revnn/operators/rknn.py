"""Reverse k-nearest-neighbour queries over the index: definition, pairwise pruning, level-wise two-pass, dual descent, radius form, two classes, kNN.

An object belongs to the answer if fewer than k other objects are strictly closer to it than the query. Answers are leaves (a_1..a_m, cnt);
`to_objects` turns them into objects."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from revnn.functions.space import Space
from revnn.plans.index import Index, columns, running_total
from revnn.plans.lineage import cut, measured_cut

#: Sides of a theta join up to this many rows are broadcast (a row has m + 2 longs); larger ones in parts of about that size.
BROADCAST_ROWS = 200_000
#: Candidate-supporter pairs of one level; beyond it the filter pass ends and the dual descent refines what is left.
MAX_PAIRS = 200_000_000
#: The filter pass starts at the deepest level with at most this many nodes: above it every pair is cheaper than another round.
START_NODES = 500


@dataclass(frozen=True)
class Query:
    """codes: the query's codes (0: null or unknown); it may or may not be in the data."""

    codes: tuple[int, ...]
    k: int


def _same(m: int, x: str, y: str) -> str:
    return " AND ".join(f"{x}.{a} <=> {y}.{a}" for a in columns(m))


def _small(df: DataFrame, limit: int | None = None) -> bool:
    limit = BROADCAST_ROWS if limit is None else limit
    return df.limit(limit + 1).count() <= limit


def _hint(df: DataFrame) -> DataFrame:
    """For equi-joins, which do without a broadcast too."""
    return F.broadcast(df) if _small(df) else df


def _parts(side: DataFrame, keys: list[str]) -> list[DataFrame]:
    """One side of a theta join, counted and marked for broadcast: whole, or in parts by a hash of its keys of about BROADCAST_ROWS / 2 rows."""
    n = side.count()
    if n <= BROADCAST_ROWS:
        return [F.broadcast(side)]
    parts = -(-2 * n // BROADCAST_ROWS)
    return [F.broadcast(side.where(F.pmod(F.xxhash64(*keys), F.lit(parts)) == i)) for i in range(parts)]


def _spread(df: DataFrame) -> DataFrame:
    """Dealt to all tasks: what follows works on pairs, so a few small files must not become a few long tasks."""
    return df.repartition(int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")))


def _union(frames: list[DataFrame]) -> DataFrame:
    out = frames[0]
    for f in frames[1:]:
        out = out.unionByName(f)
    return out


def with_low(nodes: DataFrame, space: Space, q: Query) -> DataFrame:
    """Nodes with `low` (least distance to the query) and `high` (greatest distance inside)."""
    return nodes.alias("n").selectExpr("n.*", f"{space.low_to_query('n', q.codes)} AS low", f"{space.high_within('n')} AS high")


def _counted(cands: DataFrame, pairs: list[DataFrame]) -> DataFrame:
    """cands with spt: the sum of r.cnt over their pairs (0 without one). Each frame of pairs has c (a candidate) and r."""
    keys = cands.columns
    sums = _union([p.groupBy(*[F.col(f"c.{x}").alias(x) for x in keys]).agg(F.sum("r.cnt").alias("spt")) for p in pairs])
    sums = sums if len(pairs) == 1 else sums.groupBy(*keys).agg(F.sum("spt").alias("spt"))
    joined = cands.alias("k").join(sums.alias("n"), F.expr(" AND ".join(f"k.{x} <=> n.{x}" for x in keys)), "left")
    return joined.select(*[F.col(f"k.{x}") for x in keys], F.coalesce("n.spt", F.lit(0).cast("bigint")).alias("spt"))


def _closer(cands: DataFrame, supporters: DataFrame, space: Space, m: int, stream: bool = False, others: bool = True) -> DataFrame:
    """cands with spt: objects below nodes of the antichain `supporters` that are surely closer than the query; of `others` only, if supporters are the candidates' own kind.

    Supporters are broadcast, in parts if there are many. `stream`: candidates are known to be few and are broadcast, supporters pass by."""
    theta = F.expr(f"{space.high_between('c', 'r')} < c.low" + (f" AND NOT ({_same(m, 'c', 'r')})" if others else ""))
    if stream:
        return _counted(cands, [_spread(supporters).alias("r").join(F.broadcast(cands).alias("c"), theta)])
    parts = _parts(supporters, columns(m))
    if len(parts) > 1:
        return _counted(cands, [_spread(cands).alias("c").join(p.alias("r"), theta) for p in parts])
    keep = [F.col(f"c.{x}") for x in cands.columns]
    return _spread(cands).alias("c").join(parts[0].alias("r"), theta, "left").groupBy(*keep).agg(F.coalesce(F.sum("r.cnt"), F.lit(0).cast("bigint")).alias("spt"))


#: Objects known to be closer to everything below a node: supporters, and its own others where it bounds itself.
CLOSER = "spt + CASE WHEN low > high THEN cnt - 1 ELSE 0 END"


def rknn_exact(leaves: DataFrame, space: Space, q: Query) -> DataFrame:
    """By definition: each leaf against all leaves. More leaves than can be broadcast go down the tree, where most pairs are settled by prefixes."""
    m = space.m
    if q.k <= 0:
        return leaves.limit(0).select(*columns(m), "cnt")
    if not _small(leaves):
        return refine_dual(from_index(leaves, m), leaves, space, q)
    cands = with_low(leaves.select(*columns(m), "cnt"), space, q)
    return _closer(cands, leaves, space, m).where(f"{CLOSER} < {q.k}").select(*columns(m), "cnt")


def prune_simple(nodes: DataFrame, space: Space, q: Query) -> DataFrame:
    """Nodes that their own descendants rule out."""
    return with_low(nodes, space, q).where(f"low > high AND cnt > {q.k}")


def support_pairs(nodes: DataFrame, space: Space, q: Query) -> DataFrame:
    """(c_*, r_*): node r supports node c, all pairs of one antichain."""
    m, a = space.m, columns(space.m)
    cands = with_low(nodes, space, q)
    theta = F.expr(f"{space.high_between('c', 'r')} < c.low AND NOT ({_same(m, 'c', 'r')})")
    found = [_spread(cands).alias("c").join(p.alias("r"), theta) for p in _parts(nodes, a)]
    return _union([pairs.select(*[F.col(f"c.{x}").alias(f"c_{x}") for x in a], *[F.col(f"r.{x}").alias(f"r_{x}") for x in a], F.col("c.cnt").alias("c_cnt"), F.col("r.cnt").alias("r_cnt"), F.col("c.low").alias("c_low")) for pairs in found])


def prune_by_one(nodes: DataFrame, space: Space, q: Query) -> DataFrame:
    """Nodes that one supporter rules out with them."""
    a = columns(space.m)
    return support_pairs(nodes, space, q).where(f"c_cnt + r_cnt > {q.k}").select(*[F.col(f"c_{x}").alias(x) for x in a], F.col("c_cnt").alias("cnt")).distinct()


def prune_by_set(nodes: DataFrame, space: Space, q: Query) -> DataFrame:
    """Nodes that all their supporters together rule out; `nodes` must be an antichain, so that no object counts twice."""
    cands = with_low(nodes, space, q)
    return _closer(cands, nodes, space, space.m).where(f"spt > 0 AND {CLOSER} >= {q.k}").select(*columns(space.m), "cnt")


def rknn_pairwise(index: Index, space: Space, q: Query, level: int | None = None, rules: str = "set") -> DataFrame:
    """Simple index method: nodes of one level are compared in pairs, what can be pruned goes, leaves below the rest are refined.

    rules: 'self' (own descendants only), 'one' (a single supporter), 'set' (all supporters). At the deepest level 'set' is exact by itself."""
    m, a = index.m, columns(index.m)
    if q.k <= 0:
        return index.leaves.limit(0).select(*a, "cnt")
    depth = level or m
    nodes = index.level(depth).select(*a, "cnt")
    dropped = prune_simple(nodes, space, q)
    if rules == "one":
        dropped = dropped.select(*a).unionByName(prune_by_one(nodes, space, q).select(*a))
    if rules == "set":
        cands = with_low(nodes, space, q)
        rest = _closer(cands, nodes, space, m).where(f"{CLOSER} < {q.k}").select(*a, "cnt")
    else:
        rest = nodes.alias("n").join(_hint(dropped.select(*a)).alias("d"), F.expr(_same(m, "n", "d")), "left_anti")
    return rest if rules == "set" and depth == m else refine_scan(index.leaves, leaves_below(index, rest, depth), space, q)


def leaves_below(index: Index, nodes: DataFrame, depth: int) -> DataFrame:
    """Leaves under nodes of the antichain at `depth`, by equi-joins: on the first codes for inner nodes, on all for leaves."""
    a = columns(index.m)
    whole = index.leaves.join(nodes.where(F.col(a[-1]).isNotNull()).select(*a), a, "left_semi")
    if depth == index.m:
        return whole
    return whole.unionByName(index.leaves.join(nodes.where(F.col(a[depth]).isNull() & F.col(a[-1]).isNull()).select(*a[:depth]), a[:depth], "left_semi"))


def refine_scan(leaves: DataFrame, cands: DataFrame, space: Space, q: Query) -> DataFrame:
    """Second pass: one scan of all leaves against the surviving candidates, aggregated by candidate."""
    cands = with_low(cands.select(*columns(space.m), "cnt"), space, q)
    if not _small(cands):
        return refine_dual(from_index(leaves, space.m), cands, space, q)
    return _closer(cands, leaves, space, space.m, stream=True).where(f"{CLOSER} < {q.k}").select(*columns(space.m), "cnt")


def from_index(leaves: DataFrame, m: int) -> Index:
    from revnn.plans.index import from_leaves

    return from_leaves(leaves, m)


def refine_budgeted(leaves: DataFrame, cands: DataFrame, space: Space, q: Query, budget: int) -> DataFrame:
    """Memory-bounded second pass: candidates are dealt into loads of at most about `budget` rows, each with a scan of its own."""
    a, cands = columns(space.m), cut(cands)
    n = max(1, -(-cands.count() // budget))
    out = None
    for i in range(n):
        part = refine_scan(leaves, cands.where(F.pmod(F.xxhash64(*a), F.lit(n)) == i), space, q)
        part = cut(part)
        out = part if out is None else out.unionByName(part)
    return out


def rknn_levels(index: Index, space: Space, q: Query, keep_pruned: bool = False, phase: str = "both", budget: int | None = None, stats: list | None = None, start: int | None = None) -> DataFrame:
    """Two passes, level by level. Filter: candidates are expanded one level, counts of supporters are taken afresh over an antichain, what k
    objects rule out goes. Refine: what is left meets all leaves.

    keep_pruned: pruned nodes go on supporting, which makes the filter exact at the leaves; else only children of candidates support.
    phase 'filter' gives the superset before the second pass. stats gets a dict for each level. The first level is the deepest of at most
    START_NODES nodes (or `start`); a filter that begins at the leaves is exact by itself. A level is one job: its sizes are taken as it is written."""
    m, a = index.m, columns(index.m)
    if q.k <= 0:
        return index.leaves.limit(0).select(*a, "cnt")
    sizes = index.sizes()
    n = first = start or max([d for d in range(1, m + 1) if sizes[d] <= START_NODES] or [1])
    rows = ["level", *a, "cnt", "is_leaf"]
    alive, left = None, sizes[first]
    while True:
        nodes = index.nodes.where(F.col("level") == n).select(*rows)
        if alive is None:
            grown = index.level(n).select(*rows)
        else:
            inner = alive.where("not is_leaf").select(*a[: n - 1])
            grown = alive.where("is_leaf").unionByName(nodes.join(inner, a[: n - 1], "left_semi").select(*rows))
        whole = keep_pruned or alive is None
        # children of what is left can be no more than the whole level
        if sizes[n] * sizes[n] > MAX_PAIRS:
            grown = cut(grown)
            c = grown.count()
            if c * (sizes[n] if whole else c) > MAX_PAIRS:
                return refine_dual(index, leaves_below(index, grown, n), space, q)
        cands = with_low(grown, space, q)
        # with zero self distances, a node that does not bound itself has no supporter at all
        joined = cands.where("low > high") if space.reflexive else cands
        front = index.level(n).select(*rows) if whole else grown
        seen = _closer(joined, front, space, m).where(f"{CLOSER} < {q.k}").select(*rows)
        if stats is not None:
            stats.append({"level": n, "candidates": cands.count(), "tested_pairs": joined.count() * front.count()})
        if space.reflexive:
            seen = seen.unionByName(cands.where("low <= high").select(*rows))
        alive, size = measured_cut(seen, left=F.count("*"), inner=F.sum((~F.col("is_leaf")).cast("long")))
        left = size["left"]
        if stats is not None:
            stats[-1]["alive"] = left
        if not left or n == m:
            break
        n = n + 1 if size["inner"] else m  # leaves alone are not expanded any more
        if not size["inner"] and not keep_pruned:
            break
    out = alive.select(*a, "cnt")
    if not left or phase == "filter" or n == m and (keep_pruned or first == m):
        return out
    return refine_budgeted(index.leaves, out, space, q, budget) if budget else refine_scan(index.leaves, out, space, q)


def _under_open_nodes(index: Index, cands: DataFrame, space: Space, q: Query) -> DataFrame:
    """Candidates (c_a_1..) below nodes that are not ruled out whole, at the deepest level of at most START_NODES nodes."""
    m, a = index.m, columns(index.m)
    sizes = index.sizes()
    depth = max([d for d in range(1, m) if sizes[d] <= START_NODES] or [0])
    if not depth:
        return cands
    nodes = index.level(depth).select(*a, "cnt")
    out = _closer(with_low(nodes, space, q), nodes, space, m).where(f"{CLOSER} >= {q.k}").select(*[F.col(x).alias(f"c_{x}") for x in a[:depth]])
    return cut(cands.join(F.broadcast(out), out.columns, "left_anti").select(cands.columns))


def refine_dual(index: Index, cands: DataFrame, space: Space, q: Query) -> DataFrame:
    """Candidates against the tree from the top: a subtree surely closer counts at once, one surely not is left, only open pairs go deeper.

    All joins below the first level are equi-joins on prefixes, so no side has to fit a machine: the way for very large candidate sets. Each
    level's open and counted pairs are written down once; a candidate that k others are closer to already takes no pairs on. Candidates go by nodes
    first, and from a bucket of a numeric attribute to its values through narrower and narrower buckets, so that few of its values meet a candidate."""
    m, a = index.m, columns(index.m)
    c = cands if "low" in cands.columns else with_low(cands.select(*a, "cnt"), space, q)
    c = c.where(f"NOT (low > high AND cnt - 1 >= {q.k})")  # leaves that their own copies rule out
    c = cut(_spread(c).select(F.monotonically_increasing_id().alias("cid"), *[F.col(x).alias(f"c_{x}") for x in a], F.col("cnt").alias("c_cnt"), F.col("low"), (F.col("low") > F.col("high")).cast("int").alias("own")))
    c = _under_open_nodes(index, c, space, q)
    keys = ["cid", *[f"c_{x}" for x in a], "low", "own"]
    done, prefix, known, free = [], None, 0, F.lit(None).cast("bigint")
    for n, width, here in [(n, w, s) for n in range(1, m + 1) for w, s in [*space.finer(n), (0, space)]]:
        level, own, at = index.nodes.where(F.col("level") == n).select(*a, "cnt", "is_leaf"), {x: F.col(f"c_{x}") for x in a}, a[:n]
        if prefix is not None:
            ahead = [x for x in prefix.columns if x not in keys]
            if known:
                level = level.withColumn("part", F.floor(F.col(a[n - 1]) / known))
            if width:  # buckets of this width, as the place ahead; values are free
                level = level.join(prefix.select(*ahead).distinct(), ahead, "left_semi")
                level = level.groupBy(*ahead, F.floor(F.col(a[n - 1]) / width).alias("to")).agg(F.sum("cnt").alias("cnt")).withColumn("is_leaf", F.lit(False))
                own |= {a[n - 2]: F.floor(F.col(f"c_{a[n - 1]}") / width), a[n - 1]: free}
                at = [*a[: n - 1], F.col("to").alias("part")]
            pairs = prefix.join(level, ahead)
        else:  # every candidate meets every value of the first attribute, which is the smallest domain
            pairs = _union([c.select(*keys).join(part) for part in _parts(level, a)])
        codes = [F.col("to").alias(a[n - 2]) if i == n - 2 else F.col(x) if i < n - 1 else free.alias(x) for i, x in enumerate(a)] if width else a
        pairs = pairs.select(F.struct(*[x.alias(k) for k, x in own.items()]).alias("c"), F.struct(*codes).alias("r"), *keys, *at, "cnt", "is_leaf")
        pairs = pairs.withColumns({"hi": F.expr(here.high_between("c", "r")), "lo": F.expr(here.low_between("c", "r"))})
        counts, known = F.col("hi") < F.col("low"), width
        pairs = pairs.where(counts | (F.col("lo") < F.col("low")) & ~F.col("is_leaf")).select(*keys, *a[: n - bool(width)], *["part"] * bool(width), F.when(counts, F.col("cnt")).alias("n"))
        pairs, size = measured_cut(pairs, open=F.sum(F.col("n").isNull().cast("long")))
        done.append(pairs.where("n is not null").groupBy("cid", "own").agg(F.sum("n").alias("n")))
        total = _union(done).groupBy("cid", "own").agg(F.sum("n").alias("n"))
        if not size["open"]:
            break
        # a candidate may have met itself on the way
        prefix = pairs.where("n is null").drop("n").join(total.where(f"n - own >= {q.k}").select("cid"), "cid", "left_anti")
    out = c.join(total.select("cid", "n"), "cid", "left").where(f"coalesce(n, 0) - own < {q.k}")
    return out.select(*[F.col(f"c_{x}").alias(x) for x in a], F.col("c_cnt").alias("cnt"))


def rknn_dual(index: Index, space: Space, q: Query) -> DataFrame:
    return index.leaves.limit(0).select(*columns(index.m), "cnt") if q.k <= 0 else refine_dual(index, index.leaves, space, q)


def kth_radius(leaves: DataFrame, space: Space, k: int) -> DataFrame:
    """Leaves with radius: distance to the k-th nearest other object (null if there are fewer). Serves any number of queries.

    Of each part of the others a leaf keeps the distances that hold its k nearest there, so what is exchanged follows k, not the pairs."""
    m, a = space.m, columns(space.m)

    def nearest(rows: DataFrame) -> DataFrame:
        near = rows.groupBy(*a, "cnt", "d").agg(F.sum("others").alias("others"))
        return near.withColumn("upto", F.sum("others").over(W.partitionBy(*a).orderBy("d")))

    frames = []
    for part in _parts(leaves, a):
        pairs = _spread(leaves).alias("s").join(part.alias("u"))
        rows = pairs.selectExpr(*[f"s.{x}" for x in a], "s.cnt", f"{space.distance('u', 's')} AS d", f"u.cnt - CASE WHEN {_same(m, 's', 'u')} THEN 1 ELSE 0 END AS others")
        frames.append(nearest(rows))
    run = frames[0] if len(frames) == 1 else nearest(_union([f.where(F.col("upto") - F.col("others") < k).drop("upto") for f in frames]))
    return run.groupBy(*a, "cnt").agg(F.min(F.when(F.col("upto") >= k, F.col("d"))).alias("radius"))


def rknn_by_radius(leaves: DataFrame, space: Space, q: Query, radius: DataFrame | None = None) -> DataFrame:
    """An object is in the answer if the query is no farther than its k-th nearest neighbour."""
    a = columns(space.m)
    if q.k <= 0:
        return leaves.limit(0).select(*a, "cnt")
    r = with_low(radius if radius is not None else kth_radius(leaves, space, q.k), space, q)
    return r.where("radius IS NULL OR low <= radius").select(*a, "cnt")


def batch_sizes(leaves: DataFrame, queries: DataFrame, space: Space, k: int) -> DataFrame:
    """a_1..a_m of each query leaf, queries (its cnt) and answer (objects in it), for any number of queries over one table of radii."""
    a = columns(space.m)
    r = kth_radius(leaves, space, k)
    frames = []
    for part in _parts(queries, a):  # queries are the few; leaves pass by
        won = _spread(r).alias("r").join(part.alias("q"), F.expr(f"radius IS NULL OR {space.distance('q', 'r')} <= radius"))
        frames.append(won.groupBy(*[F.col(f"q.{x}").alias(x) for x in a]).agg(F.sum("r.cnt").alias("answer")))
    return queries.select(*a, F.col("cnt").alias("queries")).join(_union(frames), a, "left").withColumn("answer", F.coalesce("answer", F.lit(0).cast("bigint")))


def to_objects(encoded: DataFrame, answer: DataFrame, m: int) -> DataFrame:
    """Objects of the answer's leaves."""
    return encoded.join(_hint(answer.select(*columns(m))), columns(m), "left_semi")


def node_fates(leaves: DataFrame, space: Space, q: Query) -> DataFrame:
    """fate, nodes, objects: what becomes of each leaf under all pruning rules: ruled out by its own duplicates, by others with them, or answer."""
    cands = with_low(leaves.select(*columns(space.m), "cnt"), space, q)
    seen = _closer(cands, leaves, space, space.m)
    fate = F.when(F.expr(f"low > high AND cnt - 1 >= {q.k}"), "own").when(F.expr(f"{CLOSER} >= {q.k}"), "others").otherwise("answer")
    return seen.groupBy(fate.alias("fate")).agg(F.count("*").alias("nodes"), F.sum("cnt").alias("objects"))


def knn(index: Index, encoded: DataFrame, space: Space, q: Query, order: str) -> DataFrame:
    """The k nearest objects with their distance (ties by `order`). The leaves tell how far the k-th object lies; only objects of leaves up to there are read and sorted."""
    a = columns(space.m)
    near = index.leaves.alias("n").selectExpr("n.*", f"{space.low_to_query('n', q.codes)} AS distance")
    by = near.groupBy("distance").agg(F.sum("cnt").alias("cnt")).orderBy("distance").limit(max(q.k, 1))  # each distance has one object at least
    upto = by.withColumn("upto", F.sum("cnt").over(W.orderBy("distance"))).where(F.col("upto") - F.col("cnt") < q.k).agg(F.max("distance").alias("far"))
    chosen = near.join(F.broadcast(upto)).where("distance <= far").select(*a, "distance")
    return encoded.join(_hint(chosen), a).orderBy("distance", order).limit(q.k)


def knn_join(queries: DataFrame, objects: DataFrame, space: Space, k: int, query_id: str, object_id: str) -> DataFrame:
    """query_id, object_id, distance, place: each query's k nearest objects (ties by object_id).

    Queries of one combination have the same nearest objects, and only the k least ids of a combination can be among them: combinations are joined,
    those of queries broadcast in parts of a checked size; each part of the objects keeps its k best of a combination before the exchange."""
    m, a = space.m, columns(space.m)
    few = objects.select(F.col(object_id).alias("o"), *a).withColumn("i", F.row_number().over(W.partitionBy(*a).orderBy("o"))).where(F.col("i") <= k).drop("i")
    few, asked = cut(few), cut(queries.select(*a).distinct())
    own, frames = [F.col(f"s.{x}").alias(x) for x in a], []
    best = W.partitionBy(*a).orderBy("distance", "o")
    for part in _parts(asked, a):
        near = _spread(few).alias("u").join(part.alias("s")).select(*own, "u.o", F.expr(space.distance("u", "s")).alias("distance"))
        frames.append(near.withColumn("place", F.row_number().over(best)).where(F.col("place") <= k))
    found = queries.select(F.col(query_id).alias("q"), *a).alias("q").join(_union(frames).alias("n"), F.expr(_same(m, "q", "n")))
    return found.select(F.col("q.q").alias(query_id), F.col("n.o").alias(object_id), "n.distance", "n.place")


# ---- two classes --------------------------------------------------------------------------------------------------------------


def rknn_bichromatic(targets: DataFrame, rivals: DataFrame, space: Space, q: Query) -> DataFrame:
    """Target leaves to which fewer than k objects of the query's class are strictly closer than the query. Targets never rule out targets."""
    m, a = space.m, columns(space.m)
    cands = with_low(targets.select(*a, "cnt"), space, q)
    return _closer(cands, rivals.select(*a, "cnt"), space, m, others=False).where(f"spt < {q.k}").select(*a, "cnt")


def rknn_bichromatic_levels(index: Index, space: Space, q: Query) -> DataFrame:
    """The same over one tree of both classes, whose nodes count each class apart (cnt_target, cnt_rival): candidates are nodes with targets,
    supporters nodes with rivals, a node's own rivals among them where it bounds itself; targets never support. Exact at the leaves."""
    m, a = index.m, columns(index.m)
    rows = ["level", *a, "cnt_target", "is_leaf"]
    sizes, alive = index.sizes(), None
    for n in range(max([d for d in range(1, m + 1) if sizes[d] <= START_NODES] or [1]), m + 1):
        if alive is None:
            nodes = index.level(n).where("cnt_target > 0").select(*rows)
        else:
            inner = alive.where("not is_leaf").select(*a[: n - 1])
            below = index.nodes.where((F.col("level") == n) & (F.col("cnt_target") > 0)).join(inner, a[: n - 1], "left_semi")
            nodes = alive.where("is_leaf").unionByName(below.select(*rows))
        rivals = index.level(n).where("cnt_rival > 0").select(*a, F.col("cnt_rival").alias("cnt"))
        seen = _closer(with_low(nodes, space, q), rivals, space, m, others=False)
        alive = cut(seen.where(f"spt < {q.k}").select(*rows))
    return alive.select(*a, F.col("cnt_target").alias("cnt"))


def influence(targets: DataFrame, rivals: DataFrame, space: Space, k: int) -> DataFrame:
    """rival leaves with influence: the number of target objects that have them among their k nearest rivals (ties share a place).

    One pass answers for all rivals: for a target leaf, rivals count up by distance. Of each part of the rivals only those go on that fewer than
    k rivals of that part are ahead of."""
    a = columns(space.m)
    t = [f"t_{x}" for x in a]

    def among_first(rows: DataFrame) -> DataFrame:
        by = W.partitionBy(*t).orderBy("d").rangeBetween(W.unboundedPreceding, -1)
        return rows.withColumn("ahead", F.coalesce(F.sum("r_cnt").over(by), F.lit(0))).where(f"ahead < {k}").drop("ahead")

    frames = []
    for part in _parts(rivals, a):
        pairs = _spread(targets).alias("t").join(part.alias("r"))
        frames.append(among_first(pairs.selectExpr(*[f"t.{x} AS t_{x}" for x in a], "t.cnt AS t_cnt", *[f"r.{x}" for x in a], "r.cnt AS r_cnt", f"{space.distance('r', 't')} AS d")))
    won = frames[0] if len(frames) == 1 else among_first(_union(frames))
    got = won.groupBy(*a).agg(F.sum("t_cnt").alias("influence"))
    return rivals.select(*a, "cnt").join(got, a, "left").withColumn("influence", F.coalesce("influence", F.lit(0).cast("bigint")))


def influence_distribution(influence: DataFrame, id_column: str) -> DataFrame:
    """n, total, largest, share of the top tenth in millionths, and Gini index in millionths (integers, so that engines agree).

    Places by rising influence come from a histogram of influences: no window spans the rows. Rows of one influence have places above those
    ahead of them, whose sum and whose share in the top tenth have closed forms."""
    n = influence.agg(F.count("*").alias("n"), F.sum("influence").alias("total"), F.max("influence").alias("largest"))
    levels = running_total(influence.groupBy("influence").agg(F.count("*").alias("c")), "influence", "c", "ahead").join(F.broadcast(n))
    low = F.col("n") - F.ceil(F.col("n") / 10)
    top = F.greatest(F.least(F.col("c"), F.col("ahead") + F.col("c") - low), F.lit(0)) * F.col("influence")
    weighted = F.col("influence") * F.expr("c * ahead + c * (c + 1) div 2")
    out = levels.groupBy("n", "total", "largest").agg(F.sum(top).alias("top"), F.sum(weighted).alias("weighted"))
    return out.selectExpr("n", "total", "largest", "CAST(floor(1000000 * top / total) AS BIGINT) AS top_tenth", "CAST(floor(1000000 * (2 * weighted - (n + 1) * total) / (n * total)) AS BIGINT) AS gini")
