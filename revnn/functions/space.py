"""Dissimilarities, combining functions and node bounds, as SQL expressions: Catalyst compiles them, any SQL engine can check them.

All distances are integers in thousandths and all weights are integers: membership hangs on strict comparisons, where exact ties are common.
The order of arguments is (other, s): how far `other` is from s; matrices need not be symmetric."""

from __future__ import annotations

import random
from collections.abc import Callable
from dataclasses import dataclass, field, replace
from itertools import combinations

#: The ceiling of every attribute's dissimilarity.
UNIT = 1000


@dataclass(frozen=True)
class Dissimilarity:
    """sql(other, s) gives the expression; `reflexive`: the distance of a value to itself is 0; `ceiling`: no distance is larger.

    A numeric attribute takes two places of the tree: buckets, and exact values below. bounds: of exact values known by their buckets only,
    (least, greatest) distance as expressions of the two buckets, which stand one place ahead. width: of its buckets; rescaled: the same for another width."""

    name: str
    sql: Callable[[str, str], str] = field(compare=False)
    reflexive: bool = True
    ceiling: int = UNIT
    bounds: tuple[Callable[[str, str], str], Callable[[str, str], str]] | None = field(default=None, compare=False)
    width: int = 1
    rescaled: Callable[[int], Dissimilarity] | None = field(default=None, compare=False)


def scrambled() -> Dissimilarity:
    """Symmetric pseudo-random integers 1..1000 off the diagonal; from 6 values on they break the triangle inequality. Code 0 (null, unknown) is as far as can be from all others."""

    def sql(a: str, b: str) -> str:
        lo, hi = f"least({a}, {b})", f"greatest({a}, {b})"
        return f"CASE WHEN {a} = {b} THEN 0 WHEN {lo} = 0 THEN {UNIT} ELSE 1 + (271 * {lo} * {lo} + 59 * {hi} * {hi} + 37 * {lo} * {hi} + 53) % {UNIT} END"

    return Dissimilarity("scrambled", sql)


def scrambled_one_way() -> Dissimilarity:
    return Dissimilarity("scrambled_one_way", lambda a, b: f"CASE WHEN {a} = {b} THEN 0 ELSE 1 + (271 * {a} * {a} + 59 * {b} * {b} + 37 * {a} * {b} + 53) % {UNIT} END")


def overlap() -> Dissimilarity:
    return Dissimilarity("overlap", lambda a, b: f"CASE WHEN {a} = {b} THEN 0 ELSE {UNIT} END")


def scaled(steps: int) -> Dissimilarity:
    """Difference of bucket numbers over the range of buckets."""
    return Dissimilarity("scaled", lambda a, b: f"CAST(floor({UNIT} * abs({a} - {b}) / {max(steps, 1)}) AS BIGINT)")


def buckets() -> Dissimilarity:
    """The first place of a numeric attribute: it says nothing by itself."""
    return Dissimilarity("buckets", lambda a, b: "0", ceiling=0)


def numeric(width: int, span: int) -> Dissimilarity:
    """The second place: integers at their exact difference over `span`; of two buckets (value div width), the least and greatest difference that values in them can have."""
    scaled_to = lambda x: f"least(CAST(floor({UNIT} * ({x}) / {span}) AS BIGINT), {UNIT})"
    least = lambda a, b: scaled_to(f"CASE WHEN {a} = {b} THEN 0 ELSE (abs({a} - {b}) - 1) * {width} + 1 END")
    return Dissimilarity("numeric", lambda a, b: scaled_to(f"abs({a} - {b})"), bounds=(least, lambda a, b: scaled_to(f"(abs({a} - {b}) + 1) * {width} - 1")), width=width, rescaled=lambda w: numeric(w, span))


def matrix(rows: dict[tuple[int, int], int], allow_self: bool = False, name: str = "matrix") -> Dissimilarity:
    """Explicit values by (other, s) codes; pairs that are not given are as far as can be, a value from itself 0."""
    for (a, b), d in rows.items():
        if not 0 <= d <= UNIT:
            raise ValueError(f"{name}: distance {d} of {a}, {b} is outside 0..{UNIT}")
        if a == b and d and not allow_self:
            raise ValueError(f"{name}: {a} is {d} away from itself")
    given = {k: v for k, v in rows.items() if k[0] != k[1] or v}

    def sql(a: str, b: str) -> str:
        cases = " ".join(f"WHEN {a} = {x} AND {b} = {y} THEN {d}" for (x, y), d in sorted(given.items()))
        return f"CASE {cases} WHEN {a} = {b} THEN 0 ELSE {UNIT} END"

    return Dissimilarity(name, sql, not any(a == b for a, b in given))


# ---- monotone combining functions ---------------------------------------------------------------------------------------------


@dataclass(frozen=True)
class Combiner:
    name: str
    sql: Callable[[list[str], list[int]], str] = field(compare=False)


def weighted_sum() -> Combiner:
    return Combiner("sum", lambda terms, w: "(" + " + ".join(f"{x} * ({t})" for t, x in zip(terms, w)) + ")")


def weighted_max() -> Combiner:
    return Combiner("max", lambda terms, w: f"greatest({', '.join([f'{x} * ({t})' for t, x in zip(terms, w)] + ['0'])})")


def weighted_power(p: int = 2) -> Combiner:
    return Combiner(f"power{p}", lambda terms, w: "(" + " + ".join(" * ".join([str(x)] + [f"({t})"] * p) for t, x in zip(terms, w)) + ")")


def sum_of_top(t: int) -> Combiner:
    """The t largest weighted dissimilarities count."""

    def sql(terms: list[str], w: list[int]) -> str:
        sums = [" + ".join(c) for c in combinations([f"{x} * ({y})" for y, x in zip(terms, w)], min(t, len(terms)))]
        return f"greatest({', '.join([*sums, '0'])})"

    return Combiner(f"top{t}", sql)


def custom(name: str, sql: Callable[[list[str], list[int]], str], plain: Callable[[list[int], tuple[int, ...]], int], weights: tuple[int, ...], tries: int = 2000) -> Combiner:
    """A combining function of one's own. All bounds rest on its being monotone, so `plain`, the same in Python, is sampled: a larger dissimilarity must never give less."""
    rng = random.Random(name)
    for _ in range(tries):
        low = [rng.randint(0, UNIT) for _ in weights]
        high = [rng.randint(x, UNIT) if rng.random() < 0.5 else x for x in low]
        if plain(low, weights) > plain(high, weights):
            raise ValueError(f"{name} is not monotone: {low} gives more than {high}")
    return Combiner(name, sql)


@dataclass(frozen=True)
class Space:
    """What a query brings: a dissimilarity for each attribute, weights and a combining function. An index knows none of them."""

    dissimilarities: tuple[Dissimilarity, ...]
    weights: tuple[int, ...]
    combiner: Combiner = field(default_factory=weighted_sum)

    def __post_init__(self):
        if len(self.weights) != len(self.dissimilarities) or any(w <= 0 for w in self.weights):
            raise ValueError("one positive weight for each attribute is needed")

    @property
    def m(self) -> int:
        return len(self.weights)

    @property
    def reflexive(self) -> bool:
        return all(d.reflexive for d in self.dissimilarities)

    def _combine(self, term: Callable[[int, Dissimilarity], str]) -> str:
        return "CAST(" + self.combiner.sql([term(i + 1, d) for i, d in enumerate(self.dissimilarities)], list(self.weights)) + " AS BIGINT)"

    def distance(self, other: str, s: str) -> str:
        return self._combine(lambda i, d: d.sql(f"{other}.a_{i}", f"{s}.a_{i}"))

    def _bound(self, x: str, y: str, greatest: bool) -> str:
        """Distance from anything below y to anything below x: exact where both are fixed, by buckets where these are, else 0 or the ceiling."""

        def term(i: int, d: Dissimilarity) -> str:
            free, exact = str(d.ceiling if greatest else 0), d.sql(f"{y}.a_{i}", f"{x}.a_{i}")
            if d.bounds is None:
                return f"CASE WHEN {x}.a_{i} IS NULL OR {y}.a_{i} IS NULL THEN {free} ELSE {exact} END"
            rough = d.bounds[greatest](f"{y}.a_{i - 1}", f"{x}.a_{i - 1}")
            return f"CASE WHEN {x}.a_{i} IS NOT NULL AND {y}.a_{i} IS NOT NULL THEN {exact} WHEN {x}.a_{i - 1} IS NOT NULL AND {y}.a_{i - 1} IS NOT NULL THEN {rough} ELSE {free} END"

        return self._combine(term)

    def low_to_query(self, node: str, query: str | tuple[int, ...]) -> str:
        """Least distance from the query to anything below a node: free attributes count nothing. query: codes, or the alias of a row of codes."""
        q = lambda i: f"{query}.a_{i}" if isinstance(query, str) else str(query[i - 1])

        def term(i: int, d: Dissimilarity) -> str:
            exact = d.sql(q(i), f"{node}.a_{i}")
            if d.bounds is None:
                return f"CASE WHEN {node}.a_{i} IS NULL THEN 0 ELSE {exact} END"
            return f"CASE WHEN {node}.a_{i} IS NOT NULL THEN {exact} WHEN {node}.a_{i - 1} IS NOT NULL THEN {d.bounds[0](q(i - 1), f'{node}.a_{i - 1}')} ELSE 0 END"

        return self._combine(term)

    def high_within(self, node: str) -> str:
        """Greatest distance between two objects below a node: free attributes count their ceiling."""
        return self._bound(node, node, True)

    def high_between(self, node: str, other: str) -> str:
        """Greatest distance from anything below `other` to anything below `node`."""
        return self._bound(node, other, True)

    def low_between(self, node: str, other: str) -> str:
        return self._bound(node, other, False)

    def finer(self, i: int) -> list[tuple[int, Space]]:
        """For a numeric attribute at place i, narrower widths, each a divisor of the one ahead, and the space whose buckets have them: steps of a descent from a bucket to values."""
        d = self.dissimilarities[i - 1]
        if i < 2 or d.rescaled is None or self.dissimilarities[i - 2].ceiling:
            return []
        out, width = [], d.width
        while parts := next((f for f in range(8, 33) if width % f == 0 and width > f), 0):
            width //= parts
            out.append((width, replace(self, dissimilarities=tuple(d.rescaled(width) if j == i else x for j, x in enumerate(self.dissimilarities, 1)))))
        return out

    def tight(self, ceilings: list[int]) -> Space:
        """The same distances with other ceilings, as `plans.index.ceilings` finds them among the values present: bounds of free attributes shrink, so more nodes are pruned."""
        return replace(self, dissimilarities=tuple(replace(d, ceiling=c) for d, c in zip(self.dissimilarities, ceilings)))


def default_space(weights: tuple[int, ...], combiner: Combiner | None = None, kind: Callable[[], Dissimilarity] = scrambled) -> Space:
    return Space(tuple(kind() for _ in weights), tuple(weights), combiner or weighted_sum())
