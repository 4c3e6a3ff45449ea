"""Aggregates as combiners: lift a row to a state, combine two states, finish the state of a group.

A combiner never knows how rows are ordered, split or merged, and programs never know what a combiner computes; the
rewrite rules join the two.  ``laws`` says which reorderings a combiner survives: pushing it into a merge tree needs
``associative`` and ``commutative``; others stay on the sort-then-scan program.

States are plain columns, so partial aggregation, shuffle and code generation treat them as any aggregate's buffer.
Sums and averages are taken as decimals, which are exact and so independent of the merge tree: to twelve places unless
``kind`` asks for another type (``MONEY`` for two places, a cheaper one; ``bigint``; ``double`` for values that no decimal
holds, where the last bits follow the tree).  Decimal results become double once, at the end.  NULL values are skipped by the lift, as SQL aggregates do.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import Column
from pyspark.sql import functions as F

BOTH = frozenset({"associative", "commutative"})
MONEY = "decimal(18,2)"
EXACT = "decimal(38,12)"


@dataclass(frozen=True)
class State:
    """One column of a combiner's state: its value for a row, the aggregate that merges it, and the same for two."""

    name: str
    lift: Callable[[], Column]
    merge: Callable[[Column], Column]
    pair: Callable[[Column, Column], Column]
    #: The aggregate that merges states, where it isn't the one that makes them from lifted rows.
    again: Callable[[Column], Column] | None = None


@dataclass(frozen=True)
class Combiner:
    name: str
    states: tuple[State, ...]
    finish: Callable[[], Column]
    laws: frozenset = BOTH
    #: Other result columns than one called ``name``: (name, column) pairs.
    results: Callable[[], list[Column]] | None = field(default=None)

    def outputs(self) -> list[Column]:
        return self.results() if self.results else [self.finish().alias(self.name)]

    @property
    def mergeable(self) -> bool:
        return self.laws >= BOTH


def _col(x: str | Column) -> Column:
    return F.col(x) if isinstance(x, str) else x


def _where(value: Column, where: Column | None) -> Column:
    return value if where is None else F.when(where, value)


def _add(a: Column, b: Column) -> Column:
    return F.coalesce(a + b, a, b)


def _sum_state(name: str, value: Callable[[], Column]) -> State:
    return State(name, value, F.sum, _add)


def _as(x: Column, kind: str | None) -> Column:
    return x if kind is None else x.cast(kind)


def _sum_result(s: str, kind: str | None) -> Column:
    return F.col(s).cast("double") if kind and kind.startswith("decimal") else F.col(s)


def sum_of(x: str | Column, name: str, where: Column | None = None, kind: str = EXACT) -> Combiner:
    s = f"{name}__s"
    return Combiner(name, (_sum_state(s, lambda: _where(_as(_col(x), kind), where)),), lambda: _sum_result(s, kind))


def count_rows(name: str = "n", where: Column | None = None) -> Combiner:
    """Counting is summing an attribute whose initial value is 1."""
    s = f"{name}__c"
    return Combiner(name, (_sum_state(s, lambda: F.lit(1).cast("long") if where is None else F.when(where, 1).otherwise(0).cast("long")),), lambda: F.coalesce(s, F.lit(0).cast("long")))


def count_of(x: str | Column, name: str) -> Combiner:
    s = f"{name}__c"
    return Combiner(name, (_sum_state(s, lambda: F.when(_col(x).isNotNull(), 1).otherwise(0).cast("long")),), lambda: F.coalesce(s, F.lit(0).cast("long")))


def max_of(x: str | Column, name: str) -> Combiner:
    s = f"{name}__x"
    return Combiner(name, (State(s, lambda: _col(x), F.max, F.greatest),), lambda: F.col(s))


def min_of(x: str | Column, name: str) -> Combiner:
    s = f"{name}__x"
    return Combiner(name, (State(s, lambda: _col(x), F.min, F.least),), lambda: F.col(s))


def _tuple(x: str, payload: tuple[str, ...], best: Callable, sign: int) -> Combiner:
    """The row with the best ``x``; ties go to the least payload, so the result never depends on order.  Rows whose
    ``x`` is NULL take no part; a group of such rows has NULL throughout."""
    s = f"{x}__t"
    # For the maximum, -x is minimised, so that the same least payload wins ties.
    lift = lambda: F.when(F.col(x).isNotNull(), F.struct((sign * F.col(x)).alias("__best"), *payload))
    results = lambda: [(sign * F.col(s)["__best"]).alias(x), *(F.col(s)[p].alias(p) for p in payload)]
    return Combiner(x, (State(s, lift, F.min, F.least),), lambda: F.col(s), results=results)


def max_tuple(x: str, *payload: str) -> Combiner:
    return _tuple(x, payload, F.max, -1)


def min_tuple(x: str, *payload: str) -> Combiner:
    return _tuple(x, payload, F.min, 1)


def one_per_key(*payload: str) -> Combiner:
    """Duplicate elimination that keeps one whole row: the least."""
    s = "__row"
    return Combiner(s, (State(s, lambda: F.struct(*payload), F.min, F.least),), lambda: F.col(s), results=lambda: [F.col(s)[p].alias(p) for p in payload])


def distinct_rows() -> Combiner:
    """Duplicate elimination on the key alone: no state."""
    return Combiner("__distinct", (), lambda: F.lit(None), results=list)


def avg_of(x: str | Column, name: str, kind: str = EXACT) -> Combiner:
    """Sum and count in one scan; the quotient is taken once, at the root."""
    s, c = f"{name}__s", f"{name}__c"
    states = (_sum_state(s, lambda: _as(_col(x), kind)), _sum_state(c, lambda: F.when(_col(x).isNotNull(), 1).otherwise(0).cast("long")))
    return Combiner(name, states, lambda: F.when(F.col(c) > 0, F.col(s).cast("double") / F.col(c)))


def _moments(name: str, of: dict[str, Callable[[], Column]], kind: str | None) -> tuple[tuple[State, ...], Callable[[str], Column]]:
    """Power sums, exact if ``kind`` is a decimal type, as double otherwise."""
    wide = "decimal(38,6)" if kind else "double"
    states = tuple(_sum_state(f"{name}__{k}", lambda v=v: v().cast(wide)) for k, v in of.items())
    return states, lambda k: F.col(f"{name}__{k}").cast("double")


def variance_of(x: str, name: str, kind: str | None = None) -> Combiner:
    """Sample variance from power sums."""
    v = lambda: _as(F.col(x), kind or "double")
    states, m = _moments(name, {"n": lambda: F.when(F.col(x).isNotNull(), 1).otherwise(0), "s": v, "q": lambda: v() * v()}, kind)
    return Combiner(name, states, lambda: F.when(m("n") > 1, F.greatest(F.lit(0.0), m("q") - m("s") * m("s") / m("n")) / (m("n") - 1)))


def stddev_of(x: str, name: str, kind: str | None = None) -> Combiner:
    v = variance_of(x, name, kind)
    return Combiner(name, v.states, lambda: F.sqrt(v.finish()))


def _both(x: str, y: str, kind: str | None) -> dict[str, Callable[[], Column]]:
    both = lambda: F.col(x).isNotNull() & F.col(y).isNotNull()
    a, b = ((lambda c=c: F.when(both(), _as(F.col(c), kind or "double"))) for c in (x, y))
    return {"n": lambda: both().cast("int"), "x": a, "y": b, "p": lambda: a() * b(), "xx": lambda: a() * a(), "yy": lambda: b() * b()}


def covariance_of(x: str, y: str, name: str, kind: str | None = None) -> Combiner:
    """Sample covariance over rows where both are present."""
    sums = _both(x, y, kind)
    states, m = _moments(name, {k: sums[k] for k in ("n", "x", "y", "p")}, kind)
    return Combiner(name, states, lambda: F.when(m("n") > 1, (m("p") - m("x") * m("y") / m("n")) / (m("n") - 1)))


def correlation_of(x: str, y: str, name: str, kind: str | None = None) -> Combiner:
    """Pearson's correlation over rows where both are present; NULL where one of them doesn't vary."""
    states, m = _moments(name, _both(x, y, kind), kind)
    spread = lambda a, aa: m(aa) - m(a) * m(a) / m("n")
    of = lambda: F.sqrt(spread("x", "xx")) * F.sqrt(spread("y", "yy"))
    return Combiner(name, states, lambda: F.when((m("n") > 1) & (spread("x", "xx") > 0) & (spread("y", "yy") > 0), (m("p") - m("x") * m("y") / m("n")) / of()))


def bool_or_of(x: str | Column, name: str) -> Combiner:
    s = f"{name}__b"
    return Combiner(name, (State(s, lambda: _col(x), F.bool_or, F.greatest),), lambda: F.col(s))


def bool_and_of(x: str | Column, name: str) -> Combiner:
    s = f"{name}__b"
    return Combiner(name, (State(s, lambda: _col(x), F.bool_and, F.least),), lambda: F.col(s))


def bit_or_of(x: str | Column, name: str) -> Combiner:
    s = f"{name}__b"
    return Combiner(name, (State(s, lambda: _col(x).cast("long"), F.bit_or, lambda a, b: F.coalesce(a.bitwiseOR(b), a, b)),), lambda: F.col(s))


def bit_xor_of(x: str | Column, name: str) -> Combiner:
    s = f"{name}__b"
    return Combiner(name, (State(s, lambda: _col(x).cast("long"), F.bit_xor, lambda a, b: F.coalesce(a.bitwiseXOR(b), a, b)),), lambda: F.col(s))


def topk_of(x: str, k: int, name: str) -> Combiner:
    """The k largest values, largest first; the state never holds more than k in a merge's result."""
    s = f"{name}__k"
    best = lambda a: F.slice(F.sort_array(a, asc=False), 1, k)
    return Combiner(name, (State(s, lambda: F.when(F.col(x).isNotNull(), F.array(x)).otherwise(F.array().cast("array<double>")), lambda c: best(F.flatten(F.collect_list(c))), lambda a, b: best(F.concat(a, b))),), lambda: F.col(s))


def sketch_distinct(x: str | Column, name: str) -> Combiner:
    """Distinct count from a HyperLogLog sketch of a single value, united along the tree."""
    s = f"{name}__h"
    unite = lambda a, b: F.coalesce(F.hll_union(a, b), a, b)
    return Combiner(name, (State(s, lambda: _col(x), F.hll_sketch_agg, unite, F.hll_union_agg),), lambda: F.coalesce(F.hll_sketch_estimate(s), F.lit(0).cast("long")))


def vector_sum(x: str, size: int, name: str, kind: str = EXACT) -> Combiner:
    """Sums of the places of vectors of ``size`` elements; a NULL vector or element adds nothing."""
    states = tuple(_sum_state(f"{name}__v{i}", lambda i=i: F.get(F.col(x), i).cast("double").cast(kind)) for i in range(size))
    return Combiner(name, states, lambda: F.array(*(F.col(s.name).cast("double") for s in states)))


def map_sum(key: str | Column, values: tuple, x: str | Column, name: str, kind: str = "bigint") -> Combiner:
    """A map from each of the stated ``values`` of ``key`` to the sum of ``x`` over its rows (NULL if it has none)."""
    states = tuple(_sum_state(f"{name}__m{i}", lambda v=v: F.when(_col(key) == F.lit(v), _col(x).cast(kind))) for i, v in enumerate(values))
    return Combiner(name, states, lambda: F.map_from_arrays(F.array(*map(F.lit, values)), F.array(*(F.col(s.name) for s in states))))


def user_combiner(name: str, states: tuple[State, ...], finish: Callable[[], Column], laws: frozenset = frozenset()) -> Combiner:
    """An aggregate that the library doesn't know.  Without declared laws it stays on the sort-then-scan program."""
    return Combiner(name, states, finish, laws)


def fuse(*combiners: Combiner) -> tuple[Combiner, ...]:
    """Several combiners in one scan; a state that two share is kept once by the programs."""
    names = [c.name for c in combiners]
    if len(set(names)) != len(names):
        raise ValueError(f"result names repeat: {names}")
    return combiners
