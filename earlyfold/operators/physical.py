"""Programs for one grouped aggregation: where rows with equal keys meet.

All take lifted states (``combiners``) and give the same rows.

* ``two_pass``: sort by key, then one scan over neighbours.  Every row crosses the shuffle and the sort.
* ``native``: one group-by; Spark's partial aggregation is the chain inside a task.
* ``rounds``: collapse every run, then merge neighbouring runs, ``fan_in`` at a time, until one is left.  With the
  ``colocated`` layout all rounds run in one stage after one shuffle of collapsed rows.
* ``unfused``: the same tree of runs, but each round first writes the merged run as a list, then scans it to collapse.
* ``chain``: collapse every run, then fold them into an accumulator in run order, as a running window per key.
* ``hybrid``: fold inside a salted slice of each key, then across slices; a hot key is spread over the slices.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.combiners import Combiner

RUN = "run_id"


def states_of(combiners: tuple[Combiner, ...]) -> list:
    return list({s.name: s for c in combiners for s in c.states}.values())


def lift(df: DataFrame, keys: list[str], combiners: tuple[Combiner, ...], *more: str) -> DataFrame:
    """Keys and states of every row; reads no other column."""
    return df.select(*keys, *more, *(s.lift().alias(s.name) for s in states_of(combiners)))


def fold(df: DataFrame, by: list[str], combiners: tuple[Combiner, ...], again: bool = False) -> DataFrame:
    """Rows that agree on ``by`` become one, their states merged; ``again``: the rows were folded before."""
    merged = [((again and s.again) or s.merge)(F.col(s.name)).alias(s.name) for s in states_of(combiners)]
    return df.groupBy(*by).agg(*merged) if merged else df.select(*by).distinct()


def finish(df: DataFrame, keys: list[str], combiners: tuple[Combiner, ...]) -> DataFrame:
    return df.select(*keys, *(o for c in combiners for o in c.outputs()))


def _needs_laws(combiners: tuple[Combiner, ...]) -> None:
    for c in combiners:
        if not c.mergeable:
            raise ValueError(f"{c.name} isn't known to be associative and commutative; use the two-pass program")


def native(df: DataFrame, keys: list[str], combiners: tuple[Combiner, ...]) -> DataFrame:
    return finish(fold(lift(df, keys, combiners), keys, combiners), keys, combiners)


def two_pass(df: DataFrame, keys: list[str], combiners: tuple[Combiner, ...]) -> DataFrame:
    """Sorted by key, each row adds to its neighbour's accumulator; the last row of a key holds the group."""
    lifted = lift(df, keys, combiners)
    if not keys:
        return finish(fold(lifted, keys, combiners), keys, combiners)
    return finish(_scan(lifted, keys, combiners), keys, combiners)


def leaf_collapse(df: DataFrame, keys: list[str], combiners: tuple[Combiner, ...]) -> DataFrame:
    """Each run on its own: one row per key and run."""
    return fold(lift(df, keys, combiners, RUN), [*keys, RUN], combiners)


def _parent(fan_in: int) -> Column:
    """The run that takes a run up; runs below zero move towards -1 and the null run stays, each a run of its own until
    the last step."""
    return F.floor(F.col(RUN) / fan_in).cast("long").alias(RUN)


def rounds(df: DataFrame, keys: list[str], combiners: tuple[Combiner, ...], n_runs: int, fan_in: int = 2, layout: str = "colocated") -> DataFrame:
    _needs_laws(combiners)
    level = leaf_collapse(df, keys, combiners)
    if layout == "colocated" and keys:
        level = level.repartition(*keys)
    for _ in range(math.ceil(math.log(max(n_runs, 1), fan_in) - 1e-9) if n_runs > 1 else 0):
        level = fold(level.select(*keys, _parent(fan_in), *(s.name for s in states_of(combiners))), [*keys, RUN], combiners, again=True)
    # Run ids below zero, null or beyond n_runs are left apart by the rounds; the last fold takes them in.
    return finish(fold(level, keys, combiners, again=True), keys, combiners)


def unfused(df: DataFrame, keys: list[str], combiners: tuple[Combiner, ...], n_runs: int, fan_in: int = 2) -> DataFrame:
    """Baseline: rounds without fusion.  A merged run exists as a sorted list of its inputs' tuples before a second loop,
    a running fold over neighbours, collapses it."""
    _needs_laws(combiners)
    level = leaf_collapse(df, keys, combiners)
    for _ in range(math.ceil(math.log(max(n_runs, 1), fan_in) - 1e-9) if n_runs > 1 else 0):
        level = _scan(level.select(*keys, _parent(fan_in), *(s.name for s in states_of(combiners))), [*keys, RUN], combiners, again=True)
    return finish(fold(level, keys, combiners, again=True), keys, combiners)


def _scan(df: DataFrame, by: list[str], combiners: tuple[Combiner, ...], order: str | None = None, again: bool = False) -> DataFrame:
    """A sorted run's neighbours with equal ``by`` become one: each adds to the accumulator, the last one holds it."""
    run = W.partitionBy(*by).orderBy(order or by[-1])
    along = run.rowsBetween(W.unboundedPreceding, 0)
    scanned = df.select(*by, *(((again and s.again) or s.merge)(F.col(s.name)).over(along).alias(s.name) for s in states_of(combiners)), F.lead(F.lit(True)).over(run).isNull().alias("last"))
    return scanned.where("last").drop("last")


def chain(df: DataFrame, keys: list[str], combiners: tuple[Combiner, ...]) -> DataFrame:
    _needs_laws(combiners)
    leaf = leaf_collapse(df, keys, combiners)
    if not keys:
        return finish(fold(leaf, keys, combiners, again=True), keys, combiners)
    return finish(_scan(leaf, keys, combiners, RUN, again=True), keys, combiners)


def hybrid(df: DataFrame, keys: list[str], combiners: tuple[Combiner, ...], slices: int = 16, salt: Column | None = None) -> DataFrame:
    _needs_laws(combiners)
    # By default rows are dealt round by task and place, so equal rows spread too and no further column is read.
    dealt = salt if salt is not None else F.pmod(F.monotonically_increasing_id() + F.spark_partition_id(), F.lit(slices))
    lifted = df.select(*keys, *(s.lift().alias(s.name) for s in states_of(combiners)), dealt.alias("__slice"))
    return finish(fold(fold(lifted, [*keys, "__slice"], combiners), keys, combiners, again=True), keys, combiners)


def separate_scans(df: DataFrame, keys: list[str], combiners: tuple[Combiner, ...]) -> DataFrame:
    """Baseline: one scan per aggregate, joined on the key."""
    out = None
    for c in combiners:
        one = native(df, keys, (c,))
        if out is None:
            out = one
        else:
            right = one.select(*(F.col(k).alias(f"__{k}") for k in keys), *[x for x in one.columns if x not in keys])
            on = [F.col(k).eqNullSafe(F.col(f"__{k}")) for k in keys]
            # Without keys both sides are one row.
            out = out.join(right, on).drop(*(f"__{k}" for k in keys)) if keys else out.join(right, F.lit(True))
    return out
