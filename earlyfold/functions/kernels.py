"""The algebra of lists on array columns, for worked examples and measures on small literal runs.

A run is an array of structs; ``a`` is the key and ``b`` the value.  At scale the same steps are DataFrame programs
(``earlyfold.operators.physical``); nothing here is on their path.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column
from pyspark.sql import functions as F

Step = Callable[[Column, Column], Column]


def head(run: Column) -> Column:
    return F.get(run, 0)


def tail(run: Column) -> Column:
    return F.slice(run, 2, F.greatest(F.size(run) - 1, F.lit(0)))


def is_nil(run: Column) -> Column:
    return F.size(run) == 0


def prefix(element: Column, run: Column) -> Column:
    return F.concat(F.array(element), run)


def key_gt(x: Column, y: Column) -> Column:
    return x["a"] > y["a"]


def key_eq(x: Column, y: Column) -> Column:
    return x["a"].eqNullSafe(y["a"])


def halves(run: Column) -> tuple[Column, Column]:
    """Two parts of (almost) equal length, in order."""
    left = (F.size(run) / 2).cast("int")
    return F.slice(run, 1, left), F.slice(run, left + 1, F.size(run) - left)


def each(step: Callable[[Column], Column], run: Column) -> Column:
    return F.transform(run, step)


def pair_fold(step: Step, run: Column, size: int) -> Column:
    """Divide and conquer over an array of ``size`` elements: the plan is the computation tree.  Of no elements the
    result is NULL, of one the element."""
    if size == 0:
        return F.get(run, 0)

    def fold(lo: int, n: int) -> Column:
        if n == 1:
            return F.get(run, lo)
        return step(fold(lo, n // 2), fold(lo + n // 2, n - n // 2))

    return fold(0, size)


def sort_run(run: Column) -> Column:
    return F.array_sort(run)


def merge_runs(left: Column, right: Column) -> Column:
    """Sorted merge of two sorted runs; of equal keys the right run's come first."""
    mark = lambda side: lambda x: F.struct(x["a"].alias("a"), F.lit(side).alias("side"), x.alias("x"))
    by = lambda x, y: F.when(x["a"] < y["a"], -1).when(x["a"] > y["a"], 1).otherwise(x["side"] - y["side"])
    return F.transform(F.array_sort(F.concat(F.transform(right, mark(0)), F.transform(left, mark(1))), by), lambda m: m["x"])


def collapse_run(run: Column, step: Step, kind: str) -> Column:
    """Equal-key neighbours of a sorted run become one element; ``kind``: the array's type."""

    return F.aggregate(run, F.array().cast(kind), lambda done, x: _put(done, x, step))


def _put(done: Column, x: Column, step: Step) -> Column:
    last = F.get(done, F.size(done) - 1)
    same = (F.size(done) > 0) & key_eq(last, x)
    return F.when(same, F.concat(F.slice(done, 1, F.greatest(F.size(done) - 1, F.lit(0))), F.array(step(last, x)))).otherwise(F.concat(done, F.array(x)))


def merge_then_collapse(left: Column, right: Column, step: Step, kind: str) -> Column:
    """The unfused pair: a merged list in between, then a second scan."""
    return collapse_run(merge_runs(left, right), step, kind)


def merge_collapse(left: Column, right: Column, step: Step, kind: str, keep_left: bool = False) -> Column:
    """One pass over two collapsed runs, without a merged list in between: a loop of as many turns as both have
    elements.  Its state is a cursor in each run and the output; a turn emits the smaller head, or the combination of
    two equal heads and moves both cursors on.  ``kind``: the array's type.

    ``keep_left`` is the published recursive form taken literally: on equal keys it drops only the right head, so the
    left one is met again."""
    start = F.struct(F.lit(0).alias("i"), F.lit(0).alias("j"), F.array().cast(kind).alias("out"))

    def turn(state: Column, _: Column) -> Column:
        x, y = F.get(left, state["i"]), F.get(right, state["j"])
        no_x, no_y = state["i"] >= F.size(left), state["j"] >= F.size(right)
        same = ~no_x & ~no_y & key_eq(x, y)
        take_x = no_y | (~no_x & key_gt(y, x))
        some = F.when(same, step(x, y)).when(take_x, x).otherwise(y)
        i = state["i"] + F.when(same, 0 if keep_left else 1).when(take_x, 1).otherwise(0)
        j = state["j"] + F.when(same, 1).when(take_x, 0).otherwise(1)
        done = no_x & no_y
        return F.struct(F.when(done, state["i"]).otherwise(i).alias("i"), F.when(done, state["j"]).otherwise(j).alias("j"), F.when(done, state["out"]).otherwise(F.concat(state["out"], F.array(some))).cast(kind).alias("out"))

    turns = F.concat(F.transform(left, lambda x: F.lit(0)), F.transform(right, lambda x: F.lit(0)))
    return F.aggregate(turns, start, turn)["out"]


def add(x: Column, y: Column) -> Column:
    return F.struct(x["a"].alias("a"), (x["b"] + y["b"]).alias("b"))


def larger(x: Column, y: Column) -> Column:
    return F.when(y["b"] > x["b"], y).otherwise(x)


def smaller(x: Column, y: Column) -> Column:
    return F.when(y["b"] < x["b"], y).otherwise(x)


def either(x: Column, y: Column) -> Column:
    return x
