"""Aggregates that Spark's own functions can't express: in Python over Arrow, or as SQL lambdas."""

from __future__ import annotations

from collections.abc import Callable

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Groups that a partial step holds before it hands them on.
PARTIAL_GROUPS = 100_000


def grouped(df: DataFrame, keys: list[str], fn: Callable, schema: str) -> DataFrame:
    """``fn(pandas frame of one group) -> frame``; every row of a group meets in one task, so groups must be small."""
    return df.groupBy(*keys).applyInPandas(fn, schema)


def two_level(df: DataFrame, key: str, value: str, lift: Callable, combine: Callable, key_type: str, state_type: str) -> DataFrame:
    """A user's combiner over Python values with a partial step in each task: only states cross the shuffle.

    ``lift(value) -> state`` and ``combine(state, state) -> state``; the partial step hands its states on when it holds
    ``PARTIAL_GROUPS`` of them, so its memory is bounded; states of one key meet as they arrive, one at a time."""
    schema = f"{key} {key_type}, state {state_type}"

    def table(states: dict) -> pa.RecordBatch:
        from pyspark.sql.pandas.types import to_arrow_schema

        kinds = to_arrow_schema(kind)
        return pa.RecordBatch.from_arrays([pa.array(list(states), kinds.field(0).type), pa.array(list(states.values()), kinds.field(1).type)], schema=kinds)

    def partial(batches):
        states: dict = {}
        for batch in batches:
            for k, v in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                if v is not None:
                    states[k] = combine(states[k], lift(v)) if k in states else lift(v)
                if len(states) >= PARTIAL_GROUPS:
                    yield table(states)
                    states = {}
        yield table(states)

    def final(group, batches):
        state, seen = None, False
        for batch in batches:
            for s in batch.column(1).to_pylist():
                state, seen = (combine(state, s), True) if seen else (s, True)
        yield table({group[0].as_py(): state})

    def final_table(group, rows):
        return pa.Table.from_batches(list(final(group, rows.to_batches())))

    from pyspark.sql.types import _parse_datatype_string

    kind = _parse_datatype_string(schema)
    return df.select(key, value).mapInArrow(partial, schema).groupBy(key).applyInArrow(final_table, schema)


def lambda_fold(df: DataFrame, keys: list[str], x: Column, start: Column, combine: Callable[[Column, Column], Column], name: str, finish: Callable[[Column], Column] | None = None) -> DataFrame:
    """A fold written as a SQL lambda over a group's sorted values; JVM only, for small groups."""
    out = df.groupBy(*keys).agg(F.array_sort(F.collect_list(x)).alias("__xs"))
    folded = F.reduce("__xs", start, combine, finish) if finish else F.reduce("__xs", start, combine)
    return out.select(*keys, folded.alias(name))


def normalise(texts: Column) -> Column:
    """Lower case, white space runs as one space, as an Arrow function."""

    @F.arrow_udf("string")
    def run(column: pa.Array) -> pa.Array:
        import pyarrow.compute as pc

        return pc.utf8_trim_whitespace(pc.replace_substring_regex(pc.utf8_lower(column), r"\s+", " "))

    return run(texts)


def register_level_table(spark) -> None:
    """A table function: levels(n_runs, fan_in) lists the runs that are left before each round."""

    @F.udtf(returnType="level int, runs int")
    class Levels:
        def eval(self, n_runs: int, fan_in: int):
            level = 0
            while True:
                yield level, n_runs
                if n_runs <= 1:
                    return
                level, n_runs = level + 1, -(-n_runs // fan_in)

    spark.udtf.register("levels", Levels)
