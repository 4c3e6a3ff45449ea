"""Splitting a relation into runs."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .physical import RUN


def split_into_runs(df: DataFrame, *, run_rows: int | None = None, n_runs: int | None = None, order_col: str | None = None, by: str = "range") -> DataFrame:
    """Adds run_id.  ``range``: equal lengths along a dense order column (a null order value gives the null run, which
    every program merges like any other); ``hash``: ``n_runs`` by hash of the order
    column (or of the whole row); ``partition``: the task's input partition, which needs no data at all."""
    if by == "range":
        if not order_col or not run_rows:
            raise ValueError("runs by range need order_col and run_rows")
        return df.withColumn(RUN, F.floor(F.col(order_col) / run_rows).cast("long"))
    if by == "hash":
        of = [F.col(order_col)] if order_col else [F.col(c) for c in df.columns]
        return df.withColumn(RUN, F.pmod(F.xxhash64(*of), F.lit(n_runs)).cast("long"))
    if by == "partition":
        return df.withColumn(RUN, F.spark_partition_id().cast("long"))
    raise ValueError(by)


def count_runs(df: DataFrame) -> int:
    """Number of run ids up to the largest."""
    top = df.agg(F.max(RUN)).first()[0]
    return 0 if top is None else int(top) + 1
