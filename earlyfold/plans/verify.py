"""Exactness: two results hold the same rows; an output is sorted and unique on its keys."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def same_rows(a: DataFrame, b: DataFrame) -> bool:
    b = b.select(*a.columns)
    return a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()


def differences(a: DataFrame, b: DataFrame) -> DataFrame:
    b = b.select(*a.columns)
    return a.exceptAll(b).withColumn("side", F.lit("left")).union(b.exceptAll(a).withColumn("side", F.lit("right")))


def repeated_keys(df: DataFrame, keys: list[str]) -> DataFrame:
    return df.groupBy(*keys).agg(F.count("*").alias("n")).where("n > 1")


def unsorted_neighbours(df: DataFrame, keys: list[str]) -> DataFrame:
    """Rows of a sorted output that are smaller than, or equal to, the row before them: within a task, by the tasks'
    order of rows; across tasks, by each task's first and last row."""
    placed = df.select(F.struct(*keys).alias("k"), F.spark_partition_id().alias("p"), F.monotonically_increasing_id().alias("i"))
    within = placed.withColumn("before", F.lag("k").over(W.partitionBy("p").orderBy("i"))).where("before >= k").select("k", "before")
    ends = placed.groupBy("p").agg(F.min_by("k", "i").alias("k"), F.max_by("k", "i").alias("last"))
    across = ends.withColumn("before", F.lag("last").over(W.orderBy("p"))).where("before >= k").select("k", "before")  # one row a task
    return within.union(across)
