"""Relational operators around grouped aggregation."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

HINTS = {"shuffle_hash": "shuffle_hash", "merge": "merge", "broadcast": "broadcast"}
#: A side is broadcast on request only if the optimizer's estimate is below this many bytes.
BROADCAST_BYTES = 64 << 20


def estimated_bytes(df: DataFrame) -> int:
    return int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))


def join(left: DataFrame, right: DataFrame, on, how: str = "inner", strategy: str | None = None) -> DataFrame:
    """``strategy``: broadcast (only behind a check of the right side's size), shuffle_hash, merge, or the optimizer's."""
    if strategy == "broadcast" and estimated_bytes(right) > BROADCAST_BYTES:
        strategy = None
    return left.join(right.hint(HINTS[strategy]) if strategy else right, on, how)


def theta_join(left: DataFrame, right: DataFrame, condition: Column) -> DataFrame:
    """Nested loop over a right side whose size is checked; for equalities and ranges use the other joins."""
    if estimated_bytes(right) > BROADCAST_BYTES:
        raise ValueError("the right side is too large for a nested loop; use a join with an equality or range_join")
    return left.join(F.broadcast(right), condition)


def lookup_join(big: DataFrame, keys: DataFrame, on: str) -> DataFrame:
    """Rows of ``big`` with one of the keys, as an index join would fetch them."""
    return join(big, keys.select(on).distinct(), on, "left_semi", "broadcast")


def range_join(points: DataFrame, ranges: DataFrame, at: str, low: str, high: str, width: float) -> DataFrame:
    """low <= at < high, through bins of ``width``: each range is listed in the bins that it meets."""
    bins = ranges.withColumn("__bin", F.explode(F.sequence(F.floor(F.col(low) / width), F.floor(F.col(high) / width))))
    return points.withColumn("__bin", F.floor(F.col(at) / width)).join(bins, "__bin").where((F.col(at) >= F.col(low)) & (F.col(at) < F.col(high))).drop("__bin")


def asof_join(left: DataFrame, right: DataFrame, by: list[str], left_ts: str, right_ts: str, take: list[str]) -> DataFrame:
    """For every left row, ``take`` of the right row of the same key that is the last at or before it; one shuffle."""
    a = left.select(*by, F.col(left_ts).alias("__ts"), F.lit(1).alias("__side"), F.struct(*left.columns).alias("__l"), F.lit(None).cast(right.select(F.struct(*take)).schema[0].dataType).alias("__r"))
    b = right.select(*by, F.col(right_ts).alias("__ts"), F.lit(0).alias("__side"), F.lit(None).cast(a.schema["__l"].dataType).alias("__l"), F.struct(*take).alias("__r"))
    order = W.partitionBy(*by).orderBy("__ts", "__side", "__r").rowsBetween(W.unboundedPreceding, 0)
    seen = a.union(b).withColumn("__r", F.last("__r", ignorenulls=True).over(order)).where("__side = 1")
    return seen.select("__l.*", *(F.col("__r")[c].alias(f"asof_{c}") for c in take))


def interval_join(left: DataFrame, right: DataFrame, by: list[str], left_ts: str, right_ts: str, low: str, high: str) -> DataFrame:
    """right_ts in [left_ts + low, left_ts + high]; column names must not clash but for ``by``."""
    lo, hi = F.col(left_ts) + F.expr(f"INTERVAL {low}"), F.col(left_ts) + F.expr(f"INTERVAL {high}")
    return left.join(right, by).where(F.col(right_ts).between(lo, hi))


def pre_collapse_join(fact: DataFrame, dim: DataFrame, on: str, group: list[str], sums: dict[str, Column]) -> DataFrame:
    """Sums over the joined fact, collapsed on the join key below the join and again above it."""
    early = fact.groupBy(on).agg(*(F.sum(c).alias(k) for k, c in sums.items()))
    return early.join(dim, on).groupBy(*group).agg(*(F.sum(k).alias(k) for k in sums))


def rank_within(df: DataFrame, by: list[str], order: list, kind: str = "row_number", name: str = "rank", n: int = 4) -> DataFrame:
    f = {"row_number": F.row_number, "rank": F.rank, "dense_rank": F.dense_rank, "ntile": lambda: F.ntile(n)}[kind]
    return df.withColumn(name, f().over(W.partitionBy(*by).orderBy(*order)))


def top_k(df: DataFrame, k: int, order: list, by: list[str] | None = None) -> DataFrame:
    if not by:
        return df.orderBy(*order).limit(k)
    return df.withColumn("__rank", F.row_number().over(W.partitionBy(*by).orderBy(*order))).where(F.col("__rank") <= k).drop("__rank")


def collapse_by_flags(df: DataFrame, by: list[str], order: list, same: Column, aggs: list[Column]) -> DataFrame:
    """Neighbours along ``order`` (within ``by``) for which ``same`` holds become one group, however often its key
    comes back later."""
    along = W.partitionBy(*by).orderBy(*order)
    flagged = df.withColumn("__new", F.when(F.coalesce(same, F.lit(False)), 0).otherwise(1))
    return flagged.withColumn("__group", F.sum("__new").over(along.rowsBetween(W.unboundedPreceding, 0))).groupBy(*by, "__group").agg(*aggs).withColumnRenamed("__group", "grp")


def sort(df: DataFrame, *order, within_partitions: bool = False) -> DataFrame:
    return df.sortWithinPartitions(*order) if within_partitions else df.orderBy(*order)
