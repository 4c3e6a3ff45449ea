"""The chained program over time: a micro-batch is a run, the state store or a table is the resident accumulator."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.combiners import Combiner
from ..operators import physical


def source(spark: SparkSession, path: str, schema, files_per_batch: int = 1) -> DataFrame:
    """Parquet files as a stream, in order of their age."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_batch).parquet(path)


def running_collapse(stream: DataFrame, keys: list[str], combiners: tuple[Combiner, ...]) -> DataFrame:
    """Grouped aggregation with Spark's state store as accumulator; for update or complete mode."""
    return physical.native(stream, keys, combiners)


def window_of(kind: str, ts: str, size: str, slide: str | None = None, gap: str | None = None):
    if kind == "session":
        return F.session_window(ts, gap)
    return F.window(ts, size, slide) if kind == "sliding" else F.window(ts, size)


def windowed(df: DataFrame, keys: list[str], combiners: tuple[Combiner, ...], ts: str, kind: str = "tumbling", size: str = "1 day", slide: str | None = None, gap: str | None = None, delay: str | None = None) -> DataFrame:
    """Time windows, on a stream (with a watermark of ``delay``) or on a table; adds window_start and window_end."""
    df = df.withWatermark(ts, delay) if delay and df.isStreaming else df
    states = physical.states_of(combiners)
    lifted = df.select(*keys, ts, *(s.lift().alias(s.name) for s in states))
    out = lifted.groupBy(*keys, window_of(kind, ts, size, slide, gap).alias("w")).agg(*(s.merge(F.col(s.name)).alias(s.name) for s in states))
    outputs = [o for c in combiners for o in c.outputs()]
    return out.select(*keys, F.col("w.start").alias("window_start"), F.col("w.end").alias("window_end"), *outputs)


def dedup(stream: DataFrame, keys: list[str], ts: str, delay: str) -> DataFrame:
    """First arrival of each key within the watermark; state older than that is forgotten."""
    return stream.withWatermark(ts, delay).dropDuplicatesWithinWatermark(keys)


def fold_batches(stream: DataFrame, keys: list[str], combiners: tuple[Combiner, ...], path: str, checkpoint: str):
    """A persisted accumulator: each micro-batch is collapsed and merged into the last version's states.

    Versions are folders named by batch id, so a batch that runs again writes the same version again."""
    spark = stream.sparkSession

    def step(batch: DataFrame, batch_id: int) -> None:
        collapsed = physical.fold(physical.lift(batch, keys, combiners), keys, combiners)
        if batch_id > 0:
            before = spark.read.parquet(f"{path}/v{batch_id - 1}")
            collapsed = physical.fold(before.unionByName(collapsed), keys, combiners, again=True)
        collapsed.write.mode("overwrite").parquet(f"{path}/v{batch_id}")

    return stream.writeStream.foreachBatch(step).option("checkpointLocation", checkpoint)


def accumulator(spark: SparkSession, path: str, version: int, keys: list[str], combiners: tuple[Combiner, ...]) -> DataFrame:
    return physical.finish(spark.read.parquet(f"{path}/v{version}"), keys, combiners)


def interval_join(left: DataFrame, right: DataFrame, by: str, left_ts: str, right_ts: str, within: str, delay: str) -> DataFrame:
    """Stream-stream join: the right row at most ``within`` after the left one, both watermarked."""
    a, b = left.withWatermark(left_ts, delay), right.withWatermark(right_ts, delay)
    b = b.withColumnRenamed(by, f"right_{by}")
    return a.join(b, (F.col(by) == F.col(f"right_{by}")) & (F.col(right_ts) >= F.col(left_ts)) & (F.col(right_ts) <= F.col(left_ts) + F.expr(f"INTERVAL {within}")))


def user_topk(stream: DataFrame, key: str, value: str, k: int) -> DataFrame:
    """The k largest values per key as custom state, in pandas."""
    from pyspark.sql.streaming.state import GroupStateTimeout

    def step(group, frames, state):
        best = list(state.get[0]) if state.exists else []
        for frame in frames:
            best = sorted(best + [float(v) for v in frame[value].dropna()], reverse=True)[:k]
        state.update((best,))
        import pandas as pd

        yield pd.DataFrame({key: [group[0]], "best": [best]})

    kind = stream.schema[key].dataType.simpleString()
    return stream.select(key, value).groupBy(key).applyInPandasWithState(step, f"{key} {kind}, best array<double>", "best array<double>", "update", GroupStateTimeout.NoTimeout)
