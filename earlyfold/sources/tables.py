"""Reading and writing tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

NAMES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def load(spark: SparkSession, sf_dir: str, name: str, cols: list[str] | None = None) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*cols) if cols else df


def register(spark: SparkSession, sf_dir: str, names: list[str] = NAMES) -> None:
    for name in names:
        load(spark, sf_dir, name).createOrReplaceTempView(name)


def save(df: DataFrame, path: str, fmt: str = "parquet", partition_by: list[str] | None = None, mode: str = "errorifexists") -> None:
    writer = df.write.format(fmt).mode(mode)
    if fmt == "csv":
        writer = writer.option("header", True)
    if partition_by:
        writer = writer.partitionBy(*partition_by)
    writer.save(path)


def reload(spark: SparkSession, path: str, fmt: str, like: DataFrame) -> DataFrame:
    """Reads what ``save`` wrote with a given schema; nothing is inferred."""
    reader = spark.read.format(fmt).schema(like.schema)
    if fmt == "csv":
        reader = reader.option("header", True)
    return reader.load(path).select(*like.columns)


def save_bucketed(df: DataFrame, name: str, n: int, keys: list[str]) -> None:
    """Stored runs: rows of a key share a bucket, each bucket sorted, so a later group-by on the keys needs no shuffle."""
    df.write.mode("overwrite").bucketBy(n, *keys).sortBy(*keys).saveAsTable(name)
