"""A corpus pipeline of five operators: toxicity, quality rules, near-duplicates, mixing, piece encoding.

Each stage takes (spark, docs, sf_dir), works on all that the one before kept, and returns the columns of documents,
but for the last, which returns what op6 returns.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from earlyfold.llm import mixing, near_dedup, piece_codec, quality_rules, toxicity
from earlyfold.llm.common import staged, table

#: Similarity, in percent, from which texts are one group in the stage of near-duplicates.
PERCENT = 80


def whole(docs: DataFrame, *needed: str) -> DataFrame:
    """The rows as one column, beside the columns that a stage reads: no name of theirs can clash with the stage's own."""
    return docs.select(F.struct(*(F.col(f"`{c}`") for c in docs.columns)).alias("__row"), *needed)


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that score under the threshold stay, all their rows and columns.  Null and empty texts score 0."""
    scored = toxicity.toxicity_scores(whole(docs, "doc_id", "text"), table(spark, sf_dir, "labels"), ["__row"])
    return scored.where(F.col("score") < toxicity.THRESHOLD).select("__row.*")


def drop_low_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that no rule rejects stay, all their rows and columns.  Null and empty texts have too few words."""
    return quality_rules.kept_rows(whole(docs, "text")).select("__row.*")


def keep_one_of_each_group(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of near-duplicates (similarity ``PERCENT`` or more) one row stays: that of the smallest doc_id, null
    ids last.  Rows without words stay."""
    return near_dedup.one_of_each_group(docs, PERCENT)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The mix in training order: a row per copy that it takes, each the whole row.  Documents without words are never
    taken; a null source is one of its own."""
    return mixing.copies_in_order(mixing.mixing_plan(whole(docs, "doc_id", "text", "source"), ["__row"]), ["__row"]).select("__row.*")


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Ids and decoded text of each copy, as digests."""
    return piece_codec.op6_piece_codec(docs)


STAGES = [
    ("toxicity", drop_toxic), ("quality rules", drop_low_quality), ("near-duplicates", keep_one_of_each_group),
    ("mixing", mix_sources), ("piece encoding", encode),
]

#: Networks, sketches and merges aren't expressible in SQL; tests hold each stage against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = staged(stage(spark, docs, sf_dir), name.replace(" ", "-"))
    return STAGES[-1][1](spark, docs, sf_dir)
