"""Mixing sources to target weights along a time-varying curriculum, in DataFrame functions only.

Every source has a weight schedule over the run: its demand rate at time t in [0, 1] is
``target * (1 + tilt * (2t - 1))``, whose integral over the run is the source's target in words.  The cumulative
demand ``target * ((1 - tilt) t + tilt t^2)`` is inverted in closed form, so each copy of a document gets the time at
which the schedule asks for it; the cumulative demand of all sources at that time is its training position in words.

Targets share the words of all documents by weight, with a ceiling of ``max_repeats`` times a source's own words; what
lies above is shared again by weight until no source is above.  That is water filling, found with one sort of the
sources by the ratio of ceiling to weight.

The running word count inside a source never needs one task a source: documents are dealt to hash buckets within
their source, bucket totals (a table of sources x buckets) are summed in order, and only the sum inside one bucket is
a window over documents.  A source with a third of all rows is spread over all its buckets.

Edge cases: a null text has size 0, a null source is a source of its own (last in order), documents of size 0 get
taken 0 and a null position, repeated rows are separate documents, a very long text is one document like any other, an
empty table gives an empty plan.  The plan's own columns replace kept ones of the same names (the pipeline carries each
row as one column, so it loses none).  Windows over all sources run in one task: sources are thousands, not billions.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import WS_WORD

#: Weights by rank of the source, repeating, and the tilt of the schedule that goes with each.
WEIGHTS, TILTS = (1, 2, 3), (-0.5, 0.0, 0.5)
#: Buckets of a source are the first hexadecimal digits of the documents' digests: 16 ** 3 of them.
BUCKET_DIGITS = 3
#: Columns of a plan; they replace input columns of the same names.
OWN = frozenset("""no_source source_key size mix_hash mix_id bucket words_before source_size tilt target demand_1 demand_2
full_copies part taken position copy copy_position""".split())


def word_count(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WS_WORD)), F.lit(0)).cast("long")


def by_rank(values: tuple, rank: Column) -> Column:
    return F.element_at(F.array(*map(F.lit, values)), ((rank - 1) % len(values) + 1).cast("int"))


def source_targets(sizes: DataFrame, weights: tuple = WEIGHTS, tilts: tuple = TILTS, max_repeats: int = 3) -> DataFrame:
    """One row per source with its words, weight, tilt and target.  ``sizes``: no_source, source_key, source_size."""
    ranked = sizes.withColumn("rank", F.row_number().over(W.orderBy("no_source", "source_key")))
    ranked = ranked.select("no_source", "source_key", "source_size", by_rank(weights, F.col("rank")).alias("weight"), by_rank(tilts, F.col("rank")).alias("tilt"), "rank")
    cap = max_repeats * F.col("source_size")
    fill = W.orderBy(cap / F.col("weight"), "rank")
    before = fill.rowsBetween(W.unboundedPreceding, -1)
    everything = W.partitionBy(F.lit(0))
    filled = ranked.select(
        "*", cap.alias("cap"), F.sum("source_size").over(everything).alias("all_words"), F.sum("weight").over(everything).alias("all_weight"),
        F.coalesce(F.sum(cap).over(before), F.lit(0)).alias("cap_before"), F.coalesce(F.sum("weight").over(before), F.lit(0)).alias("weight_before"),
    )
    filled = filled.withColumn("capped", F.col("cap") * (F.col("all_weight") - F.col("weight_before")) <= (F.col("all_words") - F.col("cap_before")) * F.col("weight"))
    left = F.col("all_words") - F.sum(F.when(F.col("capped"), F.col("cap")).otherwise(0)).over(everything)
    share = F.sum(F.when(F.col("capped"), 0).otherwise(F.col("weight"))).over(everything)
    return filled.select(
        "no_source", "source_key", "source_size", "tilt",
        F.when(F.col("capped"), F.col("cap").cast("double")).otherwise((left * F.col("weight")).cast("double") / share).alias("target"),
    )


def mixing_plan(docs: DataFrame, keep: list[str], text: str = "text", source: str = "source", weights: tuple = WEIGHTS, tilts: tuple = TILTS, max_repeats: int = 3, bucket_digits: int = BUCKET_DIGITS, whole: bool = True) -> DataFrame:
    """Adds to the columns ``keep`` of every document: size, source_size, target, taken, full_copies (whole passes),
    part (words of one more, partial pass), position of the first copy, and what ``copies_in_order`` needs.

    With ``whole``, the document on which the partial pass ends is taken whole or not at all, whichever is nearer the
    target, so taken is a multiple of size; without, its part is counted to the word, as op10's SQL does.

    Order within a source is the MD5 digest of the document's id and text, so reruns agree."""
    digest = F.md5(F.concat_ws(":", F.coalesce(F.col("doc_id").cast("string"), F.lit("")), F.coalesce(F.col(text), F.lit(""))).cast("binary"))
    own = docs.select(*(c for c in keep if c.lower() not in OWN), F.col(source).isNull().alias("no_source"), F.coalesce(F.col(source), F.lit("")).alias("source_key"), word_count(F.col(text)).alias("size"), digest.alias("mix_hash"), F.col("doc_id").alias("mix_id"))
    own = own.withColumn("bucket", F.substring("mix_hash", 1, bucket_digits))
    light = own.select("no_source", "source_key", "bucket", "size")
    totals = light.groupBy("no_source", "source_key", "bucket").agg(F.sum("size").alias("bucket_size"))
    in_source = W.partitionBy("no_source", "source_key")
    totals = totals.withColumn("words_before", F.coalesce(F.sum("bucket_size").over(in_source.orderBy("bucket").rowsBetween(W.unboundedPreceding, -1)), F.lit(0)))
    targets = source_targets(totals.groupBy("no_source", "source_key").agg(F.sum("bucket_size").alias("source_size")), weights, tilts, max_repeats)
    curve = W.partitionBy(F.lit(0))
    targets = targets.withColumns({
        "demand_1": F.sum(F.col("target") * (1 - F.col("tilt"))).over(curve), "demand_2": F.sum(F.col("target") * F.col("tilt")).over(curve),
    })
    key = ["no_source", "source_key"]
    placed = own.join(totals.drop("bucket_size").join(targets, key), [*key, "bucket"])
    running = W.partitionBy(*key, "bucket").orderBy("mix_hash", "size", "mix_id").rowsBetween(W.unboundedPreceding, -1)
    placed = placed.withColumn("words_before", F.col("words_before") + F.coalesce(F.sum("size").over(running), F.lit(0)))
    goal = F.round("target").cast("long")
    passes = F.when(F.col("source_size") > 0, (goal - goal % F.col("source_size")) / F.col("source_size")).otherwise(0).cast("long")
    placed = placed.withColumn("full_copies", passes).withColumn("part", F.greatest(F.lit(0), F.least(F.col("size"), goal - F.col("full_copies") * F.col("source_size") - F.col("words_before"))).cast("long"))
    if whole:
        placed = placed.withColumn("part", F.when(F.col("part") * 2 >= F.col("size"), F.col("size")).otherwise(0).cast("long"))
    placed = placed.withColumn("taken", F.col("full_copies") * F.col("size") + F.col("part"))
    first = F.when(F.col("full_copies") > 0, F.col("size")).otherwise(F.col("part"))
    return placed.withColumn("position", F.when(F.col("taken") > 0, position(F.col("words_before") + first / 2)).cast("long"))


def position(words: Column) -> Column:
    """Training position, in words of the whole mix, at which a source's cumulative demand reaches ``words``."""
    u, a = F.least(F.lit(1.0), words / F.col("target")), F.col("tilt")
    t = F.when(a == 0, u).otherwise((F.sqrt((1 - a) * (1 - a) + 4 * a * u) - (1 - a)) / (2 * F.when(a == 0, 1.0).otherwise(a)))
    return F.col("demand_1") * t + F.col("demand_2") * t * t


def copies_in_order(plan: DataFrame, keep: list[str]) -> DataFrame:
    """The mix itself: a row per copy of a plan of whole texts, range-sorted by training position."""
    copies = F.when(F.col("taken") > 0, F.sequence(F.lit(0).cast("long"), F.col("full_copies") - F.when(F.col("part") > 0, 0).otherwise(1)))
    rows = plan.withColumn("copy", F.explode(copies))
    rows = rows.withColumn("copy_position", position(F.col("words_before") + F.col("copy") * F.col("source_size") + F.col("size") / 2))
    return rows.orderBy("copy_position", "mix_hash", "copy").select(*keep)


def op10_curriculum_mix(docs: DataFrame) -> DataFrame:
    plan = mixing_plan(docs, ["doc_id"], whole=False)
    return plan.select("doc_id", "size", "source_size", "target", "taken", "position", "mix_hash").orderBy("position", "mix_hash").drop("mix_hash")


OP10_SQL = r"""
WITH d AS (SELECT doc_id, source, md5(coalesce(doc_id::VARCHAR, '') || ':' || coalesce(text, '')) AS h, CAST(len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) AS BIGINT) AS size FROM documents),
s AS (SELECT source, sum(size)::BIGINT AS source_size, row_number() OVER (ORDER BY source NULLS LAST) AS r FROM d GROUP BY source),
w AS (SELECT *, (r - 1) % 3 + 1 AS weight, 3 * source_size AS cap FROM s),
f AS (SELECT *, sum(source_size) OVER () AS total, sum(weight) OVER () AS all_weight,
  coalesce(sum(cap) OVER (ORDER BY cap / weight, r ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS cap_before,
  coalesce(sum(weight) OVER (ORDER BY cap / weight, r ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS weight_before FROM w),
g AS (SELECT *, cap * (all_weight - weight_before) <= (total - cap_before) * weight AS capped FROM f),
t AS (SELECT source, source_size, weight, CASE WHEN capped THEN cap::DOUBLE ELSE
  (((total - sum(CASE WHEN capped THEN cap ELSE 0 END) OVER ()) * weight)::DOUBLE / (sum(CASE WHEN capped THEN 0 ELSE weight END) OVER ())::DOUBLE) END AS target FROM g),
m AS (SELECT *, CASE weight WHEN 1 THEN -0.5::DOUBLE WHEN 2 THEN 0::DOUBLE ELSE 0.5::DOUBLE END AS a FROM t),
e AS (SELECT sum(target * (1 - a)) AS d1, sum(target * a) AS d2 FROM m),
x AS (SELECT doc_id, size, h, source_size, target, a, round(target)::BIGINT AS goal,
  coalesce(sum(size) OVER (PARTITION BY d.source ORDER BY h, size, doc_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS before
  FROM d JOIN m ON d.source IS NOT DISTINCT FROM m.source),
y AS (SELECT *, CASE WHEN source_size > 0 THEN goal // source_size ELSE 0 END AS q FROM x),
z AS (SELECT *, greatest(0, least(size, goal - q * source_size - before)) AS part FROM y),
u AS (SELECT *, least(1.0::DOUBLE, (before + (CASE WHEN q > 0 THEN size ELSE part END) / 2) / target) AS u FROM z),
p AS (SELECT *, CASE WHEN a = 0 THEN u ELSE (sqrt((1 - a) * (1 - a) + 4 * a * u) - (1 - a)) / (2 * CASE WHEN a = 0 THEN 1 ELSE a END) END AS time FROM u)
SELECT doc_id, size, source_size, target, q * size + part AS taken,
  CASE WHEN q * size + part > 0 THEN floor(d1 * time + d2 * time * time)::BIGINT END AS position FROM p, e
"""
