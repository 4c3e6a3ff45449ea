"""Exact top-k search by inner product with a vector-approximation file.

Vectors are integers (every component times 256, rounded down).  The approximation keeps one byte per dimension: the
number of a cell between that dimension's smallest and largest value.  The interval of its cell bounds every component,
so q+ . top + q- . bottom (q's positive and negative parts, the cell's ends) bounds a score from above and the other
way round from below; for a block of queries both are matrix products over cell ends.

1. scan: queries, in blocks, meet the approximations, in chunks.  Within a chunk the kth largest lower bound is a
   floor for the kth best score; a candidate whose upper bound is under it is out.
2. the floors of all chunks give each query its global floor; candidates under it are dropped, the others get their
   turn from the best bound down, by counts of classes of bounds.
3. exact vectors are read in that order, in rounds of ``FETCH``, then thrice as many, and so on: each round joins only
   the candidates whose turn it is to the exact table, products of whole batches give their scores, and a candidate
   whose bound is under its query's kth score is never read.

Queries against all rows are a stated set in blocks of ``QUERY_BLOCK``; nothing is broadcast.  Ties go to the smaller
id.  Equal vectors are searched as one candidate that holds its k + 1 smallest rows, which is all that a list of k can
show; they are gathered in two levels, so a vector with very many copies never meets in one task.

Edge cases: vectors that are null, or hold null or non-finite components, take no part; nor do rows with a null id;
shorter vectors count as padded with zeros, and an empty one scores 0; rows that share an id are rows of their own (a
query excludes every row of its id; rows that share a query's id are one query, whose list holds the best scores of any of
its vectors); other columns, whatever their
names, are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import discard, staged

CELLS = 64
QUERY_BLOCK, CHUNK = 1024, 8192
K = 5
#: Exact vectors that a query reads in the first round; each later round goes thrice as far.
FETCH = 32
#: Slices of a query's rows that are ranked before they meet.
SLICES = 16


def integer_vectors(vectors: DataFrame, key: str = "vec_id", vector: str = "embedding") -> DataFrame:
    """key and v (array of long), without vectors that can't be scored."""
    fine = F.col(vector).isNotNull() & F.forall(vector, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x.cast("double")) != float("inf")))
    v = F.transform(vector, lambda x: F.floor(256 * x.cast("double")).cast("long"))
    return vectors.where(fine & F.col(key).isNotNull()).select(F.col(key).alias("id"), v.alias("v"))


def distinct_vectors(rows: DataFrame, k: int, salts: int = 64) -> DataFrame:
    """One row per distinct vector: a number (id), the vector, and ids: its rows in id order, as many as a list of k can
    show for any query, which leaves out every row of one id.

    Each distinct id is counted first, so a vector with very many copies leaves a task as at most k + 1 ids with how
    often each occurs (at most k times)."""
    each = rows.groupBy("v", "id").agg(F.least(F.count("*"), F.lit(k)).cast("int").alias("n"))
    ranked = each.withColumn("salt", F.pmod(F.xxhash64("id"), F.lit(salts)))
    for by in (["v", "salt"], ["v"]):
        ranked = ranked.withColumn("r", F.row_number().over(W.partitionBy(*by).orderBy("id"))).where(F.col("r") <= k + 1).drop("r")
    gathered = ranked.groupBy("v").agg(F.array_sort(F.collect_list(F.struct("id", "n"))).alias("found"))
    ids = F.flatten(F.transform("found", lambda x: F.array_repeat(x["id"], x["n"])))
    return gathered.select(F.get("found", 0)["id"].alias("id"), "v", ids.alias("ids"))


def cell_edges(rows: DataFrame, cells: int = CELLS) -> np.ndarray:
    """Ends of the cells, (dimensions, cells + 1), from each dimension's extremes over all rows: fixed-size statistics."""
    ends = rows.select(F.posexplode("v").alias("d", "x")).groupBy("d").agg(F.min("x").alias("low"), F.max("x").alias("high")).orderBy("d").collect()
    low, high = (np.array([min(0, r["low"]) for r in ends], np.int64), np.array([max(0, r["high"]) for r in ends], np.int64))
    step = -(-(high - low + 1) // cells)
    return low[:, None] + step[:, None] * np.arange(cells + 1)


def matrix(lists: pa.Array, width: int) -> np.ndarray:
    lists = lists.combine_chunks() if isinstance(lists, pa.ChunkedArray) else lists
    n = np.diff(np.asarray(lists.offsets))
    out = np.zeros((len(lists), width), np.int64)
    out[np.arange(width)[None, :] < n[:, None]] = np.asarray(lists.flatten())
    return out


def approximate(edges: np.ndarray):
    """(at, id, single, cells): one byte per dimension; single: all rows of the vector share one id."""
    low, step = edges[:, 0], np.maximum(edges[:, 1] - edges[:, 0], 1)

    def run(batches):
        for batch in batches:
            cells = ((matrix(batch.column("v"), len(low)) - low) // step).astype(np.uint8)
            ids = batch.column("ids")
            first, last = np.asarray(ids.offsets)[:-1] - ids.offsets[0].as_py(), np.asarray(ids.offsets)[1:] - ids.offsets[0].as_py()
            flat = np.asarray(ids.flatten())
            single = pa.array(flat[first] == flat[last - 1])
            yield pa.RecordBatch.from_arrays([batch.column("at"), batch.column("id"), single, pa.array([x.tobytes() for x in cells], pa.binary())], ["at", "id", "single", "cells"])

    return run


def bounds_scan(edges: np.ndarray, k: int):
    """For one block of queries and one chunk of approximations: candidates with bounds that may be among the k best."""
    low, step = edges[:, 0].astype(np.float64), np.maximum(edges[:, 1] - edges[:, 0], 1).astype(np.float64)

    def run(key, queries, chunk):
        out = {"query": [], "at": [], "upper": [], "floor": []}
        if queries.num_rows and chunk.num_rows:
            ids, q_ids, at, numbers = (np.asarray(t[c]) for t, c in ((chunk, "id"), (queries, "query_id"), (chunk, "at"), (queries, "query")))
            single = np.asarray(chunk["single"].combine_chunks().to_numpy(zero_copy_only=False))
            cells = np.frombuffer(b"".join(chunk["cells"].to_pylist()), np.uint8).reshape(len(ids), -1).astype(np.float64)
            bottom = cells * step + low
            top = bottom + (step - 1)
            q = matrix(queries["v"], len(low)).astype(np.float64)
            for i in range(0, len(q), 128):
                plus, minus = np.maximum(q[i : i + 128], 0), np.minimum(q[i : i + 128], 0)
                upper, lower = plus @ top.T + minus @ bottom.T, plus @ bottom.T + minus @ top.T
                own = (q_ids[i : i + 128, None] == ids[None, :]) & single[None, :]
                upper[own] = lower[own] = -np.inf
                if lower.shape[1] > k:
                    floor = np.partition(lower, -k, axis=1)[:, -k]
                else:
                    floor = np.full(len(plus), -np.inf)
                r, c = np.nonzero((upper >= floor[:, None]) & ~own)
                out["query"].append(numbers[i + r])
                out["at"].append(at[c])
                out["upper"].append(upper[r, c])
                out["floor"].append(floor[r])
        kinds = {"query": np.int64, "at": np.int64, "upper": np.float64, "floor": np.float64}
        return pa.table({n: np.concatenate([np.zeros(0, kinds[n]), *x]).astype(kinds[n]) for n, x in out.items()})

    return run


def in_bound_order(left: DataFrame) -> DataFrame:
    """Adds place: how many of the query's candidates have the same upper bound or a better one, counted in classes of
    bounds.  Each class is a count, so no task holds all candidates of a query."""
    exponent = F.floor(F.col("upper") / F.col("step")).cast("long")
    classed = left.withColumn("class", exponent)
    counts = classed.groupBy("query", "class").agg(F.count("*").alias("n"))
    upto = F.sum("n").over(W.partitionBy("query").orderBy(F.desc("class")).rowsBetween(W.unboundedPreceding, 0))
    ends = counts.select("query", "class", upto.alias("place"), (F.sum("n").over(W.partitionBy("query").orderBy(F.desc("class")).rowsBetween(W.unboundedPreceding, -1))).alias("before"))
    return classed.join(ends, ["query", "class"])


def score_batches(batches):
    """Exact scores of pairs of vectors; the shorter one is padded with zeros."""
    for batch in batches:
        n_q, n_v = (np.diff(np.asarray(batch.column(c).offsets)) for c in ("q", "v"))
        width = int(max(n_q.max(initial=0), n_v.max(initial=0)))
        score = np.einsum("ij,ij->i", matrix(batch.column("q"), width), matrix(batch.column("v"), width))
        yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in ("query", "query_id", "ids")), pa.array(score)], ["query", "query_id", "ids", "score"])


def best_rows(scored: DataFrame, k: int) -> DataFrame:
    rows = scored.select("query", "query_id", F.explode("ids").alias("vec_id"), "score").where("vec_id <> query_id")
    return ranked(rows, k)


def ranked(rows: DataFrame, k: int) -> DataFrame:
    """The k best of each query, in two levels: slices of a query's rows, then what they leave."""
    rows = rows.withColumn("slice", F.pmod(F.xxhash64("vec_id"), F.lit(SLICES)))
    order = [F.desc("score"), "vec_id"]
    for by in (["query", "slice"], ["query"]):
        rows = rows.withColumn("rank", F.row_number().over(W.partitionBy(*by).orderBy(*order))).where(F.col("rank") <= k)
    return rows.select("query", "query_id", "rank", "vec_id", "score")


def top_k(vectors: DataFrame, is_query: Column, k: int = K, cells: int = CELLS, query_block: int = QUERY_BLOCK, chunk: int = CHUNK, fetch: int = FETCH, read: list | None = None) -> DataFrame:
    """query_id, rank, vec_id, score of the k best other rows for every row for which ``is_query`` (over ``id``) holds.
    ``read``, if given, receives the number of exact vectors that each round reads."""
    every = staged(integer_vectors(vectors), "vectors")
    exact = staged(distinct_vectors(every, k).withColumn("at", F.monotonically_increasing_id()), "distinct-vectors")
    edges = cell_edges(exact, cells)
    queries = staged(every.where(is_query).select(F.col("id").alias("query_id"), F.col("v").alias("q")).distinct().withColumn("query", F.monotonically_increasing_id()), "queries")
    n = exact.count()
    chunks, blocks = -(-n // chunk), -(-queries.count() // query_block)
    if not chunks or not blocks or not len(edges):
        return every.where(is_query & F.lit(False)).select(F.col("id").alias("query_id"), F.lit(1).alias("rank"), F.col("id").alias("vec_id"), F.lit(0).cast("long").alias("score"))
    approx = exact.mapInArrow(approximate(edges), "at long, id long, single boolean, cells binary").withColumn("chunk", F.pmod(F.xxhash64("at"), F.lit(chunks)))
    approx = approx.withColumn("block", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1)).cast("array<long>")))
    asked = queries.select("query", "query_id", F.col("q").alias("v"), F.pmod(F.xxhash64("query"), F.lit(blocks)).alias("block"))
    spread = asked.withColumn("chunk", F.explode(F.sequence(F.lit(0), F.lit(chunks - 1)).cast("array<long>")))
    scan = spread.groupBy("block", "chunk").cogroup(approx.groupBy("block", "chunk")).applyInArrow(bounds_scan(edges, k), "query long, at long, upper double, floor double")
    scan = staged(scan, "candidates")
    floor = scan.groupBy("query").agg(F.max("floor").alias("least"), F.max("upper").alias("most"))
    # Bounds between the floor and the best are told apart in 4,096 classes a query.
    step = F.greatest(F.lit(1.0), (F.col("most") - F.greatest("least", -F.abs("most") - 1e15)) / 4096)
    left = staged(in_bound_order(scan.join(floor, "query").where("upper >= least").withColumn("step", step).select("query", "at", "upper", "step")).select("query", "at", "upper", F.coalesce("before", F.lit(0)).alias("before")), "order")
    discard(scan)
    best, done_to, until = None, 0, fetch
    while True:
        # A class is read whole once its first candidate's turn has come; a query is done once its kth score beats every bound left.
        turn = left.where((F.col("before") >= done_to) & (F.col("before") < until))
        if best is not None:
            kth = best.where(F.col("rank") == k).select("query", F.col("score").alias("kth"))
            turn = turn.join(kth, "query", "left").where(F.col("kth").isNull() | (F.col("upper") >= F.col("kth"))).drop("kth")
        pairs = staged(turn.select("query", "at"), "turn")
        wanted = pairs.join(exact.select("at", "v", "ids"), "at").join(queries, "query").select("query", "query_id", "ids", "q", "v")
        now = best_rows(wanted.mapInArrow(score_batches, "query long, query_id long, ids array<long>, score long"), k)
        newer = staged(now if best is None else ranked(best.drop("rank").union(now.drop("rank")), k), "best")
        if read is not None:
            read.append(pairs.count())
        discard(pairs)
        if best is not None:
            discard(best)
        best, done_to, until = newer, until, 3 * until
        kth = best.where(F.col("rank") == k).select("query", F.col("score").alias("kth"))
        open_still = left.where(F.col("before") >= done_to).join(kth, "query", "left").where(F.col("kth").isNull() | (F.col("upper") >= F.col("kth")))
        if open_still.isEmpty():
            break
    discard(left)
    # Rows that share a query's id are one query: the lists of its vectors, each as often as it occurs, become one.
    times = every.where(is_query).groupBy(F.col("id").alias("query_id"), F.col("v").alias("q")).agg(F.count("*").alias("times")).join(queries, ["query_id", "q"]).select("query", "times")
    rows = best.join(times.where("times > 1"), "query", "left")
    rows = rows.withColumn("copy", F.explode(F.sequence(F.lit(1).cast("long"), F.least(F.lit(k).cast("long"), F.coalesce("times", F.lit(1).cast("long")))))).withColumn("slice", F.pmod(F.xxhash64("query"), F.lit(SLICES)))
    for by in (["query_id", "slice"], ["query_id"]):
        rows = rows.withColumn("rank", F.row_number().over(W.partitionBy(*by).orderBy(F.desc("score"), "vec_id"))).where(F.col("rank") <= k)
    return rows.select("query_id", "rank", "vec_id", "score")


def op2_vector_topk(embeddings: DataFrame) -> DataFrame:
    return top_k(embeddings, F.col("id") % 50 == 0)


OP2_SQL = """
WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: floor(256 * x::DOUBLE)::BIGINT) AS v FROM embeddings
  WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
s AS (SELECT q.vec_id AS query_id, c.vec_id, list_dot_product(q.v::DOUBLE[], c.v::DOUBLE[])::BIGINT AS score FROM v q JOIN v c ON q.vec_id % 50 = 0 AND c.vec_id <> q.vec_id),
r AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS rank FROM s)
SELECT query_id, rank::INT AS rank, vec_id, score FROM r WHERE rank <= 5
"""
