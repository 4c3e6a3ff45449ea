"""Top-k search against DuckDB and brute force on tables with repeated ids, ties, odd vectors and clashing names."""

import math
import random

import duckdb
import pytest
from pyspark.sql import functions as F

from earlyfold.llm import topk_search

SCHEMA = "vec_id long, embedding array<float>, id string, score long, rank int"


def table(spark, rows):
    return spark.createDataFrame([(i, v, "x", 0, 0) for i, v in rows], SCHEMA)


def odd_rows():
    r = random.Random(5)
    rows = [(i, [r.choice([-1.0, -0.5, 0.25, 0.9, 0.0]) for _ in range(4)]) for i in range(150)]
    rows += [(7, [0.9] * 4), (7, [0.9] * 4), (8, [0.1] * 4), (50, [0.3, -0.2, 0.1, 0.9]), (100, rows[100][1]), (100, [1.0] * 4)]
    rows += [(200 + i, [0.5, 0.5, 0.5, 0.5]) for i in range(30)]  # a hot vector
    return rows


def test_repeated_ids_and_ties_equal_the_sql(spark, tmp_path):
    df = table(spark, odd_rows())
    path = f"{tmp_path}/embeddings.parquet"
    df.select("vec_id", "embedding").coalesce(1).write.parquet(path)
    c = duckdb.connect()
    c.execute(f"CREATE VIEW embeddings AS SELECT * FROM '{path}/*.parquet'")
    want = sorted(c.sql(f"SELECT query_id, rank, vec_id, score FROM ({topk_search.OP2_SQL})").fetchall())
    assert sorted(map(tuple, topk_search.op2_vector_topk(df).collect())) == want


def test_a_better_row_of_a_repeated_id_is_kept(spark):
    got = topk_search.op2_vector_topk(table(spark, [(50, [1.0, 0.0]), (1, [0.5, 0.5]), (1, [0.9, 0.1]), (2, [0.2, 0.2])])).collect()
    assert [(r["vec_id"], r["score"]) for r in sorted(got, key=lambda r: r["rank"])] == [(1, 58880), (1, 32768), (2, 13056)]


def test_vectors_that_cannot_be_scored_take_no_part(spark):
    rows = [(0, [1.0, 1.0]), (1, None), (2, [None, 1.0]), (3, [math.nan, 1.0]), (4, [math.inf, 1.0]), (5, [0.5]), (None, [1.0, 1.0]), (50, [])]
    got = topk_search.op2_vector_topk(table(spark, rows)).collect()
    assert sorted(map(tuple, got)) == [(0, 1, 5, 32768), (0, 2, 50, 0), (50, 1, 0, 0), (50, 2, 5, 0)]
    assert topk_search.op2_vector_topk(table(spark, rows).where("false")).isEmpty()


@pytest.mark.parametrize("fetch", [1, 32])
def test_only_candidates_whose_bound_can_win_are_read(spark, fetch):
    r = random.Random(2)
    rows = [(i, [r.gauss(0, 0.4) for _ in range(8)]) for i in range(3000)]
    read = []
    got = topk_search.top_k(table(spark, rows), F.col("id") % 300 == 0, fetch=fetch, chunk=512, read=read).collect()
    whole = {i: [math.floor(256 * float(x)) for x in v] for i, v in ((a, [__import__("numpy").float32(x) for x in b]) for a, b in rows)}
    for q in range(0, 3000, 300):
        want = sorted(((-sum(a * b for a, b in zip(whole[q], v, strict=True)), i) for i, v in whole.items() if i != q))[:5]
        assert [(-x["score"], x["vec_id"]) for x in sorted((g for g in got if g["query_id"] == q), key=lambda g: g["rank"])] == want
    assert 50 <= sum(read) < 0.2 * 10 * 3000
