"""Queries that read their table in Spark's tasks, not on the driver, and not at all."""

import pytest

from earlyfold import queries
from earlyfold.functions import kernels as K
from earlyfold.plans import cost


def rows_read(spark) -> int:
    """Rows that the session's tasks have read from files so far."""
    sc = spark.sparkContext
    sc._jsc.sc().listenerBus().waitUntilEmpty()
    stages = sc._jsc.sc().statusStore().stageList(None, False, False, sc._gateway.new_array(sc._jvm.double, 0), None)
    return sum(stages.apply(i).inputRecords() for i in range(stages.size()))


@pytest.mark.parametrize("program", ("two_pass", "rounds", "unfused", "chain", "hybrid", "native", "separate"))
def test_a_table_without_rows_is_found_out_by_reading(spark, sf, program):
    events = spark.read.parquet(f"{sf}/events.parquet")
    n, before = events.count(), rows_read(spark)
    assert [tuple(r) for r in queries.QUERIES[f"empty_table_{program}"](spark, sf).collect()] == [(0, None)]
    assert rows_read(spark) - before >= n
    odd = events.selectExpr("CASE WHEN event_id % 2 = 0 THEN '' WHEN event_id % 3 = 0 THEN NULL ELSE event_type END AS event_type")
    assert odd.where(queries.NO_ROW).isEmpty()


@pytest.mark.parametrize("name", ("io_model", "level_table", "rewrite_measures", "toy_collapse"))
def test_a_measure_reads_its_table(spark, sf, name):
    n, before = spark.read.parquet(f"{sf}/events.parquet").count(), rows_read(spark)
    queries.QUERIES[name](spark, sf).collect()
    assert rows_read(spark) - before >= n


def test_transfers_of_the_published_scenario_and_of_odd_runs(spark):
    got = {(r["n"], r["program"]): tuple(r)[3:] for r in queries.QUERIES["io_model"](spark, "/root/testdata/sf0.01").collect()}
    want = {(n, "rounds"): (2 * n - 1, 2 * n - 2, n - 1) for n in (100, 10, 2, 1)} | {(n, "chain"): (n, n, 0) for n in (100, 10, 2, 1)}
    assert got == want
    for n in (100, 10, 2, 1):
        for t in (cost.io_rounds(n), cost.io_chain(n)):
            assert got[n, t.program] == (t.reads_published, t.reads_counted, t.writes)
    odd = spark.createDataFrame([(-1,), (None,), (0,), (99,), (250,), (250,)], "at long")
    assert [tuple(r) for r in cost.run_counts(odd, "at", [100]).collect()] == [(100, 4)]
    assert cost.io_model(cost.run_counts(odd.where("false"), "at", [100])).isEmpty()


def test_levels_of_the_published_scenario(spark):
    got = sorted(tuple(r) for r in queries.QUERIES["level_table"](spark, "/root/testdata/sf0.01").collect())
    assert got == [(0, 100), (1, 50), (2, 25), (3, 13), (4, 7), (5, 4), (6, 2), (7, 1)]


def test_collapse_of_the_literal_run_and_of_runs_of_events(spark, sf):
    literal = spark.range(1).select(queries.show(K.collapse_run(queries.pairs((1, 1), (1, 2), (2, 9)), K.add, queries.KIND)))
    assert literal.first()[0] == "1:3 2:9"
    want = {}
    for e in spark.read.parquet(f"{sf}/events.parquet").select("event_id", "user_id").collect():
        run = want.setdefault(e["event_id"] // 100, {})
        run[e["user_id"] % 10] = run.get(e["user_id"] % 10, 0) + e["event_id"] % 13
    got = dict(map(tuple, queries.QUERIES["toy_collapse"](spark, sf).collect()))
    assert got == {r: " ".join(f"{a}:{b}" for a, b in sorted(run.items())) for r, run in want.items()}


def test_tuples_of_scans_before_and_after_the_derivation(spark, sf):
    n, before = spark.read.parquet(f"{sf}/events.parquet").count(), rows_read(spark)
    got = {r["aggregate"]: r.asDict() for r in queries.QUERIES["rewrite_measures"](spark, sf).collect()}
    assert (got["avg"]["tuples_before"], got["avg"]["tuples_after"], got["avg"]["differences"]) == (2 * n, n, 0)
    assert (got["sum"]["tuples_before"], got["sum"]["tuples_after"], got["sum"]["differences"]) == (n, n, 0)
    assert rows_read(spark) - before >= 2 * n
    none = spark.read.parquet(f"{sf}/events.parquet").where("false")
    assert cost.tuples_scanned(none, ["event_type"], [(), ()], "tuples").first()["tuples"] == 0
