"""Programs agree with each other, with brute force and with the published scenario's figures."""

import pytest
from pyspark.sql import functions as F

from earlyfold.api import group_query
from earlyfold.functions import combiners as C
from earlyfold.operators import physical
from earlyfold.operators import relational as R
from earlyfold.operators.runs import split_into_runs
from earlyfold.plans import cost, verify

SF01 = "/root/testdata/sf0.01"


@pytest.fixture(scope="module")
def scenario(spark):
    e = spark.read.parquet(f"{SF01}/events.parquet").withColumn("g", F.col("user_id") % 10)
    return split_into_runs(e, run_rows=100, order_col="event_id")


KEYS = ["event_type", "g"]


@pytest.mark.parametrize("program", ["two_pass", "rounds", "chain", "hybrid", "separate", "auto"])
def test_programs_agree(scenario, program):
    q = group_query(scenario, KEYS, C.sum_of("value", "total"), C.avg_of("value", "mean"), C.count_rows(), C.max_of("value", "most")).with_runs(run_rows=100, order_col="event_id")
    assert verify.same_rows(q.run(program), q.run("native"))


def test_scenario_figures(spark, scenario):
    found = {r["level"]: (r["runs"], r["survivors"]) for r in cost.survivors_rounds(scenario, KEYS, 100).collect()}
    assert found == {0: (100, 4360), 1: (50, 2461), 2: (25, 1250), 3: (13, 650), 4: (7, 350), 5: (4, 200), 6: (2, 100), 7: (1, 50)}
    trace = [r["accumulator"] for r in cost.accumulator_trace(scenario, KEYS).orderBy("run_id").collect()]
    assert trace[:3] == [46, 49, 50] and set(trace[3:]) == {50}
    moved = {r["program"]: r["moved"] for r in cost.tuples_moved(scenario, KEYS, 100).collect()}
    assert moved == {"rounds": 9221, "rounds_plain": 68800, "chain": 9259, "chain_plain": 504900}
    assert cost.buffer_ok(scenario, KEYS, 100).where("NOT fits").isEmpty()
    assert (cost.io_rounds(100).reads_published, cost.io_rounds(100).reads_counted, cost.io_rounds(100).writes) == (199, 198, 99)
    assert (cost.io_chain(100).reads_counted, cost.io_chain(100).writes) == (100, 0)


def test_choice_follows_the_buffer():
    assert cost.choose(10_000, 50, 100) == "chain"
    assert cost.choose(10_000, 2_000, 100) == "rounds"
    assert cost.choose(10_000, 10_000, 100) == "two_pass"


def test_rounds_shuffle_twice_whatever_the_number_of_runs(scenario):
    q = group_query(scenario, KEYS, C.sum_of("value", "total"))
    plan = q.run("rounds", n_runs=100)._jdf.queryExecution().sparkPlan().toString()
    q.df.sparkSession.conf.set("spark.sql.adaptive.enabled", "false")
    try:
        executed = physical.rounds(scenario, KEYS, (C.sum_of("value", "total"),), 100)._jdf.queryExecution().executedPlan().toString()
    finally:
        q.df.sparkSession.conf.unset("spark.sql.adaptive.enabled")
    assert plan and executed.count("Exchange hashpartitioning") == 2


def test_scan_reads_only_what_it_needs(spark):
    df = spark.read.parquet(f"{SF01}/lineitem.parquet").where("l_quantity < 5")
    plan = group_query(df, ["l_returnflag"], C.sum_of("l_quantity", "q")).run()._jdf.queryExecution().executedPlan().toString()
    assert "ReadSchema: struct<l_quantity:double,l_returnflag:string>" in plan and "LessThan(l_quantity,5.0)" in plan


def test_two_pass_sorts_every_row(scenario):
    plan = physical.two_pass(scenario, KEYS, (C.sum_of("value", "t"),))._jdf.queryExecution().sparkPlan().toString()
    assert "Window" in plan and "partial_sum" not in plan


def test_empty_and_null_inputs(spark):
    df = spark.createDataFrame([(None, 1.5, 0), (None, None, 1), ("a", None, 0)], "k string, v double, run_id long")
    cs = (C.sum_of("v", "s"), C.avg_of("v", "m"), C.count_of("v", "c"), C.count_rows())
    want = {(None, 1.5, 1.5, 1, 2), ("a", None, None, 0, 1)}
    for out in (physical.native(df, ["k"], cs), physical.rounds(df, ["k"], cs, 2), physical.chain(df, ["k"], cs), physical.two_pass(df, ["k"], cs), physical.hybrid(df, ["k"], cs)):
        assert {tuple(r) for r in out.collect()} == want
    none = df.where("false")
    split = none.withColumn("run_id", F.lit(0).cast("long"))
    for out in (physical.native(none, [], cs), physical.two_pass(none, [], cs), physical.hybrid(none, [], cs), physical.rounds(split, [], cs, 2), physical.unfused(split, [], cs, 2), physical.chain(split, [], cs), physical.separate_scans(none, [], cs)):
        assert [tuple(r) for r in out.collect()] == [(None, None, 0, 0)]
    for p in (physical.native, physical.chain, physical.two_pass, physical.hybrid):
        assert p(none, ["k"], cs).isEmpty()


def test_tuple_ties_go_to_the_least_payload(spark):
    df = spark.createDataFrame([("a", 2.0, 9), ("a", 2.0, 3), ("a", 1.0, 1)], "k string, x double, p int")
    assert physical.native(df, ["k"], (C.max_tuple("x", "p"),)).collect()[0].asDict() == {"k": "a", "x": 2.0, "p": 3}
    assert physical.native(df, ["k"], (C.min_tuple("x", "p"),)).collect()[0].asDict() == {"k": "a", "x": 1.0, "p": 1}


def test_ordered_result_is_sorted_and_unique(scenario):
    out = group_query(scenario, KEYS, C.count_rows()).run("rounds", ordered=True, n_runs=100)
    assert verify.repeated_keys(out, KEYS).isEmpty()
    rows = [(r[0], r[1]) for r in out.collect()]
    assert rows == sorted(rows)


def test_unlawful_combiner_is_refused_by_merging_programs(scenario):
    c = C.user_combiner("u", C.sum_of("value", "u").states, C.sum_of("value", "u").finish)
    q = group_query(scenario, KEYS, c)
    with pytest.raises(ValueError):
        q.run("rounds")
    assert q.chosen() == "two_pass"


def test_collapse_by_flags_opens_a_new_group_when_a_key_returns(spark):
    df = spark.createDataFrame([(1, 1, "x"), (1, 2, "x"), (1, 3, "y"), (1, 4, "x")], "u int, t int, k string")
    out = R.collapse_by_flags(df, ["u"], ["t"], F.col("k") == F.lag("k").over(R.W.partitionBy("u").orderBy("t")), [F.min("k").alias("k"), F.count("*").alias("n")])
    assert [(r["k"], r["n"]) for r in out.orderBy("grp").collect()] == [("x", 2), ("y", 1), ("x", 1)]


def test_bucketed_runs_need_no_shuffle(spark):
    from earlyfold.sources import tables

    tables.save_bucketed(spark.read.parquet(f"{SF01}/lineitem.parquet").select("l_suppkey", "l_quantity"), "stored_runs", 4, ["l_suppkey"])
    plan = group_query(spark.table("stored_runs"), ["l_suppkey"], C.sum_of("l_quantity", "q")).run()._jdf.queryExecution().executedPlan().toString()
    spark.sql("DROP TABLE stored_runs")
    assert "Exchange" not in plan


def test_distinct_queries_run_the_program_of_their_name(spark, sf, monkeypatch):
    from earlyfold import queries
    from earlyfold.api import GroupQuery

    asked, run = [], GroupQuery.run
    monkeypatch.setattr(GroupQuery, "run", lambda self, program="native", **o: asked.append(program) or run(self, program, **o))
    want = sorted(map(tuple, spark.read.parquet(f"{sf}/lineitem.parquet").select("l_orderkey", "l_linenumber").distinct().collect()))
    for program in ("two_pass", "chain"):
        assert sorted(map(tuple, queries.QUERIES[f"distinct_line_keys_{program}"](spark, sf).collect())) == want
    assert asked == ["two_pass", "chain"]


def test_odd_run_ids_are_one_group_in_every_program(spark):
    df = split_into_runs(spark.createDataFrame([("a", -5, 1.0), ("a", 5, 6.0), ("a", 205, 3.0), ("a", None, 5.0)], "k string, at int, v double"), run_rows=100, order_col="at")
    cs = (C.sum_of("v", "s"),)
    for out in (physical.rounds(df, ["k"], cs, 3), physical.rounds(df, ["k"], cs, 2, layout="exchange"), physical.unfused(df, ["k"], cs, 3), physical.chain(df, ["k"], cs), physical.native(df, ["k"], cs)):
        assert [tuple(r) for r in out.collect()] == [("a", 15.0)]


def test_null_values_take_no_part_in_tuples_and_small_fractions_are_summed(spark):
    df = spark.createDataFrame([("a", None, 1), ("a", 2.0, 2), ("a", 1.0, 3), ("b", None, 4)], "k string, x double, p int")
    for f, want in ((C.max_tuple, 2.0), (C.min_tuple, 1.0)):
        assert {tuple(r) for r in physical.native(df, ["k"], (f("x", "p"),)).collect()} == {("a", want, 2 if want == 2.0 else 3), ("b", None, None)}
    small = spark.range(1000).select(F.lit("a").alias("k"), F.lit(0.001).alias("x"), F.lit(0).cast("long").alias("run_id"))
    for out in (physical.native(small, ["k"], (C.sum_of("x", "s"), C.avg_of("x", "m"))), physical.rounds(small, ["k"], (C.sum_of("x", "s"), C.avg_of("x", "m")), 2)):
        assert [tuple(r) for r in out.collect()] == [("a", 1.0, 0.001)]


def test_one_pass_merge_equals_the_two_loops(spark):
    import random

    from earlyfold.functions import kernels as K
    from earlyfold.queries import KIND, pairs

    r = random.Random(4)
    for _ in range(6):
        left, right = ([(k, r.randrange(9)) for k in sorted(r.sample(range(6), r.randrange(5)))] for _ in range(2))
        row = spark.range(1).select(K.merge_collapse(pairs(*left), pairs(*right), K.add, KIND).alias("one"), K.merge_then_collapse(pairs(*left), pairs(*right), K.add, KIND).alias("two")).first()
        assert row["one"] == row["two"]
    row = spark.range(1).select(K.merge_collapse(pairs((1, 5)), pairs((1, 3)), K.add, KIND).alias("loop"), K.merge_collapse(pairs((1, 5)), pairs((1, 3)), K.add, KIND, keep_left=True).alias("recursive"), K.pair_fold(lambda a, b: a + b, F.array().cast("array<int>"), 0).alias("none")).first()
    assert [tuple(x) for x in row["loop"]] == [(1, 8)] and [tuple(x) for x in row["recursive"]] == [(1, 8), (1, 5)] and row["none"] is None


LAWFUL = [
    C.sum_of("x", "a"), C.count_rows("b"), C.count_of("x", "c"), C.max_of("x", "d"), C.min_of("x", "e"), C.max_tuple("x", "p"), C.min_tuple("x", "p"), C.one_per_key("p", "x"), C.avg_of("x", "f"),
    C.variance_of("x", "g", C.MONEY), C.covariance_of("x", "p", "h", C.MONEY), C.correlation_of("x", "p", "i", C.MONEY), C.bit_or_of("p", "j"), C.bit_xor_of("p", "k"), C.topk_of("x", 2, "l"), C.vector_sum("v", 2, "m"), C.map_sum("p", (1, 2), "p", "n"),
]


@pytest.mark.parametrize("combiner", LAWFUL, ids=lambda c: c.name)
def test_every_combiner_obeys_its_declared_laws(spark, combiner):
    rows = [(1.5, 1, [1.0, 2.0]), (None, 2, None), (-2.25, 3, [0.5, None]), (1.5, 2, [3.0, 1.0])]
    lifted = spark.createDataFrame(rows, "x double, p int, v array<double>").select(*(s.lift().alias(s.name) for s in combiner.states))
    side = lambda n: lifted.select(*(F.col(s.name).alias(f"{s.name}_{n}") for s in combiner.states))
    three = side("a").crossJoin(side("b")).crossJoin(side("c"))
    for s in combiner.states:
        a, b, c = (F.col(f"{s.name}_{n}") for n in "abc")
        wrong = three.where(~s.pair(s.pair(a, b), c).eqNullSafe(s.pair(a, s.pair(b, c))) | ~s.pair(a, b).eqNullSafe(s.pair(b, a)))
        assert wrong.isEmpty(), s.name
