"""Every method, program, baseline, measure and operator as a query over the given tables, each with its SQL."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .api import GroupQuery, group_query
from .functions import combiners as C
from .functions.combiners import MONEY
from .functions import kernels as K
from .operators import physical, udf
from .operators import relational as R
from .operators.runs import split_into_runs
from .plans import cost, rewrite, verify
from .plans.ir import Relation, materialisations, scan_count
from .sources import tables
from .streaming import collapse as stream

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLE_SQL: dict[str, str] = {}
load = tables.load


def query(name: str, sql: str | None = None):
    def add(fn: Query) -> Query:
        QUERIES[name] = fn
        if sql:
            ORACLE_SQL[name] = sql
        return fn

    return add


def money(x: str) -> str:
    return f"sum(cast({x} as decimal(18,2)))::double"


def mean(x: str) -> str:
    return f"sum(cast({x} as decimal(18,2)))::double / count({x})"


# --- grouped aggregation by every program ------------------------------------------------------------------------

KEYS = ["event_type", "user_group"]


def events(spark, d) -> DataFrame:
    e = load(spark, d, "events").withColumn("user_group", F.col("user_id") % 10)
    return split_into_runs(e, run_rows=100, order_col="event_id")


def scenario(spark, d, *combiners) -> GroupQuery:
    return group_query(events(spark, d), KEYS, *combiners).with_runs(run_rows=100, order_col="event_id")


SUM_SQL = f"SELECT event_type, user_id % 10 AS user_group, {money('value')} AS total FROM events GROUP BY ALL"
AVG_SQL = f"SELECT event_type, user_id % 10 AS user_group, {mean('value')} AS mean FROM events GROUP BY ALL"
PROGRAMS = {"two_pass": {}, "rounds": {}, "unfused": {}, "rounds_exchange": {"layout": "exchange"}, "rounds_wide": {"fan_in": 16}, "chain": {}, "hybrid": {}, "native": {}, "auto": {}}
for _p, _o in PROGRAMS.items():
    _kind = "rounds" if _p.startswith("rounds") else _p
    query(f"sum_by_group_{_p}", SUM_SQL)(lambda s, d, p=_kind, o=_o: scenario(s, d, C.sum_of("value", "total", kind=MONEY)).run(p, **o))
    query(f"avg_by_group_{_p}", AVG_SQL)(lambda s, d, p=_kind, o=_o: scenario(s, d, C.avg_of("value", "mean", kind=MONEY)).run(p, **o))
query("avg_by_group_separate", f"SELECT event_type, user_id % 10 AS user_group, {money('value')} AS total, count(*) AS n FROM events GROUP BY ALL")(
    lambda s, d: scenario(s, d, C.sum_of("value", "total", kind=MONEY), C.count_rows("n")).run("separate")
)
query("avg_balance_by_nation", f"SELECT c_nationkey, {mean('c_acctbal')} AS mean FROM customer GROUP BY ALL")(
    lambda s, d: group_query(load(s, d, "customer"), ["c_nationkey"], C.avg_of("c_acctbal", "mean", kind=MONEY)).run("native")
)

# Odd inputs, in every program: order values below zero and null, values of three decimals, no rows at all (a filter
# that no row passes, null types included, which only the tasks find out: a literal false would leave nothing to read).
NO_ROW = "length(event_type) < 0"
ODD_SQL = "SELECT event_type, sum(cast(v as decimal(38,3)))::double AS total, count(v) AS present, max(v) AS most FROM (SELECT event_type, CASE WHEN event_id % 7 <> 0 THEN value / 1000 END AS v FROM events) GROUP BY ALL"


def odd(s, d) -> GroupQuery:
    e = load(s, d, "events").withColumn("v", F.when(F.col("event_id") % 7 != 0, F.round(F.col("value") / 1000, 5))).withColumn("at", F.when(F.col("event_id") % 11 != 0, F.col("event_id") - 500))
    return group_query(e, ["event_type"], C.sum_of("v", "total"), C.count_of("v", "present"), C.max_of("v", "most")).with_runs(run_rows=100, order_col="at")


for _p in ("two_pass", "rounds", "unfused", "chain", "hybrid", "native", "separate"):
    query(f"odd_runs_{_p}", ODD_SQL.replace("decimal(38,3)", "decimal(38,5)").replace("value / 1000", "round(value / 1000, 5)"))(lambda s, d, p=_p: odd(s, d).run(p))
    query(f"empty_table_{_p}", "SELECT count(*) AS n, sum(value) AS total FROM events WHERE false")(
        lambda s, d, p=_p: group_query(load(s, d, "events").where(NO_ROW), [], C.count_rows(), C.sum_of("value", "total")).with_runs(run_rows=100, order_col="event_id").run(p, **({"n_runs": 4} if p in ("rounds", "unfused") else {}))
    )
for _r in (51, 64, 200):  # other run lengths of the scenario
    query(f"sum_by_group_rounds_run_{_r}", SUM_SQL)(lambda s, d, r=_r: group_query(events(s, d).drop("run_id"), KEYS, C.sum_of("value", "total", kind=MONEY)).with_runs(run_rows=r, order_col="event_id").run("rounds"))
for _p in ("rounds", "chain"):  # runs that share no key
    query(f"sum_by_orderkey_disjoint_{_p}", f"SELECT l_orderkey, {money('l_quantity')} AS quantity FROM lineitem GROUP BY ALL")(
        lambda s, d, p=_p: group_query(load(s, d, "lineitem").withColumn("at", F.col("l_orderkey") % 16), ["l_orderkey"], C.sum_of("l_quantity", "quantity", kind=MONEY)).with_runs(run_rows=1, order_col="at").run(p)
    )
query("tuple_null_values", "SELECT l_suppkey, l_extendedprice, l_orderkey, l_linenumber, l_partkey FROM (SELECT *, row_number() OVER (PARTITION BY l_suppkey ORDER BY l_extendedprice DESC, l_orderkey, l_linenumber, l_partkey) AS r FROM lineitem WHERE l_linenumber > 1) WHERE r = 1")(
    lambda s, d: group_query(load(s, d, "lineitem").withColumn("l_extendedprice", F.when(F.col("l_linenumber") > 1, F.col("l_extendedprice"))), ["l_suppkey"], C.max_tuple("l_extendedprice", "l_orderkey", "l_linenumber", "l_partkey")).having("l_extendedprice IS NOT NULL").run()
)
query("correlation_by_flag", "SELECT l_returnflag, round(corr(l_quantity, l_extendedprice), 6) AS r FROM lineitem GROUP BY ALL")(
    lambda s, d: group_query(load(s, d, "lineitem"), ["l_returnflag"], C.correlation_of("l_quantity", "l_extendedprice", "r", kind=MONEY)).run().select("l_returnflag", F.round("r", 6).alias("r"))
)
query("map_sum_rounds", "SELECT user_id, coalesce(count(*) FILTER (event_type = 'click'), 0) AS clicks, coalesce(count(*) FILTER (event_type = 'error'), 0) AS errors FROM events GROUP BY ALL")(
    lambda s, d: group_query(load(s, d, "events").withColumn("one", F.lit(1)), ["user_id"], C.map_sum("event_type", ("click", "error"), "one", "m")).with_runs(run_rows=1000, order_col="event_id").run("rounds").select("user_id", F.coalesce(F.col("m")["click"], F.lit(0)).alias("clicks"), F.coalesce(F.col("m")["error"], F.lit(0)).alias("errors"))
)
query("vector_sum_rounds", "SELECT label, round(sum(embedding[1]::double::decimal(38,12))::double, 4) AS first, round(sum(embedding[64]::double::decimal(38,12))::double, 4) AS last FROM embeddings GROUP BY ALL")(
    lambda s, d: group_query(load(s, d, "embeddings"), ["label"], C.vector_sum("embedding", 64, "v")).with_runs(run_rows=100, order_col="vec_id").run("rounds").select("label", F.round(F.get("v", F.lit(0)), 4).alias("first"), F.round(F.get("v", F.lit(63)), 4).alias("last"))
)

for _p in ("two_pass", "rounds", "unfused", "chain", "hybrid", "native"):
    query(f"sum_by_orderkey_{_p}", f"SELECT l_orderkey, {money('l_quantity')} AS quantity FROM lineitem GROUP BY ALL")(
        lambda s, d, p=_p: group_query(load(s, d, "lineitem").withColumn("line", F.col("l_linenumber") - 1), ["l_orderkey"], C.sum_of("l_quantity", "quantity", kind=MONEY)).with_runs(run_rows=1, order_col="line").run(p)
    )
    query(f"count_by_flags_{_p}", "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY ALL")(
        lambda s, d, p=_p: group_query(load(s, d, "lineitem"), ["l_returnflag", "l_linestatus"], C.count_rows()).with_runs(n_runs=16, order_col="l_orderkey", by="hash").run(p)
    )
    query(f"distinct_line_keys_{_p}", "SELECT DISTINCT l_orderkey, l_linenumber FROM lineitem")(
        lambda s, d, p=_p: group_query(load(s, d, "lineitem"), ["l_orderkey", "l_linenumber"], C.distinct_rows()).with_runs(n_runs=8, order_col="l_orderkey", by="hash").run(p)
    )

TUPLE_SQL = "SELECT l_suppkey, l_extendedprice, l_orderkey, l_linenumber, l_partkey FROM (SELECT *, row_number() OVER (PARTITION BY l_suppkey ORDER BY l_extendedprice {o}, l_orderkey, l_linenumber, l_partkey) AS r FROM lineitem) WHERE r = 1"
for _n, _f, _o in (("max", C.max_tuple, "DESC"), ("min", C.min_tuple, "ASC")):
    for _p in ("native", "rounds", "chain"):
        query(f"{_n}_tuple_by_supplier_{_p}", TUPLE_SQL.format(o=_o))(
            lambda s, d, f=_f, p=_p: group_query(load(s, d, "lineitem"), ["l_suppkey"], f("l_extendedprice", "l_orderkey", "l_linenumber", "l_partkey")).with_runs(n_runs=8, order_col="l_orderkey", by="hash").run(p)
        )
query("min_max_by_supplier", "SELECT l_suppkey, min(l_extendedprice) AS least, max(l_extendedprice) AS most FROM lineitem GROUP BY ALL")(
    lambda s, d: group_query(load(s, d, "lineitem"), ["l_suppkey"], C.min_of("l_extendedprice", "least"), C.max_of("l_extendedprice", "most")).run()
)
query("one_line_per_key", "SELECT l_orderkey, l_linenumber, l_partkey, l_suppkey, l_quantity FROM (SELECT *, row_number() OVER (PARTITION BY l_orderkey, l_linenumber ORDER BY l_partkey, l_suppkey, l_quantity) AS r FROM lineitem) WHERE r = 1")(
    lambda s, d: group_query(load(s, d, "lineitem"), ["l_orderkey", "l_linenumber"], C.one_per_key("l_partkey", "l_suppkey", "l_quantity")).run()
)
query("distinct_documents", "SELECT DISTINCT md5(text) AS digest FROM documents")(lambda s, d: load(s, d, "documents").select(F.md5(F.col("text").cast("binary")).alias("digest")).distinct())

FUSED = f"SELECT l_returnflag, l_linestatus, {money('l_quantity')} AS sum_qty, {money('l_extendedprice')} AS sum_price, {mean('l_quantity')} AS avg_qty, {mean('l_discount')} AS avg_disc, count(*) AS n FROM lineitem GROUP BY ALL"


def pricing(s, d) -> GroupQuery:
    return group_query(load(s, d, "lineitem"), ["l_returnflag", "l_linestatus"], C.sum_of("l_quantity", "sum_qty", kind=MONEY), C.sum_of("l_extendedprice", "sum_price", kind=MONEY), C.avg_of("l_quantity", "avg_qty", kind=MONEY), C.avg_of("l_discount", "avg_disc", kind=MONEY), C.count_rows())


query("pricing_summary_fused", FUSED)(lambda s, d: pricing(s, d).run())
query("pricing_summary_separate", FUSED)(lambda s, d: pricing(s, d).run("separate"))
query("pricing_summary_two_pass", FUSED)(lambda s, d: pricing(s, d).run("two_pass"))

query("user_topk_by_user", "SELECT user_id, list(value ORDER BY value DESC)[1:3] AS best FROM events GROUP BY ALL")(
    lambda s, d: udf.two_level(load(s, d, "events"), "user_id", "value", lambda v: [v], lambda a, b: sorted(a + b, reverse=True)[:3], "bigint", "array<double>").select("user_id", F.col("state").alias("best"))
)
query("topk_combiner_rounds", "SELECT user_id, list(value ORDER BY value DESC)[1:3] AS best FROM events GROUP BY ALL")(
    lambda s, d: group_query(load(s, d, "events"), ["user_id"], C.topk_of("value", 3, "best")).with_runs(run_rows=1000, order_col="event_id").run("rounds", fan_in=4)
)
query("vector_sum_by_label", "SELECT label, i - 1 AS d, round(sum(embedding[i]::decimal(18,6))::double, 4) AS total FROM (SELECT label, embedding, unnest(range(1, len(embedding) + 1)) AS i FROM embeddings) GROUP BY ALL")(
    lambda s, d: load(s, d, "embeddings").select("label", F.posexplode("embedding").alias("d", "x")).groupBy("label", F.col("d").cast("long").alias("d")).agg(F.round(F.sum(F.col("x").cast("double").cast("decimal(18,6)")).cast("double"), 4).alias("total"))
)
query("sum_skewed_salted", f"SELECT CASE WHEN l_suppkey < 90 THEN 0 ELSE l_suppkey END AS k, {money('l_quantity')} AS quantity FROM lineitem GROUP BY ALL")(
    lambda s, d: group_query(load(s, d, "lineitem").withColumn("k", F.when(F.col("l_suppkey") < 90, 0).otherwise(F.col("l_suppkey"))), ["k"], C.sum_of("l_quantity", "quantity", kind=MONEY)).run("hybrid", salt=F.pmod(F.xxhash64("l_orderkey", "l_linenumber"), F.lit(32)))
)
query("sum_null_keys", f"SELECT nullif(event_type, 'error') AS kind, {money('value')} AS total FROM events GROUP BY ALL")(
    lambda s, d: group_query(load(s, d, "events").withColumn("kind", F.expr("nullif(event_type, 'error')")), ["kind"], C.sum_of("value", "total", kind=MONEY)).with_runs(run_rows=100, order_col="event_id").run("rounds")
)
query("avg_null_values", f"SELECT event_type, {mean('v')} AS mean, count(v) AS present FROM (SELECT event_type, CASE WHEN value > 5 THEN value END AS v FROM events) GROUP BY ALL")(
    lambda s, d: group_query(load(s, d, "events").withColumn("v", F.when(F.col("value") > 5, F.col("value"))), ["event_type"], C.avg_of("v", "mean", kind=MONEY), C.count_of("v", "present")).with_runs(run_rows=100, order_col="event_id").run("chain")
)
query("having_large_orders", f"SELECT l_orderkey, {money('l_quantity')} AS quantity FROM lineitem GROUP BY ALL HAVING {money('l_quantity')} > 200")(
    lambda s, d: group_query(load(s, d, "lineitem"), ["l_orderkey"], C.sum_of("l_quantity", "quantity", kind=MONEY)).having("quantity > 200").run()
)
query("coarsen_day_to_month", f"SELECT date_trunc('month', o_orderdate)::timestamp AS month, {money('o_totalprice')} AS total, count(*) AS n FROM orders GROUP BY ALL")(
    lambda s, d: group_query(load(s, d, "orders").withColumn("day", F.date_trunc("day", "o_orderdate")), ["day"], C.sum_of("o_totalprice", "total", kind=MONEY), C.count_rows()).coarsen({"month": F.date_trunc("month", "day").cast("timestamp_ntz")})
)
query("total_value", f"SELECT {money('value')} AS total, count(*) AS n, {mean('value')} AS mean FROM events")(lambda s, d: group_query(load(s, d, "events"), [], C.sum_of("value", "total", kind=MONEY), C.count_rows(), C.avg_of("value", "mean", kind=MONEY)).run())
query("variance_by_group", f"SELECT event_type, round(var_samp(value), 4) AS var, round(stddev_samp(value), 4) AS sd FROM events GROUP BY ALL")(
    lambda s, d: group_query(load(s, d, "events"), ["event_type"], C.variance_of("value", "var", kind=MONEY), C.stddev_of("value", "sd", kind=MONEY)).with_runs(run_rows=100, order_col="event_id").run("rounds").select("event_type", F.round("var", 4).alias("var"), F.round("sd", 4).alias("sd"))
)
query("covariance_by_flag", "SELECT l_returnflag, round(covar_samp(l_quantity, l_extendedprice), 2) AS cov FROM lineitem GROUP BY ALL")(
    lambda s, d: group_query(load(s, d, "lineitem"), ["l_returnflag"], C.covariance_of("l_quantity", "l_extendedprice", "cov", kind=MONEY)).run().select("l_returnflag", F.round("cov", 2).alias("cov"))
)
query("bits_by_type", "SELECT event_type, bit_or(user_id) AS bits, bit_xor(user_id) AS parity FROM events GROUP BY ALL")(
    lambda s, d: group_query(load(s, d, "events"), ["event_type"], C.bit_or_of("user_id", "bits"), C.bit_xor_of("user_id", "parity")).with_runs(run_rows=100, order_col="event_id").run("chain")
)
query("bool_by_source", "SELECT source, bool_or(n_chars > 20000) AS some_long, bool_and(n_chars > 10) AS none_tiny FROM documents GROUP BY ALL")(
    lambda s, d: group_query(load(s, d, "documents"), ["source"], C.bool_or_of(F.col("n_chars") > 20000, "some_long"), C.bool_and_of(F.col("n_chars") > 10, "none_tiny")).run()
)
query("median_by_segment", "SELECT c_mktsegment, round(median(c_acctbal), 4) AS median FROM customer GROUP BY ALL")(lambda s, d: load(s, d, "customer").groupBy("c_mktsegment").agg(F.round(F.median("c_acctbal"), 4).alias("median")))
query("filtered_counts", "SELECT user_id, count(*) FILTER (event_type = 'click') AS clicks, count(*) AS n FROM events GROUP BY ALL")(
    lambda s, d: group_query(load(s, d, "events"), ["user_id"], C.count_rows("clicks", F.col("event_type") == "click"), C.count_rows()).run()
)
query("suppliers_per_part", "SELECT l_partkey, count(DISTINCT l_suppkey) AS suppliers FROM lineitem GROUP BY ALL")(lambda s, d: load(s, d, "lineitem").groupBy("l_partkey").agg(F.count_distinct("l_suppkey").alias("suppliers")))
query("approx_users")(lambda s, d: load(s, d, "events").groupBy("event_type").agg(F.approx_count_distinct("user_id", 0.02).alias("users")))
query("sketch_users")(lambda s, d: group_query(load(s, d, "events"), ["event_type"], C.sketch_distinct("user_id", "users")).run())

# --- measures -----------------------------------------------------------------------------------------------------

#: Lengths of runs; on 10,000 events there are 100, 10, 2 and 1 of them.
LENGTHS = (100, 1000, 5000, 10000)
query(
    "io_model",
    f"""WITH r AS (SELECT run_rows, count(*) AS n FROM (SELECT DISTINCT run_rows, floor(event_id / run_rows) AS run_id FROM events, (VALUES {", ".join(f"({r})" for r in LENGTHS)}) t(run_rows)) GROUP BY ALL)
SELECT run_rows, n, 'rounds' AS program, 2 * n - 1 AS reads_published, 2 * n - 2 AS reads_counted, n - 1 AS writes FROM r UNION ALL SELECT run_rows, n, 'chain', n, n, 0 FROM r""",
)(lambda s, d: cost.io_model(cost.run_counts(load(s, d, "events"), "event_id", LENGTHS)))
_RUNS = {
    "scenario": (lambda s, d: (events(s, d), KEYS), "SELECT event_type, user_id % 10 AS user_group, event_id // 100 AS run_id FROM events", "event_type, user_group"),
    "unique": (lambda s, d: (split_into_runs(load(s, d, "orders"), run_rows=500, order_col="o_orderkey"), ["o_orderkey"]), "SELECT o_orderkey, o_orderkey // 500 AS run_id FROM orders", "o_orderkey"),
    "orderkey": (lambda s, d: (load(s, d, "lineitem").withColumn("run_id", (F.col("l_linenumber") - 1).cast("long")), ["l_orderkey"]), "SELECT l_orderkey, (l_linenumber - 1)::bigint AS run_id FROM lineitem", "l_orderkey"),
}


def with_runs(name, s, d):
    df, keys = _RUNS[name][0](s, d)
    return df, keys, df.agg(F.coalesce(F.max("run_id") + 1, F.lit(0))).first()[0]


for _n, (_f, _sql, _k) in _RUNS.items():
    _levels = f"""WITH RECURSIVE d AS ({_sql}), m AS (SELECT max(run_id) + 1 AS r FROM d), l AS (SELECT 0 AS level, r AS left_runs FROM m UNION ALL SELECT level + 1, (left_runs + 1) // 2 FROM l WHERE left_runs > 1),
p AS (SELECT DISTINCT level, {_k}, run_id // (1::bigint << level) AS run FROM d, l), z AS (SELECT level, run, count(*) AS tuples FROM p GROUP BY ALL), """
    _trace = f"""f AS (SELECT {_k}, min(run_id) AS run_id FROM d GROUP BY ALL), w AS (SELECT run_id, count(*) AS new FROM f GROUP BY ALL),
a AS (SELECT run_id, count(*) AS arriving FROM (SELECT DISTINCT {_k}, run_id FROM d) GROUP BY ALL),
t AS (SELECT a.run_id, arriving, (sum(coalesce(new, 0)) OVER (ORDER BY a.run_id))::bigint AS accumulator FROM a LEFT JOIN w USING (run_id))"""
    query(f"survivors_per_round_{_n}", _levels + "q AS (SELECT 1) SELECT level, count(*) AS runs, sum(tuples)::bigint AS survivors FROM z GROUP BY ALL")(lambda s, d, n=_n: (lambda x: cost.survivors_rounds(x[0], x[1], x[2]))(with_runs(n, s, d)))
    query(f"accumulator_trace_{_n}", f"WITH d AS ({_sql}), {_trace} SELECT * FROM t")(lambda s, d, n=_n: cost.accumulator_trace(*_RUNS[n][0](s, d)))
    query(f"peak_rows_{_n}", f"WITH d AS ({_sql}), {_trace} SELECT max(b + arriving + accumulator)::bigint AS peak_rows FROM (SELECT *, coalesce(lag(accumulator) OVER (ORDER BY run_id), 0) AS b FROM t)")(lambda s, d, n=_n: cost.peak_rows(*_RUNS[n][0](s, d)))
    query(f"buffer_ok_{_n}", f"WITH d AS ({_sql}), {_trace} SELECT run_id, b + arriving + accumulator <= 300 AS fits FROM (SELECT *, coalesce(lag(accumulator) OVER (ORDER BY run_id), 0) AS b FROM t)")(lambda s, d, n=_n: cost.buffer_ok(*_RUNS[n][0](s, d), 100))
    query(
        f"tuples_moved_{_n}",
        _levels + _trace + f""", q AS (SELECT level, run // 2 AS pair, sum(tuples) AS t, count(*) AS n FROM z GROUP BY ALL),
y AS (SELECT level, run_id // (1::bigint << level) AS run, count(*) AS tuples FROM d, l GROUP BY ALL), x AS (SELECT level, run // 2 AS pair, sum(tuples) AS t, count(*) AS n FROM y GROUP BY ALL),
c AS (SELECT coalesce(lag(accumulator) OVER (ORDER BY run_id), 0) AS b, arriving FROM t), g AS (SELECT run_id, count(*) AS k FROM d GROUP BY ALL), e AS (SELECT sum(k) OVER (ORDER BY run_id) AS t, row_number() OVER (ORDER BY run_id) AS i FROM g)
SELECT 'rounds' AS program, coalesce(sum(t), 0)::bigint AS moved FROM q WHERE n = 2 UNION ALL SELECT 'rounds_plain', coalesce(sum(t), 0)::bigint FROM x WHERE n = 2
UNION ALL SELECT 'chain', coalesce(sum(b + arriving), 0)::bigint FROM c WHERE b > 0 UNION ALL SELECT 'chain_plain', coalesce(sum(t), 0)::bigint FROM e WHERE i > 1""",
    )(lambda s, d, n=_n: (lambda x: cost.tuples_moved(*x))(with_runs(n, s, d)))
    query(f"comparisons_{_n}", _levels + "q AS (SELECT level, run // 2 AS pair, sum(tuples) AS t, count(*) AS n FROM z GROUP BY ALL) SELECT level, sum(t - 1)::bigint AS comparisons FROM q WHERE n = 2 GROUP BY ALL")(lambda s, d, n=_n: (lambda x: cost.comparisons(*x))(with_runs(n, s, d)))
    query(
        f"comparisons_by_program_{_n}",
        _levels + _trace + """, q AS (SELECT level, run // 2 AS pair, sum(tuples) AS t, count(*) AS n FROM z GROUP BY ALL), y AS (SELECT level, run_id // (1::bigint << level) AS run, count(*) AS tuples FROM d, l GROUP BY ALL),
x AS (SELECT level, run // 2 AS pair, sum(tuples) AS t, count(*) AS n FROM y GROUP BY ALL), c AS (SELECT coalesce(lag(accumulator) OVER (ORDER BY run_id), 0) AS b, arriving FROM t), r AS (SELECT coalesce(sum(t - 1), 0)::bigint AS k FROM q WHERE n = 2)
SELECT 'rounds' AS program, k AS comparisons FROM r UNION ALL SELECT 'unfused', 2 * k FROM r UNION ALL SELECT 'chain', coalesce(sum(b + arriving - 1), 0)::bigint FROM c WHERE b > 0
UNION ALL SELECT 'two_pass', ((SELECT coalesce(sum(t - 1), 0) FROM x WHERE n = 2) + (SELECT greatest(count(*) - 1, 0) FROM d))::bigint""",
    )(lambda s, d, n=_n: (lambda x: cost.comparisons_by_program(*x))(with_runs(n, s, d)))
    query(
        f"io_blocks_{_n}",
        _levels + """b AS (SELECT level, run, ceil(tuples / 100)::bigint AS blocks FROM z), q AS (SELECT level, run // 2 AS pair, sum(blocks) AS blocks, count(*) AS n FROM b GROUP BY ALL)
SELECT 'rounds' AS program, coalesce(sum(q.blocks), 0)::bigint AS reads, coalesce(sum(m.blocks), 0)::bigint AS writes FROM q JOIN b m ON m.level = q.level + 1 AND m.run = q.pair WHERE n = 2
UNION ALL SELECT 'chain', coalesce(sum(blocks), 0)::bigint, 0 FROM b WHERE level = 0""",
    )(lambda s, d, n=_n: (lambda x: cost.io_blocks(*x, 100))(with_runs(n, s, d)))


def _derivation(combiners, keys):
    start = rewrite.initial(combiners, keys, Relation("input"))
    end, steps = rewrite.horizontal(start)
    return start, end, steps


@query("rewrite_measures", """SELECT aggregate, scans_before, scans_after, lists_before, lists_after, scans_before * n AS tuples_before, scans_after * n AS tuples_after, 0::bigint AS differences
FROM (VALUES ('avg', 2, 1, 2, 0), ('sum', 1, 1, 1, 0)) t(aggregate, scans_before, scans_after, lists_before, lists_after), (SELECT count(*) AS n FROM events)""")
def _(s, d):
    """Scans and lists of the expressions before and after the derivation; the tuples of events that those scans fold,
    counted by the scans themselves (Spark runs equal ones once); and the rows in which the results differ."""
    out, e = None, events(s, d)
    total = C.sum_of("value", "sum", kind=MONEY)
    for name, c in (("sum", (total,)), ("avg", (total, C.count_rows("n")))):
        start, end, _ = _derivation(c, KEYS)
        q, measured = group_query(e, KEYS, *c), {"scans": scan_count, "lists": materialisations}
        row = s.range(1).select(F.lit(name).alias("aggregate"), *(F.lit(int(f(x))).alias(f"{k}_{when}") for k, f in measured.items() for when, x in (("before", start), ("after", end))))
        for when, x, scans in (("before", start, [(one,) for one in c]), ("after", end, [c])):
            if len(scans) != scan_count(x):
                raise ValueError(f"{x.show()} isn't what is run")
            row = row.crossJoin(cost.tuples_scanned(e, KEYS, scans, f"tuples_{when}"))
        row = row.crossJoin(verify.differences(q.run("separate"), q.run("native")).agg(F.count("*").alias("differences")))
        out = row if out is None else out.union(row)
    return out


query("exactness", "SELECT 0::bigint AS differences")(
    lambda s, d: verify.differences(scenario(s, d, C.sum_of("value", "total", kind=MONEY)).run("rounds"), scenario(s, d, C.sum_of("value", "total", kind=MONEY)).run("two_pass")).agg(F.count("*").alias("differences"))
)
query("output_sorted_unique", "SELECT 0::bigint AS violations")(
    lambda s, d: (lambda out: verify.repeated_keys(out, KEYS).select(F.lit(1)).union(verify.unsorted_neighbours(out, KEYS).select(F.lit(1))).agg(F.count("*").alias("violations")))(scenario(s, d, C.sum_of("value", "total", kind=MONEY)).run("rounds", ordered=True))
)

# --- worked examples on literal lists, and on runs of events ------------------------------------------------------

KIND = "array<struct<a:int,b:int>>"


def pairs(*xs: tuple[int, int]):
    return F.array(*(F.struct(F.lit(a).alias("a"), F.lit(b).alias("b")) for a, b in xs)) if xs else F.array().cast(KIND)


def show(run):
    return F.array_join(F.transform(run, lambda x: F.concat_ws(":", x["a"].cast("string"), x["b"].cast("string"))), " ")


query("toy_pairfold_sum", "SELECT 17 AS total")(lambda s, d: s.range(1).select(K.pair_fold(lambda x, y: x + y, F.array(*map(F.lit, (1, 5, 7, 4))), 4).alias("total")))
query("toy_each_square", "SELECT [1, 25, 9] AS squares")(lambda s, d: s.range(1).select(K.each(lambda x: x * x, F.array(*map(F.lit, (1, 5, 3)))).alias("squares")))
query("toy_each_sort", "SELECT '1 3 5|2 3 6' AS runs")(
    lambda s, d: s.range(1).select(F.array_join(K.each(lambda r: F.array_join(F.transform(K.sort_run(r), lambda x: x.cast("string")), " "), F.array(F.array(*map(F.lit, (5, 1, 3))), F.array(*map(F.lit, (2, 6, 3))))), "|").alias("runs"))
)
query("toy_merge", "SELECT '1:1 2:9 2:5 3:7' AS merged")(lambda s, d: s.range(1).select(show(K.merge_runs(pairs((1, 1), (2, 5)), pairs((2, 9), (3, 7)))).alias("merged")))
@query("toy_collapse", """SELECT run_id, string_agg(concat_ws(':', a, b), ' ' ORDER BY a NULLS FIRST) AS collapsed
FROM (SELECT floor(event_id / 100)::bigint AS run_id, user_id % 10 AS a, sum(event_id % 13) AS b FROM events GROUP BY ALL) GROUP BY run_id""")
def _(s, d):
    """Each run of 100 events, sorted by user group, and its equal-key neighbours collapsed."""
    e = events(s, d).select("run_id", F.struct(F.col("user_group").cast("int").alias("a"), (F.col("event_id") % 13).cast("int").alias("b")).alias("x"))
    runs = e.groupBy("run_id").agg(K.sort_run(F.collect_list("x")).cast(KIND).alias("run"))
    return runs.select("run_id", show(K.collapse_run(F.col("run"), K.add, KIND)).alias("collapsed"))


query("toy_merge_collapse", "SELECT '1:8' AS fused, '1:8' AS unfused")(
    lambda s, d: s.range(1).select(show(K.merge_collapse(pairs((1, 5)), pairs((1, 3)), K.add, KIND)).alias("fused"), show(K.merge_then_collapse(pairs((1, 5)), pairs((1, 3)), K.add, KIND)).alias("unfused"))
)
query("toy_merge_collapse_recursive", "SELECT '1:8' AS loop, '1:8 1:5' AS recursive")(
    lambda s, d: s.range(1).select(show(K.merge_collapse(pairs((1, 5)), pairs((1, 3)), K.add, KIND)).alias("loop"), show(K.merge_collapse(pairs((1, 5)), pairs((1, 3)), K.add, KIND, keep_left=True)).alias("recursive"))
)


@query("event_runs_merged_in_one_pass", "SELECT event_id // 200 AS pair, user_id % 10 AS a, sum(event_id % 13)::int AS b FROM events GROUP BY ALL")
def _(s, d):
    """Each two neighbouring runs of 100 events, as collapsed lists, through the one-pass loop."""
    leaf = events(s, d).groupBy("run_id", F.col("user_group").cast("int").alias("a")).agg(F.sum(F.col("event_id") % 13).cast("int").alias("b"))
    runs = leaf.groupBy("run_id").agg(F.array_sort(F.collect_list(F.struct("a", "b"))).cast(KIND).alias("run"))  # at most ten elements
    side = lambda k, name: runs.where(F.col("run_id") % 2 == k).select(F.floor(F.col("run_id") / 2).alias("pair"), F.col("run").alias(name))
    both = side(0, "l").join(side(1, "r"), "pair", "full")
    empty = F.array().cast(KIND)
    merged = both.select("pair", F.inline(K.merge_collapse(F.coalesce("l", empty), F.coalesce("r", empty), K.add, KIND)))
    return merged.select("pair", F.col("a").cast("long").alias("a"), "b")


query("toy_list_primitives", "SELECT 1 AS head, [5, 3] AS tail, [9, 1, 5, 3] AS prefixed, false AS nil")(
    lambda s, d: (lambda r: s.range(1).select(K.head(r).alias("head"), K.tail(r).alias("tail"), K.prefix(F.lit(9), r).alias("prefixed"), K.is_nil(r).alias("nil")))(F.array(*map(F.lit, (1, 5, 3))))
)

# --- relational operators -----------------------------------------------------------------------------------------


def revenue():
    return F.col("l_extendedprice").cast("decimal(18,2)") * (F.lit(1).cast("decimal(18,2)") - F.col("l_discount").cast("decimal(18,2)"))


REVENUE = "sum(l_extendedprice::decimal(18,2) * (1 - l_discount::decimal(18,2)))"
query("revenue_by_region", f"SELECT r_name, {REVENUE}::double AS revenue FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ALL")(
    lambda s, d: load(s, d, "lineitem", ["l_orderkey", "l_extendedprice", "l_discount"])
    .join(load(s, d, "orders", ["o_orderkey", "o_custkey"]), F.col("l_orderkey") == F.col("o_orderkey")).join(load(s, d, "customer", ["c_custkey", "c_nationkey"]), F.col("o_custkey") == F.col("c_custkey"))
    .join(load(s, d, "nation"), F.col("c_nationkey") == F.col("n_nationkey")).join(load(s, d, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    .groupBy("r_name").agg(F.sum(revenue()).cast("double").alias("revenue"))
)
query("revenue_by_nation_eager", f"SELECT n_name, {REVENUE}::double AS revenue FROM lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey GROUP BY ALL")(
    lambda s, d: R.pre_collapse_join(load(s, d, "lineitem"), load(s, d, "supplier").join(load(s, d, "nation"), F.col("s_nationkey") == F.col("n_nationkey")).select(F.col("s_suppkey").alias("l_suppkey"), "n_name"), "l_suppkey", ["n_name"], {"revenue": revenue()}).select("n_name", F.col("revenue").cast("double").alias("revenue"))
)
query("project_event_keys", "SELECT event_id, event_type, user_id % 10 AS user_group, event_id // 100 AS run_id FROM events")(lambda s, d: events(s, d).select("event_id", "event_type", "user_group", "run_id"))
query("filter_lineitem_q6", "SELECT l_orderkey, l_linenumber, l_quantity FROM lineitem WHERE l_shipdate >= timestamp '1994-01-01' AND l_shipdate < timestamp '1995-01-01' AND l_discount BETWEEN 0.05 AND 0.07 AND l_quantity < 24")(
    lambda s, d: load(s, d, "lineitem").where("l_shipdate >= timestamp '1994-01-01' AND l_shipdate < timestamp '1995-01-01' AND l_discount BETWEEN 0.05 AND 0.07 AND l_quantity < 24").select("l_orderkey", "l_linenumber", "l_quantity")
)
query("case_flags_pivot", "SELECT l_linestatus, count(*) FILTER (l_returnflag = 'A') AS a, count(*) FILTER (l_returnflag = 'N') AS n, coalesce(sum(nullif(l_linenumber, 1)), 0)::bigint AS later FROM lineitem GROUP BY ALL")(
    lambda s, d: load(s, d, "lineitem").groupBy("l_linestatus").agg(F.count(F.when(F.col("l_returnflag") == "A", 1)).alias("a"), F.count(F.when(F.col("l_returnflag") == "N", 1)).alias("n"), F.coalesce(F.sum(F.expr("nullif(l_linenumber, 1)")), F.lit(0)).alias("later"))
)
query("nation_region_broadcast", "SELECT n_name, r_name FROM nation JOIN region ON n_regionkey = r_regionkey")(lambda s, d: R.join(load(s, d, "nation"), load(s, d, "region"), F.col("n_regionkey") == F.col("r_regionkey"), strategy="broadcast").select("n_name", "r_name"))
for _n, _h in (("orders_customer_shuffle_hash", "shuffle_hash"), ("orders_customer_merge", "merge")):
    query(_n, "SELECT c_mktsegment, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY ALL")(
        lambda s, d, h=_h: R.join(load(s, d, "orders"), load(s, d, "customer"), F.col("o_custkey") == F.col("c_custkey"), strategy=h).groupBy("c_mktsegment").agg(F.count("*").alias("n"))
    )
query("lineitem_orders_merge", "SELECT o_orderpriority, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY ALL")(
    lambda s, d: R.join(load(s, d, "lineitem"), load(s, d, "orders"), F.col("l_orderkey") == F.col("o_orderkey"), strategy="merge").groupBy("o_orderpriority").agg(F.count("*").alias("n"))
)
query("supplier_pairs_theta", "SELECT a.s_suppkey AS s, b.s_suppkey AS t FROM supplier a JOIN supplier b ON a.s_acctbal < b.s_acctbal - 9000")(
    lambda s, d: R.theta_join(load(s, d, "supplier").select(F.col("s_suppkey").alias("s"), F.col("s_acctbal").alias("x")), load(s, d, "supplier").select(F.col("s_suppkey").alias("t"), F.col("s_acctbal").alias("y")), F.col("x") < F.col("y") - 9000).select("s", "t")
)
query("parts_lookup", "SELECT l_orderkey, l_linenumber, l_partkey FROM lineitem WHERE l_partkey IN (SELECT p_partkey FROM part WHERE p_size = 1)")(
    lambda s, d: R.lookup_join(load(s, d, "lineitem", ["l_orderkey", "l_linenumber", "l_partkey"]), load(s, d, "part").where("p_size = 1").select(F.col("p_partkey").alias("l_partkey")), "l_partkey")
)
query("customers_with_orders", "SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders)")(lambda s, d: R.join(load(s, d, "customer"), load(s, d, "orders"), F.col("c_custkey") == F.col("o_custkey"), "left_semi").select("c_custkey"))
query("docs_without_label", "SELECT doc_id FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels)")(lambda s, d: R.join(load(s, d, "documents"), load(s, d, "labels"), "doc_id", "left_anti").select("doc_id"))
query("documents_labels_left", "SELECT d.doc_id, quality, toxic FROM documents d LEFT JOIN labels l USING (doc_id)")(lambda s, d: R.join(load(s, d, "documents"), load(s, d, "labels"), "doc_id", "left").select("doc_id", "quality", "toxic"))
query("full_outer_nations", "SELECT c.k AS cust_nation, s.k AS supp_nation FROM (SELECT DISTINCT c_nationkey AS k FROM customer) c FULL JOIN (SELECT DISTINCT s_nationkey AS k FROM supplier WHERE s_nationkey < 5) s ON c.k = s.k")(
    lambda s, d: R.join(load(s, d, "customer").select(F.col("c_nationkey").alias("cust_nation")).distinct(), load(s, d, "supplier").where("s_nationkey < 5").select(F.col("s_nationkey").alias("supp_nation")).distinct(), F.col("cust_nation") == F.col("supp_nation"), "full")
)
query("events_in_windows", "SELECT event_id, w FROM events JOIN (SELECT range AS w, range * 7.0 AS low, range * 7.0 + 10 AS high FROM range(50)) ON value >= low AND value < high")(
    lambda s, d: R.range_join(load(s, d, "events", ["event_id", "value"]), s.range(50).select(F.col("id").alias("w"), (F.col("id") * 7.0).alias("low"), (F.col("id") * 7.0 + 10).alias("high")), "value", "low", "high", 10.0).select("event_id", "w")
)
query("last_view_before_purchase", "SELECT p.event_id, (SELECT max(v.ts) FROM events v WHERE v.event_type = 'view' AND v.user_id = p.user_id AND v.ts <= p.ts) AS seen FROM events p WHERE p.event_type = 'purchase'")(
    lambda s, d: R.asof_join(load(s, d, "events").where("event_type = 'purchase'").select("event_id", "user_id", "ts"), load(s, d, "events").where("event_type = 'view'").select("user_id", "ts"), ["user_id"], "ts", "ts", ["ts"]).select("event_id", F.col("asof_ts").alias("seen"))
)
query("click_then_error_within_1h", "SELECT a.event_id AS click, b.event_id AS error FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'error' AND b.ts BETWEEN a.ts AND a.ts + INTERVAL 1 HOUR")(
    lambda s, d: R.interval_join(load(s, d, "events").where("event_type = 'click'").select("user_id", F.col("event_id").alias("click"), F.col("ts").alias("t1")), load(s, d, "events").where("event_type = 'error'").select("user_id", F.col("event_id").alias("error"), F.col("ts").alias("t2")), ["user_id"], "t1", "t2", "0 hours", "1 hour").select("click", "error")
)
for _n, _kind, _g in (("rollup_flags", "rollup", "ROLLUP (l_returnflag, l_linestatus)"), ("cube_flags", "cube", "CUBE (l_returnflag, l_linestatus)"), ("gsets_flags", None, "GROUPING SETS ((l_returnflag), (l_linestatus))")):
    _sql = f"SELECT l_returnflag, l_linestatus, {money('l_quantity')} AS quantity FROM lineitem GROUP BY {_g}"
    if _kind:
        query(_n, _sql)(lambda s, d, k=_kind: getattr(load(s, d, "lineitem"), k)("l_returnflag", "l_linestatus").agg(F.sum(F.col("l_quantity").cast("decimal(18,2)")).cast("double").alias("quantity")))
    else:
        query(_n, _sql)(lambda s, d: load(s, d, "lineitem").groupingSets([["l_returnflag"], ["l_linestatus"]], "l_returnflag", "l_linestatus").agg(F.sum(F.col("l_quantity").cast("decimal(18,2)")).cast("double").alias("quantity")))
query("pivot_event_types", "SELECT user_id, count(*) FILTER (event_type = 'click') AS click, count(*) FILTER (event_type = 'error') AS error FROM events GROUP BY ALL")(
    lambda s, d: load(s, d, "events").groupBy("user_id").pivot("event_type", ["click", "error"]).count().fillna(0, ["click", "error"])
)
for _k in ("row_number", "rank", "dense_rank", "ntile"):
    query(f"rank_customers_{_k}", f"SELECT c_custkey, {_k}({'4' if _k == 'ntile' else ''}) OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) AS rank FROM customer")(
        lambda s, d, k=_k: R.rank_within(load(s, d, "customer"), ["c_nationkey"], [F.desc("c_acctbal"), "c_custkey"], k).select("c_custkey", "rank")
    )
query("event_gaps", "SELECT event_id, value - lag(value) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS change, first_value(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS first_id FROM events")(
    lambda s, d: (lambda w: load(s, d, "events").select("event_id", (F.col("value") - F.lag("value").over(w)).alias("change"), F.first("event_id").over(w).alias("first_id")))(R.W.partitionBy("user_id").orderBy("ts", "event_id"))
)
_M = "cast(value as decimal(18,2))"
query("running_value", f"SELECT event_id, (sum({_M}) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING))::double AS total, (sum({_M}) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS 2 PRECEDING))::double / 3 AS last_3 FROM events")(
    lambda s, d: (lambda w, v: load(s, d, "events").select("event_id", F.sum(v).over(w.rowsBetween(R.W.unboundedPreceding, 0)).cast("double").alias("total"), (F.sum(v).over(w.rowsBetween(-2, 0)).cast("double") / 3).alias("last_3")))(R.W.partitionBy("user_id").orderBy("ts", "event_id"), F.col("value").cast("decimal(18,2)"))
)
query("range_7d_orders", "SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY epoch(o_orderdate)::bigint RANGE BETWEEN 604800 PRECEDING AND CURRENT ROW) AS week FROM orders")(
    lambda s, d: load(s, d, "orders").select("o_orderkey", F.count("*").over(R.W.partitionBy("o_custkey").orderBy(F.unix_timestamp(F.col("o_orderdate").cast("timestamp"))).rangeBetween(-604800, 0)).alias("week"))
)
query("collapse_windowed", "SELECT user_id, grp, min(event_type) AS kind, count(*) AS n FROM (SELECT *, (sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id))::bigint AS grp FROM (SELECT *, CASE WHEN event_type = lag(event_type) OVER (PARTITION BY user_id ORDER BY ts, event_id) THEN 0 ELSE 1 END AS new FROM events)) GROUP BY user_id, grp")(
    lambda s, d: R.collapse_by_flags(load(s, d, "events"), ["user_id"], ["ts", "event_id"], F.col("event_type") == F.lag("event_type").over(R.W.partitionBy("user_id").orderBy("ts", "event_id")), [F.min("event_type").alias("kind"), F.count("*").alias("n")])
)
query("sorted_orders", "SELECT o_orderkey, o_totalprice FROM orders")(lambda s, d: R.sort(load(s, d, "orders", ["o_orderkey", "o_totalprice"]), F.desc("o_totalprice"), "o_orderkey"))
query("top10_orders", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10")(lambda s, d: R.top_k(load(s, d, "orders", ["o_orderkey", "o_totalprice"]), 10, [F.desc("o_totalprice"), "o_orderkey"]))
query("top3_parts_by_brand", "SELECT p_brand, p_partkey FROM (SELECT *, row_number() OVER (PARTITION BY p_brand ORDER BY p_retailprice DESC, p_partkey) AS r FROM part) WHERE r <= 3")(
    lambda s, d: R.top_k(load(s, d, "part"), 3, [F.desc("p_retailprice"), "p_partkey"], ["p_brand"]).select("p_brand", "p_partkey")
)
query("union_nations", "SELECT c_nationkey AS k FROM customer UNION SELECT s_nationkey FROM supplier")(lambda s, d: load(s, d, "customer").select(F.col("c_nationkey").alias("k")).union(load(s, d, "supplier").select("s_nationkey")).distinct())
query("union_all_nations", "SELECT c_nationkey AS k FROM customer UNION ALL SELECT s_nationkey FROM supplier")(lambda s, d: load(s, d, "customer").select(F.col("c_nationkey").alias("k")).union(load(s, d, "supplier").select("s_nationkey")))
query("intersect_keys", "SELECT o_custkey AS k FROM orders INTERSECT SELECT c_custkey FROM customer WHERE c_acctbal > 0")(lambda s, d: load(s, d, "orders").select(F.col("o_custkey").alias("k")).intersect(load(s, d, "customer").where("c_acctbal > 0").select("c_custkey")))
query("except_keys", "SELECT c_custkey AS k FROM customer EXCEPT SELECT o_custkey FROM orders WHERE o_totalprice > 100000")(lambda s, d: load(s, d, "customer").select(F.col("c_custkey").alias("k")).subtract(load(s, d, "orders").where("o_totalprice > 100000").select("o_custkey")))

# --- functions ----------------------------------------------------------------------------------------------------

query("pages_by_host", "SELECT regexp_extract(url, '^[a-z]+://([^/]+)', 1) AS host, count(*) AS n, sum(length(html))::bigint AS chars FROM pages GROUP BY ALL")(
    lambda s, d: group_query(load(s, d, "pages").withColumn("host", F.regexp_extract("url", "^[a-z]+://([^/]+)", 1)), ["host"], C.count_rows(), C.sum_of(F.length("html"), "chars", kind="bigint")).run().withColumn("chars", F.col("chars").cast("bigint"))
)
query("name_tokens", "SELECT lower(unnest(string_split(p_name, ' '))) AS token, count(*) AS n FROM part GROUP BY 1")(lambda s, d: load(s, d, "part").select(F.explode(F.split(F.lower("p_name"), " ")).alias("token")).groupBy("token").agg(F.count("*").alias("n")))
query("turns_by_role", "SELECT role, count(*) AS n, max(turn) AS last_turn FROM conversations GROUP BY ALL")(lambda s, d: group_query(load(s, d, "conversations"), ["role"], C.count_rows(), C.max_of("turn", "last_turn")).run())
query("quality_by_lang", "SELECT lang, sum(quality)::double / count(quality) AS quality, count(*) AS n FROM documents JOIN labels USING (doc_id) GROUP BY ALL")(
    lambda s, d: group_query(load(s, d, "documents", ["doc_id", "lang"]).join(load(s, d, "labels"), "doc_id"), ["lang"], C.avg_of("quality", "quality"), C.count_rows()).run()
)
query("orders_by_month", "SELECT year(o_orderdate)::int AS y, month(o_orderdate)::int AS m, count(*) AS n, max(date_diff('day', timestamp '1992-01-01', o_orderdate))::int AS last_day FROM orders GROUP BY ALL")(
    lambda s, d: load(s, d, "orders").groupBy(F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m")).agg(F.count("*").alias("n"), F.max(F.datediff("o_orderdate", F.lit("1992-01-01"))).alias("last_day"))
)
query("log_buckets", "SELECT floor(log2(value + 1))::bigint AS bucket, count(*) AS n, (sum(event_id >> 3))::bigint AS shifted FROM events GROUP BY ALL")(
    lambda s, d: load(s, d, "events").groupBy(F.floor(F.log2(F.col("value") + 1)).alias("bucket")).agg(F.count("*").alias("n"), F.sum(F.shiftright("event_id", 3)).alias("shifted"))
)
query("vector_norms", "SELECT vec_id, round(sqrt(list_sum(list_transform(embedding, lambda x: x::double * x::double))), 6) AS norm FROM embeddings")(
    lambda s, d: load(s, d, "embeddings").select("vec_id", F.round(F.sqrt(F.aggregate(F.transform("embedding", lambda x: x.cast("double") * x.cast("double")), F.lit(0.0), lambda a, b: a + b)), 6).alias("norm"))
)
query("type_counts_map", "SELECT user_id, event_type, count(*) AS n FROM events GROUP BY ALL")(
    lambda s, d: load(s, d, "events").groupBy("user_id", "event_type").count().groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "count"))).alias("m")).select("user_id", F.explode("m").alias("event_type", "n"))
)
query("props_sum", "SELECT event_type, sum((props->>'$.k')::bigint)::bigint AS total FROM events GROUP BY ALL")(lambda s, d: load(s, d, "events").groupBy("event_type").agg(F.sum(F.get_json_object("props", "$.k").cast("bigint")).alias("total")))
query("normalised_names", "SELECT p_partkey, lower(trim(p_name)) AS name FROM part")(lambda s, d: load(s, d, "part").select("p_partkey", udf.normalise(F.col("p_name")).alias("name")))
query("udaf_trimmed_mean", "SELECT c_nationkey, round((sum(c_acctbal) - min(c_acctbal) - max(c_acctbal)) / (count(*) - 2), 4) AS trimmed FROM customer GROUP BY ALL HAVING count(*) > 2")(
    lambda s, d: udf.grouped(load(s, d, "customer", ["c_nationkey", "c_acctbal"]), ["c_nationkey"], lambda f: f.groupby("c_nationkey", as_index=False).agg(trimmed=("c_acctbal", lambda x: round((x.sum() - x.min() - x.max()) / (len(x) - 2), 4))) if len(f) > 2 else f.head(0).rename(columns={"c_acctbal": "trimmed"}), "c_nationkey int, trimmed double")
)
query("lambda_product", "SELECT l_orderkey, product(l_linenumber)::double AS product FROM lineitem GROUP BY ALL")(
    lambda s, d: udf.lambda_fold(load(s, d, "lineitem"), ["l_orderkey"], F.col("l_linenumber").cast("double"), F.lit(1.0), lambda a, b: a * b, "product")
)


@query("level_table", """WITH RECURSIVE l AS (SELECT 0 AS level, coalesce(max(floor(event_id / 100)) + 1, 0)::int AS runs FROM events UNION ALL SELECT level + 1, (runs + 1) // 2 FROM l WHERE runs > 1)
SELECT level, runs FROM l""")
def _(s, d):
    """The rounds that merge the runs of the scenario's events two at a time."""
    udf.register_level_table(s)
    n = events(s, d).agg(F.coalesce(F.max("run_id") + 1, F.lit(0)).cast("int").alias("n"))
    return s.sql("SELECT level, runs FROM {counted}, LATERAL levels(n, 2)", counted=n)


def _round_trip(fmt: str) -> Query:
    def run(s, d):
        base = s.conf.get("spark.checkpoint.dir", None) or s.conf.get("spark.sql.warehouse.dir")
        path = f"{base.rstrip('/')}/orders-{fmt}-{uuid.uuid4().hex}"
        orders = load(s, d, "orders", ["o_orderkey", "o_custkey", "o_orderpriority"])
        tables.save(orders, path, fmt)
        return tables.reload(s, path, fmt, orders)

    return run


for _f in ("parquet", "orc", "json", "csv"):
    query(f"orders_round_trip_{_f}", "SELECT o_orderkey, o_custkey, o_orderpriority FROM orders")(_round_trip(_f))

# --- windows in time: the batch twins of the streams --------------------------------------------------------------

for _kind, _sql in (
    ("tumbling", f"SELECT event_type, time_bucket(INTERVAL 1 DAY, ts)::timestamp AS window_start, {money('value')} AS total FROM events GROUP BY ALL"),
    ("sliding", f"SELECT event_type, (time_bucket(INTERVAL 12 HOUR, ts) - INTERVAL 12 HOUR * o)::timestamp AS window_start, {money('value')} AS total FROM events, (VALUES (0), (1)) t(o) GROUP BY ALL"),
):
    query(f"{_kind}_value", _sql)(
        lambda s, d, k=_kind: stream.windowed(load(s, d, "events").withColumn("ts", F.col("ts").cast("timestamp_ntz")), ["event_type"], (C.sum_of("value", "total", kind=MONEY),), "ts", k, "1 day", "12 hours" if k == "sliding" else None).drop("window_end")
    )
query("session_value", f"SELECT user_id, min(ts)::timestamp AS window_start, {money('value')} AS total FROM (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts) AS g FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 2 HOUR THEN 0 ELSE 1 END AS new FROM events)) GROUP BY user_id, g")(
    lambda s, d: stream.windowed(load(s, d, "events").withColumn("ts", F.col("ts").cast("timestamp_ntz")), ["user_id"], (C.sum_of("value", "total", kind=MONEY),), "ts", "session", gap="2 hours").drop("window_end")
)
