"""Cost measures of the programs, from (keys, run_id) statistics, as DataFrames; and the choice between programs.

Reads and writes count runs, one transfer each.  Work counts the tuples that enter merges.
"""

from __future__ import annotations

import math
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.combiners import Combiner, count_rows
from ..operators.physical import RUN, native


@dataclass(frozen=True)
class Transfers:
    program: str
    reads_published: int
    reads_counted: int
    writes: int


def io_rounds(n: int) -> Transfers:
    """Published: 2n - 1 reads.  Counted: n - 1 merges of two runs each read 2n - 2.  Both write n - 1 runs."""
    return Transfers("rounds", 2 * n - 1, 2 * (n - 1), n - 1)


def io_chain(n: int) -> Transfers:
    """Each run is read once; the accumulator stays in memory."""
    return Transfers("chain", n, n, 0)


def run_counts(df: DataFrame, order_col: str, lengths: list[int]) -> DataFrame:
    """run_rows, n: runs of each length along ``order_col``, a null run included; one scan."""
    each = df.select(order_col, F.explode(F.array(*map(F.lit, lengths))).alias("run_rows"))
    runs = each.select("run_rows", F.floor(F.col(order_col) / F.col("run_rows")).cast("long").alias(RUN)).distinct()
    return runs.groupBy("run_rows").agg(F.count("*").alias("n"))


def io_model(runs: DataFrame) -> DataFrame:
    """The rows of ``runs`` with program, reads_published, reads_counted, writes for its number ``n`` of runs."""
    n, none = F.col("n"), F.lit(0).cast("long")
    kinds = [("rounds", 2 * n - 1, 2 * n - 2, n - 1), ("chain", n, n, none)]
    names = ("program", "reads_published", "reads_counted", "writes")
    rows = F.array(*(F.struct(*(x.alias(y) for x, y in zip((F.lit(k), *more), names, strict=True))) for k, *more in kinds))
    return runs.select(*runs.columns, F.inline(rows))


def levels_for(n_runs: int, fan_in: int = 2) -> int:
    return math.ceil(math.log(n_runs, fan_in) - 1e-9) if n_runs > 1 else 0


def key_runs(df: DataFrame, keys: list[str]) -> DataFrame:
    """Distinct (key, run): what the leaves hold after their collapse."""
    return df.select(*keys, RUN).distinct()


def run_sizes(df: DataFrame, keys: list[str], n_runs: int, fan_in: int = 2, collapsed: bool = True) -> DataFrame:
    """level, run, tuples: sizes of the (super-)runs before each round and at the end."""
    base = key_runs(df, keys) if collapsed else df.select(*keys, RUN)
    levels = base.withColumn("level", F.explode(F.sequence(F.lit(0), F.lit(levels_for(n_runs, fan_in)))))
    run = F.floor(F.col(RUN) / F.pow(F.lit(float(fan_in)), F.col("level"))).cast("long").alias("run")
    at = levels.select("level", run, *keys)
    return (at.distinct() if collapsed else at).groupBy("level", "run").agg(F.count("*").alias("tuples"))


def survivors_rounds(df: DataFrame, keys: list[str], n_runs: int, fan_in: int = 2) -> DataFrame:
    """level, runs, survivors."""
    return run_sizes(df, keys, n_runs, fan_in).groupBy("level").agg(F.count("*").alias("runs"), F.sum("tuples").alias("survivors"))


def accumulator_trace(df: DataFrame, keys: list[str]) -> DataFrame:
    """run_id, arriving (groups of the run), accumulator (groups seen so far): from each key's first run."""
    pairs = key_runs(df, keys)
    first = pairs.groupBy(*keys).agg(F.min(RUN).alias(RUN)).groupBy(RUN).agg(F.count("*").alias("new"))
    each = pairs.groupBy(RUN).agg(F.count("*").alias("arriving")).join(first, RUN, "left")
    so_far = W.orderBy(RUN).rowsBetween(W.unboundedPreceding, 0)  # one row per run
    return each.select(RUN, "arriving", F.sum(F.coalesce("new", F.lit(0))).over(so_far).alias("accumulator"))


def tuples_moved(df: DataFrame, keys: list[str], n_runs: int) -> DataFrame:
    """program, moved: tuples that enter merges, for rounds and chain, with and without collapse."""
    out = None
    for collapsed, name in ((True, "rounds"), (False, "rounds_plain")):
        sizes = run_sizes(df, keys, n_runs, collapsed=collapsed)
        pairs = sizes.groupBy("level", F.floor(F.col("run") / 2).alias("pair")).agg(F.sum("tuples").alias("t"), F.count("*").alias("n"))
        part = pairs.where("n = 2").agg(F.coalesce(F.sum("t"), F.lit(0)).alias("moved")).select(F.lit(name).alias("program"), "moved")
        out = part if out is None else out.union(part)
    trace = accumulator_trace(df, keys)
    before = F.lag("accumulator", 1, 0).over(W.orderBy(RUN))
    steps = trace.select((before + F.col("arriving")).alias("t"), before.alias("b"))
    chain = steps.where("b > 0").agg(F.coalesce(F.sum("t"), F.lit(0)).alias("moved")).select(F.lit("chain").alias("program"), "moved")
    rows = df.groupBy(RUN).agg(F.count("*").alias("rows"))
    plain = rows.select(F.sum("rows").over(W.orderBy(RUN).rowsBetween(W.unboundedPreceding, 0)).alias("t"), F.row_number().over(W.orderBy(RUN)).alias("k"))
    plain = plain.where("k > 1").agg(F.coalesce(F.sum("t"), F.lit(0)).alias("moved")).select(F.lit("chain_plain").alias("program"), "moved")
    return out.union(chain).union(plain)


def tuples_scanned(df: DataFrame, keys: list[str], scans: list[tuple[Combiner, ...]], name: str) -> DataFrame:
    """One row: the tuples that all scans fold, one scan of ``df`` for each list of combiners."""
    each = [native(df, keys, (*c, count_rows("__tuples"))).select("__tuples") for c in scans]
    return reduce(DataFrame.unionAll, each).agg(F.coalesce(F.sum("__tuples"), F.lit(0)).alias(name))


def io_blocks(df: DataFrame, keys: list[str], n_runs: int, block_rows: int) -> DataFrame:
    """program, reads, writes in blocks, with the runs' real sizes after collapse."""
    sizes = run_sizes(df, keys, n_runs).withColumn("blocks", F.ceil(F.col("tuples") / block_rows))
    last = levels_for(n_runs)
    pairs = sizes.where(F.col("level") < last).groupBy("level", F.floor(F.col("run") / 2).alias("pair")).agg(F.sum("blocks").alias("blocks"), F.count("*").alias("n")).where("n = 2")
    merged = sizes.where(F.col("level") > 0).select((F.col("level") - 1).alias("level"), F.col("run").alias("pair"), F.col("blocks").alias("written"))
    rounds = pairs.join(merged, ["level", "pair"]).agg(F.coalesce(F.sum("blocks"), F.lit(0)).alias("reads"), F.coalesce(F.sum("written"), F.lit(0)).alias("writes"))
    chain = sizes.where("level = 0").agg(F.coalesce(F.sum("blocks"), F.lit(0)).alias("reads"), F.lit(0).cast("long").alias("writes"))
    return rounds.select(F.lit("rounds").alias("program"), "reads", "writes").union(chain.select(F.lit("chain").alias("program"), "reads", "writes"))


def peak_rows(df: DataFrame, keys: list[str]) -> DataFrame:
    """Most tuples resident in a step of the chain: accumulator before, arriving run, accumulator after."""
    before = F.lag("accumulator", 1, 0).over(W.orderBy(RUN))
    return accumulator_trace(df, keys).select((before + F.col("arriving") + F.col("accumulator")).alias("resident")).agg(F.max("resident").alias("peak_rows"))


def buffer_ok(df: DataFrame, keys: list[str], run_rows: int, buffer_runs: int = 3) -> DataFrame:
    """Per step: does accumulator, run and output fit a buffer of ``buffer_runs`` runs."""
    before = F.lag("accumulator", 1, 0).over(W.orderBy(RUN))
    return accumulator_trace(df, keys).select(RUN, ((before + F.col("arriving") + F.col("accumulator")) <= buffer_runs * run_rows).alias("fits"))


def comparisons(df: DataFrame, keys: list[str], n_runs: int) -> DataFrame:
    """Upper bounds of key comparisons: a merge of m tuples needs at most m - 1, a collapse scan of m tuples m - 1."""
    sizes = run_sizes(df, keys, n_runs)
    pairs = sizes.groupBy("level", F.floor(F.col("run") / 2).alias("pair")).agg(F.sum("tuples").alias("t"), F.count("*").alias("n")).where("n = 2")
    return pairs.groupBy("level").agg(F.sum(F.col("t") - 1).alias("comparisons"))


def comparisons_by_program(df: DataFrame, keys: list[str], n_runs: int) -> DataFrame:
    """program, comparisons: upper bounds for all key comparisons after the leaves.  rounds: all merges of its levels.
    chain: accumulator and arriving run at each step.  two_pass: a merge sort of all rows from their runs, and the scan.
    unfused: rounds, and a scan of each merged list."""
    rounds = comparisons(df, keys, n_runs).agg(F.coalesce(F.sum("comparisons"), F.lit(0)).alias("comparisons"))
    before = F.lag("accumulator", 1, 0).over(W.orderBy(RUN))
    steps = accumulator_trace(df, keys).select((before + F.col("arriving") - 1).alias("t"), before.alias("b")).where("b > 0")
    plain = run_sizes(df, keys, n_runs, collapsed=False)
    merges = plain.groupBy("level", F.floor(F.col("run") / 2).alias("pair")).agg(F.sum("tuples").alias("t"), F.count("*").alias("n")).where("n = 2")
    two = merges.agg(F.coalesce(F.sum(F.col("t") - 1), F.lit(0)).alias("m")).crossJoin(df.agg(F.greatest(F.count("*") - 1, F.lit(0)).alias("scan")))
    named = lambda name, frame, value: frame.select(F.lit(name).alias("program"), value.alias("comparisons"))
    out = named("rounds", rounds, F.col("comparisons")).union(named("unfused", rounds, 2 * F.col("comparisons")))
    out = out.union(named("chain", steps.agg(F.coalesce(F.sum("t"), F.lit(0)).alias("t")), F.col("t")))
    return out.union(named("two_pass", two, F.col("m") + F.col("scan")))


def choose(n_rows: int, n_groups: float, n_runs: int, buffer_runs: int = 3) -> str:
    """chain if accumulator, run and output fit the buffer; two_pass if collapsing early can't pay; rounds otherwise."""
    if n_runs <= 1 or not n_rows:
        return "native"
    run_rows = n_rows / n_runs
    arriving = min(run_rows, n_groups)
    if 2 * n_groups + arriving <= buffer_runs * run_rows:
        return "chain"
    if n_groups > 0.8 * n_rows:
        return "two_pass"
    return "rounds"
