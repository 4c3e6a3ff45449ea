"""Front end: a grouped query, its derivation, the choice of a program, and its result."""

from __future__ import annotations

from dataclasses import dataclass, field, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .functions.combiners import Combiner
from .operators import physical
from .operators.runs import count_runs, split_into_runs
from .plans import cost, rewrite
from .plans.ir import Relation

PROGRAMS = ("auto", "native", "two_pass", "rounds", "unfused", "chain", "hybrid", "separate")


@dataclass(frozen=True)
class GroupQuery:
    """``keys`` are column names; ``combiners`` the aggregates.  ``runs``: arguments of split_into_runs."""

    df: DataFrame
    keys: tuple[str, ...]
    combiners: tuple[Combiner, ...]
    conditions: tuple = ()
    runs: dict = field(default_factory=dict)

    def where(self, condition: Column | str) -> GroupQuery:
        return replace(self, df=self.df.where(condition))

    def having(self, condition: Column | str) -> GroupQuery:
        return replace(self, conditions=(*self.conditions, condition))

    def with_runs(self, **how) -> GroupQuery:
        return replace(self, runs=how)

    def derivation(self):
        """Rewritten expression and the steps that led there."""
        return rewrite.horizontal(rewrite.initial(self.combiners, self.keys, Relation("input")))

    def explain_rewrite(self) -> str:
        end, steps = self.derivation()
        return "\n".join([f"{s.rule}{f' ({s.guard})' if s.guard else ''}:\n  {s.before}\n  -> {s.after}" for s in steps] + [f"form: {rewrite.form(end)}"])

    def statistics(self) -> dict:
        """Rows, approximate groups and runs: one small job."""
        split = split_into_runs(self.df, **(self.runs or {"by": "partition"}))
        row = split.agg(F.count("*").alias("n"), F.approx_count_distinct(F.struct(*self.keys)).alias("g"), F.max(physical.RUN).alias("r")).first()
        return {"n_rows": row["n"], "n_groups": row["g"], "n_runs": 0 if row["r"] is None else row["r"] + 1}

    def chosen(self) -> str:
        if rewrite.form(self.derivation()[0]) != "fused":
            return "two_pass"
        return cost.choose(**self.statistics())

    def explain_cost(self) -> dict:
        stats = self.statistics()
        n = max(1, stats["n_runs"])
        return stats | {"program": cost.choose(**stats), "rounds": cost.io_rounds(n), "chain": cost.io_chain(n)}

    def run(self, program: str = "native", ordered: bool = False, **options) -> DataFrame:
        keys, combiners = list(self.keys), self.combiners
        if program == "auto":
            program = self.chosen()
        if program not in PROGRAMS:
            raise ValueError(f"{program} is none of {PROGRAMS}")
        if program not in ("two_pass", "native", "separate") and rewrite.form(self.derivation()[0]) != "fused":
            raise ValueError("the query's combiners don't allow a merging program")
        if program in ("rounds", "unfused", "chain"):
            split = split_into_runs(self.df, **(self.runs or {"by": "partition"}))
            if program != "chain":
                out = getattr(physical, program)(split, keys, combiners, options.pop("n_runs", None) or count_runs(split), **options)
            else:
                out = physical.chain(split, keys, combiners)
        elif program == "separate":
            out = physical.separate_scans(self.df, keys, combiners)
        else:
            out = {"native": physical.native, "two_pass": physical.two_pass, "hybrid": physical.hybrid}[program](self.df, keys, combiners, **options)
        for c in self.conditions:
            out = out.where(c)
        return out.orderBy(*keys) if ordered and keys else out

    def coarsen(self, keys: dict[str, Column]) -> DataFrame:
        """Coarser groups from finer groups' states: ``keys`` maps new names to expressions over the finer keys."""
        fine = physical.fold(physical.lift(self.df, list(self.keys), self.combiners), list(self.keys), self.combiners)
        states = [s.name for s in physical.states_of(self.combiners)]
        up = fine.select(*(c.alias(k) for k, c in keys.items()), *states)
        return physical.finish(physical.fold(up, list(keys), self.combiners, again=True), list(keys), self.combiners)


def group_query(df: DataFrame, keys: list[str], *combiners: Combiner) -> GroupQuery:
    return GroupQuery(df, tuple(keys), tuple(combiners))
