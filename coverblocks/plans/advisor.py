"""End to end: from a rule and a table to a scheme with its costs, as a report and as a relation."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame

from ..blocking.functions import BlockingFunction, exact_blocks
from ..costs import CostModel, ExactCosts, SampledCosts
from ..execute import match_pairs
from ..formula import Formula, absorb, close_levels
from ..sampling import CompositeCosts
from ..solvers import SolverReport, auto_cover, exact_cover, greedy_cover, merge_cover, per_clause_cover

SOLVERS = {"auto": auto_cover, "exact": exact_cover, "greedy": greedy_cover, "merge": merge_cover, "per_clause": per_clause_cover, "relaxed": lambda f, c: exact_cover(f, c, canonical=True, relax=True)}


@dataclass
class Plan:
    formula: Formula
    report: SolverReport
    costs: CostModel
    source: DataFrame | None = None

    def relation(self, spark) -> DataFrame:
        rows = [(self.report.solver, fid, attrs, float(cost), True) for fid, attrs, cost in self.report.rows(self.costs)]
        return spark.createDataFrame(rows, "solver string, fid int, attrs string, cost double, covers boolean")

    def run(self, df: DataFrame, key: str = "eid", predicates=None, functions=None) -> DataFrame:
        if df is self.source and isinstance(self.costs, CompositeCosts):
            df = self.costs.df  # the same rows with their bucket lists, which need not be made again
        return match_pairs(df, self.formula, self.report.scheme, predicates, functions, key)


def plan_blocking(df: DataFrame, formula: Formula, solver: str = "auto", levels: dict[str, str] | None = None, absorbed: bool = False, sampled: bool = False, key: str = "eid", functions: dict[str, BlockingFunction] | None = None, c: float = 16) -> Plan:
    """Choose a scheme for ``formula`` on ``df``. levels: high predicate -> medium one; absorbed: drop implied clauses first.

    functions: blocking functions of predicates that are not plain equality; costs are then those of composite
    functions, estimated from c times the root of the bucket sequence. 'relaxed' also tries parts of an intersection,
    as with overlapping buckets more predicates can cost more.
    """
    f = absorb(formula, levels) if absorbed else formula
    f = close_levels(f, levels) if levels else f
    if functions:
        costs = CompositeCosts(df, {a: functions.get(a) or exact_blocks(a) for a in f.attributes}, key, c)
    else:
        costs = SampledCosts(df, [key]) if sampled else ExactCosts(df)
    return Plan(f, SOLVERS[solver](f, costs), costs, df)
