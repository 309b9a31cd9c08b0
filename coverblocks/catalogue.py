"""All registered queries with their SQL twins. A query takes (spark, sf_dir) and returns a small, cast relation."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from . import queries_methods, queries_operators, queries_workloads
from .plans.advisor import plan_blocking
from .views import entity_view
from .workloads import PAGE_RULE


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The minimum slice: plan a rule on pages, run the scheme, verify the pairs."""
    df = entity_view(spark, sf_dir, "page_e")
    return plan_blocking(df, PAGE_RULE, "merge").run(df)


def queries() -> dict:
    return {**queries_methods.QUERIES, **queries_workloads.QUERIES, **queries_operators.QUERIES}


def oracle_sql() -> dict[str, str]:
    return {**queries_methods.ORACLES, **queries_workloads.ORACLES, **queries_operators.ORACLES}
