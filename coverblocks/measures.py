"""Cost and accuracy measures of schemes and solvers."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .costs import CostModel, ExactCosts, SampledCosts
from .execute import candidates, distinct_pairs, match_pairs
from .formula import Formula, absorb


def matching_pairs_ordered(df: DataFrame, formula: Formula, key: str = "eid") -> int:
    """Ordered pairs, self pairs included, that the rule accepts: a lower bound of every covering scheme's cost."""
    twice = 2 * match_pairs(df, formula, formula.clauses, key=key).count()
    own = None
    for c in formula.clauses:
        full = F.lit(True)
        for a in c:
            full = full & F.col(a).isNotNull()
        own = full if own is None else own | full
    return twice + df.where(own).count()


def union_signs(formula: Formula) -> dict[frozenset, int]:
    """Signed counts of the unions of clause sets, for inclusion and exclusion; zeros are left out.

    Clauses are added one by one and equal unions are kept once, so the work is bounded by the number of
    different unions and not by the number of clause sets.
    """
    signs: dict[frozenset, int] = {}
    for c in formula.ordered():
        new = {c: 1}
        for u, s in signs.items():
            new[u | c] = new.get(u | c, 0) - s
        for u, s in new.items():
            signs[u] = signs.get(u, 0) + s
    return {u: s for u, s in signs.items() if s}


def matching_pairs_by_counting(formula: Formula, costs: CostModel) -> int:
    """The same number for exact predicates without a join: inclusion and exclusion over sets of clauses.

    Pairs that satisfy several clauses agree on their union, so each term is the cost of one hash function. A
    clause that holds another one adds nothing and is dropped first. On a sample each group's sum is taken
    before the median.
    """
    signs = union_signs(absorb(formula))
    costs.prefetch(signs)
    if isinstance(costs, SampledCosts):
        return round(costs.signed(signs))
    return int(sum(s * costs(u) for u, s in signs.items()))


def reduction_ratio(compared: int, n: int) -> float:
    """1 - compared / all unordered pairs."""
    return 1 - compared / (n * (n - 1) / 2) if n > 1 else 0.0


def pair_measures(df: DataFrame, formula: Formula, scheme, functions=None, predicates=None, key: str = "eid") -> dict[str, float]:
    """candidates, distinct, matches, precision, duplication, completeness, reduction of one scheme, from real pairs."""
    n = df.count()
    rows = candidates(df, scheme, functions, key)
    total, distinct = rows.count(), distinct_pairs(df, scheme, functions, key).count()
    truth = match_pairs(df, formula, formula.clauses, predicates, functions, key)
    found = truth.join(distinct_pairs(df, scheme, functions, key), ["a", "b"], "left_semi").count()
    matches = truth.count()
    return {
        "candidates": total,
        "distinct": distinct,
        "matches": matches,
        "precision": matches / distinct if distinct else 1.0,
        "duplication": total / distinct if distinct else 1.0,
        "completeness": found / matches if matches else 1.0,
        "reduction": reduction_ratio(distinct, n),
    }


def estimation_error(estimate: CostModel, exact: ExactCosts, sets) -> dict[frozenset, float]:
    return {frozenset(s): abs(estimate(s) / exact(s) - 1) for s in sets}


def bucket_profile(df: DataFrame, attrs) -> DataFrame:
    """(buckets, largest, median, p99) of the sizes of one hash function's buckets: a look at skew."""
    from .costs import bucket_sizes

    sizes = bucket_sizes(df, attrs)
    return sizes.agg(
        F.count(F.lit(1)).alias("buckets"),
        F.max("bucket_size").alias("largest"),
        F.percentile_approx("bucket_size", 0.5, 10000).alias("median"),
        F.percentile_approx("bucket_size", 0.99, 10000).alias("p99"),
    )
