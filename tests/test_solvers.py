import random
from math import log

from hypothesis import given, settings
from hypothesis import strategies as st

from coverblocks.convert.forest import blackbox_to_formula
from pyspark.sql import functions as F

from coverblocks.costs import ExactCosts, FixedCosts, IndependentCosts, SampledCosts, poisson_count
from coverblocks.formula import Formula, covers
from coverblocks.measures import matching_pairs_by_counting, matching_pairs_ordered
from coverblocks.solvers import auto_cover, brute_force_cover, exact_cover, greedy_cover, merge_cover, per_clause_cover
from coverblocks.views import entity_view
from coverblocks.workloads import BIZ_LEVELS, BUSINESS, DOC_LEVELS, GRAPHS, MOVIE, PAGE_RULE, TOY1, TOY2, copies_rule, frozen_rule, gadget_optimum, pairwise_table, random_formula, smallest_vertex_cover
from conftest import MIDDLE, SMALL


def partition_costs(seed, attrs):
    """Costs of all attribute sets on a random small table, so that more attributes never cost more."""
    r = random.Random(seed)
    table = [[r.randrange(3) for _ in attrs] for _ in range(30)]
    costs = {}
    for m in range(1 << len(attrs)):
        s = [i for i in range(len(attrs)) if m >> i & 1]
        sizes = {}
        for row in table:
            k = tuple(row[i] for i in s)
            sizes[k] = sizes.get(k, 0) + 1
        costs[frozenset(attrs[i] for i in s)] = sum(v * v for v in sizes.values())
    return FixedCosts(costs)


@settings(max_examples=60, deadline=None)
@given(st.integers(0, 10**6), st.sets(st.frozensets(st.sampled_from("abcde"), min_size=1, max_size=3), min_size=1, max_size=5))
def test_solvers_against_enumeration(seed, clauses):
    f, costs = Formula.of(clauses), partition_costs(seed, list("abcde"))
    best = brute_force_cover(f, costs, "clauses").total
    assert best == brute_force_cover(f, costs, "attributes").total
    exact = exact_cover(f, costs)
    assert exact.total == best == exact_cover(f, costs, canonical=True).total == exact_cover(f, costs, relax=True).total
    base, greedy = per_clause_cover(f, costs), greedy_cover(f, costs)
    naive, heap = merge_cover(f, costs, heap=False), merge_cover(f, costs, heap=True)
    assert naive.total == heap.total and naive.steps == heap.steps
    t = len(clauses)
    assert best <= base.total <= t * best
    assert best <= greedy.total <= (1 + log(t)) * best + 1e-9
    assert best <= heap.total <= base.total
    for r in (exact, base, greedy, heap):
        assert covers(r.scheme, f)


def test_overlapping_buckets_need_the_relaxed_search():
    f = Formula.of([{"f", "g"}])
    costs = FixedCosts({("f",): 8, ("g",): 8, ("f", "g"): 16, (): 100})
    assert exact_cover(f, costs).total == 16 and exact_cover(f, costs, relax=True).total == 8


def test_gadgets():
    for t, edges in GRAPHS.values():
        assert gadget_optimum(t, edges)[1] == smallest_vertex_cover(t, edges)


def test_fixture_costs(spark):
    view = lambda n: entity_view(spark, MIDDLE, n)
    for name, f, base, best in (("part_e", TOY1, 51654, 51654), ("part_e", TOY2, 41246, 41246), ("page_e", PAGE_RULE, 1438, 862), ("doc_e", MOVIE, 12138, 4592)):
        costs = ExactCosts(view(name))
        from coverblocks.formula import close_levels

        g = close_levels(f, DOC_LEVELS) if name == "doc_e" else f
        assert per_clause_cover(g, costs).total == base and exact_cover(g, costs, canonical=True).total == best
    assert matching_pairs_ordered(view("page_e"), PAGE_RULE) == 610 == matching_pairs_by_counting(PAGE_RULE, ExactCosts(view("page_e")))


def test_business_fixture(spark):
    from coverblocks.formula import close_levels

    costs, f = ExactCosts(entity_view(spark, SMALL, "biz_e")), close_levels(BUSINESS, BIZ_LEVELS)
    assert per_clause_cover(f, costs).total == 102451 and matching_pairs_by_counting(f, costs) == 11972
    assert exact_cover(f, costs, canonical=True).total == greedy_cover(f, costs).total == merge_cover(f, costs).total == 20440


def test_random_rule_fixture(spark):
    costs = ExactCosts(entity_view(spark, MIDDLE, "line_e"))
    for (s, k), want in {(6, 4): (240010, 120566, 60010), (9, 8): (480000, 120000, 60000)}.items():
        f = frozen_rule(s, k)
        assert (per_clause_cover(f, costs).total, exact_cover(f, costs, canonical=True).total, matching_pairs_by_counting(f, costs)) == want


def test_sampling_and_products(spark):
    df = entity_view(spark, MIDDLE, "line_e")
    exact = ExactCosts(df)
    assert exact({"p", "rf"}) == 660720
    for scheme in ("bernoulli", "draws"):
        est = SampledCosts(df, ["o", "p", "s", "ln", "q", "xb"], c=16, scheme=scheme)
        again = SampledCosts(df, ["o", "p", "s", "ln", "q", "xb"], c=16, scheme=scheme)
        assert abs(est({"p", "rf"}) / 660720 - 1) < 0.15 and est({"p", "rf"}) == again({"p", "rf"})
    t = pairwise_table(spark, 13, 3)
    e = ExactCosts(t)
    assert e(["c0"]) == 13**4 // 13 and e(["c0", "c2"]) == 13**2
    ind = IndependentCosts.measured(t, ["c0", "c1", "c2"])
    assert abs(ind(["c0", "c1"]) - e(["c0", "c1"])) < 1e-6


def test_copies_reach_the_bound():
    f, names = copies_rule(4)
    costs = FixedCosts({tuple(sorted(s)): 50 for s in [{"key"}, *({"key", c} for c in names)]} | {(): 100})
    assert per_clause_cover(f, costs).total == 4 * exact_cover(f, costs).total


def test_random_rules_prefer_cheap_clauses():
    alphas = {a: 0.001 if a in "abc" else 0.9 for a in "abcdef"}
    f = random_formula(alphas, 10_000, 3, 3, seed=1)
    assert len(f.clauses) == 3 and all(len(c) == 3 and c & set("abc") for c in f.clauses)
    assert f == random_formula(alphas, 10_000, 3, 3, seed=1)


def test_black_box_is_rebuilt_from_minimal_vectors():
    truth = lambda v: v[0] >= 2 and v[1] >= 1 or v[2] >= 1
    f, minimal = blackbox_to_formula(lambda vs: [truth(v) for v in vs], {"a": 2, "b": 2, "c": 1})
    assert f == Formula.of([{"a_2", "b_1"}, {"c_1"}]) and sorted(minimal) == [(0, 0, 1), (2, 1, 0)]


def test_auto_picks_by_size():
    costs = partition_costs(3, list("abcdef"))
    assert auto_cover(Formula.of([{"a"}, {"b"}]), costs).solver == "exact_canonical"


def test_poisson_counts_have_no_bound(spark):
    df = spark.range(3000)
    for mean in (0.2, 3.0, 30.0, 75.5):
        m, v = df.select(poisson_count(mean, ["id"], 4).alias("m")).agg(F.avg("m"), F.variance("m")).first()
        assert abs(m / mean - 1) < 0.15 and abs(v / mean - 1) < 0.25
    per_row = df.select("id", poisson_count(F.col("id") % 50, ["id"], 4).alias("m")).groupBy((F.col("id") % 50).alias("k")).agg(F.avg("m").alias("m")).collect()
    assert all(abs(r["m"] - r["k"]) < 6 for r in per_row) and sum(r["m"] for r in per_row if r["k"] == 0) == 0


def test_estimates_where_values_are_missing_and_names_clash(spark):
    df = spark.range(10_000).select("id", F.when(F.col("id") % 20 == 0, F.col("id")).alias("k"), (F.col("id") % 2).alias("cost"), (F.col("id") % 5).alias("a b"))
    exact = ExactCosts(df)
    exact.prefetch([["k"], ["cost"], ["a b", "cost"]])
    assert exact(["k"]) == 500 and exact(["cost"]) == 2 * 5000**2 and exact(["a b", "cost"]) == 10 * 1000**2
    for scheme in ("bernoulli", "draws"):
        est = SampledCosts(df, ["id"], c=20, scheme=scheme)
        est.prefetch([["k"], ["cost"], ["a b", "cost"]])
        assert abs(est(["k"]) / 500 - 1) < 0.35 and abs(est(["cost"]) / exact(["cost"]) - 1) < 0.1 and abs(est(["a b", "cost"]) / exact(["a b", "cost"]) - 1) < 0.2


def test_widening_goes_on_until_the_error_is_met(spark):
    df = spark.range(4000).select("id", (F.col("id") % 40).alias("u"))
    est = SampledCosts(df, ["id"], c=1).widen(0.05, [["u"]])
    assert est.c > 1 and abs(est(["u"]) / ExactCosts(df)(["u"]) - 1) < 0.2


def test_matching_pairs_of_many_clauses():
    from coverblocks.measures import union_signs

    names = "abcdefgh"
    f = Formula.of({names[i % 8], names[(i * 3 + 1) % 8], names[(i * 5 + 2) % 8]} for i in range(24))
    signs = union_signs(f)
    for mask in range(256):  # the signs of all unions inside a set of agreeing attributes add up to one if a clause holds
        held = {names[i] for i in range(8) if mask >> i & 1}
        assert sum(s for u, s in signs.items() if u <= held) == int(any(c <= held for c in f.clauses))
