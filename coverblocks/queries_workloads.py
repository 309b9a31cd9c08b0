"""Queries for the experiment workloads on the given tables."""

from __future__ import annotations

from contextlib import suppress
from functools import reduce
from itertools import combinations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .blocking import exact_blocks, grid_blocks, hamming_blocks, lsh_blocks, prefix_blocks
from .convert.rules import rules_to_formula
from .costs import ExactCosts, IndependentCosts, SampledCosts
from .execute import clusters, link_pairs, match_pairs, vector_pairs
from .formula import Formula, absorb, close_levels, covers
from .measures import matching_pairs_by_counting, union_signs
from .plans.advisor import plan_blocking
from .predicates import clause_col, p_exact, p_gram_hamming, p_within
from .queries_methods import QUERIES as METHODS, ORACLES as METHOD_SQL, RULES, duck_grams, forest_rule, rows, view
from .refine import link_counts
from .sampling import CompositeCosts
from .session import materialize
from .solvers.cover import _candidates
from .solvers import common_cover, exact_cover, greedy_cover, merge_cover, per_clause_cover
from .sqltwin import cost_select, costs_cte, lit, matches_by_counting, min_cover, name_of, pairs_sql, solver_ctes
from .views import view_sql
from .workloads import BIZ_LEVELS, BUSINESS, BUSINESS_SUGGESTED, DOC_LEVELS, MOVIE, RANDOM_RULES, TOY1, TOY1_PAGE, TOY2, copies_rule, frozen_rule, random_formula

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def put(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return put


def _min_total(view_name: str, formula: Formula) -> str:
    return f"(SELECT CAST(sum(cost) AS BIGINT) FROM ({min_cover(view_name, formula)}))"


def _toy(name: str, view_name: str, formula: Formula):
    """Costs of the per-clause, the common and the best scheme, and the matches below them all."""
    shared = frozenset.intersection(*formula.clauses)
    per = " + ".join(f"({cost_select(view_name, c)})" for c in formula.ordered())
    sql = (
        f"WITH {view_name} AS MATERIALIZED ({view_sql(view_name)}) "
        f"SELECT CAST({per} AS BIGINT) AS per_clause, ({cost_select(view_name, shared)}) AS common, {_min_total(view_name, formula)} AS best, CAST({matches_by_counting(view_name, formula)} AS BIGINT) AS pairs"
    )

    @query(name, sql)
    def _(spark, sf_dir):
        costs = ExactCosts(view(spark, sf_dir, view_name))
        return rows(spark, [(int(per_clause_cover(formula, costs).total), int(common_cover(formula, costs).total), int(exact_cover(formula, costs).total), matching_pairs_by_counting(formula, costs))], "per_clause long, common long, best long, pairs long")


_toy("w01_toy_rule_1", "part_e", TOY1)
_toy("w01b_toy_rule_1_pages", "page_e", TOY1_PAGE)
_toy("w02_toy_rule_2", "part_e", TOY2)
QUERIES["w03_covering_schemes"], ORACLES["w03_covering_schemes"] = METHODS["m05_scheme_cost"], METHOD_SQL["m05_scheme_cost"]
QUERIES["w04_witness"], ORACLES["w04_witness"] = METHODS["m02b_witness"], METHOD_SQL["m02b_witness"]
QUERIES["w05_hardness_gadget"], ORACLES["w05_hardness_gadget"] = METHODS["m21_vertex_gadget"], METHOD_SQL["m21_vertex_gadget"]
QUERIES["w06_product_rule"], ORACLES["w06_product_rule"] = METHODS["m06_product_vs_measured"], METHOD_SQL["m06_product_vs_measured"]


@query("w07_baseline_gap", "WITH c(cost) AS (SELECT CAST(sum(k * k) AS BIGINT) FROM (SELECT count(*) AS k FROM (SELECT p_brand AS key FROM part) GROUP BY key)) SELECT CAST(t AS INT) AS t, t * cost AS per_clause, cost AS best, CAST(t AS DOUBLE) AS ratio FROM c, range(1, 7) r(t)")
def _(spark, sf_dir):
    df = view(spark, sf_dir, "part_e").select("eid", F.col("b").alias("key"), *[F.col("b").alias(f"copy{i}") for i in range(1, 7)])
    costs, out = ExactCosts(df), []
    for t in range(1, 7):
        f, _ = copies_rule(t)
        base, best = per_clause_cover(f, costs), exact_cover(f, costs) if t > 1 else common_cover(Formula.of([{"key"}]), costs)
        out.append((t, int(base.total), int(best.total), float(base.total / best.total)))
    return rows(spark, out, "t int, per_clause long, best long, ratio double")


def _rule_table(view_name: str, formula: Formula, levels: dict, suggested=None, search: bool = True):
    """cost, matching pairs and their ratio by solver; without ``search`` only the schemes that need none."""

    def run(spark, sf_dir):
        closed = close_levels(formula, levels)
        small = close_levels(absorb(formula, levels), levels)
        used = {*closed.attributes, *[a for h in suggested or [] for a in h]}
        costs = ExactCosts(view(spark, sf_dir, view_name).select(*sorted(used)), settle=True)
        known = {"per_clause": closed.clauses, "per_clause_absorbed": small.clauses} | ({"suggested": suggested} if suggested else {})
        costs.prefetch([*union_signs(small), *union_signs(absorb(closed)), *[h for fs in known.values() for h in fs], *(_candidates(closed, "clauses") if search else [])])  # all at once
        pairs = matching_pairs_by_counting(closed, costs)
        totals = {k: sum(costs(h) for h in fs) for k, fs in known.items()}
        if suggested:
            assert covers(suggested, closed)
        if search:
            totals |= {"exact": exact_cover(closed, costs, canonical=True).total, "greedy": greedy_cover(closed, costs).total, "merge": merge_cover(closed, costs).total}
        return rows(spark, [(k, int(t), int(pairs), float(round(t / pairs, 6))) for k, t in totals.items()], "solver string, cost long, pairs long, ratio double")

    return run


def _rule_sql(view_name: str, formula: Formula, levels: dict, suggested=None, search: bool = True) -> str:
    """The same costs; the searches of the solvers run in SQL."""
    closed, small = close_levels(formula, levels), close_levels(absorb(formula, levels), levels)
    more = [*small.clauses, *map(frozenset, suggested or [])]
    total = lambda fs: "(SELECT sum(cost) FROM cost WHERE attrs IN (" + ", ".join(lit(name_of(h)) for h in fs) + "))"
    parts = [f"SELECT 'per_clause_absorbed', {total(small.ordered())}"]
    if suggested:
        parts.append(f"SELECT 'suggested', {total(map(frozenset, suggested))}")
    if search:
        head = solver_ctes(view_name, closed, more)
        parts.insert(0, "SELECT solver, total FROM solved")
    else:
        head = costs_cte(view_name, [*closed.clauses, *more])
        parts.insert(0, f"SELECT 'per_clause' AS solver, {total(closed.ordered())} AS total")
    return f"{head}, p AS (SELECT CAST({matches_by_counting(view_name, closed)} AS BIGINT) AS pairs), s(solver, total) AS ({' UNION ALL '.join(parts)}) SELECT solver, CAST(total AS BIGINT) AS cost, pairs, round(CAST(total AS DOUBLE) / pairs, 6) AS ratio FROM s, p"


for _name, _args in {"w08_business_rule": ("biz_e", BUSINESS, BIZ_LEVELS, BUSINESS_SUGGESTED), "w09_movie_rule": ("doc_e", MOVIE, DOC_LEVELS)}.items():
    query(_name, _rule_sql(*_args))(_rule_table(*_args))
for _name, _args in {"w08a_business_known_schemes": ("biz_e", BUSINESS, BIZ_LEVELS, BUSINESS_SUGGESTED), "w09a_movie_known_schemes": ("doc_e", MOVIE, DOC_LEVELS, None)}.items():
    query(_name, _rule_sql(*_args, search=False))(_rule_table(*_args, search=False))


def _solve_all(formula, costs, budget: float) -> dict:
    """All solvers; those that search stop at ``budget`` seconds and are then marked as not finished."""
    return {
        "per_clause": per_clause_cover(formula, costs),
        "merge": merge_cover(formula, costs),
        "exact": exact_cover(formula, costs, canonical=True, time_budget_s=budget),
        "greedy": greedy_cover(formula, costs, time_budget_s=budget),
    }


def _frozen_sql(s: int, k: int, what: str) -> str:
    f = frozen_rule(s, k)
    return f"({solver_ctes('line_e', f)}, n AS (SELECT CAST({matches_by_counting('line_e', f)} AS BIGINT) AS pairs) {what.format(s=s, k=k)})"


def _frozen_costs(spark, sf_dir):
    """Exact costs of everything that the frozen rules ask for, from one view that is written once."""
    costs = ExactCosts(view(spark, sf_dir, "line_e"), settle=True)
    rules = {x: frozen_rule(*x) for x in RANDOM_RULES}
    costs.prefetch([h for f in rules.values() for h in (*f.clauses, *union_signs(f))])
    return costs, rules


@query("w10_random_exact_rules", " UNION ALL ".join(_frozen_sql(s, k, "SELECT {s} AS s, {k} AS k, CAST((SELECT total FROM solved WHERE solver = 'per_clause') AS BIGINT) AS per_clause, pairs FROM n") for s, k in RANDOM_RULES))
def _(spark, sf_dir):
    costs, rules = _frozen_costs(spark, sf_dir)
    out = [(s, k, int(per_clause_cover(f, costs).total), int(matching_pairs_by_counting(f, costs))) for (s, k), f in rules.items()]
    return rows(spark, out, "s int, k int, per_clause long, pairs long")


@query("w10a_random_exact_solvers", " UNION ALL ".join(_frozen_sql(s, k, "SELECT {s} AS s, {k} AS k, solver, CAST(total AS BIGINT) AS cost, round(CAST(total AS DOUBLE) / pairs, 6) AS ratio, true AS finished FROM solved, n") for s, k in RANDOM_RULES))
def _(spark, sf_dir):
    costs, rules = _frozen_costs(spark, sf_dir)
    out = []
    for (s, k), f in rules.items():
        pairs = matching_pairs_by_counting(f, costs)
        out += [(s, k, name, int(r.total), float(round(r.total / pairs, 6)), r.finished) for name, r in _solve_all(f, costs, 60).items()]
    return rows(spark, out, "s int, k int, solver string, cost long, ratio double, finished boolean")


#: Trials of a random experiment, numbers of clauses, and seconds that a solver may search.
TRIALS, CLAUSES, BUDGET_S = 20, (2, 4, 6, 8, 10, 15, 20), 0.2
_SWEEP = "s int, k int, solver string, mean_ratio double, finished long, trials int"


def _swept(spark, rules: dict, costs, pairs_of) -> DataFrame:
    """Mean of cost to matching pairs by (s, k) and solver; ``finished`` counts the searches that ended in time."""
    total: dict = {}
    for (s, k, _), f in rules.items():
        pairs = max(1, pairs_of(f))
        for name, r in _solve_all(f, costs, BUDGET_S).items():
            total.setdefault((s, k, name), []).append((r.total / pairs, r.finished))
    return rows(spark, [(s, k, n, float(round(sum(x for x, _ in v) / len(v), 6)), sum(ok for _, ok in v), len(v)) for (s, k, n), v in sorted(total.items())], _SWEEP)


def _random_rules(alphas: dict, n: int, sizes, ks, trials: int) -> dict:
    out = {}
    for s in sizes:
        for k in ks:
            for t in range(trials):
                with suppress(ValueError):  # there are fewer clauses of that size than k
                    out[s, k, t] = random_formula(alphas, n, k, s, seed=10_000 * s + 100 * k + t)
    return out


def _exact_sweep(spark, sf_dir, sizes, ks):
    """Costs and matching pairs come from one cached sample."""
    df = materialize(view(spark, sf_dir, "line_e"), "view")
    ind = IndependentCosts.measured(df, _LINE)
    costs = SampledCosts(df, ["o", "p", "s", "ln", "q", "xb"], c=16, groups=3)
    rules = _random_rules(ind.alphas, ind.n, sizes, ks, TRIALS)
    costs.prefetch(x for k in range(1, len(_LINE) + 1) for x in combinations(_LINE, k))  # everything that any rule can ask for, in few jobs
    return _swept(spark, rules, costs, lambda f: matching_pairs_by_counting(f, costs))


_LINE = "o p s ln q d t rf ls sm xb".split()


@query("w10b_random_exact_sweep")
def _(spark, sf_dir):
    return _exact_sweep(spark, sf_dir, (3, 6, 9), CLAUSES)


_FUZZY_Q = 4
#: Literals of the fuzzy experiment: sets of 4-grams that differ in few places, lengths that are near, and equality.
_FUZZY = {
    "head": p_gram_hamming("n2", _FUZZY_Q, 12, "head"),
    "tail": p_gram_hamming("p2", _FUZZY_Q, 12, "tail"),
    "start": p_gram_hamming("n1", _FUZZY_Q, 4, "start"),
    "end": p_gram_hamming("p1", _FUZZY_Q, 4, "end"),
    "long": p_within(("r2",), 20.0, "long"),
    "src": p_exact("d2", "src"),
    "lang": p_exact("g1", "lang"),
    "size": p_exact("r1", "size"),
}
_FUZZY_COLUMNS = ("n1", "n2", "p1", "p2", "r2", "d2", "g1", "r1")


def _fuzzy_blocks() -> dict:
    return {
        "head": hamming_blocks("n2", _FUZZY_Q, 12, name="head"),
        "tail": hamming_blocks("p2", _FUZZY_Q, 12, name="tail"),
        "start": hamming_blocks("n1", _FUZZY_Q, 4, name="start"),
        "end": hamming_blocks("p1", _FUZZY_Q, 4, name="end"),
        "long": grid_blocks(["r2"], 20.0, name="long"),
        "src": exact_blocks("d2", name="src"),
        "lang": exact_blocks("g1", name="lang"),
        "size": exact_blocks("r1", name="size"),
    }


@query("w11_random_fuzzy_sweep")
def _(spark, sf_dir):
    """Random rules over fuzzy literals, solved on sampled costs of composite blocking functions.

    Matching pairs are verified ones: all clauses of all rules are run as one rule through one scheme, and each
    pair's satisfied literals are counted.
    """
    df = materialize(view(spark, sf_dir, "doc_e").select("eid", *_FUZZY_COLUMNS), "view")
    fs = _fuzzy_blocks()
    costs = CompositeCosts(df, fs, c=4, groups=3)
    costs.prefetch([[a] for a in fs])
    alphas = {a: min(1.0, costs([a]) / costs.n**2) for a in fs}
    rules = _random_rules(alphas, costs.n, (3, 6), (2, 4, 6, 8), TRIALS)
    every = absorb(Formula.of(c for f in rules.values() for c in f.clauses))
    costs.prefetch(x for k in range(1, len(fs) + 1) for x in combinations(sorted(fs), k))  # everything that any rule can ask for, in one job
    found = materialize(match_pairs(df, every, merge_cover(every, costs).scheme, _FUZZY, fs), "pairs")
    names = sorted(_FUZZY)
    x, y = df.alias("x"), df.alias("y")
    both = found.join(x, F.col("a") == F.col("x.eid")).join(y, F.col("b") == F.col("y.eid"))
    bits = sum((F.when(clause_col([n], _FUZZY), 1 << i).otherwise(0) for i, n in enumerate(names)), F.lit(0))
    masks = {int(r["m"]): int(r["count"]) for r in both.groupBy(bits.alias("m")).count().collect()}  # 2 ** 8 rows at most

    def pairs_of(f):
        own = [sum(1 << names.index(a) for a in c) for c in f.clauses]
        return costs.n + 2 * sum(k for m, k in masks.items() if any(m & c == c for c in own))

    return _swept(spark, rules, costs, pairs_of)


_PLANNED = Formula.of([{"head", "lang", "src"}, {"tail", "lang", "size"}, {"head", "tail", "long"}])


def _gram_gap(c: str, d: int) -> str:
    a, b = duck_grams(f"x.{c}", _FUZZY_Q), duck_grams(f"y.{c}", _FUZZY_Q)
    return f"len({a}) + len({b}) - 2 * len(list_intersect({a}, {b})) <= {d}"


@query(
    "w11a_planned_fuzzy_rule",
    f"WITH v AS MATERIALIZED ({view_sql('doc_e')}), p AS (SELECT x.eid AS a, y.eid AS b, x.g1 = y.g1 AS lang, x.d2 = y.d2 AS src, x.r1 = y.r1 AS size, abs(x.r2 - y.r2) <= 20 AS long, {_gram_gap('n2', 12)} AS head, {_gram_gap('p2', 12)} AS tail FROM v x JOIN v y ON x.eid < y.eid) SELECT a, b FROM p WHERE (head AND lang AND src) OR (tail AND lang AND size) OR (head AND tail AND long)",
)
def _(spark, sf_dir):
    """A fuzzy rule planned on sampled composite costs, then run and verified."""
    df = materialize(view(spark, sf_dir, "doc_e").select("eid", *_FUZZY_COLUMNS), "view")
    fs = _fuzzy_blocks()
    plan = plan_blocking(df, _PLANNED, solver="relaxed", functions=fs)
    return plan.run(df, predicates=_FUZZY, functions=fs)


@query("w12_small_k")
def _(spark, sf_dir):
    return _exact_sweep(spark, sf_dir, (3, 6, 9), range(2, 9))


@query("w13_solver_scaling")
def _(spark, sf_dir):
    """Work of each solver as the number of clauses grows to 20; product costs, so only the search is seen."""
    df, out = materialize(view(spark, sf_dir, "line_e"), "view"), []
    ind = IndependentCosts.measured(df, _LINE)
    for t in range(2, 21, 2):
        f = random_formula(ind.alphas, ind.n, t, 6, seed=t)
        for name, solve in (
            ("exact", lambda f, c: exact_cover(f, c, time_budget_s=2)),
            ("canonical", lambda f, c: exact_cover(f, c, canonical=True, time_budget_s=2)),
            ("greedy", lambda f, c: greedy_cover(f, c, time_budget_s=2)),
            ("merge", merge_cover),
            ("merge_naive", lambda f, c: merge_cover(f, c, heap=False)),
        ):
            costs = IndependentCosts(ind.alphas, ind.n)
            r = solve(f, costs)
            out.append((t, name, int(r.subsets + r.rounds), int(costs.requested), r.finished))
    return rows(spark, out, "t int, solver string, work long, costs_requested long, finished boolean")


QUERIES["w14_sampling_accuracy"] = METHODS["c10_estimation_error"]


@query("w15_composite_costs")
def _(spark, sf_dir):
    docs = view(spark, sf_dir, "doc_e").select("eid", "n2", "g1")
    fs = {"head": prefix_blocks("n2", 4, 0.7, name="head"), "lang": exact_blocks("g1", name="lang")}
    cust = view(spark, sf_dir, "cust_e").select("eid", "acctbal", "mktsegment")
    gs = {"grid": grid_blocks(["acctbal"], 50.0, name="grid"), "segment": exact_blocks("mktsegment", name="segment")}
    out = []
    for name, df, functions in (("doc_e", docs, fs), ("cust_e", cust, gs)):
        exact, est = CompositeCosts(df, functions), CompositeCosts(df, functions, c=16, method="reject" if name == "cust_e" else "weighted")
        out.append((name, int(exact(functions)), float(est(functions))))
    return rows(spark, out, "view string, exact_cost long, est double")


@query("w16_forest_to_rule")
def _(spark, sf_dir):
    """The rule, the monotonicity violations, and how many labelled pairs the rule and the forest agree on."""
    pairs, model, f, minimal = forest_rule(spark, sf_dir)
    names = ["head", "tail", "size", "lang"]
    hit = F.lit(False)
    for m in minimal:
        one = F.lit(True)
        for n, v in zip(names, m):
            one = one & (F.col(n) >= v)
        hit = hit | one
    scored = model.transform(pairs).withColumn("rule", hit.cast("double"))
    return scored.agg(F.count(F.lit(1)).alias("pairs"), F.sum(F.col("rule").cast("long")).alias("candidates"), F.sum((F.col("prediction") * F.col("rule")).cast("long")).alias("verified"), F.sum((F.col("prediction") > F.col("rule")).cast("long")).alias("missed"))


_RULE_F = rules_to_formula(RULES)[0]


@query("w17_weighted_rules", f"WITH RECURSIVE pairs AS ({pairs_sql('page_e', Formula.of([{'host', 'title'}, {'num', 'title'}]))}), e AS (SELECT a AS u, b AS v FROM pairs UNION SELECT b, a FROM pairs), r(u, v) AS (SELECT u, v FROM e UNION SELECT r.u, e.v FROM r JOIN e ON r.v = e.u), c AS (SELECT u AS eid, least(u, min(v)) AS cid FROM r GROUP BY u) SELECT cid, count(*) AS members FROM c GROUP BY cid")
def _(spark, sf_dir):
    from .convert.rules import Rule

    rules = [Rule((("sim", "host"), ("sim", "title"))), Rule((("sim", "num"), ("sim", "title"))), Rule((("match", "xy"), ("match", "yz")), 2.0)]
    f, transitive = rules_to_formula(rules)
    df = view(spark, sf_dir, "page_e")
    assert transitive
    found = match_pairs(df, f, merge_cover(f, ExactCosts(df)).scheme)
    return clusters(found).groupBy("cid").agg(F.count(F.lit(1)).alias("members"))


_CUST = {"near": p_within(("acctbal",), 20.0, "near"), "seg": p_exact("mktsegment", "seg"), "nat": p_exact("nationkey", "nat")}
_CUST_RULE = Formula.of([{"near", "nat", "seg"}])


@query("w18_fuzzy_spatial", f"WITH c AS ({view_sql('cust_e')}) SELECT x.eid AS a, y.eid AS b FROM c x JOIN c y ON x.nationkey = y.nationkey AND x.mktsegment = y.mktsegment AND x.eid < y.eid AND (x.acctbal - y.acctbal) * (x.acctbal - y.acctbal) <= 400.0")
def _(spark, sf_dir):
    fs = {"near": grid_blocks(["acctbal"], 20.0, name="near"), "seg": exact_blocks("mktsegment", name="seg"), "nat": exact_blocks("nationkey", name="nat")}
    return match_pairs(view(spark, sf_dir, "cust_e"), _CUST_RULE, [{"near", "nat"}], _CUST, fs)


@query("w18a_vector_lsh_completeness")
def _(spark, sf_dir):
    """Share of the pairs of cosine 0.8 or more, with one label, that hashed bands find."""
    df = view(spark, sf_dir, "vec_e")
    dim = df.select(F.size("embedding")).first()[0]
    truth = vector_pairs(df, [{"label"}], 0.8)
    fs = {"close": lsh_blocks("embedding", dim, bands=16, rows=5, name="close")}
    found = vector_pairs(df, [{"close", "label"}], 0.8, fs)
    n = truth.count()
    return rows(spark, [(n, k := found.count(), float(round(k / n, 6)) if n else 1.0)], "matches long, found long, completeness double")


_FEEDS = Formula.of([{"n1", "st1", "z1", "no2"}, {"c2", "di2", "z2"}])
_KEYS = ("ok", "ln", "pk", "sk")


@query("w19_two_feeds", f"WITH biz_e AS MATERIALIZED ({view_sql('biz_e')}), a AS (SELECT *, 0 AS z FROM biz_e WHERE feed = 'A'), b AS (SELECT * FROM biz_e WHERE feed = 'B'), p AS (SELECT a.ok AS aok, a.ln AS aln, a.pk AS apk, a.sk AS ask, b.ok, b.ln, b.pk, b.sk FROM a JOIN b ON a.n1 = b.n1 AND a.st1 = b.st1 AND a.z1 = b.z1 AND a.no2 = b.no2 UNION SELECT a.ok, a.ln, a.pk, a.sk, b.ok, b.ln, b.pk, b.sk FROM a JOIN b ON a.c2 = b.c2 AND a.di2 = b.di2 AND a.z2 = b.z2) SELECT count(*) AS pairs, count(*) FILTER (aok = ok AND aln = ln AND apk = pk AND ask = sk) AS true_pairs FROM p")
def _(spark, sf_dir):
    df = materialize(view(spark, sf_dir, "biz_e").select((F.col("feed") == "B").alias("in_b"), *_KEYS, *_FEEDS.attributes), "view")
    return rows(spark, [feed_pairs(df)], "pairs long, true_pairs long")


def feed_pairs(df: DataFrame) -> tuple[int, int]:
    """Pairs of keys of the two feeds that match, and those of one key. Rows are counted, not paired, but for keys with several values."""
    pairs, true, odd = link_counts(df, "in_b", _FEEDS.ordered(), union_signs(absorb(_FEEDS)), list(_KEYS), df.count())
    if odd.isEmpty():
        return pairs, true
    same = reduce(lambda a, b: a & b, [F.col(k).eqNullSafe(F.col(f"k{i}")) for i, k in enumerate(_KEYS)])
    df = df.withColumn("eid", F.struct(*_KEYS))
    some, plain = df.join(odd, same, "left_semi"), df.join(odd, same, "left_anti")
    link = lambda a, b: link_pairs(a.where("NOT in_b"), b.where("in_b"), _FEEDS, _FEEDS.clauses)
    own = F.coalesce((F.col("a") == F.col("b")) & reduce(lambda x, y: x & y, [F.col(f"a.{k}").isNotNull() for k in _KEYS]), F.lit(False))
    r = link(some, df).unionByName(link(plain, some)).distinct().agg(F.count(F.lit(1)).alias("n"), F.coalesce(F.sum(own.cast("long")), F.lit(0)).alias("t")).first()
    return pairs + r["n"], true + r["t"]


_NULLS = Formula.of([{"quality", "toxic", "g1", "d2"}])


@query("w20_missing_values", f"WITH doc_e AS ({view_sql('doc_e')}) SELECT ({cost_select('doc_e', {'quality', 'toxic', 'g1', 'd2'})}) AS cost, (SELECT count(*) FROM doc_e WHERE quality IS NULL) AS missing, (SELECT count(*) FROM doc_e x JOIN doc_e y ON x.quality = y.quality AND x.toxic = y.toxic AND x.g1 = y.g1 AND x.d2 = y.d2 AND x.eid < y.eid) AS pairs")
def _(spark, sf_dir):
    df = view(spark, sf_dir, "doc_e")
    return rows(spark, [(int(ExactCosts(df)(["quality", "toxic", "g1", "d2"])), df.where("quality IS NULL").count(), match_pairs(df, _NULLS, _NULLS.clauses).count())], "cost long, missing long, pairs long")
