"""Queries for the methods, baselines and measures."""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import functions as F

from .blocking import compose, exact_blocks, gram_blocks, grid_blocks, hamming_blocks, lsh_blocks, prefix_blocks, table_blocks
from .convert.forest import blackbox_to_formula, forest_decider, monotonicity_violations, train_forest
from .convert.rules import Rule, rules_to_formula
from .costs import ExactCosts, IndependentCosts, SampledCosts, bucket_sizes, cost_frame
from .execute import all_pairs, clusters, distinct_pairs, link_pairs, match_classes, match_pairs, twins, uncovered_counts
from .formula import Formula, absorb, close_levels, covers, witness
from .functions.text import gram_set
from .measures import matching_pairs_by_counting, pair_measures, union_signs
from .plans.advisor import plan_blocking
from .predicates import formula_col
from .sampling import CompositeCosts, sample_buckets
from .solvers import brute_force_cover, common_cover, exact_cover, fixed_scheme, greedy_cover, merge_cover, per_clause_cover
from .sqltwin import _functions_cte, greedy_sql, merge_ctes, merge_sql, merged_scheme_sql, solver_ctes, cost_select, costs_cte, lit, matches_by_counting, min_cover, name_of, pairs_sql
from .views import entity_view, view_sql
from .workloads import BIZ_LEVELS, BUSINESS, DOC_LEVELS, EQ1, EQ1_SCHEMES, MOVIE, ORDER_RULE, PAGE_RULE, TOY1, TOY2, gadget_optimum, pairwise_columns, random_formula, smallest_vertex_cover, state_graphs

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def put(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return put


def view(spark, sf_dir, name):
    return entity_view(spark, sf_dir, name)


def rows(spark, data, schema):
    return spark.createDataFrame(data, schema)


BROKEN = [{"n", "r"}, {"r", "b", "t"}]
LINE_SETS = [{"p", "rf"}, {"p", "s"}, {"s"}, {"o"}, {"p", "s", "q"}]
ORD_SETS = [{"c"}, {"s"}, {"p"}, {"d"}, {"tp"}]
ORD_PAIRS = [set(x) for x in combinations(["c", "s", "p", "d"], 2)] + [{"s", "p", "d"}]


def long_cost(df):
    return df.select("attrs", F.col("cost").cast("long").alias("cost"))


# covering tests ------------------------------------------------------------------------------------------
_SCHEMES = {**EQ1_SCHEMES, "broken": BROKEN}


def _twins_sql(formula: Formula) -> str:
    """eid, clause, x_.. and y_..: every row with a made partner for each clause, which agrees with it there and nowhere else."""
    names = formula.attributes
    one = lambda c: f"SELECT eid, {lit(name_of(c))} AS clause, " + ", ".join(f"CAST({a} AS VARCHAR) AS x_{a}, " + (f"CAST({a} AS VARCHAR)" if a in c else f"'not ' || CAST({a} AS VARCHAR)") + f" AS y_{a}" for a in names) + " FROM v WHERE " + " AND ".join(f"{a} IS NOT NULL" for a in names)
    return f"WITH v AS ({view_sql('part_e')}), tw AS ({' UNION ALL '.join(one(c) for c in formula.ordered())})"


def _met_sql(scheme) -> str:
    return "(" + " OR ".join("(" + " AND ".join(f"x_{a} = y_{a}" for a in sorted(h)) + ")" for h in scheme) + ")"


@query("m02_covers_eq1", _twins_sql(EQ1) + " " + " UNION ALL ".join(f"SELECT {lit(k)} AS scheme, coalesce(bool_and({_met_sql(h)}), true) AS covers FROM tw" for k, h in sorted(_SCHEMES.items())))
def _(spark, sf_dir):
    """Whether every row of the table meets its partner of every clause, which is what covering means."""
    met = twins(view(spark, sf_dir, "part_e"), EQ1)
    names = sorted(_SCHEMES)
    got = met.agg(*[F.coalesce(F.bool_and(formula_col(Formula.of(_SCHEMES[k]))), F.lit(True)).alias(f"c{i}") for i, k in enumerate(names)])
    each = F.explode(F.array(*[F.struct(F.lit(k).alias("scheme"), F.col(f"c{i}").alias("covers")) for i, k in enumerate(names)])).alias("r")
    return got.select(each).select("r.scheme", "r.covers")


def _uncovered_sql() -> str:
    part = pairs_sql("part_e", EQ1)
    out = []
    for k, scheme in sorted(_SCHEMES.items()):
        same = " OR ".join("(" + " AND ".join(f"x.{a} = y.{a}" for a in sorted(h)) + ")" for h in scheme)
        out.append(f"SELECT {lit(k)} AS scheme, count(*) AS n_uncovered FROM m JOIN part_e x ON x.eid = m.a JOIN part_e y ON y.eid = m.b WHERE NOT coalesce({same}, false)")
    head, body = part.split(") SELECT", 1)
    return f"{head}), m AS (SELECT{body}) " + " UNION ALL ".join(out)


@query("m02a_uncovered_pairs", _uncovered_sql())
def _(spark, sf_dir):
    return uncovered_counts(view(spark, sf_dir, "part_e"), EQ1, _SCHEMES)


@query("m02b_witness", _twins_sql(EQ1) + f" SELECT eid, clause, y_b AS b, y_n AS n, y_r AS r, y_t AS t FROM tw WHERE NOT {_met_sql(BROKEN)}")
def _(spark, sf_dir):
    """For every row a record that matches it and shares no bucket of the broken scheme with it."""
    assert witness(BROKEN, EQ1)
    met = twins(view(spark, sf_dir, "part_e"), EQ1)
    return met.where(~formula_col(Formula.of(BROKEN))).select("eid", "clause", "y.b", "y.n", "y.r", "y.t")


# hash functions and costs --------------------------------------------------------------------------------
@query("m03_hash_buckets_part", f"SELECT b, t, count(*) AS bucket_size FROM ({view_sql('part_e')}) GROUP BY b, t")
def _(spark, sf_dir):
    return bucket_sizes(view(spark, sf_dir, "part_e"), ["b", "t"])


@query("m03a_empty_hash", f"WITH part_e AS ({view_sql('part_e')}) SELECT ({cost_select('part_e', ())}) AS cost")
def _(spark, sf_dir):
    return rows(spark, [(int(ExactCosts(view(spark, sf_dir, "part_e"))(())),)], "cost long")


@query("m04_cost_exact_line", costs_cte("line_e", LINE_SETS) + " SELECT attrs, cost FROM cost")
def _(spark, sf_dir):
    return long_cost(cost_frame(view(spark, sf_dir, "line_e"), LINE_SETS))


@query("m04a_cost_unordered", costs_cte("line_e", LINE_SETS, "unordered") + " SELECT attrs, cost FROM cost")
def _(spark, sf_dir):
    return long_cost(cost_frame(view(spark, sf_dir, "line_e"), LINE_SETS, "unordered"))


_BIZ_SETS = [{"n2"}, {"n1", "c2"}, {"c2", "z2"}, {"n1", "no1", "z1", "z2"}, {"st2", "ci2"}]


@query("m04b_costs_grouping_sets", costs_cte("biz_e", _BIZ_SETS) + " SELECT attrs, cost FROM cost")
def _(spark, sf_dir):
    return long_cost(cost_frame(view(spark, sf_dir, "biz_e"), _BIZ_SETS))


@query("m05_scheme_cost", costs_cte("part_e", [h for s in EQ1_SCHEMES.values() for h in s]) + " SELECT scheme, CAST(sum(cost) AS BIGINT) AS cost FROM (VALUES " + ", ".join(f"({lit(k)}, {lit(name_of(h))})" for k, s in EQ1_SCHEMES.items() for h in s) + ") t(scheme, attrs) JOIN cost USING (attrs) GROUP BY scheme")
def _(spark, sf_dir):
    costs = ExactCosts(view(spark, sf_dir, "part_e"))
    costs.prefetch([h for s in EQ1_SCHEMES.values() for h in s])
    return rows(spark, [(k, sum(costs(h) for h in s)) for k, s in EQ1_SCHEMES.items()], "scheme string, cost long")


_N_ORD = "(SELECT count(*) FROM ord_e)"


@query("m06_alpha_orders", costs_cte("ord_e", ORD_SETS) + f" SELECT attrs, round(cost / ({_N_ORD} * CAST({_N_ORD} AS DOUBLE)), 9) AS alpha FROM cost")
def _(spark, sf_dir):
    df = view(spark, sf_dir, "ord_e")
    return cost_frame(df, ORD_SETS).crossJoin(df.agg(F.count(F.lit(1)).cast("double").alias("n"))).select("attrs", F.round(F.col("cost").cast("double") / (F.col("n") * F.col("n")), 9).alias("alpha"))


def _product_sql() -> str:
    parts = []
    for s in ORD_PAIRS:
        prod = " * ".join(f"(SELECT cost / ({_N_ORD} * CAST({_N_ORD} AS DOUBLE)) FROM cost WHERE attrs = {lit(a)})" for a in sorted(s))
        parts.append(f"SELECT {lit(name_of(s))} AS attrs, round({prod}, 9) AS product, round((SELECT cost FROM cost WHERE attrs = {lit(name_of(s))}) / ({_N_ORD} * CAST({_N_ORD} AS DOUBLE)), 9) AS measured")
    return costs_cte("ord_e", [*ORD_SETS, *ORD_PAIRS]) + " " + " UNION ALL ".join(parts)


@query("m06_product_vs_measured", _product_sql())
def _(spark, sf_dir):
    df = view(spark, sf_dir, "ord_e")
    exact = ExactCosts(df)
    exact.prefetch([*ORD_SETS, *ORD_PAIRS])
    ind = IndependentCosts({a: exact([a]) / exact.n**2 for s in ORD_SETS for a in s}, exact.n)
    return rows(spark, [(name_of(s), round(ind(s) / exact.n**2, 9), round(exact(s) / exact.n**2, 9)) for s in ORD_PAIRS], "attrs string, product double, measured double")


# solvers ------------------------------------------------------------------------------------------------
def scheme_rows(spark, report, costs):
    return rows(spark, [(fid, attrs, int(c)) for fid, attrs, c in report.rows(costs)], "fid int, attrs string, cost long")


def _solver(name, view_name, formula, solve, sql):
    @query(name, sql)
    def _(spark, sf_dir):
        costs = ExactCosts(view(spark, sf_dir, view_name))
        return scheme_rows(spark, solve(formula, costs), costs)


_solver("m07_bruteforce_part", "part_e", TOY1, lambda f, c: brute_force_cover(f, c, "attributes"), min_cover("part_e", TOY1, "attributes"))
_solver("m07a_clause_space", "part_e", TOY1, lambda f, c: brute_force_cover(f, c, "clauses"), min_cover("part_e", TOY1, "clauses"))
_solver("m08_exact_page", "page_e", PAGE_RULE, exact_cover, min_cover("page_e", PAGE_RULE))
_solver("m08a_canonical", "page_e", PAGE_RULE, lambda f, c: exact_cover(f, c, canonical=True), min_cover("page_e", PAGE_RULE))
_solver("m08d_relaxed", "page_e", PAGE_RULE, lambda f, c: exact_cover(f, c, relax=True), min_cover("page_e", PAGE_RULE, "clauses"))
_solver("m09c_greedy_attribute_space", "page_e", PAGE_RULE, lambda f, c: greedy_cover(f, c, space="attributes"), costs_cte("page_e", [{"num"}, {"hl", "title"}, {"host", "title"}]) + " SELECT fid, attrs, cost FROM (VALUES (1, 'num'), (2, 'hl title'), (3, 'host title')) t(fid, attrs) JOIN cost USING (attrs)")


@query("m08b_exact_sampled")
def _(spark, sf_dir):
    df = view(spark, sf_dir, "page_e")
    r = exact_cover(PAGE_RULE, est := SampledCosts(df, ["eid"], c=16))
    return rows(spark, [(" | ".join(name_of(h) for h in r.scheme), float(sum(est(h) for h in r.scheme)))], "scheme string, est_cost double")


def _independent_sql() -> str:
    """Product costs of the candidate functions, and the cheapest cover of them."""
    table = min_cover("ord_e", ORDER_RULE)
    cte = costs_cte("ord_e", ORD_SETS)
    n = f"CAST({_N_ORD} AS DOUBLE)"
    from .solvers.cover import _candidates

    lines = " UNION ALL ".join(
        f"SELECT {lit(name_of(h))} AS attrs, " + (" * ".join(f"((SELECT cost FROM single WHERE attrs = {lit(a)}) / {n} / {n})" for a in sorted(h)) or "1.0") + f" * {n} * {n} AS cost" for h in sorted(_candidates(ORDER_RULE, "clauses"), key=lambda s: (len(s), sorted(s))) if h
    )
    rest = table[table.index(",\nf(i, attrs, mask)") :]
    return cte.replace("cost AS (", "single AS (", 1) + f", cost AS ({lines})" + rest.replace("b.attrs, b.cost FROM", "b.attrs, CAST(round(b.cost) AS BIGINT) AS cost FROM")


@query("m08c_independent", _independent_sql())
def _(spark, sf_dir):
    costs = IndependentCosts.measured(view(spark, sf_dir, "ord_e"), ORDER_RULE.attributes)
    r = exact_cover(ORDER_RULE, costs)
    return rows(spark, [(fid, attrs, round(c)) for fid, attrs, c in r.rows(costs)], "fid int, attrs string, cost long")


@query("m09_greedy_page", greedy_sql("page_e", PAGE_RULE))
def _(spark, sf_dir):
    costs = ExactCosts(view(spark, sf_dir, "page_e"))
    return rows(spark, [(i, a, int(c)) for i, a, c in greedy_cover(PAGE_RULE, costs).steps], "step int, attrs string, cost long")


@query("m09a_greedy_sampled")
def _(spark, sf_dir):
    est = SampledCosts(view(spark, sf_dir, "page_e"), ["eid"])
    return rows(spark, [(i, a, float(c)) for i, a, c in greedy_cover(PAGE_RULE, est).steps], "step int, attrs string, est_cost double")


def _independent_cte() -> str:
    """costs_cte whose costs are products of single attributes' shares."""
    n = f"CAST({_N_ORD} AS DOUBLE)"
    from .solvers.cover import _candidates

    lines = " UNION ALL ".join(
        f"SELECT {lit(name_of(h))} AS attrs, {n} * {n}" + "".join(f" * ((SELECT cost FROM single WHERE attrs = {lit(a)}) / {n} / {n})" for a in sorted(h)) + " AS cost" for h in sorted(_candidates(ORDER_RULE, "clauses"), key=lambda s: (len(s), sorted(s)))
    )
    return costs_cte("ord_e", ORD_SETS).replace("cost AS (", "single AS (", 1) + f", cost AS ({lines})"


def _greedy_independent_sql() -> str:
    return greedy_sql("ord_e", ORDER_RULE, "round(cost, 3) AS est_cost", _independent_cte()).replace("HUGEINT", "DOUBLE")


@query("m09b_greedy_independent", _greedy_independent_sql())
def _(spark, sf_dir):
    costs = IndependentCosts.measured(view(spark, sf_dir, "ord_e"), ORDER_RULE.attributes)
    return rows(spark, [(i, a, round(float(c), 3)) for i, a, c in greedy_cover(ORDER_RULE, costs).steps], "step int, attrs string, est_cost double")


@query("m10c_merge_independent", ", ".join([_independent_cte(), _functions_cte(ORDER_RULE), *merge_ctes(ORDER_RULE)]).replace("HUGEINT", "DOUBLE") + f" SELECT attrs, round(cost, 3) AS est_cost FROM r{len(ORDER_RULE.clauses) - 1}")
def _(spark, sf_dir):
    """Merging on product costs."""
    costs = IndependentCosts.measured(view(spark, sf_dir, "ord_e"), ORDER_RULE.attributes)
    return rows(spark, [(name_of(h), round(float(costs(h)), 3)) for h in merge_cover(ORDER_RULE, costs).scheme], "attrs string, est_cost double")


def _merge(name, **kw):
    @query(name, merge_sql("page_e", PAGE_RULE))
    def _(spark, sf_dir):
        costs = ExactCosts(view(spark, sf_dir, "page_e"))
        return rows(spark, [(i, a, b, int(s)) for i, a, b, s in merge_cover(PAGE_RULE, costs, **kw).steps], "step int, left string, right string, saving long")


_merge("m10_merge_page", heap=False)
_merge("m10a_merge_heap", heap=True)


@query("m10b_merge_sampled")
def _(spark, sf_dir):
    est = SampledCosts(view(spark, sf_dir, "page_e"), ["eid"], scheme="draws")
    r = merge_cover(PAGE_RULE, est)
    return rows(spark, [(name_of(h), float(est(h))) for h in r.scheme], "attrs string, est_cost double")


_LINE_KEY = ["o", "p", "s", "ln", "q", "xb"]


def _estimates(name, **kw):
    @query(name)
    def _(spark, sf_dir):
        df = view(spark, sf_dir, "line_e")
        exact, est = ExactCosts(df), SampledCosts(df, _LINE_KEY, **kw)
        for m in (exact, est):
            m.prefetch(LINE_SETS)
        return rows(spark, [(name_of(s), float(est(s)), int(exact(s)), float(round(abs(est(s) / exact(s) - 1), 6))) for s in LINE_SETS], "attrs string, est double, exact long, rel_err double")


_estimates("m11_sampled_cost", scheme="draws")
_estimates("m11a_bernoulli", scheme="bernoulli")


@query("m11b_error_driven")
def _(spark, sf_dir):
    df = view(spark, sf_dir, "line_e")
    est, exact = SampledCosts(df, _LINE_KEY, c=1).widen(0.1, LINE_SETS[:2]), ExactCosts(df)
    return rows(spark, [(name_of(s), float(est.c), float(est(s)), int(exact(s))) for s in LINE_SETS[:2]], "attrs string, c double, est double, exact long")


# blocking functions ----------------------------------------------------------------------------------------
_GRAMS = "CASE WHEN length({c}) = 0 THEN [] ELSE list_distinct(list_transform(range(1, greatest(length({c}) - {q} + 1, 1) + 1), lambda i: substr({c}, i, {q}))) END"


def duck_grams(c: str, q: int) -> str:
    return _GRAMS.format(c=c, q=q)


def _lists(name, view_name, make, sql=None, text=False):
    @query(name, sql)
    def _(spark, sf_dir):
        f = make(spark, sf_dir)
        df = f.add(view(spark, sf_dir, view_name), "bs")
        out = df.select("eid", F.size("bs").cast("long").alias("n_buckets"), *([F.concat_ws(",", F.array_sort("bs")).alias("buckets")] if text else []))
        return out


_lists("m12a_exact", "page_e", lambda s, d: exact_blocks("host"), f"SELECT eid, CAST(1 AS BIGINT) AS n_buckets, host AS buckets FROM ({view_sql('page_e')})", text=True)
_lists("m12d_shared_gram", "part_e", lambda s, d: gram_blocks("n", 4), f"SELECT eid, CAST(len(g) AS BIGINT) AS n_buckets, array_to_string(list_sort(g), ',') AS buckets FROM (SELECT eid, {duck_grams('n', 4)} AS g FROM ({view_sql('part_e')}))", text=True)
_RARE = f"WITH v AS ({view_sql('doc_e')}), g AS (SELECT eid, unnest({duck_grams('n2', 4)}) AS gram FROM v), h AS (SELECT gram, count(*) AS freq FROM g GROUP BY gram), r AS (SELECT eid, gram, row_number() OVER (PARTITION BY eid ORDER BY freq, encode(gram)) AS k, count(*) OVER (PARTITION BY eid) AS n FROM g JOIN h USING (gram)) "
_lists("m12b_jaccard_prefix", "doc_e", lambda s, d: prefix_blocks("n2", 4, 0.6), _RARE + "SELECT v.eid, count(r.gram) AS n_buckets, coalesce(string_agg(r.gram, ',' ORDER BY encode(r.gram)), '') AS buckets FROM v LEFT JOIN r ON r.eid = v.eid AND r.k <= r.n - CAST(ceil(0.6 * r.n - 1e-9) AS INT) + 1 GROUP BY v.eid", text=True)
_lists("m12c_gram_hamming", "doc_e", lambda s, d: hamming_blocks("n2", 4, 6), _RARE + ", b AS (SELECT eid, gram FROM r WHERE k <= 7 UNION ALL SELECT eid, chr(0) || 'short' FROM (SELECT v.eid, count(r.gram) AS n FROM v LEFT JOIN r ON r.eid = v.eid WHERE v.n2 IS NOT NULL GROUP BY v.eid) WHERE n <= 6) SELECT v.eid, count(b.gram) AS n_buckets FROM v LEFT JOIN b ON b.eid = v.eid GROUP BY v.eid")
_lists("m12e_lsh", "vec_e", lambda s, d: lsh_blocks("embedding", view(s, d, "vec_e").select(F.size("embedding")).first()[0], bands=8, rows=6))
_lists("m12f_grid", "cust_e", lambda s, d: grid_blocks(["acctbal"], 50.0), f"SELECT eid, CAST(2 AS BIGINT) AS n_buckets, array_to_string(list_sort([CAST(CAST(floor(acctbal / 50) AS BIGINT) AS VARCHAR), CAST(CAST(floor(acctbal / 50) AS BIGINT) + 1 AS VARCHAR)]), ',') AS buckets FROM ({view_sql('cust_e')})", text=True)
_lists("m12g_table", "part_e", lambda s, d: table_blocks(view(s, d, "part_e").select("eid", F.array(F.concat(F.lit("z"), F.col("z").cast("string"))).alias("buckets"))), f"SELECT eid, CAST(1 AS BIGINT) AS n_buckets, 'z' || z AS buckets FROM ({view_sql('part_e')})", text=True)


@query("m13_compose_lang_gram", f"SELECT lang, gram, count(*) AS size FROM (SELECT g1 AS lang, unnest({duck_grams('n1', 4)}) AS gram FROM ({view_sql('doc_e')})) GROUP BY lang, gram")
def _(spark, sf_dir):
    out = compose(view(spark, sf_dir, "doc_e"), [gram_blocks("n1", 4, name="x"), exact_blocks("g1", name="a")])
    return out.groupBy("bucket").agg(F.count(F.lit(1)).alias("size")).select(F.get("bucket", F.lit(0)).alias("lang"), F.get("bucket", F.lit(1)).alias("gram"), "size")


def _draws(name, functions, **kw):
    @query(name)
    def _(spark, sf_dir):
        got = sample_buckets(view(spark, sf_dir, "doc_e"), functions(spark, sf_dir), 20_000, **kw)
        return got.where("accepted").groupBy(F.concat_ws("|", "bucket").alias("bucket")).agg(F.count(F.lit(1)).alias("freq"))


_draws("m14_bucket_sample", lambda s, d: [gram_blocks("n1", 4, most=9), exact_blocks("g1")])
_draws("m14a_signature_sample", lambda s, d: [exact_blocks("g1"), exact_blocks("d2")])
_draws("m14b_table_sample", lambda s, d: [table_blocks(view(s, d, "doc_e").select("eid", gram_set("n1", 4).alias("buckets")), most=9), exact_blocks("g1")])
_draws("m14c_weighted_sample", lambda s, d: [gram_blocks("n1", 4), exact_blocks("g1")], method="weighted")


@query("m15_composite_cost")
def _(spark, sf_dir):
    df = view(spark, sf_dir, "doc_e").select("eid", "n1", "g1")
    fs = {"gram": gram_blocks("n1", 4, name="gram"), "lang": exact_blocks("g1", name="lang")}
    exact, est = CompositeCosts(df, fs), CompositeCosts(df, fs, c=16)
    sets = [("gram",), ("lang",), ("gram", "lang")]
    return rows(spark, [(name_of(s), int(exact(s)), float(est(s))) for s in sets], "fns string, exact_cost long, est double")


@query("m15a_composite_cost_exact", f"SELECT CAST(sum(k * k) AS BIGINT) AS cost FROM (SELECT count(*) AS k FROM (SELECT g1, unnest({duck_grams('n1', 4)}) AS gram FROM ({view_sql('doc_e')})) GROUP BY g1, gram)")
def _(spark, sf_dir):
    fs = {"gram": gram_blocks("n1", 4, name="gram"), "lang": exact_blocks("g1", name="lang")}
    return rows(spark, [(int(CompositeCosts(view(spark, sf_dir, "doc_e").select("eid", "n1", "g1"), fs)(fs)),)], "cost long")


# other matchers ---------------------------------------------------------------------------------------------
RULES = [Rule((("sim", "n"), ("sim", "r"))), Rule((("sim", "n"), ("sim", "b"))), Rule((("match", "xy"), ("match", "yz")), 2.0)]


@query("m16_rules_to_dnf", costs_cte("part_e", [{"b", "n"}, {"n", "r"}]) + " SELECT attrs AS clause, cost FROM cost")
def _(spark, sf_dir):
    """The clauses of the rules, each with the pairs of the table that it accepts (ordered, with a row's own)."""
    f, _ = rules_to_formula(RULES)
    costs = ExactCosts(view(spark, sf_dir, "part_e"))
    costs.prefetch(f.clauses)
    return rows(spark, [(name_of(c), int(costs(c))) for c in f.ordered()], "clause string, cost long")


def forest_pairs(spark, sf_dir, most: int = 1000):
    """At most ``most`` labelled pairs of documents: half share a head or tail, half are neighbours by id.

    Scores are levels 0 to 2; the label is a Jaccard similarity of at least 0.6 of the texts' words.
    """
    docs = view(spark, sf_dir, "doc_e").select("eid", "n2", "p2", "r2", "g1")
    near = distinct_pairs(view(spark, sf_dir, "doc_e").select("eid", "n1", "p1"), [{"n1"}, {"p1"}], dedup="first").orderBy(F.xxhash64("a", "b")).limit(most // 2)
    far = docs.select(F.col("eid").alias("a"), (F.col("eid") + 7).alias("b")).orderBy(F.xxhash64("a")).limit(most - most // 2)
    texts = spark.read.parquet(f"{sf_dir}/documents.parquet").select(F.col("doc_id").alias("eid"), F.array_distinct(F.split(F.lower("text"), r"\s+")).alias("ws"))
    wide = docs.join(texts, "eid")
    x, y = wide.alias("x"), wide.alias("y")
    pairs = near.unionByName(far).distinct().join(x, F.col("a") == F.col("x.eid")).join(y, F.col("b") == F.col("y.eid"))

    def jac(a, b):
        return F.size(F.array_intersect(a, b)) / F.greatest(F.size(F.array_union(a, b)), F.lit(1))

    def level(s):
        return F.when(s >= 0.8, 2.0).when(s >= 0.4, 1.0).otherwise(0.0)

    head, tail = (jac(gram_set(f"x.{c}", 4), gram_set(f"y.{c}", 4)) for c in ("n2", "p2"))
    size = 1 - F.abs(F.col("x.r2") - F.col("y.r2")) / F.greatest("x.r2", "y.r2", F.lit(1))
    return pairs.select("a", "b", level(head).alias("head"), level(tail).alias("tail"), level(size).alias("size"), F.when(F.col("x.g1") == F.col("y.g1"), 1.0).otherwise(0.0).alias("lang"), F.when(jac(F.col("x.ws"), F.col("y.ws")) >= 0.6, 1.0).otherwise(0.0).alias("label"))


FOREST_LEVELS = {"head": 2, "tail": 2, "size": 2, "lang": 1}


def forest_rule(spark, sf_dir, trees: int = 100):
    pairs = forest_pairs(spark, sf_dir).persist()
    model = train_forest(pairs, list(FOREST_LEVELS), trees=trees)
    f, minimal = blackbox_to_formula(forest_decider(spark, model, list(FOREST_LEVELS)), FOREST_LEVELS)
    return pairs, model, f, minimal


@query("m17_forest_dnf")
def _(spark, sf_dir):
    _, _, f, _ = forest_rule(spark, sf_dir)
    return rows(spark, [(name_of(c),) for c in f.ordered()], "clause string")


@query("m17b_violations")
def _(spark, sf_dir):
    from itertools import product

    _, model, _, _ = forest_rule(spark, sf_dir)
    vectors = list(product(*(range(m + 1) for m in FOREST_LEVELS.values())))
    ok = forest_decider(spark, model, list(FOREST_LEVELS))(vectors)
    return monotonicity_violations(spark, list(FOREST_LEVELS), list(zip(vectors, ok))).agg(F.count(F.lit(1)).alias("violations"))


# execution ---------------------------------------------------------------------------------------------------
@query("m18_match_pairs_part", pairs_sql("part_e", TOY1))
def _(spark, sf_dir):
    return match_classes(view(spark, sf_dir, "part_e"), TOY1)


@query("m18a_distinct", pairs_sql("page_e", PAGE_RULE))
def _(spark, sf_dir):
    return match_pairs(view(spark, sf_dir, "page_e"), PAGE_RULE, [{"title"}, {"host", "num"}], dedup="distinct")


@query("m18b_first", pairs_sql("page_e", PAGE_RULE))
def _(spark, sf_dir):
    return match_pairs(view(spark, sf_dir, "page_e"), PAGE_RULE, [{"title"}, {"host", "num"}], dedup="first")


_LINK = Formula.of([{"b", "z"}, {"n", "r"}])


@query("m18c_link", f"WITH part_e AS ({view_sql('part_e')}) SELECT x.eid AS a, y.eid AS b FROM part_e x JOIN part_e y ON x.eid % 2 = 0 AND y.eid % 2 = 1 AND ((x.b = y.b AND x.z = y.z) OR (x.n = y.n AND x.r = y.r))")
def _(spark, sf_dir):
    df = view(spark, sf_dir, "part_e")
    return link_pairs(df.where("eid % 2 = 0"), df.where("eid % 2 = 1"), _LINK, _LINK.clauses)


@query("m18d_clusters", f"WITH RECURSIVE pairs AS ({pairs_sql('page_e', PAGE_RULE)}), e AS (SELECT a AS u, b AS v FROM pairs UNION SELECT b, a FROM pairs), r(u, v) AS (SELECT u, v FROM e UNION SELECT r.u, e.v FROM r JOIN e ON r.v = e.u) SELECT u AS eid, least(u, min(v)) AS cid FROM r GROUP BY u")
def _(spark, sf_dir):
    df = view(spark, sf_dir, "page_e")
    return clusters(match_pairs(df, PAGE_RULE, [{"title"}, {"host", "num"}]))


@query("m19_plan", f"SELECT 'exact_canonical' AS solver, fid, attrs, CAST(cost AS DOUBLE) AS cost, true AS covers FROM ({min_cover('page_e', PAGE_RULE)})")
def _(spark, sf_dir):
    return plan_blocking(view(spark, sf_dir, "page_e"), PAGE_RULE).relation(spark)


@query("m20_random_rules")
def _(spark, sf_dir):
    df = view(spark, sf_dir, "line_e")
    ind = IndependentCosts.measured(df, df.columns)
    out = [(k, s, name_of(c)) for s in (3, 6, 9) for k in (2, 4) for c in random_formula(ind.alphas, ind.n, k, s, seed=s * 100 + k).ordered()]
    return rows(spark, out, "k int, s int, clause string")


_GRAPHS_SQL = f"""WITH o AS (SELECT DISTINCT c, p, s FROM ({view_sql('ord_e')})),
e AS (SELECT DISTINCT x.c, x.s || '-' || y.s AS edge FROM o x JOIN o y ON x.c = y.c AND x.p = y.p AND x.s < y.s),
g AS (SELECT graph, count(*) AS customers FROM (SELECT c, string_agg(edge, ' ' ORDER BY edge) AS graph FROM e GROUP BY c) GROUP BY graph),
h AS (SELECT *, string_split(graph, ' ') AS es, list_sort(list_distinct(flatten(list_transform(string_split(graph, ' '), lambda x: string_split(x, '-'))))) AS vs FROM g),
k AS (SELECT *, 1 / (len(vs) + 0.1::DOUBLE) AS a, unnest(range(0, CAST(1 << len(vs) AS BIGINT))) AS m FROM h),
z AS (SELECT graph, customers, bit_count(m) AS n, least(1.0::DOUBLE, a * bit_count(m) + a * a * (len(vs) * (len(vs) - bit_count(m)) + len(list_filter(es, lambda x: (m >> (list_position(vs, split_part(x, '-', 1)) - 1)) & 1 = 0 AND (m >> (list_position(vs, split_part(x, '-', 2)) - 1)) & 1 = 0)))) AS total FROM k)
SELECT graph, customers, round(total, 9) AS alpha_total, CAST(n AS INT) AS cover_size FROM z QUALIFY row_number() OVER (PARTITION BY graph ORDER BY round(total, 12), n) = 1"""


@query("m21_vertex_gadget", _GRAPHS_SQL)
def _(spark, sf_dir):
    """The gadget of every graph that customers' orders make: states are joined that one customer's orders of one priority have."""
    out = []
    for r in state_graphs(view(spark, sf_dir, "ord_e")).collect():  # graphs of three states: seven at most
        edges = [x.split("-") for x in r["graph"].split(" ")]
        at = {v: i for i, v in enumerate(sorted({v for x in edges for v in x}))}
        graph = (len(at), [(at[u], at[v]) for u, v in edges])
        total, k = gadget_optimum(*graph)
        assert k == smallest_vertex_cover(*graph)
        out.append((r["graph"], r["customers"], round(total, 9), k))
    return rows(spark, out, "graph string, customers long, alpha_total double, cover_size int")


@query("m22_pairwise_alpha", "WITH t AS (SELECT p_partkey // 31 AS u, p_partkey % 31 AS v FROM part), c AS (SELECT v % 31 AS c0, (u + v) % 31 AS c1, (2 * u + v) % 31 AS c2 FROM t), s(attrs, cost) AS (" + " UNION ALL ".join(f"SELECT {lit(' '.join(x))}, (SELECT sum(k * k) FROM (SELECT count(*) AS k FROM c GROUP BY {', '.join(x)}))" for k in (1, 2) for x in combinations(["c0", "c1", "c2"], k)) + ") SELECT attrs, round(cost::DOUBLE / ((SELECT count(*) FROM c)::DOUBLE * (SELECT count(*) FROM c)), 9) AS alpha FROM s")
def _(spark, sf_dir):
    sets = [x for k in (1, 2) for x in combinations(["c0", "c1", "c2"], k)]
    df = pairwise_columns(view(spark, sf_dir, "part_e"), 31, 3)
    n = F.lit(float(df.count()))
    return cost_frame(df, sets).select("attrs", F.round(F.col("cost").cast("double") / (n * n), 9).alias("alpha"))


# baselines ------------------------------------------------------------------------------------------------------
def _baseline(name, solve, functions, sql_sets):
    @query(name, costs_cte("page_e", sql_sets) + f" SELECT {lit(' | '.join(sorted(name_of(h) for h in sql_sets)))} AS scheme, CAST(sum(cost) AS BIGINT) AS cost FROM cost")
    def _(spark, sf_dir):
        r = solve(PAGE_RULE if functions is None else functions, ExactCosts(view(spark, sf_dir, "page_e")))
        return rows(spark, [(" | ".join(sorted(name_of(h) for h in r.scheme)), int(r.total))], "scheme string, cost long")


_SHARED = Formula.of([{"host", "title"}, {"title", "num"}, {"title", "hl"}])
_baseline("b1_per_clause", per_clause_cover, None, PAGE_RULE.clauses)
_baseline("b3_common", common_cover, _SHARED, [{"title"}])
_baseline("b4_fixed", lambda f, c: fixed_scheme([{"title"}, {"num"}], f, c), None, [{"title"}, {"num"}])
_baseline("b5_brute_force_optimum", lambda f, c: brute_force_cover(f, c, "clauses"), _SHARED, [{"title"}])


@query("b2_all_pairs", pairs_sql("part_e", TOY2))
def _(spark, sf_dir):
    return all_pairs(view(spark, sf_dir, "part_e"), TOY2)


# measures ---------------------------------------------------------------------------------------------------------
_MEASURED = {"page_e": PAGE_RULE, "doc_e": close_levels(MOVIE, DOC_LEVELS), "biz_e": close_levels(BUSINESS, BIZ_LEVELS)}


def _solved(spark, sf_dir, name):
    df, f = view(spark, sf_dir, name), _MEASURED[name]
    costs = ExactCosts(df.select(*f.attributes), settle=True)
    costs.prefetch([*_closure(f), *union_signs(absorb(f))])  # all that solvers and measures ask for, at once
    return df, costs, f, {"per_clause": per_clause_cover(f, costs), "exact": exact_cover(f, costs, canonical=True), "greedy": greedy_cover(f, costs), "merge": merge_cover(f, costs)}


@query("c01_cost", " UNION ALL ".join(f"({costs_cte(v, f.clauses)} SELECT {lit(v)} AS view, CAST(sum(cost) AS BIGINT) AS cost FROM cost)" for v, f in _MEASURED.items()))
def _(spark, sf_dir):
    return rows(spark, [(v, int(per_clause_cover(f, ExactCosts(view(spark, sf_dir, v).select(*f.attributes), settle=True)).total)) for v, f in _MEASURED.items()], "view string, cost long")


@query("c02_unordered", costs_cte("page_e", PAGE_RULE.clauses, "unordered") + " SELECT CAST(sum(cost) AS BIGINT) AS cost FROM cost")
def _(spark, sf_dir):
    return rows(spark, [(int(per_clause_cover(PAGE_RULE, ExactCosts(view(spark, sf_dir, "page_e"), "unordered")).total),)], "cost long")


@query("c03_alpha", costs_cte("page_e", [{"title"}, {"host", "num"}]) + " SELECT round(sum(cost) / ((SELECT count(*) FROM page_e) * CAST((SELECT count(*) FROM page_e) AS DOUBLE)), 9) AS alpha FROM cost")
def _(spark, sf_dir):
    c = ExactCosts(view(spark, sf_dir, "page_e"))
    return rows(spark, [(round((c(["title"]) + c(["host", "num"])) / c.n**2, 9),)], "alpha double")


@query("c04_matching_pairs", " UNION ALL ".join(f"(WITH {v} AS MATERIALIZED ({view_sql(v)}) SELECT {lit(v)} AS view, CAST({matches_by_counting(v, f)} AS BIGINT) AS pairs)" for v, f in (("page_e", PAGE_RULE), ("part_e", TOY1))))
def _(spark, sf_dir):
    return rows(spark, [(v, matching_pairs_by_counting(f, ExactCosts(view(spark, sf_dir, v)))) for v, f in (("page_e", PAGE_RULE), ("part_e", TOY1))], "view string, pairs long")


def _per_solver(name, pick, schema, value=None):
    """value: the SQL of the measure over solved(solver, total) and pairs."""
    sql = None
    if value:
        one = lambda v, f: f"({solver_ctes(v, f)}, n AS (SELECT CAST({matches_by_counting(v, f)} AS DOUBLE) AS pairs) SELECT {lit(v)} AS view, solver, {value} AS value FROM solved, n)"
        sql = " UNION ALL ".join(one(v, f) for v, f in _MEASURED.items())

    @query(name, sql)
    def _(spark, sf_dir):
        out = []
        for v in _MEASURED:
            df, costs, f, reports = _solved(spark, sf_dir, v)
            out += [(v, k, pick(df, costs, f, r, reports)) for k, r in reports.items()]
        return rows(spark, out, schema)


_per_solver("c05_cost_ratio", lambda df, c, f, r, all_: float(round(r.total / matching_pairs_by_counting(f, c), 6)), "view string, solver string, value double", "round(CAST(total AS DOUBLE) / pairs, 6)")
_per_solver("c06_absolute_cost", lambda df, c, f, r, all_: int(r.total), "view string, solver string, value long", "CAST(total AS BIGINT)")
_per_solver("c07_approximation", lambda df, c, f, r, all_: float(round(r.total / all_["exact"].total, 6)), "view string, solver string, value double", "round(CAST(total AS DOUBLE) / (SELECT CAST(total AS DOUBLE) FROM solved WHERE solver = 'exact'), 6)")
_per_solver("c11_solver_work", lambda df, c, f, r, all_: int(r.subsets + r.rounds), "view string, solver string, value long")


def _pair_sql(value: str) -> str:
    """value over n, cands (with repeats), pairs (without) and truth, for the per-clause and the merged scheme."""
    v, f = "page_e", PAGE_RULE
    each = ", ".join(f"({1 << i}, {lit(name_of(c))})" for i, c in enumerate(f.ordered()))
    head = ", ".join([costs_cte(v, _closure(f)), _functions_cte(f), *merge_ctes(f)])
    schemes = f"scheme AS (SELECT 'per_clause' AS solver, attrs FROM (VALUES {each}) t(i, attrs) UNION ALL SELECT 'merge', attrs FROM r{len(f.clauses) - 1})"
    some = " UNION ALL ".join(f"SELECT {lit(name_of(h))} AS attrs, x.eid AS a, y.eid AS b FROM {v} x JOIN {v} y ON {' AND '.join([*[f'x.{a} = y.{a}' for a in sorted(h)], 'x.eid < y.eid'])}" for h in sorted(_closure(f), key=sorted) if h)
    truth = " OR ".join("(" + " AND ".join(f"x.{a} = y.{a}" for a in sorted(c)) + ")" for c in f.ordered())
    return (
        f"{head}, {schemes}, met AS ({some}), c AS (SELECT solver, a, b FROM scheme JOIN met USING (attrs)), "
        f"d AS (SELECT DISTINCT solver, a, b FROM c), good AS (SELECT solver, count(*) AS k FROM d JOIN {v} x ON x.eid = a JOIN {v} y ON y.eid = b WHERE {truth} GROUP BY solver), "
        f"m AS (SELECT solver, (SELECT count(*) FROM c WHERE c.solver = s.solver)::DOUBLE AS cands, (SELECT count(*) FROM d WHERE d.solver = s.solver)::DOUBLE AS pairs, (SELECT k FROM good WHERE good.solver = s.solver)::DOUBLE AS hits, "
        f"(SELECT k FROM good WHERE good.solver = 'per_clause')::DOUBLE AS truth, (SELECT count(*) FROM {v})::DOUBLE AS n FROM (SELECT DISTINCT solver FROM scheme) s) SELECT solver, round({value}, 6) AS value FROM m"
    )


def _closure(f):
    from .solvers.cover import _candidates

    return _candidates(f, "clauses")


def _pair_measure(name, key, value):
    @query(name, _pair_sql(value))
    def _(spark, sf_dir):
        df, _, f, reports = _solved(spark, sf_dir, "page_e")
        return rows(spark, [(k, float(round(pair_measures(df, f, reports[k].scheme)[key], 6))) for k in ("per_clause", "merge")], "solver string, value double")


_pair_measure("c08_reduction_ratio", "reduction", "1 - pairs / (n * (n - 1) / 2)")
_pair_measure("c09_completeness", "completeness", "hits / truth")
_pair_measure("c12_precision", "precision", "truth / pairs")
_pair_measure("c14_duplication", "duplication", "cands / pairs")


@query("c10_estimation_error")
def _(spark, sf_dir):
    df = view(spark, sf_dir, "line_e")
    exact = ExactCosts(df)
    out = []
    for c in (1, 4, 16):
        est = SampledCosts(df, _LINE_KEY, c=c)
        out.append((c, float(round(abs(est({"p", "rf"}) / exact({"p", "rf"}) - 1), 6))))
    return rows(spark, out, "c int, value double")


@query("c13_saving", costs_cte("page_e", [{"host", "title"}, {"hl", "title"}, {"title"}]) + " SELECT (SELECT sum(cost) FROM cost WHERE attrs <> 'title')::BIGINT - (SELECT cost FROM cost WHERE attrs = 'title') AS saving")
def _(spark, sf_dir):
    c = ExactCosts(view(spark, sf_dir, "page_e"))
    return rows(spark, [(int(c(["host", "title"]) + c(["hl", "title"]) - c(["title"])),)], "saving long")


@query("c15_acceptance")
def _(spark, sf_dir):
    got = sample_buckets(view(spark, sf_dir, "doc_e"), [gram_blocks("n1", 4, most=9), exact_blocks("g1")], 20_000)
    return got.agg(F.round(F.avg(F.col("accepted").cast("int")), 6).alias("value"))


@query("c16_monotonicity")
def _(spark, sf_dir):
    return QUERIES["m17b_violations"](spark, sf_dir)
