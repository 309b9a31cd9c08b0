"""SQL text for DuckDB that computes the same relations, built from formulas and views."""

from __future__ import annotations

from itertools import combinations

from .formula import Formula, absorb
from .solvers.cover import _candidates
from .views import view_sql


def lit(s: str) -> str:
    return "'" + s.replace("'", "''") + "'"


def name_of(h) -> str:
    return " ".join(sorted(h))


def cost_select(view: str, h, pairs: str = "ordered") -> str:
    """SELECT of one number: the cost of one hash function."""
    each = "k * k" if pairs == "ordered" else "k * (k - 1) / 2"
    if not h:
        return f"SELECT CAST(sum({each}) AS BIGINT) FROM (SELECT count(*) AS k FROM {view})"
    cols = ", ".join(sorted(h))
    some = " AND ".join(f"{a} IS NOT NULL" for a in sorted(h))
    return f"SELECT CAST(coalesce(sum({each}), 0) AS BIGINT) FROM (SELECT count(*) AS k FROM {view} WHERE {some} GROUP BY {cols})"


def costs_cte(view: str, sets, pairs: str = "ordered") -> str:
    """WITH view AS .., cost(attrs, cost) AS ..: one line for each set."""
    lines = " UNION ALL ".join(f"SELECT {lit(name_of(h))} AS attrs, ({cost_select(view, h, pairs)}) AS cost" for h in sorted({frozenset(s) for s in sets}, key=lambda s: (len(s), sorted(s))))
    return f"WITH {view} AS MATERIALIZED ({view_sql(view)}), cost AS ({lines})"


def min_cover(view: str, formula: Formula, space: str = "clauses") -> str:
    """fid, attrs, cost of the cheapest covering set of functions, by trying all sets in SQL."""
    table = _candidates(formula, space)
    table = {h: m for h, m in table.items() if h or space != "clauses"}
    if space == "attributes":  # of functions that cover the same clauses only the cheapest can help; SQL finds it
        pass
    order = sorted(table, key=lambda h: (len(h), sorted(h)))
    full = (1 << len(formula.clauses)) - 1
    rows = ", ".join(f"({i}, {lit(name_of(h))}, {table[h]})" for i, h in enumerate(order))
    return f"""{costs_cte(view, order)},
f(i, attrs, mask) AS (VALUES {rows}),
g AS (SELECT f.i, f.attrs, f.mask, cost.cost FROM f JOIN cost USING (attrs)),
best AS (SELECT *, row_number() OVER (ORDER BY cost, i) - 1 AS j FROM (SELECT *, row_number() OVER (PARTITION BY mask ORDER BY cost, i) AS r FROM g WHERE mask > 0) WHERE r = 1),
picks AS (SELECT s.s AS s, sum(b.cost) AS total, count(*) AS n, bit_or(b.mask) AS mask, string_agg(b.attrs, ',' ORDER BY b.attrs) AS names
          FROM range(1, CAST(1 << (SELECT count(*) FROM best) AS BIGINT)) s(s) JOIN best b ON (s.s >> b.j) & 1 = 1 GROUP BY s.s),
win AS (SELECT s FROM picks WHERE mask = {full} ORDER BY total, n, names LIMIT 1)
SELECT CAST(row_number() OVER (ORDER BY CASE WHEN b.attrs = '' THEN 0 ELSE len(string_split(b.attrs, ' ')) END, b.attrs) AS INT) AS fid, b.attrs, b.cost FROM win JOIN best b ON (win.s >> b.j) & 1 = 1"""


def pairs_sql(view: str, formula: Formula, key: str = "eid") -> str:
    """a, b with a < b: matches of a rule of exact predicates, one equi-join for each clause."""
    parts = []
    for c in formula.ordered():
        on = " AND ".join(f"x.{a} = y.{a}" for a in sorted(c))
        parts.append(f"SELECT x.{key} AS a, y.{key} AS b FROM {view} x JOIN {view} y ON {on} AND x.{key} < y.{key}")
    return f"WITH {view} AS MATERIALIZED ({view_sql(view)}) " + " UNION ".join(parts)


def matches_by_counting(view: str, formula: Formula) -> str:
    """The number of ordered matching pairs as a sum of signed costs."""
    clauses = absorb(formula).ordered()
    signs: dict = {}
    for k in range(1, len(clauses) + 1):
        for pick in combinations(clauses, k):
            u = frozenset().union(*pick)
            signs[u] = signs.get(u, 0) + (1 if k % 2 else -1)
    return " + ".join(f"({s}) * ({cost_select(view, u)})" for u, s in signs.items() if s)


def _functions_cte(formula: Formula) -> str:
    """f(bits, mask, n, attrs, cost): every intersection of clauses as a number of attribute bits, with the clauses it covers.

    Needs a relation cost(attrs, cost) with all of them, the empty set included.
    """
    table = _candidates(formula, "clauses")
    at = {a: i for i, a in enumerate(formula.attributes)}
    rows = ", ".join(f"({sum(1 << at[a] for a in h)}, {m}, {len(h)}, {lit(name_of(h))})" for h, m in sorted(table.items(), key=lambda x: (len(x[0]), sorted(x[0]))))
    return f"f AS (SELECT t.bits, t.mask, t.n, t.attrs, CAST(cost.cost AS HUGEINT) AS cost FROM (VALUES {rows}) t(bits, mask, n, attrs) JOIN cost USING (attrs))"


def greedy_ctes(formula: Formula) -> list[str]:
    """g0, g1, ..: the step with the least cost for each clause newly covered; done holds the clauses covered so far."""
    t = len(formula.clauses)
    out = ["g0 AS (SELECT 0 AS step, CAST('' AS VARCHAR) AS attrs, CAST(0 AS HUGEINT) AS cost, 0 AS done)"]
    for i in range(1, t + 1):
        out.append(
            f"g{i} AS (SELECT {i} AS step, f.attrs, f.cost, g.done | f.mask AS done FROM g{i - 1} g, f WHERE (f.mask & ~g.done) <> 0 "
            "ORDER BY CAST(f.cost AS DOUBLE) / bit_count(f.mask & ~g.done), -bit_count(f.mask & ~g.done), -f.n, f.attrs LIMIT 1)"
        )
    return out


def merge_ctes(formula: Formula) -> list[str]:
    """r0, r1, .. are the schemes, p1, p2, .. the pairs that save most; a round without a saving changes nothing."""
    t = len(formula.clauses)
    full = ", ".join(lit(name_of(c)) for c in formula.ordered())
    out = [f"r0 AS (SELECT bits, attrs, cost FROM f WHERE attrs IN ({full}))"]
    for i in range(1, t):
        out.append(
            f"p{i} AS (SELECT x.bits AS a, y.bits AS b, x.attrs AS \"left\", y.attrs AS \"right\", x.cost + y.cost - f.cost AS saving, f.bits AS made FROM r{i - 1} x JOIN r{i - 1} y ON x.attrs < y.attrs JOIN f ON f.bits = (x.bits & y.bits) "
            'WHERE x.cost + y.cost > f.cost ORDER BY saving DESC, "left", "right" LIMIT 1)'
        )
        out.append(f"r{i} AS (SELECT * FROM r{i - 1} WHERE bits NOT IN (SELECT a FROM p{i} UNION ALL SELECT b FROM p{i}) UNION SELECT f.bits, f.attrs, f.cost FROM f JOIN p{i} ON f.bits = p{i}.made)")
    return out


def optimum_ctes(formula: Formula) -> list[str]:
    """d0, d1, ..: the least cost of every set of covered clauses, the first open clause being covered in each layer."""
    t = len(formula.clauses)
    full = (1 << t) - 1
    out = ["d0 AS (SELECT 0 AS done, CAST(0 AS HUGEINT) AS total)"]
    for i in range(1, t + 1):
        low = "(~d.done & (d.done + 1))"  # the lowest bit that is not set
        out.append(f"d{i} AS (SELECT done, min(total) AS total FROM (SELECT done, total FROM d{i - 1} WHERE done = {full} UNION ALL SELECT d.done | f.mask, d.total + f.cost FROM d{i - 1} d, f WHERE d.done <> {full} AND (f.mask & {low}) <> 0) GROUP BY done)")
    return out


def solver_ctes(view: str, formula: Formula, more=()) -> str:
    """WITH .. down to solved(solver, total): what the four solvers reach, searched in SQL."""
    t = len(formula.clauses)
    sets = {*_candidates(formula, "clauses"), *map(frozenset, more)}
    full = ", ".join(lit(name_of(c)) for c in formula.ordered())
    parts = [costs_cte(view, sets), _functions_cte(formula), *greedy_ctes(formula), *merge_ctes(formula), *optimum_ctes(formula)]
    solved = [
        f"SELECT 'per_clause' AS solver, sum(cost) AS total FROM f WHERE attrs IN ({full})",
        f"SELECT 'exact', min(total) FROM d{t}",
        "SELECT 'greedy', " + " + ".join(f"coalesce((SELECT cost FROM g{i}), 0)" for i in range(1, t + 1)),
        f"SELECT 'merge', sum(cost) FROM r{t - 1}",
    ]
    return ", ".join(parts) + f", solved AS ({' UNION ALL '.join(solved)})"


def greedy_sql(view: str, formula: Formula, cost: str = "CAST(cost AS BIGINT) AS cost", head: str | None = None) -> str:
    """step, attrs, cost of every greedy step."""
    t = len(formula.clauses)
    return ", ".join([head or costs_cte(view, _candidates(formula, "clauses")), _functions_cte(formula), *greedy_ctes(formula)]) + " " + " UNION ALL ".join(f"SELECT step, attrs, {cost} FROM g{i}" for i in range(1, t + 1))


def merge_sql(view: str, formula: Formula) -> str:
    """step, left, right, saving of every merge."""
    t = len(formula.clauses)
    return ", ".join([costs_cte(view, _candidates(formula, "clauses")), _functions_cte(formula), *merge_ctes(formula)]) + " " + " UNION ALL ".join(f'SELECT {i} AS step, "left", "right", CAST(saving AS BIGINT) AS saving FROM p{i}' for i in range(1, t))


def merged_scheme_sql(view: str, formula: Formula) -> str:
    """attrs, cost of the merged scheme."""
    return ", ".join([costs_cte(view, _candidates(formula, "clauses")), _functions_cte(formula), *merge_ctes(formula)]) + f" SELECT attrs, CAST(cost AS BIGINT) AS cost FROM r{len(formula.clauses) - 1}"
