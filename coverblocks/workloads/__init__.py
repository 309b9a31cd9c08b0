"""Rules and generators of the experiments, re-expressed on the given tables."""

from __future__ import annotations

import random
from itertools import combinations
from math import prod

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..costs import FixedCosts
from ..formula import Formula

TOY1 = Formula.of([{"n", "b"}, {"b", "r"}, {"b", "t"}])
TOY1_PAGE = Formula.of([{"host", "title"}, {"title", "num"}, {"title", "hl"}])
TOY2 = Formula.of([{"n", "t"}, {"b", "t"}])
EQ1 = Formula.of([{"n", "r"}, {"n", "b"}, {"r", "b", "t"}])
EQ1_SCHEMES = {"H1": [{"n", "r"}, {"n", "b"}, {"r", "b", "t"}], "H2": [{"n"}, {"r"}], "H3": [{"n", "r"}, {"b"}]}
PAGE_RULE = Formula.of([{"host", "title"}, {"host", "num"}, {"title", "hl"}, {"num", "title"}])
ORDER_RULE = Formula.of([{"c", "d"}, {"c", "tp"}, {"c", "s", "p"}, {"d", "tp"}])

BIZ_LEVELS = {h: m for h, m in (("n2", "n1"), ("c2", "c1"), ("st2", "st1"), ("no2", "no1"), ("ci2", "ci1"), ("z2", "z1"), ("di2", "di1"))}
DOC_LEVELS = {"n2": "n1", "d2": "d1", "p2": "p1", "r2": "r1"}
# fixed values: levels of the business rule by clause (M medium, H high, - absent); columns are
# name, contact, street, number, city, state, zip, status, distance
BUSINESS_LEVELS = """
H M H M - M H - -
H M M M M - H - -
M M M M M - H - -
H - H H H H H - -
M M H M - M H - -
H M M H - M H - H
H M - M M M H - -
M M H M - M H H -
M M M H M - H H -
M M H M - M H - H
H M H M M - - - -
"""
# levels of the movie rule by clause; columns are name, directed-by, produced-by, genre, release date, appearances
MOVIE_LEVELS = """
M M M - H -
M M H M - -
M H M M - -
H M - M - M
H - M M - M
H - H M - -
H H - M - -
H - H - H -
H H - - H -
"""
# end of fixed values
_BIZ_KEYS = [("n1", "n2"), ("c1", "c2"), ("st1", "st2"), ("no1", "no2"), ("ci1", "ci2"), ("sa", "sa"), ("z1", "z2"), ("ss", "ss"), ("di1", "di2")]
_DOC_KEYS = [("n1", "n2"), ("d1", "d2"), ("p1", "p2"), ("g1", "g1"), ("r1", "r2"), ("a1", "a1")]


def _matrix(levels: str, keys) -> Formula:
    rows = [line.split() for line in levels.split("\n") if line.strip()]
    return Formula.of({keys[i][x == "H"] for i, x in enumerate(row) if x != "-"} for row in rows)


BUSINESS, MOVIE = _matrix(BUSINESS_LEVELS, _BIZ_KEYS), _matrix(MOVIE_LEVELS, _DOC_KEYS)
#: The two medium functions of the suggested scheme.
BUSINESS_SUGGESTED = [{"c1", "z1"}, {"n1", "no1"}]
# fixed values: drawn once, by clause size and number of clauses, over the attributes of line_e
RANDOM_RULES = {
    (3, 4): "d o q; ln o rf; o s t; q sm xb",
    (3, 8): "d sm xb; ln p q; ln s xb; ls o sm; o p q; o rf xb; p s t; p sm xb",
    (6, 4): "d ls s sm t xb; ln ls o q s t; ln o q rf s t; ls o p q rf t",
    (6, 8): "d ln o s t xb; d ls o q rf s; d ls rf s sm xb; ln ls p q rf s; ln ls q s sm t; ln ls rf s sm xb; ls p rf sm t xb; o p rf sm t xb",
    (9, 4): "d ln ls o p q s t xb; d ln ls o rf s sm t xb; d ln ls p q rf s sm t; d ls o p q rf s t xb",
    (9, 8): "d ln ls o p q s sm t; d ln ls o p s sm t xb; d ln ls o q rf sm t xb; d ln ls p q rf s sm xb; d ln ls p rf s sm t xb; d ln o p q rf s t xb; d ls o p q rf sm t xb; d ls o p q s sm t xb",
}
# end of fixed values


def frozen_rule(s: int, k: int) -> Formula:
    return Formula.of(c.split() for c in RANDOM_RULES[(s, k)].split(";"))


def random_formula(alphas: dict[str, float], n: int, k: int, s: int, seed: int, choices: dict[str, list[str]] | None = None) -> Formula:
    """k different clauses of s attributes, kept with probability 1 / (1 + alpha(clause) * n), so cheap ones prevail.

    choices: an attribute may stand for one of several literals, e.g. its exact, high and medium form.
    """
    r, names, out = random.Random(seed), sorted(alphas), set()
    for _ in range(100_000):
        if len(out) == k:
            return Formula.of(out)
        pick = r.sample(names, s)
        if r.random() < 1 / (1 + prod(alphas[a] for a in pick) * n):
            out.add(frozenset(r.choice((choices or {}).get(a, [a])) for a in pick))
    raise ValueError("too few clauses of that size")


def copies_rule(t: int) -> tuple[Formula, list[str]]:
    """Clauses {key, copy i}: with equal copies the per-clause scheme costs t times the best one."""
    names = [f"copy{i}" for i in range(1, t + 1)]
    return Formula.of({"key", c} for c in names), names


def pairwise_table(spark: SparkSession, q: int, columns: int) -> DataFrame:
    """q*q rows; column j is (u*j + v) mod q for prime q: single collisions exactly 1/q, pairs exactly 1/q^2."""
    return pairwise_columns(spark.range(q * q).withColumnRenamed("id", "eid"), q, columns)


def pairwise_columns(df: DataFrame, q: int, columns: int, key: str = "eid") -> DataFrame:
    """The same columns of a table's keys; where keys are dense, shares are near 1/q and 1/q^2."""
    base = df.select(F.col(key).alias("eid"), F.expr(f"`{key}` div {q}").alias("u"), (F.col(key) % q).alias("v"))
    return base.select("eid", *[((F.col("u") * j + F.col("v")) % q).alias(f"c{j}") for j in range(columns)])


def state_graphs(orders: DataFrame) -> DataFrame:
    """(graph, customers): states s that orders of one customer c and one priority p have are joined; a graph is its sorted edges."""
    o = orders.select("c", "p", "s").dropna().distinct()
    both = o.alias("x").join(o.alias("y"), (F.col("x.c") == F.col("y.c")) & (F.col("x.p") == F.col("y.p")) & (F.col("x.s") < F.col("y.s")))
    edges = both.select(F.col("x.c").alias("c"), F.concat("x.s", F.lit("-"), "y.s").alias("edge")).distinct()
    graphs = edges.groupBy("c").agg(F.concat_ws(" ", F.array_sort(F.collect_list("edge"))).alias("graph"))
    return graphs.groupBy("graph").agg(F.count(F.lit(1)).alias("customers"))


GRAPHS = {"edge": (2, [(0, 1)]), "path": (3, [(0, 1), (1, 2)]), "triangle": (3, [(0, 1), (0, 2), (1, 2)])}


def vertex_cover_gadget(t: int, edges: list[tuple[int, int]]) -> tuple[Formula, FixedCosts]:
    """A rule of two-attribute clauses whose best scheme shows a smallest vertex cover of the graph.

    Each of the t vertices is also joined to t fresh ones; every attribute collides with chance 1/(t + 0.1).
    """
    a = 1 / (t + 0.1)
    clauses = [{f"v{i}", f"v{j}"} for i, j in edges] + [{f"v{i}", f"m{j}"} for i in range(t) for j in range(t)]
    names = sorted({x for c in clauses for x in c})
    table = {(): 1.0} | {(x,): a for x in names} | {p: a * a for p in combinations(names, 2)}
    return Formula.of(clauses), FixedCosts(table)


def smallest_vertex_cover(t: int, edges: list[tuple[int, int]]) -> int:
    return next(k for k in range(t + 1) for pick in combinations(range(t), k) if all(i in pick or j in pick for i, j in edges))


def gadget_optimum(t: int, edges: list[tuple[int, int]]) -> tuple[float, int]:
    """(best total, single-attribute functions in it), by trying every choice of singles: the rest are edges."""
    formula, costs = vertex_cover_gadget(t, edges)
    names = formula.attributes
    best = (1.0, 0)
    for k in range(len(names) + 1):
        for pick in combinations(names, k):
            left = [c for c in formula.clauses if not c & set(pick)]
            total = sum(costs([x]) for x in pick) + sum(costs(c) for c in left)
            if total < best[0] - 1e-12:
                best = (total, k)
    return best
