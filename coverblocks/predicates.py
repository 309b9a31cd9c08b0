"""Pairwise predicates as join conditions over aliases x and y. A null never matches."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import Column
from pyspark.sql import functions as F

from .formula import Formula
from .functions.text import dot, gram_set
from .functions.udtf import jaro_winkler

#: 64-bit words of the bitmap that stands for a gram set where pairs are sifted.
_WORDS = 4


@dataclass(frozen=True)
class Predicate:
    """name: as in a formula; columns: what it reads; test: from the two sides' columns to a Boolean column.

    sketch: from a side's columns to a small value; near: from two of these to a cheap Boolean that holds wherever the test does.
    """

    name: str
    columns: tuple[str, ...]
    test: Callable = field(compare=False)
    kind: str = "exact"
    sketch: Callable | None = field(default=None, compare=False)
    near: Callable | None = field(default=None, compare=False)

    def on(self, x: str = "x", y: str = "y") -> Column:
        return self.test(*[F.col(f"{x}.{c}") for c in self.columns], *[F.col(f"{y}.{c}") for c in self.columns])


def p_exact(column: str, name: str | None = None) -> Predicate:
    return Predicate(name or column, (column,), lambda a, b: a == b)


def p_jaccard(column: str, q: int, theta: float, name: str | None = None) -> Predicate:
    def test(a, b):
        s, t = gram_set(a, q), gram_set(b, q)
        return F.size(F.array_intersect(s, t)) >= F.lit(theta) * F.size(F.array_union(s, t))

    return Predicate(name or f"{column}_jaccard", (column,), test, "fuzzy")


def p_gram_hamming(column: str, q: int, d: int, name: str | None = None) -> Predicate:
    """At most d grams stand in one set and not in the other."""

    def test(a, b):
        s, t = gram_set(a, q), gram_set(b, q)
        return F.size(F.array_except(s, t)) + F.size(F.array_except(t, s)) <= d

    def sketch(a):
        spot = F.transform(gram_set(a, q), lambda g: F.pmod(F.hash(g), F.lit(64 * _WORDS)))
        bit = lambda v, i: F.when(F.floor(v / 64) == i, F.call_function("shiftleft", F.lit(1).cast("long"), (v % 64).cast("int"))).otherwise(F.lit(0).cast("long"))

        def word(spots, i):
            return F.aggregate(spots, F.lit(0).cast("long"), lambda s, v: s.bitwiseOR(bit(v, i)))

        return F.get(F.transform(F.array(spot), lambda s: F.array(*[word(s, i) for i in range(_WORDS)])), F.lit(0))  # the grams are made once

    def near(a, b):  # grams that share a bit can only hide a difference
        return sum((F.bit_count(F.get(a, F.lit(i)).bitwiseXOR(F.get(b, F.lit(i)))) for i in range(_WORDS)), F.lit(0)) <= d

    return Predicate(name or f"{column}_hamming", (column,), test, "fuzzy", sketch, near)


def p_edit(column: str, d: int, name: str | None = None) -> Predicate:
    return Predicate(name or f"{column}_edit", (column,), lambda a, b: F.levenshtein(a, b) <= d, "fuzzy")


def p_jw(column: str, tau: float, name: str | None = None) -> Predicate:
    return Predicate(name or f"{column}_jw", (column,), lambda a, b: jaro_winkler(a, b) > tau, "fuzzy")


def p_within(columns: tuple[str, ...], r: float, name: str | None = None) -> Predicate:
    """Euclidean distance of at most r."""

    def test(*c):
        k = len(c) // 2
        total = None
        for a, b in zip(c[:k], c[k:]):
            sq = (a.cast("double") - b.cast("double")) * (a.cast("double") - b.cast("double"))
            total = sq if total is None else total + sq
        return total <= r * r

    return Predicate(name or "_".join(columns) + "_within", tuple(columns), test, "spatial")


def p_vector(column: str, tau: float, name: str | None = None) -> Predicate:
    """Cosine of at least tau."""
    return Predicate(name or f"{column}_cosine", (column,), lambda a, b: dot(a, b) >= tau * F.sqrt(dot(a, a)) * F.sqrt(dot(b, b)), "vector")


def p_contains(column: str, part: str, name: str | None = None) -> Predicate:
    """The x side's column holds the y side's ``part``."""
    return Predicate(name or f"{column}_contains", (column,), lambda a, b: F.contains(a, b), "text")


def clause_col(clause, predicates: dict[str, Predicate] | None = None, x: str = "x", y: str = "y") -> Column:
    out = None
    for a in sorted(clause):
        one = (predicates or {}).get(a) or p_exact(a)
        out = one.on(x, y) if out is None else out & one.on(x, y)
    return F.coalesce(out, F.lit(False)) if out is not None else F.lit(True)


def formula_col(formula: Formula, predicates: dict[str, Predicate] | None = None, x: str = "x", y: str = "y") -> Column:
    out = None
    for c in formula.ordered():
        one = clause_col(c, predicates, x, y)
        out = one if out is None else out | one
    return out


def quick_predicates(predicates: dict[str, Predicate]) -> dict[str, Predicate]:
    """The predicates with cheap ones, which hold wherever they do, in place of those with sketches; these stand in columns ``s_<predicate>``."""
    return {n: Predicate(n, (f"s_{n}",), p.near) if p.near else p for n, p in predicates.items()}


def fired_clauses(formula: Formula, predicates: dict[str, Predicate] | None = None, x: str = "x", y: str = "y") -> Column:
    """Numbers, from 1, of the clauses that a pair satisfies."""
    return F.array_compact(F.array(*[F.when(clause_col(c, predicates, x, y), F.lit(i + 1)) for i, c in enumerate(formula.ordered())]))
