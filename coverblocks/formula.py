"""Boolean matching rules in disjunctive form, covering tests and counter-examples. Driver-side only: rules are small."""

from __future__ import annotations

import re
from collections.abc import Iterable
from dataclasses import dataclass

Clause = frozenset


@dataclass(frozen=True)
class Formula:
    """A set of clauses; a clause is a set of predicate names that must all hold."""

    clauses: frozenset

    @classmethod
    def of(cls, clauses: Iterable[Iterable[str]]) -> "Formula":
        made = frozenset(frozenset(c) for c in clauses)
        if not made:
            raise ValueError("a rule needs a clause")
        if any(not isinstance(a, str) or not a for c in made for a in c):
            raise ValueError("predicates are non-empty names")
        return cls(made)

    @property
    def attributes(self) -> list[str]:
        return sorted({a for c in self.clauses for a in c})

    def ordered(self) -> list[frozenset]:
        """Clauses in a fixed order: by their sorted names."""
        return sorted(self.clauses, key=sorted)

    def __str__(self) -> str:
        return " or ".join("(" + " and ".join(sorted(c)) + ")" for c in self.ordered())


_TOKEN = re.compile(r"\s*(\(|\)|∧|∨|¬|&&?|\|\|?|!|[A-Za-z_][\w.#-]*)")
_WORDS = {"and": "&", "or": "|", "not": "!", "∧": "&", "∨": "|", "¬": "!", "&&": "&", "||": "|"}


def parse_rule(text: str) -> Formula:
    """Read a nest of and, or, not and parentheses (also ∧ ∨ ¬ & | !) as a formula in disjunctive form."""
    tokens, at = [], 0
    while at < len(text.rstrip()):
        m = _TOKEN.match(text, at)
        if not m:
            raise ValueError(f"cannot read {text[at:]!r}")
        tokens.append(_WORDS.get(m[1].lower(), m[1]))
        at = m.end()

    def level(op: str, part):
        items = [part()]
        while tokens and tokens[0] == op:
            tokens.pop(0)
            items.append(part())
        return items[0] if len(items) == 1 else (op, *items)

    def atom():
        if not tokens:
            raise ValueError("the rule ends too early")
        t = tokens.pop(0)
        if t == "!":
            return ("!", atom())
        if t == "(":
            inner = tree()
            if not tokens or tokens.pop(0) != ")":
                raise ValueError("a parenthesis is open")
            return inner
        if t in ("&", "|", ")"):
            raise ValueError(f"{t} is out of place")
        return t

    def tree():
        return level("|", lambda: level("&", atom))

    out = tree()
    if tokens:
        raise ValueError(f"{tokens[0]!r} is left over")
    return to_dnf(out)


def to_dnf(tree) -> Formula:
    """Distribute a nest of ('&', ..), ('|', ..), ('!', x) and names.

    Negations move to the names and negated names are dropped, which weakens the rule, so what covers the
    result covers the rule. A rule of which a clause has only negated names cannot be blocked.
    """

    def walk(t, negated: bool) -> set[frozenset]:
        if isinstance(t, str):
            return {frozenset()} if negated else {frozenset([t])}
        op, *parts = t
        if op == "!":
            return walk(parts[0], not negated)
        sets = [walk(p, negated) for p in parts]
        if (op == "|") != negated:
            return set().union(*sets)
        out = {frozenset()}
        for s in sets:
            out = {a | b for a in out for b in s}
        return out

    clauses = walk(tree, False)
    if frozenset() in clauses:
        raise ValueError("a clause has no positive predicate, so only the single bucket covers it")
    return Formula.of(clauses)


def absorb(formula: Formula, levels: dict[str, str] | None = None) -> Formula:
    """Drop clauses that another one implies; ``levels`` maps a high predicate to the medium one that it implies."""
    closed = {c: close_clause(c, levels or {}) for c in formula.clauses}
    kept = [c for c in formula.ordered() if not any(closed[d] < closed[c] or (closed[d] == closed[c] and sorted(d) < sorted(c)) for d in formula.clauses if d != c)]
    return Formula.of(kept)


def close_clause(clause: frozenset, levels: dict[str, str]) -> frozenset:
    out, todo = set(clause), list(clause)
    while todo:
        low = levels.get(todo.pop())
        if low and low not in out:
            out.add(low)
            todo.append(low)
    return frozenset(out)


def close_levels(formula: Formula, levels: dict[str, str]) -> Formula:
    """Add to every clause the lower forms that its predicates imply, so that intersections can use them."""
    return Formula.of(close_clause(c, levels) for c in formula.clauses)


def covers(scheme: Iterable[Iterable[str]], formula: Formula) -> bool:
    """Every clause holds some function of the scheme as a subset; the empty function covers all."""
    return not uncovered(scheme, formula)


def uncovered(scheme: Iterable[Iterable[str]], formula: Formula) -> list[frozenset]:
    functions = [frozenset(h) for h in scheme]
    return [c for c in formula.ordered() if not any(h <= c for h in functions)]


def witness(scheme: Iterable[Iterable[str]], formula: Formula) -> list[dict] | None:
    """Two records that agree exactly on an uncovered clause: they match but share no bucket. None if all is covered."""
    open_ = uncovered(scheme, formula)
    if not open_:
        return None
    c = open_[0]
    return [{"eid": e, **{a: "same" if a in c else f"only-{e}" for a in formula.attributes}} for e in (1, 2)]
