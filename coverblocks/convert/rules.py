"""Weighted first-order rules: their extensional bodies become clauses; rules with inferred bodies are left to the engine."""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass

from ..formula import Formula


@dataclass(frozen=True)
class Rule:
    """body: literals as (predicate, attribute); a predicate in ``inferred`` is decided by the matcher itself."""

    body: tuple[tuple[str, str], ...]
    weight: float = 1.0
    head: str = "match"
    inferred: frozenset = frozenset({"match"})

    @property
    def extensional(self) -> bool:
        return all(p not in self.inferred for p, _ in self.body)

    @property
    def transitive(self) -> bool:
        return bool(self.body) and all(p == self.head for p, _ in self.body)


def rules_to_formula(rules: Iterable[Rule]) -> tuple[Formula, bool]:
    """(formula of the extensional rules of positive weight, whether a transitive rule asks for closure)."""
    rules = list(rules)
    clauses = [frozenset(a for _, a in r.body) for r in rules if r.extensional and r.weight > 0]
    return Formula.of(clauses), any(r.transitive for r in rules)
