"""All solvers take a formula and a cost model and return a report. They run on the driver: rules are small."""

from __future__ import annotations

import heapq
import time
from collections.abc import Iterable
from dataclasses import dataclass, field
from itertools import combinations

from ..costs import CostModel
from ..formula import Formula, covers


@dataclass
class SolverReport:
    solver: str
    scheme: tuple[frozenset, ...]
    total: float
    finished: bool = True
    subsets: int = 0
    rounds: int = 0
    costs_requested: int = 0
    steps: list = field(default_factory=list)

    def rows(self, costs: CostModel) -> list[tuple]:
        """(function number, its attributes, cost), cheapest names first."""
        return [(i + 1, " ".join(sorted(h)), costs(h)) for i, h in enumerate(self.scheme)]


def _report(name: str, scheme: Iterable[frozenset], costs: CostModel, formula: Formula, **more) -> SolverReport:
    scheme = tuple(sorted(set(scheme), key=lambda h: (len(h), sorted(h))))
    assert covers(scheme, formula), "a solver lost a clause"
    return SolverReport(name, scheme, sum(costs(h) for h in scheme), costs_requested=costs.requested, **more)


def per_clause_cover(formula: Formula, costs: CostModel) -> SolverReport:
    """One function for each clause: at most as many times the optimum as there are clauses."""
    costs.prefetch(formula.clauses)
    return _report("per_clause", formula.clauses, costs, formula)


def common_cover(formula: Formula, costs: CostModel) -> SolverReport:
    """One function on what all clauses share; the single bucket if they share nothing."""
    return _report("common", [frozenset.intersection(*formula.clauses)], costs, formula)


def fixed_scheme(scheme: Iterable[Iterable[str]], formula: Formula, costs: CostModel) -> SolverReport:
    """A scheme given by the user; it must cover the formula."""
    functions = [frozenset(h) for h in scheme]
    if not covers(functions, formula):
        raise ValueError("the scheme does not cover the rule")
    costs.prefetch(functions)
    return _report("fixed", functions, costs, formula)


def _candidates(formula: Formula, space: str) -> dict[frozenset, int]:
    """Function -> mask of the clauses it covers. space 'clauses': intersections of clause sets; 'attributes': subsets of clauses."""
    clauses = formula.ordered()
    if space == "clauses":
        found = {clauses[0]} if clauses else set()
        found = set(clauses)
        grown = set(clauses)
        while grown:
            grown = {h & c for h in grown for c in clauses} - found
            found |= grown
    else:
        found = {frozenset(x) for c in clauses for k in range(len(c) + 1) for x in combinations(sorted(c), k)}
    return {h: sum(1 << i for i, c in enumerate(clauses) if h <= c) for h in found}


def _rank(h: frozenset):
    return (len(h), sorted(h))


def brute_force_cover(formula: Formula, costs: CostModel, space: str = "attributes", most: int = 22) -> SolverReport:
    """The cheapest covering set of functions by trying them all; for reference on small rules.

    On equal costs fewer functions win, then names. Functions of which a cheaper one covers as much never help.
    """
    table = _candidates(formula, space)
    costs.prefetch(table)
    full = (1 << len(formula.clauses)) - 1
    by_mask: dict[int, frozenset] = {}
    for h in sorted(table, key=lambda h: (costs(h), _rank(h))):
        by_mask.setdefault(table[h], h)
    usable = [h for m, h in by_mask.items() if m]
    if len(usable) > most:
        raise ValueError(f"{len(usable)} functions are too many to try all sets of them")
    best, tried = None, 0
    for k in range(1, min(len(usable), len(formula.clauses)) + 1):
        for pick in combinations(sorted(usable, key=_rank), k):
            tried += 1
            mask = 0
            for h in pick:
                mask |= table[h]
            if mask == full:
                key = (sum(costs(h) for h in pick), k, [sorted(h) for h in pick])
                if best is None or key < best[0]:
                    best = (key, pick)
    return _report(f"brute_{space}", best[1], costs, formula, subsets=tried)


def exact_cover(formula: Formula, costs: CostModel, canonical: bool = False, relax: bool = False, time_budget_s: float | None = None) -> SolverReport:
    """Optimal scheme by recursion over sets of clauses that are left, each solved once.

    A step pays for the intersection of a non-empty set of left clauses and goes on with what it does not
    cover. canonical: the set always holds the first left clause, which loses no optimum and tries fewer sets.
    relax: also try every subset of the intersection, for overlapping buckets, where more attributes can cost more.
    Beyond the time budget the per-clause scheme stands in, marked as not finished.
    """
    clauses = formula.ordered()
    t = len(clauses)
    began = time.monotonic()
    share: list = [None] * (1 << t)
    for m in range(1, 1 << t):
        low = m & -m
        rest = m ^ low
        c = clauses[low.bit_length() - 1]
        share[m] = c if not rest else share[rest] & c
        if time_budget_s is not None and not m & 0xFFF and time.monotonic() - began > time_budget_s:
            return _report("exact", formula.clauses, costs, formula, finished=False)
    costs.prefetch(set(share[1:]))
    pick: dict[frozenset, tuple] = {}
    if relax:
        costs.prefetch({frozenset(x) for s in set(share[1:]) for k in range(len(s) + 1) for x in combinations(sorted(s), k)})
    for s in set(share[1:]):
        options = [frozenset(x) for k in range(len(s) + 1) for x in combinations(sorted(s), k)] if relax else [s]
        best = min(options, key=lambda h: (costs(h), -len(h), sorted(h)))
        pick[s] = (costs(best), best)
    covered = {h: sum(1 << i for i, c in enumerate(clauses) if h <= c) for _, h in pick.values()}
    memo: dict[int, tuple] = {0: (0, 0, ())}
    tried = 0
    for left in range(1, 1 << t):
        best = None
        low = left & -left
        part = left
        while part:
            if not canonical or part & low:
                tried += 1
                c, h = pick[share[part]]
                rest = memo[left & ~covered[h]]
                key = (c + rest[0], 1 + rest[1])
                if best is None or key <= best[:2]:
                    scheme = tuple(sorted((*rest[2], tuple(sorted(h)))))
                    if best is None or (*key, scheme) < best:
                        best = (*key, scheme)
            part = (part - 1) & left
        memo[left] = best
        if time_budget_s is not None and time.monotonic() - began > time_budget_s:
            return _report("exact", formula.clauses, costs, formula, finished=False, subsets=tried)
    name = "exact" + ("_canonical" if canonical else "") + ("_relaxed" if relax else "")
    return _report(name, [frozenset(h) for h in memo[(1 << t) - 1][2]], costs, formula, subsets=tried)


def greedy_cover(formula: Formula, costs: CostModel, space: str = "clauses", time_budget_s: float | None = None) -> SolverReport:
    """Again and again the function that covers most new clauses for its cost; within log t of the optimum."""
    table = _candidates(formula, space)
    began = time.monotonic()
    costs.prefetch(table)
    full, done, scheme, steps = (1 << len(formula.clauses)) - 1, 0, [], []
    while done != full:
        if time_budget_s is not None and time.monotonic() - began > time_budget_s:
            left = [c for i, c in enumerate(formula.ordered()) if not done >> i & 1]
            return _report("greedy", [*scheme, *left], costs, formula, finished=False, rounds=len(steps), steps=steps)
        gain = {h: (m & ~done).bit_count() for h, m in table.items() if m & ~done}
        h = min(gain, key=lambda h: (costs(h) / gain[h], -gain[h], -len(h), sorted(h)))
        done |= table[h]
        scheme.append(h)
        steps.append((len(scheme), " ".join(sorted(h)), costs(h)))
    return _report("greedy", scheme, costs, formula, rounds=len(steps), subsets=len(table), steps=steps)


def merge_cover(formula: Formula, costs: CostModel, heap: bool = True) -> SolverReport:
    """Start with one function for each clause; replace the pair that saves most by its intersection while one saves.

    heap: after a merge only pairs with the new function are scored; otherwise all pairs are scored in every round.
    """
    scheme = set(formula.clauses)
    rounds, steps = 0, []

    def scored(pairs):
        pairs = [tuple(sorted(p, key=sorted)) for p in pairs]
        costs.prefetch({h for p in pairs for h in p} | {a & b for a, b in pairs})
        return [(-(costs(a) + costs(b) - costs(a & b)), sorted(a), sorted(b), a, b) for a, b in pairs]

    queue = scored(combinations(scheme, 2))
    heapq.heapify(queue)
    while queue:
        if not heap:
            queue = scored(combinations(scheme, 2))
            heapq.heapify(queue)
            if not queue:
                break
        worth, _, _, a, b = heapq.heappop(queue)
        if a not in scheme or b not in scheme:
            continue  # one of them is merged already
        if worth >= 0:
            break
        new = a & b
        scheme -= {a, b}
        rounds += 1
        steps.append((rounds, " ".join(sorted(a)), " ".join(sorted(b)), -worth))
        if heap:
            for x in scored((new, h) for h in scheme if h != new):
                heapq.heappush(queue, x)
        scheme.add(new)
    return _report("merge_heap" if heap else "merge", scheme, costs, formula, rounds=rounds, steps=steps)


def auto_cover(formula: Formula, costs: CostModel) -> SolverReport:
    """Exact for up to 10 clauses, greedy for up to 20, merging beyond."""
    t = len(formula.clauses)
    return exact_cover(formula, costs, canonical=True) if t <= 10 else greedy_cover(formula, costs) if t <= 20 else merge_cover(formula, costs)
