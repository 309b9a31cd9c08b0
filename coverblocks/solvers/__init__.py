"""Choosing a covering scheme: the per-clause baseline, enumeration, exact cover, greedy cover and merging."""

from .cover import SolverReport, auto_cover, brute_force_cover, common_cover, exact_cover, fixed_scheme, greedy_cover, merge_cover, per_clause_cover

__all__ = ["SolverReport", "auto_cover", "brute_force_cover", "common_cover", "exact_cover", "fixed_scheme", "greedy_cover", "merge_cover", "per_clause_cover"]
