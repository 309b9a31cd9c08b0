import pytest

from coverblocks.formula import Formula, absorb, close_levels, covers, parse_rule, witness
from coverblocks.workloads import BIZ_LEVELS, BUSINESS, BUSINESS_SUGGESTED, EQ1, EQ1_SCHEMES, MOVIE


def test_parse_and_distribute():
    assert parse_rule("(n and p) or (n and a) or (p and a and c)") == Formula.of([{"n", "p"}, {"n", "a"}, {"p", "a", "c"}])
    assert parse_rule("a and (b or c)") == Formula.of([{"a", "b"}, {"a", "c"}])
    assert parse_rule("a and not b") == Formula.of([{"a"}])
    assert parse_rule("not (not a or not b)") == Formula.of([{"a", "b"}])
    for bad in ("", "a and", "(a", "a b", "not a"):
        with pytest.raises(ValueError):
            parse_rule(bad)


def test_covering_and_witness():
    for scheme in EQ1_SCHEMES.values():
        assert covers(scheme, EQ1)
    assert covers([set()], EQ1)
    broken = [{"n", "r"}, {"r", "b", "t"}]
    assert not covers(broken, EQ1)
    x, y = witness(broken, EQ1)
    same = {a for a in EQ1.attributes if x[a] == y[a]}
    assert any(c <= same for c in EQ1.clauses) and not any(h <= same for h in broken)
    assert witness(EQ1_SCHEMES["H2"], EQ1) is None


def test_business_rule_structure():
    assert len(BUSINESS.clauses) == 11 and len(MOVIE.clauses) == 9
    closed = close_levels(BUSINESS, BIZ_LEVELS)
    assert covers(BUSINESS_SUGGESTED, closed)
    assert sum({"c1", "z1"} <= c for c in closed.clauses) == 9
    assert len(absorb(BUSINESS, BIZ_LEVELS).clauses) == 6
