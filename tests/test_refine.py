"""Costs by refinement against those by grouping sets, and how little is shuffled."""

import random

from coverblocks import refine
from coverblocks.costs import ExactCosts, _grouped, _names
from coverblocks.queries_methods import _closure
from coverblocks.views import entity_view
from coverblocks.workloads import BIZ_LEVELS, BUSINESS, frozen_rule
from coverblocks.formula import close_levels
from coverblocks.measures import union_signs
from conftest import MIDDLE, SMALL


def _table(spark, n=3000):
    r = random.Random(3)
    some = lambda *x: None if r.random() < 0.1 else r.choice(x)
    rows = [(some(*range(40)), some(*"abc"), some(0.0, -0.0, 1.5, float("nan")), r.randrange(n), some(True, False)) for _ in range(n)]
    return spark.createDataFrame(rows, "a int, b string, c double, d long, e boolean")


_SETS = _names([{"a"}, {"a", "b"}, {"a", "c"}, {"a", "b", "c"}, {"a", "d"}, {"a", "b", "c", "d", "e"}, {"b", "c"}, {"e"}, {"d", "b"}])


def test_refined_equals_grouping_sets(spark):
    df = _table(spark)
    for pairs in ("ordered", "unordered"):
        costs = ExactCosts(df, pairs)
        costs.prefetch(_SETS)
        assert {s: costs(s) for s in _SETS} == {s: c for s, (c, _) in _grouped(df, _SETS, pairs).items()}
        assert costs.jobs <= 1  # what shares an attribute takes no job of grouping sets


def test_parts_that_are_too_large_take_grouping_sets(spark, monkeypatch):
    monkeypatch.setattr(refine, "PART_ROWS", 1500)
    monkeypatch.setattr(refine, "MOST_ROWS", 2500)
    df = _table(spark).unionByName(_table(spark).selectExpr("7 AS a", "b", "c", "d", "e"))
    asked = []

    def grouped(part, sets):
        asked.append(part.count())
        return _grouped(part, sets)

    got = refine.refined(df, _SETS, df.count(), grouped)
    assert asked and max(asked) < df.count()
    assert got == {s: x for s, x in _grouped(df, _SETS).items() if s in got} and len(got) >= 6


def test_costs_of_rules_share_a_shuffle(spark):
    biz = close_levels(BUSINESS, BIZ_LEVELS)
    for view, sets in (("biz_e", _closure(biz)), ("line_e", union_signs(frozen_rule(6, 8)))):
        df = entity_view(spark, SMALL, view)
        sets = _names(sets)
        costs = ExactCosts(df)
        costs.prefetch(sets)
        assert costs.jobs <= 1
        assert {s: costs(s) for s in sets} == {s: c for s, (c, _) in _grouped(df, sets).items()}


def test_shuffle_files_go_when_a_frame_is_written(spark):
    import glob
    import os

    from coverblocks.session import materialize

    local = spark.sparkContext.getConf().get("spark.local.dir", None) or spark._jvm.org.apache.spark.util.Utils.getLocalDir(spark.sparkContext._jsc.sc().conf())
    count = lambda: len([f for f in glob.glob(f"{local}/**/shuffle_*.data", recursive=True)] + [f for f in glob.glob(f"{os.path.dirname(local.rstrip('/'))}/blockmgr-*/**/shuffle_*.data", recursive=True)])
    before = count()
    for _ in range(3):
        materialize(entity_view(spark, MIDDLE, "line_e").groupBy("o").count(), "test")
    assert count() <= before


def test_two_feeds_are_counted_like_pairs(spark):
    """Repeated rows count once; a key with several values is paired, so that its pairs are made one."""
    from coverblocks.queries_workloads import _FEEDS, _KEYS, feed_pairs

    r, names = random.Random(5), _FEEDS.attributes
    some = lambda: None if r.random() < 0.05 else r.randrange(2)
    for keys in (10_000, 60):  # all keys are met once, or many with several values
        made = [(r.random() < 0.4, r.randrange(keys), r.choice([None, 1, 2]) if keys == 60 else 1, 1, 1, *[some() for _ in names]) for _ in range(150)]
        made += made[:20]
        df = spark.createDataFrame(made, "in_b boolean, " + ", ".join(f"{c} long" for c in (*_KEYS, *names)))
        seen = {(a[1:5], b[1:5]) for a in made for b in made if not a[0] and b[0] and any(all(a[5 + names.index(c)] is not None and a[5 + names.index(c)] == b[5 + names.index(c)] for c in clause) for clause in _FEEDS.clauses)}
        assert feed_pairs(df) == (len(seen), sum(a == b and None not in a for a, b in seen))
