"""Pairs that are tested where they meet: what is found, and that no pair is shuffled on the way."""

import random

from pyspark.sql import functions as F

from coverblocks import catalogue
from coverblocks.execute import range_pairs, vector_pairs
from conftest import SMALL


def shuffles(df):
    return df._jdf.queryExecution().executedPlan().toString().count("Exchange hashpartitioning")


def test_vector_pairs_in_blocks(spark):
    r = random.Random(3)
    rows = [(i, r.randrange(2), [r.gauss(0, 1) for _ in range(4)] if i % 17 else None) for i in range(60)] + [(99, 0, [0.0] * 4)]
    df = spark.createDataFrame(rows, "eid long, label int, embedding array<float>")
    dot = lambda a, b: sum(x * y for x, y in zip(a, b))
    cos = lambda a, b: dot(a, b) / (dot(a, a) * dot(b, b)) ** 0.5
    whole = [x for x in rows if x[2] and any(x[2])]
    want = {(a[0], b[0]) for a in whole for b in whole if a[0] < b[0] and a[1] == b[1] and cos(a[2], b[2]) >= 0.3}
    for block in (4096, 7):
        got = vector_pairs(df, [{"label"}], 0.3, block=block).collect()
        assert {(x["a"], x["b"]) for x in got} == want and len(got) == len(want)


def test_vector_query_shuffles_no_pairs(spark):
    """candidates were made distinct and joined twice to the vectors."""
    assert shuffles(catalogue.queries()["p_vector"](spark, SMALL)) <= 2


def test_range_pairs_meet_once(spark):
    r = random.Random(4)
    rows = [(i, r.randrange(2), r.choice([None, float(r.randrange(-40, 40)), r.uniform(-40, 40)])) for i in range(120)]
    df = spark.createDataFrame(rows, "eid long, g int, v double")
    want = sorted((a[0], b[0]) for a in rows for b in rows if a[0] < b[0] and a[1] == b[1] and None not in (a[2], b[2]) and abs(a[2] - b[2]) <= 5)
    for block in (4096, 3):
        met = range_pairs(df, ["g"], "v", 5.001, block=block).where(F.abs(F.col("x.v") - F.col("y.v")) <= 5)
        assert sorted((x["a"], x["b"]) for x in met.collect()) == want


def test_range_query_shuffles_no_pairs(spark):
    """all pairs of a segment were shuffled before the distance was looked at."""
    assert shuffles(catalogue.queries()["p_within"](spark, SMALL)) <= 4


def test_uncovered_counts_and_the_pairs_themselves(spark):
    """every scheme's own pairs were made and joined to the matches."""
    from coverblocks.execute import uncovered_counts, uncovered_pairs
    from coverblocks.queries_methods import _SCHEMES, EQ1, view

    df = view(spark, SMALL, "part_e")
    got = {r["scheme"]: r["n_uncovered"] for r in uncovered_counts(df, EQ1, _SCHEMES).collect()}
    assert got == {k: uncovered_pairs(df, EQ1, h).count() for k, h in _SCHEMES.items()}
    assert shuffles(catalogue.queries()["m02a_uncovered_pairs"](spark, SMALL)) <= 4


def test_all_pairs_compares_equal_rows_once(spark):
    """rows that agree on the rule's columns are one class; nulls, giant classes and single rows keep all their pairs."""
    from coverblocks.execute import all_pairs
    from coverblocks.formula import Formula

    r = random.Random(5)
    rows = [(i, r.choice(["p", "q", None]), r.choice([1, 2, None])) for i in range(70)]
    df = spark.createDataFrame(rows, "eid long, u string, w int")
    same = lambda a, b: a is not None and a == b
    want = sorted((a[0], b[0]) for a in rows for b in rows if a[0] < b[0] and (same(a[1], b[1]) or same(a[2], b[2])))
    for block in (4096, 3):
        out = all_pairs(df, Formula.of([{"u"}, {"w"}]), block=block)
        assert sorted(map(tuple, out.collect())) == want
    assert "Join" in out._jdf.queryExecution().toString() and "unhex" in out._jdf.queryExecution().toString()


def test_counts_of_matches_need_no_pairs(spark, monkeypatch):
    """the count came from all pairs, which grow with the square of a bucket."""
    from coverblocks import queries_methods

    def never(*a, **k):
        raise AssertionError("pairs were made")

    for f in ("match_pairs", "distinct_pairs"):
        monkeypatch.setattr(f"coverblocks.execute.{f}", never)
        monkeypatch.setattr(f"coverblocks.measures.{f}", never, raising=False)
    assert queries_methods.QUERIES["c04_matching_pairs"](spark, SMALL).count() == 2


def test_completeness_comes_from_blocks_of_vectors(spark, monkeypatch):
    """cosines were computed a pair at a time."""
    monkeypatch.setattr("coverblocks.queries_workloads.match_pairs", None)
    got = catalogue.queries()["w18a_vector_lsh_completeness"](spark, SMALL).first()
    assert got["found"] <= got["matches"] and (not got["matches"] or abs(got["found"] / got["matches"] - got["completeness"]) < 1e-6)


def test_matcher_that_accepts_nothing():
    """it was an error; a forest that saw hardly a match is such a matcher."""
    from coverblocks.convert.forest import blackbox_to_formula

    f, minimal = blackbox_to_formula(lambda vs: [False] * len(vs), {"a": 2, "b": 1})
    assert f.ordered() == [] and minimal == []


def test_sums_over_pairs_without_pairs(spark):
    """F8: all pairs of a bucket were made to be counted."""
    from coverblocks.execute import pair_sums

    r = random.Random(6)
    rows = [(r.randrange(50) - 9, r.choice(["p", None, "q"]), r.randrange(2)) for _ in range(90)]
    df = spark.createDataFrame(rows, "eid long, s string, t int")
    want = [a[0] for a in rows for b in rows if a[0] < b[0] and a[1] == b[1] and a[1] and a[2] == b[2]]
    for block in (1, 8, 4096):
        got = pair_sums(df, ["s", "t"], block=block).first()
        assert (got["n"], got["ids"]) == (len(want), sum(want))
    assert tuple(pair_sums(df.where("false"), ["s"]).first()) == (0, None)
    plan = catalogue.queries()["op_join_salted"](spark, SMALL)._jdf.queryExecution().optimizedPlan().toString()
    assert "eid_a" not in plan and "Window" in plan


def test_short_passages_are_found(spark, tmp_path):
    """passages of five words or fewer, and of six that end inside a word, were never found."""
    spark.createDataFrame([(1, "we saw ONE two three four five here"), (2, "Alpha bravo charlie delta echo foxtrots"), (3, None)], "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(7, "one two three four five"), (8, "alpha bravo charlie delta echo foxtrot"), (9, "two")], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    got = catalogue.queries()["p_contains"](spark, str(tmp_path)).collect()
    assert sorted((r["a"], r["b"]) for r in got) == [(1, 7), (1, 9), (2, 8)]


def test_matches_between_classes(spark):
    """equal rows were met one by one. Nulls agree with nothing, a row alone makes no pair."""
    from coverblocks.execute import match_classes
    from coverblocks.formula import Formula

    r = random.Random(7)
    rows = [(i, r.choice(["p", "q", None]), r.choice([1, 2, None]), r.randrange(2)) for i in range(60)]
    df = spark.createDataFrame(rows, "eid long, u string, w int, z int")
    same = lambda a, b: a is not None and a == b
    want = sorted((a[0], b[0]) for a in rows for b in rows if a[0] < b[0] and (same(a[1], b[1]) and a[3] == b[3] or same(a[2], b[2]) and a[3] == b[3]))
    out = match_classes(df, Formula.of([{"u", "z"}, {"w", "z"}]))
    assert sorted(map(tuple, out.collect())) == want
    assert "ids_a" in catalogue.queries()["m18_match_pairs_part"](spark, SMALL)._jdf.queryExecution().optimizedPlan().toString()


def test_names_are_compared_once_a_bucket(spark):
    """a Python function saw every pair of rows, not every pair of different names."""
    out = catalogue.queries()["p_jw"](spark, SMALL)
    assert "ids_a" not in out._jdf.queryExecution().optimizedPlan().toString()
    rows = out.collect()
    members = {r["b"] for r in rows if r["member"]}
    assert not any(r["a"] in members or r["b"] in members for r in rows if not r["member"])


def test_pairs_are_sifted_by_sketches(spark):
    """bucket lists and texts went through the join with every tuple, twice."""
    import duckdb

    from coverblocks.blocking.functions import exact_blocks, hamming_blocks
    from coverblocks.execute import match_pairs
    from coverblocks.formula import Formula
    from coverblocks.predicates import p_exact, p_gram_hamming

    r = random.Random(8)
    rows = [(i, r.choice([None, "", "ab", "the cat sat on the mat", "the cat sits on the mat", "a dog"]) , r.randrange(3)) for i in range(40)]
    df = spark.createDataFrame(rows, "eid long, n string, k int")
    grams = lambda s: {s[i : i + 3] for i in range(max(1, len(s) - 2))} if s else set()
    want = sorted((a[0], b[0]) for a in rows for b in rows if a[0] < b[0] and a[2] == b[2] and a[1] is not None and b[1] is not None and len(grams(a[1]) ^ grams(b[1])) <= 6)
    own, fs = {"near": p_gram_hamming("n", 3, 6, "near"), "k": p_exact("k")}, {"near": hamming_blocks("n", 3, 6, name="near"), "k": exact_blocks("k")}
    rule = Formula.of([{"near", "k"}])
    for scheme in ([{"near"}], [{"near", "k"}]):
        out = match_pairs(df, rule, scheme, own, fs)
        assert sorted(map(tuple, out.collect())) == want
        assert "sig" not in out._jdf.queryExecution().optimizedPlan().toString()
    sql = catalogue.oracle_sql()["w11a_planned_fuzzy_rule"]
    con = duckdb.connect()
    for t in ("documents", "labels"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SMALL}/{t}.parquet'")
    assert sorted(map(tuple, catalogue.queries()["w11a_planned_fuzzy_rule"](spark, SMALL).collect())) == sorted(con.execute(f"SELECT a, b FROM ({sql})").fetchall())


def test_p_jw_returns_classes_and_not_all_pairs_of_copies(spark, tmp_path):
    """copies of parts were expanded into all pairs. Classes, members and links come to the same pairs."""
    import duckdb
    from conftest import SMALL, against_duckdb

    from coverblocks.queries_operators import ORACLES, QUERIES

    con = duckdb.connect()
    con.execute(f"COPY (SELECT p.* REPLACE (p_partkey + 1000000 * i AS p_partkey) FROM '{SMALL}/part.parquet' p, range(4) r(i)) TO '{tmp_path}/part.parquet' (FORMAT parquet)")
    names = "region nation customer supplier orders lineitem events documents embeddings pages benchmark labels conversations".split()
    for t in names:
        (tmp_path / f"{t}.parquet").symlink_to(f"{SMALL}/{t}.parquet")
    against_duckdb(spark, QUERIES["p_jw"], ORACLES["p_jw"], str(tmp_path))
    got = QUERIES["p_jw"](spark, str(tmp_path)).collect()
    of = {r["b"]: r["a"] for r in got if r["member"]}
    score = {(r["a"], r["b"]): r["score"] for r in got if not r["member"]}
    rows = con.execute(f"SELECT p_partkey, p_name, p_brand, p_type FROM '{tmp_path}/part.parquet'").fetchall()
    every = con.execute(f"SELECT x.p_partkey, y.p_partkey, round(jaro_winkler_similarity(x.p_name, y.p_name), 6) FROM '{tmp_path}/part.parquet' x JOIN '{tmp_path}/part.parquet' y ON x.p_brand = y.p_brand AND x.p_type = y.p_type AND x.p_partkey < y.p_partkey WHERE round(jaro_winkler_similarity(x.p_name, y.p_name), 6) > 0.8").fetchall()
    near = lambda a, b: 1.0 if of.get(a, a) == of.get(b, b) else score[tuple(sorted((of.get(a, a), of.get(b, b))))]
    assert len(every) > len(got) and all(abs(near(a, b) - s) < 2e-6 for a, b, s in every)
    assert len(of) + len({of.get(k, k) for k, *_ in rows}) == len(rows)


def test_tables_of_grams_and_rows_are_not_broadcast(spark):
    """the packed size of the entities' file stood for that of their grams, which the driver then had to hold."""
    from coverblocks.blocking.functions import hamming_blocks, prefix_blocks
    from coverblocks.execute import verify
    from coverblocks.formula import Formula
    from coverblocks.predicates import p_gram_hamming
    from coverblocks.session import materialize

    df = materialize(spark.createDataFrame([(i, f"text {i % 7} of many") for i in range(30)], "eid long, n string"), "rows")
    made = [f.add(df, "b") for f in (hamming_blocks("n", 4, 3), prefix_blocks("n", 4, 0.7))]
    pairs = spark.createDataFrame([(0, 7), (0, 1)], "a long, b long")
    made.append(verify(df, pairs, Formula.of([{"near"}]), {"near": p_gram_hamming("n", 4, 0, "near")}))
    assert [tuple(r) for r in made[-1].collect()] == [(0, 7)]
    assert all("Broadcast" not in x._jdf.queryExecution().executedPlan().toString() for x in made)
