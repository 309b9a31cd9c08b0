from pyspark.sql import functions as F

from coverblocks.blocking import compose, grid_blocks, hamming_blocks, prefix_blocks, table_blocks
from coverblocks.execute import all_pairs, candidates, clusters, distinct_pairs, link_pairs, match_pairs, uncovered_pairs
from coverblocks.formula import Formula
from coverblocks.operators.components import connected_components
from coverblocks.predicates import p_gram_hamming, p_jaccard, p_within
from coverblocks.sampling import CompositeCosts, sample_buckets
from coverblocks.views import entity_view
from coverblocks.workloads import PAGE_RULE
from conftest import SMALL


def test_functions_cover_their_predicates(spark):
    docs = entity_view(spark, SMALL, "doc_e").select("eid", "n1", "n2", "g1")
    cust = entity_view(spark, SMALL, "cust_e").select("eid", "acctbal")
    cases = [
        (docs, p_jaccard("n2", 4, 0.4, "x"), prefix_blocks("n2", 4, 0.4, name="x")),
        (docs, p_gram_hamming("n1", 4, 12, "x"), hamming_blocks("n1", 4, 12, name="x")),
        (cust, p_within(("acctbal",), 40.0, "x"), grid_blocks(["acctbal"], 40.0, name="x")),
    ]
    rule = Formula.of([{"x"}])
    for df, predicate, function in cases:
        want = {tuple(r) for r in all_pairs(df, rule, {"x": predicate}).collect()}
        got = {tuple(r) for r in match_pairs(df, rule, [{"x"}], {"x": predicate}, {"x": function}).collect()}
        assert want and got == want


def test_composition_laws_and_overlap(spark):
    df = spark.createDataFrame([(1, ["p", "q"], ["r", "s"]), (2, ["p", "q"], ["r", "s"]), (3, [], ["r"])], "eid long, u array<string>, v array<string>")
    f, g = (table_blocks(df.select("eid", F.col(c).alias("buckets")), most=2, name=c) for c in "uv")
    one = {(r["eid"], tuple(r["bucket"])) for r in compose(df, [f, g]).collect()}
    assert one == {(r["eid"], tuple(r["bucket"])) for r in compose(df, [g, f]).collect()} and len(one) == 8
    costs = CompositeCosts(df.select("eid"), {"u": f, "v": g})
    assert (costs(["u"]), costs(["u", "v"])) == (8, 16)


def test_null_has_no_bucket_and_never_matches(spark):
    df = spark.createDataFrame([(1, None), (2, None), (3, "a"), (4, "a")], "eid long, k string")
    assert [tuple(r) for r in match_pairs(df, Formula.of([{"k"}]), [{"k"}]).collect()] == [(3, 4)]


def test_draws_follow_bucket_sizes(spark):
    df = spark.range(40).select(F.col("id").alias("eid"), F.when(F.col("id") % 4 == 0, F.array(F.lit("a"), F.lit("b"))).otherwise(F.array(F.lit("b"))).alias("buckets"))
    f = table_blocks(df, most=2, name="t")
    for method in ("reject", "weighted"):
        drawn = {}
        for seed in range(60):
            for r in sample_buckets(df, [f], 400, seed=seed, method=method).where("accepted").groupBy("bucket").count().collect() if seed < 6 else []:
                drawn[r["bucket"][0]] = drawn.get(r["bucket"][0], 0) + r["count"]
        share = drawn["a"] / sum(drawn.values())
        assert abs(share - 10 / 50) < 0.05


def test_dedup_modes_and_salting_agree(spark):
    df = entity_view(spark, SMALL, "page_e")
    scheme = [{"title"}, {"host", "num"}, {"hl"}]
    a = {tuple(r) for r in distinct_pairs(df, scheme, dedup="distinct").collect()}
    b = [tuple(r) for r in distinct_pairs(df, scheme, dedup="first").collect()]
    c = [tuple(r) for r in candidates(df, [{"hl"}], block=3).select("a", "b").collect()]
    plain = [tuple(r) for r in candidates(df, [{"hl"}]).select("a", "b").collect()]
    assert set(b) == a and len(b) == len(a)
    assert sorted(c) == sorted(plain)
    assert uncovered_pairs(df, PAGE_RULE, [{"title"}, {"host", "num"}]).count() == 0


def test_giant_bucket(spark):
    df = spark.range(600).select(F.col("id").alias("eid"), F.lit("same").alias("k"))
    assert candidates(df, [{"k"}], block=64).count() == 600 * 599 // 2


def test_components(spark):
    edges = [(i, i + 1) for i in range(0, 50)] + [(100, 101), (103, 101), (7, 7)]
    got = {r["node"]: r["component"] for r in connected_components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert all(got[i] == 0 for i in range(51)) and got[103] == got[101] == 100 and 7 in got
    assert connected_components(spark.createDataFrame([], "a long, b long")).count() == 0
    star = spark.range(1, 500).select(F.lit(0).cast("long").alias("a"), F.col("id").alias("b"))
    assert clusters(star).where("cid = 0").count() == 500


def exchanges(df):
    return df._jdf.queryExecution().executedPlan().toString().count("Exchange hashpartitioning")


def test_first_common_function_adds_no_exchange(spark):
    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        df = entity_view(spark, SMALL, "page_e")
        scheme = [{"title"}, {"host", "num"}]
        first, plain = distinct_pairs(df, scheme, dedup="first"), candidates(df, scheme)
        assert exchanges(first) == exchanges(plain) < exchanges(distinct_pairs(df, scheme, dedup="distinct"))
        assert {tuple(r) for r in first.collect()} == {tuple(r) for r in plain.select("a", "b").distinct().collect()} and first.count() == first.distinct().count()
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)


def test_giant_buckets_of_two_sources_are_split(spark):
    left = spark.createDataFrame([(i, "hot" if i % 3 else f"k{i % 5}", i % 7) for i in range(90)], "eid long, u string, v int")
    right = spark.createDataFrame([(1000 + i, "hot" if i % 2 else f"k{i % 5}", i % 7) for i in range(80)], "eid long, u string, v int")
    rule = Formula.of([{"u", "v"}, {"v"}])
    want = {(a["eid"], b["eid"]) for a in left.collect() for b in right.collect() if a["v"] == b["v"]}
    for block in (7, 10_000):
        got = link_pairs(left, right, rule, [{"u"}, {"v"}], block=block).collect()
        assert len(got) == len(want) and {tuple(r) for r in got} == want


def test_all_pairs_in_blocks(spark):
    df = spark.createDataFrame([(i, i % 4) for i in range(60)], "eid long, u int")
    want = {(a, b) for a in range(60) for b in range(a + 1, 60) if a % 4 == b % 4}
    for block in (7, 1000):
        got = all_pairs(df, Formula.of([{"u"}]), block=block).collect()
        assert len(got) == len(want) and {tuple(r) for r in got} == want


def test_weighted_and_rejected_draws_estimate_alike(spark):
    buckets = spark.createDataFrame([(i, [f"a{i % 40}", f"b{i % 9}"] if i % 2 else [f"a{i % 40}"]) for i in range(2000)], "eid long, buckets array<string>")
    fs = {"u": table_blocks(buckets, most=2, name="u")}
    df = buckets.select("eid")
    exact = CompositeCosts(df, fs)(["u"])
    for method in ("weighted", "reject"):
        est = CompositeCosts(df, fs, c=30, method=method)(["u"])
        assert abs(est / exact - 1) < 0.3, (method, est, exact)
    near_unique = table_blocks(spark.range(2000).select(F.col("id").alias("eid"), F.array(F.col("id").cast("string")).alias("buckets")), most=1, name="w")
    assert CompositeCosts(df, {"w": near_unique}, c=10)(["w"]) == 2000
