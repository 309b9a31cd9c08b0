"""Running a scheme: candidates within buckets, each pair once, verified with the whole rule."""

from __future__ import annotations

from collections.abc import Iterable
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .blocking.functions import BlockingFunction, exact_blocks, with_lists
from .formula import Formula
from .operators.components import connected_components
from .predicates import Predicate, formula_col, quick_predicates
from .session import materialize

#: Entities of a bucket beyond which it is cut into blocks that are joined pair by pair.
BLOCK = 4096


def _functions(scheme, functions: dict[str, BlockingFunction] | None) -> list[list[BlockingFunction]]:
    own = functions or {}
    return [[own.get(a) or exact_blocks(a) for a in sorted(h)] for h in sorted({frozenset(h) for h in scheme}, key=lambda h: (len(h), sorted(h)))]


def _named(groups: list[list[BlockingFunction]]) -> dict[str, BlockingFunction]:
    return {f.name: f for fs in groups for f in fs}


def _tuples(fs: list[BlockingFunction]):
    """All bucket tuples of an entity, one bucket of each function; none if a list is empty."""
    lists = [F.col(f"b_{f.name}").cast("array<string>") for f in fs]  # they may be numbers
    if all(f.most == 1 for f in fs):  # stays in generated code
        some = F.lit(True)
        for x in lists:
            some = some & (F.size(x) == 1)
        return F.when(some, F.array(F.array(*[F.get(x, F.lit(0)) for x in lists]).cast("array<string>"))).otherwise(F.array().cast("array<array<string>>"))

    def grown(tuples, x):
        return F.flatten(F.transform(tuples, lambda t: F.transform(x, lambda v: F.array_append(t, v))))

    return reduce(grown, lists, F.array(F.array().cast("array<string>")))


def placed(df: DataFrame, scheme: Iterable[Iterable[str]], functions: dict[str, BlockingFunction] | None = None, key: str = "eid", carry: bool = False, columns: Iterable[str] = ()) -> DataFrame:
    """(fid, bucket, eid): the candidate relation; an entity once for each bucket tuple of each function, from one scan.

    carry: also sig, the entity's bucket lists by function name. columns: also v, a struct of these columns.
    """
    groups = _functions(scheme, functions)
    names = _named(groups)
    wide = with_lists(df, names.values())

    def spots_of(fid, fs):
        return F.transform(_tuples(fs), lambda t: F.struct(F.lit(fid).alias("fid"), t.alias("bucket")))

    spots = [spots_of(fid, fs) for fid, fs in enumerate(groups, 1)]
    sig = [F.struct(*[F.col(f"b_{n}").cast("array<string>").alias(f"s{i}") for i, n in enumerate(names)]).alias("sig")] if carry and names else []
    sig += [F.struct(*columns).alias("v")] if columns else []
    rows = wide.select(F.col(key).alias("eid"), *sig, F.explode(F.concat(*spots) if len(spots) > 1 else spots[0]).alias("spot"))
    return rows.select("spot.fid", "spot.bucket", "eid", *[c for c in ("sig", "v") if c in rows.columns])


def _blocks(rows: DataFrame, sizes: DataFrame, m: str, block: int):
    """rows with g, the number of blocks of their bucket, and own, the row's block."""
    g = F.ceil(F.coalesce(m, F.lit(1)) / F.lit(block)).cast("int")
    return rows.join(sizes, ["fid", "bucket"], "left").withColumn("g", F.greatest(g, F.lit(1))).withColumn("own", F.pmod(F.xxhash64("eid"), F.col("g")).cast("int"))


def salted(rows: DataFrame, block: int = BLOCK, first: bool = False) -> DataFrame:
    """(fid, bucket, eid, own, x, y, ..): a bucket of m rows is g = ceil(m / block) blocks; a row goes to every pair of blocks with its own.

    Pairs of blocks are the join's keys, so a bucket that holds a third of all rows is dealt over g(g+1)/2
    tasks and nothing is collected. Small buckets have one block. first: giant buckets are found beforehand, so that
    wide rows are not shuffled to meet the sizes of theirs.
    """
    more = [c for c in rows.columns if c not in ("fid", "bucket", "eid")]
    sizes = rows.groupBy("fid", "bucket").agg(F.count(F.lit(1)).alias("m")).where(F.col("m") > block)
    if first:
        sizes = materialize(sizes, "giants")
        sizes = F.broadcast(sizes) if sizes.count() <= 100_000 else sizes
    return (
        _blocks(rows, sizes, "m", block)
        .withColumn("other", F.explode(F.sequence(F.lit(0), F.col("g") - 1)))
        .select("fid", "bucket", "eid", *more, "own", F.least("own", "other").alias("x"), F.greatest("own", "other").alias("y"))
    )


def _met(rows: DataFrame) -> DataFrame:
    """Every unordered pair of every bucket, as an equi-join that can spill; a side's columns but the keys get _a and _b."""
    keys, spark = ["fid", "bucket", "x", "y"], rows.sparkSession
    # a small table makes many pairs: blocks are dealt over all cores however few files or bytes there are
    n = max(8 * spark.sparkContext.defaultParallelism, int(spark.conf.get("spark.sql.shuffle.partitions")))
    sides = [rows.select(*keys, *[F.col(c).alias(f"{c}_{side}") for c in rows.columns if c not in keys]).repartition(n, *keys) for side in "ab"]
    both = sides[0].join(sides[1].hint("merge"), keys).where("eid_a < eid_b")
    return both.where("(x = y AND own_a = x AND own_b = x) OR (x < y AND own_a <> own_b)")


def candidates(df: DataFrame, scheme, functions: dict[str, BlockingFunction] | None = None, key: str = "eid", block: int = BLOCK) -> DataFrame:
    """(fid, bucket, a, b) with a < b: every unordered pair of every bucket."""
    return _met(salted(placed(df, scheme, functions, key), block)).select("fid", "bucket", F.col("eid_a").alias("a"), F.col("eid_b").alias("b"))


def read_columns(formula: Formula, predicates: dict[str, Predicate] | None = None) -> list[str]:
    """The columns that the rule's predicates read."""
    own = predicates or {}
    return sorted({c for p in formula.attributes for c in (own[p].columns if p in own else (p,))})


def _first_common(groups: list[list[BlockingFunction]]):
    """Whether fid and bucket are the first function, and in it the smallest tuple, that both rows' lists share."""
    if all(f.most == 1 for fs in groups for f in fs):  # the bucket is then the only one of its function
        return F.col("fid") == _first_function(groups)
    at = {n: i for i, n in enumerate(_named(groups))}
    first, least = F.lit(None).cast("int"), F.lit(None).cast("array<string>")
    for fid in range(len(groups), 0, -1):
        shared, low = F.lit(True), []
        for f in groups[fid - 1]:
            a, b = (F.col(f"sig_{n}.s{at[f.name]}") for n in "ab")
            if f.most == 1:
                shared, one = shared & F.coalesce(F.get(a, F.lit(0)) == F.get(b, F.lit(0)), F.lit(False)), F.get(a, F.lit(0))
            else:
                shared, one = shared & F.arrays_overlap(a, b), F.array_min(F.array_intersect(a, b))
            low.append(one)
        first = F.when(shared, F.lit(fid)).otherwise(first)
        least = F.when(shared, F.array(*low).cast("array<string>")).otherwise(least)
    return (F.col("fid") == first) & (F.col("bucket") == least)


def _first_function(groups: list[list[BlockingFunction]]):
    """The first function whose bucket both rows share, of functions with one bucket an entity; null without one."""
    at = {n: i for i, n in enumerate(_named(groups))}
    first = F.lit(None).cast("int")
    for fid in range(len(groups), 0, -1):
        shared = F.lit(True)
        for f in groups[fid - 1]:
            a, b = (F.get(F.col(f"sig_{n}.s{at[f.name]}"), F.lit(0)) for n in "ab")
            shared = shared & F.coalesce(a == b, F.lit(False))
        first = F.when(shared, F.lit(fid)).otherwise(first)
    return first


def compared(df: DataFrame, scheme, columns: Iterable[str], functions=None, key: str = "eid", block: int = BLOCK) -> DataFrame:
    """(a, b, x, y): each pair of the scheme once, with both rows' columns as structs x and y.

    What is made of a pair is made in the bucket join itself: neither pairs nor candidates are ever shuffled.
    """
    scheme = sorted({frozenset(h) for h in scheme}, key=lambda h: (len(h), sorted(h)))
    groups = _functions(scheme, functions)
    met = _met(salted(placed(df, scheme, functions, key, carry=len(groups) > 1 or any(f.most > 1 for f in groups[0]), columns=columns), block))
    if "sig_a" in met.columns:
        met = met.where(_first_common(groups))
    return met.select(F.col("eid_a").alias("a"), F.col("eid_b").alias("b"), F.col("v_a").alias("x"), F.col("v_b").alias("y"))


def pair_sums(df: DataFrame, attrs: Iterable[str], key: str = "eid", block: int = BLOCK) -> DataFrame:
    """(n, ids): how many pairs x.key < y.key agree on all attributes, and the sum of x.key over them; one row.

    A row is counted against all larger ones of its bucket: those of its own block by its rank, those of later
    blocks through a salted join with the blocks' sizes. Work grows with the rows, not with the pairs.
    """
    attrs = list(attrs)
    rows = df.select(*[F.col(a).alias(f"_a{i}") for i, a in enumerate(attrs)], F.col(key).alias("_id")).dropna()
    own = [f"_a{i}" for i in range(len(attrs))]
    wide = lambda c: F.col(c).cast("decimal(38,0)")
    spans = rows.groupBy(*own).agg(F.min("_id").alias("_lo"), F.max("_id").alias("_hi"), F.ceil(F.count(F.lit(1)) / F.lit(block)).alias("_g"))
    cut = F.floor((wide("_id") - wide("_lo")).cast("double") / (wide("_hi") - wide("_lo") + 1).cast("double") * F.col("_g"))  # rises with the key
    salted_rows = rows.join(spans, own).withColumn("_b", cut).select(*own, "_b", "_id")
    blocks = salted_rows.groupBy(*own, "_b").agg(F.count(F.lit(1)).alias("_k"))
    later = Window.partitionBy(*own).orderBy(F.desc("_b")).rowsBetween(Window.unboundedPreceding, -1)
    blocks = blocks.select(*own, "_b", F.coalesce(F.sum("_k").over(later), F.lit(0)).alias("_later"))
    inside = F.rank().over(Window.partitionBy(*own, "_b").orderBy(F.desc("_id"))) - 1  # strictly larger ones
    met = salted_rows.withColumn("_in", inside).join(blocks, [*own, "_b"]).withColumn("_n", F.col("_in") + F.col("_later"))
    return met.agg(F.coalesce(F.sum("_n"), F.lit(0)).alias("n"), F.sum(F.when(F.col("_n") > 0, wide("_id") * F.col("_n"))).alias("ids"))


def distinct_pairs(df: DataFrame, scheme, functions=None, key: str = "eid", dedup: str = "distinct", block: int = BLOCK) -> DataFrame:
    """(a, b), each pair once.

    distinct: a shuffle of all candidates. first: a pair is kept only where the first function, and in it the
    smallest bucket tuple, holds both; rows carry their lists to the bucket join and nothing more is shuffled.
    """
    scheme = sorted({frozenset(h) for h in scheme}, key=lambda h: (len(h), sorted(h)))
    groups = _functions(scheme, functions)
    if dedup == "distinct" or not _named(groups):
        return candidates(df, scheme, functions, key, block).select("a", "b").distinct()
    met = _met(salted(placed(df, scheme, functions, key, carry=True), block))
    return met.where(_first_common(groups)).select(F.col("eid_a").alias("a"), F.col("eid_b").alias("b"))


def verify(df: DataFrame, pairs: DataFrame, formula: Formula, predicates: dict[str, Predicate] | None = None, key: str = "eid", small: bool = False) -> DataFrame:
    """(a, b) of the pairs that the rule accepts; only attributes that it names are carried. small: the rows fit everywhere, so pairs stay where they are."""
    own = predicates or {}
    cols = sorted({c for p in formula.attributes for c in (own[p].columns if p in own else (p,))})
    slim = df.select(key, *[c for c in cols if c != key])
    slim = F.broadcast(slim) if small else slim.hint("merge")  # its file is packed, so its size is underrated
    x = slim.alias("x")
    joined = pairs.alias("p").join(x, F.col("p.a") == F.col(f"x.{key}")).join(slim.alias("y"), F.col("p.b") == F.col(f"y.{key}"))
    return joined.where(formula_col(formula, own)).select("p.a", "p.b")


def _sketched(df: DataFrame, functions: Iterable[BlockingFunction], predicates: dict[str, Predicate], columns: Iterable[str], key: str) -> DataFrame:
    """key, columns, bucket lists and sketches, for a join whose pairs are tested: of long lists the hashes stand for
    the buckets, a third of their size. Buckets with one hash are one bucket, so nothing is lost."""
    functions = list(functions)
    wide = with_lists(df, functions)
    lists = [F.array_distinct(F.transform(f"b_{f.name}", lambda v: F.hash(v))).alias(f"b_{f.name}") if f.most > 2 else f"b_{f.name}" for f in functions]
    return wide.select(*dict.fromkeys([key, *columns]), *lists, *[p.sketch(*[F.col(c) for c in p.columns]).alias(f"s_{n}") for n, p in predicates.items()])


def match_pairs(df: DataFrame, formula: Formula, scheme, predicates=None, functions=None, key: str = "eid", dedup: str = "first") -> DataFrame:
    """(a, b), a < b: all pairs that the rule matches, found through the scheme.

    Unless repeats are to be dropped by a shuffle, the rule is tested inside the bucket join. Where its predicates have
    sketches, pairs are sifted there by these; repeats are dropped, and the rule is tested, after that.
    """
    scheme, own = [frozenset(h) for h in scheme], predicates or {}
    if dedup == "first" and scheme and any(scheme):
        cols, sifted = read_columns(formula, own), {n: p for n, p in own.items() if p.sketch and n in formula.attributes}
        if sifted:
            df = materialize(_sketched(df, _named(_functions(scheme, functions)).values(), sifted, cols, key), "sketches")
            swift = quick_predicates(own)
            rows = placed(df, scheme, functions, key, columns=read_columns(formula, swift))  # neither texts nor bucket lists go to the join
            met = _met(salted(rows, first=True)).where(formula_col(formula, swift, "v_a", "v_b"))
            return verify(df, met.select(F.col("eid_a").alias("a"), F.col("eid_b").alias("b")).distinct(), formula, own, key, small=df.count() <= 100_000)
        met = compared(df, scheme, cols, functions, key)
        plain = not any(a in own or a in (functions or {}) for a in formula.attributes)
        if not (plain and all(any(c <= h for c in formula.clauses) for h in scheme)):  # else a shared bucket is a match
            met = met.where(formula_col(formula, own))
        return met.select("a", "b")
    return verify(df, distinct_pairs(df, scheme, functions, key, dedup), formula, predicates, key)


def _classes(df: DataFrame, columns: Iterable[str], key: str) -> DataFrame:
    """(key, cls, columns..): cls is a digest of the columns' values, nulls told apart; equal rows are one class."""
    columns = [c for c in columns if c != key]
    return df.select(key, F.unhex(F.sha2(F.to_json(F.struct(*columns)), 256)).alias("cls"), *columns)


def expand(classes: DataFrame, pairs: DataFrame, key: str = "eid", block: int = BLOCK, more: Iterable[str] = ()) -> DataFrame:
    """(a, b, more..) with a < b: every pair of members of the classes ``ca`` and ``cb`` of ``pairs``, which may be one class.

    Members are gathered in lists of about ``block``, so no class is held by one row.
    """
    own = classes.select(F.col(key).alias("_id"), "cls")
    sizes = own.groupBy("cls").agg(F.count(F.lit(1)).alias("m")).where(F.col("m") > block)
    part = F.pmod(F.xxhash64("_id"), F.ceil(F.coalesce("m", F.lit(1)) / F.lit(block)))
    lists = own.join(sizes, "cls", "left").groupBy("cls", part.alias("part")).agg(F.collect_list("_id").alias("ids"))
    if own.count() <= 2_000_000:
        lists = F.broadcast(lists)
    spread = pairs.repartition(8 * pairs.sparkSession.sparkContext.defaultParallelism)
    side = lambda n: lists.select(F.col("cls").alias(f"c{n}"), F.col("ids").alias(f"ids_{n}"))
    met = spread.join(side("a"), "ca").join(side("b"), "cb").withColumn("u", F.explode("ids_a")).withColumn("v", F.explode("ids_b"))
    return met.where("ca <> cb OR u < v").where("u <> v").select(F.least("u", "v").alias("a"), F.greatest("u", "v").alias("b"), *more)


def match_classes(df: DataFrame, formula: Formula, key: str = "eid") -> DataFrame:
    """(a, b), a < b: the matches of a rule of equalities, met between classes of rows that agree on all its attributes, then expanded.

    For tables in which such rows are common: a pair of classes is tested once, whatever their sizes.
    """
    members = _classes(df, formula.attributes, key)
    reps = materialize(members.drop(key).dropDuplicates(["cls"]), "classes")
    met = match_pairs(reps, formula, formula.clauses, key="cls").select(F.col("a").alias("ca"), F.col("b").alias("cb"))
    x = F.struct(*formula.attributes)
    own = reps.select("cls", x.alias("x"), x.alias("y")).where(formula_col(formula)).select(F.col("cls").alias("ca"), F.col("cls").alias("cb"))
    return expand(members, met.unionByName(own), key)


def all_pairs(df: DataFrame, formula: Formula, predicates=None, key: str = "eid", block: int = BLOCK) -> DataFrame:
    """The quadratic baseline, for reference: every pair of different rows is compared, block of rows by block of rows.

    Rows that agree on all that the rule reads are one class, which is compared once and stands for its members.
    Classes are dealt to blocks of about ``block`` and go to every pair of blocks with their own, so it runs at any
    size, in time that grows with the square of the classes.
    """
    own = predicates or {}
    members = _classes(df, read_columns(formula, own), key)
    reps = materialize(members.drop(key).dropDuplicates(["cls"]), "classes")
    g = max(1, -(-reps.count() // block))
    rows = reps.withColumn("_own", F.pmod(F.xxhash64("cls"), F.lit(g)).cast("int")).withColumn("_other", F.explode(F.sequence(F.lit(0), F.lit(g - 1))))
    rows = rows.withColumn("_x", F.least("_own", "_other")).withColumn("_y", F.greatest("_own", "_other")).drop("_other")
    x, y = rows.alias("x"), rows.alias("y")
    both = x.join(y, (F.col("x._x") == F.col("y._x")) & (F.col("x._y") == F.col("y._y")) & (F.col("x.cls") <= F.col("y.cls")))
    once = F.when(F.col("x._x") == F.col("x._y"), F.lit(True)).otherwise(F.col("x._own") != F.col("y._own"))
    good = both.where(once & formula_col(formula, own)).select(F.col("x.cls").alias("ca"), F.col("y.cls").alias("cb"))
    return expand(members, good, key, block)


def uncovered_counts(df: DataFrame, formula: Formula, schemes: dict, predicates=None, key: str = "eid") -> DataFrame:
    """(scheme, n_uncovered): how many matching pairs share no bucket of each scheme of exact functions.

    The matches are met once, by the per-clause scheme; every scheme is tested on the two rows where they meet.
    """
    names = sorted(schemes)
    cols = sorted({*read_columns(formula, predicates), *[a for n in names for h in schemes[n] for a in h]})
    met = compared(df, formula.clauses, cols, None, key).where(formula_col(formula, predicates))
    miss = [F.coalesce(F.sum((~formula_col(Formula.of(schemes[n]))).cast("long")), F.lit(0)).alias(f"u{i}") for i, n in enumerate(names)]
    row = F.explode(F.array(*[F.struct(F.lit(n).alias("scheme"), F.col(f"u{i}").alias("n_uncovered")) for i, n in enumerate(names)])).alias("r")
    return met.agg(*miss).select(row).select("r.scheme", "r.n_uncovered")


def twins(df: DataFrame, formula: Formula, key: str = "eid") -> DataFrame:
    """(key, clause, x, y): every row with a made partner for each clause, which agrees with it there and nowhere else.

    A scheme covers the rule if all of them share a bucket. Values are strings; rows with a missing value are left out.
    """
    names = formula.attributes
    rows = df.dropna(subset=names).select(key, *[F.col(a).cast("string").alias(a) for a in names])
    one = lambda c: F.struct(F.lit(" ".join(sorted(c))).alias("clause"), F.struct(*[(F.col(a) if a in c else F.concat(F.lit("not "), a)).alias(a) for a in names]).alias("y"))
    return rows.select(key, F.struct(*names).alias("x"), F.explode(F.array(*[one(c) for c in formula.ordered()])).alias("t")).select(key, "t.clause", "x", "t.y")


def range_pairs(df: DataFrame, by: Iterable[str], column: str, r: float, columns: Iterable[str] = (), key: str = "eid", block: int = BLOCK) -> DataFrame:
    """(a, b, x, y) with a < b: pairs that agree on ``by`` and whose ``column`` lies in one cell of width r or in neighbouring ones.

    A pair meets in the cell of its smaller value alone, so none has to be dropped again. The test of the distance
    is left to the caller. Cells beyond a block are cut as in ``salted``.
    """
    by = list(by)
    cell = F.floor(F.col(column).cast("double") / F.lit(float(r)))
    home = df.select(*by, cell.alias("_cell"), F.col(key).alias("eid"), F.struct(column, *[c for c in columns if c != column]).alias("v")).dropna(subset=[*by, "_cell"])
    sizes = home.groupBy(*by, "_cell").agg(F.count(F.lit(1)).alias("m")).where(F.col("m") > block)
    parts = F.greatest(F.ceil(F.coalesce("m", F.lit(1)) / F.lit(block)), F.lit(1)).cast("int")
    keys = [*by, "_cell"]
    seen = home.withColumn("own", F.lit(True)).unionByName(home.withColumn("_cell", F.col("_cell") - 1).withColumn("own", F.lit(False)))
    # a row of the left stays in its part of the cell, a row of the right meets every part
    left = home.join(sizes, keys, "left").withColumn("_part", F.pmod(F.xxhash64("eid"), parts).cast("int")).select(*keys, "_part", F.col("eid").alias("p"), F.col("v").alias("vp"))
    right = seen.join(sizes, keys, "left").withColumn("_part", F.explode(F.sequence(F.lit(0), parts - 1))).select(*keys, "_part", F.col("eid").alias("q"), F.col("v").alias("vq"), "own")
    met = left.join(right, [*keys, "_part"]).where("p < q OR (NOT own AND p <> q)")
    low = F.col("p") < F.col("q")
    return met.select(F.least("p", "q").alias("a"), F.greatest("p", "q").alias("b"), F.when(low, F.col("vp")).otherwise(F.col("vq")).alias("x"), F.when(low, F.col("vq")).otherwise(F.col("vp")).alias("y"))


def vector_pairs(df: DataFrame, scheme, tau: float, functions=None, column: str = "embedding", key: str = "eid", block: int = BLOCK) -> DataFrame:
    """(a, b, score) with a < b: pairs that share a bucket of the scheme and have a cosine of at least ``tau``.

    Two blocks of rows are multiplied as matrices where they meet. Pairs that several buckets hold are made one
    after the test, when few are left; one function with one bucket an entity needs no such shuffle.
    """
    scheme = [frozenset(h) for h in scheme]
    groups = _functions(scheme, functions)
    rows = salted(placed(df, scheme, functions, key, columns=[column]), block).select("fid", "bucket", "x", "y", "own", "eid", F.col(f"v.{column}").cast("array<double>").alias("vec"))
    kind = rows.schema["eid"].dataType.simpleString()

    def run(t: pa.Table) -> pa.Table:
        vec = t.column("vec").combine_chunks()
        ids, own, x, y = (t.column(c).to_numpy() for c in ("eid", "own", "x", "y"))
        full = np.flatnonzero(~vec.is_null().to_numpy(zero_copy_only=False))
        m = np.array(vec.take(pa.array(full)).to_pylist(), np.float64).reshape(len(full), -1)
        ids, own = ids[full], own[full]
        with np.errstate(divide="ignore", invalid="ignore"):
            m = m / np.sqrt((m * m).sum(axis=1))[:, None]
        left, right = (np.flatnonzero(own == x[0]), np.flatnonzero(own == y[0]))
        out = [[], [], []]
        for i in range(0, len(left), 512):
            at = left[i : i + 512]
            score = m[at] @ m[right].T
            p, q = np.nonzero(score >= tau)
            a, b = ids[at[p]], ids[right[q]]
            keep = a < b if x[0] == y[0] else a != b
            for o, v in zip(out, (np.minimum(a, b)[keep], np.maximum(a, b)[keep], score[p, q][keep])):
                o.append(v)
        a, b, s = (np.concatenate(o) if o else np.zeros(0) for o in out)
        return pa.table({"a": pa.array(a).cast(t.schema.field("eid").type), "b": pa.array(b).cast(t.schema.field("eid").type), "score": pa.array(s, pa.float64())})

    found = rows.groupBy("fid", "bucket", "x", "y").applyInArrow(run, f"a {kind}, b {kind}, score double")
    return found if len(groups) == 1 and all(f.most == 1 for f in groups[0]) else found.dropDuplicates(["a", "b"])


def uncovered_pairs(df: DataFrame, formula: Formula, scheme, predicates=None, functions=None, truth: DataFrame | None = None, key: str = "eid") -> DataFrame:
    """Matching pairs that share no bucket of the scheme: none, if it covers. truth: known matches, else found by the per-clause scheme."""
    known = truth if truth is not None else match_pairs(df, formula, formula.clauses, predicates, functions, key)
    return known.join(distinct_pairs(df, scheme, functions, key), ["a", "b"], "left_anti")


def link_pairs(left: DataFrame, right: DataFrame, formula: Formula, scheme, predicates=None, functions=None, key: str = "eid", block: int = BLOCK) -> DataFrame:
    """(a, b): matches between two sources, a of the left and b of the right."""
    groups = _functions(scheme, functions)
    l, r = (placed(side, scheme, functions, key, carry=True) for side in (left, right))
    count = lambda rows, m: rows.groupBy("fid", "bucket").agg(F.count(F.lit(1)).alias(m)).where(F.col(m) > block)
    sizes = count(l, "ml").join(count(r, "mr"), ["fid", "bucket"], "full")
    parts = lambda m: F.greatest(F.ceil(F.coalesce(m, F.lit(1)) / F.lit(block)).cast("int"), F.lit(1))
    gl, gr = parts("ml"), parts("mr")
    block_of = lambda g: F.pmod(F.xxhash64("eid"), g).cast("int")
    # a row of a giant bucket stays in its own block and meets every block of the other side
    l = l.join(sizes, ["fid", "bucket"], "left").withColumn("x", block_of(gl)).withColumn("y", F.explode(F.sequence(F.lit(0), gr - 1)))
    r = r.join(sizes, ["fid", "bucket"], "left").withColumn("y", block_of(gr)).withColumn("x", F.explode(F.sequence(F.lit(0), gl - 1)))
    keys, sig = ["fid", "bucket", "x", "y"], "sig" in l.columns
    l = l.select(*keys, F.col("eid").alias("a"), *([F.col("sig").alias("sig_a")] if sig else []))
    r = r.select(*keys, F.col("eid").alias("b"), *([F.col("sig").alias("sig_b")] if sig else []))
    met = l.join(r, keys)
    pairs = met.where(_first_common(groups)).select("a", "b") if sig else met.select("a", "b").distinct()
    own = predicates or {}
    cols = sorted({c for p in formula.attributes for c in (own[p].columns if p in own else (p,))} - {key})
    joined = pairs.alias("p").join(left.select(key, *cols).alias("x"), F.col("p.a") == F.col(f"x.{key}")).join(right.select(key, *cols).alias("y"), F.col("p.b") == F.col(f"y.{key}"))
    return joined.where(formula_col(formula, own)).select("p.a", "p.b")


def clusters(pairs: DataFrame) -> DataFrame:
    """(eid, cid): entities that matches connect; cid is the smallest of a group."""
    return connected_components(pairs).select(F.col("node").alias("eid"), F.col("component").alias("cid"))


def scheme_sql(scheme, view: str, key: str = "eid") -> str:
    """The candidate query of a scheme of hash functions as plain SQL, one equi-join for each function."""
    parts = []
    for h in sorted({frozenset(h) for h in scheme}, key=lambda h: (len(h), sorted(h))):
        on = " AND ".join([*[f"x.{a} = y.{a}" for a in sorted(h)], f"x.{key} < y.{key}"])
        parts.append(f"SELECT x.{key} AS a, y.{key} AS b FROM {view} x JOIN {view} y ON {on}")
    return "\nUNION\n".join(parts)
