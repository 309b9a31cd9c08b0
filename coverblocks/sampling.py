"""Random draws from the bucket sequence of a composite function, and costs estimated from them."""

from __future__ import annotations

from collections.abc import Iterable
from functools import reduce
from math import prod, sqrt
from statistics import median

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .blocking.functions import BlockingFunction, with_lists
from .costs import CostModel, poisson_count, unit_hash
from .session import materialize, swept


def sequence_length(df: DataFrame, functions: Iterable[BlockingFunction]) -> int:
    """Length of the bucket sequence: the sum over entities of the product of their list sizes."""
    functions = list(functions)
    size = F.lit(1).cast("decimal(38,0)")
    for f in functions:
        size = (size * F.size(f"b_{f.name}")).cast("decimal(38,0)")
    return int(with_lists(df, functions).agg(F.sum(size)).first()[0] or 0)


def sample_buckets(df: DataFrame, functions: Iterable[BlockingFunction], draws: float, key: str = "eid", seed: int = 1, method: str = "reject", n: int | None = None, total: int | None = None) -> DataFrame:
    """(eid, draw, bucket, accepted): draws from the sequence in which a bucket stands as often as it has entities.

    reject: entities are drawn evenly and kept with probability prod |list| / most. With a fixed number of
    buckets all are kept. weighted: an entity is drawn a Poisson number of times in proportion to its tuples, none is lost.
    All randomness is a hash of the key, the draw and the seed, so runs repeat whatever the partitioning.
    """
    functions = sorted(functions, key=lambda f: f.name)
    lists = with_lists(df, functions).select(key, *[f"b_{f.name}" for f in functions])
    n = n if n is not None else df.count()
    tuples = F.lit(1.0)
    for f in functions:
        tuples = tuples * F.size(f"b_{f.name}")
    if method == "weighted":
        total = total if total is not None else sequence_length(df, functions)
        m = poisson_count(F.lit(draws / max(1, total)) * tuples, [key], seed)  # every tuple is drawn at the same rate
    else:
        m = poisson_count(draws / max(1, n), [key], seed)
    return lists.select(key, F.explode(_drawn(functions, m, key, seed, method)).alias("d")).select(key, "d.draw", "d.bucket", "d.accepted")


def _drawn(functions: list[BlockingFunction], m, key: str, seed: int, method: str):
    """Array of an entity's m draws: (draw, bucket, accepted)."""
    some, share = F.lit(True), F.lit(1.0)
    for f in functions:
        some = some & (F.size(f"b_{f.name}") > 0)
        share = share * F.size(f"b_{f.name}") / F.lit(float(f.most))
    thinned = method == "reject" and not all(f.fixed for f in functions)

    def one(d):
        pick = [F.get(F.col(f"b_{f.name}"), F.floor(unit_hash(key, d, seed=seed + 2 + i) * F.size(f"b_{f.name}")).cast("int")) for i, f in enumerate(functions)]
        kept = some & (unit_hash(key, d, seed=seed + 1) < share) if thinned else some
        return F.struct(d.alias("draw"), F.array(*pick).cast("array<string>").alias("bucket"), kept.alias("accepted"))

    return F.when(m > 0, F.transform(F.sequence(F.lit(1), m), one)).otherwise(F.array().cast("array<struct<draw:int,bucket:array<string>,accepted:boolean>>"))


class CompositeCosts(CostModel):
    """Costs of composite functions: exact by counting tuples, or from about c times the root of N draws a group.

    The bucket lists are written once. Draws are Poisson numbers, so a group's collisions over the squared rate are
    an unbiased estimate; the groups' median is taken, and a cost is at least the number of tuples.
    """

    at_once = 256

    def __init__(self, df: DataFrame, functions: dict[str, BlockingFunction], key: str = "eid", c: float | None = None, groups: int = 5, seed: int = 1, method: str = "weighted"):
        super().__init__()
        self.functions, self.key, self.c, self.groups, self.seed, self.method = functions, key, c, groups, seed, method
        self.df = materialize(with_lists(df, functions.values()), "lists")
        self.n = self.df.count()
        if c is None:
            self.at_once = 16  # exact costs take a branch of the plan for each set

    def _compute(self, sets):
        made = {s: [self.functions[a] for a in sorted(s)] for s in sets if s}
        for s in sets:
            if not s:
                self.known[s] = self.n**2
        if not made:
            return
        if self.c is None:
            parts = [self._exact(i, fs) for i, fs in enumerate(made.values())]
            got = {int(r["i"]): int(r["cost"]) for r in reduce(DataFrame.unionByName, parts).collect()}
            self.known |= {s: got.get(i, 0) for i, s in enumerate(made)}
            return
        names = sorted(self.functions)
        lists = F.array(*[F.coalesce(F.col(f"b_{n}"), F.array().cast("array<string>")) for n in names])
        size = F.aggregate("s.m", F.lit(1.0), lambda n, j: n * F.size(F.get("_l", j)))  # an entity's tuples

        def asked(rates):
            """Every entity once for each set: s.i the set, s.m its members, s.rate, and s.most tuples if entities are drawn evenly."""
            spec = ", ".join(
                f"named_struct('i', {i}, 'm', array({', '.join(str(names.index(a)) for a in sorted(s))}), 'rate', {float(r)!r}D, 'most', {float(prod(f.most for f in made[s]))!r}D, 'all', {str(all(f.fixed for f in made[s])).lower()})"
                for i, (s, r) in enumerate(zip(made, rates))
            )
            return self.df.select(self.key, lists.alias("_l"), F.explode(F.expr(f"array({spec})")).alias("s")).withColumn("_n", size).where("_n > 0")

        with swept(self.df.sparkSession):
            counted = asked([0.0] * len(made)).groupBy("s.i").agg(F.sum(F.col("_n").cast("decimal(38,0)")).alias("n")).collect()  # a row for each set
        by = {int(r["i"]): int(r["n"]) for r in counted}
        totals = [by.get(i, 0) for i in range(len(made))]
        rates = [self.c * sqrt(max(1, t)) / max(1, t) for t in totals]  # how often a tuple is drawn in a group
        evenly = self.method != "weighted"  # then entities are drawn so often that as many tuples are accepted
        mean = F.col("s.rate") * self.groups * (F.col("s.most") if evenly else F.col("_n"))
        drawn = asked(rates).withColumn("_m", poisson_count(mean, [self.key], self.seed)).where("_m > 0").withColumn("_d", F.explode(F.sequence(F.lit(1), F.col("_m"))))
        if evenly:
            drawn = drawn.where(F.col("s.all") | (unit_hash(self.key, "_d", seed=self.seed + 1) < F.col("_n") / F.col("s.most")))
        bucket = F.transform("s.m", lambda j: F.get(F.get("_l", j), F.floor(unit_hash(self.key, "_d", j, seed=self.seed + 2) * F.size(F.get("_l", j))).cast("int")))
        group = F.pmod(F.xxhash64(self.key, "_d", F.lit(self.seed + 99)), F.lit(self.groups))
        k = F.col("k").cast("decimal(38,0)")
        hits = drawn.groupBy("s.i", group.alias("g"), bucket.alias("bucket")).agg(F.count(F.lit(1)).alias("k")).groupBy("i", "g").agg(F.sum(k * (k - 1)).alias("hits"))
        each: dict[int, list[float]] = {}
        with swept(self.df.sparkSession):
            found = hits.collect()  # a row for each set and group
        for r in found:
            each.setdefault(int(r["i"]), []).append(int(r["hits"]) / rates[int(r["i"])] ** 2)
        for i, s in enumerate(made):
            est = each.get(i, [])
            self.known[s] = max(float(totals[i]), median([*est, *[0.0] * (self.groups - len(est))]))

    def _exact(self, i: int, fs: list[BlockingFunction]) -> DataFrame:
        tuples = self.df
        for f in fs:
            tuples = tuples.withColumn(f"b_{f.name}", F.explode(f"b_{f.name}"))
        k = F.col("k").cast("decimal(38,0)")
        return tuples.groupBy(*[f"b_{f.name}" for f in fs]).agg(F.count(F.lit(1)).alias("k")).agg(F.coalesce(F.sum(k * k), F.lit(0)).alias("cost")).select(F.lit(i).alias("i"), "cost")
