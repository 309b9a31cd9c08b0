"""Costs of hash functions: exact in one job for many sets, by sampling, or as a product of single attributes."""

from __future__ import annotations

from collections.abc import Iterable
from math import prod, sqrt
from statistics import median

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .refine import LEAST_SETS, refined
from .session import materialize, swept

#: Sets that one job expands a row into at most.
SETS_A_JOB = 64


def _names(sets: Iterable[Iterable[str]]) -> list[frozenset]:
    return sorted({frozenset(s) for s in sets}, key=lambda s: (len(s), sorted(s)))


def bucket_sizes(df: DataFrame, attrs: Iterable[str]) -> DataFrame:
    """(attrs.., bucket_size): rows that agree on all attributes; a null puts a row in no bucket."""
    attrs = list(attrs)
    kept = df.dropna(subset=attrs) if attrs else df
    return kept.groupBy(*attrs).agg(F.count(F.lit(1)).alias("bucket_size"))


def _cost_sets(df: DataFrame, sets: list[frozenset], pairs: str, by: tuple[str, ...]) -> DataFrame:
    """(by.., _set, _cost, _rows, _buckets, _largest): _set is the place in ``sets``, which holds no empty set.

    Attributes get private names by position inside, so no name of the table can clash.
    """
    attrs = sorted({a for s in sets for a in s})
    slim = df.select(*by, *[F.col(f"`{a}`").alias(f"_a{i}") for i, a in enumerate(attrs)])
    at = {a: i for i, a in enumerate(attrs)}
    cols = [*by, *[f"_a{i}" for i in range(len(attrs))]]
    grouped = slim.groupingSets([[F.col(c) for c in (*by, *[f"_a{at[a]}" for a in sorted(s)])] for s in sets], *[F.col(c) for c in cols]).agg(F.grouping_id(*cols).alias("_gid"), F.count(F.lit(1)).alias("_k"))
    real = None  # a null in an attribute that is part of the set is a missing value, not the mark of an absent one
    for i in range(len(attrs)):
        ok = F.col(f"_a{i}").isNotNull() | (F.shiftright("_gid", len(attrs) - 1 - i).bitwiseAND(1) == 1)
        real = ok if real is None else real & ok
    k = F.col("_k").cast("decimal(38,0)")
    each = k * k if pairs == "ordered" else k * (k - 1) / 2
    number = F.create_map(*[x for n, s in enumerate(sets) for x in (F.lit(sum(1 << (len(attrs) - 1 - at[a]) for a in attrs if a not in s)).cast("long"), F.lit(n))])
    return (
        grouped.where(real)
        .groupBy(*by, "_gid")
        .agg(F.sum(each.cast("decimal(38,0)")).alias("_cost"), F.sum("_k").alias("_rows"), F.count(F.lit(1)).alias("_buckets"), F.max("_k").alias("_largest"))
        .select(*by, F.element_at(number, F.col("_gid").cast("long")).alias("_set"), "_cost", "_rows", "_buckets", "_largest")
    )


def cost_frame(df: DataFrame, sets: Iterable[Iterable[str]], pairs: str = "ordered", by: tuple[str, ...] = ()) -> DataFrame:
    """(by.., attrs, cost, rows, buckets, largest) of every non-empty set, from one scan and two aggregates.

    pairs: 'ordered' sums k*k over buckets, 'unordered' k*(k-1)/2. Sums are exact decimals. A set whose
    buckets are all empty has no row.
    """
    sets = [s for s in _names(sets) if s]
    label = F.element_at(F.array(*[F.lit(" ".join(sorted(s))) for s in sets]), F.col("_set") + 1)
    got = _cost_sets(df, sets, pairs, by)
    return got.select(*by, label.alias("attrs"), F.col("_cost").alias("cost"), F.col("_rows").alias("rows"), F.col("_buckets").alias("buckets"), F.col("_largest").alias("largest"))


class CostModel:
    """Costs by set, computed once each. The empty set is the single bucket of all rows."""

    #: Sets that one job takes on.
    at_once = SETS_A_JOB

    def __init__(self):
        self.known: dict[frozenset, float] = {}
        self.requested = self.jobs = 0

    def prefetch(self, sets: Iterable[Iterable[str]]) -> None:
        new = [s for s in _names(sets) if s not in self.known]
        for i in range(0, len(new), self.at_once):
            self._compute(new[i : i + self.at_once])
            self.jobs += 1

    def __call__(self, attrs: Iterable[str]) -> float:
        s = frozenset(attrs)
        self.requested += 1
        if s not in self.known:
            self.prefetch([s])
        return self.known[s]

    def _compute(self, sets: list[frozenset]) -> None:
        raise NotImplementedError


class ExactCosts(CostModel):
    """Costs from whole scans of ``df``. settle: write the rows once first, for a view that is dear to compute."""

    def __init__(self, df: DataFrame, pairs: str = "ordered", settle: bool = False):
        super().__init__()
        self.df, self.pairs = materialize(df, "view") if settle else df, pairs
        self._n: int | None = None

    @property
    def n(self) -> int:
        if self._n is None:
            self._n = self.df.count()
        return self._n

    def prefetch(self, sets):
        """Sets that share an attribute are refined together, however many; the others go through grouping sets."""
        new = [s for s in _names(sets) if s and s not in self.known]
        if len(new) >= LEAST_SETS:
            for s, (square, rows) in refined(self.df, new, self.n, _grouped).items():
                self.known[s] = square if self.pairs == "ordered" else (square - rows) // 2
        super().prefetch(sets)

    def _compute(self, sets):
        full = [s for s in sets if s]
        got = _grouped(self.df, full, self.pairs) if full else {}
        for s in sets:
            self.known[s] = got[s][0] if s else (self.n**2 if self.pairs == "ordered" else self.n * (self.n - 1) // 2)


def _grouped(df: DataFrame, sets: list[frozenset], pairs: str = "ordered") -> dict[frozenset, tuple[int, int]]:
    """set -> (cost, rows in a bucket), through grouping sets."""
    out = {s: (0, 0) for s in sets}
    for i in range(0, len(sets), SETS_A_JOB):
        part = sets[i : i + SETS_A_JOB]
        with swept(df.sparkSession):
            got = _cost_sets(df, part, pairs, ()).collect()
        out |= {part[int(r["_set"])]: (int(r["_cost"]), int(r["_rows"])) for r in got}
    return out


class FixedCosts(CostModel):
    """Costs that are given, e.g. analytic ones."""

    def __init__(self, table: dict):
        super().__init__()
        self.known = {frozenset(k): v for k, v in table.items()}


class IndependentCosts(CostModel):
    """Cost of a set as n squared times the product of its attributes' collision shares."""

    def __init__(self, alphas: dict[str, float], n: int):
        super().__init__()
        self.alphas, self.n = alphas, n

    @classmethod
    def measured(cls, df: DataFrame, attrs: Iterable[str]) -> "IndependentCosts":
        exact = ExactCosts(df)
        attrs = list(attrs)
        exact.prefetch([[a] for a in attrs])
        return cls({a: exact([a]) / exact.n**2 for a in attrs}, exact.n)

    def _compute(self, sets):
        for s in sets:
            self.known[s] = self.n**2 * prod(self.alphas[a] for a in s)


def unit_hash(*cols, seed: int = 0):
    """A uniform number in [0, 1) from the values alone, the same in every run and partitioning."""
    return F.pmod(F.xxhash64(*cols, F.lit(seed)), F.lit(1 << 52)) / F.lit(float(1 << 52))


def poisson_count(mean, key: Iterable, seed: int = 0):
    """How often a row is drawn: a Poisson number of that mean (a number or a column), from a hash of the row's key.

    The inverse of the distribution at a uniform number, without a bound: a mean above 32 is a sum of independent
    parts of 32 at most, and the table of a part goes on until what is left is below the step of the uniform number.
    """
    key = list(key)
    mean = F.lit(float(mean)) if isinstance(mean, (int, float)) else mean.cast("double")
    first = unit_hash(*key, F.lit(0), seed=seed)

    def part(i):
        u = F.when(i == 0, first).otherwise(unit_hash(*key, i, seed=seed))
        m = F.least(F.lit(32.0), mean - i * 32.0)
        start = F.struct(F.lit(0).alias("k"), F.exp(-m).alias("p"), F.exp(-m).alias("c"))
        last = (m + F.sqrt(m) * 12 + 40).cast("int")

        def step(s, k):
            p = s["p"] * m / k
            return F.when(u < s["c"], s).otherwise(F.struct(k.alias("k"), p.alias("p"), (s["c"] + p).alias("c")))

        return F.aggregate(F.sequence(F.lit(1), last), start, step, lambda s: s["k"])

    whole = F.aggregate(F.sequence(F.lit(0), F.greatest(F.ceil(mean / 32).cast("int") - 1, F.lit(0))), F.lit(0), lambda n, i: n + part(i))
    return F.when((mean <= 0) | ((mean <= 32) & (first < F.exp(-mean))), F.lit(0)).otherwise(whole)


class SampledCosts(CostModel):
    """Collision estimates of the second moment from about c times the square root of n rows a group.

    scheme 'draws' draws with replacement and scales sum c(c-1) by the squared rate; 'bernoulli' keeps rows with
    probability p and scales sum c(c-1)/p^2 + sum c/p. Rows with a null in a set are in none of its buckets. Several
    groups are drawn and their median is taken, which holds all sets within the error at once. A row is hashed once;
    the number tells whether it is drawn and its group. key names columns that tell rows apart.
    """

    at_once = 4 * SETS_A_JOB  # a sample is small

    def __init__(self, df: DataFrame, key: Iterable[str], c: float = 16, groups: int = 5, seed: int = 1, scheme: str = "bernoulli"):
        super().__init__()
        self.df, self.key, self.c, self.groups, self.seed, self.scheme = df, list(key), c, groups, seed, scheme
        self.n = df.count()
        self.rate = min(1.0, c / sqrt(max(1, self.n)))
        self._sample: DataFrame | None = None
        self.collisions = 0
        #: set -> relative spread of its groups' median
        self.spread: dict[frozenset, float] = {}
        self.by_group: dict[frozenset, list[float]] = {}

    def sample(self) -> DataFrame:
        """The drawn rows with their group number: one scan, written once for all sets."""
        if self._sample is None:
            key = [f"`{k}`" for k in self.key]
            if self.scheme == "draws":
                m = poisson_count(self.rate * self.groups, key, self.seed)
                group = F.pmod(F.xxhash64(*key, "_draw", F.lit(self.seed + 1)), F.lit(self.groups)).cast("int")
                drawn = self.df.withColumn("_m", m).where("_m > 0").withColumn("_draw", F.explode(F.sequence(F.lit(1), F.col("_m")))).withColumn("_grp", group).drop("_m", "_draw")
            elif self.rate * self.groups <= 1:
                u = unit_hash(*key, seed=self.seed)
                drawn = self.df.withColumn("_u", u).where(F.col("_u") < self.rate * self.groups).withColumn("_grp", F.least(F.floor(F.col("_u") / self.rate), F.lit(self.groups - 1)).cast("int")).drop("_u")
            else:  # a table so small that its groups overlap
                drawn = self.df.withColumn("_grp", F.explode(F.sequence(F.lit(0), F.lit(self.groups - 1)))).where(unit_hash(*key, "_grp", seed=self.seed) < self.rate)
            self._sample = materialize(drawn, "sample")
        return self._sample

    def _compute(self, sets):
        full = [s for s in sets if s]
        rows = _cost_sets(self.sample(), full, "ordered", ("_grp",)).collect() if full else []
        got: dict = {}
        for r in rows:
            hits = int(r["_cost"]) - int(r["_rows"])  # sum of c(c-1)
            self.collisions += hits
            alone = int(r["_rows"]) / self.rate  # rows that have a bucket
            got.setdefault(full[int(r["_set"])], []).append((hits / self.rate**2 + (alone if self.scheme == "bernoulli" else 0.0), alone))
        for s in sets:
            if not s:
                self.known[s], self.spread[s] = self.n**2, 0.0
                continue
            each = [*got.get(s, []), *[(0.0, 0.0)] * (self.groups - len(got.get(s, [])))]
            est = [e for e, _ in each]
            self.by_group[s] = est
            self.known[s] = max(median(a for _, a in each), median(est))
            middle = sum(est) / len(est)
            self.spread[s] = sqrt(sum((e - middle) ** 2 for e in est) / max(1, len(est) - 1) / len(est)) / middle if middle else float("inf")

    def signed(self, signs: dict[frozenset, int]) -> float:
        """A signed sum of costs, summed in each group before the median is taken, so that errors cancel as the terms do."""
        self.prefetch(signs)
        each = [sum(s * (self.by_group[u][g] if u else float(self.n) ** 2) for u, s in signs.items()) for g in range(self.groups)]
        return max(0.0, median(each))

    def widen(self, eps: float, sets: Iterable[Iterable[str]], floor: int = 100) -> "SampledCosts":
        """Double the sample until the groups' estimates of all ``sets`` spread by at most ``eps`` and ``floor`` collisions were met.

        It ends at the whole table at the latest, where a Bernoulli sample is exact.
        """
        sets, out = list(sets), self
        while True:
            out.prefetch(sets)
            enough = out.collisions >= floor and all(out.spread[frozenset(s)] <= eps for s in sets)
            if enough or out.rate >= 1:
                return out
            out = SampledCosts(self.df, self.key, out.c * 2, self.groups, self.seed, self.scheme)
