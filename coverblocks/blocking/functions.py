"""Each function adds a column of buckets (array of strings) to a DataFrame with a key; an empty array is no bucket.

Two entities that match on the predicate share a bucket, for all functions but the hashed-vector one, which
does so with a probability that its parameters set. Composition is a product of an entity's own lists, so it
needs no shuffle.
"""

from __future__ import annotations

from collections.abc import Callable, Iterable
from dataclasses import dataclass, field
from itertools import product

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.text import gram_set

_NONE = "array<string>"


@dataclass(frozen=True)
class BlockingFunction:
    """name; add(df, column name) returns df with the bucket lists; most: the most buckets an entity can have.

    fixed: every entity has exactly ``most`` buckets, or none.
    """

    name: str
    add: Callable = field(compare=False)
    most: int
    fixed: bool = False


def exact_blocks(column: str, name: str | None = None) -> BlockingFunction:
    def add(df: DataFrame, out: str) -> DataFrame:
        return df.withColumn(out, F.when(F.col(column).isNull(), F.array().cast(_NONE)).otherwise(F.array(F.col(column).cast("string"))))

    return BlockingFunction(name or column, add, 1, True)


def gram_blocks(column: str, q: int, most: int = 1_000_000, name: str | None = None) -> BlockingFunction:
    """Every gram is a bucket: covers 'shares a gram'."""

    def add(df: DataFrame, out: str) -> DataFrame:
        return df.withColumn(out, F.coalesce(gram_set(column, q), F.array().cast(_NONE)))

    return BlockingFunction(name or f"{column}_grams", add, most)


def gram_order(df: DataFrame, key: str, column: str, q: int) -> DataFrame:
    """(key, grams): gram sets from the rarest gram on; frequency in df, then the gram itself, is the global order.

    Grams meet their frequency in a shuffle join and are gathered by entity again, so that no table of grams
    has to fit anywhere. The hints see to that: Spark's estimate is the packed size of the entities' file, far below that of their grams.
    """
    grams = df.select(key, F.explode(gram_set(column, q)).alias("gram"))
    freq = grams.groupBy("gram").agg(F.count(F.lit(1)).alias("freq"))
    return grams.join(freq.hint("merge"), "gram").groupBy(key).agg(F.transform(F.array_sort(F.collect_list(F.struct("freq", "gram"))), lambda s: s["gram"]).alias("grams"))


def prefix_blocks(column: str, q: int, theta: float, key: str = "eid", most: int = 1_000_000, name: str | None = None) -> BlockingFunction:
    """Rarest-first prefixes of size - ceil(theta * size) + 1 grams: covers Jaccard of at least theta."""

    def add(df: DataFrame, out: str) -> DataFrame:
        n = F.size("grams")
        keep = n - F.ceil(F.lit(theta) * n - F.lit(1e-9)).cast("int") + 1
        return df.join(gram_order(df, key, column, q).hint("merge"), key, "left").withColumn(out, F.coalesce(F.slice("grams", F.lit(1), F.greatest(keep, F.lit(0))), F.array().cast(_NONE))).drop("grams")

    return BlockingFunction(name or f"{column}_prefix", add, most)


def hamming_blocks(column: str, q: int, d: int, key: str = "eid", name: str | None = None) -> BlockingFunction:
    """The d+1 rarest grams, and one bucket for all sets of at most d grams: covers a set difference of at most d."""

    def add(df: DataFrame, out: str) -> DataFrame:
        joined = df.join(gram_order(df, key, column, q).hint("merge"), key, "left")
        grams = F.coalesce("grams", F.array().cast(_NONE))
        lists = F.concat(F.slice(grams, 1, d + 1), F.when(F.size(grams) <= d, F.array(F.lit("\u0000short"))).otherwise(F.array().cast(_NONE)))
        return joined.withColumn(out, F.when(F.col(column).isNull(), F.array().cast(_NONE)).otherwise(lists)).drop("grams")

    return BlockingFunction(name or f"{column}_hamming", add, d + 2)


def grid_blocks(columns: Iterable[str], r: float, name: str | None = None) -> BlockingFunction:
    """Cells i and i+1 of width r on each axis: covers a distance of at most r. Values within r share an i+1."""
    columns = list(columns)

    def add(df: DataFrame, out: str) -> DataFrame:
        cells = [(F.floor(F.col(c).cast("double") / F.lit(float(r))), F.floor(F.col(c).cast("double") / F.lit(float(r))) + 1) for c in columns]
        lists = F.array(*[F.concat_ws("|", *[x.cast("string") for x in pick]) for pick in product(*cells)])
        some = None
        for c in columns:
            some = F.col(c).isNull() if some is None else some | F.col(c).isNull()
        return df.withColumn(out, F.when(some, F.array().cast(_NONE)).otherwise(lists))

    return BlockingFunction(name or "_".join(columns) + "_grid", add, 2 ** len(columns), True)


def lsh_blocks(column: str, dim: int, bands: int, rows: int, seed: int = 1, name: str | None = None) -> BlockingFunction:
    """Signs of random projections, in bands: vectors at a small angle share a band with a high probability."""
    planes = np.random.default_rng(seed).normal(size=(bands * rows, dim))

    def add(df: DataFrame, out: str) -> DataFrame:
        def sign(plane):
            lit = F.array(*[F.lit(float(v)) for v in plane])
            return F.when(F.aggregate(F.zip_with(F.col(column), lit, lambda a, b: a.cast("double") * b), F.lit(0.0), lambda s, v: s + v) >= 0, "1").otherwise("0")

        lists = F.array(*[F.concat(F.lit(f"{b}:"), *[sign(planes[b * rows + i]) for i in range(rows)]) for b in range(bands)])
        return df.withColumn(out, F.when(F.col(column).isNull(), F.array().cast(_NONE)).otherwise(lists))

    return BlockingFunction(name or f"{column}_lsh", add, bands, True)


def table_blocks(buckets: DataFrame, key: str = "eid", column: str = "buckets", most: int = 1_000_000, name: str = "table") -> BlockingFunction:
    """A function that was run before: its lists are read back by key."""

    def add(df: DataFrame, out: str) -> DataFrame:
        return df.join(buckets.select(key, F.col(column).alias(out)), key, "left").withColumn(out, F.coalesce(out, F.array().cast(_NONE)))

    return BlockingFunction(name, add, most)


def with_lists(df: DataFrame, functions: Iterable[BlockingFunction]) -> DataFrame:
    """df with a column b_<name> of bucket lists for each function; names of one kind are added once."""
    for f in functions:
        if f"b_{f.name}" not in df.columns:
            df = f.add(df, f"b_{f.name}")
    return df


def compose(df: DataFrame, functions: Iterable[BlockingFunction], key: str = "eid") -> DataFrame:
    """(key, bucket): every tuple of an entity's buckets, one of each function. Members are ordered by name, so
    composing commutes and associates; with no function all entities share one bucket."""
    functions = sorted(functions, key=lambda f: f.name)
    out = with_lists(df, functions).select(key, *[f"b_{f.name}" for f in functions])
    for f in functions:
        out = out.withColumn(f"b_{f.name}", F.explode(f"b_{f.name}"))
    return out.select(key, F.array(*[F.col(f"b_{f.name}") for f in functions]).cast(_NONE).alias("bucket"))


def compose_set(df: DataFrame, names: Iterable[str], functions: dict[str, BlockingFunction], key: str = "eid") -> DataFrame:
    """The composite function of a set of predicate names."""
    return compose(df, [functions[n] for n in sorted(set(names))], key)
