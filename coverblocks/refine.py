"""Exact costs of many sets from few shuffles: rows are dealt once by an attribute that the sets share, and buckets are refined where they lie.

All buckets of a set lie inside buckets of any part of it. So the sets that hold an attribute are counted on rows
dealt by that attribute alone, each from the buckets of a smaller set; a row that is alone there stays alone and
is looked at no more. A dealt row is a few bytes of a compressed column block, not a row for each set.
"""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce
from math import prod

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .session import materialize, swept

#: Rows that a part of the dealt table has about; a part of more than the second number is left to the grouping sets.
PART_ROWS, MOST_ROWS = 250_000, 1_000_000
#: Sets that must share an attribute for it to be worth a shuffle of all rows.
LEAST_SETS = 3
_PLAIN = (T.IntegralType, T.FractionalType, T.StringType, T.DateType, T.TimestampType, T.TimestampNTZType, T.BooleanType)
_BUFFER = 400_000


def families(sets: list[frozenset], distinct: dict[str, int], parts: int, n: int) -> tuple[list[tuple[str, list[frozenset]]], list[frozenset]]:
    """([(attribute, sets that hold it)..], the rest): the attribute in most sets first, among those with values enough for all parts.

    Few sets are worth it only if one may have as many buckets as there are rows, which a partial count does not make fewer.
    """
    left, out = list(sets), []
    able = [a for a, d in distinct.items() if parts == 1 or d >= 8 * parts]
    while able:
        a = max(able, key=lambda a: (sum(a in s for s in left), distinct[a], a))
        mine = [s for s in left if a in s]
        if not mine:
            break
        if len(mine) < LEAST_SETS and not any(prod(distinct[x] for x in s) > n for s in mine):
            able.remove(a)
            continue
        out.append((a, mine))
        left = [s for s in left if a not in s]
    return out, left


def tree_of(sets: list[frozenset]) -> list[int]:
    """For each set, which are in the order of their sizes, the place of the largest earlier part of it; -1 without one."""
    return [max((j for j in range(i) if sets[j] < s), key=lambda j: len(sets[j]), default=-1) for i, s in enumerate(sets)]


def squares(codes: dict[str, np.ndarray], sets: list[frozenset], tree: list[int]) -> list[tuple[int, int]]:
    """(sum of squared bucket sizes, rows in a bucket) of each set. codes: a value's number by attribute, -1 for a null."""
    n = len(next(iter(codes.values())))
    many = {a: int(c.max(initial=-1)) + 1 for a, c in codes.items()}
    below: dict[int, list[int]] = {}
    for i, j in enumerate(tree):
        below.setdefault(j, []).append(i)
    out: list[tuple[int, int]] = [(0, 0)] * len(sets)

    def visit(i, parent, full, at, group, groups):
        more = sorted(sets[i] - parent)
        for a in more:
            full = full & (codes[a] >= 0)
        own = full[at]
        at, key, size = at[own], group[own], groups
        for a in more:
            if size * max(1, many[a]) >= 2**62:
                key, seen = pd.factorize(key)
                key, size = key.astype(np.int64), len(seen)
            key = key * many[a] + codes[a][at]
            size *= max(1, many[a])
        key, seen = pd.factorize(key)
        k = np.bincount(key, minlength=len(seen)).astype(np.int64)
        rows, twin = int(full.sum()), k > 1
        out[i] = (int((k[twin] ** 2).sum()) + rows - int(k[twin].sum()), rows)
        if i in below:
            stay = twin[key]
            for child in below[i]:
                visit(child, sets[i], full, at[stay], key[stay].astype(np.int64), len(seen))

    for i in below.get(-1, []):
        visit(i, frozenset(), np.ones(n, bool), np.arange(n), np.zeros(n, np.int64), 1)
    return out


def _pack(parts: int):
    def run(batches):
        held, size = [], 0

        def flush():
            t = pa.Table.from_batches(held).combine_chunks()
            p = t.column("p").to_numpy()
            order = np.argsort(p, kind="stable")
            t, p = t.take(pa.array(order)).drop_columns(["p"]), p[order]
            edge = np.searchsorted(p, np.arange(parts + 1))
            which = np.flatnonzero(np.diff(edge))
            bodies = []
            for x in which:
                sink = pa.BufferOutputStream()
                with pa.ipc.new_stream(sink, t.schema, options=pa.ipc.IpcWriteOptions(compression="zstd")) as w:
                    w.write_table(t.slice(edge[x], edge[x + 1] - edge[x]).combine_chunks())
                bodies.append(sink.getvalue().to_pybytes())
            return pa.RecordBatch.from_arrays([pa.array(which, pa.int32()), pa.array(bodies, pa.binary())], names=["p", "body"])

        for batch in batches:
            held.append(batch)
            size += batch.num_rows
            if size >= _BUFFER:
                yield flush()
                held, size = [], 0
        if size:
            yield flush()

    return run


def dealt(df: DataFrame, attrs: list[str], by: list[str], parts: int, work: Callable, schema: str) -> DataFrame:
    """What ``work`` makes of the rows of each part: an Arrow table of ``attrs`` as a0, a1, ..; rows are dealt by the columns ``by``.

    Rows with a null in ``by`` are left out; a part comes to one task whole.
    """
    def value(a):
        c = F.col(f"`{a}`")
        return c + F.lit(0.0) if isinstance(df.schema[a].dataType, (T.DoubleType, T.FloatType)) else c  # one zero

    slim = df.dropna(subset=by).select(F.pmod(F.xxhash64(*[value(a) for a in by]), F.lit(parts)).cast("int").alias("p"), *[value(a).alias(f"a{i}") for i, a in enumerate(attrs)])

    def one(rows: pa.Table) -> pa.Table:
        return work(pa.concat_tables([pa.ipc.open_stream(b).read_all() for b in rows.column("body").to_pylist()]))

    return slim.mapInArrow(_pack(parts), "p int, body binary").groupBy("p").applyInArrow(one, schema)


def codes_of(rows: pa.Table, names: list[str]) -> dict[str, np.ndarray]:
    """Each column as numbers of its values, -1 for a null."""
    out = {}
    for i, a in enumerate(names):
        c = rows.column(f"a{i}").combine_chunks().dictionary_encode().indices
        out[a] = c.fill_null(-1).to_numpy(zero_copy_only=False).astype(np.int64)
    return out


def refined(df: DataFrame, sets: list[frozenset], n: int, grouped: Callable) -> dict[frozenset, tuple[int, int]]:
    """set -> (sum of squared bucket sizes, rows in a bucket) of the sets that share attributes; the others are not in it.

    grouped(df, sets) does the same through grouping sets: it takes the rows of values so frequent that their part is too large.
    """
    plain = sorted(a for a in {a for s in sets for a in s} if isinstance(df.schema[a].dataType, _PLAIN))
    sets = [s for s in sets if s <= set(plain)]
    if len(sets) < LEAST_SETS or not n:
        return {}
    parts = max(1, -(-n // PART_ROWS))
    seen = df.agg(*[F.approx_count_distinct(f"`{a}`").alias(f"d{i}") for i, a in enumerate(plain)]).first()
    out: dict = {}
    for a, mine in families(sets, {a: seen[i] for i, a in enumerate(plain)}, parts, n)[0]:
        mine = sorted(mine, key=lambda s: (len(s), sorted(s)))
        place = F.pmod(F.xxhash64(F.col(f"`{a}`") + F.lit(0.0) if isinstance(df.schema[a].dataType, (T.DoubleType, T.FloatType)) else F.col(f"`{a}`")), F.lit(parts))
        sizes = df.dropna(subset=[a]).groupBy(place.alias("p")).count().where(F.col("count") > MOST_ROWS).collect() if parts > 1 else []  # a row for each part at most
        light, full = df, [int(r["p"]) for r in sizes]
        got = {s: (0, 0) for s in mine}
        if full:
            heavy = place.isin(full)
            got |= grouped(df.where(heavy), mine)
            light = df.where(~heavy)
        tree, names = tree_of(mine), sorted({x for s in mine for x in s})

        def count(rows: pa.Table) -> pa.Table:
            each = squares(codes_of(rows, names), mine, tree)
            return pa.table({"s": pa.array(range(len(mine)), pa.int32()), "sq": pa.array([x for x, _ in each], pa.int64()), "k": pa.array([k for _, k in each], pa.int64())})

        wide = lambda c: F.sum(F.col(c).cast("decimal(38,0)")).alias(c)
        with swept(df.sparkSession):
            sums = dealt(light, names, [a], parts, count, "s int, sq long, k long").groupBy("s").agg(wide("sq"), wide("k")).collect()
        for r in sums:
            s = mine[r["s"]]
            got[s] = (got[s][0] + int(r["sq"]), got[s][1] + int(r["k"]))
        out |= got
    return out


def _numbers(cols: list[np.ndarray]) -> np.ndarray:
    """A number for each row, the same for rows that agree in all columns of codes."""
    out = np.zeros(len(cols[0]), np.int64)
    for c in cols:
        out = pd.factorize(out * (int(c.max(initial=-1)) + 2) + c + 1)[0].astype(np.int64)
    return out


def link_counts(df: DataFrame, side: str, clauses: list[frozenset], signs: dict[frozenset, int], keys: list[str], n: int) -> tuple[int, int, DataFrame]:
    """(pairs, true pairs, odd keys) between the rows with ``side`` false and those with it true, by inclusion and exclusion; no pair is made.

    A pair is one of keys that agrees on a clause, true if the keys are the same. Equal rows count once. A key that
    stands in one side with different values is odd: rows of such keys are not counted, they are for the caller to pair.
    """
    attrs = sorted({a for c in clauses for a in c})
    names, parts = [side, *keys, *attrs], max(1, -(-n // PART_ROWS))
    schema = ", ".join(f"k{i} {df.schema[k].dataType.simpleString()}" for i, k in enumerate(keys))

    def odd_keys(rows: pa.Table) -> pa.Table:
        c = codes_of(rows, names)
        key, full = _numbers([c[a] for a in (side, *keys)]), _numbers([c[a] for a in names])
        first = np.unique(full, return_index=True)[1]
        many = np.flatnonzero(np.bincount(key[first]) > 1)
        at = first[np.unique(key[first], return_index=True)[1]]
        some = rows.take(pa.array(at[np.isin(key[at], many)]))
        return pa.table({f"k{i}": some.column(f"a{names.index(k)}") for i, k in enumerate(keys)})

    hashed = df.withColumn("_key", F.xxhash64(*keys))
    odd = materialize(dealt(hashed, names, ["_key"], parts, odd_keys, schema).distinct(), "odd")
    if not odd.isEmpty():
        df = df.join(odd, reduce(lambda a, b: a & b, [F.col(k).eqNullSafe(F.col(f"k{i}")) for i, k in enumerate(keys)]), "left_anti")
    pairs = true = 0
    for c in clauses:
        own = [(u, s) for u, s in signs.items() if c <= u and not any(d <= u for d in clauses[: clauses.index(c)])]

        def count(rows: pa.Table) -> pa.Table:
            codes = codes_of(rows, names)
            first = np.unique(_numbers([codes[a] for a in names]), return_index=True)[1]
            codes = {a: x[first] for a, x in codes.items()}
            right = codes_right(rows)[first]
            out = []
            for more in ([], keys):
                total = 0
                for u, s in own:
                    on = [codes[a] for a in (*sorted(u), *more)]
                    at = np.flatnonzero(np.logical_and.reduce([x >= 0 for x in on]))
                    if len(at):
                        g = _numbers([x[at] for x in on])
                        a, b = (np.bincount(g[w], minlength=int(g.max()) + 1) for w in (~right[at], right[at]))
                        total += s * int((a.astype(np.int64) * b).sum())
                out.append(total)
            return pa.table({"n": pa.array(out[:1], pa.int64()), "t": pa.array(out[1:], pa.int64())})

        def codes_right(rows: pa.Table) -> np.ndarray:
            return rows.column("a0").combine_chunks().to_numpy(zero_copy_only=False).astype(bool)

        if own:
            with swept(df.sparkSession):
                r = dealt(df, names, sorted(c), parts, count, "n long, t long").agg(*[F.coalesce(F.sum(F.col(x).cast("decimal(38,0)")), F.lit(0)).alias(x) for x in "nt"]).first()
            pairs, true = pairs + int(r["n"]), true + int(r["t"])
    return pairs, true, odd
