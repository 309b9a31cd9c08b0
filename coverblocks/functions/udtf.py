"""A table function for SQL users, and the one similarity that has no built-in."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import functions as F
from pyspark.sql import types as T


@F.udtf(returnType=T.StructType([T.StructField("f", T.StringType()), T.StructField("g", T.StringType())]))
class expand_buckets:
    """Every pair of buckets of two lists: the SQL twin of composing two blocking functions."""

    def eval(self, left: list, right: list):
        for a in left or []:
            for b in right or []:
                yield a, b


def jaro_winkler_one(a: str, b: str, p: float = 0.1) -> float:
    """Jaro similarity with a bonus for up to four equal leading characters."""
    if a == b:
        return 1.0
    if not a or not b:
        return 0.0
    reach = max(0, max(len(a), len(b)) // 2 - 1)
    used, left = [False] * len(b), []
    for i, c in enumerate(a):
        for j in range(max(0, i - reach), min(len(b), i + reach + 1)):
            if not used[j] and b[j] == c:
                used[j] = True
                left.append(c)
                break
    m = len(left)
    if not m:
        return 0.0
    right = [b[j] for j in range(len(b)) if used[j]]
    t = sum(x != y for x, y in zip(left, right)) // 2
    jaro = (m / len(a) + m / len(b) + (m - t) / m) / 3
    lead = 0
    for x, y in zip(a[:4], b[:4]):
        if x != y:
            break
        lead += 1
    return jaro + lead * p * (1 - jaro) if jaro > 0.7 else jaro


@F.pandas_udf(T.DoubleType())
def jaro_winkler(a: pd.Series, b: pd.Series) -> pd.Series:
    """Null with a null argument; Arrow batches, for verification only, never for candidates."""
    return pd.Series([None if x is None or y is None else jaro_winkler_one(x, y) for x, y in zip(a, b)], dtype="float64")
