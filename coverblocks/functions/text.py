"""Scalar functions: normalising, gram sets, hashed keys, bins, levels. Built-ins only, so they stay in generated code."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

# fixed values: accented letters and the plain ones they are read as
ACCENTED, PLAIN = "àáâãäåçèéêëìíîïñòóôõöùúûüýÿ", "aaaaaaceeeeiiiinooooouuuuyy"
# end of fixed values


def _col(c) -> Column:
    return F.col(c) if isinstance(c, str) else c


def normalise(c) -> Column:
    """Lower case, accents dropped, white space runs as one space, ends trimmed; null stays null."""
    return F.trim(F.regexp_replace(F.translate(F.lower(_col(c)), ACCENTED, PLAIN), r"\s+", " "))


def gram_set(c, q: int) -> Column:
    """Distinct q-grams; a shorter string is one gram, an empty one has none, null is null."""
    c = _col(c)
    n = F.char_length(c)
    grams = F.transform(F.sequence(F.lit(1), F.greatest(n - q + 1, F.lit(1))), lambda i: F.substring(c, i, F.lit(q)))
    return F.when(c.isNull(), F.lit(None)).when(n == 0, F.array().cast("array<string>")).otherwise(F.array_distinct(grams))


def bin_of(c, width: float) -> Column:
    return F.floor(_col(c) / F.lit(float(width))).cast("long")


def score_level(c, cuts: list[float]) -> Column:
    """How many of the rising cuts a score reaches; null has level 0."""
    out = F.lit(0)
    for k, x in enumerate(sorted(cuts)):
        out = F.when(_col(c) >= F.lit(float(x)), F.lit(k + 1)).otherwise(out)
    return out


def bucket_key(*cols) -> Column:
    """A 64-bit key for dealing rows out; equality of the columns must be checked again after a join."""
    return F.xxhash64(*cols)


def dot(a, b) -> Column:
    return F.aggregate(F.zip_with(_col(a), _col(b), lambda x, y: x.cast("double") * y.cast("double")), F.lit(0.0), lambda s, v: s + v)


def register_sql(spark) -> None:
    """gram_set and score_level for SQL, as temporary SQL functions, and expand_buckets as a table function."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION cb_gram_set(s STRING, q INT) RETURNS ARRAY<STRING> RETURN CASE WHEN length(s) = 0 THEN cast(array() AS ARRAY<STRING>) ELSE array_distinct(transform(sequence(1, greatest(length(s) - q + 1, 1)), i -> substring(s, i, q))) END")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION cb_score_level(x DOUBLE, medium DOUBLE, high DOUBLE) RETURNS INT RETURN CASE WHEN x >= high THEN 2 WHEN x >= medium THEN 1 ELSE 0 END")
    from .udtf import expand_buckets

    spark.udtf.register("cb_expand_buckets", expand_buckets)
