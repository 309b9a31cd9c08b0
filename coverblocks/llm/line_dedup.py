"""Line deduplication over content-defined chunks, in DataFrame functions only.

A line is hashed; a rolling hash over the last two line hashes decides whether a chunk ends there, so
chunk borders depend on content and not on position, and a shared passage is cut alike wherever it
stands. Chunks of two or more lines whose hash recurs anywhere are compared byte for byte; of equal
ones the first by (identifier, line) stays.

A passage that is shorter than the chunks around it holds no whole chunk. Where passages are asked for,
every window of two lines is a seed of its own besides the chunks, whatever stands around it: runs of
windows that all stand earlier go as well, if the run has more words than asked.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..session import table

#: A line ends a chunk when the rolling hash is divisible by this; chunks have about as many lines.
DIVISOR = 3
#: Multiplier of the rolling hash and the identifier that stands for null inside the operator.
MULTIPLIER, NO_ID = 31, -(2**63)
#: Passages of more words than this are caught wherever chunk borders fall.
PASSAGE_WORDS = 50


def settled(df: DataFrame, **columns) -> DataFrame:
    """Adds columns behind a generator, so that the optimizer does not copy them into the lambdas that read them."""
    made = F.struct(*[(F.expr(c) if isinstance(c, str) else c).alias(n) for n, c in columns.items()])
    return df.select("*", F.explode(F.array(made)).alias("__made")).select(*df.columns, *[F.col(f"__made.{n}").alias(n) for n in columns])


def with_chunks(docs: DataFrame, text_col: str, divisor: int = DIVISOR, windows: bool = False) -> DataFrame:
    """Adds __lines and __chunks: {start, stop, w, body} of every multi-line chunk and, with w, of every two lines; line numbers from 1."""
    lines = settled(docs, __lines=F.split(F.col(text_col), "\n", -1))
    hashed = settled(lines, __h=F.transform("__lines", lambda line: F.conv(F.substring(F.md5(line.cast("binary")), 1, 8), 16, 10).cast("long")))
    ends = settled(hashed, __ends=f"filter(sequence(1, size(__h)), i -> i = size(__h) OR (i > 1 AND pmod(__h[i - 2] * {MULTIPLIER} + __h[i - 1], {divisor}) = 0))")
    spans = "filter(transform(__ends, (e, j) -> named_struct('start', if(j = 0, 1, __ends[j - 1] + 1), 'stop', e, 'w', false)), c -> c.stop > c.start)"
    if windows:
        spans = f"concat({spans}, transform(filter(sequence(1, size(__h)), i -> i < size(__h)), i -> named_struct('start', i, 'stop', i + 1, 'w', true)))"
    bodies = f"transform({spans}, c -> {_body('c')})"
    return settled(ends, __chunks=bodies).drop("__h", "__ends")


def _body(c: str) -> str:
    return f"named_struct('start', {c}.start, 'stop', {c}.stop, 'w', {c}.w, 'body', array_join(slice(__lines, {c}.start, {c}.stop - {c}.start + 1), '\n'))"


def _long_runs(words: int) -> str:
    """Lines of the maximal runs of windows at __seeds (rising) that have more than so many words."""
    heads, tails = (f"array_except(__seeds, transform(__seeds, i -> i {sign} 1))" for sign in "+-")
    runs = f"zip_with({heads}, {tails}, (a, b) -> named_struct('start', a, 'stop', b + 1))"
    text = "array_join(slice(__lines, r.start, r.stop - r.start + 1), ' ')"
    count = f"size(filter(split({text}, '[ \\\\x09-\\\\x0D]+'), x -> x <> ''))"
    return f"flatten(transform(filter({runs}, r -> {count} > {words}), r -> sequence(r.start, r.stop)))"


def drop_repeated_chunks(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", divisor: int = DIVISOR, passage_words: int | None = None) -> DataFrame:
    """All columns of ``docs`` with the text rebuilt from kept lines, and n_lines, n_removed (of lines).

    passage_words: also drop each run of two or more lines with more words than this, every two neighbours
    of which stand earlier by (identifier, line). Windows are compared by SHA-256, chunks as bytes.

    Null texts stay null with no lines; an empty text is one empty line. Rows that repeat an identifier
    and a text count as one document and are treated alike; null identifiers rank first. An empty
    table gives an empty result. Columns of the input keep their names; those of this operator that
    clash (n_lines, n_removed) replace them.
    """
    keyed = docs.withColumns({"__id": F.coalesce(F.col(id_col).cast("long"), F.lit(NO_ID)), "__k": F.xxhash64(F.col(text_col))})
    slim = with_chunks(keyed.select("__id", "__k", F.col(text_col).alias("__text")), "__text", divisor, passage_words is not None)
    span = F.struct(F.col("c.start").alias("start"), F.col("c.stop").alias("stop"), F.col("c.w").alias("w"))
    spots = slim.select("__id", "__k", F.explode("__chunks").alias("c")).select("__id", "__k", span.alias("c"), F.xxhash64("c.body", "c.w").alias("h"))
    # a chunk that stands in one place is settled by its hash alone
    again = spots.groupBy("h").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("h")
    asked = spots.join(again, "h").groupBy("__id", "__k").agg(F.collect_set("c").alias("asked"))
    base = settled(keyed.select("__id", "__k", F.col(text_col).alias("__text")).join(asked, ["__id", "__k"]), __lines=F.split("__text", "\n", -1))
    bodies = base.select("__id", "__k", F.explode(F.expr(f"transform(asked, c -> {_body('c')})")).alias("c")).select("__id", "__k", "c", F.col("c.w").alias("w"), F.expr("if(c.w, sha2(c.body, 256), c.body)").alias("body"))
    place = F.struct("__id", F.col("c.start").alias("start"), "__k")
    first = bodies.groupBy("w", "body").agg(F.min(place).alias("first"))
    late = bodies.select("__id", "__k", span.alias("c"), "w", "body").join(first, ["w", "body"]).where(place != F.col("first"))
    chunk_lines = F.array_distinct(F.flatten(F.collect_list(F.expr("if(w, null, sequence(c.start, c.stop))"))))
    gone = late.groupBy("__id", "__k").agg(chunk_lines.alias("__gone"), F.array_sort(F.collect_set(F.expr("if(w, c.start, null)"))).alias("__seeds"))
    out = settled(keyed.join(gone, ["__id", "__k"], "left"), __lines=F.split(F.col(text_col), "\n", -1))
    if passage_words is not None:
        out = settled(out, __runs=_long_runs(passage_words))
        out = settled(out, __all=F.array_distinct(F.concat("__gone", "__runs"))).drop("__gone", "__runs")
        out = out.withColumn("__gone", F.expr("if(size(__all) > 0, __all, null)")).drop("__all")
    kept = F.expr("array_join(transform(array_except(sequence(1, size(__lines)), __gone), i -> __lines[i - 1]), '\n')")
    return out.withColumns(
        {
            text_col: F.when(F.col("__gone").isNull(), F.col(text_col)).otherwise(kept),
            "n_lines": F.when(F.col("__lines").isNull(), F.lit(0)).otherwise(F.size("__lines")).cast("long"),
            "n_removed": F.when(F.col("__gone").isNull(), F.lit(0)).otherwise(F.size("__gone")).cast("long"),
        }
    ).drop("__id", "__k", "__gone", "__seeds", "__lines")


def op6_line_dedup(spark, sf_dir: str) -> DataFrame:
    """doc_id, n_lines, n_removed and the kept text of every row of documents."""
    return drop_repeated_chunks(table(spark, sf_dir, "documents").select("doc_id", "text"))


def op6_passage_dedup(spark, sf_dir: str) -> DataFrame:
    """As op6_line_dedup, and without every passage of two or more lines and over PASSAGE_WORDS words that stands earlier."""
    return drop_repeated_chunks(table(spark, sf_dir, "documents").select("doc_id", "text"), passage_words=PASSAGE_WORDS)


ORACLES = {
    "op6_line_dedup": f"""
WITH l AS (SELECT doc_id, text, string_split(text, chr(10)) AS ls FROM documents),
h AS (SELECT *, list_transform(ls, lambda x: ('0x' || substr(md5(x), 1, 8))::BIGINT) AS hs FROM l),
e AS (SELECT *, list_filter(range(1, len(ls) + 1), lambda i: i = len(ls) OR (i > 1 AND (hs[i - 1] * {MULTIPLIER} + hs[i]) % {DIVISOR} = 0)) AS ends FROM h),
c AS (SELECT doc_id, ls, unnest(ends) AS stop, unnest(list_concat([1], list_transform(ends, lambda x: x + 1))[1:len(ends)]) AS start FROM e),
b AS (SELECT doc_id, start, stop, array_to_string(ls[start:stop], chr(10)) AS body FROM c WHERE stop > start),
r AS (SELECT *, row_number() OVER (PARTITION BY body ORDER BY doc_id, start) AS k FROM b),
g AS (SELECT doc_id, list_distinct(flatten(list(range(start, stop + 1)))) AS gone FROM r WHERE k > 1 GROUP BY doc_id)
SELECT l.doc_id, len(ls)::BIGINT AS n_lines, coalesce(len(gone), 0)::BIGINT AS n_removed,
       CASE WHEN gone IS NULL THEN text ELSE array_to_string(list_filter(ls, lambda x, i: NOT list_contains(gone, i)), chr(10)) END AS text
FROM l LEFT JOIN g ON g.doc_id = l.doc_id"""
}
