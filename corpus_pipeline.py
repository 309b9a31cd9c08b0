"""The corpus pipeline: toxicity, line dedup, near dedup, decontamination, encoding; each stage is written and read again."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from coverblocks.llm.decontaminate import contaminated
from coverblocks.llm.line_dedup import PASSAGE_WORDS, drop_repeated_chunks
from coverblocks.llm.pieces import PieceTable, encode
from coverblocks.llm.simhash import redundant
from coverblocks.llm.toxicity import fit_toxicity, score_toxicity
from coverblocks.session import shared_path, table

#: A fitted model, two pair searches and a lattice have no SQL twin; tests hold each stage against a plain version of it.
ORACLE_SQL = None


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows that the classifier does not flag at the threshold of their language."""
    model = fit_toxicity(docs, table(spark, sf_dir, "labels"))
    return score_toxicity(docs, model).where(~F.col("toxic_flag")).select(*docs.columns)


def drop_repeated_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All rows, without multi-line chunks and long passages that stand earlier in the corpus; n_chars follows the text."""
    out = drop_repeated_chunks(docs, passage_words=PASSAGE_WORDS).select(*docs.columns)
    return out.withColumn("n_chars", F.char_length("text").cast("long")) if "n_chars" in docs.columns else out


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each group of near copies (five-word shingles, similarity of 0.8 or more), that with the smallest id.

    Rows are told apart by id and text, so an id that repeats with another text is judged like any other row; of
    rows that repeat both the first met stays. Rows with a null id stay.
    """
    # in the order of ids: the sign bit is turned, and all numbers have 16 digits
    own = F.concat(F.lpad(F.hex(F.col("doc_id").cast("long").bitwiseXOR(F.lit(-(2**63)))), 16, "0"), F.md5(F.coalesce("text", F.lit("")).cast("binary")))
    named = docs.withColumn("_row", F.when(F.col("doc_id").isNotNull(), own))
    kept = named.join(redundant(named, id_col="_row"), "_row", "left_anti")
    once = kept.where(F.col("_row").isNotNull()).dropDuplicates(["_row"])
    return once.unionByName(kept.where(F.col("_row").isNull())).select(*docs.columns)


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows that hold no item of the benchmark; a row with a null id cannot be named and stays."""
    hits = contaminated(docs, table(spark, sf_dir, "benchmark")).select("doc_id").distinct()
    return docs.join(hits, "doc_id", "left_anti").select(*docs.columns)


def encode_pieces(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, ids, n_tokens, round_trip."""
    return encode(docs, PieceTable.load())


STAGES = [
    ("toxicity", drop_toxic),
    ("line_dedup", drop_repeated_lines),
    ("near_dedup", drop_near_copies),
    ("decontamination", drop_contaminated),
    ("sentencepiece", encode_pieces),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every stage in turn over documents."""
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        path = shared_path(spark, f"stage-{name}")
        stage(spark, docs, sf_dir).write.parquet(path)
        docs = spark.read.parquet(path)
    return docs
