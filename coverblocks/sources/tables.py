"""Sources and sinks: columnar scans with explicit columns, text formats with explicit schemas, partitioned results."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession


def read_table(spark: SparkSession, sf_dir: str, name: str, columns: list[str] | None = None) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def read_csv(spark: SparkSession, path: str, schema: str) -> DataFrame:
    """Delimited text with a header; rows that do not fit keep their text in _corrupt_record."""
    return spark.read.schema(f"{schema}, _corrupt_record string").option("header", True).option("mode", "PERMISSIVE").option("columnNameOfCorruptRecord", "_corrupt_record").csv(path)


def read_json(spark: SparkSession, path: str, schema: str) -> DataFrame:
    return spark.read.schema(f"{schema}, _corrupt_record string").option("mode", "PERMISSIVE").option("columnNameOfCorruptRecord", "_corrupt_record").json(path)


def read_buckets(spark: SparkSession, path: str) -> DataFrame:
    """Bucket lists of a function that was run before: (eid, buckets)."""
    return spark.read.schema("eid long, buckets array<string>").parquet(path)


def write_pairs(df: DataFrame, path: str, mode: str = "error") -> None:
    """Candidates or pairs by function, sorted inside their files."""
    keys = [c for c in ("fid", "a", "b") if c in df.columns]
    out = df.sortWithinPartitions(*keys)
    (out.write.partitionBy("fid") if "fid" in df.columns else out.write).mode(mode).parquet(path)


def save_bucketed(df: DataFrame, name: str, buckets: int, column: str = "bucket") -> None:
    """A warehouse table bucketed by its join column, for rules that share it."""
    df.write.bucketBy(buckets, column).sortBy(column).mode("overwrite").saveAsTable(name)


def write_report(df: DataFrame, path: str, form: str = "json") -> None:
    """Small reports only: one file."""
    df.coalesce(1).write.mode("overwrite").format(form).option("header", True).save(path)
