"""Blocking on a stream: windows as blocking functions, pairs of new and earlier events, running costs.

Watermarks bound the state. Every helper drains what is there (availableNow) into the shared folder, so a
restarted query goes on from its checkpoint.
"""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..session import shared_path


def stream_entities(spark: SparkSession, path: str, options: dict | None = None) -> DataFrame:
    """A file or folder of Parquet as a stream; the schema is read once, ts becomes a timestamp with a zone."""
    schema = spark.read.parquet(path).schema
    pattern = f"{path[:-1]}[{path[-1]}]"  # a file source takes one file only as a pattern
    return spark.readStream.schema(schema).options(**(options or {})).parquet(pattern).withColumn("ts", F.col("ts").cast("timestamp"))


def drained(stream: DataFrame, mode: str, keys: list[str] | None = None) -> DataFrame:
    """All that the stream gives now. keys: of rows that later batches update; the newest stays."""
    spark = stream.sparkSession
    own = shared_path(spark, "stream")

    def write(df: DataFrame, epoch: int) -> None:
        df.withColumn("epoch", F.lit(epoch)).write.mode("overwrite").parquet(f"{own}/rows/batch={epoch}")

    stream.writeStream.foreachBatch(write).outputMode(mode).option("checkpointLocation", f"{own}/state").trigger(availableNow=True).start().awaitTermination()
    out = spark.read.parquet(f"{own}/rows").drop("batch")
    if mode == "complete":
        return out.join(out.agg(F.max("epoch").alias("epoch")), "epoch", "left_semi").drop("epoch")
    if keys:
        rest = [c for c in out.columns if c not in (*keys, "epoch")]
        return out.groupBy(*keys).agg(F.max(F.struct("epoch", *rest)).alias("s")).select(*keys, *[F.col(f"s.{c}").alias(c) for c in rest])
    return out.drop("epoch")


def window_sizes(stream: DataFrame, width: str, slide: str | None = None, late: str = "10 minutes") -> DataFrame:
    """Bucket sizes by (window, event_type): tumbling windows part the events, sliding ones give each several buckets."""
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    return stream.withWatermark("ts", late).groupBy(w.alias("w"), "event_type").agg(F.count(F.lit(1)).alias("k")).select(F.col("w.start").alias("start"), "event_type", "k")


def session_sizes(stream: DataFrame, gap: str, late: str = "10 minutes") -> DataFrame:
    """Bucket sizes by (user, session)."""
    return stream.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count(F.lit(1)).alias("k")).select(F.col("w.start").alias("start"), "user_id", "k")


def event_pairs(stream: DataFrame, earlier: DataFrame, seconds: int, late: str = "10 minutes") -> DataFrame:
    """(a, b): events of one user and type within ``seconds``, a stream joined to a stream; the time bound frees state."""
    span = F.expr(f"INTERVAL {seconds} SECONDS")
    x = stream.withWatermark("ts", late).select(F.col("event_id").alias("a"), F.col("user_id").alias("ua"), F.col("event_type").alias("ta"), F.col("ts").alias("tsa"))
    y = earlier.withWatermark("ts", late).select(F.col("event_id").alias("b"), F.col("user_id").alias("ub"), F.col("event_type").alias("tb"), F.col("ts").alias("tsb"))
    on = (F.col("ua") == F.col("ub")) & (F.col("ta") == F.col("tb")) & (F.col("tsb") >= F.col("tsa") - span) & (F.col("tsb") <= F.col("tsa") + span) & (F.col("a") < F.col("b"))
    return x.join(y, on).select("a", "b")


def static_links(stream: DataFrame, entities: DataFrame, on: str) -> DataFrame:
    """A stream against a static table."""
    return stream.join(entities, on)


def running_moments(stream: DataFrame, key: str) -> DataFrame:
    """(bucket, k, cost) after every batch: sizes of buckets and their squares in custom state."""

    def advance(k, frames, state):
        n = (state.get[0] if state.exists else 0) + sum(len(f) for f in frames)
        state.update((n,))
        yield pd.DataFrame({"bucket": [str(k[0])], "k": [n], "cost": [n * n]})

    return stream.groupBy(key).applyInPandasWithState(advance, "bucket string, k long, cost long", "n long", "update", "NoTimeout")
