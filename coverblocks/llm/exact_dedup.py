"""Exact deduplication as a stream: a disk-backed keyed state that never expires, and a byte check on hits.

The stream keeps one state row for each digest: how many rows carried it, and the identifier and
content locator (file and row) of the row that stays. State lives in RocksDB and is checkpointed to
the shared folder, so a restarted stream goes on where it stopped. Before the shuffle every Arrow
batch folds its own copies, so a text that fills a third of the input reaches the state as a few rows.
A digest that was hit is believed only after its texts have been compared byte for byte.
"""

from __future__ import annotations

import hashlib

import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..session import materialize, shared_path
from .text import raw

#: The state is on disk, small stores reserve no space in advance, and a commit writes what has changed.
STATE_STORE = {
    "spark.sql.streaming.stateStore.providerClass": "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider",
    "spark.sql.streaming.stateStore.rocksdb.allowFAllocate": "false",
    "spark.sql.streaming.stateStore.rocksdb.changelogCheckpointing.enabled": "true",
}
#: Stands for a null identifier inside the state; null ranks below every identifier.
NO_ID = -(2**63)
_ROW = "digest binary, keep_id long, keep_at string, n long"


def normalised(text) -> bytes:
    """UTF-8 bytes with A-Z folded; null counts as empty."""
    return raw(text).lower()


def _source(frame: DataFrame, id_col: str, text_col: str) -> DataFrame:
    at = F.concat(F.col("_metadata.file_path"), F.lit("#"), F.lpad(F.col("_metadata.row_index").cast("string"), 20, "0"))
    return frame.select(F.coalesce(F.col(id_col).cast("long"), F.lit(NO_ID)).alias("id"), F.col(text_col).cast("string").alias("text"), at.alias("at"))


def _glob(path: str) -> str:
    """The same path as a pattern: a file source takes one file only that way."""
    return path if any(c in path for c in "*?[{") else f"{path[:-1]}[{path[-1]}]"


def _fold(batches):
    """One row for each digest of an Arrow batch: the largest (id, locator) and the number of rows."""
    for batch in batches:
        seen: dict[bytes, list] = {}
        for i, text, at in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2).to_pylist()):
            d = hashlib.sha256(normalised(text)).digest()
            had = seen.get(d)
            if had is None:
                seen[d] = [i, at, 1]
            else:
                had[2] += 1
                if (i, at) > (had[0], had[1]):
                    had[0], had[1] = i, at
        if seen:
            yield pa.RecordBatch.from_arrays(
                [pa.array(list(seen), pa.binary()), pa.array([v[0] for v in seen.values()], pa.int64()), pa.array([v[1] for v in seen.values()], pa.string()), pa.array([v[2] for v in seen.values()], pa.int64())],
                names=["digest", "keep_id", "keep_at", "n"],
            )


def run_stream(spark: SparkSession, path: str, id_col: str = "doc_id", text_col: str = "text", checkpoint: str | None = None, options: dict | None = None) -> str:
    """Drain what is new below ``path`` into the keyed state; returns the folder of the state's change log.

    checkpoint: a folder from an earlier call goes on from there (rows seen then are not read again).
    options: of the file source, e.g. maxFilesPerTrigger, which bounds a micro-batch.
    """
    own = checkpoint or shared_path(spark, "dedup")
    schema = spark.read.parquet(path).schema
    before = {k: spark.conf.get(k, None) for k in STATE_STORE}
    for k, v in STATE_STORE.items():
        spark.conf.set(k, v)
    try:
        rows = _source(spark.readStream.schema(schema).options(**(options or {})).parquet(_glob(path)), id_col, text_col)
        # no watermark: a state row never expires
        state = rows.mapInArrow(_fold, _ROW).groupBy("digest").agg(F.max(F.struct("keep_id", "keep_at")).alias("keep"), F.sum("n").alias("n"))
        changed = state.select("digest", "keep.keep_id", "keep.keep_at", "n")
        query = (
            changed.writeStream.foreachBatch(lambda df, epoch: df.write.mode("overwrite").parquet(f"{own}/log/batch={epoch}"))
            .option("checkpointLocation", f"{own}/state")
            .outputMode("update")
            .trigger(availableNow=True)
            .start()
        )
        query.awaitTermination()
    finally:
        for k, v in before.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)
    return own


def current_state(spark: SparkSession, own: str) -> DataFrame:
    """(digest, keep_id, keep_at, n): the newest state row of every digest."""
    log = spark.read.schema(_ROW).parquet(f"{own}/log")
    newest = F.max(F.struct("n", "keep_id", "keep_at")).alias("s")
    return log.groupBy("digest").agg(newest).select("digest", "s.keep_id", "s.keep_at", "s.n")


def _bundle(batches):
    """(digest, body, rows): equal texts of an Arrow batch share one row; body is the compressed text."""
    return _bundled(batches, zstandard.ZstdCompressor(level=1).compress)


def _members(batches):
    """(digest, null, rows): the same without the text."""
    return _bundled(batches, lambda b: None)


def _bundled(batches, body):
    for batch in batches:
        seen: dict[bytes, list] = {}
        for i, text, at in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2).to_pylist()):
            seen.setdefault(normalised(text), []).append({"id": i, "at": at})
        if seen:
            yield pa.RecordBatch.from_arrays(
                [pa.array([hashlib.sha256(b).digest() for b in seen], pa.binary()), pa.array([body(b) for b in seen], pa.binary()), pa.array(list(seen.values()), pa.list_(pa.struct([("id", pa.int64()), ("at", pa.string())])))],
                names=["digest", "body", "rows"],
            )


def exact_duplicates(spark: SparkSession, path: str, id_col: str = "doc_id", text_col: str = "text", checkpoint: str | None = None, options: dict | None = None) -> DataFrame:
    """One row for each input row: id, keep_id, group_size, kept, text_sha256, keep_at.

    Texts are equal when their folded UTF-8 bytes are; the largest id stays, among rows that repeat
    that id the last by file and row, so exactly one row of a group is kept. Null ids rank lowest and
    stay null in the result; null texts equal empty ones. An empty table gives an empty result. Bodies
    are compressed by one library in one way, so equal bodies mean equal bytes and the reverse.
    """
    own = run_stream(spark, path, id_col, text_col, checkpoint, options)
    state = current_state(spark, own)
    docs = _source(spark.read.parquet(path), id_col, text_col)
    kind = "digest binary, body binary, rows array<struct<id:long,at:string>>"
    # what stays and how many there are comes from the state
    best = F.struct(F.col("keep_id").alias("id"), F.col("keep_at").alias("at"))
    members = docs.mapInArrow(_members, kind).select("digest", "rows").join(state.select("digest", best.alias("best"), "n"), "digest")
    # hits are settled by their bytes: a digest with two bodies is regrouped by body, which leaves the state's answer for the rest
    several = docs.mapInArrow(_bundle, kind).join(state.where("n > 1").select("digest"), "digest", "left_semi")
    bodies = several.groupBy("digest").agg(F.min("body").alias("low"), F.max("body").alias("high"))
    clash = materialize(bodies.where("low <> high").select("digest"), "clash")
    if not clash.isEmpty():
        odd = several.join(clash, "digest", "left_semi")
        groups = odd.groupBy("digest", "body").agg(F.max(F.array_max("rows")).alias("best"), F.sum(F.size("rows")).cast("long").alias("n"))
        members = members.join(clash, "digest", "left_anti").select("digest", "rows", "best", "n").unionByName(odd.join(groups, ["digest", "body"]).select("digest", "rows", "best", "n"))
    out = members.select("digest", "best", "n", F.explode("rows").alias("r"))
    plain = lambda c: F.nullif(c, F.lit(NO_ID))
    return out.select(
        plain(F.col("r.id")).alias(id_col),
        plain(F.col("best.id")).alias("keep_id"),
        F.col("n").alias("group_size"),
        (F.col("r") == F.col("best")).alias("kept"),
        F.lower(F.hex("digest")).alias("text_sha256"),
        F.col("best.at").alias("keep_at"),
    )


def op2_exact_dedup(spark, sf_dir: str) -> DataFrame:
    """doc_id, keep_id, group_size, kept, text_sha256 for every row of documents."""
    return exact_duplicates(spark, f"{sf_dir}/documents.parquet").select("doc_id", "keep_id", "group_size", "kept", "text_sha256")


_FOLD = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
ORACLES = {
    "op2_exact_dedup": f"""
SELECT doc_id, max(doc_id) OVER (PARTITION BY {_FOLD}) AS keep_id, count(*) OVER (PARTITION BY {_FOLD}) AS group_size,
       doc_id = max(doc_id) OVER (PARTITION BY {_FOLD}) AS kept, sha256({_FOLD}) AS text_sha256
FROM documents"""
}
