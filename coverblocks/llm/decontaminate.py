"""Benchmark decontamination: rare word n-grams seed passages, local alignment scores edited copies.

Every n-gram of every document is held against a bitmap of the test items' seed hashes (its size is
fixed, so it may be sent to every task; a full bitmap only lets more through). What passes is cut out
as passages, joined to items on the seed hash, and each (passage, item) pair is aligned once by
Smith-Waterman over words.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..session import materialize, table
from .substrings import _A, _Hashes, _rolled
from .text import pandas_frames, raw

#: Words of a seed, log2 of the bits in the bitmap, items a rare seed may stand in, least share of the best possible score.
SEED, BITMAP, RARE_ITEMS, LEAST = 4, 24, 20, 0.5
MATCH, MISMATCH, GAP = 2, -1, -1
_DROP = b"!\"#$%&'()*+,-./:;<=>?@[\\]^_`{|}~"
_LOWER = bytes(range(65)) + bytes(range(97, 123)) + bytes(range(91, 256))


def plain_words(text) -> list[bytes]:
    """Words with A-Z folded and ASCII punctuation left out; null has none."""
    return raw(text).translate(_LOWER, _DROP).split()


def seed_hashes(words: list[bytes], n: int, cache: dict) -> np.ndarray:
    return _rolled(np.fromiter(map(cache.__getitem__, words), dtype=np.uint64, count=len(words)), n, _A)


def align(item: np.ndarray, passage: np.ndarray) -> tuple[int, int]:
    """Best local alignment score of two sequences of word codes, and the place in the passage where it ends.

    Linear gaps turn the dependence along a row into a running maximum, so a row is one vector step.
    """
    n = len(passage)
    slope = np.arange(n + 1) * -GAP
    prev, best, end = np.zeros(n + 1, np.int64), 0, 0
    for w in item:
        row = np.zeros(n + 1, np.int64)
        np.maximum(prev[:-1] + np.where(passage == w, MATCH, MISMATCH), prev[1:] + GAP, out=row[1:])
        np.maximum(row, 0, out=row)
        row = np.maximum.accumulate(row + slope) - slope
        np.maximum(row, 0, out=row)
        row[0] = 0
        top = int(row.argmax())
        if row[top] > best:
            best, end = int(row[top]), top
        prev = row
    return best, end


def item_seeds(items: DataFrame, item_col: str, text_col: str, n: int, rare_items: int) -> DataFrame:
    """(item, seed): n-grams that stand in few items; an item without such keeps its rarest, one of fewer words is a seed as a whole."""

    def run(batches):
        cache = _Hashes()
        for pdf in pandas_frames(batches):
            for i, t in zip(pdf["item"], pdf["text"]):
                words = plain_words(t)
                h = np.unique(seed_hashes(words, min(n, len(words)), cache)) if words else []
                if len(h):
                    yield pd.DataFrame({"item": np.int64(i), "seed": h.view(np.int64)})

    kept = items.where(F.col(item_col).isNotNull()).select(F.col(item_col).cast("long").alias("item"), F.col(text_col).cast("string").alias("text"))
    seeds = kept.mapInPandas(run, "item long, seed long").distinct()
    use = seeds.join(seeds.groupBy("seed").agg(F.count(F.lit(1)).alias("n")), "seed")
    least = F.min("n").over(Window.partitionBy("item"))
    return use.withColumn("least", least).where((F.col("n") <= rare_items) | (F.col("n") == F.col("least"))).select("item", "seed")


def contaminated(docs: DataFrame, items: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text: str = "text", n: int = SEED, least: float = LEAST, rare_items: int = RARE_ITEMS) -> DataFrame:
    """(id, item, score, start, stop): documents that hold an item, its score (1: word for word) and word range.

    score is the best alignment over that of the whole item with itself; pairs below ``least`` are left
    out; one row for each (row of docs, item), the best passage. An item with fewer than n words is found where
    all its words stand in a row. Items without words or with a null id match nothing; an item id that repeats
    with other texts stands for all of them and the best counts. Null and empty texts match nothing; null
    document ids are kept as null; repeated rows each count; empty tables give an empty result.
    """
    spark = docs.sparkSession
    seeds = materialize(item_seeds(items, item_col, item_text, n, rare_items), "seeds")
    size = 1 << BITMAP
    filled = seeds.select(F.shiftrightunsigned("seed", 64 - BITMAP).cast("int").alias("bit")).distinct()
    # one row a byte range of the bitmap: at most 2**(BITMAP-3) bytes reach the driver, whatever the items
    bitmap = np.zeros(size >> 3, np.uint8)
    packed = filled.groupBy(F.shiftright("bit", 12).alias("page")).agg(F.collect_list(F.col("bit").bitwiseAND(4095)).alias("bits"))
    for page, bits in packed.toLocalIterator():
        at = (page << 12) + np.array(bits)
        np.bitwise_or.at(bitmap, at >> 3, (1 << (at & 7)).astype(np.uint8))
    longest = items.select(F.max(F.size(F.split(F.col(item_text), r"\s+")))).first()[0] or 0
    reach = int(longest) + n
    count = F.size(F.filter(F.split(F.col(item_text), r"\s+"), lambda w: w != ""))
    # lengths of the seeds: n, and those of shorter items; n values at most. Punctuation alone is no word, so shorter ones are taken in
    short = items.where(count <= 4 * n).select(F.col(item_text).cast("string").alias("t")).distinct()
    lengths = sorted({n, *(r["k"] for r in short.mapInPandas(lambda ps: (pd.DataFrame({"k": sorted({len(plain_words(t)) for t in p["t"]} - {0})}) for p in ps), "k long").distinct().where(F.col("k") < n).collect())})
    shared = spark.sparkContext.broadcast(bitmap.tobytes())
    kind = docs.schema[id_col].dataType.simpleString()

    def cut(batches):
        cache, bits = _Hashes(), np.frombuffer(shared.value, np.uint8)
        for batch in batches:
            rows, starts, texts, found = [], [], [], []
            for r, text in enumerate(batch.column(1).to_pylist()):
                words = plain_words(text)
                at, h = [], []
                for k in lengths:
                    one = seed_hashes(words, k, cache)
                    bit = (one >> np.uint64(64 - BITMAP)).astype(np.int64)
                    hit = np.flatnonzero(bits[bit >> 3] >> (bit & 7).astype(np.uint8) & 1)
                    at.append(hit)
                    h.append(one[hit])
                if len(lengths) == 1:
                    at, h = at[0], h[0]
                else:
                    at, h = np.concatenate(at), np.concatenate(h)
                    order = np.argsort(at, kind="stable")
                    at, h = at[order], h[order]
                if not len(at):
                    continue
                new = np.flatnonzero(np.r_[True, np.diff(at) > 2 * reach])
                for a, e in zip(new.tolist(), [*new[1:].tolist(), len(at)]):
                    lo, hi = max(0, int(at[a]) - reach), int(at[e - 1]) + reach + n
                    rows.append(r)
                    starts.append(lo)
                    texts.append(b" ".join(words[lo:hi]).decode("utf-8", "replace"))
                    found.append(np.unique(h[a:e]).view(np.int64).tolist())
            yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(rows, pa.int64())), batch.column(2).take(pa.array(rows, pa.int64())), pa.array(starts, pa.int64()), pa.array(texts, pa.string()), pa.array(found, pa.list_(pa.int64()))], names=["id", "row", "start", "passage", "seeds"])

    cuts = docs.select(F.col(id_col).alias("id"), F.col(text_col).cast("string").alias("text"), F.monotonically_increasing_id().alias("row")).mapInArrow(cut, f"id {kind}, row long, start long, passage string, seeds array<long>")
    passages = materialize(cuts.withColumn("pid", F.monotonically_increasing_id()), "passages")
    pairs = passages.select("pid", F.explode("seeds").alias("seed")).join(seeds, "seed").select("pid", "item").distinct()
    texts = items.select(F.col(item_col).cast("long").alias("item"), F.col(item_text).cast("string").alias("item_text")).where("item is not null").distinct()

    def score(batches):
        for pdf in pandas_frames(batches):
            out = []
            for pid, item, passage, text in zip(pdf["pid"], pdf["item"], pdf["passage"], pdf["item_text"]):
                code: dict = {}
                p = np.array([code.setdefault(w, len(code)) for w in passage.encode().split()])
                q = np.array([code.setdefault(w, len(code)) for w in plain_words(text)])
                best, end = align(q, p)
                if best >= least * MATCH * len(q):
                    _, back = align(q[::-1], p[:end][::-1])
                    out.append((pid, item, best / (MATCH * len(q)), end - back, end))
            yield pd.DataFrame(out, columns=["pid", "item", "score", "from", "to"])

    scored = pairs.join(passages.select("pid", "passage"), "pid").join(texts, "item").select("pid", "item", "passage", "item_text").mapInPandas(score, "pid long, item long, score double, from long, to long")
    best = scored.join(passages.select("pid", "id", "row", "start"), "pid").select("id", "row", F.col("item").alias(item_col), "score", (F.col("start") + F.col("from")).alias("start"), (F.col("start") + F.col("to")).alias("stop"))
    top = best.groupBy("row", item_col).agg(F.first("id").alias("id"), F.max(F.struct("score", (-F.col("start")).alias("s"), "stop")).alias("t"))
    return top.select(F.col("id").alias(id_col), item_col, F.round("t.score", 6).alias("score"), (-F.col("t.s")).alias("start"), "t.stop")


def op7_decontaminate(spark, sf_dir: str) -> DataFrame:
    """doc_id, item_id, score, start, stop of every document that holds an item of benchmark."""
    return contaminated(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
