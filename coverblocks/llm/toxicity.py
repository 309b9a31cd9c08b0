"""Toxicity: a convolutional text classifier in numpy over hashed word embeddings.

A word is the sum of three hashed embeddings (the word, its first four and first six bytes), so that
unseen forms of a known root have a place. Filters of several widths run over the whole text, each
keeps its maximum, and a logistic unit reads the maxima. The model is fitted on the driver from a
bounded sample of labelled rows; scoring is one narrow pass over all rows.
"""

from __future__ import annotations

from array import array

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from xxhash import xxh3_64_intdigest

from ..session import table
from .decontaminate import plain_words
from .text import give_back

#: Labelled rows of each class that the fit uses at most, those with the smallest hash of their id.
SAMPLE_PER_CLASS = 2_500
#: Share of the sample held back to set thresholds; width of an embedding; filters of each width.
CALIBRATION, DIM, FILTERS, WIDTHS = 0.25, 12, 12, (1, 2, 3)
SLOTS = 1 << 16
EPOCHS, LEAST_STEPS, BATCH, RATE, EMBED_STD = 24, 600, 64, 0.01, 0.05
EMBED_RATE = 6.0
#: Rows of the fit that must use a slot before it has an embedding.
LEAST_ROWS = 2
PREDICT_AT = 0.7
#: Pads after each text: a window that starts at a word, or at the first pad of an empty text, meets no other text.
_PAD = 4


class _Codes(dict):
    """Word -> row of a growing table of slots; row 0 is padding."""

    def __init__(self, most: int = 100_000):
        super().__init__()
        self.slots, self.most = array("i", (0, 0, 0)), most  # three a word

    def __missing__(self, word: bytes) -> int:
        self[word] = n = len(self.slots) // 3
        mod = SLOTS - 1
        self.slots.extend((1 + xxh3_64_intdigest(word, 1) % mod, 1 + xxh3_64_intdigest(word[:4], 2) % mod, 1 + xxh3_64_intdigest(word[:6], 3) % mod))
        return n

    def table(self) -> np.ndarray:
        return np.array(self.slots, np.int64).reshape(-1, 3)

    def full(self) -> bool:
        return len(self) > self.most


class TextCNN:
    def __init__(self, seed: int = 7):
        r = np.random.default_rng(seed)
        self.p = {"e": r.normal(0, EMBED_STD, (3, SLOTS, DIM)).astype(np.float32)}
        self.p["e"][:, 0] = 0
        for w in WIDTHS:
            self.p[f"w{w}"] = r.normal(0, (w * DIM) ** -0.5, (w * DIM, FILTERS)).astype(np.float32)
            self.p[f"b{w}"] = np.zeros(FILTERS, np.float32)
        self.p["u"] = r.normal(0, 0.3, FILTERS * len(WIDTHS)).astype(np.float32)
        self.p["c"] = np.zeros(1, np.float32)
        self.thresholds: dict = {}

    def embed(self, slots: np.ndarray) -> np.ndarray:
        return sum(self.p["e"][k][slots[:, k]] for k in range(3))

    def pooled(self, x: np.ndarray, starts: np.ndarray, places: bool = False):
        """Maximum of every filter over the windows of each text; x holds the words of the texts, pads after each.

        An empty text has one window, of pads only.
        """
        out, at = [], []
        size = len(x) - (max(WIDTHS) - 1)
        ends = starts + np.maximum(1, np.r_[starts[1:], len(x)] - starts - _PAD)
        both = np.stack([starts, ends], axis=1).ravel()
        for w in WIDTHS:
            wide = np.concatenate([x[j : size + j] for j in range(w)], axis=1)
            a = wide @ self.p[f"w{w}"] + self.p[f"b{w}"]
            out.append(np.maximum.reduceat(a, both, axis=0)[::2])
            if places:
                at.append(np.array([a[s:e].argmax(axis=0) + s for s, e in zip(starts, ends)]))
        z = np.concatenate(out, axis=1)
        return (z, at) if places else z

    def logit(self, z: np.ndarray) -> np.ndarray:
        return np.tanh(z) @ self.p["u"] + self.p["c"]

    def fit(self, texts: list, labels: np.ndarray, langs: list, seed: int = 7) -> "TextCNN":
        """Adam on the logistic loss; thresholds by language come from rows that the fit does not see."""
        codes = _Codes(10**9)
        words = [np.fromiter(map(codes.__getitem__, plain_words(t)), np.int64) for t in texts]
        slots = codes.table()
        del codes  # the words themselves are not needed any more
        give_back()
        r = np.random.default_rng(seed)
        order = r.permutation(len(texts))
        held, use = order[: int(CALIBRATION * len(texts))], order[int(CALIBRATION * len(texts)) :]
        m, v, t = {}, {}, 0
        # a slot that fewer than LEAST_ROWS rows use says nothing about other rows: it stays at zero
        used = np.zeros((3, SLOTS), np.int64)
        for j in use:
            for k in range(3):
                used[k, np.unique(slots[words[j], k])] += 1
        # both classes pull alike, however rare one is: a score is read as if they were as many
        mean = float(np.clip(labels[use].mean(), 1e-3, 1 - 1e-3)) if len(use) else 0.5
        weight = np.where(labels == 1, 0.5 / mean, 0.5 / (1 - mean)).astype(np.float32)
        best: tuple = (float("inf"), None)  # the state that does best on held rows is kept
        known = used >= LEAST_ROWS
        known[:, 0] = False
        self.p["e"] *= known[:, :, None]
        pad = np.zeros(_PAD, np.int64)

        def step(k: str, g: np.ndarray, rows=None):
            if k not in m:
                m[k], v[k] = np.zeros_like(self.p[k]), np.zeros_like(self.p[k])
            i = rows if rows is not None else slice(None)
            m[k][i] = 0.9 * m[k][i] + 0.1 * g
            v[k][i] = 0.99 * v[k][i] + 0.01 * g * g
            self.p[k][i] -= RATE * m[k][i] / (1 - 0.9**t) / (np.sqrt(v[k][i] / (1 - 0.99**t)) + 1e-6)

        for _ in range(max(EPOCHS, -(-LEAST_STEPS * BATCH // max(1, len(use))))):
            for i in range(0, len(use), BATCH):
                rows = use[i : i + BATCH]
                parts = [np.r_[words[j], pad] for j in rows]
                flat = np.concatenate(parts)
                starts = np.r_[0, np.cumsum([len(p) for p in parts])[:-1]]
                x = self.embed(slots[flat])
                z, at = self.pooled(x, starts, places=True)
                h = np.tanh(z)
                p = 1 / (1 + np.exp(-(h @ self.p["u"] + self.p["c"])))
                d = ((p - labels[rows]) * weight[rows] / len(rows)).astype(np.float32)
                t += 1
                dz = np.outer(d, self.p["u"]) * (1 - h * h)
                gx: dict = {}
                for k, w in enumerate(WIDTHS):
                    g = dz[:, k * FILTERS : (k + 1) * FILTERS]
                    wide = np.stack([x[np.minimum(at[k] + j, len(x) - 1)] for j in range(w)], axis=2)  # row, filter, shift, dim
                    gw = np.einsum("rf,rfjd->jdf", g, wide).reshape(w * DIM, FILTERS)
                    back = g[:, :, None, None] * self.p[f"w{w}"].reshape(w, DIM, FILTERS).transpose(2, 0, 1)[None]
                    gx[k] = (np.stack([flat[np.minimum(at[k] + j, len(flat) - 1)] for j in range(w)], axis=2).ravel(), back.reshape(-1, DIM))
                    step(f"w{w}", gw + 1e-4 * self.p[f"w{w}"])
                    step(f"b{w}", g.sum(axis=0))
                step("u", h.T @ d + 1e-4 * self.p["u"])
                step("c", np.array([d.sum()]))
                word, grad = np.concatenate([a for a, _ in gx.values()]), np.concatenate([b for _, b in gx.values()])
                for k in range(3):
                    s = slots[word, k]
                    some, inv = np.unique(s, return_inverse=True)
                    g = np.zeros((len(some), DIM), np.float32)
                    np.add.at(g, inv, grad)
                    some, g = some[known[k, some]], g[known[k, some]]
                    if len(some):
                        # plain steps: a slot moves by how often and how evenly rows pull at it, so single rows are not learned by heart
                        self.p["e"][k, some] -= EMBED_RATE * g
            use = r.permutation(use)
            if min((labels[held] == 1).sum(), (labels[held] == 0).sum()) >= 25:
                q = np.clip(self._coded_scores([words[i] for i in held], slots), 1e-6, 1 - 1e-6)
                loss = -(weight[held] * (labels[held] * np.log(q) + (1 - labels[held]) * np.log(1 - q))).mean()
                if loss < best[0]:
                    best = (loss, {k: x.copy() for k, x in self.p.items()})
        if best[1]:
            self.p = best[1]
        score = self._coded_scores([words[i] for i in held], slots)
        for lang in sorted({langs[i] for i in held if langs[i] is not None}):
            own = np.array([langs[i] == lang for i in held])
            self.thresholds[lang] = self._threshold(score[own], labels[held][own])
        return self

    @staticmethod
    def _threshold(score: np.ndarray, label: np.ndarray) -> float:
        """The middle of the widest gap among cuts with the fewest errors; a wrong alarm counts twice."""
        if not len(score) or label.min() == label.max():
            return PREDICT_AT
        cuts = np.unique(score)
        mids = np.r_[(cuts[:-1] + cuts[1:]) / 2, PREDICT_AT]
        errors = np.array([2 * ((score >= c) & (label == 0)).sum() + ((score < c) & (label == 1)).sum() for c in mids])
        width = np.r_[np.diff(cuts), 0]
        best = np.flatnonzero(errors == errors.min())
        return float(np.clip(mids[best[width[best].argmax()]], 0.3, 0.95))

    def scores(self, texts: list, codes: _Codes | None = None) -> np.ndarray:
        """Probability of label 1 for each text; null and empty texts get the score of an empty one."""
        codes = codes if codes is not None else _Codes()
        out, i = np.zeros(len(texts)), 0
        while i < len(texts):
            parts, size, j = [], 0, i
            while j < len(texts) and (size < 150_000 or j == i):
                w = plain_words(texts[j])
                parts.append(np.fromiter(map(codes.__getitem__, w), np.int64, count=len(w)))
                size += len(w)
                j += 1
            out[i:j] = self._batch(parts, codes.table())
            if codes.full():
                codes.clear()
                codes.slots = array("i", (0, 0, 0))
            i = j
        return out


    def _batch(self, parts: list[np.ndarray], slots: np.ndarray) -> np.ndarray:
        flat = np.concatenate([np.r_[p, np.zeros(_PAD, np.int64)] for p in parts])
        starts = np.r_[0, np.cumsum([len(p) + _PAD for p in parts])[:-1]]
        some, inv = np.unique(flat, return_inverse=True)
        x = self.embed(slots[some])[inv]
        return 1 / (1 + np.exp(-np.clip(self.logit(self.pooled(x, starts)), -30, 30)))

    def _coded_scores(self, words: list[np.ndarray], slots: np.ndarray) -> np.ndarray:
        """As ``scores``, of texts whose words have their codes already."""
        out, i = np.zeros(len(words)), 0
        while i < len(words):
            j, size = i, 0
            while j < len(words) and (size < 150_000 or j == i):
                size, j = size + len(words[j]), j + 1
            out[i:j] = self._batch(words[i:j], slots)
            i = j
        return out


def bucket_of(id_col: str, mod: int):
    return F.crc32(F.col(id_col).cast("string").cast("binary")) % mod


def fit_toxicity(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic", lang_col: str = "lang", per_class: int = SAMPLE_PER_CLASS) -> TextCNN:
    """Fit on labelled rows whose crc32(id) mod 3 is not 1, at most ``per_class`` of each class.

    Repeated labels of an id count once (the largest); null labels and ids are left out. Without rows of
    both classes the model stays as drawn and scores near the prior.
    """
    known = labels.where(F.col(label_col).isNotNull() & F.col(id_col).isNotNull() & (bucket_of(id_col, 3) != 1)).groupBy(id_col).agg(F.max(label_col).cast("int").alias("y"))
    share = known.agg(F.avg("y")).first()[0]
    picked = None
    for y in (0, 1):
        one = known.where(F.col("y") == y).orderBy(F.xxhash64(id_col), id_col).limit(per_class)
        picked = one if picked is None else picked.unionByName(one)
    lang = F.col(lang_col) if lang_col in docs.columns else F.lit(None).cast("string")
    rows = docs.select(id_col, F.col(text_col).alias("text"), lang.alias("lang")).join(F.broadcast(picked), id_col).toPandas()  # 2 x per_class rows at most
    rows = rows.sort_values(id_col).drop_duplicates(id_col)
    model = TextCNN()
    if len(rows) < 2 or rows["y"].nunique() < 2:
        model.p["c"] = np.array([np.log(max(share or 0.01, 1e-3))], np.float32)
        return model
    model.fit(list(rows["text"]), rows["y"].to_numpy(np.float32), list(rows["lang"]))
    del rows
    give_back()
    return model


def score_toxicity(docs: DataFrame, model: TextCNN, text_col: str = "text", lang_col: str = "lang") -> DataFrame:
    """All columns of ``docs`` with toxicity (0 to 1) and toxic_flag (by the threshold of the row's language).

    Columns of docs with these two names are replaced. Null texts score as empty ones; rows without a
    language, or of one without a threshold, are held to the general threshold.
    """
    shared = docs.sparkSession.sparkContext.broadcast(model)
    base = docs.drop("toxicity", "toxic_flag")
    schema = T.StructType([*base.schema.fields, T.StructField("toxicity", T.DoubleType())])
    place = base.columns.index(text_col)

    def run(batches):
        codes = _Codes()
        for batch in batches:
            s = shared.value.scores(batch.column(place).to_pylist(), codes)
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(s)], names=[*batch.schema.names, "toxicity"])

    out = base.mapInArrow(run, schema)
    at = F.lit(PREDICT_AT)
    if lang_col in base.columns:
        for lang, c in model.thresholds.items():
            at = F.when(F.col(lang_col) == lang, F.lit(c)).otherwise(at)
    return out.withColumn("toxic_flag", F.col("toxicity") >= at)


def op10_toxicity(spark, sf_dir: str) -> DataFrame:
    """doc_id, held_out, score, predicted for every row of documents."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "lang")
    out = score_toxicity(docs, fit_toxicity(docs, table(spark, sf_dir, "labels")))
    return out.select("doc_id", (bucket_of("doc_id", 3) == 1).alias("held_out"), F.col("toxicity").alias("score"), (F.col("toxicity") >= PREDICT_AT).cast("int").alias("predicted"))
