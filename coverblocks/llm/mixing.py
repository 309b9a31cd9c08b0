"""Language-model scoring by logistic mixing of hashed-context bit predictors.

A text is its folded words and one end. A word of the codebook is a path of bits in a Huffman tree; any
other word is an escape and then its bytes, again as Huffman bits. Every bit is predicted from several
contexts: after the last telling word (a very frequent one, which gives away the language), after the
previous word and after the two previous words; inside a spelled word after two, three and five bytes. How often each context slot met 0 and 1 is counted over all training rows and
added up across tasks. A logistic mixer, whose weights are gated by how much the contexts have seen and are
fitted on all bits of all training rows, combines the predictions, and an adaptive probability map refines what it gives.
"""

from __future__ import annotations

from collections import Counter
from dataclasses import dataclass
from itertools import repeat

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from xxhash import xxh3_64_intdigest, xxh64_intdigest

from ..session import materialize, table
from .text import raw

#: Words of the codebook, log2 of a context's least slots.
CODEBOOK, LEAST_SLOTS = 300_000, 14
#: The tables of counts grow with the root of the training tokens, without an upper limit: log2 of a table's slots is this and half the log2 of the tokens.
SLOTS_AT_ONE = 6.5
#: Words of the codebook are met at least 2 ** (this / 8) times; rarer ones are spelled, which teaches spelling.
LEAST_LEVEL = 12
CONTEXTS, GATES, CURVE, CELLS = 3, 24, 33, 960
#: So many of the most frequent words tell the language: the last of them before a word is a context.
TELLING = 60
PIECE_TOKENS = 30_000
END = b""
_SHARDS = 16


def tokens_of(text) -> list[bytes]:
    """Folded words of a text, then the end; null has the end only."""
    return [*raw(text).lower().split(), END]


def huffman(weights: list[int]):
    """(offsets, steps) of the code path of every symbol; a step is a node's scrambled number with the bit taken there as its lowest bit."""
    n = len(weights)
    if n == 1:
        return np.array([0, 0]), np.zeros(0, np.uint32)
    order = np.argsort(weights, kind="stable").tolist()
    made: list[int] = []  # weights of inner nodes, which come out in rising order
    up, side = np.zeros(2 * n - 1, np.int64), np.zeros(2 * n - 1, np.uint8)
    i = j = 0

    def least():
        nonlocal i, j
        if j >= len(made) or i < n and weights[order[i]] <= made[j]:
            i += 1
            return order[i - 1], weights[order[i - 1]]
        j += 1
        return n + j - 1, made[j - 1]

    for k in range(n, 2 * n - 1):
        (x, a), (y, b) = least(), least()
        up[x] = up[y] = k
        side[y] = 1
        made.append(a + b)
    root, at, depth = 2 * n - 2, np.arange(n), np.zeros(n, np.int64)
    while (live := at != root).any():
        depth += live
        at = np.where(live, up[at], root)
    offsets = np.r_[0, np.cumsum(depth)]
    nodes, bits = np.zeros(offsets[-1], np.uint32), np.zeros(offsets[-1], np.uint8)
    at, place, who = np.arange(n), offsets[1:] - 1, np.arange(n)
    while len(who):
        nodes[place], bits[place] = up[at] - n, side[at]
        at, place = up[at], place - 1
        live = at != root
        at, place, who = at[live], place[live], who[live]
    return offsets, (nodes * np.uint32(0x27D4EB2F)) & np.uint32(0xFFFFFFFE) | bits


class _Ids(dict):
    def __missing__(self, word):
        return 0


@dataclass
class Coder:
    """Turns texts into bit events. Symbol 0 is the escape; words follow in a fixed order."""

    words: dict
    word_code: tuple
    byte_code: tuple
    slots: int

    @classmethod
    def build(cls, head: list[tuple[bytes, int]], total: int, slots: int) -> "Coder":
        head = sorted(head, key=lambda x: (-x[1], x[0]))
        rest = max(1, total - sum(c for _, c in head))
        byte = np.ones(257, np.int64)  # 256: end of a spelled word
        for w, c in head:
            if w:
                np.add.at(byte, np.frombuffer(w, np.uint8), 1 + int(np.log2(c)))
                byte[256] += 1 + int(np.log2(c))
        return cls(_Ids({w: i + 1 for i, (w, _) in enumerate(head)}), huffman([rest, *(c for _, c in head)]), huffman(byte.tolist()), slots)

    @staticmethod
    def _expand(code, symbols: np.ndarray):
        """How many bits each symbol has, the step of every bit, and how many bits come before each symbol."""
        offsets, steps = code
        first = offsets[symbols]
        size = offsets[symbols + 1] - first
        before = np.r_[0, np.cumsum(size)]
        at = np.repeat(first - before[:-1], size)
        at += np.arange(len(at))
        return size, steps.take(at, mode="clip"), before

    def events(self, docs: list[list[bytes]]):
        """(words, their ids and documents, parts); a part is (level, slots, bits, edges): the bits of
        document i stand from edges[i] to edges[i + 1].

        slots: for each context the place in that context's table. Words are level 0, spelled bytes level 1.
        """
        size = np.array([len(d) for d in docs])
        flat = [w for d in docs for w in d]
        ids = np.fromiter(map(self.words.get, flat, repeat(0)), dtype=np.int64, count=len(flat))
        doc = np.repeat(np.arange(len(docs), dtype=np.int32), size)
        unknown = np.flatnonzero(ids == 0)
        mark = ids.astype(np.uint32)
        mark[unknown] = np.fromiter((xxh3_64_intdigest(flat[i]) & 0xFFFFFFFF for i in unknown.tolist()), dtype=np.uint32, count=len(unknown))
        first = np.r_[0, np.cumsum(size)[:-1]]
        p1 = np.r_[np.uint32(0), mark[:-1]]
        p1[first] = 1
        p2 = np.r_[np.uint32(0), p1[:-1]]
        p2[first] = 1
        c1 = p1 * np.uint32(0x9E3779B1) + np.uint32(77)
        c2 = (c1 ^ (p2 * np.uint32(0x85EBCA6B))) * np.uint32(0xC2B2AE35) + np.uint32(1)
        told = np.where((ids > 0) & (ids <= TELLING) & (ids != self.words[END]), np.arange(1, len(ids) + 1), 0)
        last = np.r_[0, np.maximum.accumulate(told)[:-1]]  # one past the last telling word before this one
        topic = np.where(last > np.repeat(first, size), ids[last - 1], 0).astype(np.uint32)
        ct = topic * np.uint32(0x165667B1) + np.uint32(13)
        long, step, before = self._expand(self.word_code, ids)
        node, bit = step | np.uint32(1), (step & np.uint32(1)).astype(np.uint8)
        parts = [(0, [self._slot(node, np.repeat(c, long)) for c in (ct, c1, c2)], bit, before[np.r_[first, len(ids)]])]
        if len(unknown):
            text = b"".join(flat[i] + b"\0" for i in unknown.tolist())
            sym = np.frombuffer(text, np.uint8).astype(np.int64)
            long = np.fromiter((len(flat[i]) + 1 for i in unknown.tolist()), np.int64, count=len(unknown))
            end = np.cumsum(long) - 1
            sym[end] = 256
            place = np.arange(len(sym)) - np.repeat(end - long + 1, long)
            back = [np.where(place >= k, np.r_[np.zeros(k, np.int64), sym[:-k]][: len(sym)], 300).astype(np.uint32) for k in range(1, 6)]
            o2 = (back[0] + np.uint32(1)) * np.uint32(521) + back[1] + np.uint32(1)
            o3 = o2 * np.uint32(521) + back[2] + np.uint32(1)
            o5 = (o3 * np.uint32(521) + back[3]) * np.uint32(521) + back[4] + np.uint32(1)
            told = np.repeat(ct[unknown], long)
            size, step, before = self._expand(self.byte_code, sym)
            contexts = (o2 * np.uint32(0x27D4EB2F) ^ told, o3 * np.uint32(0x9E3779B1) ^ told, o5 * np.uint32(0x85EBCA6B))
            edges = before[np.r_[0, end + 1][np.searchsorted(doc[unknown], np.arange(len(docs) + 1))]]
            node, bit = step | np.uint32(1), (step & np.uint32(1)).astype(np.uint8)
            parts.append((1, [self._slot(node, np.repeat(c, size)) for c in contexts], bit, edges))
        return flat, ids, doc, parts

    def _slot(self, node: np.ndarray, context: np.ndarray) -> np.ndarray:
        h = context ^ node
        h *= np.uint32(0x9E3779B1)
        h >>= np.uint32(32 - int(np.log2(self.slots)))
        return h

    @property
    def tables(self) -> int:
        return 2 * CONTEXTS


def _groups(texts: list, most: int = PIECE_TOKENS):
    """Texts in groups of about ``most`` tokens; a long text is a group of its own."""
    docs, size = [], 0
    for i, t in enumerate(texts):
        d = tokens_of(t)
        if docs and size + len(d) > most:
            yield i - len(docs), docs
            docs, size = [], 0
        docs.append(d)
        size += len(d)
    if docs:
        yield len(texts) - len(docs), docs


def fitted(pairs: np.ndarray) -> np.ndarray:
    """Counts in 16 bits; a pair that is too large is scaled down together, so that its ratio stays."""
    most = pairs.max(axis=1)
    scale = np.where(most > 65535, 65535 / np.maximum(most, 1), 1.0)[:, None]
    return np.maximum(np.rint(pairs * scale), pairs > 0).astype("<u2")


def _seen(n: np.ndarray) -> np.ndarray:
    return np.digitize(n, (1, 3, 8))


def _stretch(n0, n1):
    return np.log((n1 + 0.3) / (n0 + 0.3))


def packed_table(counts: np.ndarray) -> np.ndarray:
    """One 16-bit value a slot: the stretched probability in steps of 1/512, and in two bits how much was seen."""
    st = np.clip(np.rint(_stretch(counts[..., 0].astype(np.float32), counts[..., 1].astype(np.float32)) * 512), -8191, 8191).astype(np.int16)
    return (st << 2) | _seen(counts.sum(axis=-1, dtype=np.int64)).astype(np.int16)


def _unpack(values: list[np.ndarray], level: int):
    """(gate, inputs): the gate of a bit tells what its last two contexts have seen, 4 x 3 for either level; inputs are in steps of 1/512."""
    gate = (values[1] & 3) * 3 + np.minimum(values[2] & 3, 2) + np.int16(12 * level)
    return gate, [(v >> 2).astype(np.float32) for v in values]


@dataclass
class Mixer:
    weights: np.ndarray
    losses: np.ndarray  # log10 probability by gate, cell of the mixed log-odds, and bit

    def log_probability(self, gate, inputs, bit):
        """log10 probability of each bit; both values of a bit add up to one in every cell."""
        gate = gate.astype(np.intp)
        w = np.ascontiguousarray(self.weights.T)
        w[:CONTEXTS] *= np.float32(1 / 512)
        z = w[CONTEXTS].take(gate, mode="clip")
        for k, x in enumerate(inputs):
            x *= w[k].take(gate, mode="clip")
            z += x
        z += np.float32(12)
        z *= np.float32(CELLS / 24)
        np.maximum(z, 0, out=z)
        np.minimum(z, CELLS - 1, out=z)
        gate *= CELLS
        gate += z.astype(np.intp)
        gate <<= 1
        gate |= bit
        return self.losses.ravel().take(gate, mode="clip")


def _rest(pairs: np.ndarray, slots: np.ndarray, bit: np.ndarray, edges: np.ndarray, scratch: np.ndarray) -> np.ndarray:
    """Zeros and ones that a context's slots met in the other documents, one word a bit: what its own document brought to the counts is taken out.

    pairs: a table as ``_pairs`` has it. A document adds up its bits in ``scratch``, both counts of a slot in one word, reads
    them and clears what it wrote, so its few slots stay in the cache; words of 64 bits where a document may have too many bits for 16.
    """
    word, half = scratch.dtype.type, 4 * scratch.itemsize
    put = np.left_shift(word(1), bit.astype(word) * word(half))
    at, mine, ends = slots.astype(np.intp), np.empty(len(bit), word), edges.tolist()
    for a, b in zip(ends[:-1], ends[1:]):
        own = at[a:b]
        np.add.at(scratch, own, put[a:b])
        scratch.take(own, out=mine[a:b], mode="clip")
        scratch[own] = 0
    if half > 16:  # more than 65535 is taken out of no count
        mine = np.minimum(mine.view(np.uint32), 65535).astype(np.uint16).view(np.uint32)
    both = pairs.take(at, mode="clip")
    left, own = both.view(np.uint16), mine.view(np.uint16)
    np.maximum(left, own, out=left)
    left -= own
    return both


def _others(counts: np.ndarray, slots: np.ndarray, bit: np.ndarray, doc: np.ndarray) -> np.ndarray:
    """Packed predictions of a context from the other documents, in the form of ``packed_table``; bits of a document stand together."""
    edges = np.flatnonzero(np.r_[True, doc[1:] != doc[:-1], True])
    n = _rest(_pairs(counts), slots, bit, edges, np.zeros(len(counts), np.uint64)).view(np.uint16).reshape(-1, 2)
    st = np.rint(_LOGS.take(n[:, 1]) - _LOGS.take(n[:, 0])).astype(np.int16)
    return (st << 2) | _seen(n.sum(axis=1)).astype(np.int16)


def _pairs(counts: np.ndarray) -> np.ndarray:
    """Zeros and ones of each slot, 16 bits each, in one word."""
    return np.ascontiguousarray(counts).astype(np.uint16, copy=False).view(np.uint32)[..., 0]


#: In steps of 1/512, as in ``packed_table``; no difference comes near 8191.
_LOGS = np.log(np.arange(65536, dtype=np.float32) + np.float32(0.3)) * np.float32(512)
#: Levels of a stretched prediction in the mixer's table, close near 0 and wide far from it, and the level of every packed prediction.
LEVELS = 33
_CENTRES = np.sinh((np.arange(LEVELS) - LEVELS // 2) * (np.arcsinh(16.0) / (LEVELS // 2)))
_LEVEL_OF = np.searchsorted((_CENTRES[1:] + _CENTRES[:-1]) / 2, np.arange(-8192, 8192) / 512).astype(np.int64)


#: What the level of each context's prediction, and what its last two contexts have seen, add to a bit's place in the mixer's table.
_GATE = 2 * LEVELS**CONTEXTS
_LEVEL_AT = [(2 * LEVELS ** (CONTEXTS - 1 - k) * _LEVEL_OF).astype(np.int32) for k in range(CONTEXTS)]
_SEEN_AT = [None, _GATE * 3 * _seen(np.arange(9)), _GATE * np.minimum(_seen(np.arange(9)), 2)]


def _add_cells(total: np.ndarray, coder: Coder, counts: np.ndarray, texts: list) -> None:
    """Add the bits of the texts to ``total``: by gate, levels of the three inputs and bit value."""
    pairs, narrow = _pairs(counts), np.zeros(coder.slots, np.uint32)
    for _, group in _groups(texts):
        for level, slots, bit, edges in coder.events(group)[3]:
            scratch = narrow if np.diff(edges).max() < 65536 else np.zeros(coder.slots, np.uint64)
            cell = bit.astype(np.intp)
            cell += 12 * level * _GATE
            for k, s in enumerate(slots):
                n = _rest(pairs[level * CONTEXTS + k], s, bit, edges, scratch)
                logs = _LOGS.take(n.view(np.uint16)).reshape(-1, 2)
                st = np.rint(logs[:, 1] - logs[:, 0])
                st += np.float32(8192)
                cell += _LEVEL_AT[k].take(st.astype(np.intp))
                if k:
                    n = (n & np.uint32(65535)) + (n >> np.uint32(16))
                    cell += _SEEN_AT[k].take(np.minimum(n, 8, out=n))
            np.add.at(total, cell, np.int64(1))


def mixer_counts(docs: DataFrame, text: str, coder: Coder, counts: np.ndarray) -> np.ndarray:
    """How often each bit value met each gate and levels of the three inputs, over all bits of all rows: (cell, 2)."""
    shared = docs.sparkSession.sparkContext.broadcast((coder, counts))

    def run(batches):
        coder, counts = shared.value
        total = np.zeros(2 * GATES * LEVELS**CONTEXTS, np.int64)
        for batch in batches:
            _add_cells(total, coder, counts, batch.column(0).to_pylist())
        pack = zstandard.ZstdCompressor(level=1)
        yield pa.RecordBatch.from_arrays([pa.array(range(GATES), pa.int32()), pa.array([pack.compress(x.tobytes()) for x in total.reshape(GATES, -1)], pa.binary())], names=["gate", "body"])

    def add(rows: pa.Table) -> pa.Table:
        u, total = zstandard.ZstdDecompressor(), 0
        for body in rows.column("body").to_pylist():
            total = total + np.frombuffer(u.decompress(body), np.int64)
        body = zstandard.ZstdCompressor(level=1).compress(total.tobytes())
        return pa.table({"gate": rows.column("gate").slice(0, 1).combine_chunks(), "body": pa.array([body], pa.binary())})

    u, out = zstandard.ZstdDecompressor(), np.zeros((GATES, 2 * LEVELS**CONTEXTS), np.int64)
    for r in docs.select(text).mapInArrow(run, "gate int, body binary").groupBy("gate").applyInArrow(add, "gate int, body binary").collect():  # 24 rows, 14 MB unpacked
        out[r["gate"]] = np.frombuffer(u.decompress(bytes(r["body"])), np.int64)
    shared.destroy()
    return out.reshape(GATES, -1, 2)


def fit_mixer(coder: Coder, counts: np.ndarray, texts: list) -> Mixer:
    """The mixer of texts that are at hand."""
    total = np.zeros(2 * GATES * LEVELS**CONTEXTS, np.int64)
    _add_cells(total, coder, counts, texts)
    return fit_cells(total.reshape(GATES, -1, 2))


def fit_cells(cells: np.ndarray) -> Mixer:
    """The weights of each gate that are likeliest for all bits of ``mixer_counts``, drawn a little to their start; Newton steps.

    Afterwards an adaptive map learns, for each gate, what the mixed log-odds came to mean.
    """
    w = np.full((GATES, CONTEXTS + 1), 0.4)
    w[:, CONTEXTS] = 0
    start, n1, n = w.copy(), np.zeros((GATES, CURVE)), np.zeros((GATES, CURVE))
    for g in range(GATES):
        at = np.flatnonzero(cells[g].sum(axis=1))
        if not len(at):
            continue
        levels = [at // LEVELS ** (CONTEXTS - 1 - k) % LEVELS for k in range(CONTEXTS)]
        x = np.stack([*(_CENTRES[v] for v in levels), np.ones(len(at))], axis=1)
        ones, all_ = cells[g][at, 1].astype(float), cells[g][at].sum(axis=1).astype(float)

        def loss(v):
            z = x @ v
            return float((all_ * np.logaddexp(0, z) - ones * z).sum() + 0.5 * ((v - start[g]) ** 2).sum())

        for _ in range(50):
            p = 1 / (1 + np.exp(-np.clip(x @ w[g], -30, 30)))
            grad = x.T @ (all_ * p - ones) + (w[g] - start[g])
            step = np.linalg.solve((x * (all_ * p * (1 - p))[:, None]).T @ x + np.eye(CONTEXTS + 1), grad)
            size, now = 1.0, loss(w[g])
            while size > 1e-6 and loss(w[g] - size * step) > now:
                size /= 2
            w[g] -= size * step if size > 1e-6 else 0
            if np.abs(size * step).max() < 1e-6 or size <= 1e-6:
                break
        z = np.clip(x @ w[g], -11.9, 11.9)
        cell = np.rint((z + 12) * ((CURVE - 1) / 24)).astype(np.int64)
        n1[g] = np.bincount(cell, weights=ones, minlength=CURVE)
        n[g] = np.bincount(cell, weights=all_, minlength=CURVE)
    points = np.linspace(-12, 12, CURVE)
    p = np.clip((n1 + 20 / (1 + np.exp(-points))) / (n + 20), 1e-6, 1 - 1e-6)
    curve = np.log(p / (1 - p))
    z = (np.arange(CELLS) + 0.5) * (24 / CELLS) - 12
    refined = np.array([(np.interp(z, points, c) + z) / 2 for c in curve])
    losses = np.stack([-np.logaddexp(0, refined), -np.logaddexp(0, -refined)], axis=2) / np.log(10)
    return Mixer(w.astype(np.float32), losses.astype(np.float32))


def token_counts(docs: DataFrame, text: str) -> DataFrame:
    """(word, c) over all rows; every task adds up its own words first."""

    def run(batches):
        got, names = Counter(), ["word", "c"]
        for batch in batches:
            for t in batch.column(0).to_pylist():
                got.update(tokens_of(t))
                if len(got) > 600_000:
                    yield pa.RecordBatch.from_arrays([pa.array(list(got), pa.binary()), pa.array(list(got.values()), pa.int64())], names=names)
                    got = Counter()
        if got:
            yield pa.RecordBatch.from_arrays([pa.array(list(got), pa.binary()), pa.array(list(got.values()), pa.int64())], names=names)

    return docs.select(text).mapInArrow(run, "word binary, c long").groupBy("word").agg(F.sum("c").alias("c"))


def context_counts(docs: DataFrame, text: str, coder: Coder) -> np.ndarray:
    """(table, slot, 2) counts of zeros and ones over all rows; the size is fixed, tasks send theirs in shards."""
    shared = docs.sparkSession.sparkContext.broadcast(coder)
    shards = coder.tables * _SHARDS

    def run(batches):
        c = shared.value
        total = np.zeros((c.tables, 2 * c.slots), np.uint32)
        one = np.uint32(1)
        for batch in batches:
            for _, group in _groups(batch.column(0).to_pylist()):
                for level, slots, bit, _ in c.events(group)[3]:
                    for k, s in enumerate(slots):
                        np.add.at(total[level * CONTEXTS + k], (s << one) | bit, one)
        pack = zstandard.ZstdCompressor(level=1)
        out = [pack.compress(x.astype("<u4").tobytes()) for x in total.reshape(shards, -1)]
        yield pa.RecordBatch.from_arrays([pa.array(range(shards), pa.int32()), pa.array(out, pa.binary())], names=["shard", "body"])

    def add(rows: pa.Table) -> pa.Table:
        u, total = zstandard.ZstdDecompressor(), None
        for body in rows.column("body").to_pylist():
            one = np.frombuffer(u.decompress(body), "<u4").astype(np.uint64)
            total = one if total is None else total + one
        body = zstandard.ZstdCompressor(level=1).compress(fitted(total.reshape(-1, 2)).tobytes())
        return pa.table({"shard": rows.column("shard").slice(0, 1).combine_chunks(), "body": pa.array([body], pa.binary())})

    sums = docs.select(text).mapInArrow(run, "shard int, body binary").groupBy("shard").applyInArrow(add, "shard int, body binary").collect()  # 4 bytes a slot
    u, flat = zstandard.ZstdDecompressor(), np.zeros((shards, 2 * coder.slots // _SHARDS), np.uint16)
    for r in sums:
        flat[r["shard"]] = np.frombuffer(u.decompress(bytes(r["body"])), "<u2")
    return flat.reshape(coder.tables, coder.slots, 2)


def score_texts(docs: DataFrame, learn, id_col: str = "doc_id", text_col: str = "text", codebook: int = CODEBOOK) -> DataFrame:
    """One row for each row of ``docs``: id, n_tokens, n_known, train_tokens, base_score, score, bits_per_byte.

    learn: condition on the rows that are learned from. score is the mixer's log10 probability of the
    folded words and the end; base_score that of counts with a half added; bits_per_byte spreads score over
    the bytes of the text, one at least. Null texts count as empty (the end only);
    null and repeated ids are kept as they are; with no training rows every word is unknown.
    """
    spark = docs.sparkSession
    kind = docs.schema[id_col].dataType.simpleString()
    train = docs.where(learn)
    counts = materialize(token_counts(train, text_col), "tokens")
    n, v = (int(x or 0) for x in counts.agg(F.sum("c"), F.count(F.lit(1))).first())
    level = F.least(F.floor(F.log2(F.col("c").cast("double")) * 8), F.lit(500))
    total, least = 0, 501
    for l, k in sorted(((int(r[0]), int(r[1])) for r in counts.groupBy(level.alias("l")).count().collect()), reverse=True):  # 501 rows at most
        if total + k > codebook:
            break
        total, least = total + k, l
    least = max(least, LEAST_LEVEL)
    frame = counts.where(level >= least).toPandas()  # at most ``codebook`` rows
    head = [(bytes(w), int(c)) for w, c in zip(frame["word"], frame["c"])]
    del frame
    bits = max(LEAST_SLOTS, round(SLOTS_AT_ONE + 0.5 * float(np.log2(max(2, n)))))
    coder = Coder.build(head, n, 1 << bits)
    table_ = context_counts(train, text_col, coder)
    mixer = fit_cells(mixer_counts(train, text_col, coder, table_))
    packed = packed_table(table_)
    del table_
    base = np.zeros(len(head) + 1)
    for w, c in head:
        base[coder.words[w]] = np.log10((c + 0.5) / (n + 0.5 * (v + 1)))
    del head
    shared = spark.sparkContext.broadcast((coder, mixer, packed, base))

    def run(batches):
        coder, mixer, packed, base = shared.value
        for batch in batches:
            texts = batch.column(1).to_pylist()
            rows, words, tfs = [], [], []
            cols: dict = {k: [] for k in ("key", "n_tokens", "n_known", "base", "score", "n_bytes")}
            for first, group in _groups(texts):
                flat, ids, doc, parts = coder.events(group)
                score = np.zeros(len(group))
                for level, slots, bit, edges in parts:
                    each = np.empty(len(bit) + 1)
                    each[0] = 0
                    for i in range(0, len(bit), 1 << 18):
                        cut = slice(i, i + (1 << 18))
                        gate, inputs = _unpack([packed[level * CONTEXTS + k].take(s[cut], mode="clip") for k, s in enumerate(slots)], level)
                        each[i + 1 : i + 1 + (1 << 18)] = mixer.log_probability(gate, inputs, bit[cut])
                    score += np.diff(np.cumsum(each, out=each)[edges])
                known = np.bincount(doc, weights=ids > 0, minlength=len(group)).astype(np.int64).tolist()
                sums = np.bincount(doc, weights=base[ids], minlength=len(group)).tolist()
                rest: list[dict] = [{} for _ in group]
                for i in np.flatnonzero(ids == 0).tolist():
                    r, w = rest[doc[i]], flat[i]
                    r[w] = r.get(w, 0) + 1
                for j, d in enumerate(group):
                    body = raw(texts[first + j])
                    key = xxh64_intdigest(body) - (1 << 63)
                    for name, x in zip(cols, (key, len(d), known[j], sums[j], float(score[j]), max(1, len(body)))):
                        cols[name].append(x)
                    rows.extend([first + j] * (len(rest[j]) + 1))
                    words.extend([b"\0" + str(key).encode(), *rest[j]])  # NUL and the key: the row itself, joined to nothing
                    tfs.extend([0, *rest[j].values()])
            at = np.array(rows, np.int64)
            lead = np.r_[True, at[1:] != at[:-1]] if len(at) else np.zeros(0, bool)
            pick = pa.array(at)
            only = lambda a: pa.array(np.where(lead, a[at], 0))
            yield pa.RecordBatch.from_arrays(
                [batch.column(0).take(pick), pa.array(np.array(cols["key"], np.int64)[at] if len(at) else [], pa.int64()), pa.array(words, pa.binary()), pa.array(tfs, pa.int64()), pa.array(lead), *(only(np.array(cols[k])) for k in ("n_tokens", "n_known", "base", "score", "n_bytes"))],
                names=["id", "key", "word", "tf", "lead", "n_tokens", "n_known", "base", "score", "n_bytes"],
            )

    rows = docs.select(F.col(id_col).alias("id"), F.col(text_col).cast("string").alias("text")).mapInArrow(run, f"id {kind}, key long, word binary, tf long, lead boolean, n_tokens long, n_known long, base double, score double, n_bytes long")
    tail = counts.where(level < least)
    floor = n + 0.5 * (v + 1)
    met = rows.join(tail, "word", "left").withColumn("c", F.coalesce("c", F.lit(0)))
    lost = F.when(F.col("tf") > 0, F.col("tf") * F.log10((F.col("c") + 0.5) / F.lit(floor))).otherwise(F.lit(0.0))
    both = met.groupBy("id", "key").agg(
        F.sum(F.col("lead").cast("long")).alias("times"),  # rows that repeat an id and a text
        F.sum("n_tokens").alias("n_tokens"),
        F.sum(F.col("n_known") + F.when(F.col("c") > 0, F.col("tf")).otherwise(0)).alias("n_known"),
        F.sum(F.col("base") + lost).alias("base"),
        F.sum("score").alias("score"),
        F.sum("n_bytes").alias("n_bytes"),
    )
    k = F.col("times")
    return both.select(
        F.col("id").alias(id_col),
        (F.col("n_tokens") / k).cast("long").alias("n_tokens"),
        (F.col("n_known") / k).cast("long").alias("n_known"),
        F.lit(n).cast("long").alias("train_tokens"),
        (F.col("base") / k).alias("base_score"),
        (F.col("score") / k).alias("score"),
        (-F.col("score") / k / F.lit(float(np.log10(2))) / (F.col("n_bytes") / k)).alias("bits_per_byte"),
        F.explode(F.sequence(F.lit(1), k)).alias("copy"),
    ).drop("copy")


def op5_lm_scoring(spark, sf_dir: str) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score, bits_per_byte for every row of documents."""
    held = F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5 == 1
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    out = score_texts(docs, F.coalesce(~held, F.lit(True)))
    return out.select("doc_id", F.coalesce(held, F.lit(False)).alias("held_out"), "n_tokens", "n_known", "train_tokens", "base_score", "score", "bits_per_byte")
