"""Substring deduplication by level-wise doubling of repeated word windows.

Level 0 looks at windows of half the length, of which each full window is represented by its least
hashed one, so one value in about four is looked at. Only windows whose half is repeated in another
document are built at the full length, only those that are repeated there at twice that length, and
so on until no candidates survive or the wanted length is reached.

Documents are dealt into buckets. A bucket sends each of its distinct window hashes once, so a passage
that a third of all documents share costs one entry for each bucket. It gets back two bits for each
entry: whether another bucket has it, and whether another bucket has it in a document with a smaller
identifier. Text travels once, compressed. The levels of half and full windows and the result read it
from there; longer windows get their hashes from those of their halves, without the text.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from xxhash import xxh3_64_intdigest

from ..session import materialize, table
from .text import mix64, raw

#: Stands for a null identifier: it is larger than any other, so null rows remove words of none.
NO_ID = 2**63 - 1
_A, _B = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F)
_HALF_BYTES, _FULL_BYTES = 5, 14
#: Bytes of text in a bucket and the least number of buckets. Buckets follow the input and not the shuffle's partitions, as every bucket writes to every part.
BUCKET_BYTES, LEAST_BUCKETS = 12 << 20, 8


class _Hashes(dict):
    def __missing__(self, word):
        v = xxh3_64_intdigest(word)
        if len(self) < 400_000:
            self[word] = v
        return v


def _rolled(w: np.ndarray, length: int, mult: np.uint64) -> np.ndarray:
    """Hash of every run of ``length`` values, by joining runs of powers of two."""
    n = len(w) - length + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    have, size, power = w, 1, mult.reshape(1)  # arrays, as these wrap around silently
    out, done, scale = None, 0, np.ones(1, np.uint64)
    rest = length
    while rest:
        if rest & 1:
            part = have[done : done + n]
            out = part.copy() if out is None else out + part * scale
            scale = scale * power
            done += size
        rest >>= 1
        if rest:
            have = have[:-size] + have[size:] * power if len(have) > size else have[:0]
            power = power * power
            size *= 2
    return mix64(out)


class Bucket:
    """The documents of one bucket in a fixed order, and the hashes of their words."""

    def __init__(self, rows: pa.Table, window: int, parts: int):
        self.rows, self.window, self.parts = _ordered(rows), window, parts
        self.b = rows.column("b")[0].as_py() if len(rows) else 0
        unpack, hashed = zstandard.ZstdDecompressor(), []
        for _, body in self.rows:
            words = unpack.decompress(body).split()
            hashed.append(np.fromiter(map(xxh3_64_intdigest, words), dtype=np.uint64, count=len(words)))
        self.sizes = np.array([len(x) for x in hashed], np.int64)
        self.ids = np.array([i for i, _ in self.rows], np.int64)
        self.w = np.concatenate(hashed) if hashed else np.zeros(0, np.uint64)
        self.doc = np.repeat(np.arange(len(hashed), dtype=np.int32), self.sizes)
        self.left = np.repeat(np.cumsum(self.sizes), self.sizes) - np.arange(len(self.w))  # words from here to the document's end

    def halves(self):
        """Level 0: the starts of all windows, and for each its representative half."""
        half = -(-self.window // 2)
        g, n = _rolled(self.w, half, _A), len(self.w) - self.window + 1
        if n <= 0:
            return np.zeros(0, np.int64), np.zeros(0, np.uint64)
        least = g[:n].copy()
        for k in range(1, self.window - half + 1):
            np.minimum(least, g[k : k + n], out=least)
        at = np.flatnonzero(self.left[:n] >= self.window)
        return at, least[at]

    def half_entries(self):
        """(starts, entries) of level 0; neighbouring windows mostly have the same half, so runs of them are sorted."""
        at, least = self.halves()
        doc = self.doc[at]
        new = np.ones(len(at), bool)
        new[1:] = (least[1:] != least[:-1]) | (doc[1:] != doc[:-1])
        run = np.flatnonzero(new)
        s = _entries(least[run], None, self.ids[doc[run]])
        s["own"] = s["own"][np.cumsum(new) - 1]
        return at, s

    def fulls(self, at: np.ndarray):
        """Hash pairs of the windows that start at the given places."""
        if not len(at):
            return np.zeros(0, np.uint64), np.zeros(0, np.uint64)
        return _rolled(self.w, self.window, _A)[at], _rolled(self.w, self.window, _B)[at] & _LOW


def _ordered(rows: pa.Table) -> list[tuple]:
    """(id, body) of a bucket's documents in their order."""
    return sorted(zip(rows.column("id").to_pylist(), rows.column("body").to_pylist()))


def _entries(h: np.ndarray, g: np.ndarray | None, ids: np.ndarray) -> dict:
    """What a level sends: each distinct hash once with its smallest identifier, in the order in which they come up.

    ids rise. several: other identifiers of the bucket have it too; own: the entry of each window.
    """
    n = len(h)
    order = np.argsort(h, kind="stable")  # inside a group by place, so by identifier
    new = np.ones(n, bool)
    new[1:] = h[order][1:] != h[order][:-1]
    if g is not None:
        other = np.ones(n, bool)
        other[1:] = g[order][1:] != g[order][:-1]
        if (other & ~new).any():
            order = np.lexsort((g, h))
            new[1:] = (h[order][1:] != h[order][:-1]) | (g[order][1:] != g[order][:-1])
    first = np.flatnonzero(new)
    low, high = order[first], order[np.r_[first[1:], n][: len(first)] - 1]
    rank = np.argsort(low)
    back = np.empty(len(rank), np.int64)
    back[rank] = np.arange(len(rank))
    own = np.empty(n, np.int64)
    own[order] = back[np.cumsum(new) - 1]
    low, high = low[rank], high[rank]
    return {"h": h[low], "g": None if g is None else g[low], "id": ids[low], "several": ids[low] != ids[high], "own": own}


def _part(h: np.ndarray, parts: int) -> np.ndarray:
    return ((h >> np.uint64(32)) * np.uint64(parts) >> np.uint64(32)).astype(np.int64)


def _bits(s: dict, got: dict, parts: int):
    """(elsewhere, smaller) for each entry, from the answers of all parts."""
    part = _part(s["h"], parts)
    order = np.argsort(part, kind="stable")
    edge = np.searchsorted(part[order], np.arange(parts + 1))
    elsewhere, smaller = np.zeros(len(part), bool), np.zeros(len(part), bool)
    for p in range(parts):
        mine = order[edge[p] : edge[p + 1]]
        if len(mine) and p in got:
            bits = np.unpackbits(np.frombuffer(got[p], np.uint8))[: 2 * len(mine)].astype(bool)
            elsewhere[mine], smaller[mine] = bits[: len(mine)], bits[len(mine) :]
    return elsewhere, smaller


def _messages(s: dict, b: int, parts: int):
    """Rows of the entries for each part."""
    part = _part(s["h"], parts)
    order = np.argsort(part, kind="stable")
    edge = np.searchsorted(part[order], np.arange(parts + 1))
    pack = zstandard.ZstdCompressor(level=1)
    for p in range(parts):
        mine = order[edge[p] : edge[p + 1]]
        if not len(mine):
            continue
        h = s["h"][mine]
        if s["g"] is None:
            body, runs = np.ascontiguousarray(h.view(np.uint8).reshape(-1, 8)[:, :_HALF_BYTES]).tobytes(), b""
        else:
            wide = np.concatenate([h.view(np.uint8).reshape(-1, 8), s["g"][mine].view(np.uint8).reshape(-1, 8)], axis=1)[:, :_FULL_BYTES]
            ids = s["id"][mine]
            cut = np.flatnonzero(np.r_[True, ids[1:] != ids[:-1]])
            body = np.ascontiguousarray(wide).tobytes()
            runs = pack.compress(np.r_[ids[cut], np.diff(np.r_[cut, len(ids)])].astype("<i8").tobytes())
        yield MESSAGE, p, b, body, runs


def _answer(rows: pa.Table) -> pa.Table:
    """For each sender two bits an entry: sent by another bucket too; sent there with a smaller identifier. A state goes back as it is."""
    buckets, bodies, runs, p = rows.column("b").to_pylist(), rows.column("body").to_pylist(), rows.column("runs").to_pylist(), rows.column("p")[0].as_py()
    out = bodies if p < 0 else _answered(bodies, runs)
    return pa.table({"b": pa.array(buckets, pa.int32()), "p": pa.array([p] * len(out), pa.int32()), "bits": pa.array(out, pa.binary())})


def _answered(bodies: list[bytes], runs: list[bytes]) -> list[bytes]:
    unpack, wide = zstandard.ZstdDecompressor(), bool(runs[0])
    size = _FULL_BYTES if wide else _HALF_BYTES
    n = [len(x) // size for x in bodies]
    grid = np.frombuffer(b"".join(bodies), np.uint8).reshape(-1, size)
    full = np.zeros((len(grid), 16), np.uint8)
    full[:, :size] = grid
    k0, k1 = np.ascontiguousarray(full.view("<u8").T)
    if wide:
        ids = [np.frombuffer(unpack.decompress(r), "<i8") for r in runs]
        ids = np.concatenate([np.repeat(x[: len(x) // 2], x[len(x) // 2 :]) for x in ids])
        order = np.lexsort((ids, k1, k0))
    else:
        order = np.argsort(k0, kind="stable")
    new = np.ones(len(order), bool)
    new[1:] = (k0[order][1:] != k0[order][:-1]) | (k1[order][1:] != k1[order][:-1])
    g, first = np.cumsum(new) - 1, np.flatnonzero(new)
    elsewhere, smaller = np.empty(len(order), bool), np.zeros(len(order), bool)
    elsewhere[order] = np.diff(np.r_[first, len(order)])[g] > 1  # a bucket sends an entry once
    if wide:
        smaller[order] = ids[order] > ids[order][first][g]
    edge = np.r_[0, np.cumsum(n)].tolist()
    return [np.packbits(np.r_[elsewhere[i:j], smaller[i:j]]).tobytes() for i, j in zip(edge, edge[1:])]


#: Kinds of rows that buckets send: entries for a part, what a bucket needs itself in the next round, starts of
#: windows whose words go, and the documents that have a window of length ``p`` that recurs.
MESSAGE, STATE, LATE, LONGEST = range(4)
_SENT = "kind int, p int, b int, body binary, runs binary"
_GOT = "b int, p int, bits binary"
_LOW = np.uint64(2 ** (8 * (_FULL_BYTES - 8)) - 1)


def _sent(out) -> pa.Table:
    cols = list(zip(*out)) or [()] * 5
    kinds = (pa.int32(), pa.int32(), pa.int32(), pa.binary(), pa.binary())
    return pa.table([pa.array(c, k) for c, k in zip(cols, kinds)], names=["kind", "p", "b", "body", "runs"])


def _received(rows: pa.Table) -> dict:
    return dict(zip(rows.column("p").to_pylist(), rows.column("bits").to_pylist()))


def _marks(at: np.ndarray, n: int) -> bytes:
    """Places among n words as compressed bits."""
    on = np.zeros(n, bool)
    on[at] = True
    return zstandard.ZstdCompressor(level=1).compress(np.packbits(on).tobytes())


def _marked(body: bytes | None) -> np.ndarray:
    return np.flatnonzero(np.unpackbits(np.frombuffer(zstandard.ZstdDecompressor().decompress(body), np.uint8))) if body else np.zeros(0, np.int64)


def _state(at: np.ndarray, doc: np.ndarray, ids: np.ndarray, h: np.ndarray, g: np.ndarray) -> bytes:
    """Candidates as one body: places, the numbers and identifiers of their documents, and 112 bits of hash each."""
    cut = np.flatnonzero(np.r_[True, doc[1:] != doc[:-1]])
    low = np.ascontiguousarray(g.view(np.uint8).reshape(-1, 8)[:, : _FULL_BYTES - 8])
    flat = [np.array([len(at), len(cut)], "<i8"), ids[cut].astype("<i8"), doc[cut].astype("<i4"), np.diff(np.r_[cut, len(at)]).astype("<i4"), np.diff(np.r_[0, at]).astype("<i4"), h.astype("<u8"), low]
    return zstandard.ZstdCompressor(level=1).compress(b"".join(x.tobytes() for x in flat))


def _state_of(body: bytes):
    raw_, at = zstandard.ZstdDecompressor().decompress(body), 16
    n, m = np.frombuffer(raw_, "<i8", 2).tolist()
    out = []
    for kind, count in (("<i8", m), ("<i4", m), ("<i4", m), ("<i4", n), ("<u8", n)):
        out.append(np.frombuffer(raw_, kind, count, at))
        at += out[-1].nbytes
    ids, doc, many, step, h = out
    g = np.zeros((n, 8), np.uint8)
    g[:, : _FULL_BYTES - 8] = np.frombuffer(raw_, np.uint8, -1, at).reshape(n, -1)
    return np.cumsum(step, dtype=np.int64), np.repeat(doc, many), np.repeat(ids, many), h, g.view(np.uint64).ravel()


def _climbed(b: int, at, doc, ids, h, g, length: int, on: bool):
    """Rows of the windows of ``length`` that recur: their documents and, if the ladder goes on, the windows of
    twice the length of which both halves recur. Their hashes come from those of the halves, so no text is read."""
    if not len(at):
        return
    yield LONGEST, length, b, np.unique(doc).astype("<i4").tobytes(), b""
    if not on:
        return
    there = np.minimum(np.searchsorted(at, at + length), len(at) - 1)
    one = np.flatnonzero((at[there] == at + length) & (doc[there] == doc))
    two = there[one]
    if not len(one):
        return
    at, doc, ids = at[one], doc[one], ids[one]
    h, g = mix64(h[one] * _A + mix64(h[two])), mix64(g[one] * _B + mix64(g[two])) & _LOW
    yield STATE, -1 - b, b, _state(at, doc, ids, h, g), b""


def _ladder(begun: DataFrame, window: int, parts: int, until: int | None) -> DataFrame:
    """Doubles the length until no candidates survive; the rows that say what was found.

    A round reads the hashes of its candidates, in the order of their places; nothing of earlier rounds is done again.
    What is kept of a round is the candidates alone: their entries are made from them where they are sent and where they are answered.
    """

    def send(batches):
        for batch in batches:
            for b, body in zip(*(batch.column(i).to_pylist() for i in (0, 1))):
                _, _, ids, h, g = _state_of(body)
                for row in _messages(_entries(h, g, ids), b, parts):
                    yield _sent([row]).to_batches()[0]

    step, notes, length = begun, begun.where(F.col("kind") >= LATE), window
    while not (states := step.where(F.col("kind") == STATE).select("b", "body")).isEmpty():
        length *= 2
        on = until is None or 2 * length <= until

        def grow(rows: pa.Table, answers: pa.Table) -> pa.Table:
            b = rows.column("b")[0].as_py()
            at, doc, ids, h, g = _state_of(rows.column("body")[0].as_py())
            s = _entries(h, g, ids)
            elsewhere, _ = _bits(s, _received(answers), parts)
            keep = (elsewhere | s["several"])[s["own"]]
            return _sent(_climbed(b, at[keep], doc[keep], ids[keep], h[keep], g[keep], length, on))

        got = states.mapInArrow(send, _SENT).groupBy("p").applyInArrow(_answer, _GOT)
        step = materialize(states.groupBy("b").cogroup(got.groupBy("b")).applyInArrow(grow, _SENT), "windows")
        notes = notes.unionByName(step.where(F.col("kind") >= LATE))
    return notes


def remove_repeats(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", window: int = 13, until: int | None = None, with_text: bool = True) -> DataFrame:
    """Remove words covered by a window of ``window`` words that also starts in a document with a smaller id.

    Returns id, n_words, n_removed, kept_sha256, spans (removed word runs [start, end)), longest (the
    longest length on the ladder window, 2 x window, .. at which a window of the row recurs in another
    document; 0 without) and, if asked for, kept_text (kept words joined by a space).
    until: the ladder stops at this length; None goes on until no candidates survive.
    Null texts have no words; null ids rank last and stay null; rows that share an id do not remove each
    other; an empty table gives an empty result. Windows count as equal when 112 bits of their hash do.
    The bytes of the texts are summed first: they say how many buckets there are.
    """
    slim = docs.select(F.coalesce(F.col(id_col).cast("long"), F.lit(NO_ID)).alias("id"), F.col(text_col).cast("string").alias("text"))
    parts = max(LEAST_BUCKETS, -(-int(slim.agg(F.sum(F.octet_length("text"))).first()[0] or 0) // BUCKET_BYTES))

    def spread(batches):
        pack = zstandard.ZstdCompressor(level=3)
        for batch in batches:
            ids = batch.column(0)
            yield pa.RecordBatch.from_arrays([pa.array([(xxh3_64_intdigest(str(i).encode()) >> 16) % parts for i in ids.to_pylist()], pa.int32()), ids, pa.array([pack.compress(raw(t)) for t in batch.column(1).to_pylist()], pa.binary())], names=["b", "id", "body"])

    bodies = slim.mapInArrow(spread, "b int, id long, body binary")
    go_on = until is None or until >= 2 * window

    def send_halves(rows: pa.Table) -> pa.Table:
        bucket = Bucket(rows, window, parts)
        return _sent(_messages(bucket.half_entries()[1], bucket.b, parts))

    def send_windows(rows: pa.Table, got: pa.Table) -> pa.Table:
        bucket = Bucket(rows, window, parts)
        at, s = bucket.half_entries()
        elsewhere, _ = _bits(s, _received(got), parts)
        at = at[(elsewhere | s["several"])[s["own"]]]
        h, g = bucket.fulls(at)
        own = [(STATE, -1 - bucket.b, bucket.b, _marks(at, len(bucket.w)), b"")] if len(at) else []
        return _sent([*own, *_messages(_entries(h, g, bucket.ids[bucket.doc[at]]), bucket.b, parts)])

    def begin(rows: pa.Table, got: pa.Table) -> pa.Table:
        if not len(got):
            return _sent([])
        bucket, seen = Bucket(rows, window, parts), _received(got)
        at = _marked(seen.get(-1 - bucket.b))
        doc, (h, g) = bucket.doc[at], bucket.fulls(at)
        ids = bucket.ids[doc]
        s = _entries(h, g, ids)
        elsewhere, smaller = _bits(s, seen, parts)
        late = at[smaller[s["own"]] | (ids > s["id"][s["own"]])]
        keep = (elsewhere | s["several"])[s["own"]]
        own = [(LATE, 0, bucket.b, _marks(late, len(bucket.w)), b"")] if len(late) else []
        return _sent([*own, *_climbed(bucket.b, at[keep], doc[keep], ids[keep], h[keep], g[keep], window, go_on)])

    def answers(sent: DataFrame):
        return sent.groupBy("p").applyInArrow(_answer, _GOT).groupBy("b")

    halves = bodies.groupBy("b").applyInArrow(send_halves, _SENT)
    windows = bodies.groupBy("b").cogroup(answers(halves)).applyInArrow(send_windows, _SENT)
    notes = bodies.groupBy("b").cogroup(answers(windows)).applyInArrow(begin, _SENT)
    if go_on:
        notes = _ladder(materialize(notes, "windows"), window, parts, until)

    def finish(rows: pa.Table, got: pa.Table) -> pa.Table:
        docs_, unpack = _ordered(rows), zstandard.ZstdDecompressor()
        longest, late = np.zeros(len(docs_), np.int64), None
        for kind, p, body in zip(*(got.column(c).to_pylist() for c in ("kind", "p", "body"))):
            if kind == LATE:
                late = _marked(body)
            else:
                who = np.frombuffer(body, "<i4")
                longest[who] = np.maximum(longest[who], p)
        cols: dict = {k: [] for k in ("id", "n_words", "n_removed", "kept_sha256", "spans", "longest", "kept_text")}
        edge = 0
        for k, (i, body) in enumerate(docs_):
            words = unpack.decompress(body).split()
            mine = late[slice(*np.searchsorted(late, (edge, edge + len(words))))] - edge if late is not None else ()
            edge += len(words)
            n, spans, kept = 0, [], words
            if len(mine):
                step = np.zeros(len(words) + 1, np.int32)
                step[mine] += 1
                step[mine + window] -= 1
                drop = np.cumsum(step)[:-1] > 0
                turn = np.flatnonzero(np.diff(np.r_[False, drop, False].astype(np.int8))).tolist()
                spans = [{"start": a, "end": e} for a, e in zip(turn[::2], turn[1::2])]
                n, kept = int(drop.sum()), [w for w, d in zip(words, drop.tolist()) if not d]
            kept = b" ".join(kept)
            for name, v in zip(cols, (i, len(words), n, hashlib.sha256(kept).hexdigest(), spans, int(longest[k]), kept.decode() if with_text else None)):
                cols[name].append(v)
        span = pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())]))
        kinds = [pa.int64(), pa.int64(), pa.int64(), pa.string(), span, pa.int64(), pa.string()]
        return pa.table([pa.array(v, k) for v, k in zip(cols.values(), kinds)], names=list(cols))

    found = notes.where(F.col("kind") >= LATE).groupBy("b")
    out = bodies.groupBy("b").cogroup(found).applyInArrow(finish, "id long, n_words long, n_removed long, kept_sha256 string, spans array<struct<start:long,end:long>>, longest long, kept_text string")
    return out.withColumn("id", F.nullif("id", F.lit(NO_ID))).withColumnRenamed("id", id_col)


def op8_substring_dedup(spark, sf_dir: str) -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256 for every row of documents; the window is 13 words, and the ladder goes on until nothing survives."""
    out = remove_repeats(table(spark, sf_dir, "documents"), window=13, with_text=False)
    return out.select("doc_id", "n_words", "n_removed", "kept_sha256")


ORACLES = {
    "op8_substring_dedup": r"""
WITH w AS (SELECT doc_id, list_filter(regexp_split_to_array(coalesce(text, ''), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS ws FROM documents),
p AS (SELECT doc_id, ws, unnest(range(1, len(ws) - 11)) AS i FROM w WHERE len(ws) >= 13),
g AS (SELECT doc_id, i, md5(array_to_string(ws[i:i+12], ' ')) AS h FROM p),
m AS (SELECT doc_id, i, min(doc_id) OVER (PARTITION BY h) AS d FROM g),
late AS (SELECT DISTINCT doc_id, i + unnest(range(0, 13)) AS k FROM m WHERE d < doc_id),
gone AS (SELECT doc_id, list(k) AS ks FROM late GROUP BY doc_id)
SELECT w.doc_id, len(ws)::BIGINT AS n_words, coalesce(len(ks), 0)::BIGINT AS n_removed,
       sha256(array_to_string(CASE WHEN ks IS NULL THEN ws ELSE list_filter(ws, lambda x, i: NOT list_contains(ks, i)) END, ' ')) AS kept_sha256
FROM w LEFT JOIN gone ON gone.doc_id = w.doc_id"""
}
