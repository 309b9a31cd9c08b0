"""SentencePiece encoding as a relational lattice, and decoding.

A text is cut wherever no piece holds the two characters that meet there next to each other, so no
piece is lost and segments repeat more. For each distinct segment all substrings of bounded length are exploded, joined to the piece table on
equality, grouped by segment again and folded in order of their ends: the fold keeps the best score
that reaches every position (Viterbi). A bounded table of frequent segments is solved first and sent to
all tasks; segments outside it are solved once each and sent only to the buckets of documents that
hold them, so a text travels once, compressed, and is never exploded word by word across the network.
"""

from __future__ import annotations

from collections import Counter
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..session import materialize, table

MODEL = "/opt/tokenizers/piece_bpe_32k.model"
MARK = "▁"
#: Frequent segments that are sent to every task at most, and documents that are looked at to choose them.
#: They only decide what is solved where, never the result.
HEAD, HEAD_DOCS = 200_000, 20_000
#: Characters of a segment above which it is folded in blocks of so many; the scores at the end of a block go on to the next.
BLOCK = 1024
#: Bytes of text that a bucket of documents holds, about.
BUCKET_BYTES = 4 << 20
#: Segments that one task folds, about; each task sends one message to each bucket at most.
PART_WORDS = 16_384
#: Bits of a segment's key that are used; fewer only in tests.
KEY_BITS = 64
#: In codes, this and more stands for a character without a piece: the rest is its code point.
UNKNOWN = 1 << 23
_FALLBACK = "spark.sql.objectHashAggregate.sortBased.fallbackThreshold"


@dataclass(frozen=True)
class PieceTable:
    """Pieces of a model in id order; kind: 0 normal, 1 byte, 2 control or unknown, 3 normal but never on a best path."""

    pieces: tuple[str, ...]
    scores: tuple[float, ...]
    kinds: tuple[int, ...]

    @classmethod
    def load(cls, path: str = MODEL) -> "PieceTable":
        import sentencepiece

        m = sentencepiece.SentencePieceProcessor(model_file=path)
        n = m.get_piece_size()
        kinds = tuple(1 if m.is_byte(i) else 2 if m.is_control(i) or m.is_unknown(i) or m.is_unused(i) else 0 for i in range(n))
        out = cls(tuple(m.id_to_piece(i) for i in range(n)), tuple(float(m.get_score(i)) for i in range(n)), kinds)
        return out

    def useful(self) -> "PieceTable":
        """Without normal pieces that never stand on a best path: shorter pieces spell them with a better score.

        Shortest first, so what is tried is already pruned; on a tie the longer piece stays, as it wins in the fold.
        """
        score = {p: s for p, s, k in zip(self.pieces, self.scores, self.kinds) if k == 0}
        kept: dict[str, float] = {}
        for p in sorted(score, key=len):
            best = [0.0] + [float("-inf")] * len(p)
            for j in range(1, len(p) + 1):
                for i in range(j):
                    if p[i:j] in kept and best[i] + kept[p[i:j]] > best[j]:
                        best[j] = best[i] + kept[p[i:j]]
            if best[-1] <= score[p]:
                kept[p] = score[p]
        return PieceTable(self.pieces, self.scores, tuple(k if k or p in kept else 3 for p, k in zip(self.pieces, self.kinds)))

    @property
    def longest(self) -> int:
        return max(len(p) for p, k in zip(self.pieces, self.kinds) if k == 0)

    @property
    def unknown_score(self) -> float:
        """What a character without a piece costs: below every piece, as in unigram inference."""
        return min(s for s, k in zip(self.scores, self.kinds) if k in (0, 3)) - 10

    @property
    def byte_ids(self) -> list[int]:
        at = {p: i for i, (p, k) in enumerate(zip(self.pieces, self.kinds)) if k == 1}
        return [at[f"<0x{b:02X}>"] for b in range(256)]

    def frame(self, spark: SparkSession) -> DataFrame:
        rows = [(p, i, s) for i, (p, s, k) in enumerate(zip(self.pieces, self.scores, self.kinds)) if k == 0]
        return spark.createDataFrame(pd.DataFrame(rows, columns=["piece", "id", "score"]), "piece string, id int, score double")


class Cutter:
    """Cuts texts into segments; built from the pairs of neighbouring characters inside pieces."""

    def __init__(self, pieces: PieceTable):
        pairs = {p[i : i + 2] for p, k in zip(pieces.pieces, pieces.kinds) if k == 0 for i in range(len(p) - 1)}
        chars = sorted({c for x in pairs for c in x})
        self.known = np.array([ord(c) for c in chars], np.uint32)
        at = {c: i + 1 for i, c in enumerate(chars)}
        self.size = len(chars) + 1  # class 0: characters that are never joined
        self.joined = np.zeros(self.size * self.size, bool)
        for a, b in pairs:
            self.joined[at[a] * self.size + at[b]] = True
        self.low = np.zeros(0x3100, np.int32)
        for c, i in at.items():
            if ord(c) < len(self.low):
                self.low[ord(c)] = i

        self.bits = np.uint64(64 - KEY_BITS)
        self.mixed = _scrambled(np.arange(len(self.low), dtype=np.uint64))

    def __call__(self, text) -> list[str]:
        """Segments of a text; a dummy space comes first, spaces become the mark; null and empty have none."""
        edge, _, s, _ = self.many([text])
        return [s[a:b] for a, b in zip(edge.tolist(), edge[1:].tolist())]

    def many(self, texts: list) -> tuple[np.ndarray, np.ndarray, str, np.ndarray]:
        """(where segments start and the last one ends in the marked texts joined, where each text's segments start, the joined texts, a key of each segment).

        Keys are 64-bit hashes of the segments' characters, all made at once; equal segments have equal keys.
        """
        marked = [MARK + t.replace(" ", MARK) if t else "" for t in texts]
        s = "".join(marked)
        bound = np.r_[0, np.cumsum([len(m) for m in marked])]
        if not s:
            return np.zeros(1, np.int64), np.zeros(len(texts) + 1, np.int64), s, np.zeros(0, np.uint64)
        code = np.frombuffer(s.encode("utf-32-le", "surrogatepass"), "<u4")
        near = np.minimum(code, len(self.low) - 1)
        cls = self.low[near]
        far = np.flatnonzero(code >= len(self.low) - 1)
        if len(far):
            i = np.minimum(np.searchsorted(self.known, code[far]), len(self.known) - 1)
            cls[far] = np.where(self.known[i] == code[far], i + 1, 0)
        apart = ~self.joined[cls[:-1] * self.size + cls[1:]]
        apart[bound[(bound > 0) & (bound < len(s))] - 1] = True
        edge = np.r_[0, np.flatnonzero(apart) + 1, len(s)]
        return edge, np.searchsorted(edge, bound), s, self._keys(code, near, far, edge)

    def keys_of(self, code, edge) -> np.ndarray:
        """Keys of the segments of marked text; code: its code points, edge: where segments start and the last one ends."""
        near = np.minimum(code, len(self.low) - 1)
        return self._keys(code, near, np.flatnonzero(code >= len(self.low) - 1), edge) if len(code) else np.zeros(0, np.uint64)

    def _keys(self, code, near, far, edge) -> np.ndarray:
        up, down = _powers(len(code))
        x = self.mixed[near]
        if len(far):
            x[far] = _scrambled(code[far].astype(np.uint64))
        x *= up[: len(code)]
        total = np.zeros(len(code) + 1, np.uint64)
        np.cumsum(x, out=total[1:])
        h = total[edge[1:]] - total[edge[:-1]]
        h *= down[edge[:-1]]
        return _scrambled(h) >> self.bits << self.bits


def _scrambled(x: np.ndarray) -> np.ndarray:
    x = (x + np.uint64(0x9E3779B97F4A7C15)) * np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(31)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(29)
    return x


_POWERS: list = [np.ones(1, np.uint64), np.ones(1, np.uint64)]


def _powers(n: int):
    """Powers of an odd number and of its inverse modulo 2 ** 64, n at least; kept in the process."""
    if len(_POWERS[0]) < n:
        base = 0xD6E8FEB86659FD93
        for k, b in enumerate((base, pow(base, -1, 1 << 64))):
            steps = np.full(n + (n >> 2), b, np.uint64)
            steps[0] = 1
            _POWERS[k] = np.multiply.accumulate(steps)
    return _POWERS


class Paths:
    """Codes by segment key, in an open-addressed table."""

    def __init__(self, keys: np.ndarray, sizes: np.ndarray, flat: np.ndarray):
        self.keys, self.sizes, self.flat = keys, sizes, flat
        self.starts = np.cumsum(sizes) - sizes
        bits = max(4, int(np.ceil(np.log2(max(1, len(keys)) * 8))))
        self.shift, self.mask = np.uint64(64 - bits), (1 << bits) - 1
        self.table = np.full(1 << bits, -1, np.int32)
        who, at = np.arange(len(keys)), (keys >> self.shift).astype(np.int64)
        while len(who):
            free = self.table[at] < 0
            self.table[at[free]] = who[free]  # of several the last stays, the others go on
            lost = self.table[at] != who
            who, at = who[lost], (at[lost] + 1) & self.mask

    def find(self, keys: np.ndarray) -> np.ndarray:
        """The number of each key's segment, -1 where there is none."""
        if not len(self.keys):
            return np.full(len(keys), -1, np.int32)
        at = (keys >> self.shift).astype(np.int64)
        got = self.table[at]
        other = np.flatnonzero((got >= 0) & (self.keys[got] != keys))
        while len(other):
            at[other] = (at[other] + 1) & self.mask
            got[other] = self.table[at[other]]
            other = other[(got[other] >= 0) & (self.keys[got[other]] != keys[other])]
        return got


def _chunks(texts: list, chars: int = 500_000):
    """(first, texts) in runs of about so many characters; a long text is a run of its own."""
    i = 0
    while i < len(texts):
        j, size = i, 0
        while j < len(texts) and (j == i or size + len(texts[j] or "") <= chars):
            size += len(texts[j] or "")
            j += 1
        yield i, texts[i:j]
        i = j


def _slices(batches, rows: int = 1000):
    """Arrow batches in runs of fewer rows, so that few texts are Python objects at once."""
    for batch in batches:
        for i in range(0, len(batch), rows):
            yield batch.slice(i, rows)


_ROW = "cast(shiftright(x.e, 32) as int)"
_WIDE = "cast(255 - (shiftright(x.e, 24) & 255) as int)"


def _step(at: str) -> str:
    """One edge of the fold: acc[at] becomes the better of what it is and what the edge gives; an equal score does not replace.

    Edges come by end and falling length, so the longer last piece stays on a tie.
    """
    new = f"acc[{at} - {_WIDE}].s + x.s"
    made = f"named_struct('s', {new}, 'e', x.e)"
    return f"if(size(acc) = {at}, array_append(acc, {made}), if({new} > acc[{at}].s, array_append(slice(acc, 1, {at}), {made}), acc))"


def _edges(spans: DataFrame, pieces: PieceTable) -> DataFrame:
    """Adds e, the lattice's edge, to rows (stop, len, piece) whose piece is in the table or a single character.

    e: end, 255 less the length, and id in one number, and the score; so edges sort by end and falling length.
    """
    table_ = F.broadcast(pieces.frame(spans.sparkSession))  # fixed by the model file
    met = spans.join(table_, "piece", "left").where("id is not null or len = 1")
    number = f"cast(stop as bigint) * 4294967296L + (255 - len) * 16777216L + coalesce(id, {UNKNOWN} + ascii(piece))"
    return met.withColumn("e", F.expr(f"struct({number} as e, coalesce(score, {pieces.unknown_score!r}D) as s)")).drop("piece", "id", "score")


def best_paths(words: DataFrame, pieces: PieceTable, parts: int | None = None, block: int = BLOCK) -> DataFrame:
    """Adds codes: the ids on the best path of ``word``; UNKNOWN + its code point stands for a character without a piece.

    Scores add up; on a tie the longer last piece wins. Rows of ``words`` must be distinct in word; no word is
    empty. Words of more than ``block`` characters are folded block by block and give the same path.
    ``words`` is read twice.
    """
    others = [c for c in words.columns if c != "word"]
    small = words.where(F.char_length("word") <= block)
    dealt = small.repartition(parts, "word") if parts else small.repartition("word")
    stops = dealt.select(*others, "word", F.explode(F.sequence(F.lit(1), F.char_length("word"))).alias("stop"))
    spans = stops.select("*", F.explode(F.sequence(F.lit(1), F.least(F.lit(pieces.longest), F.col("stop")))).alias("len"))
    edges = _edges(spans.withColumn("piece", F.expr("substring(word, stop - len + 1, len)")), pieces)
    lattice = edges.groupBy("word").agg(F.sort_array(F.collect_list("e")).alias("edges"), *[F.first(c).alias(c) for c in others])
    fold = f"aggregate(edges, array(named_struct('s', 0.0D, 'e', 0L)), (acc, x) -> {_step(_ROW)})"
    folded = lattice.select("word", *others, F.explode(F.array(F.expr(fold))).alias("best"))
    trace = """
        reverse(aggregate(sequence(size(best) - 1, 1, -1), named_struct('at', size(best) - 1, 'ids', cast(array() as array<int>)), (s, k) ->
            if(s.at = k, named_struct('at', cast(k - 255 + (shiftright(best[k].e, 24) & 255) as int), 'ids', array_append(s.ids, cast(best[k].e & 16777215 as int))), s)).ids)"""
    return folded.select("word", *others, F.expr(trace).alias("codes")).unionByName(_long_paths(words, pieces, block))


def _long_paths(words: DataFrame, pieces: PieceTable, block: int) -> DataFrame:
    """best_paths of the words of more than ``block`` characters.

    A word is cut into blocks that also hold the characters before them that a piece can reach back to. Blocks are
    folded in turn from the scores at the last places of the block before, and traced back in turn.
    """
    others = [c for c in words.columns if c != "word"]
    wide = pieces.longest
    long = words.where(F.char_length("word") > block).withColumn("key", F.sha2(F.col("word").cast("binary"), 256))
    blocks = long.select("key", "word", F.explode(F.expr(f"sequence(0, cast((char_length(word) - 1) div {block} as int))")).alias("blk")).select(
        "key",
        "blk",
        F.expr(f"least({block}, char_length(word) - blk * {block})").alias("size"),
        F.expr(f"least(blk * {block}, {wide - 1})").alias("lead"),
        F.expr(f"substring(word, greatest(1, blk * {block} + 2 - {wide}), {block} + least(blk * {block}, {wide - 1}))").alias("chunk"),
    )
    stops = blocks.select("*", F.explode(F.sequence(F.lit(1), F.col("size"))).alias("stop")).drop("size")
    spans = stops.select("*", F.explode(F.expr(f"sequence(1, least({wide}, lead + stop))")).alias("len"))
    edges = _edges(spans.withColumn("piece", F.expr("substring(chunk, lead + stop - len + 1, len)")).drop("chunk", "lead"), pieces)
    each = edges.groupBy("key", "blk").agg(F.sort_array(F.collect_list("e")).alias("edges"))
    whole = each.groupBy("key").agg(F.sort_array(F.collect_list(F.struct("blk", "edges"))).alias("blocks"))
    inner = f"aggregate(b.edges, transform(st.tail, v -> named_struct('s', v, 'e', 0L)), (acc, x) -> {_step(f'({_ROW} + size(st.tail) - 1)')})"
    fold = f"""
        aggregate(blocks, named_struct('tail', array(0.0D), 'done', cast(array() as array<array<bigint>>)), (st, b) ->
            element_at(transform(array({inner}), r -> named_struct(
                'tail', transform(slice(r, -least({wide}, size(r)), least({wide}, size(r))), v -> v.s),
                'done', array_append(st.done, transform(slice(r, size(st.tail) + 1, size(r)), v -> v.e)))), 1)).done"""
    trace = """
        reverse(flatten(aggregate(reverse(done), named_struct('skip', 0, 'out', cast(array() as array<array<int>>)), (st, es) ->
            element_at(transform(array(aggregate(sequence(size(es), 1, -1), named_struct('at', size(es) - st.skip, 'ids', cast(array() as array<int>)), (s, k) ->
                if(s.at = k, named_struct('at', cast(k - 255 + (shiftright(es[k - 1], 24) & 255) as int), 'ids', array_append(s.ids, cast(es[k - 1] & 16777215 as int))), s))),
                r -> named_struct('skip', -r.at, 'out', array_append(st.out, r.ids))), 1)).out))"""
    done = whole.select("key", F.explode(F.array(F.expr(fold))).alias("done"))
    return long.join(done.select("key", F.expr(trace).alias("codes")), "key").select("word", *others, "codes")


def _ranges(start: np.ndarray, size: np.ndarray) -> np.ndarray:
    """All places of ranges, one range after the other."""
    out = np.repeat(start - (np.cumsum(size) - size), size)
    out += np.arange(len(out))
    return out


def _segment_keys(segments: Cutter, words: list[str]) -> np.ndarray:
    code = np.frombuffer("".join(words).encode("utf-32-le", "surrogatepass"), "<u4")
    return segments.keys_of(code, np.r_[0, np.cumsum([len(w) for w in words])].astype(np.int64))


def _spelled(codes, byte_ids: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(ids in a row, how many each segment has) of a list array of codes; characters without a piece become their bytes."""
    flat, sizes = codes.flatten().to_numpy(zero_copy_only=False), np.diff(codes.offsets.to_numpy()).astype(np.int64)
    odd = np.flatnonzero(flat >= UNKNOWN)
    if not len(odd):
        return flat.astype("<i4"), sizes
    parts = [chr(int(c) - UNKNOWN).encode() for c in flat[odd]]
    width = np.ones(len(flat), np.int64)
    width[odd] = [len(p) for p in parts]
    out = np.repeat(flat, width).astype("<i4")
    first = (np.cumsum(width) - width)[odd]
    out[np.repeat(first, width[odd]) + np.concatenate([np.arange(len(p)) for p in parts])] = byte_ids[np.frombuffer(b"".join(parts), np.uint8)]
    return out, np.add.reduceat(width, np.cumsum(sizes) - sizes)


def frequent_segments(docs: DataFrame, text: str, segments: Cutter, most: int = HEAD, share: float = 1.0) -> DataFrame:
    """(word): at most ``most`` frequent segments of a share of the rows, picked by a hash of their text."""
    some = docs.where(F.pmod(F.xxhash64(text), F.lit(1_000_000)) < int(1_000_000 * share))

    def run(batches):
        for batch in _slices(batches, 4000):
            got: Counter = Counter()
            for _, texts in _chunks(batch.column(0).to_pylist()):
                edge, _, s, keys = segments.many(texts)
                at, n = np.unique(keys, return_index=True, return_counts=True)[1:]
                for a, e, k in zip(edge[at].tolist(), edge[at + 1].tolist(), n.tolist()):
                    got[s[a:e]] += k
            yield pa.RecordBatch.from_arrays([pa.array(list(got), pa.string()), pa.array(list(got.values()), pa.int64())], names=["word", "n"])

    counts = materialize(some.select(text).mapInArrow(run, "word string, n long").groupBy("word").agg(F.sum("n").alias("n")), "segments")
    level = F.least(F.floor(F.log2(F.col("n").cast("double")) * 4), F.lit(400))
    sizes = {int(r[0]): int(r[1]) for r in counts.groupBy(level.alias("l")).count().collect()}  # 401 rows at most
    total, least = 0, None
    for l in sorted(sizes, reverse=True):
        if total + sizes[l] > most:
            break
        total, least = total + sizes[l], l
    return counts.where(level >= least).select("word") if least is not None else counts.limit(0).select("word")


def _solve(word: str, at: dict, longest: int, unknown: float, byte_ids) -> list[int]:
    """The path of one segment, for texts in which two segments have the same key."""
    best = [(0.0, 0, [])]
    for j in range(1, len(word) + 1):
        top = None
        for n in range(min(longest, j), 0, -1):
            hit = at.get(word[j - n : j])
            if hit is None and n > 1:
                continue
            score = best[j - n][0] + (hit[1] if hit else unknown)
            if top is None or score > top[0]:
                top = (score, n, [hit[0]] if hit else [int(byte_ids[b]) for b in word[j - n : j].encode()])
        best.append(top)
    out, j = [], len(word)
    while j:
        out.append(best[j][2])
        j -= best[j][1]
    return [i for x in reversed(out) for i in x]


def encode(docs: DataFrame, pieces: PieceTable, id_col: str = "doc_id", text_col: str = "text", head: int = HEAD) -> DataFrame:
    """(id, ids, n_tokens, round_trip) for every row of ``docs``.

    ids: pieces on the best path of every segment, characters without a piece as their UTF-8 bytes.
    round_trip: decoding gives the text again (with the mark read as a space).
    Null and empty texts have no pieces and round-trip as empty; null and repeated ids are kept as they
    are; an empty table gives an empty result.

    Segments are looked up by 64-bit keys. Every text is spelled from its ids and compared with its bytes, so
    a text in which two segments share a key is found, and folded anew segment by segment.
    """
    spark = docs.sparkSession
    kind = docs.schema[id_col].dataType.simpleString()
    pieces = pieces.useful()
    byte_ids, vocabulary, segments = np.array(pieces.byte_ids, np.int32), pieces.pieces, Cutter(pieces)
    rows = docs.select(F.col(id_col).alias("id"), F.col(text_col).cast("string").alias("text"))
    n, size = rows.agg(F.count(F.lit(1)), F.sum(F.octet_length("text"))).first()
    # a bucket is held in one worker; its size does not grow with the input
    buckets = max(1, int(spark.conf.get("spark.sql.shuffle.partitions")), int(size or 0) // BUCKET_BYTES)
    where = F.pmod(F.xxhash64("text"), F.lit(buckets)).cast("int")
    rows = rows.withColumn("b", F.coalesce(where, F.lit(0)))
    before = spark.conf.get(_FALLBACK, None)
    spark.conf.set(_FALLBACK, str(1_000_000))  # segments of a task are folded in one hash table
    try:
        solved = best_paths(frequent_segments(rows, "text", segments, head, min(1.0, HEAD_DOCS / max(1, n))), pieces).toArrow().combine_chunks()  # at most ``head`` rows
        flat, sizes = _spelled(solved["codes"].chunk(0) if solved.num_rows else pa.array([], pa.list_(pa.int32())), byte_ids)
        keys = _segment_keys(segments, solved["word"].to_pylist())
        shared = spark.sparkContext.broadcast((segments, Paths(keys, sizes, flat)))
        del solved, flat, sizes, keys

        def rest(batches):
            segments, own = shared.value
            for batch in _slices(batches):
                at = batch.column(1).to_numpy()
                words, where = [], []
                for i, texts in _chunks(batch.column(0).to_pylist()):
                    edge, first, s, keys = segments.many(texts)
                    lost = np.flatnonzero(own.find(keys) < 0)
                    b = at[i : i + len(texts)][np.searchsorted(first, lost, side="right") - 1]
                    order = np.lexsort((keys[lost], b))
                    k, b = keys[lost][order], b[order]
                    new = np.r_[True, (k[1:] != k[:-1]) | (b[1:] != b[:-1])] if len(k) else np.zeros(0, bool)
                    lost = lost[order][new]
                    words += [s[x:y] for x, y in zip(edge[lost].tolist(), edge[lost + 1].tolist())]
                    where.append(b[new])
                if words:
                    yield pa.RecordBatch.from_arrays([pa.array(words, pa.string()), pa.array(np.concatenate(where), pa.int32())], names=["word", "b"])

        asked = rows.select("text", "b").mapInArrow(rest, "word string, b int").groupBy("word").agg(F.collect_set("b").alias("bs"))
        asked = materialize(asked, "asked")
        paths = best_paths(asked, pieces, -(-asked.count() // PART_WORDS)).select("word", "codes", "bs")

        def pack(batches):
            z = zstandard.ZstdCompressor(level=3)
            for batch in batches:
                flat, long = _spelled(batch.column(1), byte_ids)
                begin = np.cumsum(long) - long
                bs = batch.column(2)
                many = np.diff(bs.offsets.to_numpy())
                to = bs.flatten().to_numpy()
                who = np.repeat(np.arange(len(batch)), many)
                order = np.argsort(to, kind="stable")
                to, who = to[order], who[order]
                cuts = np.r_[np.flatnonzero(np.r_[True, to[1:] != to[:-1]]), len(to)] if len(to) else np.zeros(1, np.int64)
                text = batch.column(0).to_pylist()
                words, sizes, ids = [], [], []
                for a, e in zip(cuts.tolist(), cuts[1:].tolist()):
                    mine = who[a:e]
                    w = [text[i] for i in mine.tolist()]
                    words.append(z.compress("".join(w).encode()))
                    sizes.append(z.compress(np.array([[len(x) for x in w], long[mine]], "<u4").tobytes()))
                    ids.append(z.compress(flat[_ranges(begin[mine], long[mine])].tobytes()))
                yield pa.RecordBatch.from_arrays([pa.array(to[cuts[:-1]], pa.int32()), pa.array(words, pa.binary()), pa.array(sizes, pa.binary()), pa.array(ids, pa.binary())], names=["b", "words", "sizes", "codes"])

        answers = materialize(paths.mapInArrow(pack, "b int, words binary, sizes binary, codes binary"), "paths")
    finally:
        spark.conf.unset(_FALLBACK) if before is None else spark.conf.set(_FALLBACK, before)

    def spread(batches):
        z = zstandard.ZstdCompressor(level=3)
        for batch in _slices(batches, 4000):
            b = batch.column(2).to_numpy()
            order = np.argsort(b, kind="stable")
            cuts = np.r_[np.flatnonzero(np.r_[True, b[order][1:] != b[order][:-1]]), len(b)] if len(b) else np.zeros(1, np.int64)
            texts = batch.column(1).to_pylist()
            bodies = [z.compress("\x00".join(f"{len(texts[i] or '')}:{texts[i] or ''}" for i in order[x:y].tolist()).encode()) for x, y in zip(cuts.tolist(), cuts[1:].tolist())]
            taken = batch.column(0).take(pa.array(order, pa.int64()))
            yield pa.RecordBatch.from_arrays([pa.array(b[order][cuts[:-1]], pa.int32()), pa.ListArray.from_arrays(pa.array(cuts, pa.int32()), taken), pa.array(bodies, pa.binary())], names=["b", "ids", "body"])

    bodies = rows.select("id", "text", "b").mapInArrow(spread, f"b int, ids array<{kind}>, body binary")
    spellings = [p.encode() for p in vocabulary]
    for b, i in enumerate(byte_ids.tolist()):
        spellings[i] = bytes([b])
    spelled = np.frombuffer(b"".join(spellings), np.uint8)
    width = np.array([len(x) for x in spellings], np.int64)
    start = np.cumsum(width) - width

    def written(ids: np.ndarray) -> np.ndarray:
        """The bytes that the pieces spell."""
        return spelled[_ranges(start[ids], width[ids])]

    def anew(text) -> np.ndarray:
        """Ids of a text in which a key is not a segment's own."""
        at = {p: (i, x) for i, (p, x, k) in enumerate(zip(pieces.pieces, pieces.scores, pieces.kinds)) if k == 0}
        return np.array([i for w in segments(text) for i in _solve(w, at, pieces.longest, pieces.unknown_score, byte_ids)], np.int32)

    def finish(left: pa.Table, right: pa.Table) -> pa.Table:
        u = zstandard.ZstdDecompressor()
        segments, own = shared.value
        chars, sizes, flat = [], [], []
        for words, long, codes in zip(right.column("words").to_pylist(), right.column("sizes").to_pylist(), right.column("codes").to_pylist()):
            chars.append(u.decompress(words).decode())
            sizes.append(np.frombuffer(u.decompress(long), "<u4").reshape(2, -1))
            flat.append(np.frombuffer(u.decompress(codes), "<i4"))
        chars, sizes = "".join(chars), np.concatenate([np.zeros((2, 0), np.uint32), *sizes], axis=1).astype(np.int64)
        edge = np.r_[0, np.cumsum(sizes[0])]
        code = np.frombuffer(chars.encode("utf-32-le", "surrogatepass"), "<u4")
        more = Paths(segments.keys_of(code, edge), sizes[1], np.concatenate([np.zeros(0, "<i4"), *flat]))
        every = np.concatenate([own.flat, more.flat])
        sizes, parts, same = [], [], []
        for body in left.column("body").to_pylist():
            joined, at, docs = u.decompress(body).decode(), 0, []
            while at < len(joined):
                colon = joined.index(":", at)
                n = int(joined[at:colon])
                docs.append(joined[colon + 1 : colon + 1 + n])
                at = colon + 2 + n
            for _, texts in _chunks(docs):
                _, first, s, keys = segments.many(texts)
                got = own.find(keys)
                lost = np.flatnonzero(got < 0)
                extra = more.find(keys[lost])
                long, begin = own.sizes.take(got), own.starts.take(got)
                if len(lost):
                    known = extra >= 0
                    long[lost[known]], begin[lost[known]] = more.sizes[extra[known]], more.starts[extra[known]] + len(own.flat)
                    long[lost[~known]] = 0  # a key that another word has taken: the text is folded anew below
                ids = every[_ranges(begin, long)]
                edges = np.r_[0, np.cumsum(long)][first]
                wanted = np.frombuffer(s.encode(), np.uint8)
                spelt = written(ids)
                if len(spelt) == len(wanted) and (spelt == wanted).all():
                    parts.append(ids)
                    sizes.append(np.diff(edges))
                    same += [True] * len(texts)
                    continue
                for a, e, t in zip(edges.tolist(), edges[1:].tolist(), texts):
                    own_ids, text = ids[a:e], (MARK + t.replace(" ", MARK) if t else "").encode()
                    if written(own_ids).tobytes() != text:
                        own_ids = anew(t)
                    parts.append(own_ids)
                    sizes.append(np.array([len(own_ids)]))
                    same.append(written(own_ids).tobytes() == text)
        sizes = np.concatenate(sizes) if sizes else np.zeros(0, np.int64)
        ids = pa.concat_arrays([c.flatten() for c in left.column("ids").chunks]) if len(left) else pa.array([], left.schema.field("ids").type.value_type)
        values = pa.array(np.concatenate([np.zeros(0, np.int32), *parts]), pa.int32())
        return pa.table([ids, pa.ListArray.from_arrays(pa.array(np.r_[0, np.cumsum(sizes)].astype(np.int32)), values), pa.array(sizes, pa.int64()), pa.array(same, pa.bool_())], names=["id", "ids", "n_tokens", "round_trip"])

    out = bodies.groupBy("b").cogroup(answers.groupBy("b")).applyInArrow(finish, f"id {kind}, ids array<int>, n_tokens long, round_trip boolean")
    return out.withColumnRenamed("id", id_col)


def decode(encoded: DataFrame, pieces: PieceTable, ids_col: str = "ids", text_col: str = "decoded") -> DataFrame:
    """Adds the text of ``ids``: pieces joined, bytes read as UTF-8, the mark as a space, the first space dropped.

    Null ids give null, none give an empty text; ids outside the table and control pieces add nothing; byte
    runs that are not UTF-8 become replacement characters.
    """
    where = [b"" if k == 2 else p.encode() for p, k in zip(pieces.pieces, pieces.kinds)]
    for b, i in enumerate(pieces.byte_ids):
        where[i] = bytes([b])

    @F.pandas_udf("string")
    def text(ids: pd.Series) -> pd.Series:
        def one(x):
            if x is None:
                return None
            t = b"".join(where[i] for i in x if i is not None and 0 <= i < len(where)).decode("utf-8", "replace").replace(MARK, " ")
            return t[1:] if t.startswith(" ") else t

        return ids.map(one, na_action=None)

    return encoded.withColumn(text_col, text(F.col(ids_col)))


def op3_sentencepiece(spark, sf_dir: str) -> DataFrame:
    """doc_id, ids, n_tokens, round_trip for every row of documents."""
    return encode(table(spark, sf_dir, "documents"), PieceTable.load())
