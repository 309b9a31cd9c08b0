"""The mixer of op5 learns from every training row."""

import numpy as np


def test_mixer_counts_hold_every_bit(spark):
    from coverblocks.llm.mixing import GATES, Coder, _groups, context_counts, fit_cells, fit_mixer, mixer_counts, tokens_of

    texts = [" ".join(f"w{(i * j) % 17}" for j in range(1 + i % 9)) for i in range(400)]
    docs = spark.createDataFrame([(t,) for t in texts], "text string").repartition(5)
    words: dict = {}
    for t in texts:
        for w in tokens_of(t):
            words[w] = words.get(w, 0) + 1
    coder = Coder.build([(w, c) for w, c in words.items() if w != b"w3"], sum(words.values()), 1 << 14)
    counts = context_counts(docs, "text", coder)
    cells = mixer_counts(docs, "text", coder, counts)
    bits = sum(len(bit) for _, g in _groups(texts) for _, _, bit, _ in coder.events(g)[3])
    assert int(cells.sum()) == bits  # more than 200 rows, and none left out
    assert np.array_equal(fit_cells(cells).losses, fit_mixer(coder, counts, texts).losses)
    assert len(cells) == GATES


def test_own_document_is_taken_out():
    from coverblocks.llm.mixing import _others, packed_table

    counts = np.zeros((8, 2), np.uint16)
    counts[3] = (5, 2)
    slots, bit, doc = np.array([3, 3, 3]), np.array([0, 0, 1], np.uint8), np.array([0, 0, 1], np.int64)
    want = packed_table(np.array([[3, 2], [3, 2], [5, 1]]))
    assert np.abs(_others(counts, slots, bit, doc).astype(int) - want.astype(int)).max() <= 4


def test_own_bits_are_taken_out_document_by_document():
    """own counts went through hash tables of whole groups. Against a plain count, with a document that has more bits than 16 hold."""
    from coverblocks.llm.mixing import _pairs, _rest

    r = np.random.default_rng(3)
    counts = r.integers(0, 65536, (64, 2)).astype(np.uint16)
    counts[5] = (65535, 2)
    for size, wide in ((40, np.uint32), (0, np.uint32), (70_000, np.uint64)):
        slots = np.r_[r.integers(0, 64, 100), np.full(size, 5), r.integers(0, 64, 30)].astype(np.uint32)
        bit, edges = r.integers(0, 2, len(slots)).astype(np.uint8), np.array([0, 0, 60, 100 + size, len(slots)])
        if size > 65536:
            bit[100 : 100 + size] = 0
        scratch = np.zeros(64, wide)
        got = _rest(_pairs(counts), slots, bit, edges, scratch).view(np.uint16).reshape(-1, 2)
        for a, b in zip(edges[:-1], edges[1:]):
            own = np.zeros((64, 2), np.int64)
            np.add.at(own, (slots[a:b], bit[a:b]), 1)
            assert np.array_equal(got[a:b], np.maximum(counts[slots[a:b]].astype(np.int64) - own[slots[a:b]], 0))
        assert not scratch.any()


def test_cells_of_long_and_empty_texts():
    """cells of the mixer against a plain count over documents, each without its own bits."""
    from coverblocks.llm.mixing import _LEVEL_OF, CONTEXTS, GATES, LEVELS, Coder, _add_cells, _groups, packed_table

    r = np.random.default_rng(4)
    texts = [None, "", "a", *(" ".join(f"w{i}" for i in r.integers(0, 40, n)) for n in (3, 50, 900)), "a b " * 40_000]
    coder = Coder.build([(b"", 7), (b"a", 9), *((f"w{i}".encode(), 5) for i in range(30))], 300, 1 << 14)
    counts = r.integers(0, 12, (coder.tables, coder.slots, 2)).astype(np.uint16)
    got = np.zeros(2 * GATES * LEVELS**CONTEXTS, np.int64)
    _add_cells(got, coder, counts, texts)
    want = np.zeros_like(got)
    for _, group in _groups(texts, 1):  # each text by itself
        for level, slots, bit, _ in coder.events(group)[3]:
            cell, seen = 0, []
            for k, s in enumerate(slots):
                own = np.zeros((coder.slots, 2), np.int64)
                np.add.at(own, (s, bit), 1)
                v = packed_table(np.maximum(counts[level * CONTEXTS + k].astype(np.int64) - own, 0))[s]
                cell, seen = cell * LEVELS + _LEVEL_OF[(v >> 2).astype(int) + 8192], [*seen, v & 3]
            gate = seen[1].astype(int) * 3 + np.minimum(seen[2], 2) + 12 * level
            np.add.at(want, 2 * (gate * LEVELS**CONTEXTS + cell) + bit, 1)
    assert got.sum() == want.sum()
    assert np.abs(got - want).sum() <= got.sum() // 1000  # logarithms of quotients and of counts may round apart
