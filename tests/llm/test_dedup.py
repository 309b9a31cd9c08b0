import hashlib
import random
import re

import numpy as np
import pytest
import xxhash

from coverblocks.llm.exact_dedup import exact_duplicates
from coverblocks.llm.line_dedup import drop_repeated_chunks
from coverblocks.llm.simhash import block_choices, near_duplicates, permuted, redundant, trie_links
from coverblocks.llm.substrings import remove_repeats

WORD = re.compile(r"[^\x20\x09-\x0D]+")
DOCS = "doc_id long, text string"


def fold(t):
    return re.sub("[A-Z]", lambda m: m[0].lower(), t or "")


def corpus(seed=1, n=60):
    """Random texts with copies, near copies, shared passages, nulls, blanks and a long one."""
    r = random.Random(seed)
    word = lambda: "".join(r.choice("abcdefé") for _ in range(r.randint(1, 4)))
    passage = " ".join(word() for _ in range(40))
    rows = []
    for i in range(n):
        t = " ".join(word() for _ in range(r.randint(0, 60)))
        if i % 4 == 1:
            t = rows[r.randrange(len(rows))][1]
        elif i % 4 == 2:
            t = f"{t}\n{passage}\t{word()}"
        rows.append((i, t))
    rows += [(n, None), (n + 1, ""), (n + 2, " \n "), (n + 3, "Word"), (n + 4, "wORD"), (n + 5, "x " * 30_000), (n + 5, "x " * 30_000)]
    r.shuffle(rows)
    return rows


def test_exact_dedup_state_and_ties(spark, tmp_path):
    rows = corpus() + [(None, "word")]
    path = str(tmp_path / "d")
    spark.createDataFrame([(i, t, "clash") for i, t in rows], "doc_id long, text string, keep_id string").repartition(3).write.parquet(path)
    got = exact_duplicates(spark, path, options={"maxFilesPerTrigger": 1}).collect()
    groups = {}
    for i, t in rows:
        groups.setdefault(fold(t), []).append(i)
    assert len(got) == len(rows)
    seen = {}
    for r in got:
        same = next(g for t, g in groups.items() if hashlib.sha256(t.encode()).hexdigest() == r["text_sha256"])
        best = max((i for i in same if i is not None), default=None)
        assert r["doc_id"] in same and r["keep_id"] == best and r["group_size"] == len(same)
        seen.setdefault(r["text_sha256"], []).append(r["kept"])
    assert all(sum(k) == 1 for k in seen.values())


def test_exact_dedup_goes_on_from_its_checkpoint(spark, tmp_path):
    from coverblocks.llm.exact_dedup import current_state, run_stream

    path, own = str(tmp_path / "d"), str(tmp_path / "state")
    spark.createDataFrame([(1, "a"), (2, "b")], DOCS).write.parquet(path)
    run_stream(spark, path, checkpoint=own)
    spark.createDataFrame([(3, "A")], DOCS).write.mode("append").parquet(path)
    run_stream(spark, path, checkpoint=own)
    state = sorted((r["keep_id"], r["n"]) for r in current_state(spark, own).collect())
    assert state == [(2, 1), (3, 2)]


def test_exact_dedup_empty(spark, tmp_path):
    path = str(tmp_path / "d")
    spark.createDataFrame([], DOCS).write.parquet(path)
    assert exact_duplicates(spark, path).count() == 0


def brute_fingerprint(t):
    w = WORD.findall(fold(t))
    s = [" ".join(w[i : i + 4]) for i in range(len(w) - 3)] or ([" ".join(w)] if w else [])
    h = [xxhash.xxh64_intdigest(x.encode(), 42) for x in s]
    return sum(1 << b for b in range(64) if sum(x >> b & 1 for x in h) * 2 > len(h)) if h else 0


def test_simhash_against_brute_force(spark):
    rows = corpus(2)
    df = spark.createDataFrame([(i, t, "clash") for i, t in rows], "doc_id long, text string, fp string")
    fps = {(i, t): brute_fingerprint(t) for i, t in rows}
    label = {k: k[0] for k in fps}
    while True:
        new = {k: min(v for m, v in label.items() if bin(fps[k] ^ fps[m]).count("1") <= 4) for k in fps}
        if new == label:
            break
        label = new
    for limit in (20_000, 4):
        got = near_duplicates(df, node_limit=limit).collect()
        assert len(got) == len(rows)
        want = sorted((i, fps[(i, t)], label[(i, t)]) for i, t in rows)
        assert sorted((r["doc_id"], r["fp"] % (1 << 64), r["component_id"]) for r in got) == want
    assert near_duplicates(spark.createDataFrame([], DOCS)).count() == 0


@pytest.mark.parametrize("spread", [0, 2, 30])
def test_trie_links_against_all_pairs(spread):
    r = np.random.default_rng(spread)
    base = r.integers(0, 2**63, 6, dtype=np.uint64)
    v = base[r.integers(0, 6, 300)]
    for _ in range(spread):
        v = v ^ (np.uint64(1) << r.integers(0, 64, len(v)).astype(np.uint64) * (r.random(len(v)) < 0.5))
    v = np.unique(v)
    label = trie_links(np.zeros(len(v), int), v, 4)
    want = np.arange(len(v))
    near = np.bitwise_count(v[:, None] ^ v[None, :]) <= 4
    while True:
        new = np.array([want[near[i]].min() for i in range(len(v))])
        if (new == want).all():
            break
        want = new
    assert (label == want).all()


def test_blocks_cover_every_pair_within_the_budget():
    r = np.random.default_rng(5)
    for n in (10, 1 << 22):
        for _ in range(20):
            a = r.integers(0, 2**63, 1, dtype=np.uint64)
            b = a.copy()
            for bit in r.choice(64, 4, replace=False):
                b ^= np.uint64(1) << np.uint64(bit)
            assert any((permuted(a, o) >> np.uint64(64 - k)) == (permuted(b, o) >> np.uint64(64 - k)) for o, k in block_choices(n, 4))


def test_tries_do_not_multiply_with_the_rows():
    """Pipeline, near_dedup: at 131,072 fingerprints 7 tries became 28, so five times the rows made twenty times the trie rows."""
    for budget in (4, 6):
        assert len({len(block_choices(n, budget)) for n in (100, 42_387, 212_178, 1_000_000)}) == 1
    assert [len(block_choices(1_000, k)) for k in (4, 6)] == [5, 28]


def test_redundant_keeps_one_of_each_group(spark):
    r = random.Random(3)
    word = lambda: "".join(r.choice("abcdefgh") for _ in range(5))
    base = [word() for _ in range(300)]
    edited = [*base[:150], "zz", *base[151:]]
    rows = [(5, " ".join(base)), (9, " ".join(edited)), (2, " ".join(base)), (7, " ".join(word() for _ in range(300))), (None, " ".join(base)), (11, ""), (12, None)]
    df = spark.createDataFrame(rows, DOCS)
    for limit in (10**6, 0):
        assert sorted(x["doc_id"] for x in redundant(df, group_limit=limit).collect()) == [5, 9, 12]


def brute_lines(rows, divisor):
    def h(line):
        return int(hashlib.md5(line.encode()).hexdigest()[:8], 16)

    chunks = []
    for i, t in rows:
        if t is None:
            continue
        ls, start = t.split("\n"), 0
        for k in range(len(ls)):
            if k == len(ls) - 1 or k > 0 and (h(ls[k - 1]) * 31 + h(ls[k])) % divisor == 0:
                if k > start:
                    chunks.append(("\n".join(ls[start : k + 1]), i, start, k))
                start = k + 1
    first, gone = {}, {}
    for body, i, a, e in sorted(chunks, key=lambda c: (c[1], c[2])):
        if body in first:
            gone.setdefault(i, set()).update(range(a, e + 1))
        else:
            first[body] = i
    return {i: None if t is None else "\n".join(x for k, x in enumerate(t.split("\n")) if k not in gone.get(i, ())) for i, t in rows}


def test_line_dedup_against_brute_force(spark):
    r = random.Random(4)
    lines = [f"line {k} é" for k in range(40)]
    rows = [(i, "\n".join(r.choice(lines) if r.random() < 0.3 else lines[(i + k) % 40] for k in range(r.randint(1, 30)))) for i in range(40)]
    rows += [(50, None), (51, ""), (52, "\n\n\n"), (53, "\n\n\n"), (54, "\n".join(lines * 200))]
    df = spark.createDataFrame([(i, t, 7) for i, t in rows], "doc_id long, text string, n_lines int")
    got = {r["doc_id"]: r["text"] for r in drop_repeated_chunks(df).collect()}
    assert got == brute_lines(rows, 3)
    assert drop_repeated_chunks(spark.createDataFrame([], DOCS)).count() == 0


def test_line_chunks_do_not_shift(spark):
    body = [f"passage line {k}" for k in range(30)]
    rows = [(1, "\n".join(["own a", *body])), (2, "\n".join(["own b", "own c", "own d", *body, "own e"]))]
    got = {r["doc_id"]: r for r in drop_repeated_chunks(spark.createDataFrame(rows, DOCS)).collect()}
    assert got[1]["n_removed"] == 0 and got[2]["n_removed"] >= 20
    plan = drop_repeated_chunks(spark.createDataFrame(rows, DOCS))._jdf.queryExecution().toString()
    assert "Python" not in plan and "Arrow" not in plan


def brute_passages(rows, words):
    """Lines of brute_lines, and runs of windows of two lines that stand earlier."""
    seen, kept = set(), {}
    chunked = {i: t for i, t in brute_lines(rows, 3).items()}
    for i, t in sorted(rows):
        ls = t.split("\n")
        late = []
        for k in range(len(ls) - 1):
            late.append((ls[k], ls[k + 1]) in seen)
            seen.add((ls[k], ls[k + 1]))
        gone, k = set(), 0
        while k < len(late):
            e = k
            while e < len(late) and late[e]:
                e += 1
            if e > k and len(" ".join(ls[k : e + 1]).split()) > words:
                gone |= set(range(k, e + 1))
            k = e + 1
        kept[i] = [x for k, x in enumerate(ls) if k not in gone]
    return kept, chunked


def test_every_planted_passage_goes(spark):
    """Passages of two to six lines in different documents: none of their lines is left in the later one; short ones stay."""
    r = random.Random(9)
    line = lambda n: " ".join(f"w{r.randrange(10**6)}" for _ in range(n))
    rows, planted, short = [], [], [line(4), line(4)]
    for i in range(60):
        passage = [line(27) for _ in range(2 + i % 5)]
        for k in range(2):
            rows.append((2 * i + k, "\n".join([*(line(9) for _ in range(r.randint(1, 6))), *passage, *(line(9) for _ in range(r.randint(1, 6)))])))
        planted.append((2 * i + 1, passage))
    rows += [(200 + k, "\n".join([line(9), *short, line(9), line(9)])) for k in range(3)]
    df = spark.createDataFrame([*rows, (300, "one"), (301, "one")], DOCS)
    got = {x["doc_id"]: x for x in drop_repeated_chunks(df, passage_words=50).collect()}
    texts = dict(rows)
    for i, passage in planted:
        assert got[i - 1]["text"] == texts[i - 1]
        assert not set(passage) & set(got[i]["text"].split("\n")), i
        assert got[i]["n_removed"] == len(passage)
    kept, chunked = brute_passages(rows, 50)
    for i, t in rows:
        assert got[i]["text"].split("\n") == [x for x in kept[i] if x in chunked[i].split("\n")]
    assert got[300]["text"] == got[301]["text"] == "one" and got[301]["n_removed"] == 0
    plan = drop_repeated_chunks(df, passage_words=50)._jdf.queryExecution().toString()
    assert "Python" not in plan and "Arrow" not in plan


def brute_windows(rows, w):
    first = {}
    words = {i: WORD.findall(t or "") for i, t in rows}
    for i, ws in words.items():
        for k in range(len(ws) - w + 1):
            g = tuple(ws[k : k + w])
            first[g] = min(first.get(g, i), i)
    out = {}
    for i, ws in words.items():
        gone = {k + j for k in range(len(ws) - w + 1) if first[tuple(ws[k : k + w])] < i for j in range(w)}
        kept = " ".join(x for k, x in enumerate(ws) if k not in gone)
        out[i] = (len(ws), len(gone), hashlib.sha256(kept.encode()).hexdigest(), kept)
    return out


def test_substrings_against_brute_force(spark):
    rows = [(i, t) for i, t in dict(corpus(6)).items()]
    df = spark.createDataFrame([(i, t, "clash") for i, t in rows], "doc_id long, text string, spans string")
    for window, until in ((13, 13), (5, None)):
        got = {r["doc_id"]: (r["n_words"], r["n_removed"], r["kept_sha256"], r["kept_text"]) for r in remove_repeats(df, window=window, until=until).collect()}
        assert got == brute_windows(rows, window)


def test_substring_ladder_reports_the_longest_length(spark):
    passage = " ".join(f"p{k}" for k in range(45))
    rows = [(1, passage + " own"), (2, "a b " + passage), (3, " ".join(f"q{k}" for k in range(45))), (None, passage), (4, None)]
    got = {r["doc_id"]: r for r in remove_repeats(spark.createDataFrame(rows, DOCS), window=5).collect()}
    assert (got[1]["longest"], got[2]["longest"], got[3]["longest"]) == (40, 40, 0)
    assert got[1]["n_removed"] == 0 and got[2]["n_removed"] == 45 == got[None]["n_removed"]
    assert [tuple(s) for s in got[2]["spans"]] == [(2, 47)]
    assert remove_repeats(spark.createDataFrame([], DOCS)).count() == 0


def test_the_query_climbs_the_whole_ladder(spark, monkeypatch, tmp_path):
    """the query stopped at 13 words. Lengths are held against plain counting, repeated ids too."""
    from coverblocks.llm import substrings

    base = " ".join(f"w{i}" for i in range(120))
    rows = [(1, base), (2, base + " tail"), (3, "x " + " ".join(base.split()[:60])), (4, " ".join(f"v{i}" for i in range(30))), (4, " ".join(f"v{i}" for i in range(30))), (5, "v0"), (None, base), (6, None)]
    df = spark.createDataFrame(rows, "doc_id long, text string")

    def most(i):
        words, out = [str(t or "").split() for _, t in rows], 0
        for length in (13, 26, 52, 104, 208):
            runs = lambda w: {tuple(w[j : j + length]) for j in range(len(w) - length + 1)}
            others = set().union(*[runs(w) for (d, _), w in zip(rows, words) if d != rows[i][0]])
            out = length if runs(words[i]) & others else out
        return out

    key = lambda x: (x[0] is None, x)
    got = sorted(((r["doc_id"], r["n_words"], r["longest"]) for r in substrings.remove_repeats(df).collect()), key=key)
    assert got == sorted(((d, len((t or "").split()), most(i)) for i, (d, t) in enumerate(rows)), key=key)
    assert {r["longest"] for r in substrings.remove_repeats(df, until=60).collect()} == {0, 52}
    df.write.parquet(f"{tmp_path}/documents.parquet")
    tried, fulls = [], substrings._ladder
    monkeypatch.setattr(substrings, "_ladder", lambda *a: tried.append(a[-1]) or fulls(*a))
    assert substrings.op8_substring_dedup(spark, str(tmp_path)).count() == len(rows) and tried == [None]


def test_near_copies_at_the_similarity_are_found(spark):
    """Planted pairs of similarity 0.8 to 0.9, where SimHash within 6 bits finds few, against all pairs."""
    from coverblocks.llm.simhash import shingle_hashes

    r = random.Random(8)
    rows = []
    for i in range(150):
        words = [f"w{r.randrange(10**6)}" for _ in range(200)]
        other = list(words)
        for at in r.sample(range(0, 200, 10), r.choice((2, 3, 4))):  # a changed word is in five shingles at most
            other[at] = f"x{r.randrange(10**6)}"
        rows += [(2 * i, " ".join(words)), (2 * i + 1, " ".join(other))]
    sets = {i: set(shingle_hashes(t, 5).tolist()) for i, t in rows}
    near = {2 * i + 1 for i in range(150) if len(sets[2 * i] & sets[2 * i + 1]) >= 0.8 * len(sets[2 * i] | sets[2 * i + 1])}
    got = {x["doc_id"] for x in redundant(spark.createDataFrame(rows, DOCS)).collect()}
    assert len(near) > 100 and got <= near and len(got) >= 0.99 * len(near)


def test_messages_of_the_substring_search_follow_the_input(spark, monkeypatch):
    """F of round 2, op8: with many shuffle partitions every bucket wrote to as many parts, in every round."""
    from coverblocks.llm import substrings

    rows = [(i, t) for i, t in dict(corpus(6)).items()]
    made, kept = [], substrings.materialize
    monkeypatch.setattr(substrings, "materialize", lambda df, tag: (out := kept(df, tag), made.append(out.count()))[0])
    before = spark.conf.get("spark.sql.shuffle.partitions")
    spark.conf.set("spark.sql.shuffle.partitions", "64")
    try:
        got = {r["doc_id"]: (r["n_words"], r["n_removed"], r["kept_sha256"], r["kept_text"]) for r in remove_repeats(spark.createDataFrame(rows, DOCS), window=5).collect()}
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", before)
    assert got == brute_windows(rows, 5)
    assert made and max(made) <= 8 * 8 + 4 * 8


def test_shingles_are_made_for_members_of_groups_only(spark):
    """Pipeline, near_dedup: shingles of all rows were made and shuffled, to be dropped in a join with the members."""
    from coverblocks.llm.simhash import marked_ids, shingle_sets

    docs = spark.createDataFrame([(i, f"a b c d e f{i}") for i in range(3000)] + [(None, "x"), (7, None)], DOCS)
    members = spark.createDataFrame([(i,) for i in range(0, 3000, 150)] + [(7,)], "id long")
    bits = marked_ids(members)
    assert len(bits) == 1 << 13 and 0 < np.unpackbits(bits).sum() <= 21
    got = shingle_sets(docs, "doc_id", "text", 5, members)
    assert sorted(r["id"] for r in got.collect()) == sorted([*range(0, 3000, 150), 7, 7])
    assert {len(r["grams"]) for r in got.where("id <> 7").collect()} == {2}
