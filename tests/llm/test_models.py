import collections
import json
import math
import random
import zlib

import numpy as np
import pytest

from coverblocks.llm.decontaminate import align, contaminated, plain_words
from coverblocks.llm.html_text import _Features, blocks, drawn_page, extract_main_text, fit_labeller, landmark_labels
from coverblocks.llm.mixing import score_texts, tokens_of
from coverblocks.llm.pieces import MARK, Cutter, PieceTable, decode, encode
from coverblocks.llm.text import raw
from coverblocks.llm.tool_chat import DRAWN_SCHEMAS, canonical, drawn_calls, link_tool_calls, op1_tool_calls, parsed, violations
from coverblocks.llm.toxicity import TextCNN, fit_toxicity, score_toxicity

SMALL, MIDDLE = "/root/testdata/sf0.001", "/root/testdata/sf0.01"
DOCS = "doc_id long, text string"


def brute_align(p, q):
    best = 0
    h = [[0] * (len(q) + 1) for _ in range(len(p) + 1)]
    for i in range(1, len(p) + 1):
        for j in range(1, len(q) + 1):
            h[i][j] = max(0, h[i - 1][j - 1] + (2 if p[i - 1] == q[j - 1] else -1), h[i - 1][j] - 1, h[i][j - 1] - 1)
            best = max(best, h[i][j])
    return best


def test_alignment_against_the_full_matrix():
    r = random.Random(1)
    for _ in range(60):
        p, q = ([r.randrange(6) for _ in range(r.randint(1, 25))] for _ in range(2))
        assert align(np.array(p), np.array(q))[0] == brute_align(p, q)


def test_decontamination_finds_exact_and_edited_copies_only(spark):
    r = random.Random(2)
    word = lambda: "".join(r.choice("abcdefgh") for _ in range(5))
    items = [(k, " ".join(word() for _ in range(30))) for k in range(8)]
    say = lambda n: " ".join(word() for _ in range(n))

    def edited(t):
        w = t.split()
        return " ".join(x if k % 6 else word() for k, x in enumerate(w))

    docs = [(1, f"{say(50)} {items[3][1].upper()}! {say(20)}"), (2, f"{say(80)} {edited(items[4][1])} {say(5)}"), (3, say(300)), (4, f"{say(20)} {' '.join(items[5][1].split()[:6])} {say(30)}"), (5, None), (6, ""), (None, items[0][1]), (7, items[1][1] + " " + items[2][1])]
    docs.append(docs[0])
    got = {(x["doc_id"], x["item_id"]): x for x in contaminated(spark.createDataFrame([(i, t, "c") for i, t in docs], "doc_id long, text string, score string"), spark.createDataFrame([*items, (20, None), (21, "too short"), (None, "null id")], "item_id long, text string")).collect()}
    assert set(got) == {(1, 3), (2, 4), (None, 0), (7, 1), (7, 2)}
    assert got[1, 3]["score"] == 1.0 and (got[1, 3]["start"], got[1, 3]["stop"]) == (50, 80) and 0.5 <= got[2, 4]["score"] < 1
    assert contaminated(spark.createDataFrame([], DOCS), spark.createDataFrame(items, "item_id long, text string")).count() == 0
    assert contaminated(spark.createDataFrame(docs, DOCS), spark.createDataFrame([], "item_id long, text string")).count() == 0


def test_decontamination_against_all_pairs(spark):
    docs, items = (spark.read.parquet(f"{MIDDLE}/{t}.parquet") for t in ("documents", "benchmark"))
    got = {(x["doc_id"], x["item_id"]) for x in contaminated(docs, items).collect()}
    words = {x["item_id"]: plain_words(x["text"]) for x in items.collect()}
    want = set()
    for x in docs.collect():
        w = plain_words(x["text"])
        grams = {tuple(w[k : k + 2]) for k in range(len(w) - 1)}
        for i, q in words.items():
            if sum(tuple(q[k : k + 2]) in grams for k in range(len(q) - 1)) >= len(q) // 4:
                code: dict = {}
                a, b = (np.array([code.setdefault(v, len(code)) for v in s]) for s in (q, w))
                if align(a, b)[0] >= len(q):
                    want.add((x["doc_id"], i))
    assert got == want and got


def toy_toxic(n=600, seed=3):
    r = random.Random(seed)
    word = lambda: "".join(r.choice("abcdefgh") for _ in range(4))
    rows = []
    for i in range(n):
        w = [word() for _ in range(r.randint(3, 80))]
        y = int(r.random() < 0.3)
        if y:
            w[r.randrange(len(w))] = r.choice(["zzbad", "zzworse", "qqvile"])
        rows.append((i, " ".join(w), "en" if i % 2 else None, y))
    return rows


def test_toxicity_held_out_and_odd_rows(spark):
    rows = toy_toxic()
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string, toxic int")
    model = fit_toxicity(df.drop("toxic"), df.select("doc_id", "toxic"))
    more = spark.createDataFrame([(9001, None, None, "x"), (9002, "", "de", "x"), (9003, "ok " * 40_000 + "zzbad", "en", "x"), (None, "zzbad", "en", "x")], "doc_id long, text string, lang string, toxicity string")
    held = [x for x in score_toxicity(df, model).collect() if zlib.crc32(str(x["doc_id"]).encode()) % 3 == 1]
    right = sum((x["toxicity"] >= 0.7) == bool(x["toxic"]) for x in held) / len(held)
    assert right > 0.95
    odd = score_toxicity(more, model).collect()
    got = {x["doc_id"]: x["toxicity"] for x in odd}
    assert got[9001] == got[9002] and got[9003] > 0.7 and got[None] > 0.7 and all(0 <= v <= 1 for v in got.values())
    alone = [model.scores([t])[0] for t in ("ok", "", "zzbad fine", None)]
    assert np.allclose(model.scores(["ok", "", "zzbad fine", None]), alone, atol=1e-5)  # neighbours in a batch do not matter
    empty = spark.createDataFrame([], "doc_id long, text string, lang string")
    assert score_toxicity(empty, model).count() == 0
    fit_toxicity(empty, spark.createDataFrame([], "doc_id long, toxic int"))


def test_gradient_of_the_classifier_lowers_the_loss():
    rows = toy_toxic(200, 5)
    y = np.array([r[3] for r in rows], np.float32)
    m = TextCNN().fit([r[1] for r in rows], y, [r[2] for r in rows])
    s = np.clip(m.scores([r[1] for r in rows]), 1e-6, 1 - 1e-6)
    assert -(y * np.log(s) + (1 - y) * np.log(1 - s)).mean() < 0.35


def test_html_blocks():
    page = "<html><head><title>t</title></head><body><p>a &amp; b<br>c<p><b>d\n e</b><script>x<p></script><div class='Ad Box'>f</div><!-- g --><ul><li>h<li>i</ul>j < k"
    assert [t for _, t, _ in blocks(page)] == ["a & b c", "d e", "f", "h", "i", "j < k"]
    assert ("div", "class:ad", "class:box") == blocks(page)[2][0][-3:]
    assert blocks(None) == blocks("") == []


def test_html_extraction_on_pages_and_drawn_layouts(spark):
    pages = spark.read.parquet(f"{SMALL}/pages.parquet")
    model = fit_labeller(pages, drawn=250)
    for x in extract_main_text(pages, model).join(pages.select("page_id", "html"), "page_id").collect():
        seq = blocks(x["html"])
        assert x["text"] == "\n".join(t for (_, t, _), k in zip(seq, landmark_labels(seq)) if k) and x["n_chars"] == len(x["text"])
    r, feats = np.random.default_rng(77), _Features()
    seqs = [s for s in (blocks(drawn_page(r)) for _ in range(120)) if s]
    labels = [landmark_labels(s) for s in seqs]
    got = model.label([feats.page(s) for s in seqs])
    assert np.mean(np.concatenate([a == b.astype(bool) for a, b in zip(got, labels)])) > 0.9
    odd = spark.createDataFrame([(1, None, "u"), (2, "", "u"), (3, "<p>" * 5000 + "x", "u"), (3, "<nav>a</nav>", "u")], "page_id long, html string, text string")
    assert {x["page_id"] for x in extract_main_text(odd, model).collect()} == {1, 2, 3}
    assert extract_main_text(spark.createDataFrame([], "page_id long, html string"), model).count() == 0


@pytest.fixture(scope="module")
def pieces():
    return PieceTable.load()


def brute_viterbi(text, pieces):
    at = {p: i for i, (p, k) in enumerate(zip(pieces.pieces, pieces.kinds)) if k == 0}
    if not text:
        return []
    s = MARK + text.replace(" ", MARK)
    best, longest, unknown = [(0.0, 0, None)], pieces.longest, pieces.unknown_score
    for j in range(1, len(s) + 1):
        top = None
        for n in range(min(longest, j), 0, -1):
            i = at.get(s[j - n : j])
            if i is None and n > 1:
                continue
            c = best[j - n][0] + (pieces.scores[i] if i is not None else unknown)
            if top is None or c > top[0]:
                top = (c, n, i)
        best.append(top)
    out, j, spelled = [], len(s), pieces.byte_ids
    while j:
        _, n, i = best[j]
        out.append([i] if i is not None else [spelled[b] for b in s[j - n : j].encode()])
        j -= n
    return [i for x in reversed(out) for i in x]


def test_pieces_against_brute_viterbi_and_round_trip(spark, pieces):
    texts = ["Hello  world\n x", None, "", " ", "ﬁ 🎉 日本語テキスト \t\n\n ", "a" * 700, "Ünïcödé x\x00y", "of the and  the", "same", "same"]
    r = random.Random(4)
    texts += ["a" * 9000, "x " + "".join(r.choice("ethranoisdlu") for _ in range(20_000)) + " y", "日本" * 1500]
    texts += [x["text"] for x in spark.read.parquet(f"{SMALL}/documents.parquet").limit(25).collect()]
    rows = [(None if i == 3 else i, t, "clash") for i, t in enumerate(texts)]
    df = spark.createDataFrame(rows, "doc_id long, text string, ids string")
    for head in (50, 100_000):
        got = decode(encode(df, pieces, head=head), pieces).collect()
        assert len(got) == len(texts)
        for x in got:
            t = texts[3 if x["doc_id"] is None else x["doc_id"]]
            assert list(x["ids"]) == brute_viterbi(t, pieces) and x["n_tokens"] == len(x["ids"])
            assert x["round_trip"] and x["decoded"] == (t or "")
    assert encode(spark.createDataFrame([], DOCS), pieces).count() == 0


def test_pieces_left_out_change_no_path(pieces):
    small = pieces.useful()
    r = random.Random(9)
    for _ in range(200):
        t = "".join(r.choice("theranding ofit,.é") for _ in range(r.randint(1, 30)))
        assert brute_viterbi(t, pieces) == brute_viterbi(t, small)
        edge, first, joined, keys = Cutter(small).many([t, "", t])
        s = [joined[a:e] for a, e in zip(edge, edge[1:])]
        assert "".join(s) == joined and first[-1] == len(s) and Cutter(small)(t) * 2 == s
        assert len({*zip(s, keys.tolist())}) == len({*s}) == len({*keys.tolist()})


def test_pieces_survive_equal_keys_of_different_segments(spark, pieces, monkeypatch):
    small = pieces.useful()
    monkeypatch.setattr(PieceTable, "useful", lambda self: small)
    monkeypatch.setattr("coverblocks.llm.pieces.KEY_BITS", 12)
    texts = [x["text"] for x in spark.read.parquet(f"{SMALL}/documents.parquet").limit(12).collect()]
    df = spark.createDataFrame([(i, t) for i, t in enumerate(texts)], "doc_id long, text string")
    for x in encode(df, pieces, head=30).collect():
        assert list(x["ids"]) == brute_viterbi(texts[x["doc_id"]], pieces) and x["round_trip"]


def test_mixing_base_scores_and_learning(spark):
    docs = spark.read.parquet(f"{MIDDLE}/documents.parquet").select("doc_id", "text").limit(300).collect()
    rows = [(x["doc_id"], x["text"], 1) for x in docs] + [(9001, None, 1), (9002, "", 1), (9002, "", 1), (None, "the of the", 1)]
    df = spark.createDataFrame(rows, "doc_id long, text string, score int")
    from pyspark.sql import functions as F

    held = F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5 == 1
    got = score_texts(df, F.coalesce(~held, F.lit(True))).collect()
    assert len(got) == len(rows)
    c = collections.Counter(w for i, t, _ in rows if i is None or zlib.crc32(str(i).encode()) % 5 != 1 for w in tokens_of(t))
    n, v = sum(c.values()), len(c)
    by = {i: t for i, t, _ in rows}
    for x in got:
        t = tokens_of(by[x["doc_id"]])
        assert x["n_tokens"] == len(t) and x["n_known"] == sum(c[w] > 0 for w in t) and x["train_tokens"] == n
        assert abs(x["base_score"] - sum(math.log10((c[w] + 0.5) / (n + 0.5 * (v + 1))) for w in t)) < 1e-6 * len(t)
        assert x["score"] < 0 and x["bits_per_byte"] > 0
    total = lambda k: sum(x[k] for x in got)
    assert total("score") > 1.6 * total("base_score")  # small tables favour the base; far from chance all the same
    assert total("score") / math.log10(2) > -4.0 * sum(len(raw(t)) + 1 for t in by.values())
    assert score_texts(spark.createDataFrame([], DOCS), F.lit(True)).count() == 0


def test_a_bit_has_probability_one_in_all():
    from coverblocks.llm.mixing import CELLS, GATES, Coder, fit_mixer

    texts = ["the cat sat on the mat", "the dog sat on the log"] * 5
    c = collections.Counter(w for t in texts for w in tokens_of(t))
    coder = Coder.build([(w, k) for w, k in c.items() if k > 5], sum(c.values()), 1 << 14)
    m = fit_mixer(coder, np.zeros((coder.tables, coder.slots, 2), np.uint16), texts)
    assert m.losses.shape == (GATES, CELLS, 2) and np.allclose((10 ** m.losses.astype(float)).sum(axis=2), 1, atol=1e-4)


def test_tool_calls(spark):
    schema = {"add": {"type": "object", "required": ["a"], "properties": {"a": {"type": "integer", "minimum": 0}, "b": {"type": ["string", "null"], "enum": ["x", None]}}, "additionalProperties": False}}
    calls = [(1, "c1", 0, "add", '{"b": "x", "a": 1}', []), (1, "c2", 2, "add", '{"a": -1, "z": 2}', ["c1"]), (1, "c2", 9, "add", "{}", []), (2, "c1", 0, "add", "{not json", ["c9"]), (3, "x", 0, "add", '{"a": 1}', ["y"]), (3, "y", 1, "add", '{"a": 1}', []), (4, "p", 0, "nope", None, ["q"]), (4, "q", 0, "add", '{"a": true}', ["p"]), (5, None, 0, "add", "{}", [])]
    results = [(1, "c1", 1, "é"), (1, "c1", 3, "later"), (9, "lone", 0, None)]
    got = {(x["conv_id"], x["call_id"]): x for x in link_tool_calls(spark.createDataFrame(calls, "conv_id long, call_id string, turn long, name string, arguments string, needs array<string>"), spark.createDataFrame(results, "conv_id long, call_id string, turn long, content string"), schema).collect()}
    assert len(got) == 8
    a = got[1, "c1"]
    assert (a["status"], a["valid"], a["n_results"]) == ("answered", True, 2)
    assert a["json"] == '{"call":{"arguments":{"a":1,"b":"x"},"name":"add","needs":[]},"id":"c1","result":"é","turn":0}'
    assert got[1, "c2"]["errors"] == ["$.a: too small", "$.z: not allowed"] and got[1, "c2"]["n_calls"] == 2
    assert got[2, "c1"]["errors"] == ["$: not JSON"] and got[9, "lone"]["status"] == "orphan"
    assert got[3, "y"]["level"] == 0 and got[3, "x"]["level"] == 1
    assert got[4, "p"]["level"] is None and "needs form a cycle" in got[4, "q"]["errors"] and "$.a: not integer" in got[4, "q"]["errors"]
    for x in got.values():
        assert canonical(json.loads(x["json"])) == x["json"]
    assert violations([1, "a"], {"type": "array", "items": {"type": "integer"}}) == ["$[1]: not integer"]


def test_pipeline_stages(spark):
    import corpus_pipeline as p

    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    before = {x["doc_id"]: x["text"] for x in docs.collect()}
    for name, stage in p.STAGES[:4]:
        out = stage(spark, docs, SMALL)
        assert out.columns == docs.columns, name
        kept = {x["doc_id"] for x in out.collect()}
        assert kept <= set(before) and len(kept) > 0.7 * len(before), name
    copies = {}
    for i, t in before.items():
        copies.setdefault(t, []).append(i)
    left = {x["doc_id"] for x in p.drop_near_copies(spark, docs, SMALL).collect()}
    assert all(len(set(v) & left) <= 1 for v in copies.values())
    last = p.run(spark, SMALL)
    assert last.columns == ["doc_id", "ids", "n_tokens", "round_trip"] and last.where("NOT round_trip").count() == 0 and last.count() > 100


def test_queries_against_sql(spark):
    from coverblocks.llm import queries
    from conftest import against_duckdb

    for name, sql in queries.oracle_sql().items():
        against_duckdb(spark, queries.queries()[name], sql, SMALL)
    assert [n.split("_")[0] for n in queries.queries()] == [f"op{i}" for i in range(1, 11)]


def sound(name, text):
    """Whether a drawn tool's arguments hold, spelled out by hand."""
    try:
        v = json.loads(text or "", parse_constant=lambda c: 1 / 0)
    except (ValueError, ZeroDivisionError):
        return False
    if name == "search":
        return set(v) == {"query", "limit"} and isinstance(v["query"], str) and 1 <= len(v["query"]) <= 40 and type(v["limit"]) is int and 1 <= v["limit"] <= 50
    if name == "convert":
        return isinstance(v.get("values"), list) and all(type(x) in (int, float) and x >= 0 for x in v["values"]) and v.get("unit", "m") in ("m", "km")
    return False


def plain_links(calls, results):
    low = lambda *xs: tuple((x is not None, x) for x in xs)
    groups = collections.defaultdict(lambda: ([], []))
    for c in calls:
        if c["conv_id"] is not None and c["call_id"] is not None:
            groups[c["conv_id"], c["call_id"]][0].append(c)
    for r in results:
        if r["conv_id"] is not None and r["call_id"] is not None:
            groups[r["conv_id"], r["call_id"]][1].append(r)
    first = {k: min(cs, key=lambda c: low(c["turn"], c["name"], c["arguments"])) for k, (cs, _) in groups.items() if cs}
    needs = {k: {(k[0], n) for n in c["needs"] if (k[0], n) in first} for k, c in first.items()}
    ahead = {k[0] for k, ns in needs.items() if any(first[n]["turn"] >= first[k]["turn"] for n in ns)}
    level = {k: 0 for k in first if k[0] not in ahead}
    left = {k for k in first if k[0] in ahead}
    step = 0
    while ready := {k for k in left if not needs[k] & left}:
        level |= dict.fromkeys(ready, step)
        left -= ready
        step += 1
    out = {}
    for k, (cs, rs) in groups.items():
        c, r = first.get(k), min(rs, key=lambda r: low(r["turn"], r["content"])) if rs else None
        ok = bool(c) and k in level and sound(c["name"], c["arguments"])
        out[k] = ("orphan" if not c else "answered" if r else "unanswered", ok, level.get(k) if c else None, len(cs), len(rs), (c or r)["turn"], r and r["content"])
    return out


def test_drawn_tool_calls_against_a_plain_version(spark):
    turns = spark.read.parquet(f"{SMALL}/conversations.parquet")
    calls, results = (x.collect() for x in drawn_calls(turns))
    want = plain_links(calls, results)
    got = op1_tool_calls(spark, SMALL).collect()
    assert len(got) == len(want)
    for x in got:
        doc = json.loads(x["json"])
        assert (x["status"], x["valid"], x["level"], x["n_calls"], x["n_results"], x["turn"], doc.get("result")) == want[x["conv_id"], x["call_id"]]
        assert x["json"] == canonical(doc) and x["valid"] == (not x["errors"] and x["n_calls"] > 0)
    assert {x["status"] for x in got} == {"orphan", "answered", "unanswered"} and len({x["level"] for x in got}) > 2


def test_odd_arguments(spark):
    calls = [("c", "a", 0, "search", '{"query":"x","limit":NaN}'), ("c", "b", 1, "search", '{"query":"\\ud800","limit":1}'), ("c", "d", 2, "search", "[" * 20_000), ("c", "e", 3, "search", '{"query":"y","limit":1e999}'), ("c", "f", 4, "search", '{"query":"' + "[" * 30 + '","limit":2}')]
    df = spark.createDataFrame([(*c, [], "clash") for c in calls], "conv_id string, call_id string, turn int, name string, arguments string, needs array<string>, status string")
    none = spark.createDataFrame([], "conv_id string, call_id string, turn int, content string")
    got = {x["call_id"]: x for x in link_tool_calls(df, none, DRAWN_SCHEMAS).collect()}
    assert {k: x["valid"] for k, x in got.items()} == {"a": False, "b": True, "d": False, "e": False, "f": True}
    assert json.loads(got["b"]["json"])["call"]["arguments"]["query"] == "\ud800" and json.loads(got["d"]["json"])["call"]["arguments"] == "[" * 20_000
    assert link_tool_calls(df.limit(0), none, DRAWN_SCHEMAS).count() == 0
    for text in ("NaN", "1e400", "[" * 101 + "]" * 101, "{", ""):
        with pytest.raises(ValueError):
            parsed(text)


def test_every_contaminated_row_has_its_row(spark):
    items = spark.createDataFrame([(1, "alpha beta gamma"), (2, "one two three four five six seven"), (2, "red orange yellow green blue indigo violet"), (3, "..."), (None, "x y z u v")], "item_id long, text string")
    rows = [(7, "we saw alpha beta gamma there"), (7, "and again Alpha, beta gamma!"), (None, "one two three four five six seven"), (None, "one two three four five six seven"), (8, "red orange yellow green blue indigo violet " * 2), (9, "alpha beta delta gamma"), (10, None), (11, "")]
    got = contaminated(spark.createDataFrame(rows, "doc_id long, text string"), items).collect()
    key = lambda x: (x is None, x)
    assert sorted(((x["doc_id"], x["item_id"]) for x in got), key=lambda p: (key(p[0]), p[1])) == [(7, 1), (7, 1), (8, 2), (None, 2), (None, 2)]
    assert all(x["score"] == 1 for x in got)


def test_near_copies_stage_keeps_rows_that_repeat_an_id(spark):
    import corpus_pipeline

    r = random.Random(3)
    say = lambda n: " ".join("".join(r.choice("abcdefghij") for _ in range(5)) for _ in range(n))
    a, b, c = say(60), say(60), say(60)
    rows = [(5, a), (5, b), (5, b), (3, a + " end"), (9, c), (None, c), (None, c), (4, None), (6, "")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = corpus_pipeline.drop_near_copies(spark, docs, SMALL)
    assert got.columns == docs.columns
    assert sorted(((x["doc_id"], x["text"]) for x in got.collect()), key=str) == sorted([(3, a + " end"), (5, b), (9, c), (None, c), (None, c), (4, None)], key=str)
    assert corpus_pipeline.drop_near_copies(spark, docs.limit(0), SMALL).count() == 0


def test_blocks_of_hostile_pages_take_time_in_proportion():
    import time

    for page in ("<div>x" * 50_000, "<a " * 50_000, '<a "' * 50_000, "<b>" * 50_000 + "</i>" * 50_000, "<ul><li>x" * 30_000):
        began = time.time()
        blocks(page)
        assert time.time() - began < 20
    assert [t for _, t, _ in blocks("<p>a < b</p><p>c<em")] == ["a < b", "c"]
    assert [t for _, t, _ in blocks("<p class='x>a</p><p>b</p>")] == ["a", "b"]


def test_the_toxicity_fit_codes_each_text_once(monkeypatch):
    """Pipeline, toxicity: the words of all texts and a tuple for each stayed on the driver, held rows were split anew in every epoch."""
    import numpy as np

    from coverblocks.llm import toxicity

    r = np.random.default_rng(1)
    texts = [" ".join(f"w{k}" for k in r.integers(0, 50, 12)) + (" bad" if i % 2 else "") for i in range(240)]
    seen, plain = [], toxicity.plain_words
    monkeypatch.setattr(toxicity, "plain_words", lambda t: seen.append(t) or plain(t))
    model = toxicity.TextCNN().fit(texts, np.arange(240) % 2 * np.float32(1), ["en"] * 240)
    assert len(seen) == len(texts)
    words = [np.array([1, 2]), np.zeros(0, np.int64)]
    codes = toxicity._Codes()
    assert [codes[w] for w in plain("bad w1")] == [1, 2]
    assert np.array_equal(model.scores(["bad w1", None]), model._coded_scores(words, codes.table()))
