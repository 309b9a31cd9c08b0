"""Main-text extraction: a recurrent labeller reads the leaf blocks of a page in both directions.

A page becomes a sequence of leaf blocks. Each has a vector of its tag path (tags, classes, ids and
roles of the ancestors, hashed), of its words (hashed) and of a few sizes. A bidirectional LSTM in
numpy sees the whole sequence before it labels any block. It is trained on the driver from a bounded
sample of pages and on drawn layouts, both labelled by the landmarks of the markup.
"""

from __future__ import annotations

import html as entities
import re
from collections import Counter

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from xxhash import xxh3_64_intdigest

from ..session import table

#: Pages from the table and drawn layouts that the fit uses at most.
SAMPLE_PAGES, DRAWN_PAGES = 300, 400
PATH_DIM, WORD_DIM, SIZES, HIDDEN = 96, 24, 5, 12
EPOCHS, BATCH, RATE = 10, 32, 0.02

# fixed values: element names of HTML
INLINE = frozenset("a abbr b bdi bdo big br cite code data del dfn em font i ins kbd label mark q rp rt ruby s samp small span strike strong sub sup time tt u var wbr".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
HIDDEN_TAGS = frozenset("head script style noscript template svg math iframe object audio video canvas title textarea select option".split())
RAW = frozenset("script style textarea title noscript".split())
CLOSES_P = frozenset("address article aside blockquote center details dialog dir div dl fieldset figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr main menu nav ol p pre search section table ul".split())
# end of fixed values
#: A tag without an end takes the rest of the page, as in a browser; one with an odd quote ends at the next bracket.
_TOKEN = re.compile(r"<!--.*?(?:-->|$)|<[!?][^>]*>|</([A-Za-z][^\s/>]*)[^>]*>|<(?=/?[A-Za-z])[^>]*\Z|<([A-Za-z][^\s/>]*)((?:\"[^\"]*\"|'[^']*'|[^'\">])*+)>|<([A-Za-z][^\s/>]*)([^>]*)>|([^<]+|<)", re.S)
_NAMES = re.compile(r"""\b(class|id|role)\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+))""", re.I)
_WORDS = re.compile(r"[A-Za-z]+")


def blocks(page) -> list[tuple[tuple[str, ...], str, int]]:
    """(path, text, characters inside links) of every visible leaf block, in page order; null has none.

    Character references are decoded, white space runs become one space, empty blocks are left out. A path holds
    each name of the elements around a block once. The work grows with the length of the page, however deep it is.
    """
    if not isinstance(page, str) or not page:
        return []
    out: list = []
    stack: list[tuple[str, tuple[str, ...]]] = []
    around: dict[str, int] = {}  # names of the open elements that are not inline, with how many hold each
    opened: Counter = Counter()
    text: list[str] = []
    link = linked = hidden = 0

    def flush():
        nonlocal text, linked
        if text:
            t = " ".join(entities.unescape("".join(text)).split())
            if t:
                out.append((tuple(around), t, linked))
            text, linked = [], 0

    def pop_to(i: int):
        nonlocal link, hidden
        gone = stack[i:]
        if any(tag not in INLINE for tag, _ in gone):
            flush()
        del stack[i:]
        for tag, names in gone:
            opened[tag] -= 1
            link -= tag == "a"
            hidden -= tag in HIDDEN_TAGS
            for x in names if tag not in INLINE else ():
                around[x] -= 1
                if not around[x]:
                    del around[x]

    at, size = 0, len(page)
    while at < size:
        m = _TOKEN.match(page, at)
        if m is None:  # an opening bracket without an end
            at += 1
            continue
        at = m.end()
        end, start, attrs, odd, more, words = m.groups()
        start, attrs = start or odd, attrs if start else more
        if words is not None:
            if not hidden:
                text.append(words)
                linked += len(words) if link else 0
        elif end is not None:
            end = end.lower()
            for i in () if not opened[end] else range(len(stack) - 1, -1, -1):
                if stack[i][0] == end:
                    pop_to(i)
                    break
        elif start is not None:
            tag = start.lower()
            if tag == "br":
                text.append(" ")
                continue
            if tag in CLOSES_P or tag in ("li", "dt", "dd", "tr", "td", "th"):
                same = ("p",) if tag in CLOSES_P else ("p", "li") if tag == "li" else ("p", "dt", "dd") if tag in ("dt", "dd") else ("p", "td", "th") if tag in ("td", "th") else ("p", "td", "th", "tr")
                for i in range(len(stack) - 1, -1, -1):
                    if stack[i][0] in same:
                        pop_to(i)
                        if tag != "tr" or not any(t in same for t, _ in stack):
                            break
                    elif stack[i][0] not in INLINE:
                        break
            if tag not in INLINE:
                flush()
            if tag in VOID or attrs.endswith("/") and tag not in RAW and tag not in CLOSES_P:
                continue
            if tag in RAW:
                close = re.compile(rf"</{tag}\s*>", re.I).search(page, at)
                at = close.end() if close else size
                continue
            names = [tag]
            for kind, a, b, c in _NAMES.findall(attrs):
                names += [f"{kind.lower()}:{w.lower()}" for w in re.split(r"[^A-Za-z]+", a or b or c) if w]
            stack.append((tag, tuple(names)))
            opened[tag] += 1
            link += tag == "a"
            hidden += tag in HIDDEN_TAGS
            for x in names if tag not in INLINE else ():
                around[x] = around.get(x, 0) + 1
    flush()
    return out


class _Features:
    def __init__(self):
        self.paths: dict = {}
        self.words: dict = {}

    def path(self, p: tuple[str, ...]) -> np.ndarray:
        v = self.paths.get(p)
        if v is None:
            v = np.zeros(PATH_DIM, np.float32)
            for x in set(p):
                v[xxh3_64_intdigest(x.encode(), 5) % PATH_DIM] = 1
                v[xxh3_64_intdigest(x.encode(), 6) % PATH_DIM] = 1
            if len(self.paths) < 50_000:
                self.paths[p] = v
        return v

    def word(self, w: str) -> int:
        k = self.words.get(w)
        if k is None:
            k = xxh3_64_intdigest(w.lower().encode("utf-8", "replace"), 8) % WORD_DIM
            if len(self.words) < 200_000:
                self.words[w] = k
        return k

    def page(self, seq) -> np.ndarray:
        out = np.zeros((len(seq), PATH_DIM + WORD_DIM + SIZES), np.float32)
        for i, (p, t, linked) in enumerate(seq):
            words = t.split()
            out[i, :PATH_DIM] = self.path(p)
            out[i, PATH_DIM : PATH_DIM + WORD_DIM] = np.bincount([self.word(w) for w in words], minlength=WORD_DIM) / (3 * len(words) ** 0.5)
            out[i, PATH_DIM + WORD_DIM :] = (np.log1p(len(t)) / 5, np.log1p(len(words)) / 4, min(1, linked / len(t)), t[-1] in ".!?", i / len(seq))
        return out


def _sigmoid(x):
    return 1 / (1 + np.exp(-np.clip(x, -30, 30)))


class BlockLabeller:
    """Bidirectional LSTM with one logistic unit; sequences of a batch are padded and masked."""

    def __init__(self, seed: int = 3):
        r = np.random.default_rng(seed)
        d = PATH_DIM + WORD_DIM + SIZES
        self.p = {}
        for k in "fb":
            self.p[f"x{k}"] = r.normal(0, d**-0.5, (d, 4 * HIDDEN)).astype(np.float32)
            self.p[f"h{k}"] = r.normal(0, HIDDEN**-0.5, (HIDDEN, 4 * HIDDEN)).astype(np.float32)
            b = np.zeros(4 * HIDDEN, np.float32)
            b[HIDDEN : 2 * HIDDEN] = 1  # forget gate
            self.p[f"c{k}"] = b
        self.p["u"] = r.normal(0, HIDDEN**-0.5, 2 * HIDDEN).astype(np.float32)
        self.p["v"] = np.zeros(1, np.float32)

    def _run(self, x: np.ndarray, mask: np.ndarray, k: str, keep: bool):
        t_max, n, _ = x.shape
        pre = x @ self.p[f"x{k}"] + self.p[f"c{k}"]
        h, c = np.zeros((n, HIDDEN), np.float32), np.zeros((n, HIDDEN), np.float32)
        hs, memory = np.zeros((t_max, n, HIDDEN), np.float32), []
        for t in range(t_max) if k == "f" else range(t_max - 1, -1, -1):
            a = pre[t] + h @ self.p[f"h{k}"]
            i, f, o = (_sigmoid(a[:, j * HIDDEN : (j + 1) * HIDDEN]) for j in range(3))
            g = np.tanh(a[:, 3 * HIDDEN :])
            m = mask[t][:, None]
            c2 = m * (f * c + i * g)  # padding keeps the state at zero, so a page starts clean from either side
            th = np.tanh(c2)
            h2 = m * (o * th)
            if keep:
                memory.append((t, h, c, i, f, o, g, th))
            h, c = h2, c2
            hs[t] = h
        return hs, memory

    def logits(self, x: np.ndarray, mask: np.ndarray, keep: bool = False):
        hf, mf = self._run(x, mask, "f", keep)
        hb, mb = self._run(x, mask, "b", keep)
        hs = np.concatenate([hf, hb], axis=2)
        return hs @ self.p["u"] + self.p["v"], hs, (mf, mb)

    def fit(self, pages: list[np.ndarray], labels: list[np.ndarray], seed: int = 3) -> "BlockLabeller":
        r = np.random.default_rng(seed)
        m = {k: np.zeros_like(v) for k, v in self.p.items()}
        s = {k: np.zeros_like(v) for k, v in self.p.items()}
        step = 0
        order = sorted(range(len(pages)), key=lambda i: len(pages[i]))
        groups = [order[i : i + BATCH] for i in range(0, len(order), BATCH)]
        for _ in range(EPOCHS):
            for gi in r.permutation(len(groups)):
                rows = groups[gi]
                x, mask = padded([pages[i] for i in rows])
                y = np.zeros(mask.shape, np.float32)
                for j, i in enumerate(rows):
                    y[: len(labels[i]), j] = labels[i]
                x = x.copy()
                x[:, :, PATH_DIM : PATH_DIM + WORD_DIM] *= r.random(x.shape[:2])[:, :, None] > 0.5  # words alone must not decide
                z, hs, mem = self.logits(x, mask, True)
                dz = (_sigmoid(z) - y) * mask / max(1, mask.sum())
                g = {"u": np.einsum("tn,tnh->h", dz, hs), "v": np.array([dz.sum()])}
                for k, memory, half in (("f", mem[0], 0), ("b", mem[1], HIDDEN)):
                    dx, dh, dc = np.zeros((*x.shape[:2], 4 * HIDDEN), np.float32), 0, 0
                    gh = np.zeros_like(self.p[f"h{k}"])
                    for t, h0, c0, i, f, o, gg, th in reversed(memory):
                        mk = mask[t][:, None]
                        d = (dz[t][:, None] * self.p["u"][half : half + HIDDEN] + dh) * mk
                        dct = (d * o * (1 - th * th) + dc) * mk
                        da = np.concatenate([dct * gg * i * (1 - i), dct * c0 * f * (1 - f), d * th * o * (1 - o), dct * i * (1 - gg * gg)], axis=1)
                        dx[t] = da
                        gh += h0.T @ da
                        dh, dc = da @ self.p[f"h{k}"].T, dct * f
                    g[f"h{k}"], g[f"x{k}"], g[f"c{k}"] = gh, np.einsum("tnd,tnk->dk", x, dx), dx.sum(axis=(0, 1))
                step += 1
                for k, v in g.items():
                    m[k] = 0.9 * m[k] + 0.1 * v
                    s[k] = 0.99 * s[k] + 0.01 * v * v
                    self.p[k] = (self.p[k] - RATE * (m[k] / (1 - 0.9**step)) / (np.sqrt(s[k] / (1 - 0.99**step)) + 1e-6)).astype(np.float32)
        return self

    def label(self, pages: list[np.ndarray]) -> list[np.ndarray]:
        """True for every block of main text."""
        out: list = [np.zeros(0, bool)] * len(pages)
        order = sorted((i for i in range(len(pages)) if len(pages[i])), key=lambda i: len(pages[i]))
        at = 0
        while at < len(order):
            rows = []
            while at < len(order) and (not rows or (len(rows) + 1) * len(pages[order[at]]) <= 30_000):
                rows.append(order[at])
                at += 1
            x, mask = padded([pages[i] for i in rows])
            z = self.logits(x, mask)[0]
            for j, i in enumerate(rows):
                out[i] = z[: len(pages[i]), j] > 0
        return out


def padded(pages: list[np.ndarray]):
    t = max(len(p) for p in pages)
    x = np.zeros((t, len(pages), pages[0].shape[1]), np.float32)
    mask = np.zeros((t, len(pages)), np.float32)
    for j, p in enumerate(pages):
        x[: len(p), j] = p
        mask[: len(p), j] = 1
    return x, mask


# fixed values: names by which landmarks of a page are known
MAIN = frozenset("article main role:main role:article class:article class:post class:entry class:story".split())
AROUND = frozenset(
    "nav header footer aside form menu dialog button role:navigation role:banner role:contentinfo role:complementary role:search role:dialog role:alert".split()
    + [f"{k}:{w}" for k in ("class", "id") for w in "ad ads advert advertisement banner breadcrumb comment comments cookie consent disqus footer header menu nav navigation newsletter notice popup promo promoted related respond share sidebar social sponsor sponsored subscribe toolbar widget".split()]
)
# end of fixed values


def landmark_labels(seq) -> np.ndarray:
    """Weak labels for the fit: inside a main landmark and inside none of those around it."""
    return np.array([float(any(x in MAIN for x in p) and not any(x in AROUND for x in p)) for p, _, _ in seq], np.float32)


def drawn_page(r: np.random.Generator) -> str:
    """A random layout: main text with furniture around and inside it."""
    word = lambda: "".join(r.choice(list("aeioulnrstmdk"), r.integers(1, 9)))
    say = lambda n: " ".join(word() for _ in range(max(1, n))) + str(r.choice([".", "", "!", "."]))
    ps = lambda n: "".join(f"<{t}>{say(int(r.geometric(0.05)))}</{t}>" for t in r.choice(["p", "p", "p", "h2", "li", "blockquote", "div"], n))
    tags = [x for x in sorted(AROUND) if ":" not in x]
    names = [x for x in sorted(AROUND) if ":" in x]

    def around():
        inner = "".join(f"<li><a href='/'>{word()}</a></li>" for _ in range(r.integers(1, 7))) if r.random() < 0.5 else ps(int(r.integers(1, 4))) if r.random() < 0.5 else say(int(r.integers(1, 30)))
        if r.random() < 0.5:
            t = r.choice(tags)
            return f"<{t}>{inner}</{t}>"
        k, v = str(r.choice(names)).split(":")
        t = r.choice(["div", "section", "div", "ul"])
        return f'<{t} {k}="{v}">{inner}</{t}>'

    body = "".join(around() for _ in range(r.integers(0, 5)))
    main = [f"<h1>{say(4)}</h1>"] if r.random() < 0.8 else []
    for _ in range(r.integers(0, 5)):
        main.append(ps(int(r.integers(1, 6))) if r.random() < 0.8 else around())
    k = str(r.choice(sorted(MAIN)))
    body += f"<{k}>{''.join(main)}</{k}>" if ":" not in k else f'<div {k.split(":")[0]}="{k.split(":")[1]}">{"".join(main)}</div>'
    return f"<html><body>{body}{''.join(around() for _ in range(r.integers(0, 4)))}</body></html>"


def fit_labeller(pages: DataFrame, id_col: str = "page_id", html_col: str = "html", sample: int = SAMPLE_PAGES, drawn: int = DRAWN_PAGES, seed: int = 3) -> BlockLabeller:
    """Fit on ``drawn`` layouts and on the ``sample`` pages with the smallest hash of their id."""
    ids = pages.where(F.col(id_col).isNotNull()).select(id_col).distinct().orderBy(F.xxhash64(id_col), id_col).limit(sample)
    own = pages.select(id_col, F.col(html_col).alias("html")).join(F.broadcast(ids), id_col).toPandas()
    own = own.sort_values(id_col).drop_duplicates(id_col)
    r = np.random.default_rng(seed)
    seqs = [blocks(h) for h in [*own["html"], *(drawn_page(r) for _ in range(drawn))]]
    seqs = [s for s in seqs if s]
    feats = _Features()
    return BlockLabeller(seed).fit([feats.page(s) for s in seqs], [landmark_labels(s) for s in seqs], seed)


def extract_main_text(pages: DataFrame, model: BlockLabeller, html_col: str = "html") -> DataFrame:
    """All columns of ``pages`` with text (main blocks joined by newlines) and n_chars (its code points).

    Columns named text or n_chars are replaced. Null and empty pages, and pages without main text, give an
    empty text; broken markup is read as far as it goes; nothing is cut off.
    """
    shared = pages.sparkSession.sparkContext.broadcast(model)
    base = pages.drop("text", "n_chars")
    place = base.columns.index(html_col)
    keep = [c for c in base.columns if c != html_col]
    spots = [base.columns.index(c) for c in keep]
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in base.select(*keep, html_col).schema.fields if f.name != html_col) + (", " if keep else "") + "text string"

    def run(batches):
        feats = _Features()
        for batch in batches:
            texts = []
            html = batch.column(place)
            for i in range(0, len(batch), 500):
                seqs = [blocks(h) for h in html.slice(i, 500).to_pylist()]
                for seq, ok in zip(seqs, shared.value.label([feats.page(s) for s in seqs])):
                    texts.append("\n".join(t for (_, t, _), k in zip(seq, ok) if k))
            yield pa.RecordBatch.from_arrays([*(batch.column(k) for k in spots), pa.array(texts, pa.string())], names=[*keep, "text"])

    return base.mapInArrow(run, schema).withColumn("n_chars", F.char_length("text").cast("long"))


def op9_html_extraction(spark, sf_dir: str) -> DataFrame:
    """page_id, url, text, n_chars for every row of pages."""
    pages = table(spark, sf_dir, "pages").select("page_id", "url", "html")
    return extract_main_text(pages, fit_labeller(pages)).select("page_id", "url", "text", "n_chars")
