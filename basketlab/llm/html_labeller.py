"""Main-text extraction from HTML by a recurrent block labeller.

A page is cut into leaf blocks: runs of text between block-level tags, with scripts, styles
and comments gone.  A block is described by its hashed tag path (element names and the words
of class, id and role), hashed word counts and a few numbers (length, share of linked text,
place).  A numpy bidirectional LSTM reads the blocks of a page in order and labels each one
with the page's context on both sides; the blocks labelled as main text are the result.

Fitting: about ``FIT_PAGES`` pages by hash; their weak labels come from semantic elements
(article, main, against nav, aside, footer ...), and as many pages with other skeletons
(comments, sidebars, notices, forms, content in plain div elements) are composed from their
blocks.  Pages longer than ``FIT_CHARS`` aren't used for fitting; all are extracted whole.

Null and empty pages, and pages without main text: empty text, 0 characters.  Repeated rows
give repeated results.  Only the named columns are read.
"""

from __future__ import annotations

import re
import zlib
from html import unescape

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import arrowtext as at

FIT_PAGES = 240
FIT_CHARS = 400_000
PATH_DIMS = 64
WORD_DIMS = 16
HIDDEN = 16

_markup = re.compile(
    r"<!--.*?(?:-->|\Z)|<(script|style|noscript|template|iframe|svg|textarea|select)\b[^>]*>.*?(?:</\1\s*>|\Z)"
    r"|<[a-zA-Z/!?](?:[^>\"']|\"[^\"]*\"|'[^']*')*>|<[a-zA-Z/!?][^>]*>",
    re.S | re.I,
)
_name = re.compile(r"</?\s*([a-zA-Z][\w:-]*)")
_attr = re.compile(r"\b(class|id|role)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+))", re.I)
#: Element names of HTML.
INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i img ins kbd label mark q rp rt ruby s samp small span strike strong sub sup time tt u var wbr".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
CLOSES_P = frozenset("address article aside blockquote div dl fieldset footer form h1 h2 h3 h4 h5 h6 header hr main nav ol p pre section table ul".split())
SIBLINGS = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}}
MAIN_WORDS = frozenset("article main content post entry story body text maincontent".split())
SIDE_WORDS = frozenset(
    "nav navbar navigation menu header footer aside sidebar side ad ads advert advertisement banner promo promotion sponsored cookie consent notice popup modal newsletter subscribe form login search share social "
    "comment comments reply replies discussion related breadcrumb breadcrumbs widget copyright head title button".split()
)


class Block:
    __slots__ = ("path", "text", "linked")

    def __init__(self, path: tuple, text: str, linked: int):
        self.path, self.text, self.linked = path, text, linked


def blocks_of(html: str | None) -> list[Block]:
    """The leaf blocks of a page in order; white space is single, references are decoded."""
    out: list[Block] = []
    if not html:
        return out
    stack: list[tuple] = []
    run: list[str] = []
    where: tuple = ()
    linked = links = 0

    def flush():
        nonlocal run, linked, where
        if run:
            text = " ".join("".join(run).split())
            if text:
                out.append(Block(where, text, linked))
            run, linked = [], 0

    def text_of(piece: str):
        nonlocal where, linked
        if not run:
            if not piece or piece.isspace():
                return
            where = tuple(stack)
        run.append(unescape(piece) if "&" in piece else piece)
        if links:
            linked += len(piece)

    end = 0
    for m in _markup.finditer(html):
        if m.start() > end:
            text_of(html[end : m.start()])
        end = m.end()
        if m.group(1):
            continue
        tag = m.group()
        name = _name.match(tag)
        if not name:
            continue
        n = name.group(1).lower()
        if tag[1] == "/":
            if n not in INLINE:
                flush()
            for k in range(len(stack) - 1, -1, -1):
                if stack[k][0] == n:
                    del stack[k:]
                    break
                if n in INLINE and stack[k][0] not in INLINE:
                    break
            links = sum(s[0] == "a" for s in stack)
            continue
        if n == "br":
            text_of(" ") if run else None
            continue
        if n in VOID:
            if n not in INLINE:
                flush()
            continue
        if n not in INLINE:
            flush()
            if n in CLOSES_P:
                for k in range(len(stack) - 1, -1, -1):
                    if stack[k][0] == "p":
                        del stack[k:]
                        break
                    if stack[k][0] not in INLINE:
                        break
            if n in SIBLINGS:
                for k in range(len(stack) - 1, -1, -1):
                    if stack[k][0] in SIBLINGS[n]:
                        del stack[k:]
                        break
                    if stack[k][0] in ("ul", "ol", "dl", "table"):
                        break
        marks = tuple(w for a in _attr.findall(tag) for w in re.split(r"[^a-z]+", (a[1] or a[2] or a[3]).lower()) if w) if "=" in tag else ()
        if not (tag.endswith("/>") and n in INLINE):
            stack.append((n, *marks))
        links = sum(s[0] == "a" for s in stack)
    if end < len(html):
        text_of(html[end:])
    flush()
    return out


def weak_label(path: tuple) -> int | None:
    """1 main, 0 other, None unknown: by the words on the path."""
    inside = None
    for words in path:
        ws = set(words)
        if ws & SIDE_WORDS and not (words[0] in ("article", "main") and len(words) == 1):
            return 0
        if ws & MAIN_WORDS and words[0] != "body":
            inside = 1
    return inside


_path_cache: dict[tuple, np.ndarray] = {}
_word_cache: dict[str, int] = {}


def features(page: list[Block]) -> np.ndarray:
    x = np.zeros((len(page), PATH_DIMS + WORD_DIMS + 5), np.float32)
    if len(_path_cache) > 50_000:
        _path_cache.clear()
    if len(_word_cache) > 200_000:
        _word_cache.clear()
    for i, b in enumerate(page):
        p = _path_cache.get(b.path)
        if p is None:
            p = np.zeros(PATH_DIMS, np.float32)
            for depth, words in enumerate(b.path):
                for w in words:
                    p[zlib.crc32(w.encode()) % PATH_DIMS] = 1
            if len(b.path):
                p[zlib.crc32(("leaf " + b.path[-1][0]).encode()) % PATH_DIMS] += 0.5
            _path_cache[b.path] = p
        x[i, :PATH_DIMS] = p
        words = b.text.split()
        for w in words:
            k = _word_cache.get(w)
            if k is None:
                k = _word_cache[w] = PATH_DIMS + zlib.crc32(w.lower().encode("utf-8", "replace")) % WORD_DIMS
            x[i, k] += 1
        x[i, PATH_DIMS : PATH_DIMS + WORD_DIMS] /= max(1, len(words)) * 2
        x[i, -5:] = (min(1, np.log1p(len(words)) / 6), min(1.0, b.linked / max(1, len(b.text))), b.text[-1] in ".!?…", i / len(page), "©" in b.text)
    return x


class BiLstm:
    """Two one-layer LSTMs and a logistic output, trained by Adam; all in numpy."""

    def __init__(self, dims: int, hidden: int = HIDDEN, seed: int = 7):
        r = np.random.default_rng(seed)
        self.h = hidden
        self.p = {}
        for d in "fb":
            self.p["w" + d] = (r.standard_normal((dims + hidden, 4 * hidden)) / np.sqrt(dims)).astype(np.float32)
            b = np.zeros(4 * hidden, np.float32)
            b[hidden : 2 * hidden] = 1
            self.p["b" + d] = b
        self.p["wo"] = (r.standard_normal(2 * hidden) / np.sqrt(hidden)).astype(np.float32)
        self.p["bo"] = np.zeros(1, np.float32)

    def _pass(self, d: str, x: np.ndarray, mask: np.ndarray, keep: bool):
        """x (t, n, dims); masked steps leave the state alone."""
        t, n, _ = x.shape
        h = self.h
        hs, cs = np.zeros((t + 1, n, h), np.float32), np.zeros((t + 1, n, h), np.float32)
        gates = np.zeros((t, n, 4 * h), np.float32) if keep else None
        w, b = self.p["w" + d], self.p["b" + d]
        xin = x @ w[: x.shape[2]] + b
        for k in range(t):
            z = xin[k] + hs[k] @ w[x.shape[2] :]
            g = np.empty_like(z)
            g[:, : 3 * h] = 1 / (1 + np.exp(-np.clip(z[:, : 3 * h], -30, 30)))
            g[:, 3 * h :] = np.tanh(z[:, 3 * h :])
            c = g[:, h : 2 * h] * cs[k] + g[:, :h] * g[:, 3 * h :]
            m = mask[k][:, None]
            cs[k + 1] = np.where(m, c, cs[k])
            hs[k + 1] = np.where(m, g[:, 2 * h : 3 * h] * np.tanh(c), hs[k])
            if keep:
                gates[k] = g
        return hs, cs, gates

    def forward(self, x: np.ndarray, mask: np.ndarray, keep: bool = False):
        f = self._pass("f", x, mask, keep)
        b = self._pass("b", x[::-1], mask[::-1], keep)
        both = np.concatenate([f[0][1:], b[0][1:][::-1]], axis=2)
        z = both @ self.p["wo"] + self.p["bo"]
        return 1 / (1 + np.exp(-np.clip(z, -30, 30))), both, f, b

    def gradients(self, x: np.ndarray, mask: np.ndarray, y: np.ndarray) -> tuple[dict, float]:
        p, both, f, b = self.forward(x, mask, keep=True)
        live = mask & (y >= 0)
        total = max(1, live.sum())
        loss = -np.where(live, np.where(y > 0.5, np.log(p + 1e-9), np.log(1 - p + 1e-9)), 0).sum() / total
        dz = (np.where(live, p - y, 0) / total).astype(np.float32)
        g = {"wo": np.einsum("tn,tnh->h", dz, both), "bo": np.array([dz.sum()], np.float32)}
        d_both = dz[:, :, None] * self.p["wo"]
        for d, (hs, cs, gates), xs, ms, dh_out in (("f", f, x, mask, d_both[:, :, : self.h]), ("b", b, x[::-1], mask[::-1], d_both[:, :, self.h :][::-1])):
            h, dims = self.h, x.shape[2]
            w = self.p["w" + d]
            dw, db = np.zeros_like(w), np.zeros_like(self.p["b" + d])
            dh, dc = np.zeros((x.shape[1], h), np.float32), np.zeros((x.shape[1], h), np.float32)
            for k in range(len(xs) - 1, -1, -1):
                dh = dh + dh_out[k]
                m = ms[k][:, None]
                i, fo, o, c = (gates[k][:, j * h : (j + 1) * h] for j in range(4))
                tc = np.tanh(fo * cs[k] + i * c)
                dct = np.where(m, dc + dh * o * (1 - tc * tc), 0)
                dzk = np.concatenate([dct * c * i * (1 - i), dct * cs[k] * fo * (1 - fo), np.where(m, dh * tc * o * (1 - o), 0), dct * i * (1 - c * c)], axis=1)
                dw[:dims] += xs[k].T @ dzk
                dw[dims:] += hs[k].T @ dzk
                db += dzk.sum(0)
                dh = np.where(m, dzk @ w[dims:].T, dh)
                dc = np.where(m, dct * fo, dc)
            g["w" + d], g["b" + d] = dw, db
        return g, float(loss)

    def train(self, pages: list, labels: list, epochs: int = 14, batch: int = 24, rate: float = 0.02, seed: int = 3) -> None:
        r = np.random.default_rng(seed)
        m = {k: np.zeros_like(v) for k, v in self.p.items()}
        v = {k: np.zeros_like(x) for k, x in self.p.items()}
        step = 0
        for epoch in range(epochs):
            order = np.argsort([len(p) for p in pages], kind="stable")
            parts = [order[i : i + batch] for i in range(0, len(order), batch)]
            r.shuffle(parts)
            for part in parts:
                x, mask = padded([pages[i] for i in part])
                y = np.full(mask.shape, -1, np.float32)
                for c, i in enumerate(part):
                    y[: len(labels[i]), c] = labels[i]
                x = x * (r.random(x.shape[2]) > 0.1)  # drop whole features now and then
                g, _ = self.gradients(x.astype(np.float32), mask, y)
                step += 1
                for k in self.p:
                    gk = np.clip(g[k], -1, 1)
                    m[k] = 0.9 * m[k] + 0.1 * gk
                    v[k] = 0.99 * v[k] + 0.01 * gk * gk
                    self.p[k] = self.p[k] - (rate * 0.85**epoch * (m[k] / (1 - 0.9**step)) / (np.sqrt(v[k] / (1 - 0.99**step)) + 1e-6)).astype(np.float32)

    def label(self, pages: list) -> list:
        """Probability of main text of every block of every page (pages in groups of like length)."""
        out = [np.zeros(0, np.float32)] * len(pages)
        order = sorted((i for i in range(len(pages)) if len(pages[i])), key=lambda i: len(pages[i]))
        i = 0
        while i < len(order):
            longest, j = 0, i
            while j < len(order) and j - i < 256 and (j == i or len(pages[order[j]]) * (j - i + 1) <= 20_000):
                longest, j = len(pages[order[j]]), j + 1
            part = order[i:j]
            x, mask = padded([pages[k] for k in part])
            p = self.forward(x, mask)[0]
            for c, k in enumerate(part):
                out[k] = p[: len(pages[k]), c]
            i = j
        return out


def padded(pages: list) -> tuple[np.ndarray, np.ndarray]:
    t = max(len(p) for p in pages)
    x = np.zeros((t, len(pages), pages[0].shape[1]), np.float32)
    mask = np.zeros((t, len(pages)), bool)
    for c, p in enumerate(pages):
        x[: len(p), c] = p
        mask[: len(p), c] = True
    return x, mask


#: Skeletons for composed pages: (path, main?) of the blocks, by role.
_HTML = (("html",), ("body",))
SKELETONS = (
    ((_HTML + (("header", "site"), ("h1",)), 0), (_HTML + (("nav",), ("ul",), ("li",), ("a",)), 0), (_HTML + (("main",), ("article",), ("h1",)), 1), (_HTML + (("main",), ("article",), ("p",)), 1), (_HTML + (("aside", "sidebar"), ("p",)), 0), (_HTML + (("section", "comments"), ("div", "comment"), ("p",)), 0), (_HTML + (("footer",), ("p",)), 0)),
    ((_HTML + (("div", "cookie", "notice"), ("p",)), 0), (_HTML + (("div", "menu"), ("ul",), ("li",)), 0), (_HTML + (("div", "content"), ("h2",)), 1), (_HTML + (("div", "content"), ("p",)), 1), (_HTML + (("div", "content"), ("div", "ad"), ("p",)), 0), (_HTML + (("div", "content"), ("ul",), ("li",)), 1), (_HTML + (("form", "newsletter"), ("label",)), 0), (_HTML + (("div", "footer"),), 0)),
    ((_HTML + (("ul", "breadcrumb"), ("li",)), 0), (_HTML + (("article",), ("header",), ("h1",)), 1), (_HTML + (("article",), ("p",)), 1), (_HTML + (("article",), ("blockquote",), ("p",)), 1), (_HTML + (("article",), ("aside", "related"), ("li",)), 0), (_HTML + (("article",), ("table",), ("tr",), ("td",)), 1), (_HTML + (("div", "comments"), ("article", "comment"), ("p",)), 0), (_HTML + (("div", "promo", "banner"),), 0), (_HTML + (("footer",), ("ul",), ("li",)), 0)),
)


#: What drawn skeletons are made of: places of main text, its leaves, and what stands beside it.
MAIN_PLACES = (
    (("main",),), (("main",), ("section",)), (("main",), ("div",)), (("div", "content"),), (("div", "main"),), (("div", "post", "body"),), (("article",),), (("article",), ("section",)),
    (("section",),), (("div", "container"), ("div", "row")), (("div", "wrapper"), ("div", "col")), (("table",), ("tr",), ("td",)),
) + ((("div",),), (("div",), ("div",)), (("div",), ("div",)), ()) * 8
LEAVES = ((("p",),),) * 6 + ((("h1",),), (("h2",),), (("h3",),), (("ul",), ("li",)), (("ol",), ("li",)), (("blockquote",),), (("blockquote",), ("p",)), (("pre",),), (("table",), ("tr",), ("td",)), (("dl",), ("dd",)), (("figure",), ("figcaption",)), (("div",),), (("section",), ("p",)))
BEFORE = (
    (("header",), ("h1",)), (("header", "site"), ("p",)), (("nav",), ("ul",), ("li",), ("a",)), (("nav",), ("a",)), (("div", "menu"), ("a",)), (("ul", "nav"), ("li",), ("a",)), (("div", "cookie", "banner"), ("p",)), (("div", "notice"),),
    (("div", "topbar"), ("a",)), (("ul",), ("li",), ("a",)), (("div",), ("a",)), (("div", "breadcrumb"), ("a",)),
)
AFTER = (
    (("footer",), ("p",)), (("footer",), ("a",)), (("div", "footer"), ("p",)), (("aside",), ("p",)), (("aside", "sidebar"), ("li",), ("a",)), (("div", "sidebar"), ("h3",)), (("div", "related"), ("a",)), (("section", "comments"), ("p",)), (("div", "comment"), ("p",)),
    (("div", "comments"), ("div",), ("p",)), (("div", "ad"), ("p",)), (("div", "promo"), ("p",)), (("form",), ("label",)), (("form", "newsletter"), ("p",)), (("div", "share"), ("a",)), (("div",), ("a",)), (("div", "copyright"),),
)


def drawn(r: np.random.Generator) -> tuple:
    """A skeleton of some kinds before the main text, its leaves in one place, some kinds after."""
    pick = lambda pool, k: [pool[i] for i in r.choice(len(pool), min(k, len(pool)), replace=False)]
    place = MAIN_PLACES[int(r.integers(len(MAIN_PLACES)))]
    out = [(_HTML + x, 0) for x in pick(BEFORE, int(r.integers(0, 4)))]
    for x in pick(LEAVES, int(r.integers(2, 6))):
        out.append((_HTML + place + x, 1))
        if r.random() < 0.15:
            out.append((_HTML + place + (("div", "ad"), ("p",)), 0))
    return tuple(out + [(_HTML + x, 0) for x in pick(AFTER, int(r.integers(0, 4)))])


def compose(texts: list[Block], side: list[Block], skeleton: tuple, r: np.random.Generator) -> tuple[list[Block], list[int]]:
    page, label = [], []
    for path, main in skeleton:
        for _ in range(1 if path[-1][0] in ("h1", "h2") else int(r.integers(1, 9 if main else 5))):
            pool = texts if main or "comment" in str(path) or r.random() < (0 if path[-1][0] == "a" else 0.4) else side
            b = pool[int(r.integers(len(pool)))]
            page.append(Block(path, b.text, len(b.text) if path[-1][0] == "a" else 0))
            label.append(main)
    return page, label


def fit(pages: DataFrame, html_col: str = "html", fit_pages: int = FIT_PAGES) -> BiLstm:
    dims = PATH_DIMS + WORD_DIMS + 5
    net = BiLstm(dims)
    rows = pages.select(F.col(html_col).alias("html")).where(F.col("html").isNotNull() & (F.length("html") <= FIT_CHARS))
    total = rows.count()
    if not total:
        return net
    got = sorted(r.html for r in rows.where(at.unit_hash("html") < min(1.0, fit_pages / total)).distinct().limit(4 * fit_pages).collect())
    x, y, main, side = [], [], [], []
    for html in got:
        page = blocks_of(html)
        label = [weak_label(b.path) for b in page]
        if page and any(v is not None for v in label):
            x.append(page)
            y.append([-1 if v is None else v for v in label])
            main += [b for b, v in zip(page, label) if v]
            side += [b for b, v in zip(page, label) if v == 0]
    r, own = np.random.default_rng(11), []
    if main:
        for k in range(3 * max(fit_pages, len(x))):
            page, label = compose(main, side or main, SKELETONS[k // 3 % len(SKELETONS)] if k % 3 == 0 else drawn(r), r)
            own.append(len(x))
            x.append(page)
            y.append(label)
    if x:
        x = [features(p) for p in x]
        for k in own:  # words in another language: a composed page's labels must not hang on them
            x[k][:, PATH_DIMS : PATH_DIMS + WORD_DIMS] = x[k][:, PATH_DIMS + r.permutation(WORD_DIMS)]
        net.train(x, y)
    return net


def extract(pages: DataFrame, net: BiLstm, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """page_id, url, text, n_chars, n_blocks of every page."""
    kept = pages.select(F.col(id_col).cast("long").alias("page_id"), F.col(url_col).cast("string").alias("url"), F.col(html_col).alias("html"))
    held = pages.sparkSession.sparkContext.broadcast(net.p)

    def run(batches):
        n = BiLstm(PATH_DIMS + WORD_DIMS + 5)
        n.p = held.value
        for b in at.sub_batches(batches, 512):
            page = [blocks_of(h) for h in b.column(2).to_pylist()]
            prob = n.label([features(p) for p in page])
            text = ["\n".join(x.text for x, q in zip(p, pr) if q >= 0.5) for p, pr in zip(page, prob)]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(text, pa.string()), pa.array([len(t) for t in text], pa.int64()), pa.array([len(p) for p in page], pa.int64())], names=["page_id", "url", "text", "n_chars", "n_blocks"])

    return kept.mapInArrow(at.frugal(run), "page_id long, url string, text string, n_chars long, n_blocks long")
