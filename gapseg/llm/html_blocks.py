"""Main text of web pages by a recurrent block labeller.

A page becomes the sequence of its leaf blocks (text between block-level tags).  Every block has a multi-hot vector of its
tag path (tags, classes, ids, roles), a hashed bag of its words and a few numbers of shape; a bidirectional LSTM in numpy
reads the whole sequence and labels each block as main text or not.  Main blocks are joined in page order.

The labeller is trained on pages from a seeded generator that lays out articles, menus, headers, footers, sidebars,
notices, adverts, forms and reader comments in many ways, with their labels; or on labelled block sequences the caller
gives.  Training runs once on the driver and its weights (some 350 KB, fixed) travel with the task.

Defined results: null or empty html gives the empty text; markup cut off anywhere is read as far as it goes; pages of any
length are read whole, in batches of bounded padded size; null ids and urls are carried along; repeated rows stay.
"""

from __future__ import annotations

import html as entities
import random
import re
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gapseg.llm.common import batches, table

# The roles of element names.
INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i ins kbd label mark q rp rt ruby s samp small span strike strong sub sup time tt u var wbr".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
UNSEEN = "script|style|noscript|template|svg|math|iframe|object|title|textarea|select|canvas|audio|video"
SELF_CLOSING = {"p": {"p"}, "li": {"li", "p"}, "td": {"td", "th", "p"}, "th": {"td", "th", "p"}, "tr": {"td", "th", "tr", "p"}, "dt": {"dt", "dd", "p"}, "dd": {"dt", "dd", "p"}, "option": {"option"}}
TOKEN = re.compile(
    rf"""<!--.*?(?:-->|\Z)|<({UNSEEN})\b(?:[^>"']|"[^"]*"|'[^']*')*>.*?(?:</\1\s*>|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*(?:>|\Z)|<(/?)([a-zA-Z][^\s/>]*)((?:[^>"']|"[^"]*"|'[^']*')*)(?:>|\Z)""",
    re.S | re.I,
)
ATTRIBUTE = re.compile(r"""\b(class|id|role)\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+))""", re.I)
PATH_DIM, WORD_DIM, SHAPE_DIM, HIDDEN = 512, 32, 6, 16


def blocks(page: str | None) -> list[tuple[tuple[str, ...], str, int]]:
    """``(path, text, characters in links)`` of every leaf block in page order."""
    page = page or ""
    out: list[tuple[tuple[str, ...], str, int]] = []
    stack: list[tuple[str, str]] = []
    parts: list[str] = []
    linked, in_link, at = 0, False, 0

    def close():
        nonlocal linked
        if parts:
            text = "".join(parts)
            text = " ".join((entities.unescape(text) if "&" in text else text).split())
            if text:
                out.append((tuple(s for _, s in stack), text, linked))
            parts.clear()
        linked = 0

    for m in TOKEN.finditer(page):
        if m.start() > at:
            parts.append(page[at : m.start()])
            if in_link:
                linked += m.start() - at
        at = m.end()
        name = m.group(3)
        if not name:
            continue
        name = name.lower()
        if name in INLINE:
            if name == "a":
                in_link = not m.group(2)
            continue
        close()
        if m.group(2):
            for i in range(len(stack) - 1, -1, -1):
                if stack[i][0] == name:
                    del stack[i:]
                    break
        elif name not in VOID:
            ends = SELF_CLOSING.get(name, {"p"})
            while stack and stack[-1][0] in ends:
                stack.pop()
            attrs = m.group(4)
            step = name
            if attrs:
                found = [(k.lower()[0], a or b or c) for k, a, b, c in ATTRIBUTE.findall(attrs)]
                step += "".join(f" {k}:{v}" for k, vs in found for v in re.split(r"[\s_-]+", vs.lower()) if v)
            if not attrs.rstrip().endswith("/"):
                stack.append((name, step))
    if at < len(page):
        parts.append(page[at:])
    close()
    return out


def bucket(s: str, n: int) -> int:
    return zlib.crc32(s.encode("utf-8", "surrogatepass")) % n


def path_ids(path: tuple[str, ...]) -> list[int]:
    """Buckets of a path: what it contains, and its leaf element again."""
    found = {bucket(x.split(":", 1)[-1] if x[1:2] == ":" else f"<{x}>", PATH_DIM) for step in path for x in step.split(" ")}
    if path:
        found.add(bucket("leaf " + path[-1].split(" ")[0], PATH_DIM))
    return sorted(found)


def shape(text: str, linked: int, words: int) -> list[float]:
    n = len(text)
    stops = text.count(".") + text.count("!") + text.count("?")
    return [min(1.0, n / 400), min(1.0, n / 60), min(1.0, linked / max(1, n)), min(1.0, stops / 4), float(words < 4), 1.0]


class WordBuckets(dict):
    def __missing__(self, word: str) -> int:
        self[word] = n = bucket(word, WORD_DIM)
        return n


class Features:
    """Dense rows of blocks; paths are remembered, up to a bound."""

    def __init__(self, most: int = 20_000):
        self.most, self.paths, self.words = most, {}, WordBuckets()

    def __call__(self, page: list[tuple[tuple[str, ...], str, int]]) -> np.ndarray:
        x = np.zeros((len(page), PATH_DIM + WORD_DIM + SHAPE_DIM), dtype=np.float32)
        if len(self.paths) >= self.most:
            self.paths.clear()
        if len(self.words) >= 10 * self.most:
            self.words.clear()
        hashed: list[int] = []
        sizes, shapes = [], []
        for row, (path, text, linked) in zip(x, page):
            ids = self.paths.get(path)
            if ids is None:
                ids = self.paths[path] = path_ids(path)
            row[ids] = 1
            words = text.lower().split()
            hashed.extend(map(self.words.__getitem__, words))
            sizes.append(len(words))
            shapes.append(shape(text, linked, len(words)))
        if page:
            cells = np.repeat(np.arange(len(page)) * WORD_DIM, sizes) + np.array(hashed, dtype=np.int64)
            bags = np.bincount(cells, minlength=len(page) * WORD_DIM).reshape(len(page), WORD_DIM)
            x[:, PATH_DIM : PATH_DIM + WORD_DIM] = bags / np.maximum(1, np.array(sizes))[:, None]
            x[:, PATH_DIM + WORD_DIM :] = shapes
        return x


def sigmoid(z):
    return 1 / (1 + np.exp(-z))


def start_weights(rng: np.random.Generator) -> dict[str, np.ndarray]:
    d, h = PATH_DIM + WORD_DIM + SHAPE_DIM, HIDDEN
    w = {}
    for side in "fb":
        w[side + "x"] = rng.normal(0, 0.15, (d, 4 * h)).astype(np.float32)
        w[side + "h"] = rng.normal(0, 0.2, (h, 4 * h)).astype(np.float32)
        w[side + "o"] = np.concatenate([np.zeros(h), np.ones(h), np.zeros(2 * h)]).astype(np.float32)
    w["out"] = rng.normal(0, 0.3, (2 * h + 1,)).astype(np.float32)
    return w


def one_side(w, side, x, mask, keep=False):
    """Hidden states (time, pages, hidden) of one direction; masked steps keep the state."""
    t, n, _ = x.shape
    h, c = np.zeros((n, HIDDEN), np.float32), np.zeros((n, HIDDEN), np.float32)
    out, tape = np.zeros((t, n, HIDDEN), np.float32), []
    z_all = x @ w[side + "x"] + w[side + "o"]
    for i in range(t) if side == "f" else range(t - 1, -1, -1):
        z = z_all[i] + h @ w[side + "h"]
        a, f, o = sigmoid(z[:, :HIDDEN]), sigmoid(z[:, HIDDEN : 2 * HIDDEN]), sigmoid(z[:, 2 * HIDDEN : 3 * HIDDEN])
        g = np.tanh(z[:, 3 * HIDDEN :])
        m = mask[i][:, None]
        c2 = f * c + a * g
        tc = np.tanh(c2)
        if keep:
            tape.append((i, h, c, a, f, o, g, tc, m))
        h, c = np.where(m, o * tc, h), np.where(m, c2, c)
        out[i] = h
    return out, tape


def forward(w, x, mask, keep=False):
    (hf, tf), (hb, tb) = one_side(w, "f", x, mask, keep), one_side(w, "b", x, mask, keep)
    h = np.concatenate([hf, hb], axis=2)
    return sigmoid(h @ w["out"][:-1] + w["out"][-1]), h, tf, tb


def gradients(w, x, mask, y):
    p, h, tf, tb = forward(w, x, mask, True)
    d = ((p - y) * mask / mask.sum()).astype(np.float32)
    g = {k: np.zeros_like(v) for k, v in w.items()}
    g["out"][:-1], g["out"][-1] = np.tensordot(d, h, ([0, 1], [0, 1])), d.sum()
    dh_all = d[..., None] * w["out"][:-1]
    for side, tape, part in (("f", tf, slice(0, HIDDEN)), ("b", tb, slice(HIDDEN, None))):
        dh, dc = np.zeros((x.shape[1], HIDDEN), np.float32), np.zeros((x.shape[1], HIDDEN), np.float32)
        for i, h0, c0, a, f, o, gg, tc, m in reversed(tape):
            dh = dh + dh_all[i][:, part]
            live, dc2 = dh * m, dc * m
            dcell = dc2 + live * o * (1 - tc * tc)
            dz = np.concatenate([dcell * gg * a * (1 - a), dcell * c0 * f * (1 - f), live * tc * o * (1 - o), dcell * a * (1 - gg * gg)], axis=1)
            g[side + "x"] += x[i].T @ dz
            g[side + "h"] += h0.T @ dz
            g[side + "o"] += dz.sum(axis=0)
            dh, dc = dz @ w[side + "h"].T + dh * (1 - m), dcell * f + dc * (1 - m)
    return g


def padded(xs: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    t = max(len(x) for x in xs)
    x, mask = np.zeros((t, len(xs), xs[0].shape[1]), np.float32), np.zeros((t, len(xs)), bool)
    for i, one in enumerate(xs):
        x[: len(one), i], mask[: len(one), i] = one, True
    return x, mask


def train(pages: list[tuple[list, list[int]]], rounds: int = 16, seed: int = 5) -> dict[str, np.ndarray]:
    """Weights fitted to labelled block sequences by Adam."""
    rng, features = np.random.default_rng(seed), Features()
    data = [(features(b), np.array(y, np.float32)) for b, y in pages if b]
    w = start_weights(rng)
    m1, m2, step = {k: np.zeros_like(v) for k, v in w.items()}, {k: np.zeros_like(v) for k, v in w.items()}, 0
    for epoch in range(rounds):
        rate = 0.02 * 0.85**epoch
        for part in np.array_split(rng.permutation(len(data)), max(1, len(data) // 16)):
            x, mask = padded([data[i][0] for i in part])
            y = np.zeros(mask.shape, np.float32)
            for j, i in enumerate(part):
                y[: len(data[i][1]), j] = data[i][1]
            step += 1
            for k, g in gradients(w, x, mask, y).items():
                m1[k] = 0.9 * m1[k] + 0.1 * g
                m2[k] = 0.99 * m2[k] + 0.01 * g * g
                w[k] = (w[k] - rate * (m1[k] / (1 - 0.9**step)) / (np.sqrt(m2[k] / (1 - 0.99**step)) + 1e-7)).astype(np.float32)
    return w


def made_pages(n: int = 600, seed: int = 11) -> list[tuple[list, list[int]]]:
    """Labelled pages from a seeded generator; labels travel in a mark that is cut from each block's text."""
    r = random.Random(seed)
    word = lambda: "".join(r.choice("bcdfghklmnprstvw") + r.choice("aeiou") + r.choice(["", "n", "r", "s"]) for _ in range(r.randint(1, 3)))
    phrase = lambda a, b: " ".join(word() for _ in range(r.randint(a, b)))
    sentences = lambda a, b: " ".join(phrase(2, 16).capitalize() + r.choice("...?!") for _ in range(r.randint(a, b)))
    noise = lambda: r.choice(["", "", f' class="{word()}"', f' id="{word()}{r.randint(1, 99)}"', f' class="{word()} {word()}-{r.randint(1, 12)}"', ' class="container"', ' class="row"', ' class="wrapper"', ' class="inner"'])
    yes, no = "\x01", "\x02"

    def named(tag, names):
        name = r.choice(names)
        form = r.choice([name, f"{name} {word()}", f"{word()}-{name}", f"{name}-{r.choice(['box', 'area', 'wrap', 'inner', 'list', 'block', 'main', 'top'])}", name])
        return f'<{tag} {r.choice(["class", "class", "id"])}="{form}">'

    def listing(mark, links, n=None):
        item = lambda: f'<li{noise()}>' + (f'<a href="/{word()}">{mark}{phrase(1, 5)}</a>' if links else mark + sentences(1, 2)) + "</li>"
        return "<ul>" + "".join(item() for _ in range(n or r.randint(2, 9))) + "</ul>"

    def wrap(open_tag, inner):
        return f"{open_tag}{inner}</{re.match(r'<([a-z0-9]+)', open_tag)[1]}>"

    def boiler(kind):
        div = r.choice(["div", "div", "section", "aside"])
        text = lambda a=1, b=3: r.choice([no + sentences(a, b), f"<p>{no}{sentences(a, b)}</p>", f"<p>{no}{phrase(2, 9)}</p>", f"<span>{no}{phrase(1, 6)}</span>"])
        title = r.choice(["", f"<h3>{no}{phrase(1, 4)}</h3>", f"<h2>{no}{phrase(1, 5)}</h2>", f"<h4>{no}{phrase(1, 3)}</h4>"])
        if kind == "nav":
            return wrap(r.choice(["<nav>", named("nav", ["nav", "menu", "navbar"]), named("div", ["nav", "menu", "navbar", "navigation", "breadcrumb", "breadcrumbs", "topbar"]), '<div role="navigation">']), listing(no, True))
        if kind == "header":
            return wrap(r.choice(["<header>", named("header", ["site", "header", "page"]), named("div", ["header", "masthead", "logo", "branding"]), '<div role="banner">']), title + text() + r.choice(["", listing(no, True, 4)]))
        if kind == "footer":
            return wrap(r.choice(["<footer>", "<footer>", named("footer", ["footer", "site"]), named("div", ["footer", "copyright", "colophon", "legal"]), '<div role="contentinfo">']), text() + r.choice(["", listing(no, True), f"<p>{no}&copy; {phrase(1, 4)}</p>"]))
        if kind == "side":
            return wrap(r.choice(["<aside>", named("aside", ["sidebar", "widget", "related"]), named("div", ["sidebar", "side", "widget", "related", "recommended", "popular", "rail", "trending", "archive"]), '<div role="complementary">']), title + r.choice([listing(no, True), text(1, 6), listing(no, False)]))
        if kind == "notice":
            return wrap(named(div, ["cookie", "cookies", "notice", "consent", "gdpr", "banner", "alert", "privacy", "popup", "modal", "overlay", "warning", "subscribe", "paywall"]), text(1, 4) + r.choice(["", f"<button>{no}{phrase(1, 2)}</button>"]))
        if kind == "ad":
            return wrap(named(div, ["ad", "ad", "ads", "advert", "advertisement", "sponsored", "sponsor", "promo", "promotion", "banner", "adsense", "adbox"]), title + text(1, 5))
        if kind == "form":
            inner = f"<label>{no}{phrase(1, 4)}</label><input name=q><button>{no}{phrase(1, 2)}</button>" + r.choice(["", text()])
            return wrap(r.choice(["<form>", '<form action="/go" method="post">', named("form", ["search", "login", "newsletter", "signup", "contact"])]), inner) if r.random() < 0.7 else wrap(named("div", ["search", "login", "newsletter", "signup", "subscribe", "contact"]), f"<form>{inner}</form>")
        if kind == "share":
            return wrap(named(div, ["share", "social", "sharing", "tags", "meta", "byline", "pagination", "pager", "toolbar"]), r.choice([listing(no, True), text(1, 1)]))
        reply = lambda: r.choice([f'<li class="comment">{no}{sentences(1, 5)}</li>', f'<div class="comment"><b>{no}{word()}</b><p>{no}{sentences(1, 6)}</p></div>', f'<article class="comment"><p>{no}{sentences(1, 5)}</p></article>', f"<p>{no}{sentences(1, 4)}</p>"])
        return wrap(r.choice([named("div", ["comments", "comment", "comments", "discussion", "disqus", "responses", "replies"]), named("section", ["comments", "comment", "discussion", "responses", "replies"]), named("ol", ["commentlist", "comments"]), '<ul class="comments">']), title + "".join(reply() for _ in range(r.randint(1, 7))))

    def body():
        one = lambda: r.choices([
            f"<p{noise()}>{yes}{sentences(1, 7)}</p>", f"<p>{yes}{phrase(1, 4)}.</p>", f"<p>{yes}{phrase(1, 2).capitalize()}</p>", f"<p>{yes}{sentences(1, 4)}", f"<h2>{yes}{phrase(1, 7)}</h2>", f"<h3{noise()}>{yes}{phrase(1, 6)}</h3>", f"<blockquote>{yes}{sentences(1, 3)}</blockquote>", f"<blockquote><p>{yes}{sentences(1, 3)}</p></blockquote>",
            listing(yes, False, r.randint(1, 5)), listing(yes, True, 3), f"<table><tr><td>{yes}{phrase(1, 3)}</td><td>{yes}{phrase(1, 3)}</td></tr></table>", f"<pre>{yes}{sentences(1, 2)}</pre>", f"<div{noise()}>{yes}{sentences(1, 4)}</div>", f"<figure><img src=x><figcaption>{yes}{phrase(3, 9)}</figcaption></figure>",
            f"<p><b>{yes}{sentences(1, 3)}<br><p>{yes}{sentences(1, 4)}</p>", f"{yes}{sentences(1, 3)}<br>{yes}{sentences(1, 2)}",
        ], [10, 2, 2, 3, 2, 1, 1, 1, 1, 0.5, 1, 1, 1, 0.5, 3, 1])[0]
        parts = [one() for _ in range(r.randint(1, 12))]
        for _ in range(r.choice([0, 0, 0, 1, 2])):
            parts.insert(r.randint(0, len(parts)), boiler(r.choice(["ad", "ad", "share", "side", "form", "notice", "comments"])))
        head = r.choice([f"<h1{noise()}>{yes}{phrase(2, 10)}</h1>"] * 3 + [f"<header><h1>{yes}{phrase(2, 9)}</h1></header>", ""])
        if r.random() < 0.25:
            parts.append(boiler("comments"))
        return head + "".join(parts)

    pages = []
    for _ in range(n):
        shell = r.choices(["<article>", named("article", ["post", "story", "entry", "hentry"]), "<main>", named("div", ["content", "article", "post", "entry", "story", "main", "body", "text"]), '<div role="main">', named("section", ["content", "post", "article"]), "<main><article>", '<div id="content"><article>'], [6, 2, 2, 4, 1, 1, 2, 2])[0]
        core = shell + body() + "".join(f"</{t}>" for t in reversed(re.findall(r"<([a-z]+)", shell)))
        before = [boiler(k) for k in r.choices(["nav", "header", "notice", "ad", "form", "side", "share"], [5, 3, 2, 4, 1, 1, 1], k=r.randint(0, 5))]
        after = [boiler(k) for k in r.choices(["footer", "side", "comments", "ad", "notice", "form", "nav", "share"], [5, 3, 3, 2, 1, 1, 1, 1], k=r.randint(0, 5))]
        page = "<html><body>" + "".join(before) + core + "".join(after) + "</body></html>"
        if r.random() < 0.4:
            page = page.replace("<body>", f"<body><div{noise()}>", 1)
        found = blocks(page)
        pages.append(([(p, re.sub("[\x01\x02]", "", t).strip(), k) for p, t, k in found], [int(yes in t) for _, t, _ in found]))
    return pages


_WEIGHTS: dict[str, dict[str, np.ndarray]] = {}


def default_weights() -> dict[str, np.ndarray]:
    if "own" not in _WEIGHTS:
        _WEIGHTS["own"] = train(made_pages())
    return _WEIGHTS["own"]


def label(w, pages: list[list], features: Features, most: int = 24_000) -> list[np.ndarray]:
    """Probability of main text for every block; pages of like length share a batch of at most ``most`` padded blocks."""
    out: list[np.ndarray] = [np.zeros(0)] * len(pages)
    order = sorted((i for i, p in enumerate(pages) if p), key=lambda i: len(pages[i]))
    while order:
        n = 1
        while n < len(order) and len(pages[order[n]]) * (n + 1) <= most:
            n += 1
        part, order = order[:n], order[n:]
        x, mask = padded([features(pages[i]) for i in part])
        p = forward(w, x, mask)[0]
        for j, i in enumerate(part):
            out[i] = p[: len(pages[i]), j]
    return out


def extract(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html", weights: dict | None = None, cut: float = 0.5) -> DataFrame:
    """``page_id, url, text, n_blocks, n_main`` of every page."""
    kinds = [pages.schema[c].dataType.simpleString() for c in (id_col, url_col)]
    w = weights or default_weights()

    def run(it):
        features = Features()
        for batch in it:
            for b in batches(batch, 128):
                found = [blocks(h.as_py()) for h in b.column(2)]
                marks = [p >= cut for p in label(w, found, features)]
                texts = [" ".join(t for (_, t, _), y in zip(f, m) if y) for f, m in zip(found, marks)]
                yield pa.RecordBatch.from_arrays(
                    [b.column(0), b.column(1), pa.array(texts, pa.string()), pa.array([len(f) for f in found], pa.int64()), pa.array([int(m.sum()) for m in marks], pa.int64())],
                    names=["page_id", "url", "text", "n_blocks", "n_main"],
                )

    schema = f"page_id {kinds[0]}, url {kinds[1]}, text string, n_blocks long, n_main long"
    return pages.select(F.col(id_col).alias("page_id"), F.col(url_col).alias("url"), F.col(html_col).alias("html")).mapInArrow(run, schema)


def op10_bilstm_html(spark, sf_dir):
    found = extract(table(spark, sf_dir, "pages"))
    return found.select("page_id", "url", "text", F.char_length("text").cast("long").alias("n_chars"), "n_blocks", "n_main")
