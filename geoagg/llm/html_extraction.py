"""Main text of web pages by gradient-boosted trees over DOM nodes.

A page is parsed into nodes in document order. Each node gets features of itself (tag,
attribute tokens, depth), of its subtree (text and link density, tags, punctuation) and
of its siblings. Boosted regression trees score every node as article or not; they are
fitted here, once per session, on a fixed number of pages composed by rule from article
and boilerplate parts, so no labels are needed and the model size is constant.
Hierarchical decoding then picks the best labelling in which every path from the root
is outside, then inside, then possibly cut out again: a node below a rejected part can
not be article, and an article node's own parts need no second decision.

Defined results: null, empty and tag-free pages give the empty text; unclosed, stray and deeply nested tags are tolerated; repeated rows are
extracted each; an empty table gives an empty result; extra columns are ignored.
"""

from __future__ import annotations

import html as entities
import random
import re
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from geoagg.llm.common import table

TAG = re.compile(r"""<!--(?:.*?-->|.*\Z)|<(/?)([a-zA-Z][^\s/>]*+)((?:[^"'>]++|"[^"]*+"|'[^']*+')*+)>|<[!?][^>]*+>""", re.S)
ATTRIBUTE = re.compile(r"""(?:class|id|role)\s*=\s*("[^"]*"|'[^']*'|[^\s"'>]+)""", re.I)
NAME = re.compile(r"[a-z]+")
# Groups of HTML element names.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title noscript template iframe".split())
BLOCK = frozenset("address article aside blockquote body dd details dialog div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hr html li main nav ol p pre section table tbody td tfoot th thead tr ul".split())
HIDDEN = frozenset("script style head title template noscript iframe button select option textarea svg canvas object".split())
TAGS = ("article", "main", "section", "div", "p", "h1", "h2", "h3", "li", "ul", "a", "nav", "header", "footer", "aside", "form", "blockquote", "pre", "td", "b", "body", "html")
#: Attribute tokens that often mark an article, and that often mark the rest.
GOOD = frozenset("article content main post entry story text body blog page".split())
BAD = frozenset("nav menu footer header sidebar side ad ads advert advertisement sponsor promo banner cookie notice consent comment comments reply share social related form login subscribe newsletter breadcrumb widget popup modal toolbar copyright legal pagination".split())
PAGES, ROUNDS, DEPTH, BINS, RATE = 700, 60, 5, 24, 0.2


class Page:
    """Nodes in document order; the text pieces carry the node and the block they stand in."""

    def __init__(self, html: str):
        self.tag, self.tokens, self.parent, self.depth = ["#root"], [frozenset()], [-1], [0]
        self.pieces: list[tuple[int, int, str]] = []  # node, block number, text
        stack, opened, block, at = [0], {}, 0, 0

        def close(to: int) -> None:
            while len(stack) > to:
                opened[self.tag[stack.pop()]] -= 1

        def put(text: str, node: int) -> None:
            if text:
                self.pieces.append((node, block, text))

        n = len(html)
        while at < n:
            m = TAG.search(html, at)
            if not m:
                break
            put(html[at : m.start()], stack[-1])
            at = m.end()
            name = (m[2] or "").lower()
            if not name:
                continue
            if m[1]:
                if opened.get(name):
                    k = len(stack) - 1
                    while self.tag[stack[k]] != name:
                        k -= 1
                    close(k)
                if name in BLOCK:
                    block += 1
                continue
            if name in BLOCK:
                block += 1
                for inner in ("p",) if name != "li" else ("p", "li"):
                    if opened.get(inner):
                        k = len(stack) - 1
                        while k and self.tag[stack[k]] != inner and self.tag[stack[k]] not in ("ul", "ol", "td", "div", "section", "article"):
                            k -= 1
                        if self.tag[stack[k]] == inner:
                            close(k)
            elif name == "br":
                put(" ", stack[-1])
            node = len(self.tag)
            self.tag.append(name)
            found = ATTRIBUTE.findall(m[3]) if m[3] else ()
            self.tokens.append(frozenset(NAME.findall(" ".join(found).lower())) if found else frozenset())
            self.parent.append(stack[-1])
            self.depth.append(len(stack))
            if name in VOID or m[3].endswith("/"):
                continue
            stack.append(node)
            opened[name] = opened.get(name, 0) + 1
            if name in RAW:
                end = re.compile(f"</{re.escape(name)}[^>]*+>", re.I).search(html, at)
                put(html[at : end.start() if end else n], node)
                at = end.end() if end else n
                close(len(stack) - 1)
        put(html[at:], stack[-1])
        self.hidden = [False] * len(self.tag)
        for k in range(1, len(self.tag)):
            self.hidden[k] = self.hidden[self.parent[k]] or self.tag[k] in HIDDEN

    def features(self) -> np.ndarray:
        n = len(self.tag)
        own, marks, rights, ahead = np.zeros(n), np.zeros(n), np.zeros(n), np.full(n, -1.0)
        seen = 0
        for node, _, text in self.pieces:
            if not self.hidden[node]:
                if ahead[node] < 0:
                    ahead[node] = seen
                size = len(text.strip())
                own[node] += size
                seen += size
                marks[node] += text.count(".") + text.count(",")
                rights[node] += "\u00a9" in text or "&copy" in text or "opyright" in text
        link = np.where(np.array([t == "a" for t in self.tag]), own, 0.0)
        total, links, dots, tags = own.copy(), link.copy(), marks.copy(), np.ones(n)
        paragraphs = np.array([float(t == "p") for t in self.tag])
        anchors = np.array([float(t == "a") for t in self.tag])
        inner = np.where(paragraphs > 0, own, 0.0)
        parent = self.parent
        inside_bad, inside_good = np.zeros(n), np.zeros(n)
        children = np.zeros(n)
        for k in range(n - 1, 0, -1):
            up = parent[k]
            for x in (total, links, dots, tags, paragraphs, anchors, inner, rights):
                x[up] += x[k]
            if ahead[k] >= 0 and not 0 <= ahead[up] <= ahead[k]:
                ahead[up] = ahead[k]  # where the subtree's text begins
            children[up] += 1
        good = np.array([float(len(t & GOOD)) for t in self.tokens])
        bad = np.array([float(len(t & BAD)) for t in self.tokens])
        good += [float(t in ("article", "main")) for t in self.tag]
        bad += [float(t in ("nav", "footer", "header", "aside", "form")) for t in self.tag]
        place, before = np.zeros(n), np.zeros(n)
        for k in range(1, n):
            up = parent[k]
            inside_bad[k] = inside_bad[up] + bad[k]
            inside_good[k] = inside_good[up] + good[k]
            place[k] = before[up]
            before[up] += 1
        up = np.maximum(np.array(parent), 0)
        index = {t: float(k) for k, t in enumerate(TAGS)}
        kind = np.array([index.get(t, -1.0) for t in self.tag])
        page = max(1.0, total[0])
        return np.stack([kind, kind[up], np.array(self.depth, float), good, bad, inside_good, inside_bad, np.log1p(total), np.log1p(own), links / np.maximum(total, 1), total / tags, np.log1p(tags), dots / np.maximum(total, 1), total / page, total / np.maximum(total[up], 1), children, place, children[up], paragraphs / tags, np.log1p(paragraphs), np.array([float(h) for h in self.hidden]), np.log1p(anchors), inner / np.maximum(total, 1), rights, ahead / page, (page - ahead - total) / page], 1)

    def decode(self, score: np.ndarray) -> np.ndarray:
        """Nodes inside the article: the best labelling with paths outside, inside, cut out."""
        n = len(self.tag)
        weight = np.ones(n)
        for node, _, text in self.pieces:
            weight[node] += min(len(text), 400) / 20
        gain = np.clip(score, -4, 4) * weight
        gain[0] = -1.0
        gain[np.array(self.hidden)] = -50.0
        inside, outside = gain.copy(), np.zeros(n)  # best of the subtree if the node is in, or still out
        for k in range(n - 1, 0, -1):
            up = self.parent[k]
            inside[up] += max(inside[k], 0.0)  # in, or cut out with all below
            outside[up] += max(inside[k], outside[k])
        state = np.zeros(n, np.int8)  # 0 outside, 1 inside, 2 cut out
        state[0] = int(inside[0] > outside[0])
        for k in range(1, n):
            above = state[self.parent[k]]
            state[k] = (1 if inside[k] > outside[k] else 0) if above == 0 else (1 if above == 1 and inside[k] > 0 else 2)
        return state == 1

    def text(self, kept: np.ndarray) -> str:
        blocks: list[str] = []
        last, held = None, []
        for node, block, text in self.pieces:
            if not kept[node] or self.hidden[node]:
                continue
            if block != last and held:
                blocks.append("".join(held))
                held = []
            last = block
            held.append(text)
        blocks.append("".join(held))
        clean = (" ".join(entities.unescape(b).split()) for b in blocks)
        return "\n".join(b for b in clean if b)


# --- boosted trees -------------------------------------------------------------------


def _grow(codes: np.ndarray, gradient: np.ndarray, hessian: np.ndarray, depth: int) -> list:
    """A tree as [feature, bin, left, right] or a leaf value, by histogram gains."""
    value = -gradient.sum() / (hessian.sum() + 1.0)
    if not depth or gradient.size < 8:
        return [float(value)]
    best = (1e-3, -1, -1)
    base = gradient.sum() ** 2 / (hessian.sum() + 1.0)
    for f in range(codes.shape[1]):
        g = np.cumsum(np.bincount(codes[:, f], gradient, BINS + 1))
        h = np.cumsum(np.bincount(codes[:, f], hessian, BINS + 1))
        gains = g**2 / (h + 1.0) + (g[-1] - g) ** 2 / (h[-1] - h + 1.0) - base
        at = int(gains[:-1].argmax())
        if gains[at] > best[0]:
            best = (float(gains[at]), f, at)
    _, f, at = best
    if f < 0:
        return [float(value)]
    left = codes[:, f] <= at
    return [f, at, _grow(codes[left], gradient[left], hessian[left], depth - 1), _grow(codes[~left], gradient[~left], hessian[~left], depth - 1)]


def _apply(tree: list, codes: np.ndarray, rows: np.ndarray, out: np.ndarray) -> None:
    if len(tree) == 1:
        out[rows] += RATE * tree[0]
        return
    f, at, left, right = tree
    low = codes[rows, f] <= at
    _apply(left, codes, rows[low], out)
    _apply(right, codes, rows[~low], out)


class Boosted:
    def __init__(self, x: np.ndarray, y: np.ndarray):
        self.edges = [np.unique(np.quantile(x[:, f], np.linspace(0, 1, BINS)[1:-1])) for f in range(x.shape[1])]
        codes, score = self.codes(x), np.zeros(y.size)
        self.trees: list = []
        for _ in range(ROUNDS):
            p = 1 / (1 + np.exp(-score))
            tree = _grow(codes, p - y, p * (1 - p), DEPTH)
            self.trees.append(tree)
            _apply(tree, codes, np.arange(y.size), score)

    def codes(self, x: np.ndarray) -> np.ndarray:
        return np.stack([np.searchsorted(e, x[:, f]) for f, e in enumerate(self.edges)], 1)

    def score(self, x: np.ndarray) -> np.ndarray:
        codes, out = self.codes(x), np.zeros(len(x))
        for tree in self.trees:
            _apply(tree, codes, np.arange(len(x)), out)
        return out


# --- pages composed by rule, with known labels ---------------------------------------


def composed_page(rng: random.Random) -> tuple[str, list[tuple[int, int]]]:
    """HTML and the stretches of it that are article."""
    word = lambda: "".join(rng.choice("aeioulnrstdm") for _ in range(rng.randint(2, 9)))
    sentence = lambda n: " ".join(word() for _ in range(n)).capitalize() + "."
    title = lambda n: sentence(n) if rng.random() < 0.4 else sentence(n)[:-1]
    out: list[str] = []
    spans: list[tuple[int, int]] = []
    size = lambda: sum(map(len, out))
    links = lambda n: "<ul>" + "".join(f'<li><a href="/{word()}">{word()}</a></li>' for _ in range(n)) + "</ul>"
    odd = lambda: rng.choice(["ad", "advert", "promo", "cookie-notice", "share", "related", "newsletter", "banner", "sponsor", "widget"])

    def named(*usual: str) -> str:
        """A class attribute: the usual names, none that tells anything, or both."""
        kind = rng.random()
        plain = [rng.choice(["box", "row", "col", "wrap", "inner", "x", "c", "grid"]) + rng.choice(["", "-1", "-left", str(rng.randint(1, 40))]) for _ in range(rng.randint(1, 2))]
        names = [rng.choice(usual)] if kind < 0.6 else plain if kind < 0.85 else [rng.choice(usual), *plain]
        return f' {rng.choice(["class", "class", "id"])}="{" ".join(names)}"'

    def rest(kind: str) -> str:
        # What is told by its place and links alone may also stand in elements that say nothing.
        bare = rng.random() < 0.4
        return {
            "nav": f"<div{named('nav', 'main-nav')}>{links(rng.randint(2, 9))}</div>" if bare else f"<nav>{links(rng.randint(2, 9))}</nav>",
            "menu": f"<div{named('menu', 'toolbar')}>{links(rng.randint(2, 9))}</div>",
            "row": f"<div{named('menu', 'breadcrumb')}>" + " ".join(f'<a href="/{word()}">{word()}</a>' for _ in range(rng.randint(1, 6))) + "</div>",
            "header": f"<div{named('header', 'banner')}><a href='/'>{word()}</a> {word()}</div>" if bare else f"<header><a href='/'>{word()}</a> {sentence(rng.randint(1, 5))}</header>",
            "ad": f'<div class="{odd()}">{sentence(rng.randint(2, 30))}</div>',
            "aside": f"<aside><h3>{word()}</h3>{links(rng.randint(1, 6))}<p>{sentence(rng.randint(2, 12))}</p></aside>",
            "side": f"<div{named('sidebar', 'related')}><h3>{word()}</h3>{links(rng.randint(2, 7))}</div>" if bare else f'<div id="sidebar"><p>{sentence(rng.randint(2, 15))}</p>{links(3)}</div>',
            "form": f'<form action="/s"><label>{word()}</label><input name="q"><p>{sentence(4)}</p></form>',
            "comments": '<section class="comments"><h3>' + word() + "</h3>" + "".join(f'<div class="comment"><b>{word()}</b><p>{sentence(rng.randint(3, 40))}</p></div>' for _ in range(rng.randint(1, 5))) + "</section>",
            "footer": (f"<div{named('footer', 'legal')}>" if bare else "<footer>") + rng.choice(["&copy;", "\u00a9", "Copyright", "&copy; 2020"]) + f" {word()}{rng.choice(['.example.com', ''])} " + (sentence(rng.randint(2, 25)) if rng.random() < 0.6 else word()) + ("</div>" if bare else "</footer>"),
        }[kind]

    wrap = rng.random() < 0.3
    out.append(f"<!DOCTYPE html><html><head><title>{sentence(5)}</title><style>p{{margin:0}}</style><script>x()</script></head><body>" + '<div class="wrap">' * wrap)
    out += [rest(rng.choice(["nav", "menu", "row", "header", "ad"])) for _ in range(rng.randint(0, 3))]
    # The article's own names help, say nothing, or mislead.
    own = named("content", "main-content", "post", "entry-content") if rng.random() < 0.75 else f' class="{odd()}-{rng.choice(["story", "box", "widget"])} {rng.choice(["widget", "share", "x"])}"'
    start = rng.choice(["<article>", "<main>", f"<div{own}>", f"<div{own}>", f"<section{own}>", f"<div{own}><div{named('body')}>", "<article>", "<main><article>", f"<article{own}>", ""])
    begin = size()
    out.append(start)
    if rng.random() < 0.8:
        out.append(f"<h1>{title(rng.randint(1, 9))}</h1>")
    # Without an element of its own, or with names that mislead, only paragraphs tell an article.
    told = start in ("<article>", "<main>", "<main><article>")
    for turn in range(rng.choice([0, 1, 1, 2, 3, 5, 8, 12] if told else [1, 2, 3, 5, 8, 12])):
        kind = rng.random()
        text = sentence(rng.randint(1, 90))
        if kind < 0.7 or not told and not turn:
            out.append(f"<p>{text if told or kind < 0.5 else sentence(rng.randint(15, 90))}</p>")
        elif kind < 0.8:
            out.append(f"<p><b>{text}<br>")
        elif kind < 0.86:
            out.append(f"<h2>{title(rng.randint(1, 5))}</h2>")
        elif kind < 0.92:
            out.append("<ul>" + "".join(f"<li>{sentence(rng.randint(2, 12))}</li>" for _ in range(3)) + "</ul>")
        elif kind < 0.96:
            out.append(f"<blockquote>{text}</blockquote>")
        else:
            spans.append((begin, size()))
            out.append(rest(rng.choice(["ad", "aside", "form", "comments"])))
            begin = size()
    out.append("".join(f"</{t}>" for t in reversed(re.findall(r"<([a-z]+)", start))))
    spans.append((begin, size()))
    out += [rest(rng.choice(["aside", "side", "ad", "comments", "form", "menu", "row"])) for _ in range(rng.randint(0, 3))]
    out.append(rest("footer") if rng.random() < 0.8 else "")
    out.append("</div>" * wrap + "</body></html>")
    return "".join(out), spans


def fit(pages: int = PAGES, seed: int = 11) -> Boosted:
    rng = random.Random(seed)
    x, y = [], []
    for _ in range(pages):
        html, spans = composed_page(rng)
        page = Page(html)
        # Nodes are labelled by where their tags stand.
        opened = [m.start() for m in TAG.finditer(html) if m[2] and not m[1]]
        if len(opened) != len(page.tag) - 1:  # a script that holds tags
            continue
        x.append(page.features())
        y.append(np.array([0.0, *(float(any(a <= at < b for a, b in spans)) for at in opened)]))
    return Boosted(np.concatenate(x), np.concatenate(y))


_fitted: list[Boosted] = []


def model() -> Boosted:
    if not _fitted:
        _fitted.append(fit())
    return _fitted[0]


def extract(pages: list[str], trees: Boosted) -> list[str]:
    parsed = [Page(h) for h in pages]
    if not parsed:
        return []
    scores = np.split(trees.score(np.concatenate([p.features() for p in parsed])), np.cumsum([len(p.tag) for p in parsed])[:-1])
    return [p.text(p.decode(s)) for p, s in zip(parsed, scores, strict=True)]


def _extract(trees) -> Callable:  # noqa: ANN001
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo in range(0, batch.num_rows, 200):
                part = batch.slice(lo, 200)
                texts = extract([x or "" for x in part.column(2).to_pylist()], trees.value)
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], ["page_id", "url", "text", "n_chars"])

    return run


def main_text(pages: DataFrame, key: str = "page_id", url: str = "url", html: str = "html") -> DataFrame:
    """page_id, url, text, n_chars of every row of pages."""
    trees = pages.sparkSession.sparkContext.broadcast(model())
    rows = pages.select(F.col(key).cast("long").alias("page_id"), F.col(url).cast("string").alias("url"), F.col(html).cast("string").alias("html"))
    return rows.mapInArrow(_extract(trees), "page_id long, url string, text string, n_chars long")


def op4_html_extraction(spark: SparkSession, sf_dir: str) -> DataFrame:
    return main_text(table(spark, sf_dir, "pages"))
