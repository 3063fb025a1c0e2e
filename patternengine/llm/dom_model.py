"""Main-text extraction with a tree-structured graphical model over the page's block elements.

Every block element is a binary variable: part of the main text or not. Node potentials come from the tag, the words
of class, id and role, and measures of the text below; parent-child potentials depend on whether the parent is the
body and whether the child is a container. Sum-product messages pass from the leaves to the root and back and give
exact marginals; a block of text is kept where its element's marginal is at least one half. Weights are fitted by
gradient ascent on the exact likelihood of labelled pages, whose expectations are the same marginals.

The labelled pages are made here from a seed (``LABELLED_PAGES`` of them): layouts with and without telling tags,
menus, headers, footers, sidebars, notices, adverts, forms and reader comments around and inside an article.

Defined cases: null or empty html gives an empty text; broken markup is repaired as far as blocks need it (unclosed
elements, stray end tags, unclosed comments and scripts); repeated pages are extracted row by row.
"""

from __future__ import annotations

import html
import math
import random
import re
from collections.abc import Iterator
from dataclasses import dataclass, field
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

from patternengine.llm.common import slices, table

LABELLED_PAGES, EPOCHS, SEED = 600, 10, 7

#: Element names of the public HTML standard, by their part in the layout.
CONTAINERS = set("html body article main section div header footer nav aside form table tbody thead tfoot tr ul ol dl fieldset figure details dialog search".split())
TEXTUAL = set("p h1 h2 h3 h4 h5 h6 li dt dd td th pre blockquote figcaption address summary legend caption center hgroup".split())
HEADINGS = {f"h{k}" for k in range(1, 7)}
BLOCKS = CONTAINERS | TEXTUAL
SILENT = "script style noscript template iframe textarea select button object audio video canvas title datalist".split()
#: Elements of other languages, which may be closed in their own tag and may hold themselves.
FOREIGN = {"svg"}
CLOSES = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}}
SCOPES = {"li": {"ul", "ol"}, "dt": {"dl"}, "dd": {"dl"}, "tr": {"table", "tbody", "thead", "tfoot"}, "td": {"tr"}, "th": {"tr"}}

_TOKEN = re.compile(
    r"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)"
    rf"|<({'|'.join(SILENT)})(?=[\s/>])(?>[^>\"']|\"[^\"]*\"|'[^']*')*+>.*?(?:</\1\s*>|\Z)"
    r"|<(/?)([a-zA-Z][^\s/>]*)((?>[^>\"']|\"[^\"]*\"|'[^']*')*+)>"
    r"|<[!?/][^>]*(?:>|\Z)|<[a-zA-Z][^>]*(?:>|\Z)|[^<]+|<",
    re.DOTALL | re.IGNORECASE,
)
_NAMES = re.compile(r"\b(?:class|id|role|aria-label)\s*=\s*(\"[^\"]*\"|'[^']*'|[^\s>]+)", re.IGNORECASE)
_WORDS = re.compile(r"[a-z]+|[A-Z][a-z]*")


@dataclass
class Node:
    tag: str
    parent: int
    names: str = ""
    chars: int = 0
    linked: int = 0
    stops: int = 0
    inputs: int = 0
    links: int = 0
    label: int = -1


@dataclass
class Page:
    nodes: list[Node] = field(default_factory=list)
    blocks: list[tuple[int, str]] = field(default_factory=list)  # element and its text, in page order


def parse(source: str) -> Page:
    """Block elements and the pieces of text directly in them."""
    page = Page([Node("body", -1)])
    stack, buffer, in_link, foreign = [0], [], False, 0

    def flush() -> None:
        text = " ".join("".join(buffer).split())
        buffer.clear()
        if text:
            page.blocks.append((stack[-1], text))

    for m in _TOKEN.finditer(source):
        name = m[3]
        if name and name.lower() in FOREIGN:
            if m[2]:
                foreign = max(0, foreign - 1)
            elif not m[4].rstrip().endswith("/"):
                foreign += 1
            continue
        if foreign and name and name.lower() in BLOCKS:
            foreign = 0  # a block of the page ends what was left open
        if foreign:
            continue
        if name is None:
            piece = m[0]
            if piece[0] != "<" or piece == "<":
                piece = html.unescape(piece)
                buffer.append(piece)
                node = page.nodes[stack[-1]]
                n = len(piece.strip())
                node.chars += n
                node.linked += n if in_link else 0
                node.stops += piece.count(".") + piece.count(",") + piece.count("!") + piece.count("?")
            elif m[1] and m[1].lower() in ("textarea", "select", "button"):
                page.nodes[stack[-1]].inputs += 1
            continue
        tag, closing = name.lower(), m[2]
        if tag not in BLOCKS:
            if tag == "a":
                in_link = not closing
                page.nodes[stack[-1]].links += not closing
            elif tag == "input":
                page.nodes[stack[-1]].inputs += 1
            elif tag in ("br", "hr", "img", "wbr"):
                buffer.append(" ")
            continue
        if tag in ("html", "body"):
            if not closing and tag == "body":
                flush()
                page.nodes[0].names += _names(m[4])
            continue
        flush()
        in_link = False
        if closing:
            for k in range(len(stack) - 1, 0, -1):
                if page.nodes[stack[k]].tag == tag or tag in HEADINGS and page.nodes[stack[k]].tag in HEADINGS:
                    del stack[k:]
                    break
            continue
        if page.nodes[stack[-1]].tag == "p":
            stack.pop()
        elif tag in CLOSES:
            for k in range(len(stack) - 1, 0, -1):
                open_ = page.nodes[stack[k]].tag
                if open_ in CLOSES[tag]:
                    del stack[k:]
                elif open_ in SCOPES[tag]:
                    break
        page.nodes.append(Node(tag, stack[-1], _names(m[4])))
        stack.append(len(page.nodes) - 1)
    flush()
    return page


def _names(attributes: str) -> str:
    return " " + " ".join(_NAMES.findall(attributes)) if attributes.strip() else ""


def _step(x: float, marks: tuple[float, ...]) -> int:
    return sum(x >= m for m in marks)


def node_features(page: Page) -> list[list[str]]:
    """Names of the active features of each element; measures cover its whole subtree."""
    nodes = page.nodes
    total = [[n.chars, n.linked, n.stops, n.inputs, n.links] for n in nodes]
    for i in range(len(nodes) - 1, 0, -1):
        up = total[nodes[i].parent]
        for k in range(5):
            up[k] += total[i][k]
    out = []
    for n, (chars, linked, stops, inputs, links) in zip(nodes, total, strict=True):
        f = ["one", "tag=" + n.tag]
        f.append(f"chars={_step(chars, (1, 25, 80, 250, 1000))}")
        f.append(f"linked={_step(linked / chars if chars else 0, (0.01, 0.25, 0.6))}")
        f.append(f"stops={_step(stops / chars * 100 if chars else 0, (0.3, 1.0))}")
        f.append(f"inputs={min(inputs, 1)}")
        if n.names:
            f += ["name=" + w.lower() for w in set(_WORDS.findall(n.names)) if len(w) > 1]
        out.append(f)
    return out


def edge_kind(page: Page, i: int) -> int:
    return 2 * (page.nodes[i].parent == 0) + (page.nodes[i].tag in CONTAINERS)


def marginals(page: Page, scores: list[float], edges: np.ndarray) -> tuple[list[float], list[tuple]]:
    """Exact marginals of label 1 and, per edge, the joint (p00, p01, p10, p11) by two message passes."""
    n, nodes = len(page.nodes), page.nodes
    kinds = [edge_kind(page, i) for i in range(n)]
    tables = [tuple(math.exp(v) for v in row) for row in edges.tolist()]
    own = [(1.0, math.exp(max(-30.0, min(30.0, s)))) for s in scores]
    below = [list(o) for o in own]  # own potential times messages from children
    up = [(1.0, 1.0)] * n
    for i in range(n - 1, 0, -1):  # children come after their parents
        t, (b0, b1) = tables[kinds[i]], below[i]
        m0, m1 = t[0] * b0 + t[1] * b1, t[2] * b0 + t[3] * b1
        z = m0 + m1
        up[i] = (m0 / z, m1 / z)
        p = below[nodes[i].parent]
        p[0] *= up[i][0]
        p[1] *= up[i][1]
        z = p[0] + p[1]
        p[0] /= z
        p[1] /= z
    full = [tuple(b) for b in below]
    joints = [()] * n
    z = full[0][0] + full[0][1]
    full[0] = (full[0][0] / z, full[0][1] / z)
    for i in range(1, n):
        t, (b0, b1), f, u = tables[kinds[i]], below[i], full[nodes[i].parent], up[i]
        o0, o1 = f[0] / max(u[0], 1e-300), f[1] / max(u[1], 1e-300)  # the parent without this child
        j = (o0 * t[0] * b0, o0 * t[1] * b1, o1 * t[2] * b0, o1 * t[3] * b1)
        z = sum(j)
        joints[i] = tuple(x / z for x in j)
        full[i] = (joints[i][0] + joints[i][2], joints[i][1] + joints[i][3])
    return [f[1] for f in full], joints


@dataclass
class Model:
    weights: dict[str, float]
    edges: np.ndarray  # four kinds, each (00, 01, 10, 11), parent first

    def scores(self, page: Page) -> list[float]:
        w = self.weights
        return [sum(w.get(f, 0.0) for f in fs) for fs in node_features(page)]

    def keep(self, page: Page) -> list[float]:
        return marginals(page, self.scores(page), self.edges)[0]

    def extract(self, source: str) -> str:
        page = parse(source)
        if not page.blocks:
            return ""
        p = self.keep(page)
        return "\n\n".join(text for i, text in page.blocks if p[i] >= 0.5)


def fit(pages: list[Page], epochs: int = EPOCHS, rate: float = 0.25, decay: float = 1e-3) -> Model:
    """Gradient ascent (per-coordinate rates) on the likelihood of the labels of ``pages``."""
    model = Model({}, np.zeros((4, 4)))
    feats = [node_features(p) for p in pages]
    squares, edge_squares = {}, np.full((4, 4), 1e-6)
    order, rng = list(range(len(pages))), random.Random(SEED)
    for _ in range(epochs):
        rng.shuffle(order)
        for k in order:
            page, fs = pages[k], feats[k]
            w = model.weights
            p, joints = marginals(page, [sum(w.get(f, 0.0) for f in x) for x in fs], model.edges)
            grad: dict[str, float] = {}
            edge_grad = np.zeros((4, 4))
            for i, node in enumerate(page.nodes):
                for f in fs[i]:
                    grad[f] = grad.get(f, 0.0) + node.label - p[i]
                if i:
                    kind = edge_kind(page, i)
                    edge_grad[kind] -= joints[i]
                    edge_grad[kind, 2 * page.nodes[node.parent].label + node.label] += 1
            for f, g in grad.items():
                g -= decay * w.get(f, 0.0)
                squares[f] = squares.get(f, 1e-6) + g * g
                w[f] = w.get(f, 0.0) + rate * g / math.sqrt(squares[f])
            edge_grad -= decay * model.edges
            edge_squares += edge_grad**2
            model.edges += rate * edge_grad / np.sqrt(edge_squares)
    return model


class _Maker:
    """Makes labelled pages. Labels travel in an attribute that the features never see."""

    def __init__(self, rng: random.Random):
        self.r = rng

    def words(self, low: int, high: int) -> str:
        syllables = "an er on th in re de la su mo ti ka lo ve ni ra".split()
        out, same = [], "".join(self.r.choices(syllables, k=2))
        plain, repeated = self.r.random() < 0.2, self.r.random() < 0.05
        for _ in range(self.r.randint(low, high)):
            w = same if repeated else "".join(self.r.choice(syllables) for _ in range(self.r.randint(1, 4)))
            out.append(w + ("" if plain else self.r.choice(["", "", "", "", "", ",", "."])))
        return " ".join(out).capitalize()

    def some(self, make, low: int, high: int) -> str:
        return "".join(make() for _ in range(self.r.randint(low, high)))

    def link(self) -> str:
        return f'<a href="/x">{self.words(1, 4)}</a>'

    def box(self, inner: str, tags: list[str], names: list[str], label: int = 0, bare: float = 0.15) -> str:
        tag = self.r.choice(tags)
        name = "" if self.r.random() < bare else f' {self.r.choice(["class", "class", "id"])}="{self.r.choice(names)}"'
        return f"<{tag}{name} data-label={label}>{inner}</{tag}>"

    def links(self) -> str:
        return "<ul>" + self.some(lambda: f"<li>{self.link()}</li>", 2, 8) + "</ul>"

    def menu(self) -> str:
        return self.box(self.r.choice([self.links, lambda: self.some(self.link, 2, 7)])(), ["nav", "nav", "div"], ["menu", "nav", "navbar", "main-nav", "breadcrumbs", "topnav", "navigation"], bare=0.1)

    def top(self) -> str:
        inner = self.r.choice([f"<h1>{self.words(1, 4)}</h1>", f"<p>{self.words(2, 8)}</p>", f"<div>{self.link()}</div>"]) + (self.menu() if self.r.random() < 0.4 else "")
        return self.box(inner, ["header", "header", "div"], ["header", "site-header", "masthead", "top", "branding", "page-head"], bare=0.1)

    def bottom(self) -> str:
        inner = self.r.choice([f"&copy; {self.words(2, 12)}", f"<p>&copy; {self.words(2, 30)}</p>", self.links() + f"<p>{self.words(3, 25)}</p>"])
        return self.box(inner, ["footer", "footer", "div"], ["footer", "site-footer", "colophon", "copyright", "legal", "bottom"], bare=0.1)

    def side(self) -> str:
        inner = f"<h3>{self.words(1, 3)}</h3>" + self.r.choice([self.links(), f"<p>{self.words(5, 60)}</p>", f"<p>{self.words(5, 40)}</p>" + self.links()])
        return self.box(inner, ["aside", "aside", "div"], ["sidebar", "side", "widget", "related", "related-posts", "rail", "recommended", "share", "social", "newsletter", "author-bio", "trending", "popular"], bare=0.1)

    def notice(self) -> str:
        inner = self.r.choice([self.words(5, 40), f"<p>{self.words(5, 60)}</p>"]) + self.r.choice(["", "<button>ok</button>", self.link()])
        return self.box(inner, ["div", "div", "section", "dialog", "aside"], ["cookie", "cookie-notice", "cookies", "consent", "gdpr", "notice", "banner", "alert", "popup", "modal", "overlay", "privacy", "cookie-banner", "paywall", "subscribe"], bare=0.0)

    def advert(self) -> str:
        inner = self.r.choice([self.words(3, 45), f"<p>{self.words(3, 60)}</p>", f"<p>{self.link()}</p>"])
        return self.box(inner, ["div", "div", "aside", "section"], ["ad", "ads", "advert", "advertisement", "sponsored", "promo", "ad-slot", "promotion", "sponsor", "adsbox", "ad banner"], bare=0.0)

    def form(self) -> str:
        return self.box(f"<p>{self.words(1, 15)}</p><label>{self.words(1, 3)}</label><input name=q>{self.r.choice(['', '<textarea>x</textarea>'])}<button>{self.words(1, 2)}</button>", ["form"], ["search", "signup", "login", "contact", "newsletter", "comment-form"], bare=0.4)

    def comments(self) -> str:
        def one() -> str:
            inner = self.r.choice([f"<p>{self.words(4, 80)}</p>", self.words(4, 80), f"<h4>{self.words(1, 2)}</h4><p>{self.words(4, 90)}</p><p>{self.words(4, 50)}</p>"])
            return self.box(inner, ["div", "li", "article", "p"], ["comment", "reply", "comment-body", "response", "user-comment"], bare=0.3)

        inner = f"<h2>{self.words(1, 3)}</h2>" + self.some(one, 1, 5) + (self.form() if self.r.random() < 0.4 else "")
        return self.box(inner, ["section", "div", "div", "ol", "ul"], ["comments", "comment-list", "discussion", "responses", "replies", "disqus", "comments-area", "reader-comments"], bare=0.0)

    def body_text(self) -> str:
        kind = self.r.random()
        if kind < 0.7:
            inner = self.words(1, self.r.choice([12, 30, 140, 140])) if self.r.random() < 0.85 else self.words(1, 10) + " " + self.link() + " " + self.words(1, 40)
            return f"<p data-label=1>{inner}</p>"
        if kind < 0.8:
            level = self.r.randint(2, 4)
            return f"<h{level} data-label=1>{self.words(1, 7)}</h{level}>"
        if kind < 0.88:
            return "<ul data-label=1>" + self.some(lambda: f"<li data-label=1>{self.words(1, 25)}</li>", 2, 5) + "</ul>"
        if kind < 0.93:
            return f"<blockquote data-label=1><p data-label=1>{self.words(5, 40)}</p></blockquote>"
        if kind < 0.96:
            return f"<pre data-label=1>{self.words(3, 40)}</pre>"
        return "<table data-label=1><tr data-label=1>" + self.some(lambda: f"<td data-label=1>{self.words(1, 6)}</td>", 2, 4) + "</tr></table>"

    def article(self) -> str:
        parts = [f"<h1 data-label=1>{self.words(1, 9)}</h1>"] if self.r.random() < 0.85 else []
        if self.r.random() < 0.25:
            parts = [f"<header data-label=1>{''.join(parts)}</header>"] if parts else parts
        parts += [self.body_text() for _ in range(self.r.choice([self.r.randint(1, 3), self.r.randint(2, 9)]))]
        for make, chance in ((self.advert, 0.35), (self.side, 0.2), (self.form, 0.12), (self.notice, 0.1)):
            if self.r.random() < chance:
                parts.insert(self.r.randint(1, len(parts)), make())
        if self.r.random() < 0.2:
            parts.append(self.comments())
        inner = "".join(parts)
        if self.r.random() < 0.2:
            inner = f'<div class="{self.r.choice(["body", "text", "inner", "wrap", "content", "entry-content"])}" data-label=1>{inner}</div>'
        if self.r.random() < 0.06:
            return inner  # an article straight in the body
        return self.box(inner, ["article", "article", "article", "main", "div", "section"], ["content", "post", "article", "main", "entry", "story", "article-body", "main-content", "post-content", "text"], label=1, bare=0.4)

    def page(self) -> str:
        before = [m() for m, c in ((self.notice, 0.3), (self.top, 0.6), (self.menu, 0.7), (self.advert, 0.5), (self.side, 0.15), (self.form, 0.15)) if self.r.random() < c]
        after = [m() for m, c in ((self.advert, 0.25), (self.comments, 0.4), (self.side, 0.5), (self.form, 0.2), (self.bottom, 0.8), (self.notice, 0.2)) if self.r.random() < c]
        self.r.shuffle(before)
        inner = "".join(before) + self.article() + "".join(after)
        if self.r.random() < 0.2:
            inner = f'<div class="{self.r.choice(["wrapper", "container", "page", "site", "layout"])}">{inner}</div>'
        return f"<html><head><title>x</title></head><body>{inner}</body></html>"


def labelled_pages(n: int = LABELLED_PAGES, seed: int = SEED) -> list[tuple[str, Page]]:
    """Pages with a label on every element: 1 inside the article and not inside anything foreign to it."""
    out = []
    for k in range(n):
        source = _Maker(random.Random(seed * 100_003 + k)).page()
        page = parse(source)
        marks = [int(x) if x else None for x in re.findall(r"<(?:" + "|".join(BLOCKS - {"html", "body"}) + r")\b[^>]*?(?:data-label=(\d))?>", source)]
        for node, mark in zip(page.nodes[1:], marks, strict=True):
            node.label = mark if mark is not None else max(0, page.nodes[node.parent].label if node.parent else 0)
        page.nodes[0].label = 0
        out.append((re.sub(r" data-label=\d", "", source), page))
    return out


@lru_cache(maxsize=1)
def trained() -> Model:
    return fit([p for _, p in labelled_pages()])


def extract(pages: DataFrame, model: Model, html_column: str = "html", out: str = "text") -> DataFrame:
    """``pages`` with the main text in place of the html. A narrow pass over the scan; the model is a few kB."""
    kept = [f for f in pages.schema.fields if f.name not in (html_column, out, "n_chars")]
    names = [f.name for f in kept]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, html_column):
            sources = batch.column(batch.schema.get_field_index(html_column)).to_pylist()
            texts = [model.extract(s) if s else "" for s in sources]
            columns = [batch.column(batch.schema.get_field_index(n)) for n in names]
            yield pa.RecordBatch.from_arrays([*columns, pa.array(texts, pa.string()), pa.array(map(len, texts), pa.int64())], [*names, out, "n_chars"])

    return pages.mapInArrow(run, T.StructType([*kept, T.StructField(out, T.StringType()), T.StructField("n_chars", T.LongType())]))


def op8(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract(table(spark, sf_dir, "pages").select("page_id", "url", "html"), trained())
