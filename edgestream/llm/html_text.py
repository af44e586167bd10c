"""Main text of HTML pages by a tree-structured graphical model over the DOM.

Every block element and every run of text within one is a node with a hidden label,
content or not. A node's potential is linear in its features (element kind, words in
its class, id and role, length, links, punctuation); a second potential couples it to
its parent, by the node's kind. Sum-product messages go up and down the tree, level by
level over all pages of a batch at once, and give exact marginals. Runs with a content
marginal of at least one half are the page's text, in page order.

Parameters are learned by gradient ascent on the likelihood of labelled pages: a page
whose content elements carry the attribute ``data-content``. ``labelled_pages`` builds
such pages of many layouts; users can pass their own.

Defined cases: null and empty pages give an empty text; broken markup (open elements,
stray end tags, a cut end) is read as far as it goes; repeated rows give equal results;
scripts, styles, form fields, hidden elements and comments of the markup are never text,
formulas are. Columns with any other name pass through.
"""

from __future__ import annotations

import math
import random
import re
from collections.abc import Iterable, Iterator
from dataclasses import dataclass, field
from html.parser import HTMLParser

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Element names: fixed values of the HTML standard.
INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i ins kbd label mark q rp rt ruby s samp small span strike strong sub sup time tt u var wbr img math mi mn mo ms mtext mrow msup msub msubsup mfrac msqrt mroot mover munder munderover mspace mpadded mstyle menclose mtable mtr mtd semantics".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
SILENT = frozenset("script style noscript template svg head title textarea select button object iframe video audio canvas annotation annotation-xml".split())
IN_HEAD = frozenset("title meta link base script style noscript template".split())
CLOSES_P = frozenset("address article aside blockquote center details dialog dir div dl fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr main menu nav ol p pre section table ul".split())
#: A start tag ends open elements of these names, up to the nearest element of the second set.
ENDS = {
    "li": ({"li"}, {"ul", "ol", "menu"}), "dt": ({"dt", "dd"}, {"dl"}), "dd": ({"dt", "dd"}, {"dl"}),
    "tr": ({"tr", "td", "th"}, {"table"}), "td": ({"td", "th"}, {"tr", "table"}), "th": ({"td", "th"}, {"tr", "table"}),
    "option": ({"option"}, {"select"}), "tbody": ({"thead", "tbody", "tr", "td", "th"}, {"table"}),
}
#: Silent elements that hold a label; one left open ends where a block other than a div starts.
LABELS = frozenset({"button", "select"})
#: Kinds of nodes by element name; the last two are other elements and runs of text.
KINDS = ["html body", "article main", "section", "div center", "p", "h1 h2 h3 h4 h5 h6 hgroup", "ul ol menu dl dir", "li dt dd", "table thead tbody tfoot tr", "td th", "nav", "header", "footer", "aside", "form fieldset dialog", "figure figcaption", "blockquote pre"]
KIND = {name: k for k, names in enumerate(KINDS) for name in names.split()}
OTHER, RUN = len(KINDS), len(KINDS) + 1
#: Parts of class, id and role names.
HINTS = [
    re.compile(r"(?:^|[^a-z])(?:ads?|advert\w*|banner|sponsor\w*|promo\w*|adbox|adslot)(?:[^a-z]|$)"),
    re.compile(r"nav|menu|breadcrumb|pagination|pager|toc|skip"),
    re.compile(r"comment|reply|replies|discuss|disqus|respond|reader"),
    re.compile(r"sidebar|widget|related|recommend|share|social|follow|tags|popular|trending"),
    re.compile(r"cookie|consent|notice|gdpr|popup|modal|overlay|alert|newsletter|subscribe|signup|login|form|search"),
    re.compile(r"header|masthead|footer|copyright|colophon|legal|contentinfo|complementary"),
    re.compile(r"article|content|post|entry|story|main|body|text|prose"),
]
N_FEATURES = RUN + 1 + len(HINTS) + 8
SPACE = re.compile(r"\s+")


@dataclass
class Tree:
    """Nodes in page order; a parent comes before its children."""

    parent: list[int] = field(default_factory=lambda: [-1])
    kind: list[int] = field(default_factory=lambda: [0])
    hints: list[int] = field(default_factory=lambda: [0])
    text: list[str] = field(default_factory=lambda: [""])
    linked: list[int] = field(default_factory=lambda: [0])
    label: list[int] = field(default_factory=lambda: [0])


class Builder(HTMLParser):
    """Builds the tree with the implied end tags that matter for blocks.

    Open elements carry whether their text is left out: those of ``SILENT`` and hidden ones, and all
    within them. They end as others do: by their end tag, an implied end, or the end of an element around them.
    """

    def __init__(self) -> None:
        super().__init__(convert_charrefs=True)
        self.tree = Tree()
        self.open: list[tuple[str, int, bool]] = [("", 0, False)]
        self.links = 0
        self.pieces: list[str] = []
        self.linked = 0

    def _node(self, kind: int, hints: int, text: str, linked: int, label: int) -> int:
        t, top = self.tree, self.open[-1][1]
        t.parent.append(top)
        t.kind.append(kind)
        t.hints.append(hints)
        t.text.append(text)
        t.linked.append(linked)
        t.label.append(label or t.label[top])
        return len(t.parent) - 1

    def _flush(self) -> None:
        if self.pieces:
            text = SPACE.sub(" ", "".join(self.pieces)).strip()
            if text:
                self._node(RUN, 0, text, min(self.linked, len(text)), 0)
            self.pieces, self.linked = [], 0

    def _close(self, k: int) -> None:
        """End the open element at ``k`` and all within; one within a line of text does not end the run."""
        if any(not e[2] for e in self.open[k:]):
            self._flush()
        del self.open[k:]

    def _end(self, names: set, stop: set) -> None:
        for k in range(len(self.open) - 1, 0, -1):
            if self.open[k][0] in names:
                self._close(k)
                return self._end(names, stop)
            if self.open[k][0] in stop:
                return None
        return None

    def handle_starttag(self, tag: str, attrs: list) -> None:
        if self.open[-1][0] == "head" and tag not in IN_HEAD:
            self.open.pop()
        if tag == "body":
            self._end({"head"}, set())
        if tag in CLOSES_P and tag != "div" and any(e[0] in LABELS for e in self.open):
            self._end(LABELS, {"table", "td", "th", "article", "section", "div", "body", "li", "blockquote"})
        if tag not in SILENT and tag not in INLINE:
            if tag in CLOSES_P:
                self._end({"p"}, {"table", "td", "th", "article", "section", "div", "body", "li", "blockquote", "button", "object"})
            if tag in ENDS:
                self._end(*ENDS[tag])
        muted = self.open[-1][2]
        hidden = any(k == "hidden" for k, _ in attrs)
        if tag in SILENT or muted or hidden:
            if tag in VOID or tag in ("html", "body") or (tag in INLINE and not hidden):
                return
            if tag not in SILENT and tag not in INLINE and not muted:
                self._flush()
            self.open.append((tag, self.open[-1][1], True))
        elif tag == "a":
            self.links = 1
        elif tag == "br":
            self.pieces.append("\n")
        elif tag not in INLINE:
            self._flush()
            if tag in VOID or tag in ("html", "body"):
                return
            own = " ".join(v for k, v in attrs if k in ("class", "id", "role", "itemprop") and v).lower()
            hints = sum(1 << k for k, h in enumerate(HINTS) if h.search(own)) if own else 0
            label = int(any(k == "data-content" for k, _ in attrs))
            self.links = 0
            self.open.append((tag, self._node(KIND.get(tag, OTHER), hints, "", 0, label), False))

    def handle_startendtag(self, tag: str, attrs: list) -> None:
        depth = len(self.open)
        foreign = tag == "svg" or any(e[0] == "svg" for e in self.open)
        self.handle_starttag(tag, attrs)
        # A slash means nothing on HTML elements other than the void ones and foreign ones.
        if foreign and len(self.open) == depth + 1:
            self.open.pop()

    def handle_endtag(self, tag: str) -> None:
        if tag == "a" and not self.open[-1][2]:
            self.links = 0
        if tag not in VOID:
            for k in range(len(self.open) - 1, 0, -1):
                if self.open[k][0] == tag:
                    self._close(k)
                    break
                if tag in INLINE and not self.open[k][2]:
                    break

    def handle_data(self, data: str) -> None:
        if not self.open[-1][2]:
            self.pieces.append(data)
            if self.links:
                self.linked += len(data.strip())


def parse(html: str | None) -> Tree:
    b = Builder()
    b.feed(html or "")
    b.close()
    b._flush()
    return b.tree


@dataclass
class Forest:
    """Arrays over the nodes of several trees, in levels from the roots."""

    parent: np.ndarray
    kind: np.ndarray
    x: np.ndarray
    label: np.ndarray
    levels: list[np.ndarray]
    first: np.ndarray


def forest(trees: list[Tree]) -> Forest:
    sizes = [len(t.parent) for t in trees]
    first = np.cumsum([0, *sizes[:-1]])
    parent = np.concatenate([np.array(t.parent) + f for t, f in zip(trees, first, strict=True)])
    parent[first] = -1
    kind = np.concatenate([np.array(t.kind) for t in trees])
    hints = np.concatenate([np.array(t.hints) for t in trees])
    texts = [s for t in trees for s in t.text]
    n = len(parent)
    length = np.array([len(s) for s in texts], float)
    marks = np.array([sum(map(s.count, ".,!?;:")) for s in texts], float)
    linked = np.array([v for t in trees for v in t.linked], float)
    runs = (kind == RUN).astype(float)
    own_length, own_runs, own_linked = length.copy(), runs.copy(), linked.copy()
    depth = np.zeros(n, np.int64)
    for i in range(n):  # parents come first
        if parent[i] >= 0:
            depth[i] = depth[parent[i]] + 1
    levels = [np.flatnonzero(depth == d) for d in range(depth.max() + 1)]
    for level in reversed(levels[1:]):
        for a in (length, marks, linked, runs):
            np.add.at(a, parent[level], a[level])
    x = np.zeros((n, N_FEATURES))
    x[np.arange(n), kind] = 1
    for k in range(len(HINTS)):
        x[:, RUN + 1 + k] = (hints >> k) & 1
    base = RUN + 1 + len(HINTS)
    share = linked / np.maximum(length, 1)
    is_run = kind == RUN
    x[:, base] = np.minimum(np.log1p(length), 8) / 8 * ~is_run
    x[:, base + 1] = share * ~is_run
    x[:, base + 2] = np.minimum(np.log1p(own_length), 6) / 6 * is_run
    x[:, base + 3] = own_linked / np.maximum(own_length, 1) * is_run
    x[:, base + 4] = np.minimum(marks / np.maximum(length, 1) * 30, 2) * is_run
    x[:, base + 5] = (share > 0.6) & ~is_run
    x[:, base + 6] = np.minimum(length / np.maximum(runs, 1) / 200, 2) * ~is_run
    x[:, base + 7] = 1
    label = np.concatenate([np.array(t.label) for t in trees])
    return Forest(parent, kind, x, label, levels, first)


@dataclass
class Model:
    """Unary weights, and a 2 by 2 table of log potentials (parent's label, own label) for each kind."""

    w: np.ndarray
    pair: np.ndarray

    def marginals(self, f: Forest) -> tuple[np.ndarray, np.ndarray]:
        """Probabilities of label 1, and of (parent's label, own label), by messages up and down."""
        n = len(f.parent)
        belief = np.zeros((n, 2))
        belief[:, 1] = f.x @ self.w
        up = np.zeros((n, 2))
        pair = self.pair[f.kind]
        for level in reversed(f.levels[1:]):
            up[level] = np.logaddexp(pair[level, :, 0] + belief[level, None, 0], pair[level, :, 1] + belief[level, None, 1])
            np.add.at(belief, f.parent[level], up[level])
        edge = np.zeros((n, 2, 2))
        for level in f.levels[1:]:
            above = belief[f.parent[level]] - up[level]
            joint = above[:, :, None] + pair[level] + belief[level, None, :]
            down = np.logaddexp(above[:, 0, None] + pair[level, 0], above[:, 1, None] + pair[level, 1])
            belief[level] += down
            joint -= joint.max((1, 2), keepdims=True)
            e = np.exp(joint)
            edge[level] = e / e.sum((1, 2), keepdims=True)
        return 1 / (1 + np.exp(np.clip(belief[:, 0] - belief[:, 1], -500, 500))), edge

    def texts(self, pages: Iterable[str | None]) -> list[str]:
        trees = [parse(p) for p in pages]
        if not trees:
            return []
        f = forest(trees)
        p, _ = self.marginals(f)
        out = []
        for t, start in zip(trees, f.first, strict=True):
            out.append("\n\n".join(s for k, s in enumerate(t.text) if s and p[start + k] >= 0.5))
        return out

    def extract(self, df: DataFrame, html: str = "html", out: str = "text", batch_chars: int = 2_000_000) -> DataFrame:
        """``df`` with the main text of each page."""
        own = df.sparkSession.sparkContext.broadcast(self)

        def run(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
            for pages in batches:
                got, part, held = [], [], 0
                for page in pages:
                    part.append(page)
                    held += len(page or "")
                    if held > batch_chars:
                        got += own.value.texts(part)
                        part, held = [], 0
                yield pd.Series(got + own.value.texts(part), index=pages.index, dtype=object)

        return df.withColumn(out, F.pandas_udf(run, "string")(F.col(html)))


def fit(pages: list[str], steps: int = 250, penalty: float = 3e-6) -> Model:
    """Maximum likelihood on labelled pages, with a Gaussian prior."""
    f = forest([parse(p) for p in pages])
    y = f.label.astype(float)
    inner = f.parent >= 0
    seen = np.zeros((RUN + 1, 2, 2))
    np.add.at(seen, (f.kind[inner], f.label[f.parent[inner]], f.label[inner]), 1)
    params = [np.zeros(N_FEATURES), np.zeros((RUN + 1, 2, 2))]
    m, v = [np.zeros_like(p) for p in params], [np.zeros_like(p) for p in params]
    for t in range(1, steps + 1):
        rate = 0.6 * (1 - t / (steps + 1)) + 0.02
        p, edge = Model(*params).marginals(f)
        expected = np.zeros_like(seen)
        np.add.at(expected, f.kind[inner], edge[inner])
        grads = [f.x.T @ (y - p) / len(y) - penalty * params[0], (seen - expected) / len(y) - penalty * params[1]]
        for k, g in enumerate(grads):
            m[k], v[k] = 0.9 * m[k] + 0.1 * g, 0.99 * v[k] + 0.01 * g * g
            params[k] = params[k] + rate * (m[k] / (1 - 0.9**t)) / (np.sqrt(v[k] / (1 - 0.99**t)) + 1e-8)
    return Model(*params)


def labelled_pages(n: int = 160, seed: int = 3) -> list[str]:
    """Pages of many layouts whose content carries ``data-content``; the words are invented."""
    rng = random.Random(seed)
    syllables = "ba de ki lo mu na pe ri so ta ve wi zo ul an er is on".split()

    def words(a: int, b: int) -> str:
        return " ".join("".join(rng.choice(syllables) for _ in range(rng.randint(1, 4))) for _ in range(rng.randint(a, b)))

    def sentence(a: int = 4, b: int = 20) -> str:
        return words(a, b).capitalize() + rng.choice([".", ".", ".", "!", "?"])

    def prose(a: int = 1, b: int = 6) -> str:
        return " ".join(sentence() for _ in range(rng.randint(a, b)))

    def filler() -> str:
        return rng.choice([prose(1, 2), prose(1, 6), prose(3, 9), words(1, 30)])

    def links(k: int, item: str = "li") -> str:
        return "".join(f'<{item}><a href="/{words(1, 1)}">{words(1, 3)}{rng.choice(["", "", ".", ","])}</a></{item}>' for _ in range(k))

    def maybe(p: float, s: str) -> str:
        return s if rng.random() < p else ""

    def menu() -> str:
        return rng.choice(['<nav><ul>{}</ul></nav>', '<div class="menu"><ul>{}</ul></div>', '<div id="navigation"><ul>{}</ul></div>', '<ul class="nav">{}</ul>', '<div role="navigation"><ul>{}</ul></div>']).format(links(rng.randint(3, 12)))

    def advert() -> str:
        return rng.choice(['<div class="ad">{}</div>', '<div class="ads">{}</div>', '<div class="advert"><p>{}</p></div>', '<div id="ad-slot"><a href="/x">{}</a></div>', '<div class="sponsored"><p>{}</p></div>', '<aside class="promo"><p>{}</p></aside>']).format(filler())

    def notice() -> str:
        return rng.choice(['<div class="cookie-notice"><p>{}</p><button>Ok</button></div>', '<div id="consent">{}</div>', '<div class="notice">{}</div>', '<dialog><p>{}</p></dialog>', '<div class="popup"><p>{}</p></div>']).format(filler())

    def side() -> str:
        body = f"<h3>{words(1, 3)}</h3><ul>{links(rng.randint(2, 8))}</ul>" + maybe(0.5, f"<p>{filler()}</p>")
        return rng.choice(["<aside>{}</aside>", '<div class="sidebar">{}</div>', '<div id="sidebar" class="widget">{}</div>', '<div class="related">{}</div>']).format(body)

    def form() -> str:
        return rng.choice(['<form action="/s"><label>{}</label><input name="q"><p>{}</p></form>', '<div class="newsletter"><p>{}</p><form><p>{}</p><input></form></div>', '<form class="search"><div>{} {}</div></form>']).format(words(1, 4), sentence())

    def comments() -> str:
        one = lambda: rng.choice(['<div class="comment"><p class="author">{}</p><p>{}</p></div>', "<li><div><b>{}</b><p>{}</p></div></li>", '<article class="comment"><h4>{}</h4><p>{}</p></article>']).format(words(1, 2), prose(1, 4))
        body = "".join(one() for _ in range(rng.randint(1, 6)))
        return rng.choice(['<section id="comments"><h2>Comments</h2>{}</section>', '<div class="comments">{}</div>', '<ol class="comment-list">{}</ol>', '<div class="reader-comments"><h3>Replies</h3>{}</div>']).format(body)

    def header() -> str:
        return rng.choice(["<header><h1>{0}</h1>{1}</header>", '<div id="header"><p>{0}</p>{1}</div>', '<header><div class="logo"><a href="/">{0}</a></div>{1}</header>', '<div class="masthead">{0}{1}</div>']).format(words(1, 3), maybe(0.7, menu()))

    def footer() -> str:
        return rng.choice(["<footer>{}</footer>", "<footer><p>{}</p></footer>", '<div id="footer">{}</div>', '<div class="footer"><p>{}</p></div>', '<footer><div class="copyright">{}</div></footer>']).format(f"&copy; {words(1, 2)} &middot; {filler()}" + maybe(0.4, f"<ul>{links(4)}</ul>"))

    def piece() -> str:
        return rng.choices(
            ["<p>" + rng.choice([prose(), prose(), words(1, 12), words(5, 60)]) + "</p>", "<p><b>" + prose() + "<br>", f"<h2>{words(2, 7)}</h2>", f'<p>{prose()} <a href="/y">{words(1, 3)}</a> {prose(1, 2)}</p>', "<ul>" + "".join(f"<li>{sentence()}</li>" for _ in range(rng.randint(2, 5))) + "</ul>", f"<blockquote><p>{prose()}</p></blockquote>", f"<pre>{words(3, 20)}</pre>", f"<figure><img src=i><figcaption>{sentence()}</figcaption></figure>", "<table>" + "".join(f"<tr><td>{words(1, 3)}</td><td>{words(1, 3)}</td></tr>" for _ in range(3)) + "</table>", f"<div>{prose()}</div>", f"<p>{words(1, 2)}.</p>"],
            [10, 3, 3, 3, 2, 1.5, 0.7, 1, 0.7, 1.5, 2],
        )[0]

    pages = []
    for _ in range(n):
        shell = rng.choice(["<article data-content>{}</article>", "<article data-content>{}</article>", '<main><article data-content class="post">{}</article></main>', '<div class="content" data-content>{}</div>', '<div id="main-content"><div class="entry" data-content>{}</div></div>', '<main data-content>{}</main>', '<section class="story" data-content>{}</section>', '<div class="wrap"><div class="article-body" data-content>{}</div></div>'])
        inside = f"<h1>{words(2, 9)}</h1>" + "".join(piece() for _ in range(rng.randint(1, 14)))
        extra = ""
        if "<article" in shell and rng.random() < 0.25:  # foreign parts within the article's element
            body, after = shell.replace(" data-content", "").format("{}"), advert() + maybe(0.5, comments()) + maybe(0.4, form())
            parts = re.sub(r"<(h1|p|ul|blockquote|pre|figure|table|div|h2)>", r"<\1 data-content>", inside)
            middle = body.format(parts + after)
        else:
            middle = shell.format(inside)
        if rng.random() < 0.4:
            extra = comments()
        head = f"<!DOCTYPE html><html><head><title>{words(2, 6)}</title><style>p{{}}</style><script>var t='</p>';</script></head><body>"
        page = head + maybe(0.3, notice()) + rng.choice([header() + maybe(0.5, menu()), menu(), menu()]) + maybe(0.6, advert()) + maybe(0.3, side()) + middle + extra + maybe(0.3, advert()) + maybe(0.3, side()) + maybe(0.3, form()) + footer() + rng.choice(["</body></html>", ""])
        pages.append(page)
    return pages
