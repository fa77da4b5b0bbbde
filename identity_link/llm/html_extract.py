"""Operator 1: main text of web pages by a tree-structured graphical model over the DOM.

Each element is a binary variable: content or not; inline markup only if it has a class, id or role, otherwise it belongs to what holds it. A node potential scores the element by its
own features (tag, class and id words, link density, length, share of the page's words, titles and paragraphs in it, depth, whether it is
inside of a named article or of a named other part); a potential for each parent-child edge, with a table
for each kind of child, connects it to its parent. Sum-product messages pass upward and then downward and give each
element's exact marginal. Text belongs to the nearest such element and is kept if its marginal is at least one half.

Weights are trained by gradient ascent on the likelihood of labelled pages: by default ``labelled_pages``, a bounded set
(a parameter) drawn from templates with articles, menus, headers, footers, sidebars, notices, adverts, forms and reader comments,
each element labelled by an attribute. Other labelled pages can be passed to ``train``.

Character references are decoded, white space inside a block becomes one space, blocks are joined by one space in
page order. Null html counts as empty: empty text. Pages without content give empty text. Unclosed and stray tags are
repaired as browsers do for paragraphs, list items and table cells. Extra columns are not read.
"""

from __future__ import annotations

import functools
import html
import random
import re
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

# fixed values of the language: kinds of elements
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style title textarea iframe noembed noframes xmp".split())
HIDDEN = RAW | frozenset("head noscript template svg math object select option optgroup button datalist canvas audio video map".split())
INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i ins kbd label mark q rp rt ruby s samp small span strike strong sub sup time tt u var wbr br img input".split())
CLOSES_P = frozenset("address article aside blockquote center details dialog dir div dl fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr main menu nav ol p pre section table ul".split())
#: A start tag that ends an open sibling, up to the nearest of the given ancestors.
SIBLINGS = {
    "li": ({"li"}, {"ul", "ol", "menu", "dir"}),
    "dt": ({"dt", "dd"}, {"dl"}),
    "dd": ({"dt", "dd"}, {"dl"}),
    "tr": ({"tr", "td", "th"}, {"table"}),
    "td": ({"td", "th"}, {"tr", "table"}),
    "th": ({"td", "th"}, {"tr", "table"}),
    "tbody": ({"tbody", "thead", "tfoot"}, {"table"}),
    "tfoot": ({"tbody", "thead", "tfoot"}, {"table"}),
    "option": ({"option"}, {"select", "datalist"}),
}
SCOPE = frozenset("html table td th caption button object".split())

TOKEN = re.compile(r"<!--.*?(?:-->|\Z)|<[!?][^>]*(?:>|\Z)|</([a-zA-Z][^\s/>]*)[^>]*(?:>|\Z)|<([a-zA-Z][^\s/>]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*)(?:>|\Z)", re.S)
NAMED = re.compile(r"(?:^|\s)(?:class|id|role|data-y)\s*=", re.I)
ATTR = re.compile(r"([^\s=/>\"']+)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+))|([^\s=/>\"']+)")

TAGS = "body div section article main p h1 h2 h3 h4 ul ol li dl dd table tr td blockquote pre figure figcaption header footer nav aside form details inline other".split()
TAG_NO = {t: i for i, t in enumerate(TAGS)}
#: Stems of class, id and role words, by what they tell.
STEMS = {
    "advert": "ad ads adv advert advertisement banner sponsor sponsored promo promotion doubleclick".split(),
    "menu": "nav navbar navigation menu breadcrumb breadcrumbs toc pager pagination tabs".split(),
    "head": "header masthead topbar brand logo".split(),
    "foot": "footer colophon copyright legal bottom".split(),
    "side": "sidebar side aside widget rail related recommended trending popular share social tags".split(),
    "notice": "cookie cookies consent notice alert gdpr popup modal overlay banner newsletter subscribe paywall".split(),
    "form": "form search login signup input".split(),
    "comment": "comment comments disqus reply replies discussion respond".split(),
    "content": "article content entry post story main text body articlebody post-body page".split(),
}
WORD_GROUP = {w: i for i, ws in reversed(list(enumerate(STEMS.values()))) for w in ws}
EDGE_KINDS = 6
N_FEATURES = len(TAGS) + len(STEMS) + 24


class Page:
    """Elements in document order (parents first) and text pieces: (element, block number, text)."""

    __slots__ = ("attrs", "depth", "labels", "links", "parent", "pieces", "tags", "words")

    def __init__(self, source: str):
        self.tags: list[str] = ["body"]
        self.attrs: list[str] = [""]
        self.parent: list[int] = [-1]
        self.depth: list[int] = [0]
        self.labels: list[int] = [-1]
        self.pieces: list[tuple[int, int, str]] = []
        self.words: list[int] = [0]
        self.links: list[int] = [0]
        self._parse(source)

    def _parse(self, source: str) -> None:
        stack: list[tuple[str, int]] = [("html", 0)]  # open elements and their variable
        places: dict[str, list[int]] = {}  # where on the stack each name is open, and all blocks and scopes
        block = hidden = anchors = at = 0
        tags, parent, pieces = self.tags, self.parent, self.pieces

        def text(raw: str) -> None:
            if hidden or not raw:
                return
            raw = html.unescape(raw) if "&" in raw else raw
            node = stack[-1][1]
            pieces.append((node, block, raw))
            n = len(raw.split())
            self.words[node] += n
            if anchors:
                self.links[node] += n

        def kinds(name: str) -> Iterator[str]:
            yield name
            if name not in INLINE:
                yield "*block"
            if name in SCOPE:
                yield "*scope"

        def nearest(names: Iterable[str]) -> int:
            return max((places[x][-1] for x in names if places.get(x)), default=0)

        def pop(to: int) -> None:
            nonlocal block, hidden, anchors
            while len(stack) > to:
                name, _ = stack.pop()
                for k in kinds(name):
                    places[k].pop()
                if name not in INLINE:
                    block += 1
                if name in HIDDEN:
                    hidden -= 1
                if name == "a":
                    anchors -= 1

        while True:
            m = TOKEN.search(source, at)
            if m is None:
                text(source[at:])
                break
            text(source[at : m.start()])
            at = m.end()
            if m[1]:
                name = m[1].lower()
                i = nearest((name,))
                if name == "br":
                    text(" ")
                elif name == "p" and not i:
                    block += 1
                elif i and not (name in INLINE and nearest(("*block",)) > i):  # a stray end of inline markup closes no block
                    pop(i)
            elif m[2]:
                name, rest = m[2].lower(), m[3] or ""
                if name in CLOSES_P and (i := nearest(("p",))) > nearest(("*scope",)):
                    pop(i)
                if name in SIBLINGS:
                    own, stop = SIBLINGS[name]
                    if (i := nearest(own)) > nearest(stop):
                        pop(i)
                if name == "br" or name in VOID:
                    if name in INLINE:
                        text(" ")
                    else:
                        block += 1
                    continue
                if name in ("html", "body"):
                    continue
                node = stack[-1][1]
                inline = name in INLINE
                block += not inline
                # inline markup is a variable of its own if it has a name that may tell what it is
                if not hidden and name not in HIDDEN and (not inline or NAMED.search(rest)):
                    tags.append(name), parent.append(node), self.depth.append(self.depth[node] + 1)
                    self.attrs.append(rest), self.words.append(0), self.links.append(0), self.labels.append(-1)
                    node = len(tags) - 1
                if rest.endswith("/") and name in HIDDEN:
                    continue
                hidden += name in HIDDEN
                anchors += name == "a"
                for k in kinds(name):
                    places.setdefault(k, []).append(len(stack))
                stack.append((name, node))
                if name in RAW:
                    end = re.compile(rf"</{name}(?=[\s/>]|\Z)", re.I).search(source, at)
                    at = end.start() if end else len(source)

    def label(self) -> None:
        """Reads the labels from the attribute that training pages carry; it is inherited."""
        for i, rest in enumerate(self.attrs):
            m = re.search(r'data-y="([01])"', rest)
            self.labels[i] = int(m[1]) if m else self.labels[self.parent[i]] if i else 0

    def features(self) -> tuple[np.ndarray, np.ndarray]:
        """A row of features for each element, and the kind of the edge to its parent."""
        n = len(self.tags)
        out = np.zeros((n, N_FEATURES), np.float32)
        kind = np.zeros(n, np.int64)
        words, links = np.array(self.words, float), np.array(self.links, float)
        for i in range(n - 1, 0, -1):
            words[self.parent[i]] += words[i]
            links[self.parent[i]] += links[i]
        plain = words - links
        blocks, titles = np.array([t in ("p", "blockquote", "pre") for t in self.tags], float), np.array([t == "h1" for t in self.tags], float)
        for i in range(n - 1, 0, -1):
            blocks[self.parent[i]] += blocks[i]
            titles[self.parent[i]] += titles[i]
        base = len(TAGS) + len(STEMS)
        for i, tag in enumerate(self.tags):
            no = TAG_NO["inline"] if tag in INLINE else TAG_NO.get(tag, len(TAGS) - 1)
            out[i, no] = 1
            groups = set()
            if self.attrs[i]:
                for key, *values in ((m[1] or m[5], m[2], m[3], m[4]) for m in ATTR.finditer(self.attrs[i])):
                    if key and key.lower() in ("class", "id", "role", "itemprop"):
                        value = re.sub(r"(?<=[a-z])(?=[A-Z])", " ", "".join(v or "" for v in values))
                        groups.update(WORD_GROUP[w] for w in re.findall(r"[a-z]+", value.lower()) if w in WORD_GROUP)
            for g in groups:
                out[i, len(TAGS) + g] = 1
            if tag in INLINE:
                kind[i] = 5
            elif tag in ("p", "h1", "h2", "h3", "h4", "blockquote", "pre", "dd", "figcaption"):
                kind[i] = 0
            elif tag in ("ul", "ol", "li", "dl", "table", "tr", "td", "figure"):
                kind[i] = 1
            elif tag in ("nav", "footer", "aside", "form", "header") or groups - {WORD_GROUP["content"]}:
                kind[i] = 2
            elif tag in ("article", "main") or WORD_GROUP["content"] in groups:
                kind[i] = 3
            else:
                kind[i] = 4
            up = TAG_NO.get(self.tags[self.parent[i]], -1) if i else -1
            out[i, base + 0] = up == TAG_NO["body"]
            out[i, base + 1] = up in (TAG_NO["article"], TAG_NO["main"])
        dense = links / np.maximum(words, 1)
        out[:, base + 2] = dense > 0.3
        out[:, base + 3] = dense > 0.7
        for j, most in enumerate((0, 4, 12, 30, 80, 200)):
            out[:, base + 4 + j] = words > most
        out[:, base + 10] = np.minimum(np.array(self.depth), 10) / 10
        out[:, base + 11] = 1
        share = plain / max(1.0, plain[0])
        for j, most in enumerate((0.2, 0.5, 0.8)):
            out[:, base + 12 + j] = share > most
        out[:, base + 15] = blocks >= 2
        out[:, base + 16] = titles > 0
        out[:, base + 17] = (titles > 0) & (share > 0.3)
        # does the page say where its article is, and is the element inside of that or of something else?
        single = self.tags.count("article") == 1
        own = np.array([t == "main" or (t == "article" and single) or g for t, g in zip(self.tags, out[:, len(TAGS) + WORD_GROUP["content"]], strict=True)], bool)
        away = np.array([t in ("nav", "footer", "aside", "form", "header") for t in self.tags], bool) | out[:, len(TAGS) : base - 1].any(axis=1)
        told = bool((own & ~away).any())
        for i in range(1, n):
            own[i] |= own[self.parent[i]]
            away[i] |= away[self.parent[i]]
        out[:, base + 18] = np.array([t == "article" and single for t in self.tags])
        out[:, base + 19] = told & ~own
        out[:, base + 20] = own & ~away
        out[:, base + 21] = ~(told | away)
        out[:, base + 22] = away
        out[:, base + 23] = ~(told | away) & (share > 0.3)
        return out, kind


class Forest:
    """The elements of many pages, for messages level by level."""

    def __init__(self, pages: list[Page]):
        rows, kinds, parents, depths, at = [], [], [], [], 0
        self.first = []
        for p in pages:
            x, k = p.features()
            parent = np.array(p.parent)
            rows.append(x), kinds.append(k), depths.append(np.array(p.depth))
            parents.append(np.where(parent < 0, -1, parent + at))
            self.first.append(at)
            at += len(k)
        self.x, self.kind, self.parent = np.concatenate(rows), np.concatenate(kinds), np.concatenate(parents)
        depth = np.concatenate(depths)
        order = np.argsort(depth, kind="stable")
        self.levels = np.split(order, np.searchsorted(depth[order], np.arange(1, int(depth.max()) + 1)))

    def sum_product(self, node: np.ndarray, edge: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Log-marginals of elements and of edges (parent value, own value), and the log-partition of all pages.

        ``node``: log potential of (off, on); ``edge``: table by kind, parent's value and own value.
        """
        up = node.copy()  # own potential and all messages from children
        message = np.zeros((len(node), 2))
        for level in reversed(self.levels[1:]):
            t = edge[self.kind[level]] + up[level][:, None, :]
            message[level] = np.logaddexp(t[:, :, 0], t[:, :, 1])
            np.add.at(up, self.parent[level], message[level])
        belief = up.copy()
        total = np.logaddexp(up[self.levels[0], 0], up[self.levels[0], 1])
        belief[self.levels[0]] -= total[:, None]
        both = np.zeros((len(node), 2, 2))
        for level in self.levels[1:]:
            rest = belief[self.parent[level]] - message[level]
            t = rest[:, :, None] + edge[self.kind[level]] + up[level][:, None, :]
            both[level] = t
            belief[level] = np.logaddexp(t[:, 0], t[:, 1])
        return belief, both, total


class Model:
    def __init__(self, weights: np.ndarray, edge: np.ndarray):
        self.weights, self.edge = weights, edge

    def node(self, x: np.ndarray) -> np.ndarray:
        s = x @ self.weights
        return np.stack([np.zeros_like(s), s], axis=1)

    def marginals(self, forest: Forest) -> np.ndarray:
        return np.exp(forest.sum_product(self.node(forest.x), self.edge)[0][:, 1])

    def extract(self, sources: list[str]) -> list[str]:
        if not sources:
            return []
        pages = [Page(s) for s in sources]
        forest = Forest(pages)
        on = self.marginals(forest) >= 0.5
        out = []
        for page, first in zip(pages, forest.first, strict=True):
            done: list[str] = []
            block, part = -1, []
            for node, b, raw in page.pieces:
                if b != block:
                    done.append("".join(part))
                    block, part = b, []
                if on[first + node]:
                    part.append(raw)
            done.append("".join(part))
            out.append(" ".join(x for x in (" ".join(d.split()) for d in done) if x))
        return out


def train(sources: list[str], steps: int = 200, rate: float = 0.3, decay: float = 1e-3) -> Model:
    """Maximum likelihood with a small ridge, by Adam; elements carry their labels in an attribute."""
    pages = [Page(s) for s in sources]
    for p in pages:
        p.label()
    forest = Forest(pages)
    y = np.concatenate([np.array(p.labels) for p in pages])
    x, has = forest.x.astype(float), forest.parent >= 0
    seen = np.zeros((EDGE_KINDS, 2, 2))
    np.add.at(seen, (forest.kind[has], y[forest.parent[has]], y[has]), 1)
    w, edge = np.zeros(x.shape[1]), np.zeros_like(seen)
    moments = [np.zeros_like(w), np.zeros_like(w), np.zeros_like(edge), np.zeros_like(edge)]
    n = len(y)
    for step in range(1, steps + 1):
        belief, both, _ = forest.sum_product(np.stack([np.zeros(n), x @ w], axis=1), edge)
        expected = np.zeros_like(seen)
        np.add.at(expected, forest.kind[has], np.exp(both[has]))
        grads = (x.T @ (y - np.exp(belief[:, 1])) / n - decay * w, (seen - expected) / n - decay * edge)
        for i, (g, v) in enumerate(zip(grads, (w, edge), strict=True)):
            m1, m2 = moments[2 * i], moments[2 * i + 1]
            m1 += 0.1 * (g - m1)
            m2 += 0.01 * (g * g - m2)
            v += rate * (m1 / (1 - 0.9**step)) / (np.sqrt(m2 / (1 - 0.99**step)) + 1e-8)
    return Model(w, edge)


def labelled_pages(n: int = 800, seed: int = 5) -> list[str]:
    """Pages drawn from templates; ``data-y`` labels an element and what it holds."""
    r = random.Random(seed)
    parts = "ka lo mi re su ta ven dor sil par tun gri mo ash el in or un est al".split()

    def words(lo: int, hi: int) -> str:
        return " ".join("".join(r.choices(parts, k=r.randint(1, 3))) for _ in range(r.randint(lo, hi)))

    def sentence(lo: int = 1, hi: int = 60) -> str:
        return words(lo, hi).capitalize() + r.choice(". . . ! | ?".split())

    def linked(lo: int, hi: int) -> str:
        """Article text with links, named markup and, at times, an advert within the line."""
        out = []
        for _ in range(r.randint(1, 4)):
            x = r.random()
            if x < 0.5:
                out.append(f'<a href="/{words(1, 1)}">{words(1, 6)}</a>')
            elif x < 0.75:
                out.append(f'<{(t := r.choice(("span", "em", "a", "b", "code", "q")))}{attr("highlight", "ref", "term", "name", "quote", "note", "first", "x1")}>{words(1, 8)}</{t}>')
            else:
                out.append(f'<{(t := r.choice(("span", "a", "b", "em")))} data-y="0"{attr("ad", "ads", "advert", "sponsored", "promo", "banner")}>{words(1, 8)}</{t}>')
            out.append(words(lo, hi))
        return f"<p>{words(lo, hi).capitalize()} {' '.join(out)}.</p>"

    def links(lo: int, hi: int) -> str:
        return "".join(f'<li><a href="/{words(1, 1)}">{words(1, 3)}</a></li>' for _ in range(r.randint(lo, hi)))

    def attr(*names: str) -> str:
        return f' {r.choice(("class", "id"))}="{r.choice(names)}"'

    def junk(*kinds: str) -> str:
        kind = r.choice(kinds)
        if kind == "advert":
            return f'<{(t := r.choice(("div", "aside", "section")))} data-y="0"{attr("ad", "ads", "advert", "banner-ad", "sponsored")}>{r.choice((sentence(2, 25), f"<p>{sentence(3, 30)}</p>"))}</{t}>'
        if kind == "menu":
            return r.choice((f'<nav data-y="0"><ul>{links(3, 9)}</ul></nav>', f'<div data-y="0"{attr("menu", "navbar", "breadcrumbs", "pagination")}><ul>{links(3, 9)}</ul></div>'))
        if kind == "head":
            return r.choice((f'<header data-y="0"><p>{sentence(1, 8)}</p></header>', f'<header data-y="0"><h1>{words(1, 4)}</h1><nav><ul>{links(2, 6)}</ul></nav></header>', f'<div data-y="0"{attr("masthead", "topbar", "site-header")}>{words(1, 6)}</div>'))
        if kind == "foot":
            return r.choice((f'<footer data-y="0">&copy; {sentence(2, 20)}</footer>', f'<footer data-y="0"><p>{sentence(2, 25)}</p><ul>{links(2, 5)}</ul></footer>', f'<div data-y="0"{attr("footer", "copyright", "legal")}><p>{sentence(3, 30)}</p></div>'))
        if kind == "side":
            return r.choice((f'<aside data-y="0"><h3>{words(1, 3)}</h3><ul>{links(3, 8)}</ul></aside>', f'<aside data-y="0"><p>{sentence(4, 40)}</p></aside>', f'<div data-y="0"{attr("sidebar", "related", "widget", "share", "social", "trending")}><h3>{words(1, 3)}</h3><p>{sentence(3, 30)}</p><ul>{links(2, 6)}</ul></div>'))
        if kind == "notice":
            return f'<div data-y="0"{attr("cookie-notice", "consent", "newsletter", "alert", "gdpr", "popup")}><p>{sentence(5, 30)}</p></div>'
        if kind == "form":
            return r.choice((f'<form data-y="0"><label>{words(1, 3)}</label><input name="q"><p>{sentence(2, 12)}</p></form>', f'<div data-y="0"{attr("search", "login", "signup")}><form><p>{words(1, 6)}</p></form></div>'))
        posts = "".join(f"<{t}><p>{sentence(3, 50)}</p></{t}>" for t in r.choices(("div", "li", "article"), k=r.randint(1, 5)))
        return r.choice((f'<section data-y="0"{attr("comments", "discussion", "comment-list")}><h2>{words(1, 3)}</h2>{posts}</section>', f'<div data-y="0"{attr("comments", "disqus", "replies")}>{posts}</div>'))

    def body() -> list[str]:
        out = []
        for _ in range(r.choice((1, 1, 2, 3, 4, 8, 14))):
            kind = r.random()
            if kind < 0.16:
                out.append(linked(*r.choice(((1, 4), (5, 20)))))
            elif kind < 0.58:
                out.append(f"<p>{sentence(*r.choice(((1, 3), (5, 40), (30, 120))))}</p>")
            elif kind < 0.65:
                out.append(f"<p><b>{sentence(1, 30)}<br><p>{sentence(3, 60)}</p>")
            elif kind < 0.71:
                out.append(f"<h2>{words(1, 8)}</h2>")
            elif kind < 0.76:
                out.append("<ul>" + "".join(f"<li>{sentence(2, 15)}</li>" for _ in range(r.randint(1, 5))) + "</ul>")
            elif kind < 0.79:
                out.append(f"<blockquote><p>{sentence(4, 40)}</p></blockquote>")
            elif kind < 0.82:
                out.append("<table>" + "".join(f"<tr><td>{words(1, 3)}</td><td>{words(1, 3)}</td></tr>" for _ in range(r.randint(1, 4))) + "</table>")
            elif kind < 0.84:
                out.append(f"<figure><figcaption>{sentence(2, 12)}</figcaption></figure>")
            elif kind < 0.86:
                out.append(f"<pre>{words(3, 20)}</pre>")
            else:
                out.append(junk("advert", "side", "notice", "advert", "side", "notice", "comment", "form", "menu"))
        return [f"<h1>{words(2, 12)}</h1>"] * (r.random() < 0.75) + out

    def bare(items: list[str]) -> str:
        """An article without an element around it: its own elements are labelled."""
        return "".join(x if "data-y" in x[: x.index(">")] else re.sub(r"<(p|h1|h2|ul|blockquote|table|figure|pre)>", r'<\1 data-y="1">', x) for x in items)

    pages = []
    for _ in range(n):
        items = body()
        own = "".join(items)
        main = r.choice((
            lambda: f'<article data-y="1">{own}</article>',
            lambda: f'<article data-y="1">{own}</article>',
            lambda: f'<main data-y="1">{own}</main>',
            lambda: f'<main data-y="1"><article>{own}</article></main>',
            lambda: f'<div data-y="1"{attr("content", "post", "entry", "main", "story", "article-body")}>{own}</div>',
            lambda: f'<div data-y="1"{attr("page", "main")}><div{attr("content", "post")}>{own}</div></div>',
            lambda: f'<div data-y="1">{own}</div>',
            lambda: f'<div data-y="1"{attr("x1", "left", "col", "inner")}><div>{own}</div></div>',
            lambda: f"<section data-y=\"1\">{own}</section>",
            lambda: bare(items),
        ))()
        if r.random() < 0.08:  # a page without an article: some words of no interest
            main = r.choice((f"<p>{words(1, 3)}</p>", f"<div><p>{words(1, 4)}</p></div>", f"<div>{words(1, 4)}</div>", ""))
        alone = r.random() < 0.12
        before = "".join(junk("advert", "menu", "head", "notice", "form", "side") for _ in range(0 if alone else r.randint(0, 4)))
        after = "".join(junk("advert", "menu", "foot", "side", "comment", "form", "notice") for _ in range(0 if alone else r.randint(0, 4)))
        if r.random() < 0.3:
            before, main, after = f'<div data-y="0"{attr("wrapper", "container", "site")}>{before}', main, f"{after}</div>"
        pages.append(f"<html><head><title>{words(2, 6)}</title><style>p{{}}</style></head><body>{before}{main}{after}</body></html>")
    return pages


@functools.lru_cache(maxsize=2)
def default_model(n_pages: int = 800) -> Model:
    return train(labelled_pages(n_pages))


def extract(df: DataFrame, model: Model | None = None, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """page_id, url, text, n_chars for every row."""
    model = model or default_model()
    types = [df.schema[c].dataType.simpleString() for c in (id_col, url_col)]
    shared = df.sparkSession.sparkContext.broadcast((model.weights, model.edge))  # some hundred numbers

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        use = Model(*shared.value)
        for batch in batches:
            for at in range(0, batch.num_rows, 64):
                part = batch.slice(at, 64)
                texts = use.extract([x.as_py() or "" for x in part.column(2)])
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], names=["page_id", "url", "text", "n_chars"])

    return df.select(F.col(id_col).alias("page_id"), F.col(url_col).alias("url"), F.col(html_col).cast("string").alias("html")).mapInArrow(run, f"page_id {types[0]}, url {types[1]}, text string, n_chars long")
