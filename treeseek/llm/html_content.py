"""Main text of web pages by a tree-structured graphical model.

A page's elements are the nodes of its DOM tree; each is content or not. A
node has evidence of its own (tag, words of class, id and role, length and
link share of its text, parent's tag) and a potential with its parent. One
pass of messages up the tree and one down give each node's exact marginal;
text whose element is more likely content than not is kept. Evidence weights
(logistic regression) and parent-child potentials (smoothed joint counts) are
learned from labelled pages; the built-in ones come from :func:`labelled_pages`.

Defined results: null html is empty; a page without content gives an empty
text. Character references are decoded, white space inside a block becomes one
space, ends are trimmed, blocks are joined by one line feed; ``br`` is white
space. Broken markup is repaired: void tags never open a level, a block closes
an open ``p``, a close tag closes up to its nearest open match or is ignored,
an unfinished tag at the end goes, and the end closes everything. The content
of script, style, iframe and textarea is dropped up to the close tag (without
one, up to the end); a tag that closes itself (``/>``) has no content, but one
of these four only where no close tag of its own follows. All other
elements, formulas, drawings and fallbacks among them, are judged by the model.
"""

from __future__ import annotations

import functools
import html
import math
import random
import re
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .rows import mapped, unpacked

VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
#: Their content is no markup and no text of the page.
RAW = frozenset("script style iframe textarea".split())
BLOCK = frozenset(
    "address article aside blockquote body caption dd details dialog div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 head header hgroup hr html legend li main menu nav ol option p pre section select summary table tbody td tfoot th thead title tr ul".split()
)
#: An opening tag closes an open one of these that has no scope between.
CLOSES = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}, "body": {"head"}}
SCOPE = frozenset("table ul ol dl select td th div section article nav aside main object template svg math body html".split())
#: Elements that part a page into regions; the potential with the parent is looser for them.
REGION = frozenset("article aside body div fieldset figure footer form header main nav section table".split())

_TOKEN = re.compile(r"<!--.*?(?:-->|\Z)|<[!?][^>]*(?:>|\Z)|<(/?)([a-zA-Z][^\s/>]*)((?:[^'\">]|\"[^\"]*\"|'[^']*')*)(>|\Z)", re.S)
_ATTRIBUTE = re.compile(r"\b(class|id|role)\s*=\s*(\"[^\"]*\"|'[^']*'|[^\s\"'>]+)", re.I)
_NAME = re.compile(r"[a-z0-9]+")
#: An attribute value without quotes at the end of a tag; a slash at its end belongs to it.
_BARE = re.compile(r"=\s*[^\s\"']+\Z")


@dataclass
class Tree:
    """Elements in document order; ``flow`` is text (node, string) and block edges (None) in document order."""

    tag: list[str] = field(default_factory=list)
    attributes: list[str] = field(default_factory=list)
    parent: list[int] = field(default_factory=list)
    flow: list[tuple[int, str] | None] = field(default_factory=list)


def parse(page: str) -> Tree:
    t = Tree(["#root"], [""], [-1], [])
    stack, at, n = [0], 0, len(page)

    def block(node: int) -> bool:
        # the title of a drawing is no title of the page
        return t.tag[node] in BLOCK and (t.tag[node] != "title" or t.tag[t.parent[node]] in ("#root", "html", "head", "body"))

    def close(to: int) -> None:
        for node in stack[to:]:
            if block(node):
                t.flow.append(None)
        del stack[to:]

    while at < n:
        m = _TOKEN.search(page, at)
        if m is None:
            t.flow.append((stack[-1], page[at:]))
            break
        if m.start() > at:
            t.flow.append((stack[-1], page[at : m.start()]))
        at = m.end()
        name = m[2]
        if name is None or not m[4]:
            continue
        name = name.lower()
        if m[1]:
            for k in range(len(stack) - 1, 0, -1):
                if t.tag[stack[k]] == name:
                    close(k)
                    break
            continue
        if name in BLOCK:
            for k in range(len(stack) - 1, 0, -1):
                own = t.tag[stack[k]]
                if own == "p" or own in CLOSES.get(name, ()):
                    close(k)
                elif own in SCOPE:
                    break
        t.tag.append(name)
        t.attributes.append(m[3])
        t.parent.append(stack[-1])
        if block(len(t.tag) - 1):
            t.flow.append(None)
        if name == "br":
            t.flow.append((len(t.tag) - 1, " "))
        closed = m[3].endswith("/") and not _BARE.search(m[3])
        if name in RAW:
            end = re.compile(rf"<(/?){name}\b[^>]*(?:>|\Z)" if closed else rf"<(/){name}\b[^>]*(?:>|\Z)", re.I).search(page, at)
            if not closed or (end and end[1]):
                at = end.end() if end else n
        elif name not in VOID and not closed:
            stack.append(len(t.tag) - 1)
    close(1)
    return t


def _step(value: float, edges: tuple[float, ...]) -> int:
    return sum(value >= e for e in edges)


def evidence(t: Tree) -> list[tuple]:
    """What the model sees of each element: (tag, attributes, parent's tag, length class, link class)."""
    n = len(t.tag)
    size, linked = [0] * n, [0] * n
    for item in t.flow:
        if item:
            size[item[0]] += len(item[1]) - item[1].count(" ")
    for i in range(n - 1, 0, -1):
        if t.tag[i] == "a":
            linked[i] = size[i]
        p = t.parent[i]
        size[p] += size[i]
        linked[p] += linked[i]
    return [(t.tag[i], t.attributes[i], t.tag[t.parent[i]] if i else "", _step(size[i], (1, 15, 60, 250)), _step(linked[i] / size[i], (0.01, 0.3, 0.7)) if size[i] else 0) for i in range(n)]


@functools.lru_cache(100_000)
def names_of(seen: tuple) -> tuple[str, ...]:
    """Names of the features of one element's evidence."""
    tag, attributes, above, length, links = seen
    out = [f"tag {tag}", f"in {above}", f"length {length}", f"links {links}", f"{tag} length {length}", f"{tag} links {links}"]
    for m in _ATTRIBUTE.finditer(attributes):
        out += [f"named {w}" for w in _NAME.findall(m[2].lower()) if not w.isdigit()]
    return tuple(out)


class Model:
    """``weights`` of features; ``edge[g][a][b]``: log potential of parent a and child b, for child group g (1: region)."""

    def __init__(self, weights: dict[str, float], bias: float, edge: list[list[list[float]]]):
        self.weights, self.bias, self.edge = weights, bias, edge
        self.known: dict[tuple, float] = {}

    def odds(self, seen: tuple) -> float:
        got = self.known.get(seen)
        if got is None:
            if len(self.known) > 200_000:
                self.known.clear()
            got = self.known[seen] = self.bias + sum(self.weights.get(f, 0.0) for f in names_of(seen))
        return got

    def marginals(self, t: Tree) -> list[float]:
        """Sum-product: the probability of content of each element."""
        n = len(t.tag)
        own = [self.odds(e) for e in evidence(t)]
        groups = [1 if tag in REGION else 0 for tag in t.tag]
        # messages are log-odds: up[i] is what the subtree of i tells its parent
        inner, up = list(own), [0.0] * n
        for i in range(n - 1, 0, -1):
            (e00, e01), (e10, e11) = self.edge[groups[i]]
            up[i] = _soft(e10, e11 + inner[i]) - _soft(e00, e01 + inner[i])
            inner[t.parent[i]] += up[i]
        full = list(inner)
        for i in range(1, n):
            (e00, e01), (e10, e11) = self.edge[groups[i]]
            rest = full[t.parent[i]] - up[i]
            full[i] = inner[i] + _soft(e01, e11 + rest) - _soft(e00, e10 + rest)
        return [1 / (1 + math.exp(-min(30.0, max(-30.0, v)))) for v in full]


def _soft(a: float, b: float) -> float:
    return a + math.log1p(math.exp(b - a)) if a > b else b + math.log1p(math.exp(a - b))


def fit(pages: list[tuple[str, list[int]]], rounds: int = 400, rate: float = 0.5, ridge: float = 1e-3) -> Model:
    """Learn from pages and the labels (1: content) of their elements in document order."""
    spots: dict[str, int] = {}
    rows, cols, ys = [], [], []
    joint = np.full((2, 2, 2), 0.5)
    for page, labels in pages:
        t = parse(page)
        assert len(labels) == len(t.tag) - 1, "one label for each element"
        y = [0, *labels]
        for i, seen in enumerate(evidence(t)):
            if i:
                joint[1 if t.tag[i] in REGION else 0, y[t.parent[i]], y[i]] += 1
                for f in set(names_of(seen)):
                    rows.append(len(ys))
                    cols.append(spots.setdefault(f, len(spots)))
                ys.append(y[i])
    y, row, col = np.array(ys, float), np.array(rows), np.array(cols)
    w, bias, step = np.zeros(len(spots)), 0.0, np.maximum(np.bincount(col, minlength=len(spots)), 20.0)
    for _ in range(rounds):
        slope = y - 1 / (1 + np.exp(-(bias + np.bincount(row, w[col], len(y)))))
        w += rate * (np.bincount(col, slope[row], len(spots)) / step - ridge * w)
        bias += rate * slope.mean()
    joint /= joint.sum(axis=(1, 2), keepdims=True)
    edge = np.log(joint) - np.log(joint.sum(axis=2, keepdims=True)) - np.log(joint.sum(axis=1, keepdims=True))
    return Model({f: float(w[i]) for f, i in spots.items()}, float(bias), edge.tolist())


#: Words of class and id by which pages name their regions.
PLAIN = {
    "nav": ["nav", "menu", "navbar", "breadcrumbs", "toc", "pagination", "topmenu"], "header": ["header", "masthead", "banner", "topbar", "site-header", "branding"],
    "footer": ["footer", "site-footer", "copyright", "legal", "colophon"], "aside": ["sidebar", "aside", "related", "widget", "rail", "trending", "recommended"],
    "notice": ["notice", "cookie-notice", "cookie", "consent", "alert", "gdpr", "popup", "modal", "warning"], "ad": ["ad", "ads", "advert", "advertisement", "sponsored", "promo", "banner-ad", "ad-slot"],
    "form": ["form", "newsletter", "subscribe", "search", "login", "signup", "contact-form"], "comments": ["comments", "comment", "comment-list", "discussion", "replies", "reader-comments", "respond"],
    "share": ["share", "social", "share-buttons", "follow-us"],
}
MAIN = ["content", "post", "entry", "story", "article", "article-body", "post-content", "main-content", "text", "body-copy"]
SEMANTIC = {"nav": "nav", "header": "header", "footer": "footer", "aside": "aside", "form": "form", "comments": "section", "notice": "div", "ad": "div", "share": "div"}


def labelled_pages(n: int = 400, seed: int = 7) -> list[tuple[str, list[int]]]:
    """Generated pages of many layouts with a label for each element."""
    rng = random.Random(seed)
    out = []
    for _ in range(n):
        labels: list[int] = []

        def words(a: int, b: int) -> str:
            return " ".join("".join(rng.choice("etaoinshrdlu") for _ in range(rng.randint(1, 9))) for _ in range(rng.randint(a, b)))

        def tag(name: str, inside: list, label: int, attributes: str = "") -> tuple:
            return (name, attributes, inside, label)

        def name_of(kind: str) -> str:
            return rng.choice([f' class="{rng.choice(PLAIN[kind])}"', f' id="{rng.choice(PLAIN[kind])}"', f' class="{rng.choice(PLAIN[kind])} box"'])

        def plain(kind: str) -> tuple:
            attributes = name_of(kind)
            shell = rng.choice([SEMANTIC[kind], "div", "section"])
            if shell == SEMANTIC[kind] and shell not in ("div", "section") and rng.random() < 0.6:
                attributes = ""
            item = lambda text: tag("a", [text], 0, ' href="/x"')
            if kind in ("nav", "share"):
                inside = [tag("ul", [tag("li", [item(words(1, 2))], 0) for _ in range(rng.randint(2, 7))], 0)] if rng.random() < 0.7 else [item(words(1, 3)) for _ in range(rng.randint(2, 6))]
            elif kind == "form":
                inside = [tag("label", [words(1, 4)], 0), tag("input", [], 0, ' type="text"'), tag("button", [words(1, 2)], 0)]
            elif kind == "comments":
                inside = [tag("h3", [words(1, 3)], 0), *[tag("div", [tag("p", [words(3, 60)], 0)], 0, rng.choice(["", ' class="comment"', ' class="reply"'])) for _ in range(rng.randint(1, 4))]]
            elif kind == "header":
                inside = [tag(rng.choice(["h1", "div", "p"]), [words(1, 4)], 0), item(words(1, 2))]
            elif kind == "aside":
                inside = [tag("h3", [words(1, 3)], 0), tag("ul", [tag("li", [item(words(2, 9))], 0) for _ in range(rng.randint(2, 5))], 0)] if rng.random() < 0.6 else [tag("p", [words(3, 40)], 0)]
            else:
                inside = rng.choice([[words(3, 30)], [tag("p", [words(3, 30)], 0)], [tag("p", [words(2, 12), item(words(1, 3))], 0)], [tag("span", [words(2, 12)], 0)]])
            return tag(shell, inside, 0, attributes)

        def paragraph() -> tuple:
            inside: list = [words(1, 90)]
            if rng.random() < 0.3:
                inside += [tag(rng.choice(["b", "i", "em", "strong", "a", "span", "code"]), [words(1, 6)], 1), words(1, 20)]
            if rng.random() < 0.15:
                inside = [tag("b", inside, 1)]
            if rng.random() < 0.15:
                inside += [tag("br", [], 1), words(1, 20)]
            return tag("p" if rng.random() < 0.85 else "div", inside, 1)

        kind = rng.choice(["article", "article", "article", "main", "div", "div", "section"])
        body: list = [tag("h1", [words(1, 12)], 1)] if rng.random() < 0.8 else []
        for _ in range(rng.randint(1, 9)):
            r = rng.random()
            if r < 0.75:
                body.append(paragraph())
            elif r < 0.82:
                body.append(tag(rng.choice(["h2", "h3"]), [words(1, 6)], 1))
            elif r < 0.88:
                body.append(tag(rng.choice(["ul", "ol"]), [tag("li", [words(1, 25)], 1) for _ in range(rng.randint(1, 5))], 1))
            elif r < 0.92:
                body.append(tag("blockquote", [paragraph()], 1))
            elif r < 0.95:
                body.append(tag("table", [tag("tr", [tag("td", [words(1, 4)], 1) for _ in range(3)], 1) for _ in range(2)], 1))
            else:
                body.append(plain(rng.choice(["ad", "aside", "share", "form", "notice"])))
        if rng.random() < 0.2:
            body.append(plain("comments"))
        for _ in range(rng.choice([0, 0, 0, 1, 2, 4])):
            cut = rng.randint(0, len(body) - 1)
            body = [*body[:cut], tag(rng.choice(["div", "div", "section"]), body[cut:], 1, rng.choice(["", "", ' class="inner"', f' class="{rng.choice(MAIN)}"']))]
        main = tag(kind, body, 1, f' class="{rng.choice(MAIN)}"' if kind in ("div", "section") or rng.random() < 0.3 else "")
        if kind == "main" and rng.random() < 0.5:
            main = tag("main", [tag("article", body, 1)], 1)
        before = [plain(k) for k in rng.sample(["nav", "header", "ad", "notice", "form", "aside"], rng.randint(0, 4))]
        after = [plain(k) for k in rng.sample(["footer", "aside", "comments", "ad", "share", "nav", "form", "notice"], rng.randint(0, 5))]
        inside = [*before, main, *after]
        if rng.random() < 0.3:
            inside = [tag("div", inside, 0, rng.choice(["", ' class="wrapper"', ' id="page"', ' class="container"']))]
        head = tag("head", [tag("title", [words(1, 10)], 0), tag("meta", [], 0), tag("style", ["p{}"], 0), tag("script", ["var a;"], 0)], 0)
        page = tag("html", [head, tag("body", inside, 0)], 0)

        def write(node: str | tuple, labels: list[int] = labels) -> str:
            if isinstance(node, str):
                return node
            name, attributes, inner, label = node
            labels.append(label)
            text = f"<{name}{attributes}>" + "".join(write(x) for x in inner)
            return text if name in VOID else f"{text}</{name}>"

        out.append((write(page), labels))
    return out


@functools.cache
def builtin_model() -> Model:
    return fit(labelled_pages())


def main_text(page: str | None, model: Model, threshold: float = 0.5) -> str:
    t = parse(page or "")
    keep = [p > threshold for p in model.marginals(t)]
    blocks, held = [], []

    def end() -> None:
        text = " ".join(html.unescape("".join(held)).split())
        if text:
            blocks.append(text)
        held.clear()

    for item in t.flow:
        if item is None:
            if held:
                end()
        elif keep[item[0]] or t.tag[item[0]] == "br":
            held.append(item[1])
    end()
    return "\n".join(blocks)


def extract(pages: DataFrame, carry: list[str], page: str = "html", model: Model | None = None) -> DataFrame:
    """``carry`` and ``text, n_chars`` for every row."""
    own = model or builtin_model()
    sent = pages.sparkSession.sparkContext.broadcast((own.weights, own.bias, own.edge))

    held: list[Model] = []

    def run(given: pa.Array) -> Iterator[list[pa.Array]]:
        if not held:
            held.append(Model(*sent.value))
        texts = [main_text(x, held[0]) for x in given.to_pylist()]
        yield [pa.array(texts, pa.string()), pa.array([len(x) for x in texts], pa.int64())]

    return unpacked(mapped(pages, carry, F.col(f"`{page}`").cast("string"), run, "text string, n_chars long"), carry, ["text", "n_chars"])
