"""Main-text extraction with a tree-structured graphical model over DOM nodes.

A page becomes a tree of block elements. Each node has a hidden label, content or not. The joint
model is a hidden Markov tree: a potential for each parent-child pair of labels (by kind of
element) and, for each node, the likelihood of its features under either label. Sum-product
messages go up from the leaves and down from the root; a node whose content marginal is over one
half gives its own text. Potentials and likelihoods are counted on labelled pages.

The labelled pages are made here, by a seeded generator of site layouts that knows which element
holds what (`labelled_pages`); their number is a parameter. `Model.train` takes any other labelled
pages in the same form.

Defined results: null or empty html gives an empty text; markup that does not parse is text or is
passed over, never an error; character references are decoded; a `br` ends a block. Pages of any
length and depth are read whole, in time proportional to their length. Extra columns are ignored;
repeated rows give repeated results; an empty table gives an empty result.
"""

from __future__ import annotations

import html as entities
import math
import random
import re
from collections import Counter
from collections.abc import Iterable
from dataclasses import dataclass, field
from functools import cached_property

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

# Element names of HTML by role.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title noscript template iframe noembed noframes xmp svg math canvas object audio video".split())
BLOCK = frozenset("html body main article section div header footer nav aside form fieldset ul ol dl li dt dd p h1 h2 h3 h4 h5 h6 blockquote pre table thead tbody tfoot tr td th caption figure figcaption address details summary dialog hgroup center menu legend search".split())
CONTROL = frozenset("button select option optgroup datalist output meter progress input label".split())
CLOSES_P = BLOCK - frozenset("html body li dt dd tr td th thead tbody tfoot caption legend".split()) | frozenset(["hr"])
SIBLINGS = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}, "thead": {"tbody", "thead"}, "tbody": {"thead", "tbody", "tr", "td", "th"}}
SCOPE = {"li": {"ul", "ol", "menu"}, "dt": {"dl"}, "dd": {"dl"}, "tr": {"table"}, "td": {"table"}, "th": {"table"}, "thead": {"table"}, "tbody": {"table"}}

_TOKEN = re.compile(r"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*>|</?[A-Za-z](?:[^<>\"']|\"[^\"]*\"|'[^']*')*>", re.S)
_NAME = re.compile(r"</?([A-Za-z][^\s/>]*)")
_ATTR = re.compile(r"(?<![^\s/\"'])([^\s=/<>\"']++)\s*+=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+))")
_PARTS = re.compile(r"[A-Z]?[a-z]+|[A-Z]+|\d+")


@dataclass
class Node:
    tag: str
    parent: Node | None = None
    attrs: dict[str, str] = field(default_factory=dict)
    kids: list[Node] = field(default_factory=list)
    texts: list[tuple[int, str]] = field(default_factory=list)  # (order in page, text of one block)
    length: int = 0
    linked: int = 0
    truth: int | None = None


def parse(page: str) -> tuple[Node, list[Node]]:
    """(root, nodes in page order) of the block elements; texts are normalised blocks."""
    root = Node("#page")
    nodes, order = [root], 0
    stack: list[tuple[str, Node]] = [("#page", root)]  # open elements; inline ones share the node of their block
    open_at: dict[str, list[int]] = {}  # places of the open elements of a name, so that no end tag searches the stack
    blocks_at: list[int] = []
    run: list[str] = []
    links = hidden = 0

    def flush() -> None:
        nonlocal order
        if run:
            text = " ".join("".join(run).split())
            run.clear()
            if text:
                stack[-1][1].texts.append((order, text))
                order += 1

    def put(text: str) -> None:
        if hidden or not text:
            return
        run.append(entities.unescape(text))
        n = len(text) - text.count(" ")
        stack[-1][1].length += n
        stack[-1][1].linked += n * bool(links)

    def push(tag: str, node: Node) -> None:
        open_at.setdefault(tag, []).append(len(stack))
        if tag in BLOCK:
            blocks_at.append(len(stack))
        stack.append((tag, node))

    def pop(depth: int) -> None:
        nonlocal links, hidden
        if blocks_at and blocks_at[-1] >= depth:
            flush()
        while len(stack) > depth:
            tag = stack.pop()[0]
            open_at[tag].pop()
            if tag in BLOCK:
                blocks_at.pop()
            links -= tag == "a"
            hidden -= tag in CONTROL

    def nearest(tags: Iterable[str]) -> int:
        return max([open_at[t][-1] for t in tags if open_at.get(t)], default=0)

    def close(tags: Iterable[str], limit: int = 0) -> None:
        """End the innermost of the named elements, unless the element at `limit` is inside it."""
        at = nearest(tags)
        if at > limit:
            pop(at)

    at, end = 0, len(page)
    while at < end:
        m = _TOKEN.search(page, at)
        if not m:
            put(page[at:])
            break
        put(page[at : m.start()])
        at = m.end()
        token = m[0]
        if token[1] in "!?":
            if token.startswith("<![CDATA["):
                put(entities.escape(token[9:].removesuffix("]]>"), quote=False))
            continue
        name = _NAME.match(token)[1].lower()
        if token[1] == "/":
            if name == "br" or name == "p" and not open_at.get("p"):
                flush()
            elif name in BLOCK:
                close({name})
            else:
                close({name}, blocks_at[-1] if blocks_at else 0)
            continue
        if name in RAW:
            if token.endswith("/>") and name in ("svg", "math"):
                continue
            stop = re.compile(rf"</{re.escape(name)}\b[^>]*>", re.I).search(page, at)
            at = stop.end() if stop else end
            continue
        if name in CLOSES_P and blocks_at and stack[blocks_at[-1]][0] == "p":
            pop(blocks_at[-1])
        if name in SIBLINGS:
            close(SIBLINGS[name], nearest(SCOPE.get(name, ())))
        if name in VOID:
            if name in ("br", "hr"):
                flush()
            elif name == "wbr" or name in ("img", "embed", "input"):
                put(" " * (name != "wbr"))
            continue
        if name in BLOCK:
            flush()
            node = Node(name, stack[-1][1], {k.lower(): entities.unescape(a or b or c) for k, a, b, c in _ATTR.findall(token[len(name) + 1 : -1])})
            node.parent.kids.append(node)
            nodes.append(node)
            push(name, node)
        elif not token.endswith("/>"):
            push(name, stack[-1][1])
            links += name == "a"
            hidden += name in CONTROL
    pop(1)
    flush()
    return root, nodes


def features(node: Node) -> list[str]:
    """What is observed of a node beside its element: name parts of its class, id and role, amounts of text and links."""
    out: list[str] = []
    if KINDS.get(node.tag) == "root":
        return out
    for k in ("class", "id", "role", "itemprop", "aria-label"):
        if value := node.attrs.get(k):
            out += [f"name={x.lower()}" for x in set(_PARTS.findall(value)) if not x.isdigit()]
    unnamed = not out
    if "hidden" in node.attrs or node.attrs.get("aria-hidden") == "true" or "display:none" in node.attrs.get("style", "").replace(" ", "").lower():
        out.append("hidden")
    below = [node, *node.kids]
    length, linked = sum(n.length for n in below), sum(n.linked for n in below)
    out.append(f"length={min(6, int(math.log(1 + length, 3)))}")
    if length:
        out.append(f"links={round(4 * linked / length)}")
    if unnamed:  # without a name the amount of unlinked text tells more
        out.append("unnamed=" + ("links" if 2 * linked > length else "text" if length >= 27 else "little"))
    return out


KINDS = {**{t: "head" for t in "h1 h2 h3 h4 h5 h6 hgroup".split()}, **{t: "text" for t in "p blockquote pre figcaption dd dt".split()}, **{t: "list" for t in "ul ol dl li menu".split()}, **{t: "chrome" for t in "nav header footer aside form dialog search".split()}, **{t: "table" for t in "table thead tbody tfoot tr td th caption".split()}, **{t: "core" for t in "main article".split()}, **{t: "root" for t in "#page html body".split()}}


@dataclass
class Model:
    """log likelihoods of features for each kind of node, and log potentials of (parent label, child label) for each element."""

    feature: dict[tuple[str, str], tuple[float, float]]
    pair: dict[str, list[list[float]]]
    prior: tuple[float, float]

    @classmethod
    def train(cls, pages: Iterable[tuple[Node, list[Node]]], smoothing: float = 0.5) -> Model:
        """Count on labelled pages: nodes carry their label in `truth`."""
        seen, pairs, first, total = (Counter(), Counter()), Counter(), Counter(), (Counter(), Counter())
        for root, nodes in pages:
            first[root.truth] += 1
            for n in nodes:
                kind = KINDS.get(n.tag, "other")
                total[n.truth][kind] += 1
                seen[n.truth].update((kind, f) for f in set(features(n)))
                if n.parent:
                    for name in dict.fromkeys(("", kind, n.tag)):
                        pairs[name, n.parent.truth, n.truth] += 1
        feature = {}
        for key in set(seen[0]) | set(seen[1]):
            # Smoothed towards the feature's share in the kind: a label that a kind never has tells nothing here.
            share = (seen[0][key] + seen[1][key] + smoothing) / (total[0][key[0]] + total[1][key[0]] + 2 * smoothing)
            odds = [math.log((seen[y][key] + 4 * smoothing * share) / (total[y][key[0]] + 4 * smoothing)) for y in (0, 1)]
            feature[key] = (odds[0], odds[1])
        pair = {}
        # An element's potentials lean on those of its kind, and these on those of all, where it was seldom seen.
        def shares(name: str, back: list[list[float]]) -> list[list[float]]:
            return [[(pairs[name, a, b] + 2 * smoothing * back[a][b]) / (sum(pairs[name, a, c] for c in (0, 1)) + 2 * smoothing) for b in (0, 1)] for a in (0, 1)]

        every = shares("", [[0.5, 0.5], [0.5, 0.5]])
        kinds = {k: shares(k, every) for k in {*KINDS.values(), "other"}}
        for name in {*kinds, *(k for k, _, _ in pairs if k)}:
            share = kinds[name] if name in kinds and name not in KINDS else shares(name, kinds[KINDS.get(name, "other")])
            pair[name] = [[math.log(x) for x in row] for row in share]
        n = first[0] + first[1] + 2 * smoothing
        return cls(feature, pair, (math.log((first[0] + smoothing) / n), math.log((first[1] + smoothing) / n)))

    def local(self, node: Node) -> tuple[float, float]:
        """Log likelihood of a node's features under either label; names never seen tell nothing."""
        kind, a, b = KINDS.get(node.tag, "other"), 0.0, 0.0
        for f in features(node):
            x = self.feature.get((kind, f))
            if x is None and f.startswith("name="):
                x = self.names.get(f)
            if x:
                a += x[0]
                b += x[1]
        return a, b

    @cached_property
    def names(self) -> dict[str, tuple[float, float]]:
        """Likelihoods of name parts whatever the kind, for kinds on which a name was not seen."""
        out: dict[str, tuple[float, float]] = {}
        for (_, f), (a, b) in self.feature.items():
            if f.startswith("name="):
                x = out.get(f, (a, b))
                out[f] = (max(a, x[0]), max(b, x[1]))
        return out

    def potential(self, node: Node) -> list[list[float]]:
        return self.pair.get(node.tag) or self.pair[KINDS.get(node.tag, "other")]

    def marginals(self, nodes: list[Node]) -> list[float]:
        """P(content) of each node given the whole page. nodes: parents before children."""
        index = {id(n): i for i, n in enumerate(nodes)}
        parent = [index[id(n.parent)] if n.parent else -1 for n in nodes]
        below = [list(self.local(n)) for n in nodes]
        sent: list[tuple[float, float]] = [(0.0, 0.0)] * len(nodes)
        potentials = [self.potential(n) for n in nodes]
        for i in range(len(nodes) - 1, 0, -1):  # upward
            t, (c0, c1) = potentials[i], below[i]
            m = (_logsum(t[0][0] + c0, t[0][1] + c1), _logsum(t[1][0] + c0, t[1][1] + c1))
            sent[i] = m
            below[parent[i]][0] += m[0]
            below[parent[i]][1] += m[1]
        belief = [[0.0, 0.0] for _ in nodes]
        belief[0] = [below[0][0] + self.prior[0], below[0][1] + self.prior[1]]
        out = [0.0] * len(nodes)
        for i in range(len(nodes)):  # downward
            if i:
                p, t = belief[parent[i]], potentials[i]
                rest = (p[0] - sent[i][0], p[1] - sent[i][1])
                belief[i] = [_logsum(rest[0] + t[0][y], rest[1] + t[1][y]) + below[i][y] for y in (0, 1)]
            a, b = belief[i]
            out[i] = 1 / (1 + math.exp(min(700.0, max(-700.0, a - b))))
        return out

    def extract(self, page: str | None) -> str:
        """The content blocks of a page, one a line."""
        if not page:
            return ""
        _, nodes = parse(page)
        blocks = [t for n, p in zip(nodes, self.marginals(nodes), strict=True) if p > 0.5 for t in n.texts]
        return "\n".join(t for _, t in sorted(blocks))


def _logsum(a: float, b: float) -> float:
    return a + math.log1p(math.exp(b - a)) if a >= b else b + math.log1p(math.exp(a - b))


# Names that site layouts give to their parts.
CONTENT_NAMES = "content article post entry story main body text page-content post-body article-body entry-content story-body md-content prose".split()
CHROME_NAMES = "nav menu navbar breadcrumb header masthead footer site-footer sidebar aside widget related recommended share social ad ads advert advertisement sponsor promo banner notice cookie-notice cookie consent alert popup modal newsletter subscribe signup login search comments comment comment-list reply disqus respond tags toolbar pagination copyright legal disclaimer".split()
_SYLLABLES = "ta re mi son del van ko ur lin est pa ri ono tel gra shi mun dor al esk".split()


def _prose(rng: random.Random, n: int) -> str:
    return " ".join("".join(rng.choice(_SYLLABLES) for _ in range(rng.randint(1, 4))) for _ in range(n)).capitalize() + "."


def _page(rng: random.Random) -> tuple[Node, list[Node]]:
    """One labelled page: parsed from made markup whose elements carry their label in data-y."""

    def el(tag: str, inner: str, y: int, name: str = "") -> str:
        how = f' {rng.choice(["class", "class", "id"])}="{name}"' if name else ""
        return f'<{tag}{how} data-y="{y}">{inner}</{tag}>'

    def named(names: list[str]) -> str:
        return rng.choice(names) if rng.random() < 0.8 else ""

    def links(tag: str = "ul") -> str:
        items = "".join(el("li", f'<a href="#">{_prose(rng, rng.randint(1, 3))}</a>', 0) for _ in range(rng.randint(3, 8)))
        return el(tag, items, 0)

    def chrome() -> str:
        kind = rng.randrange(9)
        name = rng.choice(CHROME_NAMES)
        if kind == 0:
            return el("nav", links(), 0, named(["nav", "menu", "navbar", ""]))
        if kind == 1:
            return el("aside", el("h3", _prose(rng, 3), 0) + links(), 0, named(["sidebar", "related", "widget"]))
        if kind == 2:
            return el("form", el("p", _prose(rng, 5), 0) + "<label>x</label><input>" + el("div", "<button>Go</button>", 0), 0, named(["search", "newsletter", "login"]))
        if kind == 3:
            inner = "".join(el("div", el("p", _prose(rng, 3), 0) + el("p", _prose(rng, rng.randint(5, 60)), 0), 0, rng.choice(["comment", "reply", "comment-body"])) for _ in range(rng.randint(1, 4)))
            return el(rng.choice(["section", "div"]), el(rng.choice(["h2", "h3"]), "Comments", 0) + inner, 0, rng.choice(["comments", "comment-list", "respond", "disqus"]))
        if kind == 4:
            return el("div", el("p", _prose(rng, rng.randint(4, 25)), 0), 0, rng.choice(["notice", "cookie-notice", "consent", "alert", "banner", "popup"]))
        if kind == 5:
            return el("section", el("h2", _prose(rng, 2), 0) + links(), 0, name)
        if kind == 6:
            return el("ul" if rng.random() < 0.4 else "ol", "".join(el("li", el("p", _prose(rng, rng.randint(4, 40)), 0), 0, "comment") for _ in range(2)), 0, "comments")
        return el("div", _prose(rng, rng.randint(3, 25)), 0, name)

    def blocks() -> str:
        out = [el(rng.choice(["h1", "h1", "h2"]), _prose(rng, rng.randint(3, 9)), 1)]
        for _ in range(rng.randint(2, 12)):
            k = rng.random()
            if k < 0.72:
                out.append(el("p", _prose(rng, rng.choice([2, 3, 6, 12, 30, 80, 200])), 1))
            elif k < 0.8:
                out.append(el(rng.choice(["h2", "h3"]), _prose(rng, rng.randint(2, 6)), 1))
            elif k < 0.86:
                out.append(el(rng.choice(["ul", "ol"]), "".join(el("li", _prose(rng, rng.randint(3, 15)), 1) for _ in range(3)), 1))
            elif k < 0.9:
                out.append(el(rng.choice(["blockquote", "pre", "figure"]), el("p", _prose(rng, 12), 1), 1))
            elif k < 0.94:
                out.append(el("table", el("tr", el("td", _prose(rng, 2), 1) + el("td", _prose(rng, 2), 1), 1), 1))
            else:
                out.append(chrome())
        return "".join(out)

    def link_row() -> str:
        return el("div", " ".join(f'<a href="#">{_prose(rng, rng.randint(1, 2))}</a>' for _ in range(rng.randint(2, 7))), 0)

    def plain() -> str:
        """An article without names or landmarks: in bare blocks, unnamed elements, a layout table, broken lines, or a list."""
        k = rng.randrange(6)
        if k == 0:
            return blocks()
        if k == 1:
            text = "<br><br>".join(_prose(rng, rng.randint(15, 120)) for _ in range(rng.randint(1, 4)))
            inner = (el("h1", _prose(rng, 4), 1) if rng.random() < 0.5 else "") + text
            return el("div", inner, 1)
        if k == 2:
            side = el("td", "<br>".join(f'<a href="#">{_prose(rng, 2)}</a>' for _ in range(4)), 0)
            cells = [side, el("td", blocks(), 1)]
            return el("table", el("tr", "".join(cells if rng.random() < 0.7 else cells[::-1]), 1), 1)
        if k == 3:
            items = "".join(el("li", _prose(rng, rng.randint(6, 40)), 1) for _ in range(rng.randint(3, 9)))
            return el("div", el("h2", _prose(rng, 4), 1) + el(rng.choice(["ul", "ol"]), items, 1), 1)
        inner = blocks()
        for _ in range(rng.randint(1, 5)):
            inner = el(rng.choice(["div", "div", "section"]), inner, 1)
        return inner

    if rng.random() < 0.3:
        body = plain()
        if rng.random() < 0.4:
            body = link_row() + body
        if rng.random() < 0.3:
            body = el(rng.choice(["ul", "div"]), links(), 0) + body
    else:
        body = el(rng.choice(["article", "article", "main", "div", "section"]), blocks(), 1, named(CONTENT_NAMES))
        if rng.random() < 0.5:
            body = el(rng.choice(["div", "main", "section"]), body + "".join(chrome() for _ in range(rng.randint(0, 2))), 1, named([*CONTENT_NAMES, "wrapper", "container", "layout"]))
    top = "".join(chrome() for _ in range(rng.randint(0, 3)))
    if rng.random() < 0.5:
        top += el("header", el("h1", _prose(rng, 2), 0) * (rng.random() < 0.4) + el("nav", links(), 0) * (rng.random() < 0.5) + el("p", _prose(rng, 4), 0), 0, named(["header", "masthead"]))
    low = "".join(chrome() for _ in range(rng.randint(0, 3))) + el("footer", _prose(rng, rng.randint(3, 30)), 0, named(["footer", "site-footer", "copyright"])) * (rng.random() < 0.8)
    root, nodes = parse(el("html", el("body", top + body + low, 1), 1))
    for n in nodes:
        n.truth = int(n.attrs.pop("data-y", 1))
    return root, nodes


def labelled_pages(n: int = 400, seed: int = 11) -> list[tuple[Node, list[Node]]]:
    """n labelled pages of made layouts."""
    rng = random.Random(seed)
    return [_page(rng) for _ in range(n)]


def extract_pages(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html", model: Model | None = None) -> DataFrame:
    """page_id, url, text, n_chars of every row."""
    model = model or Model.train(labelled_pages())

    @F.pandas_udf("string")
    def text_of(htmls: pd.Series) -> pd.Series:
        return pd.Series([model.extract(h) for h in htmls], dtype=object)

    x = pages.select(F.col(id_col).alias("page_id"), F.col(url_col).alias("url"), text_of(F.col(html_col)).alias("text"))
    return x.withColumn("n_chars", F.length("text").cast("long"))
