"""Main text of web pages by a tree-structured graphical model over the DOM.

Every element is a binary node, content or not. A node's own evidence comes from features
of its tag, attributes, text and links; each edge couples child and parent. Messages pass
from the leaves to the root and back, which gives the exact marginal of every node, and
text is kept if the element that holds it is content with probability above one half.
Both kinds of parameters are estimated from labelled pages.
"""

from __future__ import annotations

import html
import math
import random
import re
from collections.abc import Iterator
from functools import cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .support import batch_of, slices

# Classes of HTML elements.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
#: Never part of the text: scripts and styles, page data, frames that stand for other pages, inert templates, form controls.
HIDDEN = frozenset("script style head title iframe noframes noembed template select option optgroup textarea button".split())
#: Their content isn't markup.
RAW = frozenset("script style textarea title iframe noframes noembed xmp".split())
BLOCK = frozenset("address article aside blockquote body caption center dd details dialog div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr html li main menu nav ol p pre section summary table tbody td tfoot th thead tr ul".split())
#: An opening tag of the key closes open elements of the value, up to a container.
CLOSES = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}}
FENCES = frozenset("ul ol dl table select body html div article section main".split())
#: End tags of other elements than blocks don't reach beyond these.
WALLS = frozenset("article main body td th".split())

_COMMENT = re.compile(r"-->|--!>")
_TAG_NAME = re.compile(r"(/?)([A-Za-z][^\s/>]*)")
#: One attribute, or the end of the tag. A quote only opens a value right after the equals sign.
_ATTR = re.compile(r"[\s/]*(?:(>)|([^\s/>][^\s/>=]*)(?:\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>\"'][^\s>]*|(?=>))|([\"'])))?)")
_NAME_WORD = re.compile(r"[a-z]+")
_SPACE = re.compile(r"[\s ]+")

NODE_KINDS = ("article", "main", "section", "div", "p", "heading", "list", "item", "nav", "header", "footer", "aside", "form", "table", "quote", "hidden", "inline", "root", "other")
_KIND_OF = {
    **{t: t for t in ("article", "main", "section", "div", "p", "nav", "header", "footer", "aside", "form")}, **{f"h{i}": "heading" for i in range(1, 7)}, "ul": "list", "ol": "list", "dl": "list", "menu": "nav",
    "li": "item", "dt": "item", "dd": "item", "blockquote": "quote", "pre": "quote", "html": "root", "body": "root", "#root": "root", "fieldset": "form", "label": "form", "dialog": "aside",
    **{t: "table" for t in ("table", "tbody", "thead", "tfoot", "tr", "td", "th", "caption")}, **{t: "hidden" for t in HIDDEN},
}
# Words in class, id and role that name a page's parts.
_BAD_NAMES = frozenset("ad ads advert advertisement adverts banner sponsor sponsored promo cookie cookies consent notice gdpr nav navbar navigation menu breadcrumb breadcrumbs sidebar side footer header masthead comment comments reply respond disqus share social related recommended recommend widget popup modal subscribe newsletter signup login search pagination pager toolbar copyright alert".split())
_GOOD_NAMES = frozenset("article content entry post story main body text page prose".split())


class Node:
    __slots__ = ("tag", "parent", "names", "children", "text", "links", "hidden", "unseen", "holder", "link")

    def __init__(self, tag: str, parent: int, names: tuple[str, ...], hidden: bool, unseen: bool):
        self.tag, self.parent, self.names, self.hidden, self.unseen = tag, parent, names, hidden, unseen
        self.children: list[int] = []
        self.text = self.links = 0
        self.holder, self.link = 0, False  # nearest element that isn't inline, and whether a link is passed on the way there


def _tag_end(page: str, at: int) -> tuple[int, dict[str, str]]:
    """Where a tag ends whose name ends at ``at``, and its attributes; the page's end if it never does."""
    attrs: dict[str, str] = {}
    n = len(page)
    while at < n:
        m = _ATTR.match(page, at)
        if m is None:  # only blanks and slashes are left
            return n, attrs
        at = m.end()
        if m.group(1):
            return at, attrs
        if m.group(6):  # an opened quote that nothing closes
            return n, attrs
        value = m.group(3) if m.group(3) is not None else m.group(4) if m.group(4) is not None else m.group(5)
        attrs.setdefault(m.group(2).lower(), value or "")
    return n, attrs


class _Open:
    """The stack of open elements, with the places of each tag and of the nearest fences, so that no search walks it."""

    def __init__(self, nodes: list[Node]):
        self.nodes, self.stack = nodes, [0]
        self.places: dict[str, list[int]] = {}
        self.blocks = [0]  # open blocks up to each place
        self.nearest: list[tuple[int, ...]] = [(0,) * len(_FENCED)]  # per kind of fence, the place of the nearest one

    def push(self, i: int) -> None:
        tag, place = self.nodes[i].tag, len(self.stack)
        self.places.setdefault(tag, []).append(place)
        self.blocks.append(self.blocks[-1] + (tag in BLOCK))
        self.nearest.append(tuple(place if tag in kind else before for kind, before in zip(_FENCED, self.nearest[-1], strict=True)))
        self.stack.append(i)

    def cut(self, place: int) -> None:
        for i in reversed(self.stack[place:]):
            self.places[self.nodes[i].tag].pop()
        del self.stack[place:], self.blocks[place:], self.nearest[place:]

    def close(self, tag: str, fence: int | None) -> bool:
        """Close the nearest open ``tag`` unless a fence comes first; whether a block ended with it."""
        places = self.places.get(tag)
        if not places or (fence is not None and places[-1] < self.nearest[-1][fence]):
            return False
        block = self.blocks[-1] > self.blocks[places[-1] - 1]
        self.cut(places[-1])
        return block

    def close_one(self, tags: set[str], fence: int) -> None:
        """The same for the nearest of several tags."""
        self.close(max(tags, key=lambda t: (self.places.get(t) or [0])[-1]), fence)


_WALL, _AROUND_P, _CONTAINER = range(3)
_FENCED = (WALLS, BLOCK - {"p"}, FENCES)


def parse(page: str) -> tuple[list[Node], list[tuple[int, str]]]:
    """Nodes in document order and the page's flow: (node, text) with decoded text, and block or line breaks as nodes -1 and -2.

    Broken markup never fails and takes linear time: stray end tags are passed over, what is
    open at the end closes there, an unfinished tag ends the page. Quotes have a meaning
    only where an attribute's value begins. Inline elements are not opened again after a
    block closed them.
    """
    nodes, flow = [Node("#root", -1, (), False, False)], []
    open_ = _Open(nodes)
    at, n = 0, len(page)
    found: dict[str, int] = {}

    def words(raw: str) -> None:
        if raw:
            flow.append((open_.stack[-1], html.unescape(raw) if "&" in raw else raw))

    while at < n:
        lt = page.find("<", at)
        if lt < 0:
            words(page[at:])
            break
        words(page[at:lt])
        at = lt
        if page.startswith("<!--", at):
            if page.startswith(("<!-->", "<!--->"), at):
                at = page.index(">", at) + 1
                continue
            end = _COMMENT.search(page, at + 4)
            at = end.end() if end else n
            continue
        if page.startswith("<![CDATA[", at):
            end = page.find("]]>", at)
            at = end + 3 if end >= 0 else n
            continue
        if page.startswith(("<!", "<?"), at) or (page.startswith("</", at) and at + 2 < n and not page[at + 2].isalpha()):
            end = page.find(">", at)
            at = end + 1 if end >= 0 else n
            continue
        m = _TAG_NAME.match(page, at + 1)
        if m is None:
            words("<")
            at += 1
            continue
        tag, closing = m.group(2).lower(), bool(m.group(1))
        at, attrs = _tag_end(page, m.end())
        if closing:
            if tag in ("br", "p") and not open_.places.get(tag):
                flow.append((-1 if tag == "p" else -2, tag))
            elif open_.close(tag, None if tag in BLOCK else _WALL):
                flow.append((-1, tag))
            continue
        if tag in ("br", "wbr"):
            flow.append((-2, tag))
            continue
        if tag in BLOCK:
            flow.append((-1, tag))
            open_.close("p", _AROUND_P)  # an open paragraph ends where a block begins
        if tag in CLOSES:
            open_.close_one(CLOSES[tag], _CONTAINER)
        if tag in VOID:
            continue
        parent = open_.stack[-1]
        above = nodes[parent]
        names: tuple[str, ...] = ()
        unseen = above.unseen
        if attrs:
            names = tuple(_NAME_WORD.findall(" ".join(attrs.get(k, "") for k in ("class", "id", "role", "aria-label")).lower()))
            unseen = unseen or "hidden" in attrs or attrs.get("aria-hidden") == "true" or "display:none" in attrs.get("style", "").replace(" ", "").lower()
        node = Node(tag, parent, names, above.hidden or tag in HIDDEN, unseen)
        inline = tag in _INLINE
        me = len(nodes)
        node.holder = above.holder if inline else me
        node.link = tag == "a" or (inline and above.link)
        nodes.append(node)
        above.children.append(me)
        if tag in RAW:
            end = _raw_end(page, tag, at, found)
            if tag == "xmp":
                flow.append((me, page[at:end]))
            close = page.find(">", end)
            at = close + 1 if close >= 0 else n
            continue
        open_.push(me)
    return nodes, flow


def _raw_end(page: str, tag: str, at: int, found: dict[str, int]) -> int:
    """Where the end tag of a raw element begins, or the page's end; a missing one is looked for once."""
    if found.get(tag) == -1:
        return len(page)
    m = re.compile(rf"</{re.escape(tag)}(?=[\s/>]|$)", re.I).search(page, at)
    found[tag] = m.start() if m else -1
    return m.start() if m else len(page)


def features(nodes: list[Node], flow: list[tuple[int, str]]) -> np.ndarray:
    """One row per node: kind, naming hints, text, link density and share of the page's plain words, on a 0/1 scale."""
    n = len(nodes)
    text, links = [0] * n, [0] * n
    for i, t in flow:
        if i >= 0:
            size = len(t.split())
            text[i] += size
            links[i] += size * nodes[i].link
    for i in range(n - 1, 0, -1):
        text[nodes[i].parent] += text[i]
        links[nodes[i].parent] += links[i]
    whole = max(1, text[0] - links[0])
    out = np.zeros((n, len(NODE_KINDS) + 10), np.float64)
    for i, node in enumerate(nodes):
        kind = _KIND_OF.get(node.tag, "inline" if node.tag in _INLINE else "other")
        density = links[i] / text[i] if text[i] else 0.0
        named = set(node.names)
        k = len(NODE_KINDS)
        out[i, NODE_KINDS.index(kind)] = 1
        share = (text[i] - links[i]) / whole
        out[i, k : k + 10] = (bool(named & _BAD_NAMES), bool(named & _GOOD_NAMES) and not named & _BAD_NAMES, density > 0.5, text[i] >= 5, text[i] >= 40, node.unseen, text[i] == 0, share > 0.3, share > 0.6, 1)
    return out


_INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i ins kbd mark q s samp small span strike strong sub sup time tt u var".split())


class TreeModel:
    """Weights of a node's features, and a 2x2 table of log potentials (parent, child) per kind of child."""

    def __init__(self, weights: np.ndarray, edge: np.ndarray):
        self.weights, self.edge = weights, edge

    def marginals(self, nodes: list[Node], x: np.ndarray) -> np.ndarray:
        """P(content) of every node by sum-product: up from the leaves, then down from the root."""
        n = len(nodes)
        own = np.zeros((n, 2))
        own[:, 1] = np.clip(x @ self.weights, -8, 8)
        edges = self.edge[x[:, : len(NODE_KINDS)].argmax(axis=1)].tolist()  # [parent state][child state]
        up, message = own.tolist(), [(0.0, 0.0)] * n
        for i in range(n - 1, 0, -1):
            e, (a, b) = edges[i], up[i]
            m = (_lse(e[0][0] + a, e[0][1] + b), _lse(e[1][0] + a, e[1][1] + b))
            message[i] = m
            p = up[nodes[i].parent]
            p[0] += m[0]
            p[1] += m[1]
        belief = [up[0], *([None] * (n - 1))]
        for i in range(1, n):  # parents come before children
            p, m, e = belief[nodes[i].parent], message[i], edges[i]
            q = (p[0] - m[0], p[1] - m[1])
            belief[i] = [up[i][0] + _lse(q[0] + e[0][0], q[1] + e[1][0]), up[i][1] + _lse(q[0] + e[0][1], q[1] + e[1][1])]
        return np.array([1 / (1 + math.exp(min(50.0, max(-50.0, b[0] - b[1])))) for b in belief])


def _lse(a: float, b: float) -> float:
    hi, lo = (a, b) if a > b else (b, a)
    return hi + math.log1p(math.exp(max(-60.0, lo - hi)))


def labelled_page(seed: int) -> str:
    """A page whose elements carry ``data-y`` where content begins or ends; drawn from varied layouts."""
    r = random.Random(seed)
    vocabulary = [f"{a}{b}" for a in ("lo", "mi", "ra", "te", "su", "ve", "no") for b in ("n", "ra", "s", "tion", "do", "r")]
    say = lambda a, b: " ".join(r.choice(vocabulary) for _ in range(r.randint(a, b)))
    links = lambda k: "".join(f'<li><a href="/{i}">{say(1, 2)}</a></li>' for i in range(k))
    listed = sorted(_BAD_NAMES)
    # A quarter of the clutter carries names that the features don't know, or none, so structure and links have to tell.
    plain = lambda: r.choice((*vocabulary, "", "row", "wrap", "inner", "box", "col", "block", "unit"))

    def clutter() -> str:
        pick = r.randrange(12)
        name = r.choice(listed) if r.random() < 0.75 else plain()
        if pick == 0:
            return f"<nav data-y=0><ul>{links(r.randint(2, 9))}</ul></nav>"
        if pick == 1:
            return f'<div class="{name}" data-y=0>{say(2, 60)}</div>'
        if pick == 2:
            return f'<div class="{name}" data-y=0><p>{say(2, 60)}</p><ul>{links(3)}</ul></div>'
        if pick == 3:
            return f"<aside data-y=0><h3>{say(1, 3)}</h3><p>{say(3, 40)}</p></aside>"
        if pick == 4:
            return f"<form data-y=0><label>{say(1, 3)}</label><p>{say(1, 20)}</p></form>"
        if pick == 5:
            return f'<section id="{name}" data-y=0><h2>{say(1, 3)}</h2><div class="item"><p>{say(5, 70)}</p></div></section>'
        if pick == 6:
            return f"<header data-y=0><h1>{say(1, 3)}</h1><p>{say(2, 10)}</p></header>"
        if pick == 7:
            return f'<div class="{name}" style="display:none" data-y=0><p>{say(2, 40)}</p></div>'
        if pick == 8:
            return f'<div class="{name}" data-y=0>{" ".join(f"<a href=/{i}>{say(1, 3)}</a>" for i in range(r.randint(2, 8)))}</div>'
        if pick == 9:
            return f'<table class="{name}" data-y=0><tr>{"".join(f"<td><a href=/{i}>{say(1, 2)}</a></td>" for i in range(4))}</tr></table>'
        if pick == 10:
            return f"<div data-y=0><ul>{links(r.randint(3, 9))}</ul></div>"
        return f"<footer data-y=0><p>{say(2, 25)}</p></footer>"

    def block() -> str:
        pick = r.randrange(11)
        if pick == 8:
            return f"<pre>{say(2, 20)}</pre>"
        if pick == 9:
            return f'<div class="{plain()}"><p>{say(5, 60)}</p><p>{say(5, 60)}</p></div>'
        if pick == 10:
            return f"<figure><p>{say(3, 12)}</p><figcaption>{say(2, 12)}</figcaption></figure>"
        if pick == 0:
            return f"<h2>{say(1, 6)}</h2>"
        if pick == 1:
            return f"<ul>{''.join(f'<li>{say(2, 15)}</li>' for _ in range(r.randint(2, 5)))}</ul>"
        if pick == 2:
            return f"<blockquote><p>{say(5, 40)}</p></blockquote>"
        if pick == 3:
            return f"<p>{say(2, 20)} <a href='#'>{say(1, 3)}</a> {say(2, 30)}</p>"
        if pick == 4:
            return f"<table><tr><td>{say(1, 5)}</td><td>{say(1, 5)}</td></tr></table>"
        if pick == 5:
            return f"<p><b>{say(1, 30)}<br><p>{say(1, 50)}</p>"
        return f"<p>{say(1, 90)}</p>"

    inside = "".join(clutter() if r.random() < 0.08 else block() for _ in range(r.choice((1, 2, 4, 6, 8, 10, 12, 14))))
    if r.random() < 0.15:  # long runs of very short paragraphs
        inside += "".join(f"<p>{'<b>' * (r.random() < 0.2)}{say(1, 6)}<br></p>" for _ in range(r.randint(15, 60)))
    inside = f"<h1>{say(1, 8)}</h1>" * (r.random() < 0.8) + inside
    holder = r.choice(["<article data-y=1>%s</article>", "<main data-y=1>%s</main>", "<article data-y=1>%s</article>", '<div class="content" data-y=1>%s</div>', '<div id="post" data-y=1>%s</div>', "<main data-y=1><article>%s</article></main>", '<section class="entry" data-y=1>%s</section>', "<div data-y=1>%s</div>", "<div data-y=1>%s</div>", f'<div class="{plain()}" data-y=1>%s</div>', f'<div id="{plain()}"><div class="{plain()}" data-y=1>%s</div></div>'])
    body = "".join(clutter() for _ in range(r.randint(0, 3))) + holder % inside + "".join(clutter() for _ in range(r.randint(0, 3)))
    return f"<html><head><title>{say(1, 5)}</title></head><body>{body}</body></html>"


def labels_of(page: str) -> tuple[list[Node], list[tuple[int, str]], np.ndarray]:
    """A labelled page's nodes, flow and truth; elements without ``data-y`` take that of their parent."""
    nodes, flow = parse(page)
    marks = iter(re.findall(r"data-y=(\d)", page))
    opened = iter(m for m in re.finditer(r"<([a-z][a-z0-9]*)([^>]*)>", page) if m.group(1) not in VOID)
    truth = np.zeros(len(nodes), int)
    for i in range(1, len(nodes)):
        m = next(opened)
        truth[i] = int(next(marks)) if "data-y=" in m.group(2) else truth[nodes[i].parent]
    return nodes, flow, truth


def train(pages: list[str], rounds: int = 300, step: float = 0.5, shrink: float = 1e-3) -> TreeModel:
    """Edge tables by smoothed counts; node weights by logistic regression on the labelled nodes."""
    count = np.zeros((len(NODE_KINDS), 2, 2))
    xs, ys = [], []
    for page in pages:
        nodes, flow, y = labels_of(page)
        x = features(nodes, flow)
        kinds = x[:, : len(NODE_KINDS)].argmax(axis=1)
        for i in range(1, len(nodes)):
            count[kinds[i], y[nodes[i].parent], y[i]] += 1
        xs.append(x)
        ys.append(y)
    x, y = np.concatenate(xs), np.concatenate(ys)
    w, slope = np.zeros(x.shape[1]), np.zeros(x.shape[1])
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-x @ w))
        grad = x.T @ (p - y) / len(y) + shrink * w
        slope += grad**2
        w -= step * grad / np.sqrt(slope + 1e-12)
    marginal = count.sum(axis=1, keepdims=True) + 0.5
    marginal /= marginal.sum(axis=2, keepdims=True)
    smooth = count + 2 * marginal  # towards independence of the parent
    conditional = smooth / smooth.sum(axis=2, keepdims=True)
    # The child's share of itself is in its own weights already, so the edge only carries what the parent adds.
    return TreeModel(w, np.log(conditional) - np.log(marginal))


@cache
def default_model(pages: int = 300) -> TreeModel:
    """Trained once per process on ``pages`` labelled pages; the same everywhere, as pages follow from their numbers."""
    return train([labelled_page(i) for i in range(pages)])


def main_text(page: str | None, model: TreeModel | None = None) -> str:
    """Kept blocks in page order, joined by an empty line; "" for null, empty and text-free pages."""
    if not page:
        return ""
    model = model or default_model()
    nodes, flow = parse(page)
    p = model.marginals(nodes, features(nodes, flow))
    blocks, run = [], []  # the nearest element that isn't inline decides for its text

    def close() -> None:
        text = _SPACE.sub(" ", "".join(run)).strip()
        if text:
            blocks.append(text)
        run.clear()

    for i, t in flow:
        if i == -1:
            close()
        elif i == -2:
            run.append(" ")
        elif not nodes[i].hidden and p[nodes[i].holder] > 0.5:
            run.append(t)
    close()
    return "\n\n".join(blocks)


def report(pages: DataFrame) -> DataFrame:
    """``page_id, url, text, n_chars`` of every page from its whole html."""
    schema = pa.schema([("page_id", pa.int64()), ("url", pa.string()), ("text", pa.string()), ("n_chars", pa.int64())])
    shared = pages.sparkSession.sparkContext.broadcast(default_model())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, "html"):
                texts = [main_text(h, shared.value) for h in part.column("html").to_pylist()]
                yield batch_of({"page_id": part.column("page_id"), "url": part.column("url"), "text": texts, "n_chars": [len(t) for t in texts]}, schema)

    return pages.select("page_id", "url", F.col("html")).mapInArrow(run, "page_id long, url string, text string, n_chars long")
