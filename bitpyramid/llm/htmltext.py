"""Main text of pages by a tree-structured model over the DOM.

Each element that holds blocks, and each run of text between block borders, is a node with a hidden
label: content or not. Node potentials come from what a node looks like, edge potentials from how labels
pass from parent to child; both are counted on labelled pages. Sum-product messages go up and down the
tree once and give each text run's marginal. Runs more likely content than not are the text.
"""

from __future__ import annotations

import html as entities
import math
import re
from bisect import bisect_left
from collections import Counter, defaultdict
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bitpyramid.llm import labelledpages
from bitpyramid.llm.common import map_rows, texts_of

# Element names by their part in a page.
BLOCKS = frozenset(
    "address article aside blockquote body center dd details dialog div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 "
    "header hr html legend li main menu nav ol option p pre search section select summary table tbody td tfoot th thead tr ul".split()
)
UNSEEN = frozenset("script style noscript template textarea title iframe object svg math canvas head button select".split())
RAW = frozenset("script style textarea title noscript iframe template".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
CLOSES = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}}
#: Words in class, id and role that hint at a part of the page.
HINTS = {
    "aside": "sidebar aside widget rail related recommend trending popular promo newsletter subscribe share social tags breadcrumb pager pagination toolbar",
    "menu": "nav menu navbar navigation topbar header masthead banner footer foot bottom copyright legal logo skip",
    "notice": "cookie consent gdpr notice alert popup modal overlay toast disclaimer warning",
    "advert": "ad ads advert advertisement sponsor sponsored adsense promo promotion dfp",
    "comment": "comment comments reply replies disqus discussion respond feedback review reviews",
    "form": "form login signin signup search contact subscribe newsletter",
    "text": "article content post entry main story body text prose page",
}
_HINT_OF = {w: k for k, words in HINTS.items() for w in words.split()}
_TAG = re.compile(r"<(/?)([a-zA-Z][^\s/>]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*)>")
_SPECIAL, _AFTER_NAME = re.compile("[>\"']"), re.compile(r"[\s/>]")
#: Characters within which a tag is sought by one pattern; only longer and broken ones take the slower way.
_USUAL_TAG = 256
_NAME = re.compile(r"(?:class|id|role|data-part)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+))", re.I)
_LABEL = re.compile(r"data-label\s*=\s*\"([01])\"")
_HIDDEN = re.compile(r"(?:^|\s)hidden(?:\s|=|$)|aria-hidden\s*=\s*[\"']true|display\s*:\s*none", re.I)
_PARTS = re.compile(r"[A-Za-z]+")


class Tags:
    """The tags of a page one after the other, in time linear in the page whatever is broken in it.

    A tag ends at the first ``>`` outside quotes. Without one it is no tag, and its ``<`` is text. Comments and
    sections that don't end reach to the end of the page.
    """

    def __init__(self, page: str):
        self.page, self.last = page, page.rfind(">")
        self.specials: list[int] | None = None
        self.ends: dict[int, int] = {}
        self.name_end = 0

    def _end(self, at: int) -> int:
        """Place of the first ``>`` outside quotes from ``at`` on, which is outside; -1 without one. Remembered for every start."""
        if self.specials is None:
            self.specials = [m.start() for m in _SPECIAL.finditer(self.page)]
            closing, nearest = {}, {}
            for i in range(len(self.specials) - 1, -1, -1):
                c = self.page[self.specials[i]]
                closing[i], nearest[c] = nearest.get(c, -1), i
            self.closing = closing
        i, way, found = bisect_left(self.specials, at), [], -1
        while 0 <= i < len(self.specials):
            if i in self.ends:
                found = self.ends[i]
                break
            way.append(i)
            if self.page[self.specials[i]] == ">":
                found = self.specials[i]
                break
            i = self.closing[i] + 1 if self.closing[i] >= 0 else -1
        for i in way:
            self.ends[i] = found
        return found

    def at(self, start: int) -> tuple[int, str, str, str] | None:
        """What begins with the ``<`` at ``start``: where it ends, ``/`` or nothing, name, attributes; no name for what isn't an element."""
        page, after = self.page, self.page[start + 1 : start + 2]
        if page.startswith("<!--", start):
            end = page.find("-->", start + 4)
            return (end + 3 if end >= 0 else len(page)), "", "", ""
        if page.startswith("<![CDATA[", start):
            end = page.find("]]>", start + 9)
            return (end + 3 if end >= 0 else len(page)), "", "", ""
        if start > self.last:
            return None
        if after in ("!", "?") and after:
            return page.find(">", start) + 1, "", "", ""
        if m := _TAG.match(page, start, start + _USUAL_TAG):
            return m.end(), m[1], m[2], m[3]
        name = start + 1 + (after == "/")
        if not (page[name : name + 1].isascii() and page[name : name + 1].isalpha()):
            return None
        if self.name_end <= name:
            m = _AFTER_NAME.search(page, name)
            self.name_end = m.start() if m else len(page)
        end = self._end(self.name_end)
        return (end + 1, page[start + 1 : name], page[name : self.name_end], page[self.name_end : end]) if end >= 0 else None


@dataclass
class Node:
    tag: str
    parent: int
    look: tuple[str, ...] = ()
    label: int | None = None
    text: list[str] = field(default_factory=list)
    linked: int = 0
    hidden: bool = False
    children: list[int] = field(default_factory=list)


def parse(page: str) -> list[Node]:
    """The blocks and text runs of a page, parents before children, in page order. Broken markup is mended, never an error."""
    nodes = [Node("html", -1)]
    stack, links = [0], 0
    run: Node | None = None
    open_at: dict[str, list[int]] = {"html": [0]}
    at, end = 0, len(page)

    def text(piece: str) -> None:
        nonlocal run
        if run is None:
            if not piece.strip():
                return
            run = Node("#text", stack[-1], hidden=nodes[stack[-1]].hidden)
            nodes[stack[-1]].children.append(len(nodes))
            nodes.append(run)
        run.text.append(piece)
        if links:
            run.linked += len(piece)

    def close(depth: int) -> None:
        """Close the open elements from this depth on."""
        for i in stack[depth:]:
            open_at[nodes[i].tag].pop()
        del stack[depth:]

    def leave(tags: set[str], within: frozenset[str] | set[str]) -> None:
        """Close the innermost open element of ``tags``, unless one of ``within`` is nearer."""
        nearest = max((open_at[t][-1] for t in tags if open_at.get(t)), default=0)
        if nearest and nearest > max((open_at[t][-1] for t in within if open_at.get(t)), default=0):
            close(nearest)

    tags, begin = Tags(page), 0
    while at < end:
        at = page.find("<", at)
        found = tags.at(at) if at >= 0 else None
        if at < 0 or (found is None and at > tags.last):
            rest = page[begin:]
            cut = re.search(r"<[a-zA-Z/!]", rest)  # a tag that the end of the page cuts off
            text(rest[: cut.start()] if cut else rest)
            break
        if found is None:
            at += 1
            continue
        if at > begin:
            text(page[begin:at])
        at = begin = found[0]
        closing, tag, attributes = found[1], found[2].lower(), found[3]
        if not tag:
            continue
        if not closing and tag in RAW:
            over = re.compile(rf"</{re.escape(tag)}\s*>", re.I).search(page, at)
            at = begin = over.end() if over else end
            continue
        if tag == "br":
            text(" ") if run is not None else None
        elif tag == "a":
            links = 0 if closing else 1
        elif tag in BLOCKS or tag in UNSEEN:
            run = None
            if closing:
                leave({tag}, set() if tag not in ("p", "li", "td", "tr", "dd", "dt") else {"table", "ul", "ol", "article", "section", "div", "dl"} - {tag})
                continue
            if tag in BLOCKS and nodes[stack[-1]].tag == "p":
                close(len(stack) - 1)
            if tag in CLOSES:
                leave(CLOSES[tag], {"ul", "ol", "table", "dl", "select", "menu"} - CLOSES[tag])
            if tag in VOID or tag in ("html", "body"):
                continue
            words = {w.lower() for m in _NAME.finditer(attributes) for w in _PARTS.findall(m[1] or m[2] or m[3] or "")} if attributes else set()
            hints = sorted({_HINT_OF[w] for w in words if w in _HINT_OF})
            label = _LABEL.search(attributes) if "data-label" in attributes else None
            parent = nodes[stack[-1]]
            made = Node(tag, stack[-1], tuple(f"hint:{h}" for h in hints), int(label[1]) if label else parent.label, hidden=parent.hidden or tag in UNSEEN or bool(attributes and _HIDDEN.search(attributes)))
            parent.children.append(len(nodes))
            open_at.setdefault(tag, []).append(len(stack))
            stack.append(len(nodes))
            nodes.append(made)
        elif closing and tag == "html":
            run = None
    for n in nodes:
        if n.tag == "#text":
            n.label = nodes[n.parent].label
    return nodes


def block_text(node: Node) -> str:
    return " ".join(entities.unescape("".join(node.text)).split())


def look_of(nodes: list[Node], i: int) -> list[str]:
    """The features of a node that the model weighs."""
    n = nodes[i]
    if n.tag != "#text":
        hints = n.look or ("hint:-",)
        return [f"tag:{n.tag}", *hints, *(f"both:{n.tag} {h}" for h in hints)]
    size = sum(map(len, n.text))
    raw = "".join(n.text)
    commas = sum(raw.count(c) for c in ".,;:!?")
    linked = min(3, 4 * n.linked // max(1, size))
    return [f"size:{min(8, int(math.log2(size + 1)))} {linked}", f"marks:{min(3, commas)}", f"in:{nodes[n.parent].tag} {linked}"]


def family(tag: str, parent: int) -> str:
    """Kinds of children for which labels pass alike; children of the page itself are kinds of their own."""
    if tag == "#text" or tag in ("nav", "header", "footer", "aside", "form", "menu", "search", "dialog", "fieldset"):
        kind = tag
    else:
        kind = "main" if tag in ("article", "main") else "box" if tag in ("div", "section", "center", "table", "tbody", "tr", "td") else "flow"
    return kind if parent else f"top {kind}"


@dataclass
class TreeModel:
    """Log potentials: ``emit[kind][feature] = (not content, content)``, ``passed[family] = 2 x 2`` from parent to child."""

    emit: dict[str, tuple[float, float]]
    passed: dict[str, list[list[float]]]
    unseen: tuple[float, float] = (0.0, 0.0)

    @staticmethod
    def train(pages: list[str], smooth: float = 0.5) -> TreeModel:
        """Counts over labelled pages: an element's label is its ``data-label``, or its parent's."""
        seen: list[Counter] = [Counter(), Counter()]
        totals: dict[str, list[float]] = defaultdict(lambda: [0.0, 0.0])
        passes: dict[str, list[list[float]]] = defaultdict(lambda: [[smooth, smooth], [smooth, smooth]])
        for page in pages:
            nodes = parse(page)
            for i, n in enumerate(nodes):
                y = n.label or 0
                for f in look_of(nodes, i):
                    seen[y][f] += 1
                    totals[f.split(":")[0]][y] += 1
                if i:
                    passes[family(n.tag, n.parent)][nodes[n.parent].label or 0][y] += 1
        emit = {
            f: tuple(math.log((seen[y][f] + smooth) / (totals[f.split(":")[0]][y] + smooth * 40)) for y in (0, 1)) for f in {*seen[0], *seen[1]}
        }
        return TreeModel(emit, {k: [[math.log(v / sum(row)) for v in row] for row in m] for k, m in passes.items()})

    def marginals(self, nodes: list[Node]) -> list[float]:
        """Chance of content of every node: messages from the leaves to the root, then back."""
        even = [[math.log(0.5)] * 2] * 2
        own = [[0.0, 0.0] for _ in nodes]
        for i in range(len(nodes)):
            for f in look_of(nodes, i):
                a, b = self.emit.get(f, self.unseen)
                own[i][0] += a
                own[i][1] += b
        own[0][1] -= 50.0  # the page as a whole is no content
        up: list[list[float]] = [[0.0, 0.0] for _ in nodes]
        for i in range(len(nodes) - 1, 0, -1):
            t, belief = self.passed.get(family(nodes[i].tag, nodes[i].parent), even), own[i]
            up[i] = [_log_sum(t[p][0] + belief[0], t[p][1] + belief[1]) for p in (0, 1)]
            above = own[nodes[i].parent]
            above[0] += up[i][0]
            above[1] += up[i][1]
        # `own` now holds each node's evidence from itself and below; `full` adds what comes from above.
        full = [[0.0, 0.0] for _ in nodes]
        full[0] = own[0]
        for i in range(1, len(nodes)):
            p, t = nodes[i].parent, self.passed.get(family(nodes[i].tag, nodes[i].parent), even)
            rest = [full[p][k] - up[i][k] for k in (0, 1)]
            full[i] = [own[i][k] + _log_sum(rest[0] + t[0][k], rest[1] + t[1][k]) for k in (0, 1)]
        return [1 / (1 + math.exp(min(700.0, a - b))) for a, b in full]


def _log_sum(a: float, b: float) -> float:
    return max(a, b) + math.log1p(math.exp(-abs(a - b)))


def main_text(page: str, model: TreeModel) -> str:
    """Content runs in page order, one line each, references decoded and white space single."""
    nodes = parse(page)
    chance = model.marginals(nodes)
    runs = (block_text(n) for n, p in zip(nodes, chance, strict=True) if n.tag == "#text" and not n.hidden and p >= 0.5)
    return "\n".join(r for r in runs if r)


def trained() -> TreeModel:
    """The model of the labelled pages that come with the package."""
    return TreeModel.train(labelledpages.pages())


def extract(pages: DataFrame, model: TreeModel | None = None) -> DataFrame:
    """``page_id, url, text, n_chars`` of every row; a null or empty page has the empty text. Other columns are not read."""
    model = model or trained()

    def work(rows: dict) -> dict:
        got = [main_text(h, model) for h in texts_of(rows["html"])]
        return {"page_id": rows["page_id"], "url": rows["url"], "text": got, "n_chars": [len(t) for t in got]}

    return map_rows(pages.select(F.col("page_id"), F.col("url"), F.col("html")), lambda: work, "page_id long, url string, text string, n_chars long", sized=("html",))
