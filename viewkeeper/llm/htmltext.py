"""Main text of web pages by composite text density.

A page becomes a tree. For every node the density is its characters per tag, adjusted by its links: with C
characters, T tags, c characters and t tags of links, and c/C of the whole body,
density = C/T * log_base(C/c * T/t), base = ln(C/(C-c) * c + body's c/C * C + e) + e - 1, which is e without links. Elements
that only mark a run of text (INLINE) are no tags here. The sum over a node's child blocks is its density sum. The lowest
density on the path from the node with the largest sum up to the body is the threshold; from the body down, the first
node at or above it leads to the subtree with the largest sum, which is the main text. Nothing else chooses: no tag and no name
is looked for. Headings that stand right before the chosen subtree, or before a part that holds it, are put before its text.

Parts that are something else by their tag (menus, footers, forms and so on) are cut off before densities are
computed, unless they hold an article or main element. A name (a word of class, id or role that tells of adverts, comments and
so on) decides nothing by itself: a named part without a paragraph or heading has NAMED_SHARE of its density in the sum of its
parent, and one inside the main text is left out only if it is low in density too, that is, mostly links, or of lower density than
the main text and without a paragraph or heading; or if it is without these and the main text holds an article element with text,
beside which it stands.
Headings, paragraphs and what is in them, the part with the largest density sum, and (but for parts beside an article element)
the one with the largest density always stay.

Defined cases: null html counts as the empty page and gives the empty text; pages are read whole, in time
in proportion to their length; broken markup never fails (open elements end with the page, stray end tags
are ignored); ties go to the node that comes first; repeated rows give repeated results; an empty table
gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import html as entities
import math
import re
from collections import Counter
from collections.abc import Iterator

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

# What HTML says about its elements.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title noscript template iframe xmp noembed noframes".split())
BLOCKS = frozenset(
    "address article aside blockquote body center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr html li main menu nav ol p pre section summary table tbody tfoot thead tr ul caption".split()
)
ENDS_P = BLOCKS - {"body", "html", "caption", "tbody", "tfoot", "thead", "tr"}
#: An element of the first kind ends an open one of the second kinds, looked for up to the third.
IMPLIED = {
    "li": ({"li"}, {"ul", "ol", "menu", "dir"}),
    "dt": ({"dt", "dd"}, {"dl"}),
    "dd": ({"dt", "dd"}, {"dl"}),
    "tr": ({"tr"}, {"table"}),
    "td": ({"td", "th"}, {"tr", "table"}),
    "th": ({"td", "th"}, {"tr", "table"}),
    "option": ({"option"}, {"select"}),
}
NOT_TEXT = frozenset("nav footer aside form script style noscript template iframe svg button select textarea title head object canvas audio video input label menu dialog xmp noembed noframes".split())
#: Words of a class or id that name something beside the article.
NOT_ARTICLE = frozenset(
    "ad ads advert advertisement adverts banner sponsor sponsored promo promotion cookie cookies consent notice notices gdpr menu nav navbar navigation breadcrumb breadcrumbs sidebar aside widget footer comment comments disqus respond replies reader social share sharing related recommended newsletter subscribe signup popup modal overlay toolbar pagination pager masthead".split()
)
#: A block ends an open paragraph, unless one of the second kind stands between.
P_ENDED = ({"p"}, frozenset({"article", "main", "td", "th", "table", "button", "div", "section"}))
HEADERS = frozenset({"header"})
HOLDERS = frozenset({"article", "main"})
HEADINGS = frozenset("h1 h2 h3 h4 h5 h6".split())
PROSE = HEADINGS | {"p"}
#: Elements that only mark a run of text: they are no tags of their own to a density.
INLINE = frozenset("abbr acronym b bdi bdo big br cite code data del dfn em font i ins kbd mark q s samp small span strike strong sub sup time tt u var wbr".split())
#: What is left of the density of a part whose name tells of adverts, comments and so on, unless it holds a paragraph or heading.
NAMED_SHARE = 0.25
_TAG = re.compile(r"<!--(?:.*?-->|.*\Z)|<(/?)([a-zA-Z][a-zA-Z0-9:-]*)((?:=\s*\"[^\"]*\"|=\s*'[^']*'|[^>])*+)>|<[!?/][^>]*>", re.S)
_NAMES = re.compile(r"\b(?:class|id|role)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+))", re.I)
_LETTERS = re.compile(r"[a-z]+")


class Node:
    __slots__ = ("tag", "names", "parts", "parent", "chars", "tags", "link_chars", "link_tags", "density", "total", "holds", "named", "prose")

    def __init__(self, tag: str, names: str, parent: Node | None):
        self.tag, self.names, self.parent = tag, names, parent
        self.parts: list[Node | str] = []
        self.chars = self.tags = self.link_chars = self.link_tags = 0
        self.density = self.total = 0.0
        self.prose = False
        self.holds = tag in HOLDERS
        self.named = bool(names) and not NOT_ARTICLE.isdisjoint(_LETTERS.findall(names))


def tree(page: str) -> Node:
    """The page's elements and texts below one root."""
    root = top = Node("body", "", None)
    open_: Counter[str] = Counter()
    at, end = 0, len(page)
    while at < end:
        less = page.find("<", at)
        if less < 0:
            top.parts.append(page[at:])
            break
        m = _TAG.match(page, less)
        if not m:
            markup = page[less + 1 : less + 2]
            top.parts.append(page[at:less] if markup else page[at:])
            if markup and (markup in "/!?" or markup.isascii() and markup.isalpha()):
                break  # a tag that the page ends in
            top.parts.append("<")
            at = less + 1
            continue
        if less > at:
            top.parts.append(page[at:less])
        at = m.end()
        tag = (m[2] or "").lower()
        if not tag or tag in ("html", "body"):
            continue
        if m[1]:
            if open_[tag]:
                while top.tag != tag:
                    open_[top.tag] -= 1
                    top = top.parent
                open_[tag] -= 1
                top = top.parent
            continue
        if tag in RAW:
            close = re.compile(f"</{tag}(?=[\\s/>])", re.I).search(page, at)
            at = close.start() if close else end
            if close:
                stop = page.find(">", at)
                at = stop + 1 if stop >= 0 else end
            continue
        if tag in ENDS_P:
            top = _ended(top, open_, *P_ENDED)
        if tag in IMPLIED:
            top = _ended(top, open_, *IMPLIED[tag])
        node = Node(tag, " ".join(a or b or c for a, b, c in _NAMES.findall(m[3])).lower(), top)
        top.parts.append(node)
        if tag not in VOID and not m[3].endswith("/"):
            top = node
            open_[tag] += 1
    return root


def _ended(top: Node, open_: Counter, kinds, within) -> Node:
    """The parent of the nearest open element of some kinds, found below any of the others; what it holds ends with it."""
    if not any(open_[k] for k in kinds):
        return top
    node = top
    while node.parent is not None and node.tag not in within:
        if node.tag in kinds:
            while top is not node.parent:
                open_[top.tag] -= 1
                top = top.parent
            return top
        node = node.parent
    return top


def in_post_order(root: Node) -> list[Node]:
    out, todo = [], [root]
    while todo:
        node = todo.pop()
        out.append(node)
        todo.extend(p for p in node.parts if type(p) is Node)
    return out[::-1]


def cut(root: Node) -> None:
    """Take out what is not text by its tag."""
    order = in_post_order(root)
    for node in order:
        if node.holds and node.parent is not None:
            node.parent.holds = True
    inside = {id(n) for n in order if n.tag in HOLDERS}
    for node in reversed(order):
        if node.parent is not None and id(node.parent) in inside:
            inside.add(id(node))
    for node in order:
        if node.parent is None or node.holds:
            continue
        site_header = node.tag in HEADERS and id(node) not in inside
        if node.tag in NOT_TEXT or site_header:
            node.parts, node.tag = [], ""


def measure(root: Node) -> list[Node]:
    """Characters, tags, densities and density sums of every node, children first."""
    order = in_post_order(root)
    for node in order:
        for p in node.parts:
            if type(p) is Node:
                node.chars += p.chars
                node.tags += p.tags + (p.tag != "" and p.tag not in INLINE)
                node.link_chars += p.link_chars
                node.link_tags += p.link_tags + (p.tag == "a")
                node.prose = node.prose or p.prose or p.tag in PROSE
            else:
                node.chars += len("".join(p.split()))
        if node.tag == "a":
            node.link_chars = node.chars
    body = root.link_chars / root.chars if root.chars else 0.0
    for node in order:
        if node.chars:
            c, t, lc, lt = node.chars, max(1, node.tags), max(1, node.link_chars), max(1, node.link_tags)
            base = math.log(c / max(1, c - node.link_chars) * node.link_chars + body * c + math.e)
            node.density = c / t * math.log(max(1.0, c / lc * t / lt)) / math.log(base + math.e - 1)
        blocks = (p for p in node.parts if type(p) is Node and p.tag in BLOCKS)
        node.total = sum(p.density * (NAMED_SHARE if p.named and not p.prose else 1) for p in blocks)
    return order


def main_node(root: Node) -> Node:
    """The subtree with the largest density sum, below the first node from the body on that reaches the threshold."""
    order = measure(root)[::-1]  # parents first
    best = max(order, key=lambda n: n.total)
    if best.total == 0:
        best = max(order, key=lambda n: n.density)
    threshold, node = best.density, best
    while node is not None:
        threshold, node = min(threshold, node.density), node.parent
    start = next((n for n in order if n.density >= threshold), root)
    chosen = max(in_post_order(start)[::-1], key=lambda n: n.total)
    return chosen if chosen.total else best


def headings_before(main: Node, root: Node) -> list[Node]:
    """Headings, or parts with nothing but headings in them, that stand right before the main text or before what holds it."""
    out: list[Node] = []
    node = main
    while node.parent is not None:
        found = []
        beside = [p for p in node.parent.parts if type(p) is Node and (p.chars or p is node) or type(p) is str and p.strip()]
        for part in reversed(beside[: next(i for i, p in enumerate(beside) if p is node)]):
            if type(part) is str or not _only_headings(part):
                break
            found.append(part)
        out = found[::-1] + out
        node = node.parent
    return out


def _only_headings(node: Node) -> bool:
    if node.tag in HEADINGS:
        return 2 * node.link_chars <= node.chars
    parts = [p for p in node.parts if type(p) is str and p.strip() or type(p) is Node and p.chars]
    return bool(parts) and node.tag in BLOCKS and all(type(p) is Node and _only_headings(p) for p in parts)


def leave_out(main: Node) -> None:
    """Empty the parts of the measured main text that are named as something else and low in density."""
    order = in_post_order(main)

    def worth(node: Node) -> float:
        return node.density * (NAMED_SHARE if main.prose and node.named and not node.prose else 1)

    beside = main.tag not in HOLDERS and any(n.chars for n in order if n.tag in HOLDERS)
    stay = {id(main)}
    for node in [max(reversed(order), key=lambda n: n.total)] + ([] if beside else [max(reversed(order), key=worth)]):
        while id(node) not in stay:
            stay.add(id(node))
            node = node.parent
    within: set[int] = set()  # headings, paragraphs and what is in them
    held: set[int] = set()
    for node in reversed(order):
        if node.tag in HOLDERS or node is not main and id(node.parent) in held:
            held.add(id(node))
        if node is not main and id(node.parent) in within or node.tag in PROSE:
            within.add(id(node))
        elif node.named and not node.holds and id(node) not in stay:
            if 2 * node.link_chars > node.chars or not node.prose and (worth(node) < main.density or beside and id(node) not in held):
                node.parts, node.tag = [], ""


def text_of_node(node: Node) -> str:
    """Blocks in page order; white space inside a block is one space."""
    blocks: list[list[str]] = [[]]
    todo: list = [node]
    while todo:
        part = todo.pop()
        if part is None:
            blocks.append([])
        elif type(part) is str:
            blocks[-1].append(part)
        else:
            if part.tag == "br" or part.tag in ("td", "th"):
                blocks[-1].append(" ")
            if part.tag in BLOCKS:
                blocks.append([])
                todo.append(None)
            todo.extend(reversed(part.parts))
    lines = (" ".join(entities.unescape("".join(b)).split()) for b in blocks)
    return "\n".join(x for x in lines if x)


def extract(page: str) -> str:
    root = tree(page)
    cut(root)
    main = main_node(root)
    before = headings_before(main, root)
    leave_out(main)
    return "\n".join(t for t in map(text_of_node, [*before, main]) if t)


def main_texts(pages: DataFrame) -> DataFrame:
    """page_id, url, text, n_chars of every row."""

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        for batch in batches:
            texts = [extract(p.as_py()) for p in batch.column(2)]
            columns = [batch.column(0), batch.column(1), pa.array(texts, pa.string()), pa.array(list(map(len, texts)), pa.int64())]
            yield pa.RecordBatch.from_arrays(columns, ["page_id", "url", "text", "n_chars"])

    rows = pages.select(F.col("page_id").cast("long").alias("page_id"), "url", F.coalesce("html", F.lit("")).alias("html"))
    return rows.mapInArrow(run, "page_id long, url string, text string, n_chars long")
