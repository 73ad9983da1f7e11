"""Main text of web pages by composite text density.

A page becomes a tree. Every node has a density: characters per tag, lowered the more of them stand in links, relative to
the page's own share of link text. The node whose children's densities have the largest sum is the core of the article;
the smallest density on the way from the body to it is the threshold that parts outside it must reach to count as content.
An article or main element around the core belongs to it as a whole. Class, id and role tokens tell what density can't:
text by others (adverts, notices, comments), which reads like prose, and short frames. Tokens that are also words an
article may use mark a container inside it only where it has links or input fields.

Defined cases: null html counts as empty; a page without text gives an empty text; unclosed and stray tags are handled as
browsers do in the simple cases (a block closes an open paragraph, an end tag closes what is open inside it); an
unfinished tag at the end is dropped; line breaks count as white space; table cells of a row are one block; repeated
pages give equal rows; null ids and urls are carried; other columns are ignored.
"""

from __future__ import annotations

import html
import re
from collections.abc import Iterator
from math import e, log

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


_TOKEN = re.compile(
    r"<!--.*?(?:-->|\Z)|<(?P<raw>script|style|noscript|template|svg|iframe|textarea|title|select|object|math)\b(?:[^>\"']++|\"[^\"]*+\"|'[^']*+')*+>.*?(?:</(?P=raw)\s*[^>]*>|\Z)"
    r"|<(?P<end>/?)(?P<name>[a-zA-Z][^\s/>]*)(?P<attrs>(?:[^>\"']++|\"[^\"]*+\"|'[^']*+')*+)>|<[!?/][^>]*(?:>|\Z)|<[a-zA-Z][^>]*(?:>|\Z)",
    re.S | re.I,
)
#: Element names by their part in a page.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
BLOCKS = frozenset("address article aside blockquote body center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr html li main menu nav ol p pre section summary table tbody tfoot thead tr ul".split())
CLOSES_PARAGRAPH = BLOCKS - frozenset("body html tr tbody thead tfoot".split())
NEVER = frozenset("nav footer aside form button dialog menu head label input option".split())
LEAVES = frozenset("p h1 h2 h3 h4 h5 h6 li blockquote pre dt dd figcaption tr td th".split())
SIBLINGS = {"li": ("li", ("ul", "ol", "menu", "dir")), "dt": ("dt", "dd", ("dl",)), "dd": ("dt", "dd", ("dl",)), "tr": ("tr", ("table", "tbody", "thead", "tfoot")), "td": ("td", "th", ("tr",)), "th": ("td", "th", ("tr",))}
#: Whole class, id or role tokens that mark containers around an article.
AROUND = frozenset(
    "ad ads adv advert advertisement advertising adbox adslot sponsor sponsored promo promotion banner cookie cookies consent gdpr notice notices alert popup modal overlay newsletter subscribe signup "
    "nav navbar menu menubar breadcrumb breadcrumbs topbar toolbar footer sidebar aside comment comments commentlist reply replies respond discussion disqus "
    "share sharing social login pagination pager complementary contentinfo".split()
)
#: Such tokens that an article's own parts may have as well.
PERHAPS = frozenset("navigation header masthead rail widget widgets related recommended recommendations form search tags".split())
#: Elements that such a token can mark; headings, paragraphs and inline elements are never dropped by one.
CONTAINERS = BLOCKS - LEAVES - frozenset("html body article main hr hgroup tbody thead tfoot dd dt summary".split()) | {"table", "ul", "ol"}
_ATTR = re.compile(r"([^\s\"'=<>/]+)(?:\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+)))?")
_UNSEEN = re.compile(r"(?:^|;)\s*(?:display\s*:\s*none|visibility\s*:\s*hidden)\s*(?:!important\s*)?(?:;|$)", re.I)


class Node:
    __slots__ = ("name", "parent", "kids", "noise", "chars", "tags", "link_chars", "link_tags", "density", "sum", "hinted", "perhaps", "inside", "controls", "whole")

    def __init__(self, name: str, parent: Node | None, noise: bool = False):
        self.name, self.parent, self.noise, self.kids = name, parent, noise, []
        self.hinted = self.perhaps = self.whole = False
        self.controls = 0
        self.inside = parent is not None and (parent.inside or parent.name in ("article", "main"))
        self.chars = self.tags = self.link_chars = self.link_tags = 0
        self.density = self.sum = 0.0


def _around(name: str, attrs: str, inside: bool) -> tuple[bool, bool, bool]:
    """Whether a node is left out for certain, by its element or as hidden; whether a token marks it; and only perhaps."""
    if name in NEVER or name == "header" and not inside:
        return True, False, False
    marked = perhaps = False
    for m in _ATTR.finditer(attrs):
        key, value = m[1].lower(), html.unescape(next((g for g in m.groups()[1:] if g is not None), "")).lower()
        if key == "hidden" and value.strip() != "until-found" or key == "aria-hidden" and value.strip() == "true" or key == "style" and _UNSEEN.search(value):
            return True, False, False
        if key in ("class", "id", "role") and name in CONTAINERS:
            tokens = value.split()
            marked, perhaps = marked or not AROUND.isdisjoint(tokens), perhaps or not PERHAPS.isdisjoint(tokens)
    return False, marked or perhaps, not marked


def parse(page: str) -> Node:
    """The tree of a page; a kid is a node or a piece of decoded text."""
    root = Node("html", None)
    at, last = root, 0
    opened: dict[str, int] = {}

    def close(names: tuple, stop: tuple) -> None:
        nonlocal at
        if not any(opened.get(x) for x in names):  # nothing of that name was ever opened
            return
        n = at
        while n.parent is not None and n.name not in stop:
            if n.name in names:
                at = n.parent
                return
            n = n.parent

    for m in _TOKEN.finditer(page):
        if m.start() > last:
            at.kids.append(html.unescape(page[last : m.start()]))
        last = m.end()
        name = (m["name"] or "").lower()
        if not name or name in ("html", "body"):
            continue
        if m["end"]:
            close((name,), ("article",) if name not in BLOCKS else ())
            continue
        if name in VOID:
            if name in ("br", "hr", "img"):
                at.kids.append("\n" if name != "hr" else Node("hr", at))
            elif name == "input":
                at.controls += 1
            continue
        if name in CLOSES_PARAGRAPH:
            close(("p",), ("button", "td", "th", "li", "div", "article", "section"))
        if name in SIBLINGS:
            *same, stop = SIBLINGS[name]
            close(tuple(same), stop)
        node = Node(name, at)
        node.noise, node.hinted, node.perhaps = _around(name, m["attrs"], node.inside)
        at.controls += name in ("button", "form", "label")
        opened[name] = opened.get(name, 0) + 1
        at.kids.append(node)
        if not m["attrs"].rstrip().endswith("/"):
            at = node
    if last < len(page):
        at.kids.append(html.unescape(page[last:]))
    return root


def weigh(root: Node) -> None:
    """Counts, densities and density sums of all nodes; parts around the article count nothing."""
    order, stack = [], [(root, False)]
    while stack:
        n, linked = stack.pop()
        order.append((n, linked))
        stack.extend((k, linked or k.name == "a") for k in n.kids if isinstance(k, Node) and not k.noise)
    for n, linked in reversed(order):
        for k in n.kids:
            if isinstance(k, str):
                size = len("".join(k.split()))
                n.chars += size
                n.link_chars += size if linked else 0
            elif not k.noise:
                n.chars += k.chars
                n.tags += k.tags + 1
                n.link_chars += k.link_chars
                n.link_tags += k.link_tags + (k.name == "a")
    page_share = root.link_chars / max(1, root.chars)
    for n, _ in reversed(order):
        c, t, lc, lt = n.chars, max(1, n.tags), max(1, n.link_chars), max(1, n.link_tags)
        if c:
            base = log(c / max(1, c - n.link_chars) * n.link_chars + page_share * c + e)
            n.density = c / t * max(0.0, log(max(1.0, c / lc * t / lt))) / base if base > 0 else 0.0
        n.sum = sum(k.density for k in n.kids if isinstance(k, Node) and not k.noise)


def core(root: Node) -> tuple[Node, float]:
    """The node with the largest density sum and the smallest density between the body and it."""
    best, stack = root, [root]
    while stack:
        n = stack.pop()
        if n.sum > best.sum:
            best = n
        stack.extend(k for k in n.kids if isinstance(k, Node) and not k.noise)
    threshold, n = best.density, best
    while n is not None:  # the root stands for the body
        threshold, n = min(threshold, n.density) if n.chars else threshold, n.parent
    return best, threshold


#: A page that keeps less than this share of its plain text without its marked parts has its article in one of them.
LEAST_LEFT = 0.05


def settle(root: Node) -> None:
    """Marked containers are left out, except wrappers: those that hold an article element or nearly all plain text.

    Of several marked parts that hold nearly all text, the one around the core by density is the wrapper.
    """
    marked, stack = [], [root]
    while stack:
        n = stack.pop()
        if n.name in ("article", "main"):
            up = n.parent
            while up is not None:
                up.hinted, up = False, up.parent
        if n.hinted:
            marked.append(n)
        stack.extend(k for k in n.kids if isinstance(k, Node) and not k.noise)
    marked = [n for n in marked if n.hinted]
    if not marked:
        return
    weigh(root)
    whole, (best, _) = root.chars - root.link_chars, core(root)
    for n in marked:
        n.noise = not (n.perhaps and n.inside and _plain(n))
    clear(root)
    weigh(root)
    if root.chars - root.link_chars < LEAST_LEFT * whole:
        while best is not None:
            best.noise, best = best.noise and not best.hinted, best.parent
    clear(root)


def _plain(n: Node) -> bool:
    """Whether a part has neither links nor input fields."""
    stack = [n]
    while stack:
        x = stack.pop()
        if x.controls or x.name == "a":
            return False
        stack.extend(k for k in x.kids if isinstance(k, Node))
    return True


def clear(root: Node) -> None:
    stack = [root]
    while stack:
        n = stack.pop()
        n.chars = n.tags = n.link_chars = n.link_tags = 0
        n.density = n.sum = 0.0
        stack.extend(k for k in n.kids if isinstance(k, Node))


def _content(n: Node, threshold: float) -> bool:
    """Leaves of text count unless they are links all through; other parts must reach the threshold outside the core."""
    if n.noise or not n.chars:
        return False
    linked = n.link_chars / n.chars
    if n.name in LEAVES or n.name not in BLOCKS:
        return linked < 0.9 or n.name not in BLOCKS
    return linked < 0.5 and (n.density >= threshold or n.whole and n.link_chars == 0)


def blocks(n: Node, threshold: float) -> list[str]:
    found: list[str] = []
    held: list[str] = []

    def flush() -> None:
        text = " ".join("".join(held).split())
        held.clear()
        if text:
            found.append(text)

    stack: list = [n]
    while stack:
        x = stack.pop()
        if x is None:
            flush()
            continue
        if isinstance(x, str):
            held.append(x)
            continue
        x.whole = x.whole or x.parent is not None and x.parent.whole
        if x is n or not x.noise and (_content(x, threshold) or x.name == "hr"):
            if x.name in BLOCKS:
                flush()
                stack.append(None)
            elif x.name in ("td", "th"):
                held.append(" ")
            stack.extend(reversed(x.kids))
    flush()
    return found


def main_text(page: str | None) -> str:
    if not page:
        return ""
    root = parse(page)
    settle(root)
    weigh(root)
    if not root.chars:
        return ""
    best, threshold = core(root)
    while best.name in LEAVES or best.name not in BLOCKS and best.parent is not None:
        best = best.parent
    best.whole, top, n = True, None, best
    while n is not None:  # the whole article around the core, if the page names one
        top, n = (n if n.name in ("article", "main") and (top is None or top.name != "article") else top), n.parent
    if top is None:
        top = best
        while top.parent is not None and any(
            isinstance(k, Node) and k is not top and k.name in BLOCKS and _content(k, threshold) and k.density >= threshold for k in top.parent.kids
        ):
            top = top.parent
    top.whole = top.whole or top.name in ("article", "main")
    return "\n".join(blocks(top, threshold))


def extract(pages: DataFrame) -> DataFrame:
    """(page_id, url, text, n_chars) of every row."""
    rows = pages.select(F.col("page_id").cast("bigint").alias("page_id"), F.col("url").cast("string").alias("url"), F.coalesce(F.col("html"), F.lit("")).alias("html"))

    def run(batches: Iterator[pd.DataFrame]):
        for b in batches:
            text = [main_text(x) for x in b["html"]]
            yield pd.DataFrame({"page_id": b["page_id"].astype("Int64"), "url": b["url"], "text": text, "n_chars": [len(t) for t in text]})

    return rows.mapInPandas(run, "page_id bigint, url string, text string, n_chars bigint")
