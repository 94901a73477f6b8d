"""Main text of web pages by composite text density.

A page is parsed into a DOM with the implied end tags that matter for text. Every node gets
its characters per tag, lowered by the share of characters and tags inside links, and a
density sum: the densities of its block children and of its own run of text. The node of
the largest sum is the heart of the article, and the least density on its path to the body
is the threshold that other blocks must reach to be text as well. Tags, roles and class
words are priors: each boilerplate element divides the densities below it by ``BOILER``,
unless it frames the page (a form or a layout box around nearly all text, or around the
page's main element or first heading), and no element that holds the heart is ever cut. An article or main element around the heart marks how far the
article reaches; without one, densities alone decide.
"""

from __future__ import annotations

import html
import math
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

# HTML element classes.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title xmp iframe noembed noframes".split())
INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i ins kbd label mark q rp rt ruby s samp small span strike strong sub sup time tt u var wbr".split())
NEVER = frozenset("script style noscript template head title button select option datalist textarea input iframe object embed svg math canvas audio video".split())
BOILERPLATE = frozenset("nav footer aside form dialog menu".split())
HEADINGS = frozenset("h1 h2 h3 h4 h5 h6".split())
PLAIN = HEADINGS | frozenset("p blockquote pre".split())
CLOSES_P = frozenset("address article aside blockquote details dialog div dl fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hr main menu nav ol p pre section table ul".split())
ENDED_BY = {"li": ("li",), "dt": ("dt", "dd"), "dd": ("dt", "dd"), "tr": ("tr", "td", "th"), "td": ("td", "th"), "th": ("td", "th"), "option": ("option",), "tbody": ("thead", "tbody", "tr", "td", "th"), "tfoot": ("thead", "tbody", "tr", "td", "th")}
SCOPE = frozenset("table td th ul ol dl div article section main body html aside nav form blockquote".split())
NOISE = re.compile(
    r"(?:^|[\s_-])(?:ad|ads|advert\w*|adsense|sponsor\w*|promo\w*|banner\w*|sidebar\w*|side|widget\w*|nav|navbar|navigation|menu\w*|breadcrumbs?|footer|masthead|topbar|cookie\w*|consent|notice\w*|alert|popup|modal|overlay|newsletter|subscribe|signup|login|share|sharing|social|related|recommend\w*|comments?|commentlist|disqus|replies|pagination|pager|toc|hidden|skip)(?:$|[\s_-])", re.I
)
NOT_NOISE = ("no-", "has-", "with-", "without-")  # they speak of other elements
HEADER = re.compile(r"(?:^|[\s_-])(?:header|head)(?:$|[\s_-])", re.I)
NOISE_ROLES = frozenset("navigation banner contentinfo complementary search form dialog alert alertdialog menu menubar".split())
CONTENT = re.compile(r"(?:^|[\s_-])(?:article|content|post|entry|story|main|body-?text)(?:$|[\s_-])", re.I)

TOKEN = re.compile(r"<!--.*?(?:-->|$)|<!\[CDATA\[.*?(?:\]\]>|$)|<[!?][^>]*(?:>|$)|</([a-zA-Z][^\s/>]*)[^>]*(?:>|$)|<([a-zA-Z][^\s/>]*)((?:[^>\"']|\"[^\"]*(?:\"|$)|'[^']*(?:'|$))*)(?:>|$)", re.S)
ATTRIBUTE = re.compile(r"([^\s=/>\"']+)(?:\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+)))?")


BOILER = 1000.0  # what a boilerplate element divides the densities below it by
LINK_LIST = 3  # so many links, with LINK_SHARE of a block's characters, make it a menu
LINK_SHARE, WHOLE_PAGE, ONE_CHILD = 0.6, 0.95, 0.5
FRAME = 0.9  # a form or class-named box with so much of the page's text frames the page


class Node:
    __slots__ = ("tag", "parent", "items", "never", "noise", "head", "named", "chars", "tags", "link_chars", "link_tags", "own_chars", "plain", "marks", "prior", "density", "total")

    def __init__(self, tag: str, parent: Node | None):
        self.tag, self.parent, self.items = tag, parent, []
        self.never, self.noise, self.head, self.named = tag in NEVER, tag in BOILERPLATE, tag == "header", False
        self.chars = self.tags = self.link_chars = self.link_tags = self.own_chars = self.plain = self.marks = 0
        self.prior, self.density, self.total = 1.0, 0.0, 0.0

    def blocks(self) -> list[Node]:
        return [x for x in self.items if not isinstance(x, str) and not x.never and x.tag not in INLINE]


def parse(page: str) -> Node:
    """The DOM of a page; text items are raw strings."""
    root = Node("body", None)
    stack = [root]
    at, size = 0, len(page)
    while at < size:
        token = TOKEN.search(page, at)
        if token is None:
            stack[-1].items.append(page[at:])
            break
        if token.start() > at:
            stack[-1].items.append(page[at : token.start()])
        at = token.end()
        end, tag = token[1], token[2]
        if tag:
            tag = tag.lower()
            if tag in ("html", "body"):
                continue
            if tag in CLOSES_P:
                _close(stack, ("p",))
            if tag in ENDED_BY:
                _close(stack, ENDED_BY[tag])
            node = Node(tag, stack[-1])
            if token[3]:
                _attributes(node, token[3])
            stack[-1].items.append(node)
            if tag in VOID or token[3].endswith("/") and tag not in RAW and tag not in CLOSES_P:
                continue
            if tag in RAW:
                stop = re.compile(rf"</{tag}\s*>|</{tag}\s[^>]*>", re.I).search(page, at)
                if stop is None:
                    break
                node.items.append(page[at : stop.start()])
                at = stop.end()
                continue
            stack.append(node)
        elif end:
            end = end.lower()
            for i in range(len(stack) - 1, 0, -1):
                if stack[i].tag == end:
                    del stack[i:]
                    break
                if end in INLINE and stack[i].tag not in INLINE:
                    break
        elif token[0].startswith("<![CDATA["):
            continue
    return root


def _close(stack: list[Node], tags: tuple[str, ...]) -> None:
    """End open elements of these tags that the nearest container holds."""
    i = len(stack) - 1
    while i > 0:
        if stack[i].tag in tags:
            del stack[i:]
            if len(tags) <= 2:
                return
        elif stack[i].tag in SCOPE:
            return
        i -= 1


def _attributes(node: Node, text: str) -> None:
    words, role = "", ""
    for name, a, b, c in ATTRIBUTE.findall(text):
        name = name.lower()
        if name == "class" or name == "id" and node.tag not in HEADINGS:  # a heading's id is an anchor
            words += " " + (a or b or c)
        elif name == "role":
            role = (a or b or c).lower()
        elif name == "hidden" or name == "aria-hidden" and "true" in (a, b, c) or name == "style" and re.search(r"display\s*:\s*none|visibility\s*:\s*hidden", a or b or c):
            node.noise = True
    if words and node.tag not in ("article", "main", "body"):
        names = [x for x in words.split() if not x.lower().startswith(NOT_NOISE)]
        node.noise = node.noise or any(NOISE.search(x) for x in names)
        node.head = node.head or node.tag in ("div", "section") and any(HEADER.search(x) for x in names)
    node.noise = node.noise or role in NOISE_ROLES
    node.named = role == "main" or bool(words and CONTENT.search(words))


def _composite(c: int, t: int, lc: int, lt: int, body_share: float) -> float:
    """Characters per tag, adjusted for ``lc`` characters and ``lt`` tags inside links."""
    if not c:
        return 0.0
    if not lc:
        return c / max(1, t) * (1.0 + math.log(c))
    base = math.log(c / max(1, c - lc) * lc + body_share * c + math.e)
    return c / max(1, t) * math.log(max(1.0, c / lc * max(1, t) / max(1, lt))) / max(1.0, math.log(max(math.e, base)))


def measure(root: Node) -> list[Node]:
    """Counts, densities and density sums of all nodes, children before parents.

    ``chars`` and ``tags`` count what lies below a node, ``link_chars`` and ``link_tags``
    the part inside links; ``density`` and ``total`` carry the node's prior."""
    order, todo = [], [(root, False, False)]
    while todo:
        node, link, inside = todo.pop()
        if node.never:
            continue
        if node.head and not inside:  # an article's own header holds its title
            node.noise = True
        order.append(node)
        link = link or node.tag == "a"
        inside = inside or node.tag in ("article", "main")
        for item in node.items:
            if isinstance(item, str):
                n = len(item) - item.count(" ") - item.count("\n")
                node.own_chars += n
                if link:
                    node.link_chars += n
            else:
                todo.append((item, link, inside))
    for node in reversed(order):
        node.chars += node.own_chars
        for child in node.items:
            if not isinstance(child, str) and not child.never:
                node.chars += child.chars
                node.tags += child.tags + 1
                node.link_chars += child.link_chars
                node.link_tags += child.link_tags + (child.tag == "a")
                node.plain += child.plain + (child.tag in PLAIN)
                node.marks += child.marks + (child.tag in ("main", "h1"))
    for node in order:
        before = node.parent.prior if node.parent is not None else 1.0
        frame = before == 1.0 and node.noise and _can_frame(node) and node.plain > 1 and (node.marks > 0 or node.chars >= FRAME * root.chars)
        node.prior = max(1e-30, before / BOILER) if node.noise and not frame else before
    order.reverse()
    body_share = root.link_chars / max(1, root.chars)
    for node in order:
        node.density = node.prior * _composite(node.chars, node.tags, node.link_chars, node.link_tags, body_share)
    for node in order:
        run = [x for x in node.items if not isinstance(x, str) and not x.never and x.tag in INLINE]
        own = (node.own_chars + sum(x.chars for x in run), sum(x.tags + 1 for x in run), sum(x.link_chars for x in run), sum(x.link_tags + (x.tag == "a") for x in run))
        node.total = sum(child.density for child in node.blocks()) + node.prior * _composite(*own, body_share)
    return order


def _can_frame(node: Node) -> bool:
    return node.tag not in ("nav", "footer", "menu", "aside", "header") and not node.head


def _menu(node: Node) -> bool:
    return node.link_tags >= LINK_LIST and node.link_chars >= LINK_SHARE * node.chars


def _path_threshold(root: Node, heart: Node, path: list[Node]) -> float:
    """The least density on the path from the heart to the body, of what is left of each
    node without the menus and boilerplate beside the path (they would lower the body's so
    far that any line reached it). A prior around the heart counts for all alike."""
    least, gone, below = math.inf, [0, 0, 0, 0], None
    for node in path:
        for child in node.items:
            if not isinstance(child, str) and not child.never and child is not below and (child.prior < heart.prior or child.tag not in INLINE and _menu(child)):
                gone = [gone[0] + child.chars, gone[1] + child.tags + 1, gone[2] + child.link_chars, gone[3] + child.link_tags]
        left = (node.chars - gone[0], node.tags - gone[1], node.link_chars - gone[2], node.link_tags - gone[3])
        if left[0] > 0:
            least = min(least, heart.prior * _composite(*left, root.link_chars / max(1, root.chars)))
        below = node
    return 0.0 if least == math.inf else least


def choose(root: Node) -> tuple[Node, set[int]]:
    """The subtree that holds the article, and the ids of blocks in it that are not text."""
    order = measure(root)
    inner = [n for n in order if n.tag not in INLINE]
    heart = max(reversed(inner), key=lambda n: n.total)
    page = heart.chars >= WHOLE_PAGE * root.chars
    while page and heart.tag not in ("article", "main") and not heart.named:
        best = max(heart.blocks(), key=lambda n: n.density, default=None)
        if best is None or best.density <= ONE_CHILD * heart.total or best.tag in PLAIN:
            break
        heart, page = best, best.chars >= WHOLE_PAGE * root.chars  # the page's sum is one block's
    path = [heart]
    while path[-1].parent is not None:
        path.append(path[-1].parent)
    threshold = _path_threshold(root, heart, path)
    top = next((n for n in path if n.tag == "article"), None) or next((n for n in path if n.tag == "main"), None)
    named = next((n for n in path if n.named), None) if top is None else top
    on_path = {id(n) for n in path}
    cut: set[int] = set()
    if heart.prior < 1 and (heart.plain < 2 or not all(_can_frame(n) for n in path)):
        return Node("body", None), cut  # nothing but boilerplate

    def judge(child: Node, strict: bool) -> bool:
        """Whether a block off the path is text: ``strict`` asks plain blocks for the
        threshold too, otherwise only boilerplate and menus must reach it."""
        if child.density >= threshold:
            return True
        if child.prior < heart.prior or _menu(child):
            return False
        return not strict or child.tag in PLAIN

    outside = False
    for node in path if top is None else path[: path.index(top) + 1]:
        strict = outside or node is heart and page and named is None
        for child in node.items:
            if not isinstance(child, str) and id(child) not in on_path and not child.never and (child.tag not in INLINE or child.noise) and not judge(child, strict):
                cut.add(id(child))
        outside = outside or named is None or node is named
    # below the kept blocks only boilerplate and menus are judged again
    todo = [c for n in (path if top is None else path[: path.index(top) + 1]) for c in n.items if not isinstance(c, str) and id(c) not in on_path and id(c) not in cut]
    while todo:
        node = todo.pop()
        for child in node.items:
            if isinstance(child, str) or child.never:
                continue
            if (child.noise or child.tag not in INLINE and _menu(child)) and not judge(child, False):
                cut.add(id(child))
            else:
                todo.append(child)
    return top or root, cut


def _collect(top: Node, cut: set[int]) -> str:
    """Text of a subtree in page order: white space to one space, blocks joined by one."""
    out: list[str] = []
    todo: list = [top]
    while todo:
        item = todo.pop()
        if isinstance(item, str):
            out.append(html.unescape(item) if "&" in item else item)
            continue
        if item.never or id(item) in cut:
            continue
        if item.tag not in INLINE:
            out.append(" ")
            todo.append(" ")
        todo.extend(reversed(item.items))
    return " ".join("".join(out).split())


def main_text(page: str | None) -> str:
    """The article's blocks joined by one space."""
    if not page:
        return ""
    return _collect(*choose(parse(page)))


def _run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for at in range(0, batch.num_rows, 256):
            part = batch.slice(at, 256)
            texts = [main_text(x) for x in part.column(2).to_pylist()]
            yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array(texts, pa.string()), pa.array([len(x) for x in texts], pa.int64())], names=["page_id", "url", "text", "n_chars"])


def extract(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """One row per page: page_id, url, text, n_chars.

    Defined cases: null or empty html, and pages without any text outside menus and the
    like, give an empty text; text that is not HTML is returned with its white space
    normalised; repeated rows give repeated rows; an empty table an empty result; other
    columns are ignored, whatever their names.
    """
    own = pages.select(F.col(id_col).cast("long").alias("page_id"), F.col(url_col).cast("string").alias("url"), F.col(html_col).cast("string").alias("html"))
    return own.mapInArrow(_run, "page_id long, url string, text string, n_chars long")
