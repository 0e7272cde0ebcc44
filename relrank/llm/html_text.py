"""Main text of web pages by composite text density.

A page is parsed into a tree; parts that never belong to an article (scripts, styles, menus, headers and footers of
the page, forms, adverts and the like) are cut off. Every node gets the number of its characters for each of its tags,
corrected by how many of them stand in links, and the sum of its children's densities. The node with the largest sum
is the article, together with what is beside its path to the body and as dense as the least dense node of that path:
the smallest subtree that holds all of it. An <article> or <main> around the densest node only widens it. Its text is
given block by block.

Defined results: null and empty pages, and pages without text in the body, give an empty text; unclosed and wrongly
nested tags are closed as a browser would in the common cases; of equal sums the outer, then the earlier node wins.
White space inside a block becomes one blank; blocks are joined by a line feed. Pages of any length and depth are read
whole; repeated rows get equal texts; an empty table gives an empty result; columns of the input but the page's and those
to be kept, whatever their names, are not read.
"""

from __future__ import annotations

import html
import math
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame

TOKEN = re.compile(r"<!--.*?(?:--!?>|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*(?:>|\Z)|<(/?)([A-Za-z][^\s/>]*)((?:[^>\"']|\"[^\"]*(?:\"|\Z)|'[^']*(?:'|\Z))*)(?:>|\Z)|[^<]+|<", re.S)
ATTRIBUTE = re.compile(r"""([^\s=>"'/]+)\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s>]+))""")
HINT = re.compile(r"[a-z]+")
CAMEL = re.compile(r"(?<=[a-z0-9])(?=[A-Z])")

#: Fixed values of HTML: tags without content, tags whose content is raw text, tags that make blocks.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title xmp iframe noembed noframes noscript plaintext".split())
BLOCK = frozenset("address article aside blockquote body caption center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr html legend li main menu nav ol optgroup option p pre search section summary table tbody td tfoot th thead tr ul".split())
CLOSES_P = BLOCK - {"body", "html", "td", "th", "tr", "tbody", "thead", "tfoot", "caption", "legend", "option", "optgroup"}
#: A start tag closes an open tag of its group, up to a tag that bounds it.
GROUPS = {"li": ({"li"}, {"ul", "ol", "menu", "dir"}), "dt": ({"dt", "dd"}, {"dl"}), "dd": ({"dt", "dd"}, {"dl"}), "tr": ({"tr", "td", "th"}, {"table"}), "td": ({"td", "th"}, {"tr", "table"}), "th": ({"td", "th"}, {"tr", "table"}), "option": ({"option"}, {"select", "datalist"}), "tbody": ({"tbody", "thead", "tfoot", "tr", "td", "th"}, {"table"}), "tfoot": ({"tbody", "thead", "tfoot", "tr", "td", "th"}, {"table"})}
P_BOUNDS = frozenset("article aside body button div table td th section main html".split())
#: Parts that are no article, by tag, by role, and by a word of their class or id.
NEVER = RAW - {"title"} | frozenset("head title nav footer aside form button select input label template svg math object canvas audio video dialog menu datalist map".split())
ROLES = frozenset("navigation banner contentinfo complementary search form dialog alert alertdialog menu menubar toolbar".split())
BOILERPLATE = frozenset("ad ads advert adverts advertisement advertising adsense banner sponsor sponsored promo promotion nav navbar navigation menu menubar breadcrumb breadcrumbs sidebar side aside footer masthead topbar header comment comments disqus respond reply replies cookie cookies consent gdpr notice notification alert popup modal overlay newsletter subscribe subscription signup login share sharing social related recommended recommendations widget toolbar pagination pager copyright".split())
ARTICLE = frozenset("article main".split())


class Node:
    __slots__ = ("tag", "parent", "children", "attrs", "chars", "tags", "link_chars", "link_tags", "density", "total")

    def __init__(self, tag: str, parent: Node | None, attrs: str = ""):
        self.tag, self.parent, self.attrs = tag, parent, attrs
        self.children: list[Node | str] = []
        if parent is not None:
            parent.children.append(self)


def parse(page: str) -> Node:
    """The tree of a page; text nodes are strings with their character references decoded."""
    root = Node("html", None)
    at, end, n = root, 0, len(page)
    while end < n:
        m = TOKEN.match(page, end)
        end = m.end()
        name = m[2]
        if name is None:
            piece = m[0]
            if piece[0] != "<" or piece == "<":
                at.children.append(html.unescape(piece) if "&" in piece else piece)
            continue
        tag = name.lower()
        if m[1]:
            at = _closed(at, tag)
            continue
        if tag in ("html", "body") and (tag == "html" or any(isinstance(c, Node) and c.tag == "body" for c in root.children)):
            continue
        at = _opened(at, tag)
        if tag == "body" and at is not root:
            at = root
        node = Node(tag, at, m[3])
        if tag in RAW:
            close = re.compile(rf"</{tag}(?=[\s/>]|\Z)", re.I).search(page, end)
            stop = close.start() if close else n
            if stop > end:
                node.children.append(page[end:stop])
            gt = page.find(">", stop)
            end = gt + 1 if close and gt >= 0 else n
        elif tag not in VOID and not m[3].rstrip().endswith("/" if tag in ("svg", "path") else "\0"):
            at = node
    return root


def _closed(at: Node, tag: str) -> Node:
    if tag in ("html", "body"):
        return at
    x = at
    while x is not None and x.tag != tag:
        if tag not in BLOCK and x.tag in BLOCK:  # an inline end tag doesn't close blocks
            return at
        x = x.parent
    return x.parent if x is not None and x.parent is not None else at


def _opened(at: Node, tag: str) -> Node:
    if tag in CLOSES_P:
        x = at
        while x is not None and x.tag not in P_BOUNDS:
            if x.tag == "p":
                return _opened(x.parent, tag)
            x = x.parent
    if tag in GROUPS:
        group, bounds = GROUPS[tag]
        x = at
        while x is not None and x.tag not in bounds:
            if x.tag in group:
                return _opened(x.parent, tag)
            x = x.parent
    return at


def is_boilerplate(node: Node) -> bool:
    if node.tag in NEVER:
        return True
    if node.tag == "header":  # the heading of an article stays
        x = node.parent
        while x is not None:
            if x.tag in ARTICLE:
                return False
            x = x.parent
        return True
    if not node.attrs or node.tag in ("body", "article", "main", "html"):
        return False
    for m in ATTRIBUTE.finditer(node.attrs):
        key, value = m[1].lower(), m[2] or m[3] or m[4] or ""
        if key in ("class", "id"):
            if any(w in BOILERPLATE for w in HINT.findall(CAMEL.sub(" ", value).lower())):
                return True
        elif key == "role" and value.strip().lower() in ROLES or key == "aria-hidden" and value.lower() == "true" or key == "style" and re.search(r"display\s*:\s*none|visibility\s*:\s*hidden", value, re.I):
            return True
    return bool(re.search(r"(?:^|\s)hidden(?:\s|/|$)", ATTRIBUTE.sub("", node.attrs).lower()))


def _order(root: Node) -> list[Node]:
    out, todo = [], [root]
    while todo:
        x = todo.pop()
        out.append(x)
        todo += [c for c in reversed(x.children) if not isinstance(c, str)]
    return out


def prune(root: Node) -> None:
    todo = [root]
    while todo:
        x = todo.pop()
        x.children = [c for c in x.children if isinstance(c, str) or not is_boilerplate(c)]
        todo += [c for c in x.children if not isinstance(c, str)]


def measure(root: Node) -> list[Node]:
    """Sets chars, tags, link_chars, link_tags, density and total of every node; returns them in page order."""
    nodes = _order(root)
    for x in reversed(nodes):
        x.chars = x.tags = x.link_chars = x.link_tags = 0
        for c in x.children:
            if isinstance(c, str):
                x.chars += len("".join(c.split()))
            else:
                x.chars += c.chars
                x.tags += c.tags + 1
                x.link_chars += c.link_chars
                x.link_tags += c.link_tags
        if x.tag == "a":
            x.link_chars, x.link_tags = x.chars, x.link_tags + 1
    body = (root.link_chars, max(root.chars, 1))
    for x in nodes:
        x.density = density(x.chars, x.tags, x.link_chars, x.link_tags, *body)
    for x in nodes:
        x.total = sum(c.density if not isinstance(c, str) else len("".join(c.split())) for c in x.children)
    return nodes


def density(chars: int, tags: int, link_chars: int, link_tags: int, body_links: int, body_chars: int) -> float:
    """Characters for each tag, weakened where links hold more of them than in the body as a whole."""
    if not chars:
        return 0.0
    per_tag, plain = chars / max(tags, 1), max(chars - link_chars, 1)
    base = math.log(chars * link_chars / plain + chars * body_links / body_chars + math.e)
    spread = chars / max(link_chars, 1) * max(tags, 1) / max(link_tags, 1)
    return per_tag * math.log(max(spread, 1.0) + 1e-9) / base


def article_of(root: Node) -> Node | None:
    """The subtree that is the article."""
    nodes = measure(root)
    if not root.chars:
        return None
    best = max(nodes, key=lambda x: x.total)
    threshold, x = best.density, best
    while x.parent is not None:
        x = x.parent
        threshold = min(threshold, x.density)
    # siblings as dense as the path belong to the article, which is the smallest subtree with all of them; the innermost
    # <article> or <main> around it brings what is less dense, as headings
    x, marked = best, best.tag in ARTICLE
    while x.parent is not None:
        up = x.parent
        dense = any(not isinstance(c, str) and c is not x and c.chars and c.density >= threshold and c.link_chars * 2 < c.chars for c in up.children)
        if dense or up.tag in ARTICLE and not marked:
            best = up
        marked |= up.tag in ARTICLE
        x = up
    return best


def blocks(node: Node) -> list[str]:
    """The text of a subtree, block by block."""
    out: list[str] = []
    parts: list[str] = []

    def flush() -> None:
        if line := " ".join("".join(parts).split()):
            out.append(line)
        parts.clear()

    todo: list[Node | str | None] = [node]
    while todo:
        x = todo.pop()
        if x is None:
            flush()
        elif isinstance(x, str):
            parts.append(x)
        elif x.tag == "br":
            parts.append(" ")
        elif x.tag in BLOCK:
            flush()
            todo.append(None)
            todo += reversed(x.children)
        else:
            todo += reversed(x.children)
    flush()
    return out


def main_text(page: str | None) -> str:
    if not page:
        return ""
    root = parse(page)
    prune(root)
    node = article_of(root)
    return "\n".join(blocks(node)) if node is not None else ""


def extract(pages: DataFrame, html_column: str = "html", keep: tuple[str, ...] = ("page_id", "url")) -> DataFrame:
    """`keep`, text and n_chars of every page."""
    kept = list(keep)
    schema = pages.select(*kept).schema.add("text", "string").add("n_chars", "long")

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            found = [main_text(x.as_py()) for x in b.column(b.num_columns - 1)]
            yield pa.RecordBatch.from_arrays([*b.columns[: len(kept)], pa.array(found, pa.string()), pa.array([len(x) for x in found], pa.int64())], names=schema.names)

    return pages.select(*kept, pages[html_column].alias("_html")).mapInArrow(each, schema)
