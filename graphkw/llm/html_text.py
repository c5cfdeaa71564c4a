"""Main text of web pages by composite text density (operator 4).

A tolerant scan of the whole page builds a tree of elements. Kinds of elements that never hold article text (scripts, controls,
menus, page headers and footers) don't enter it. Every node gets its characters per tag, adjusted by the share of link
characters and link tags in it and in the page's body; the sum over a node's children is its density sum. The node with the
largest sum is the main node; the least density on its path up to the body is the threshold, and below every node that reaches
the threshold the node with the largest sum counts as content.

Names are hints: an element whose class, id, role or itemprop names it as advert, sidebar, notice, comment and the like is left
out, with all it holds, before the densities are taken. It stays if it holds most of the page's text and an article, main or h1
element without such a name, or if it holds most of the text, isn't named as comments, and no article or main element stands
outside of such names. Where content lies in an ``article`` or ``main`` element, the nearest one comes whole, so that its headings and short paragraphs aren't lost; several may come, and elsewhere
the headings right before content come too. The text comes out as blocks in page order.

Null or empty html, and pages without text, give the empty string. Unclosed, crossed and cut tags are read as far as they
go; a stray ``<`` is text. Ties in a density sum go to ``article`` and ``main``, then to the outer or earlier node. Repeated rows
give repeated results; nothing is cut off at any length. An empty table gives no rows. ``extract`` keeps the other columns
but replaces one that is named ``text``.
"""

from __future__ import annotations

import html as _html
import math
import re

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphkw.llm.common import slices, table

# fixed values: element kinds of HTML, and names under which pages keep what isn't their article
VOID = frozenset("area base basefont br col embed frame hr img input link meta param source track wbr".split())
BLOCK = frozenset("address article aside blockquote body center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr html legend li main menu nav ol p pre section summary table tbody td tfoot th thead tr ul caption".split())
NEVER = frozenset("nav aside footer button select option input label iframe object embed svg canvas dialog menu head noscript audio video map datalist textarea".split())
NAMES = frozenset(
    "ad ads adv advert adverts advertisement advertising adsense banner promo promotion sponsor sponsored nav navbar navigation menu breadcrumb breadcrumbs sidebar rail footer foot masthead topbar toolbar cookie cookies consent gdpr notice notices popup modal overlay newsletter subscribe subscription signup share sharing social related recommended recommendations trending discussion widget widgets copyright pagination pager skip search login alert".split()
)
COMMENTS = frozenset("comment comments commentlist disqus respond replies reply reader".split())
#: words that may follow such a name, and words that take its meaning away when they come first
PARTS = frozenset("area bar block body box buttons card container content footer form group header heading icons inner item items left lines link links list main media module outer panel post posts primary right row secondary section slot text thread title top bottom unit units wrap wrapper".split())
DENIALS = frozenset("no not non without has have with hide is wp js can".split())
ROLES = frozenset("navigation banner contentinfo complementary search alert dialog menu menubar form".split())
HEADINGS = frozenset("h1 h2 h3 h4 h5 h6 hgroup".split())
CLOSES = {"li": ("li",), "dt": ("dt", "dd"), "dd": ("dt", "dd"), "tr": ("tr", "td", "th"), "td": ("td", "th"), "th": ("td", "th"), "option": ("option",)}

_TOKEN = re.compile(
    r"<!--.*?(?:-->|\Z)"
    r"|<(script|style|textarea|title|xmp|template|noscript|iframe|math|svg)\b[^>]*>.*?(?:</\1\s*>|\Z)"
    r"|<(/?)([a-zA-Z][^\s/>]*)((?:[^>\"']++|\"[^\"]*\"|'[^']*')*+)>"
    r"|</?[a-zA-Z][^<>]*(?:>|\Z)"
    r"|<[!?/][^>]*(?:>|\Z)"
    r"|([^<]+|<)",
    re.S | re.I,
)
_NAME = re.compile(r"""(?:^|\s)(class|id|role|itemprop)\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+))""", re.I)
_HIDDEN = re.compile(r"(?:^|\s)hidden(?:\s|=|$)|aria-hidden\s*=\s*[\"']?true|display\s*:\s*none", re.I)
_WORD = re.compile(r"[A-Za-z][a-z]*|[A-Z]+(?![a-z])")


class Node:
    """An element: its children are nodes and strings (text, already decoded)."""

    __slots__ = ("tag", "hint", "kids", "chars", "tags", "link_chars", "link_tags", "density", "total")

    def __init__(self, tag: str, hint: int = 0):
        self.tag, self.hint, self.kids = tag, hint, []
        self.chars = self.tags = self.link_chars = self.link_tags = 0
        self.density = self.total = 0.0


def named(token: str) -> int:
    """What one word of a class or an id says: nothing (0), not the article (1), or comments (2).

    A name counts if only parts, other names or numbers follow it, and nothing denies it: site-nav, comment-list and ad-slot-3
    do, no-sidebar and related-story don't.
    """
    words = [w.lower() for w in _WORD.findall(token)]
    if not words or words[0] in DENIALS:
        return 0
    for k, w in enumerate(words):
        if w in COMMENTS or w in NAMES:
            if all(x in PARTS or x in NAMES or x in COMMENTS for x in words[k + 1 :]):
                return 2 if any(x in COMMENTS for x in words[k:]) else 1
    return 0


def hint(tag: str, attributes: str, in_article: bool) -> int:
    """Whether an element is no part of an article, by the names it bears: 0, 1, or 2 for comments."""
    found = int(tag in ("form", "fieldset"))
    if not attributes or tag in ("html", "body", "main"):
        return found
    for m in _NAME.finditer(attributes):
        value = m[2] or m[3] or m[4] or ""
        if m[1].lower() == "role":
            found = max(found, int(value.strip().lower() in ROLES))
        else:
            found = max([found, *(named(t) for t in value.split())])
            if not in_article and "header" in value.lower().split():
                found = max(found, 1)
    return found


def never(tag: str, attributes: str, in_article: bool) -> bool:
    """Whether an element is never read: kinds without article text, page headers, and what isn't shown."""
    return tag in NEVER or tag == "header" and not in_article or bool(attributes and tag not in ("html", "body") and _HIDDEN.search(attributes))


def prune(root: Node) -> None:
    """Leave out the elements with hints, but for those that hold most of the text and seem to be around the article."""
    nodes = _order(root)
    if not any(n.hint for n in nodes):
        return
    count(nodes)
    clear = any(n.chars for n in _outermost(root, lambda n: n.hint or n.tag in ("article", "main")) if not n.hint)
    total = root.chars - root.link_chars - sum(n.chars - n.link_chars for n in _outermost(root, lambda n: n.hint == 2 and not _holds_article(n)))
    stack = [root]
    while stack:
        n = stack.pop()
        kids = []
        for k in n.kids:
            if isinstance(k, Node):
                if k.hint and not (2 * (k.chars - k.link_chars) > total and (_holds_article(k) or k.hint == 1 and not clear)):
                    continue
                stack.append(k)
            kids.append(k)
        n.kids = kids
    for n in nodes:
        n.chars = n.tags = n.link_chars = n.link_tags = 0


def _outermost(root: Node, test) -> list[Node]:
    """The topmost nodes below ``root`` that pass the test."""
    out, stack = [], [k for k in root.kids if isinstance(k, Node)]
    while stack:
        n = stack.pop()
        if test(n):
            out.append(n)
        else:
            stack += [k for k in n.kids if isinstance(k, Node)]
    return out


def _holds_article(n: Node) -> bool:
    return bool(_outermost(n, lambda x: x.hint == 0 and x.tag in ("article", "main", "h1")))


def tree(page: str) -> Node:
    """The page's elements under one root; what is never read is left out with all it holds, hints are noted."""
    root = Node("body")
    stack = [root]
    dropped: list[str] = []  # open elements since the outermost unwanted one
    inside = 0  # open article or main elements
    for m in _TOKEN.finditer(page):
        text = m[5]
        if text is not None:
            if not dropped:
                stack[-1].kids.append(_html.unescape(text))
            continue
        if m[3] is None:
            continue
        tag, closing, attributes = m[3].lower(), m[2], m[4]
        if dropped:
            if not closing and tag not in VOID and not attributes.endswith("/"):
                if tag in CLOSES or tag == "p":
                    for k in range(len(dropped) - 1, 0, -1):
                        if dropped[k] in (CLOSES.get(tag) or ("p",)):
                            del dropped[k:]
                            break
                        if dropped[k] in BLOCK:
                            break
                dropped.append(tag)
            elif closing:
                if tag in dropped:
                    at = len(dropped) - 1 - dropped[::-1].index(tag)
                    del dropped[at:]
                elif tag in ("article", "main", "body", "html") or tag in BLOCK and tag != "p" and any(n.tag == tag for n in stack[1:]):
                    dropped.clear()  # an unclosed unwanted element ends with what holds it
            if dropped or not closing:
                continue
            if tag not in ("article", "main", "body", "html"):
                continue
        if closing:
            if tag in ("body", "html"):
                continue
            for k in range(len(stack) - 1, 0, -1):
                if stack[k].tag == tag:
                    inside -= sum(n.tag in ("article", "main") for n in stack[k:])
                    del stack[k:]
                    break
                if stack[k].tag in BLOCK and tag not in BLOCK:
                    break
            continue
        if tag in ("html", "body"):
            continue
        if tag in VOID:
            stack[-1].kids.append(Node(tag))
            continue
        if tag in BLOCK:
            ends = CLOSES.get(tag, ())
            for k in range(len(stack) - 1, 0, -1):
                t = stack[k].tag
                if t == "p" or t in ends:
                    del stack[k:]
                    break
                if t in BLOCK:
                    break
        if never(tag, attributes, inside > 0):
            if not attributes.endswith("/"):
                dropped.append(tag)
            continue
        node = Node(tag, hint(tag, attributes, inside > 0))
        stack[-1].kids.append(node)
        if not attributes.endswith("/") or tag in BLOCK:
            stack.append(node)
            inside += tag in ("article", "main")
    return root


def _order(root: Node) -> list[Node]:
    """All nodes, parents before children."""
    out, stack = [], [root]
    while stack:
        n = stack.pop()
        out.append(n)
        stack += [k for k in n.kids if isinstance(k, Node)]
    return out


def count(nodes: list[Node]) -> None:
    """Fill in characters and tags, of links too; nodes come parents first."""
    for n in reversed(nodes):
        for k in n.kids:
            if isinstance(k, str):
                n.chars += len(k) - k.count(" ") - k.count("\n")
            else:
                n.chars, n.tags = n.chars + k.chars, n.tags + k.tags + 1
                n.link_chars, n.link_tags = n.link_chars + k.link_chars, n.link_tags + k.link_tags + (k.tag == "a")
        if n.tag == "a":
            n.link_chars = n.chars


def measure(root: Node) -> list[Node]:
    """Fill in counts, densities and density sums; gives the nodes, parents first."""
    nodes = _order(root)
    count(nodes)
    page_share = root.link_chars / root.chars if root.chars else 0.0
    for n in nodes:
        if not n.chars:
            continue
        tags, links, link_tags = max(n.tags, 1), max(n.link_chars, 1), max(n.link_tags, 1)
        plain = max(n.chars - n.link_chars, 1)
        base = math.log(n.chars / plain * n.link_chars + page_share * n.chars + math.e)
        n.density = n.chars / tags * math.log(n.chars * tags / (links * link_tags) + 1e-9) / math.log(base) if base > 1.0001 else n.chars / tags * math.log(n.chars * tags + math.e)
        n.density = max(n.density, 0.0)
    for n in nodes:
        n.total = sum(k.density for k in n.kids if isinstance(k, Node))
    return nodes


def content(root: Node) -> list[Node]:
    """The nodes that hold the article, in page order; none is inside another."""
    nodes = measure(root)
    parent = {id(k): n for n in nodes for k in n.kids if isinstance(k, Node)}
    best = max((n for n in nodes if n.chars), key=lambda n: (n.total, n.tag in ("article", "main")), default=root)
    if best.total == 0:
        best = root
    path, n = [best], best
    while n is not root:
        n = parent[id(n)]
        path.append(n)
    threshold = min(p.density for p in path)
    top: dict[int, Node] = {}  # of every subtree, the node with the largest sum
    for n in reversed(nodes):
        top[id(n)] = max([n, *(top[id(k)] for k in n.kids if isinstance(k, Node))], key=lambda x: x.total)
    chosen = {id(top[id(n)]) for n in nodes if n.density >= threshold and n.chars and n.tag in BLOCK} | {id(best)}
    holder: dict[int, Node | None] = {}  # the nearest article or main at or around a node
    for n in nodes:
        holder[id(n)] = n if n.tag in ("article", "main") else holder[id(parent[id(n)])] if id(n) in parent else None
    chosen |= {id(holder[c]) for c in chosen if holder[c]}
    for n in nodes:  # headings right before content
        before: list[int] = []
        for k in n.kids:
            if isinstance(k, Node):
                if id(k) in chosen:
                    chosen.update(before)
                before = [*before, id(k)] if k.tag in HEADINGS else []
            elif k.strip():
                before = []
    out, stack = [], [root]
    while stack:
        n = stack.pop()
        if id(n) in chosen:
            out.append(n)
        else:
            stack += [k for k in reversed(n.kids) if isinstance(k, Node)]
    return out


def blocks(node: Node) -> list[str]:
    """Text of each block below a node, white space made single."""
    out: list[str] = []
    run: list[str] = []

    def close():
        text = " ".join("".join(run).split())
        run.clear()
        if text:
            out.append(text)

    stack: list = [node]
    while stack:
        k = stack.pop()
        if k is None:
            close()
        elif isinstance(k, str):
            run.append(k)
        elif k.tag in VOID:
            run.append(" ")
        elif k.tag in BLOCK:
            close()
            stack.append(None)
            stack += reversed(k.kids)
        else:
            stack += reversed(k.kids)
    close()
    return out


def main_text(page: str | None) -> str:
    if not page:
        return ""
    root = tree(page)
    prune(root)
    return "\n".join(b for n in content(root) for b in blocks(n))


def extract(pages: DataFrame, column: str = "html") -> DataFrame:
    """Replaces ``column`` by ``text``, the main text."""
    keep = [c for c in pages.columns if c != column and c != "text"]
    source = pages.select(*keep, F.col(column).alias("text"))

    def run(batches):
        for batch in batches:
            pages_ = batch.column("text")
            sizes = pc.fill_null(pc.binary_length(pages_), 0).to_pylist()
            for a, b in slices(sizes, 8 << 20):
                texts = pa.array([main_text(p) for p in pages_.slice(a, b - a).to_pylist()], pages_.type)
                part = batch.slice(a, b - a)
                yield pa.RecordBatch.from_arrays([*part.columns[:-1], texts], part.schema.names)

    return source.mapInArrow(run, source.schema)


def op4_html_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = extract(table(spark, sf_dir, "pages").select("page_id", "url", "html"))
    return found.withColumn("n_chars", F.char_length("text").cast("long"))
