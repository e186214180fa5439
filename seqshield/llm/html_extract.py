"""Main text of web pages by composite text density.

A tolerant parser builds the page's tree. Every node has C characters and T tags below it, LC and LT of
them inside links. Its density is (C / T) times the logarithm of (C / LC) (T / LT) to a base that grows
with the share of link characters in the node and in the body, so lists of links come out low. The
subtree whose children's densities have the largest sum holds the article; the least density on its path
from the body is the threshold that the parts beside it and the link lists inside it must reach to count.

Words of tag, class, id and role only mark parts as furniture. A marked part that holds most of the body's
text is a wrapper, not furniture, unless the mark is plain and no article stands in it. Other marked parts
aren't candidates and don't count as text of what is around them.
"""

from __future__ import annotations

import html as entities
import math
import re

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from seqshield.llm.common import pieces

#: Tags whose content isn't text, tags of page furniture, tags without an end, and tags that start a block.
RAW = frozenset("script style noscript template iframe svg math object title textarea select option head".split())
FURNITURE = frozenset("nav header footer aside form button dialog menu input label fieldset".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
BLOCK = frozenset("address article blockquote body br caption center dd details div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hr html li main nav ol p pre section summary table tbody td tfoot th thead tr ul aside".split())
#: Words of class, id and role that mark furniture.
HINTS = frozenset(
    "ad ads advert adverts advertisement advertising sponsor sponsored promo banner cookie cookies consent notice notices alert popup modal newsletter subscribe "
    "nav navbar navigation menu breadcrumb breadcrumbs sidebar side aside footer header masthead toolbar share sharing social related recommended widget "
    "comment comments discussion disqus reply replies form login signup search pagination pager copyright complementary contentinfo search dialog".split()
)
#: First words of class tokens that say what a part has or lacks, not what it is; marks that are never wrappers.
STATES = frozenset("no not has have with without is are show hide toggle".split())
COMMENTS = frozenset("comment comments discussion disqus reply replies".split())
#: Sums of densities from this part of the largest on tie with it; then articles go first.
TIE = 0.9
#: Which open tags a start tag closes, when the source leaves their ends out.
CLOSES = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}}
_SCOPES = frozenset("ul ol dl table td th article section div body main blockquote aside nav header footer form".split())
_STRONG = frozenset("article section div body main blockquote aside nav header footer form ul ol table p h1 h2 h3 h4 h5 h6".split())

_MARKUP = re.compile(r"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*(?:>|\Z)|<(/?)([A-Za-z][^\s/>]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*)>", re.S)
_ATTRIBUTE = re.compile(r"""(class|id|role|hidden|aria-hidden|style)(?:\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s>]+)))?(?=[\s/>]|\Z)""", re.I)
_SPACE = re.compile(r"[ \t-\r]+")
_WORDS = re.compile("[^a-z]+")


class Node:
    __slots__ = ("tag", "parent", "children", "mark", "furniture", "chars", "tags", "link_chars", "link_tags", "density", "sum", "hidden")

    def __init__(self, tag: str, parent: "Node | None", mark: int):
        self.tag, self.parent, self.mark, self.children = tag, parent, mark, []
        self.chars = self.tags = self.link_chars = self.link_tags = 0
        self.density = self.sum = 0.0
        self.furniture, self.hidden = mark > 0, False


#: Marks: none; by part of a token or a form, so a wrapper if it holds most text; by a whole token, so a wrapper only around an article; certain.
FREE, WEAK, PLAIN, SURE = range(4)


def _mark(tag: str, attributes: str) -> int:
    out = FREE if tag not in FURNITURE else WEAK if tag in ("form", "fieldset") else SURE
    for m in _ATTRIBUTE.finditer(attributes):
        name, value = m[1].lower(), (m[2] or m[3] or m[4] or "").lower()
        if name == "hidden" or name == "aria-hidden" and value == "true" or name == "style" and "display:none" in value.replace(" ", ""):
            return SURE
        if name in ("class", "id", "role") and tag not in ("html", "body", "article", "main"):
            for token in value.split():
                words = [w for w in _WORDS.split(token) if w]
                if words and words[0] not in STATES and HINTS.intersection(words):
                    out = max(out, WEAK if len(words) > 1 else SURE if words[0] in COMMENTS else PLAIN)
    return out


def parse(page: str) -> Node:
    """The tree of a page; children are nodes and decoded pieces of text, in page order."""
    root = node = Node("#root", None, False)
    at, size = 0, len(page)
    while at < size:
        m = _MARKUP.search(page, at)
        text = page[at : m.start()] if m else page[at:]
        if text:
            node.children.append(entities.unescape(text))
        if not m:
            break
        at, tag = m.end(), (m[2] or "").lower()
        if not tag:
            if m[0].startswith("<![CDATA["):
                node.children.append(m[0][9:].removesuffix("]]>"))
            continue
        if m[1]:
            up = node
            while up.parent and up.tag != tag and not (tag not in _STRONG and up.tag in _STRONG):
                up = up.parent
            if up.parent and up.tag == tag:
                node = up.parent
            continue
        if tag in ("svg", "math") and m[3].endswith("/"):
            continue
        if tag in RAW and tag != "head":
            end = re.compile(rf"</{re.escape(tag)}[\s/>]|</{re.escape(tag)}\Z", re.I).search(page, at)
            close = page.find(">", end.start()) if end else -1
            at = close + 1 if close >= 0 else size
            continue
        if tag in BLOCK and tag != "br":
            # a block ends an open paragraph, with the inline tags left open in it
            up = node
            while up.parent and up.tag not in _SCOPES and up.tag != "p":
                up = up.parent
            if up.tag == "p":
                node = up.parent
        if tag in CLOSES:
            up = node
            while up.parent and up.tag not in CLOSES[tag] and up.tag not in _SCOPES:
                up = up.parent
            if up.tag in CLOSES[tag]:
                node = up.parent
        child = Node(tag, node, _mark(tag, m[3]))
        node.children.append(child)
        if tag not in VOID and not m[3].endswith("/"):
            node = child
    return root


def _order(root: Node) -> list[Node]:
    """Nodes, each before those below it, without recursion."""
    out, todo = [], [root]
    while todo:
        node = todo.pop()
        out.append(node)
        todo += [c for c in node.children if isinstance(c, Node)]
    return out


def _plain(nodes: list[Node]) -> dict[Node, int]:
    """Characters outside links and raw elements below each node, marked parts included; nodes come parents first."""
    out = dict.fromkeys(nodes, 0)
    for n in reversed(nodes):
        if n.tag != "a" and n.tag not in RAW - {"head"}:
            out[n] = sum(len("".join(c.split())) if isinstance(c, str) else out[c] for c in n.children)
    return out


def _release(nodes: list[Node], body: Node) -> None:
    """Marked parts that hold most of the body's text are wrappers; then whatever lies in furniture is hidden."""
    marked = [n for n in nodes if FREE < n.mark < SURE]
    if marked:
        plain = _plain(nodes)
        for n in marked:
            if plain[n] * 2 > plain[body]:
                n.furniture = n.mark != WEAK and not any(c.tag in ("article", "main") and plain[c] * 2 > plain[body] for c in _order(n))
    for n in nodes:
        n.hidden = n.furniture or n.parent is not None and n.parent.hidden


def measure(root: Node) -> tuple[list[Node], Node]:
    """Counts and densities of every node; the nodes and the body."""
    nodes = _order(root)
    body = next((n for n in nodes if n.tag == "body"), root)
    _release(nodes, body)
    for n in reversed(nodes):
        link = n.tag == "a"
        for c in n.children:
            if isinstance(c, str):
                n.chars += len("".join(c.split()))
            elif not c.furniture and c.tag not in RAW:
                n.chars += c.chars
                n.tags += c.tags + 1
                n.link_chars += c.link_chars
                n.link_tags += c.link_tags + (c.tag == "a")
        if link:
            n.link_chars, n.link_tags = n.chars, n.tags
    share = body.link_chars / max(1, body.chars)
    for n in nodes:
        if n.chars and not n.furniture:
            n.density = density(n.chars, n.tags, n.link_chars, n.link_tags, share)
    for n in nodes:
        n.sum = sum(c.density for c in n.children if isinstance(c, Node) and not c.furniture)
        if any(isinstance(c, str) and c.strip() for c in n.children):
            n.sum += n.density if not any(isinstance(c, Node) for c in n.children) else 0.0
    return nodes, body


def density(chars: int, tags: int, link_chars: int, link_tags: int, share: float) -> float:
    """Composite text density of a node; share is that of link characters in the body."""
    plain = max(1, chars - link_chars)
    base = math.log(chars / plain * link_chars + share * chars + math.e)
    ratio = chars / max(1, link_chars) * max(1, tags) / max(1, link_tags)
    return chars / max(1, tags) * (math.log(ratio) / math.log(base) if base > 1 and ratio > 1 else math.log(max(ratio, 1.0)))


def _top(nodes: list[Node], body: Node) -> Node:
    """The subtree with the largest sum of child densities, ties to articles, or the article that it is a part of."""
    good = [n for n in nodes if n.chars and not n.hidden]
    if not good:
        return body
    most = max(n.sum for n in good)
    best = max((n for n in good if n.sum >= TIE * most), key=lambda n: (n.tag in ("article", "main"), n.sum, n.chars))
    return next((n for n in _path(best) if n.tag in ("article", "main")), best)


def _path(node: Node | None) -> list[Node]:
    out = []
    while node is not None:
        out.append(node)
        node = node.parent
    return out


def main_text(page: str | None) -> str:
    """Blocks of the main text in page order, joined by one space, white space inside them as one space."""
    if not page:
        return ""
    root = parse(page)
    nodes, body = measure(root)
    best = _top(nodes, body)
    if not best.chars:
        return ""
    threshold = min((n.density for n in _path(best) if n.tag not in ("#root", "html")), default=0.0)
    blocks, run = [], []

    def flush() -> None:
        text = _SPACE.sub(" ", "".join(run)).strip(" ")
        if text:
            blocks.append(text)
        run.clear()

    def linked(part: Node) -> bool:
        """A block of little but links, below the threshold."""
        return part.tag in BLOCK and part.density < threshold and part.link_chars * 2 > part.chars

    # siblings of the best subtree that are as dense as its path and as rich in text belong to the article too
    around = {best}
    if best.tag not in ("article", "main", "body", "#root") and best.parent is not None:
        around |= {c for c in best.parent.children if isinstance(c, Node) and not c.furniture and c.density >= threshold and c.link_chars * 2 < c.chars}
    todo: list = [(root, best is root)]
    while todo:
        item, inside = todo.pop()
        if item is None:
            flush()
        elif isinstance(item, str):
            if inside:
                run.append(item)
        elif not item.furniture and item.tag not in RAW - {"head"} and not (inside and linked(item)):
            inside = inside or item in around
            block = item.tag in BLOCK
            if block:
                flush()
                todo.append((None, inside))
            todo += [(c, inside) for c in reversed(item.children)]
    flush()
    return " ".join(blocks)


@F.arrow_udf(T.StringType())
def extracted(page: pa.Array) -> pa.Array:
    return pa.array([main_text(p) for p in pieces(page)], pa.string())


def extract(pages: DataFrame) -> DataFrame:
    """One row per page: page_id, url, text, n_chars (code points of text).

    A null or empty page, and one without text outside furniture, has the empty text. Of equal sums the
    part with more text wins. Repeated rows give repeated results; other columns, also of the names text
    and n_chars, are ignored; an empty table gives none; whole pages are read and nothing is cut.
    """
    return pages.select("page_id", "url", extracted("html").alias("text")).withColumn("n_chars", F.length("text").cast("long"))
