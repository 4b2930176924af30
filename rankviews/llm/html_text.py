"""Main text of web pages by composite text density.

Every node of the page gets its characters per tag, with characters and tags of links taken off in the proportion that
the whole body has (composite density). Densities of the children (bare text is one child) are summed; the container
with the largest sum is the seed and the least density on its path up to the body is the threshold. The seed grows along
that path: a parent is taken with it if it is an article, or holds a heading or another block above the threshold; of
what it holds beside, links without text and containers below the threshold stay away, paragraphs come along.

What is no article text goes before the choice. Elements go by their kind (menus, footers, forms, scripts ...), or by a
class or id that is nothing but the name of such a kind ("site-footer", "ad", "comment-list"; but neither "has-sidebar"
nor "tags-explained"). A name alone, but that of reader comments, cuts nothing that holds paragraphs and half of the page's
text, and nothing that holds the seed is cut. Headers go unless they lie in an article or within the seed.

Defined cases: null or empty html, and pages without a body text, give the empty text; tags are mended as browsers do
for paragraphs, lists, tables, heads without an end and unclosed quotes; of equal sums the first in page order is the
seed; any nesting and length (time is linear in the length); repeated pages count each; other columns are ignored.
"""

from __future__ import annotations

import html as entities
import math
import re

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import freed, slices, table

NAME = re.compile(r"[a-zA-Z][^\s/>]*")
#: What follows a tag's name: a quote opens a value only after an equals sign, and only if it is closed.
REST = re.compile(r"(?:[^>=]++|=\s*+(?:\"[^\"]*+\"|'[^']*+')?+)*+")
ATTRIBUTE = re.compile(r"(?<![\w-])(class|id|role)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+))", re.I)
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title noscript iframe".split())
BLOCKS = frozenset("address article aside blockquote body center dd details dialog div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hr html li main nav ol p pre section summary table tbody td tfoot th thead tr ul".split())
CONTAINERS = frozenset("article blockquote body center div main section table tbody td tr".split())
DROPPED = frozenset("aside button dialog embed fieldset footer form head iframe input label menu nav noscript object option script select style svg template textarea title".split())
HEADINGS = frozenset("h1 h2 h3 h4 h5 h6".split())
ROLES = frozenset("navigation banner contentinfo complementary search form dialog alert".split())
#: Names of kinds that are no article text, and words that may stand beside them in a name.
COMMENTS = frozenset("comment comments commentlist disqus replies respond".split())
KINDS = frozenset(
    "ad ads advert adverts advertisement advertising banner breadcrumb breadcrumbs consent cookie cookies copyright footer login masthead menu menus modal nav navbar navigation newsletter notice notices notification pager pagination popup promo promotion recommended related share sharing sidebar sidebars signup skip social sponsor sponsored subscribe subscription toc toolbar topbar widget widgets".split()
)
BESIDE = frozenset(
    "a area bar block bottom box button buttons col column container element fixed form global group holder icons inner item items left link links list main mobile outer page pane panel policy post posts primary reader readers right row secondary section site slot sticky stories story text thread top unit user wrap wrapper".split()
)


class Node:
    __slots__ = ("tag", "parent", "children", "names", "chars", "tags", "link_chars", "link_tags", "bare", "density", "total", "block", "cut", "safe", "heading", "prose")

    def __init__(self, tag, parent, names=frozenset()):
        self.tag, self.parent, self.children, self.names = tag, parent, [], names
        self.chars = self.tags = self.link_chars = self.link_tags = self.bare = 0
        self.block = self if tag in BLOCKS or parent is None else parent.block
        self.cut = self.safe = self.heading = self.prose = False


def kinds(attributes: str) -> frozenset:
    """Kinds that the class, id and role of an element name: comments, kind, header."""
    found = set()
    for name, a, b, c in ATTRIBUTE.findall(attributes):
        for token in (a or b or c).split():
            words = [w for w in re.split(r"[^a-z]+", re.sub(r"([a-z])([A-Z])", r"\1 \2", token).lower()) if w]
            if name.lower() == "role":
                found |= {"kind"} if ROLES.intersection(words) else set()
            elif words and all(w in COMMENTS or w in KINDS or w in BESIDE or w == "header" for w in words):
                found |= {kind for kind, of in (("comments", COMMENTS), ("kind", KINDS), ("header", {"header"})) if of.intersection(words)}
    return frozenset(found)


def tokens(page: str):
    """(text, None, False, "") for text and ("", tag, is an end tag, attributes) for tags; comments and the like are left out."""
    at, n, strict = 0, len(page), True
    while at < n:
        less = page.find("<", at)
        if less < 0:
            yield page[at:], None, False, ""
            return
        if less > at:
            yield page[at:less], None, False, ""
        end_tag = page.startswith("/", less + 1)
        name = NAME.match(page, less + 1 + end_tag)
        if name is None:
            mark = page[less + 1 : less + 2]
            if mark and mark in "!?/":
                close = ("-->", 4) if page.startswith("<!--", less) else ("]]>", 9) if page.startswith("<![CDATA[", less) else (">", 1)
                to = page.find(close[0], less + close[1])
                at = n if to < 0 else to + len(close[0])
            else:
                yield "<", None, False, ""
                at = less + 1
            continue
        to = REST.match(page, name.end()).end() if strict else page.find(">", name.end())
        if strict and to == n:  # no end by the rules: from here on a tag ends at the next bracket
            strict, to = False, page.find(">", name.end())
        if to < 0:
            return
        tag, attributes, at = name[0].lower(), page[name.end() : to], to + 1
        yield "", tag, end_tag, attributes
        if tag in RAW and not end_tag:
            end = re.compile(rf"</{tag}\s*>", re.I).search(page, at)
            if end or tag in ("script", "style"):
                at = end.end() if end else n


#: Which open elements a start tag ends, and which of their parents it doesn't look beyond.
ENDS = {"li": (("li",), ("ul", "ol")), "dt": (("dt", "dd"), ("dl",)), "dd": (("dt", "dd"), ("dl",)), "tr": (("tr",), ("table",)), "td": (("td", "th"), ("tr", "table")), "th": (("td", "th"), ("tr", "table")), "option": (("option",), ("select",))}
#: A stray end tag of an inline element doesn't reach beyond these.
FENCES = frozenset("td th table li ul ol article section div main".split())


def parse(page: str) -> Node:
    """The tree of a page; text is a str child. Content of scripts, styles and the like is left out."""
    root = here = Node("html", None)
    opened: dict[str, int] = {}
    body = None

    def leave(node):
        """Close every open element up to node, itself included."""
        nonlocal here
        while here is not node.parent:
            opened[here.tag] -= 1
            here = here.parent

    def up_to(same, fence):
        node = here
        while node is not root and node.tag not in same and node.tag not in fence:
            node = node.parent
        return node if node is not root and node.tag in same else None

    for text, tag, end_tag, attributes in tokens(page):
        if tag is None:
            here.children.append(entities.unescape(text) if "&" in text else text)
        elif end_tag:
            if opened.get(tag) and (node := up_to((tag,), () if tag in BLOCKS else FENCES)):
                leave(node)
        elif tag != "html" and (tag != "body" or body is None):
            if (tag in BLOCKS or tag == "body") and opened.get("head"):
                leave(up_to(("head",), ()))
            for drawing in ("svg", "math"):
                if tag in BLOCKS and opened.get(drawing) and (node := up_to((drawing,), FENCES)):
                    leave(node)
            if tag in BLOCKS and here.block.tag == "p":
                leave(here.block)
            if tag in ENDS and any(map(opened.get, ENDS[tag][0])) and (node := up_to(*ENDS[tag])):
                leave(node)
            node = Node(tag, here, kinds(attributes) if "=" in attributes else frozenset())
            here.children.append(node)
            body = node if tag == "body" else body
            if tag not in VOID and tag not in RAW and not (attributes.endswith("/") and tag not in BLOCKS):
                opened[tag] = opened.get(tag, 0) + 1
                here = node
    return root


def _size(text: str) -> int:
    return len("".join(text.split()))


def _measure(root: Node) -> list[Node]:
    """Characters and tags of every subtree, and of its links, bottom-up; nodes in page order."""
    order, stack = [], [(root, False)]
    while stack:
        node, linked = stack.pop()
        order.append(node)
        linked = linked or node.tag == "a"
        node.bare = sum(_size(c) for c in node.children if isinstance(c, str))
        node.chars, node.link_chars = node.bare, node.bare * linked
        node.heading = node.tag in HEADINGS
        node.prose = node.heading or node.tag in ("p", "blockquote", "pre")
        stack.extend((c, linked) for c in reversed(node.children) if not isinstance(c, str))
    for node in reversed(order):
        if (up := node.parent) is not None:
            up.chars += node.chars
            up.link_chars += node.link_chars
            up.tags += node.tags + 1
            up.link_tags += node.link_tags + (node.tag == "a")
            up.heading |= node.heading and node.tag not in DROPPED
            up.prose |= node.prose
    return order


def composite(chars: int, tags: int, link_chars: int, link_tags: int, ratio: float) -> float:
    """Composite density; ratio is the share of link characters in the body."""
    if not chars:
        return 0.0
    tags = max(tags, 1)
    base = math.log(chars / max(chars - link_chars, 1) * link_chars + ratio * chars + math.e)
    return chars / tags * max(math.log(max(chars / max(link_chars, 1) * tags / max(link_tags, 1), 1.0)) / base, 0.0)


def _path(node: Node):
    node = node.parent
    while node is not None:
        yield node
        node = node.parent


def _linked(node: Node) -> bool:
    """Is it links and nothing else to speak of."""
    return node.link_tags >= 3 and 10 * node.link_chars >= 9 * node.chars


def _content(root: Node) -> Node:
    """The chosen node; cut tells of every node whether it goes with all below it."""
    order = _measure(root)
    body = next((x for x in order if x.tag == "body"), root)
    ratio = body.link_chars / max(body.chars, 1)
    gone = set()
    for node in order:
        up = node.parent
        node.safe = node.tag in ("article", "main") or up is not None and up.safe
        if node.tag not in ("html", "body", "article", "main"):
            small = 2 * node.chars < body.chars or not node.prose
            header = (node.tag == "header" or "header" in node.names) and not node.safe
            node.cut = node.tag in DROPPED and (node.tag != "form" or small) or "comments" in node.names or small and ("kind" in node.names or header)
        if node.cut or up in gone:
            gone.add(node)
        node.density = composite(node.chars, node.tags, node.link_chars, node.link_tags, ratio)
    for node in order:
        node.total = sum(c.density for c in node.children if not isinstance(c, str) and not c.cut) + composite(node.bare, 1, 0, 0, ratio)
    seed = max([x for x in order if x.tag in CONTAINERS and x not in gone] or [body], key=lambda x: x.total)
    threshold = min(x.density for x in [seed, *_path(seed)] if x.tag != "html" or x is body)
    if seed.tag not in ("html", "body"):  # headers within the seed are its own
        for node in order:
            if node.tag == "header" or node.names == {"header"}:
                if any(u is seed for u in _path(node)):
                    node.cut = False
    best, path, taken = seed, [seed], []
    for up in _path(seed):
        if up.tag == "html" and up is not body:
            break
        beside = [c for c in up.children if not isinstance(c, str) and c is not path[-1] and not c.cut and not _linked(c)]
        if up.tag == "article" or any(c.heading or c.density >= threshold and c.tag not in VOID for c in beside):
            best = up
            taken = path + [up]
        path.append(up)
    for child, up in zip(taken, taken[1:]):
        if not up.safe:
            for c in up.children:
                if not isinstance(c, str) and c is not child and not c.heading and (_linked(c) or c.density < threshold and c.tag in CONTAINERS | {"ul", "ol", "dl"}):
                    c.cut = True
    for node in [best, *_path(best)]:
        node.cut = False
    return best


def extract(page: str | None) -> str:
    """Main text of one page: blocks joined by one newline."""
    if not page:
        return ""
    blocks: list[str] = []
    now: list[str] = []

    def close():
        text = " ".join("".join(now).split())
        if text:
            blocks.append(text)
        now.clear()

    stack: list = [_content(parse(page))]
    while stack:
        x = stack.pop()
        if x is None:
            close()
        elif isinstance(x, str):
            now.append(x)
        elif not x.cut:
            if x.tag == "br":
                now.append(" ")
            if x.tag in BLOCKS:
                close()
                stack.append(None)
            stack.extend(reversed(x.children))
    close()
    return "\n".join(blocks)


def extract_text(pages: DataFrame) -> DataFrame:
    """(page_id, url, text, n_chars) per row of pages(page_id, url, html)."""
    source = pages.select("page_id", "url", "html")
    schema = source.drop("html").withColumn("text", F.lit("")).withColumn("n_chars", F.lit(0).cast("long")).schema

    def run(it):
        for batch in it:
            for a, b in slices(batch.column(2)):
                part = batch.slice(a, b - a)
                text = [extract(h) for h in part.column(2).to_pylist()]
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array(text, pa.string()), pa.array([len(t) for t in text], pa.int64())], ["page_id", "url", "text", "n_chars"])

    return source.mapInArrow(freed(run), schema)


def op8_html_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract_text(table(spark, sf_dir, "pages"))


SQL: dict[str, str] = {}
