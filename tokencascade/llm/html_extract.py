"""Main text of a web page by tree scoring.

The page is read into a tree that knows void and self-closing elements and raw text, and closes paragraphs, list items
and table cells as HTML does. Parts that are never article text are cut: scripts, styles, navigation, footers, asides,
forms, page headers, hidden elements, and elements whose class, id or role names an advert, a comment section, a
notice, a menu or the like. Paragraphs give points for length and commas to their ancestors, the fewer the further
away; a container's points are discounted by the share of its text that is in links. The best container is the article;
siblings that score a fifth of it, or are paragraphs of plain text, come with it. Lists that are nearly all links stay
out. Blocks are joined by one space in page order, character references decoded, white space made one space.

Each page is read by itself, in batches; nothing is shuffled. Defined results: null, empty and text-free pages give an
empty text; a page without a container of its own gives all text that was not cut; repeated rows are read one by one;
nothing is cut off however long the page; an empty table gives an empty result; only the columns named are looked at.
"""

from __future__ import annotations

import html
import re

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

_MARK = re.compile(r"""<!--.*?(?:-->|\Z)|<[!?][^>]*(?:>|\Z)|<(/?)([a-zA-Z][^\s/>]*)((?:[^>"']|"[^"]*"|'[^']*')*)>""", re.S)
_LOOSE = re.compile(r"<(/?)([a-zA-Z][^\s/>]*)([^>]*)(?:>|\Z)")
_ATTRIBUTE = re.compile(r"""\b(class|id|role|style|hidden|aria-hidden|lang)\b(?:\s*=\s*("[^"]*"|'[^']*'|[^\s>]+))?""", re.I)
_NAME = re.compile(r"[a-z]+")
_COMMA = re.compile("[,、，،]")
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title noscript template iframe xmp noembed noframes".split())
CUT = frozenset("head script style textarea title noscript template iframe svg math canvas object nav footer aside form button select dialog menu audio video figcaption".split())
BLOCK = frozenset(
    "address article aside blockquote body center dd details div dl dt fieldset figure figcaption footer form h1 h2 h3 h4 h5 h6 header hr "
    "html li main menu nav ol p pre section summary table tbody td tfoot th thead tr ul".split()
)
ENDS_P = BLOCK - {"body", "html", "td", "th", "tr", "tbody", "thead", "tfoot"}
CLOSES = {"li": ({"li"}, {"ul", "ol", "menu"}), "dt": ({"dt", "dd"}, {"dl"}), "dd": ({"dt", "dd"}, {"dl"}), "td": ({"td", "th"}, {"tr", "table"}), "th": ({"td", "th"}, {"tr", "table"}), "tr": ({"tr"}, {"table"}), "option": ({"option"}, {"select"})}
UNLIKELY = frozenset(
    "ad ads adv advert advertisement advertising adverts banner breadcrumb breadcrumbs captcha comment comments consent cookie cookies disclaimer disqus footer "
    "gdpr header masthead menu modal nav navbar navigation newsletter notice notices pager pagination popup promo promotion recommended related reply replies "
    "respond search share sharing sidebar signup social sponsor sponsored subscribe toolbar topbar widget".split()
)
LIKELY = frozenset("article body content entry main page post story text".split())
ROLES = frozenset("navigation banner contentinfo complementary search dialog alert menu menubar form".split())
PARAGRAPH = frozenset("p pre td blockquote li dd h1 h2 h3 h4 h5 h6 div section article main body".split())


class Node:
    """An element: its children are nodes and strings in order."""

    __slots__ = ("tag", "parent", "children", "names", "cut", "score", "length", "linked", "links", "commas")

    def __init__(self, tag: str, parent: Node | None, names: frozenset = frozenset(), cut: bool = False):
        self.tag, self.parent, self.names, self.cut = tag, parent, names, cut
        self.children: list = []
        self.score = 0.0
        self.length = self.linked = self.links = self.commas = 0


def _attributes(tag: str, raw: str, parent: Node) -> tuple[frozenset, bool]:
    """Names in class and id, and whether the element is cut."""
    names: set[str] = set()
    cut = tag in CUT or (tag == "header" and not _inside(parent, ("article", "main")))
    for key, value in _ATTRIBUTE.findall(raw) if raw.strip(" /") else ():
        key, value = key.lower(), value.strip("\"'").lower()
        if key in ("class", "id"):
            names.update(_NAME.findall(value))
        elif key == "role":
            cut |= value in ROLES
        elif key == "style":
            cut |= "display:none" in (flat := value.replace(" ", "")) or "visibility:hidden" in flat
        elif key == "hidden":
            cut |= value != "false"
        elif key == "aria-hidden":
            cut |= value == "true"
    if names & UNLIKELY and not names & LIKELY and tag not in ("html", "body", "article", "main"):
        cut = True
    return frozenset(names), cut


def _inside(node: Node | None, tags: tuple[str, ...]) -> bool:
    while node is not None:
        if node.tag in tags:
            return True
        node = node.parent
    return False


def parse(page: str) -> Node:
    """The tree of a page; children of cut elements are read but marked by the cut of their ancestor."""
    root = at = Node("#root", None)
    place, end, low = 0, len(page), None
    while place < end:
        i = page.find("<", place)
        if i < 0:
            at.children.append(page[place:])
            break
        if i > place:
            at.children.append(page[place:i])
        m = _MARK.match(page, i) or _LOOSE.match(page, i)
        if m is None:
            at.children.append("<")
            place = i + 1
            continue
        place = m.end()
        if m.lastindex is None:
            continue
        tag, closing = m[2].lower(), m[1] == "/"
        if closing:
            if tag == "br":
                at.children.append(Node("br", at))
                continue
            node = at
            while node is not None and node.tag != tag and not (tag not in BLOCK and node.tag in BLOCK):
                node = node.parent
            if node is not None and node.tag == tag and node.parent is not None:
                at = node.parent
            continue
        if tag in ENDS_P:
            node = at
            while node.parent is not None and (node.tag == "p" or node.tag not in BLOCK):
                if node.tag == "p":
                    at = node.parent
                    break
                node = node.parent
        if tag in CLOSES:
            same, scope = CLOSES[tag]
            node = at
            while node.parent is not None and node.tag not in scope:
                if node.tag in same:
                    at = node.parent
                    break
                node = node.parent
        names, cut = _attributes(tag, m[3], at)
        node = Node(tag, at, names, cut)
        at.children.append(node)
        if tag in RAW:
            if low is None:
                low = page.lower() if page.isascii() else re.sub("[A-Z]+", lambda x: x[0].lower(), page)
            close = low.find("</" + tag, place)
            if close < 0:
                break
            stop = page.find(">", close)
            place = end if stop < 0 else stop + 1
        elif tag not in VOID and not m[3].rstrip().endswith("/"):
            at = node
    return root


def _weigh(root: Node) -> list[Node]:
    """Fill in lengths and scores bottom up; the elements that are not cut, parents first."""
    order, stack = [], [root]
    while stack:
        node = stack.pop()
        order.append(node)
        stack += [c for c in node.children if isinstance(c, Node) and not c.cut]
    for node in reversed(order):
        own = commas = 0
        for c in node.children:
            if isinstance(c, str):
                own += len(c.strip())
                commas += len(_COMMA.findall(c))
        inline = [c for c in node.children if isinstance(c, Node) and not c.cut and c.tag not in BLOCK]
        said, pauses = own + sum(c.length for c in inline), commas + sum(c.commas for c in inline)
        inner = [c for c in node.children if isinstance(c, Node) and not c.cut]
        node.length = own + sum(c.length for c in inner)
        node.commas = commas + sum(c.commas for c in inner)
        node.linked = node.length if node.tag == "a" else sum(c.linked for c in inner)
        node.links = (node.tag == "a") + sum(c.links for c in inner)
        if node.tag in PARAGRAPH and said > 0:
            points = min(1.0, said / 25) + pauses + min(said / 100, 3)
            share = points * (1 - (sum(c.linked for c in inline) / said if said else 0))
            if node.tag in ("div", "section", "article", "main", "body"):
                node.score += share
            up, level = node.parent, 1
            while up is not None and level <= 4:
                up.score += share / level
                up, level = up.parent, level + 1
    return order


def _value(node: Node) -> float:
    """A container's discounted score, with something for what its name says."""
    named = {"article": 1.6, "main": 1.3}.get(node.tag, 1.0) * (1.2 if node.names & LIKELY and node.tag not in ("html", "body") else 1.0)
    return named * node.score * (1 - node.linked / node.length if node.length else 0)


def _text(nodes: list[Node]) -> str:
    parts: list[str] = []
    stack: list = nodes[::-1]
    while stack:
        x = stack.pop()
        if isinstance(x, str):
            parts.append(x)
        elif x.tag in BLOCK or x.tag == "br":
            if x.tag in ("ul", "ol", "dl", "table") and x.links >= 3 and x.linked > 0.8 * x.length:
                continue
            parts.append("\n")
            stack.append("\n")
            stack += [c for c in reversed(x.children) if isinstance(c, str) or not c.cut]
        else:
            stack += [c for c in reversed(x.children) if isinstance(c, str) or not c.cut]
    raw = "".join(parts)
    return " ".join((html.unescape(raw) if "&" in raw else raw).split())


def main_text(page: str | None) -> str:
    """The article's text of one page."""
    if not page:
        return ""
    root = parse(page)
    nodes = _weigh(root)
    best = max((n for n in nodes if n.tag in ("article", "main", "section", "div", "td", "blockquote", "body", "pre") and n.length), key=_value, default=None)
    if best is None or best.score <= 0 or best.parent is None:
        return _text([root])
    floor, chosen = 0.2 * _value(best), []
    for x in best.parent.children:
        if x is best:
            chosen.append(x)
        elif isinstance(x, Node) and not x.cut and x.length:
            density = x.linked / x.length
            if (x.tag in ("article", "section", "div") and best.tag == x.tag and _value(x) >= floor and density < 0.3) or (x.tag == "p" and best.tag != "body" and (x.length > 80 and density < 0.25)):
                chosen.append(x)
    return _text(chosen)


def extract(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """(page_id, url, text, n_chars) per input row."""
    kinds = {c: pages.schema[c].dataType.simpleString() for c in (id_col, url_col)}

    def run(batches):
        for batch in batches:
            texts = [main_text(x.as_py()) for x in batch.column(2)]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(texts, pa.string()), pa.array(list(map(len, texts)), pa.int64())], names=["page_id", "url", "text", "n_chars"])

    return pages.select(F.col(id_col).alias("page_id"), F.col(url_col).alias("url"), F.col(html_col).alias("html")).mapInArrow(
        run, f"page_id {kinds[id_col]}, url {kinds[url_col]}, text string, n_chars long"
    )


def query(spark, sf_dir: str) -> DataFrame:
    """op7: every page with its main text."""
    return extract(spark.read.parquet(f"{sf_dir}/pages.parquet"))
