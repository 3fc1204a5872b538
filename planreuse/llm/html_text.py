"""Main text of HTML pages by composite text density.

For every DOM node the characters per tag below it are weighed down by the share
of characters and tags that are links. A node's density sum adds up its
children's densities; the node with the largest sum is where the text is. The
least density on the path from the body to it is the threshold: each block
beside that path joins the text if it is at least as dense and not mostly links,
and so do the headings before such blocks and what stands between them.
Where the node lies in an article or main element, that element is the text, as
the page says so itself, and nothing in it is dropped for its density.
Elements whose kind, role or class says that they are menus, forms, adverts,
notices, sidebars or comments never take part. Headings are never judged by
their names, and an id that a section may have for links to it is no such word.
"""

from __future__ import annotations

import html
import math
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import LongType, StringType, StructField, StructType

_TOKEN = re.compile(r"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*(?:>|\Z)|<(/?)([a-zA-Z][^\s/>]*)((?:[^'\">]|\"[^\"]*\"|'[^']*')*)>", re.S)
_ATTRIBUTE = re.compile(r"""(class|id|role|hidden|style|itemprop|aria-hidden|aria-label)(?:\s*=\s*("[^"]*"|'[^']*'|[^\s"'>]+))?(?=[\s/]|\Z)""", re.I)

# fixed values: HTML element kinds
_VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
_RAW = frozenset("script style textarea title noscript iframe template xmp noembed noframes".split())
_BLOCK = frozenset("address article aside blockquote body center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr html legend li main menu nav ol option p pre search section select summary table tbody td tfoot th thead tr ul".split())
_DROPPED = frozenset("head nav footer aside form button select input option datalist dialog menu search svg math canvas object embed audio video map iframe noscript template script style title textarea".split())
_HEADING = frozenset("h1 h2 h3 h4 h5 h6 hgroup".split())
_CLOSES = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}, "thead": {"tr"}, "tbody": {"thead", "tr"}, "tfoot": {"tbody", "tr"}}
_SCOPE = {"li": {"ul", "ol", "menu"}, "dt": {"dl"}, "dd": {"dl"}, "tr": {"table"}, "td": {"table"}, "th": {"table"}, "option": {"select"}, "thead": {"table"}, "tbody": {"table"}, "tfoot": {"table"}}

_ASIDE_ROLES = frozenset("navigation banner contentinfo complementary search dialog alert alertdialog menu menubar toolbar form".split())
# fixed values: words of class and id names. A name says that a part is not text if it has one of the first
# kind and otherwise only such words, words of the second kind and numbers: "cookie-notice", "related-posts", not "related-work".
_ASIDE_WORDS = frozenset(
    "ad ads advert adverts advertisement advertising adsense sponsor sponsored promo promos promotion comment comments commentlist disqus respond reply replies discussion sidebar aside rail menu nav navbar navigation "
    "breadcrumb breadcrumbs pager pagination cookie cookies consent gdpr notice notices alert banner popup modal overlay newsletter subscribe subscription signup login share sharing social related recommended recirc "
    "trending widget footer masthead topbar toolbar skip search tag tags toc form".split()
)
_STRUCTURE_WORDS = frozenset(
    "area articles bar block body bottom box button buttons col column container content desktop fixed float group holder icons inline inner item items label left link links list main mobile module outer page panel post posts "
    "row section site slot space sticky stories text thread title top right unit user users wide wrap wrapper header primary secondary js".split()
)
# of these, an id alone is also what a heading or a section of an article is called for links to it
_ANCHOR_WORDS = frozenset("alert discussion form menu notice notices related recommended reply replies respond search share sharing social sponsor tag tags toc trending subscription login signup skip".split())
_NEVER = frozenset("html body article main h1 h2 h3 h4 h5 h6 hgroup b i em strong a code mark sub sup br".split())


def _says_aside(value: str, words: frozenset[str] = _ASIDE_WORDS) -> bool:
    for name in re.sub(r"([a-z])([A-Z])", r"\1-\2", value).lower().split():
        parts = [x for x in re.split(r"[_\W\d]+", name) if x]
        if any(x in words for x in parts) and all(x in _ASIDE_WORDS or x in _STRUCTURE_WORDS for x in parts):
            return True
    return False


class Node:
    __slots__ = ("chars", "children", "density", "inline", "link_chars", "link_tags", "parent", "tag", "tags")

    def __init__(self, tag: str, parent: Node | None):
        self.tag, self.parent = tag, parent
        self.children: list[Node | str] = []


def _is_aside(tag: str, attributes: str, inside_text: bool) -> bool:
    if tag in _DROPPED or (tag == "header" and not inside_text):
        return True
    if not attributes.strip():
        return False
    found = {m[1].lower(): (m[2] or "").strip("\"'") for m in _ATTRIBUTE.finditer(attributes)}
    if "hidden" in found or found.get("aria-hidden", "").lower() == "true" or re.search(r"display\s*:\s*none|visibility\s*:\s*hidden", found.get("style", ""), re.I):
        return True
    if found.get("role", "").lower() in _ASIDE_ROLES:
        return True
    if tag in _NEVER:
        return False
    ids = _ASIDE_WORDS - _ANCHOR_WORDS if inside_text or tag in ("section", "p", "li", "span") else _ASIDE_WORDS
    return _says_aside(found.get("class", "")) or _says_aside(found.get("id", ""), ids)


def parse(page: str) -> Node:
    """DOM without the elements that are never text. Unclosed and misnested tags are closed where HTML implies it."""
    root = at = Node("#root", None)
    pos, dropped = 0, 0  # dropped: open elements of a part that is left out
    gone: list[str] = []
    while True:
        m = _TOKEN.search(page, pos)
        if m is None:
            if not dropped and pos < len(page):
                at.children.append(html.unescape(page[pos:]))
            return root
        if m.start() > pos and not dropped:
            at.children.append(html.unescape(page[pos : m.start()]))
        pos = m.end()
        if m[2] is None:
            if m[0].startswith("<![CDATA[") and not dropped:
                at.children.append(m[0][9:-3])
            continue
        tag, closing = m[2].lower(), bool(m[1])
        if not closing and tag in _RAW:
            end = re.compile(rf"</{re.escape(tag)}(?=[\s/>])[^>]*>", re.I).search(page, pos)
            pos = end.end() if end else len(page)
            continue
        if dropped:
            if closing:
                if tag in gone:
                    while gone.pop() != tag:
                        pass
                    dropped = len(gone)
                elif tag in ("body", "html") or _open(at, tag):  # the part was never closed
                    gone.clear()
                    dropped = 0
                    at = _close(at, tag)
            elif gone[0] == "head" and tag == "body":
                gone.clear()
                dropped = 0
                child = Node(tag, at)
                at.children.append(child)
                at = child
            elif tag not in _VOID and not m[3].rstrip().endswith("/"):
                gone.append(tag)
                dropped = len(gone)
            continue
        if closing:
            at = _close(at, tag)
            continue
        if tag in _BLOCK:
            at = _close_paragraph(at)
        if tag in _CLOSES:
            at = _close_like(at, _CLOSES[tag], _SCOPE[tag])
        if _is_aside(tag, m[3], _open(at, "article") or _open(at, "main")):
            if tag not in _VOID and not m[3].rstrip().endswith("/"):
                gone.append(tag)
                dropped = 1
            elif tag in _BLOCK:
                at.children.append(Node(tag, at))
            continue
        child = Node(tag, at)
        at.children.append(child)
        if tag not in _VOID:
            at = child


def _open(at: Node | None, tag: str) -> bool:
    while at is not None:
        if at.tag == tag:
            return True
        at = at.parent
    return False


def _close(at: Node, tag: str) -> Node:
    return _up_to(at, tag).parent or at if _open(at, tag) else at


def _up_to(at: Node, tag: str) -> Node:
    while at.tag != tag:
        at = at.parent
    return at


def _close_paragraph(at: Node) -> Node:
    """A block's start ends an open paragraph, with the inline elements in it."""
    x = at
    while x is not None and (x.tag == "p" or x.tag not in _BLOCK):
        if x.tag == "p":
            return x.parent
        x = x.parent
    return at


def _close_like(at: Node, kinds: set[str], scope: set[str]) -> Node:
    x, found = at, None
    while x is not None and x.tag not in scope:
        if x.tag in kinds:
            found = x
        x = x.parent
    return found.parent if found else at


def _measure(root: Node) -> list[Node]:
    """Counts of every node, children before parents."""
    order, stack = [], [root]
    while stack:
        n = stack.pop()
        order.append(n)
        stack.extend(c for c in n.children if isinstance(c, Node))
    order.reverse()
    for n in order:
        n.chars = n.tags = n.link_chars = n.link_tags = 0
        n.inline = n.tag not in _BLOCK and all(isinstance(c, str) or c.inline for c in n.children)
        for c in n.children:
            if isinstance(c, str):
                n.chars += len(" ".join(c.split()))
            else:
                n.chars += c.chars
                n.tags += c.tags + 1
                n.link_chars += c.link_chars
                n.link_tags += c.link_tags + (c.tag == "a")
        if n.tag == "a":
            n.link_chars, n.link_tags = n.chars, max(1, n.link_tags)
    return order


def _density(c: int, tags: int, link_chars: int, link_tags: int, share: float) -> float:
    """share: of link characters in the body."""
    t, lc, lt = max(1, tags), max(1, link_chars), max(1, link_tags)
    plain = c / t
    base = math.log(c / max(1, c - link_chars) * link_chars + share * c + math.e)
    ratio = max(1.0, (c / lc) * (t / lt))
    return plain * math.log(ratio) / math.log(base) if base > 1 and link_chars else plain * math.log(max(math.e, ratio))


def _densities(order: list[Node], body: Node) -> None:
    share = body.link_chars / max(1, body.chars)
    for n in order:
        n.density = _density(n.chars, n.tags, n.link_chars, n.link_tags, share)


def _sum_of_children(n: Node) -> float:
    return sum(c.density for c in n.children if isinstance(c, Node))


def _is_heading(unit: list[Node | str]) -> bool:
    """A heading, or wrappers around nothing else."""
    while len(held := [c for c in unit if (c.chars if isinstance(c, Node) else c.strip())]) == 1 and isinstance(held[0], Node):
        if held[0].tag in _HEADING:
            return True
        unit = held[0].children
    return bool(held) and all(isinstance(c, Node) and c.tag in _HEADING for c in held)


def _units(n: Node, at: Node) -> list[list[Node | str]]:
    """The children of a node as blocks and runs of inline children. The child on the path is alone, unless it is part of a line of text."""
    units: list[list[Node | str]] = []
    running = False
    for c in n.children:
        inline = isinstance(c, str) or (c.inline and (c is not at or n.tag not in ("body", "html", "#root")))
        if inline and running:
            units[-1].append(c)
        else:
            units.append([c])
        running = inline
    return units


def _beside(n: Node, at: Node, threshold: float, share: float) -> list[Node | str]:
    """Those children of a node on the path that belong to the text, with `at`, the child on the path."""
    units = _units(n, at)
    kept, linked = [], []
    for unit in units:
        chars = tags = link_chars = link_tags = 0
        for c in unit:
            if isinstance(c, str):
                chars += len(" ".join(c.split()))
            else:
                chars, tags, link_chars, link_tags = chars + c.chars, tags + c.tags + 1, link_chars + c.link_chars, link_tags + c.link_tags + (c.tag == "a")
        density = unit[0].density if len(unit) == 1 and isinstance(unit[0], Node) else _density(chars, tags, link_chars, link_tags, share)
        linked.append(chars > 0 and 2 * link_chars >= chars)
        kept.append(any(c is at for c in unit) or (chars > 0 and density >= threshold and not linked[-1]))
    found = [i for i, k in enumerate(kept) if k]
    first, last = found[0], found[-1]
    for i in range(first - 1, -1, -1):  # a title, with what lies between it and the text
        if linked[i]:
            break
        if _is_heading(units[i]):
            first = i
    return [c for i, unit in enumerate(units) if kept[i] or (first <= i <= last and not linked[i]) for c in unit]


def main_node(root: Node) -> tuple[Node, float]:
    """The node to read, and the density threshold of the path to it. What does not belong to the text is taken out of the node."""
    order = _measure(root)
    body = next((n for n in reversed(order) if n.tag == "body"), root)
    if body.chars < root.chars - 0:
        body = root
    _densities(order, body)
    best = max(reversed(order), key=_sum_of_children)
    path = [best]
    while path[-1].parent is not None and path[-1] is not body:
        path.append(path[-1].parent)
    threshold = min(n.density for n in path)
    top = best
    for n in path[1:]:
        if n.tag in ("article", "main"):
            top = n
    if top is best and best.tag not in ("article", "main", "body", "#root"):
        share = body.link_chars / max(1, body.chars)
        for at, n in zip(path, path[1:], strict=False):
            n.children = _beside(n, at, threshold, share)
        top = path[-1]
    return top, threshold


def blocks(top: Node) -> list[str]:
    """Texts of the blocks below a node in page order, white space made single spaces. Where no article or main element bounds the text, lists of links are menus and left out."""
    out: list[str] = []
    menus = top.tag not in ("article", "main")
    words: list[str] = []

    def end() -> None:
        text = " ".join("".join(words).split())
        words.clear()
        if text:
            out.append(text)

    stack: list[tuple[Node | str, bool]] = [(top, False)]
    while stack:
        n, done = stack.pop()
        if isinstance(n, str):
            words.append(n)
        elif done:
            end()
        elif menus and n is not top and n.tag in ("ul", "ol", "dl", "table", "div", "section") and n.link_tags > 2 and 10 * n.link_chars >= 9 * n.chars:
            end()
        else:
            if n.tag == "br":
                words.append(" ")
            if n.tag in _BLOCK:
                end()
                stack.append((n, True))
            stack.extend((c, False) for c in reversed(n.children))
    end()
    return out


def extract(page: str | None) -> str:
    if not page:
        return ""
    return "\n".join(blocks(main_node(parse(page))[0]))


def extract_pages(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """Per row: (id, url, text, n_chars). Null or empty pages, and pages without text, give an empty text; rows pass one by one, so repeats, null ids and other columns do not matter. No shuffle."""
    base = pages.select(F.col(id_col), F.col(url_col), F.col(html_col).cast("string").alias("html"))
    schema = StructType([*base.schema[:2], StructField("text", StringType()), StructField("n_chars", LongType())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for at in range(0, whole.num_rows, 500):
                b = whole.slice(at, 500)
                texts = [extract(x) for x in b.column(2).to_pylist()]
                yield pa.record_batch([b.column(0), b.column(1), pa.array(texts, pa.string()), pa.array([len(x) for x in texts], pa.int64())], names=schema.names)

    return base.mapInArrow(run, schema)
