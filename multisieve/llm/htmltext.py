"""Main text of web pages by composite text density.

A page is read into a light tree, in time linear in its length. Parts that by tag or role
are no article (navigation, page headers, footers, asides, forms, scripts, styles) are
left out; every other DOM node, text included, gets its link-adjusted density of characters
per tag, and a node's sum adds the densities of its children. Names of class and id never
remove anything by themselves: an element named like an advert, notice or comment list has
its density lowered, unless it holds an article or most of the page's text.

The node of the largest sum is the core. The smallest density on the way from it up to the
body is the threshold. Other subtrees whose density reaches it contribute their own node of
the largest sum; inside what is chosen, lowered elements below the threshold are dropped.
A core inside an article or main element stands for that whole element, and a core whose
parents hold nothing left out or lowered stands for them.
"""

from __future__ import annotations

import html
import math
import re

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

# Fixed tag sets of HTML.
VOID = set("area base br col embed hr img input link meta param source track wbr".split())
RAW = {"script", "style", "textarea", "title", "noscript", "iframe", "xmp", "noembed", "noframes"}
BLOCK = set(
    "address article aside blockquote body caption center dd details dialog dir div dl dt fieldset figcaption figure"
    " footer form h1 h2 h3 h4 h5 h6 header hgroup hr html legend li main menu nav ol p pre search section summary"
    " table tbody td tfoot th thead tr ul".split()
)
CUT_TAGS = set(
    "nav footer aside form script style head title noscript iframe template svg math object embed applet button select"
    " option textarea input dialog canvas audio video map menu search".split()
)
CUT_ROLES = {"navigation", "banner", "contentinfo", "complementary", "search", "form", "menu", "menubar", "dialog", "alert", "alertdialog"}
CUT_WORDS = set(
    "ad ads adv advert adverts advertisement advertising adsense banner banners sponsor sponsored sponsors promo promotion"
    " nav navbar navigation menu menus breadcrumb breadcrumbs sidebar sidebars aside footer footers masthead topbar toolbar"
    " comment comments commentlist disqus respond reply replies cookie cookies consent gdpr notice notices alert popup modal"
    " newsletter subscribe subscription signup login share sharing social related recommended recommendations widget widgets"
    " pagination pager skip".split()
)
# Words beside cut words that leave a class name what it is.
PLAIN_WORDS = set("area body box block container content inner item items list section slot wrap wrapper".split())
LOWERING = 0.1  # factor of the density of elements named like boilerplate
CONTAINERS = BLOCK - {"p", "li", "dt", "dd", "tr", "td", "th", "tbody", "thead", "tfoot", "blockquote", "pre", "figcaption", "caption"}
HEADINGS = {"h1", "h2", "h3", "h4", "h5", "h6", "hgroup"}
# A start tag on the left closes open tags on the right, up to the boundary tags.
CLOSES = {
    "li": ({"li"}, {"ul", "ol", "menu", "dir"}),
    "dt": ({"dt", "dd"}, {"dl"}),
    "dd": ({"dt", "dd"}, {"dl"}),
    "tr": ({"tr", "td", "th"}, {"table"}),
    "td": ({"td", "th"}, {"tr", "table"}),
    "th": ({"td", "th"}, {"tr", "table"}),
    "option": ({"option"}, {"select", "datalist"}),
}
P_CLOSERS = BLOCK - {"body", "html", "caption", "td", "th", "tr", "tbody", "thead", "tfoot", "legend"}
P_BOUNDARY = {"td", "th", "table", "button", "object", "caption", "html", "body"}

_TOKEN = re.compile(
    r"<!--.*?(?:-->|\Z)|<![^>]*>|<\?[^>]*>"
    r"|<(/?)([a-zA-Z][^\s/>]*+)((?:[^>=]++|=\s*+(?:\"[^\"]*+\"|'[^']*+'|[^\s>\"'][^\s>]*+)?+)*+)>",
    re.S,
)
_PLAIN_TOKEN = re.compile(r"<!--.*?(?:-->|\Z)|<(/?)([a-zA-Z!?][^\s/>]*+)([^>]*+)>", re.S)
_MARKUP = re.compile(r"<[a-zA-Z/!?]")
_ATTRIBUTE = re.compile(r"""([^\s=/>"']+)\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+))""")
_SPLIT = re.compile(r"[^A-Za-z]+|(?<=[a-z])(?=[A-Z])")


class Node:
    __slots__ = ("tag", "parent", "parts", "cut", "chars", "tags", "link_chars", "link_tags", "density", "total", "marked", "lowered")

    def __init__(self, tag: str, parent: Node | None, cut: bool, marked: int = 0):
        self.tag, self.parent, self.cut, self.marked = tag, parent, cut, marked
        self.parts: list[Node | str] = []
        self.chars = self.tags = self.link_chars = self.link_tags = 0
        self.density = self.total = 0.0
        self.lowered = False

    def kids(self) -> list[Node]:
        return [x for x in self.parts if isinstance(x, Node) and not x.cut]


def _judge(tag: str, attributes: str, inside_article: bool) -> tuple[bool, int]:
    """Whether tag or role cut the element, and how its class words mark it: 0 not, 1 in part, 2 by a whole name."""
    if tag in CUT_TAGS or (tag == "header" and not inside_article):
        return True, 0
    if not attributes or tag in ("html", "body", "main"):
        return False, 0
    marked = 0
    for m in _ATTRIBUTE.finditer(attributes):
        name, value = m[1].lower(), html.unescape(m[2] or m[3] or m[4] or "")
        if name == "role" and value.strip().lower() in CUT_ROLES:
            return True, 0
        if name in ("class", "id") and tag not in HEADINGS:
            for token in value.split():
                words = {w.lower() for w in _SPLIT.split(token)} - {""}
                hit = words & CUT_WORDS or (words & {"header"} if tag != "article" and not inside_article else set())
                if hit:
                    whole = not words - CUT_WORDS - PLAIN_WORDS - {"header"}
                    marked = max(marked, 2 if whole else int(tag in CONTAINERS))
    return False, marked


class _Open:
    """Open elements, with the places of each tag, so that looking one up takes no walk."""

    def __init__(self, root: Node):
        self.stack = [root]
        self.places: dict[str, list[int]] = {}

    def push(self, node: Node) -> None:
        self.places.setdefault(node.tag, []).append(len(self.stack))
        self.stack.append(node)

    def close(self, place: int) -> None:
        while len(self.stack) > place:
            self.places[self.stack.pop().tag].pop()

    def innermost(self, tags: set[str]) -> int:
        return max((self.places[t][-1] for t in tags if self.places.get(t)), default=0)

    def find(self, tags: set[str], boundary: set[str]) -> int:
        """Place of the innermost open element of ``tags`` inside all of ``boundary``, else 0."""
        place = self.innermost(tags)
        return place if place and place > self.innermost(boundary) else 0


def parse(page: str) -> Node:
    """The page's tree; unclosed and stray tags are mended as browsers do for common cases.

    Quotes count only around a whole attribute value. From a tag that never ends on, a tag
    ends at the next angle bracket.
    """
    root = Node("#root", None, False)
    opened = _Open(root)
    pos, n, last, token = 0, len(page), page.rfind(">"), _TOKEN
    while pos < n:
        at = opened.stack[-1]
        start = _MARKUP.search(page, pos)
        m = start and token.match(page, start.start())
        if start and not m and token is _TOKEN and page[start.start() : start.start() + 4] != "<!--":
            bare = _PLAIN_TOKEN.match(page, start.start()) if start.start() < last else None
            if bare:
                token, m = _PLAIN_TOKEN, bare
        if not m:
            stop = start.end() if start and start.start() < last else n
            at.parts.append(page[pos:stop])
            pos = stop
            continue
        if m.start() > pos:
            at.parts.append(page[pos : m.start()])
        pos = m.end()
        tag = m[2]
        if tag is None or tag[0] in "!?":
            continue
        tag = tag.lower()
        if m[1]:
            if tag == "p" and not opened.find({"p"}, P_BOUNDARY):
                at.parts.append(Node("p", at, False))
            elif place := opened.find({tag}, set() if tag in ("body", "html", "table") else {"td", "th"} - {tag}):
                opened.close(place)
            continue
        if tag in P_CLOSERS and (place := opened.find({"p"}, P_BOUNDARY)):
            opened.close(place)
        if tag in CLOSES:
            names, boundary = CLOSES[tag]
            while place := opened.find(names, boundary):
                opened.close(place)
        at = opened.stack[-1]
        node = Node(tag, at, *_judge(tag, m[3], opened.innermost({"article", "main"}) > 0))
        at.parts.append(node)
        if tag in VOID or (m[3].endswith("/") and tag in ("svg", "path")):
            continue
        if tag in RAW:
            end = re.compile(rf"</{re.escape(tag)}[\s/>]", re.I).search(page, pos)
            stop = end.start() if end else n
            node.cut = True
            close = page.find(">", stop)
            pos = n if not end or close < 0 else close + 1
            continue
        opened.push(node)
    return root


def _walk(root: Node):
    """Kept nodes, children before parents."""
    stack, order = [root], []
    while stack:
        node = stack.pop()
        order.append(node)
        stack.extend(node.kids())
    return reversed(order)


def lower(root: Node) -> None:
    """Mark for lowering the elements that are named like boilerplate and do not hold the content.

    Content is an unmarked article or main element, a marked article that stands in no
    other marked element or article, or more than half of the page's text outside links
    where no such element is elsewhere. In an article a section with a heading counts too
    where only a part of its name is boilerplate and less than half of it is links. Where
    no text would be left, nothing is lowered.
    """
    order = list(_walk(root))
    if not any(x.marked for x in order):
        return
    sheltered: dict[int, tuple[bool, bool]] = {id(root): (False, False)}  # in a marked element, in an article
    for node in reversed(order):
        up_marked, up_article = sheltered[id(node)]
        if node.tag == "article" and node.marked and not up_marked and not up_article:
            node.marked = 0
        state = (up_marked or node.marked > 0, up_article or node.tag in ("article", "main"))
        for x in node.kids():
            sheltered[id(x)] = state
    holds: dict[int, int] = {}
    for node in order:
        holds[id(node)] = (node.tag in ("article", "main") and not node.marked) + sum(holds[id(x)] for x in node.kids())
    for node in order:
        if node.marked:
            plain = node.chars - node.link_chars
            most = 2 * plain > root.chars - root.link_chars and holds[id(root)] == holds[id(node)]
            headed = node.tag == "section" and node.marked == 1 and any(x.tag in HEADINGS for x in node.kids())
            node.lowered = not (holds[id(node)] or most or (headed and sheltered[id(node)][1] and plain > node.link_chars))
    left, stack = 0, [root]
    while stack and not left:
        node = stack.pop()
        left = sum(letters(x) for x in node.parts if isinstance(x, str))
        stack.extend(x for x in node.kids() if not x.lowered)
    if not left:
        for node in order:
            node.lowered = False


def count(root: Node) -> None:
    """Characters, tags, link characters and link tags of every subtree."""
    for node in _walk(root):
        for x in node.parts:
            if isinstance(x, str):
                node.chars += letters(x)
            elif not x.cut:
                node.chars += x.chars
                node.tags += 1 + x.tags
                node.link_chars += x.link_chars
                node.link_tags += x.link_tags + (x.tag == "a")
        if node.tag == "a":
            node.link_chars, node.link_tags = node.chars, node.tags


def measure(root: Node) -> None:
    """Density of every node, and its sum: the densities of its children, texts among them."""
    order = list(_walk(root))
    body = next((x for x in reversed(order) if x.tag == "body"), root)
    page_links = body.link_chars / max(1, body.chars)
    for node in order:
        node.density = density(node.chars, node.tags, node.link_chars, node.link_tags, page_links) * (LOWERING if node.lowered else 1.0)
        linked = node.tag == "a"
        node.total = sum(
            density(letters(x), 1, letters(x) * linked, linked, page_links) if isinstance(x, str) else 0.0 if x.cut else x.density for x in node.parts
        )


def letters(text: str) -> int:
    return len("".join(text.split()))


def density(chars: int, tags: int, link_chars: int, link_tags: int, page_links: float) -> float:
    """Characters per tag, scaled down the more of them are link text and link tags."""
    if not chars:
        return 0.0
    c, t, lc, lt = float(chars), float(max(1, tags)), float(max(1, link_chars)), float(max(1, link_tags))
    plain = max(1.0, c - link_chars)
    base = math.log(c / plain * link_chars + page_links * c + math.e)
    return c / t * math.log((c / lc) * (t / lt) + 1.0) / math.log(base + math.e - 1.0)


def best_sums(root: Node) -> dict[int, Node]:
    """The node of the largest sum within every subtree, by the id of its top; ties go to the larger node."""
    best: dict[int, Node] = {}
    for node in _walk(root):
        top = node
        for x in node.kids():
            y = best[id(x)]
            if not x.lowered and (y.total, y.chars) > (top.total, top.chars):
                top = y
        best[id(node)] = top
    return best


def raised(node: Node) -> Node:
    """The outermost article or main element around a node, else the node."""
    top, up = node, node
    while up is not None:
        if up.tag in ("article", "main"):
            top = up
        up = up.parent
    return top


def widened(node: Node) -> Node:
    """The outermost parent below which nothing is left out, lowered or linked beside ``node``."""
    while node.parent is not None and node.parent.tag not in ("html", "#root"):
        beside = [x for x in node.parent.parts if isinstance(x, Node) and x is not node]
        if any(x.cut or x.lowered or x.marked or x.link_tags or x.tag == "a" for x in beside):
            break
        node = node.parent
    return node


def select(root: Node) -> tuple[list[Node], float]:
    """Top nodes of the main content, in page order, and the density threshold."""
    if not root.chars:
        return [], 0.0
    best = best_sums(root)
    core = best[id(root)]
    threshold, node = core.density, core
    while node.parent is not None and node.tag != "body":
        node = node.parent
        if node.tag not in ("#root", "html"):
            threshold = min(threshold, node.density)
    core = widened(raised(core))
    above, up = set(), core.parent
    while up is not None:
        above.add(id(up))
        up = up.parent
    chosen, stack = [], [root]
    while stack:
        node = stack.pop()
        if node is core:
            chosen.append(node)
        elif id(node) not in above and node.density >= threshold and node.chars:
            chosen.append(best[id(node)])
        elif id(node) in above or not node.lowered:
            stack.extend(reversed(node.kids()))
    return chosen, threshold


def blocks(nodes: list[Node], threshold: float = 0.0) -> list[str]:
    """Text of each block in page order, white space turned to single spaces."""
    out: list[str] = []
    run: list[str] = []

    def flush() -> None:
        if line := " ".join(html.unescape("".join(run)).split()):
            out.append(line)
        run.clear()

    for top in nodes:
        flush()
        stack: list[Node | str | None] = [top]
        while stack:
            x = stack.pop()
            if x is None:
                flush()
            elif isinstance(x, str):
                run.append(x)
            elif x.tag == "br":
                run.append(" ")
            elif not x.cut and not (x.lowered and x.density < threshold and x is not top):
                if x.tag in BLOCK:
                    flush()
                    stack.append(None)
                stack.extend(reversed(x.parts))
        flush()
    return out


def main_text(page: str | None) -> str:
    """The article's text, one line a block; empty for null, empty or text-free pages."""
    if not page:
        return ""
    root = parse(page)
    count(root)
    lower(root)
    measure(root)
    return "\n".join(blocks(*select(root)))


def extract_text(pages: DataFrame) -> DataFrame:
    """page_id, url, text and n_chars (code points) of every row of ``pages``.

    Null and empty html give an empty text. Repeated rows are extracted alike; other
    columns are not read; an empty table gives an empty result.
    """

    def run(batches):
        for batch in batches:
            texts = [main_text(x) for x in batch.column(2).to_pylist()]
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), batch.column(1), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())],
                ["page_id", "url", "text", "n_chars"],
            )

    return pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), F.col("html").cast("string").alias("html")).mapInArrow(
        run, "page_id long, url string, text string, n_chars long"
    )
