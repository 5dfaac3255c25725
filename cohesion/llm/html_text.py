"""Main text of web pages by a minimum cut between content and boilerplate.

A page is cut into text blocks with their element paths.  A small classifier gives each
block a cost of being called boilerplate (the capacity from the source) and a cost of
being called content (the capacity to the sink), from its elements, their class and id
words, link density, length and punctuation.  Evidence of an element is weighed against
the page: what wraps the article itself does not count against it.  Neighbours in page order and blocks that
share a parent are tied by smoothness edges, stronger the closer they are in the tree.
The minimum cut labels all blocks of the page at once.
"""

from __future__ import annotations

import html
import re
from collections import Counter, deque
from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from cohesion.llm.columns import add_columns

# Element and class vocabularies of HTML.
_SKIPPED = {"script", "style", "noscript", "template", "svg", "annotation", "annotation-xml", "iframe", "object", "canvas", "head", "select", "textarea", "button", "audio", "video"}
#: Their text is not markup, so without an end tag they take the rest of the page.
_RAW = {"script", "style", "textarea", "iframe"}
_NOT_NESTED = {"button", "select"}
_VOID = {"area", "base", "br", "col", "embed", "hr", "img", "input", "link", "meta", "param", "source", "track", "wbr"}
_INLINE = {
    "a", "abbr", "b", "bdi", "bdo", "big", "cite", "code", "data", "del", "dfn", "em", "font", "i", "ins", "kbd", "label", "mark", "q", "s", "samp", "small", "span", "strike", "strong", "sub", "sup", "time", "tt", "u", "var", "wbr",
    "math", "mi", "mn", "mo", "ms", "mtext", "mrow", "mfrac", "msqrt", "mroot", "msub", "msup", "msubsup", "munder", "mover", "munderover", "mstyle", "semantics",
}
_BOILER_TAGS = {"nav", "footer", "aside", "form", "header", "menu", "dialog", "fieldset"}
_CONTENT_TAGS = {"article", "main"}
_BOILER_WORDS = {
    "ad", "ads", "adv", "advert", "adverts", "advertisement", "banner", "breadcrumb", "breadcrumbs", "comment", "comments", "consent", "cookie", "cookies", "disqus", "footer", "form", "gdpr", "header", "legal", "login", "masthead", "menu",
    "modal", "nav", "navbar", "navigation", "newsletter", "notice", "notices", "pagination", "popup", "promo", "promotion", "recommended", "related", "replies", "respond", "search", "share", "sharing", "sidebar", "signup", "social", "sponsor", "sponsored", "subscribe", "toolbar", "topbar", "widget",
}
_CONTENT_WORDS = {"article", "articlebody", "body", "content", "entry", "main", "post", "story", "text"}
#: A class name with one of these words tells what the page has or lacks elsewhere.
_ABOUT_OTHERS = {"has", "no", "with", "without", "enabled", "disabled", "ok", "js"}
_BOILER_ROLES = {"banner", "navigation", "complementary", "contentinfo", "search", "dialog", "alert", "form"}
_CLOSES_P = {"address", "article", "aside", "blockquote", "div", "dl", "fieldset", "footer", "form", "h1", "h2", "h3", "h4", "h5", "h6", "header", "hr", "main", "menu", "nav", "ol", "p", "pre", "section", "table", "ul"}

#: Where a skipped element whose end tag is missing ends at the latest.
_BLOCK_TAG = re.compile(rf"</?(?:{'|'.join(sorted(_CLOSES_P | {'body', 'html', 'li', 'td', 'th', 'tr', 'dt', 'dd'}))})\b", re.I)
_MATH_END = re.compile(r"</math\s*>", re.I)
_TOKEN = re.compile(r"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*(?:>|\Z)|<(/?)([a-zA-Z][^\s/>]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*)(?:>|\Z)", re.S)
_ATTRIBUTE = re.compile(r"\b(class|id|role|hidden|style)\b(?:\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+)))?", re.I)
_NAME_WORD = re.compile(r"[A-Z]?[a-z]+|[A-Z]+|\d+")


@dataclass(eq=False)
class Element:
    """An element with its own evidence; ``holder`` is the nearest element around it that is not inline."""

    tag: str
    parent: "Element | None"
    depth: int
    boiler: float = 0.0
    content: float = 0.0
    hidden: float = 0.0
    holder: "Element | None" = None
    plain: int = 0


@dataclass
class Block:
    element: Element
    parts: list[str] = field(default_factory=list)
    linked: int = 0

    @property
    def text(self) -> str:
        return " ".join(html.unescape("".join(self.parts)).split())

    @property
    def link_density(self) -> float:
        return min(1.0, self.linked / max(1, sum(map(len, self.parts))))


def _element(tag: str, parent: Element, attributes: str) -> Element:
    """A new element with the evidence of its tag, roles and the words of its class and id.

    html and body carry none, as their classes describe the whole page; a class name that
    says what the page has or lacks ("has-sidebar") describes its surroundings as well.
    """
    inside = parent.tag in _CONTENT_TAGS or parent.tag == "header" and parent.boiler == 0
    boiler, content, hidden = (6.0 if tag in _BOILER_TAGS and not (tag == "header" and inside) else 0.0), (3.0 if tag in _CONTENT_TAGS else 0.0), 0.0
    if attributes and attributes.strip(" /"):
        for match in _ATTRIBUTE.finditer(attributes):
            name, value = match[1].lower(), match[2] or match[3] or match[4] or ""
            if name == "hidden" or name == "style" and re.search(r"display\s*:\s*none|visibility\s*:\s*hidden", value):
                hidden = 8.0
            elif tag in ("html", "body"):
                continue
            elif name == "role":
                boiler += 6.0 * (value.lower() in _BOILER_ROLES)
                content += 3.0 * (value.lower() in ("main", "article"))
            elif name in ("class", "id"):
                names = [{w.lower() for w in _NAME_WORD.findall(one)} for one in value.split()]
                words = set().union(*[n for n in names if not n & _ABOUT_OTHERS])
                boiler += 6.0 * bool(words & (_BOILER_WORDS - {"header"} if inside else _BOILER_WORDS))
                content += 1.5 * bool(words & _CONTENT_WORDS)
    out = Element(tag, parent, parent.depth + 1, boiler, content, hidden)
    out.holder = parent.holder if tag in _INLINE else out
    return out


def parse(page: str) -> tuple[list[Block], list[Element]]:
    """Text blocks in page order, and all elements, parents first.

    Unclosed elements end with their parent; a start tag of a block ends an open p.
    """
    root = Element("#root", None, 0)
    root.holder = root
    elements = [root]
    opened: Counter[str] = Counter()
    node, out, current, link = root, [], None, 0
    at, size = 0, len(page)

    def text(raw: str) -> None:
        nonlocal current
        if not raw:
            return
        if current is None or current.element is not node.holder:
            if raw.isspace():
                return
            current = Block(node.holder)
            out.append(current)
        current.parts.append(raw)
        if link:
            current.linked += len(raw)

    def enter(tag: str, attributes: str) -> None:
        nonlocal node
        node = _element(tag, node, attributes)
        elements.append(node)
        opened[tag] += 1

    def leave(upto: Element) -> None:
        """Close the open elements up to and with this one."""
        nonlocal node
        while True:
            done, node = node, node.parent
            opened[done.tag] -= 1
            if done is upto:
                return

    while at < size:
        match = _TOKEN.search(page, at)
        if match is None:
            text(page[at:])
            break
        text(page[at : match.start()])
        at = match.end()
        tag = (match[2] or "").lower()
        if not tag:
            if match[0].startswith("<![CDATA["):
                text(html.escape(match[0][9:].removesuffix("]]>")))
            continue
        if match[1]:
            if tag not in _INLINE:
                current = None
            if opened[tag]:
                up = node
                while up.tag != tag and not (tag in _INLINE and up.tag not in _INLINE):
                    up = up.parent
                if up.tag == tag:
                    leave(up)
            if tag == "a":
                link = max(0, link - 1)
            elif tag not in _INLINE:
                link = 0
            continue
        if tag in _SKIPPED:
            if tag == "head":  # holds no text of the page; its end may be missing
                end = re.compile(r"</head\s*>|<body\b", re.I).search(page, at)
                at = end.start() if end else at
            elif not match[3].rstrip().endswith("/"):
                end = re.compile(rf"</{re.escape(tag)}\s*>", re.I).search(page, at)
                again = re.compile(rf"<{tag}\b", re.I).search(page, at) if tag in _NOT_NESTED else None
                if tag not in _RAW and (end is None or again and again.start() < end.start()):  # its end is missing
                    end = _BLOCK_TAG.search(page, at, again.start() if again else size) or again
                    at = end.start() if end else size
                else:
                    at = end.end() if end else size
            continue
        if tag == "br" or tag == "hr":
            if current is not None:
                current.parts.append(" ")
            continue
        if tag in _VOID:
            continue
        if tag == "math":  # a formula is text of its sentence; without its end tag it stops at the next block
            end, block = _MATH_END.search(page, at), _BLOCK_TAG.search(page, at)
            if end is None or block is not None and block.start() < end.start():
                at = block.start() if block else size
                continue
        if tag in _INLINE:
            enter(tag, match[3])
            link += tag == "a"
            continue
        current = None
        if tag in _CLOSES_P or tag in ("li", "td", "th", "tr", "dt", "dd", "option"):
            ends = {"p"} if tag in _CLOSES_P else {tag, "p"}
            up, last = node, None
            while up.tag in _INLINE or up.tag in ends:
                last = up if up.tag in ends else last
                up = up.parent
            if last is not None:
                leave(last)
        enter(tag, match[3])
    return out, elements


def weigh_evidence(blocks: list[tuple[Block, str]], elements: list[Element]) -> None:
    """Turn the own evidence of elements into what each gives the text it holds, wrappers aside.

    A name like "form-group" or "page-header-wrap" around the article itself says nothing
    about it.  The page decides: of the outermost elements that look like content the one
    with most text outside links is the article, and the elements around it lose their
    boilerplate evidence.  On a page without such elements those lose it that hold nine
    tenths of that text.  What is left counts for all an element holds, and inside it
    evidence of content (a comment in an article element) no longer does.
    """
    for block, text in blocks:
        block.element.plain += round(len(text) * (1 - block.link_density))
    for element in reversed(elements[1:]):
        element.parent.plain += element.plain
    for looks in (lambda e: e.content >= 3 and not e.boiler, lambda e: e.content >= 3, lambda e: e.content and not e.boiler):
        found: set[int] = set()
        outermost = []
        for element in elements:
            if element.parent is not None and id(element.parent) in found:
                found.add(id(element))
            elif looks(element) and element.plain:
                found.add(id(element))
                outermost.append(element)
        if outermost:
            up = max(outermost, key=lambda e: e.plain)
            while up is not None:
                up.boiler, up = 0.0, up.parent
            break
    else:
        for element in elements:
            if 10 * element.plain >= 9 * elements[0].plain:
                element.boiler = 0.0
    for element in elements:
        over = element.parent
        element.boiler = min(24.0, element.boiler + element.hidden + (over.boiler if over else 0.0))
        element.content = 0.0 if element.boiler else min(6.0, element.content + (over.content if over else 0.0))


def terminal_costs(block: Block, text: str) -> tuple[float, float]:
    """(cost of calling it boilerplate, cost of calling it content)."""
    element = block.element
    boiler, content = element.boiler, element.content
    boiler += 4.0 * block.link_density
    words = text.count(" ") + 1
    content += min(2.0, words / 20)
    if element.tag in ("p", "pre", "blockquote", "h1", "h2", "h3", "h4", "h5", "h6", "figcaption", "td", "dd"):
        content += 1.0
    if element.tag == "li":
        boiler += 0.5
    if text[-1:] in ".!?:\"'…。！？":
        content += 0.5
    if words < 4 and element.tag not in ("p", "h1", "h2", "h3"):
        boiler += 0.5
    if text.startswith(("©", "Copyright", "All rights reserved")):
        boiler += 4.0
    return content, boiler + 0.25


def minimum_cut(source: list[float], sink: list[float], edges: list[tuple[int, int, float]]) -> list[bool]:
    """True for the nodes on the source side of a minimum cut (shortest augmenting paths with levels)."""
    n = len(source)
    s, t = n, n + 1
    graph: list[list[int]] = [[] for _ in range(n + 2)]
    head, room = [], []

    def arc(a: int, b: int, forth: float, back: float) -> None:
        graph[a].append(len(head))
        head.append(b)
        room.append(forth)
        graph[b].append(len(head))
        head.append(a)
        room.append(back)

    for i in range(n):
        both = min(source[i], sink[i])  # flows straight through
        if source[i] > both:
            arc(s, i, source[i] - both, 0.0)
        if sink[i] > both:
            arc(i, t, sink[i] - both, 0.0)
    for a, b, weight in edges:
        arc(a, b, weight, weight)
    while True:
        level = [-1] * (n + 2)
        level[s] = 0
        queue = deque([s])
        while queue:
            x = queue.popleft()
            for e in graph[x]:
                if room[e] > 1e-9 and level[head[e]] < 0:
                    level[head[e]] = level[x] + 1
                    queue.append(head[e])
        if level[t] < 0:
            return [x >= 0 for x in level[:n]]
        place = [0] * (n + 2)
        path: list[int] = []
        x = s
        while True:
            if x == t:
                pushed = min(room[e] for e in path)
                for e in path:
                    room[e] -= pushed
                    room[e ^ 1] += pushed
                cut = next(i for i, e in enumerate(path) if room[e] <= 1e-9)
                x = head[path[cut] ^ 1]
                del path[cut:]
                continue
            while place[x] < len(graph[x]):
                e = graph[x][place[x]]
                if room[e] > 1e-9 and level[head[e]] == level[x] + 1:
                    break
                place[x] += 1
            if place[x] < len(graph[x]):
                path.append(graph[x][place[x]])
                x = head[path[-1]]
            elif path:
                level[x] = -1
                x = head[path.pop() ^ 1]
            else:
                break


def _tie(a: Element, b: Element) -> float:
    """Smoothness of two neighbours, from their distance in the tree."""
    steps = 0
    while a is not b:
        if a.depth >= b.depth:
            a = a.parent
        else:
            b = b.parent
        steps += 1
    return 1.0 / (1 + steps)


def main_text(page: str | None) -> str:
    """Main text of a page: content blocks in page order, joined by one space."""
    if not page:
        return ""
    found, elements = parse(page)
    blocks = [(b, t) for b in found if (t := b.text)]
    if not blocks:
        return ""
    weigh_evidence(blocks, elements)
    costs = [terminal_costs(b, t) for b, t in blocks]
    edges = [(i, i + 1, _tie(blocks[i][0].element, blocks[i + 1][0].element)) for i in range(len(blocks) - 1)]
    latest: dict[int, int] = {}
    for i, (block, _) in enumerate(blocks):
        parent = id(block.element.parent)
        if parent in latest and latest[parent] < i - 1:
            edges.append((latest[parent], i, 0.5))
        latest[parent] = i
    content = minimum_cut([c for c, _ in costs], [b for _, b in costs], edges)
    return " ".join(t for (_, t), kept in zip(blocks, content) if kept)


_EXTRACTED = T.StructType([T.StructField("text", T.StringType()), T.StructField("n_chars", T.LongType())])


def extract_text(pages: DataFrame, html_col: str = "html") -> DataFrame:
    """pages with text and n_chars (code points) added; the html column goes.

    A null or empty page, and one without content, has the empty text.  Columns with one
    of the added names are replaced; rows are independent, repeated ones stay.
    """
    column = pages.columns.index(html_col)

    def make():
        def step(batch: pa.RecordBatch) -> list[pa.Array]:
            texts = [main_text(value.as_py()) for value in batch.column(column)]
            return [pa.array(texts, type=pa.string()), pa.array([len(t) for t in texts], type=pa.int64())]

        return step

    return add_columns(pages, _EXTRACTED, make).drop(html_col)


def extract_pages(pages: DataFrame) -> DataFrame:
    """One row per page: page_id, url, text, n_chars."""
    return extract_text(pages.select("page_id", "url", F.col("html").cast("string").alias("html"))).select("page_id", "url", "text", "n_chars")
