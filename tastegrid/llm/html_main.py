"""Main text of web pages by minimum-cut labelling.

A page's DOM is cut into text blocks. A small classifier gives each block a cost of being content and one of being
boilerplate, from its tags, the names of its ancestors, its length and its links; these are the terminal capacities of a
graph. Neighbours on the page and blocks under a common parent are joined by smoothness edges, the stronger the closer they
stand in the DOM. The minimum cut, found by max-flow, is the cheapest labelling; blocks on the source side are the text.

Script, style and form subtrees and blocks inside elements whose role is certain (navigation, header and footer outside the
article, asides) carry capacities that no smoothness can outweigh.

Style: mapInArrow, page by page, no shuffle. A page's graph has a node for each block and a bounded number of edges each, so
memory follows the longest page of a batch.

Defined cases. Null or empty html: empty text, length 0. Markup that is broken (unclosed, misnested) is read as a browser
would in the cases that matter for blocks: paragraphs and list items close each other. Null url or page_id are carried. Repeated
rows give equal texts. An empty table gives an empty table. Extra columns are not read.
"""

from __future__ import annotations

import html as html_module
import re
from collections import Counter, deque
from collections.abc import Iterator
from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import map_arrow

# Elements of HTML by their part in a page.
RAW = frozenset("script style textarea title xmp noframes noembed iframe".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i ins kbd label mark q rp rt ruby s samp small span strike strong sub sup time tt u var wbr br img".split())
HIDDEN = frozenset("script style noscript template head title svg math canvas object audio video map iframe select datalist".split())
FORMS = frozenset("form button fieldset input textarea option optgroup".split())
CHROME = frozenset("nav aside menu footer dialog".split())
CONTENT = frozenset("article main".split())
WHOLE = frozenset("html body article main".split())
TEXTUAL = frozenset("p pre blockquote h1 h2 h3 h4 h5 h6 td th dd dt figcaption".split())
#: Names (of class, id and role) that tell boilerplate and content.
BAD_NAMES = re.compile(
    r"(^|[-_ ])(ads?|advert\w*|adbox|banner|sponsor\w*|promo\w*|nav\w*|menu\w*|breadcrumbs?|footer|foot|header|masthead|topbar|sidebar|side|aside|widget\w*|related|recommend\w*|share|sharing|social|comments?|comment\w*|respond|replies|disqus|cookies?|consent|gdpr|notice|alert|popup|modal|overlay|newsletter|subscribe|signup|login|search\w*|toolbar|pagination|pager|tags?|meta|byline|copyright|legal|disclaimer|skip|rail|complementary|contentinfo|navigation|dialog|hidden)([-_ ]|$)",
    re.I,
)
GOOD_NAMES = re.compile(r"(^|[-_ ])(article\w*|content|main\w*|body|post|entry|story|text|prose|hentry)([-_ ]|$)", re.I)
#: What the start of an element closes without being told.
CLOSED_BY = {
    "li": frozenset(["li", "p"]), "dt": frozenset(["dt", "dd", "p"]), "dd": frozenset(["dt", "dd", "p"]), "tr": frozenset(["tr", "td", "th", "p"]), "td": frozenset(["td", "th", "p"]), "th": frozenset(["td", "th", "p"]), "option": frozenset(["option"]),
}
SCOPES = {"li": frozenset(["ul", "ol", "menu"]), "dt": frozenset(["dl"]), "dd": frozenset(["dl"]), "tr": frozenset(["table"]), "td": frozenset(["tr", "table"]), "th": frozenset(["tr", "table"]), "option": frozenset(["select"])}
CLOSE_P = frozenset("address article aside blockquote details div dl fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hr main menu nav ol p pre section table ul".split())

#: How a tag begins, and what matters inside one.
OPENING = re.compile(r"<(/?)([a-zA-Z][^\s/>]*)")
INSIDE = re.compile(r"[>\"']")
#: One attribute, name and value, of any name; matched one after the other, so nothing inside a value is taken for a name.
ATTRIBUTE = re.compile(r"""([^\s"'>/][^\s"'>/=]*)(?:\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+)))?|"[^"]*"|'[^']*'""")
SPACE = re.compile(r"\s+")

#: Weights of the cut: capacity that cannot be cut, edge between neighbours on the page, and between blocks of one parent.
CERTAIN = 1e6
NEIGHBOUR = 0.6
SIBLING = 1.2
#: Steps in the DOM from which two blocks are simply far apart.
FAR = 64


@dataclass(slots=True)
class Node:
    tag: str
    parent: int
    depth: int
    hidden: bool
    form: bool
    chrome: bool
    content: bool
    bad: int
    good: int


@dataclass(slots=True)
class Block:
    node: int
    parts: list[str] = field(default_factory=list)
    linked: int = 0
    text: str = ""


class Scanner:
    """Ends of tags. Quoted values may hold angle brackets; once a quote is never closed, quotes mean nothing any more, so that a
    page is read once however broken it is."""

    def __init__(self, source: str) -> None:
        self.source, self.quotes, self.sections = source, True, True

    def tag_end(self, at: int) -> int:
        """Place of the bracket that closes a tag whose name ends at `at`, or -1."""
        j = at
        while self.quotes:
            m = INSIDE.search(self.source, j)
            if m is None:
                break
            if m[0] == ">":
                return m.start()
            j = self.source.find(m[0], m.end()) + 1
            if not j:
                break
        self.quotes = False
        return self.source.find(">", at)

    def markup_end(self, at: int) -> int:
        """Where a comment, section or declaration that begins at `at` is over."""
        if self.source.startswith("<!--", at):
            end = self.source.find("-->", at + 4)
            return len(self.source) if end < 0 else end + 3
        if self.sections and self.source.startswith("<![CDATA[", at):
            end = self.source.find("]]>", at + 9)
            if end >= 0:
                return end + 3
            self.sections = False
        end = self.source.find(">", at)
        return len(self.source) if end < 0 else end + 1


def parse(source: str) -> tuple[list[Node], list[Block]]:
    """DOM nodes and text blocks, in page order. A block is a run of text without a block boundary inside it."""
    nodes = [Node("#root", -1, 0, False, False, False, False, 0, 0)]
    blocks: list[Block] = []
    stack, links, at, open_, size = [0], 0, 0, None, len(source)
    holders = [0]  # at each depth of the stack the innermost element that is not inline
    standing: Counter[str] = Counter()  # open elements by tag
    scanner = Scanner(source)

    def say(text: str) -> None:
        nonlocal open_
        if not text or nodes[stack[-1]].hidden:
            return
        if open_ is None:
            if text.isspace():
                return
            open_ = Block(holders[-1])
            blocks.append(open_)
        open_.parts.append(text)
        if links:
            open_.linked += len(text.strip())

    def pop(to: int) -> None:
        nonlocal links, open_
        while len(stack) > to:
            tag = nodes[stack.pop()].tag
            holders.pop()
            standing[tag] -= 1
            if tag == "a":
                links -= 1
            if tag not in INLINE:
                open_ = None

    while at < size:
        lt = source.find("<", at)
        if lt < 0:
            say(source[at:])
            break
        if source[lt + 1 : lt + 2] in ("!", "?"):
            say(source[at:lt])
            at = scanner.markup_end(lt)
            continue
        m = OPENING.match(source, lt)
        if m is None:  # a bare angle bracket
            say(source[at : lt + 1])
            at = lt + 1
            continue
        stop = scanner.tag_end(m.end())
        if stop < 0:  # nothing is closed any more
            say(source[at:])
            break
        say(source[at:lt])
        at, attributes = stop + 1, source[m.end() : stop]
        tag = m[2].lower()
        if m[1]:
            for k in range(len(stack) - 1, 0, -1) if standing[tag] else ():
                if nodes[stack[k]].tag == tag:
                    pop(k)
                    break
                if tag in INLINE and nodes[stack[k]].tag not in INLINE:
                    break
            else:
                if tag == "p":
                    open_ = None
            continue
        if tag in CLOSE_P:
            for k in range(len(stack) - 1, 0, -1):
                t = nodes[stack[k]].tag
                if t == "p":
                    pop(k)
                    break
                if t not in INLINE:
                    break
        closes = CLOSED_BY.get(tag)
        if closes:
            for k in range(len(stack) - 1, 0, -1):
                t = nodes[stack[k]].tag
                if t in SCOPES[tag]:
                    break
                if t in closes:
                    pop(k)
                    if t == tag:
                        break
        if tag not in INLINE:
            open_ = None
        if tag in VOID or attributes.endswith("/") and tag not in RAW:
            if tag == "br":
                say(" ")
            continue
        up = nodes[stack[-1]]
        bad = good = 0
        hidden = tag in HIDDEN
        if attributes and not hidden:
            names = []
            for name, a, b, c in ATTRIBUTE.findall(attributes):
                name, value = name.lower(), a or b or c
                if name == "hidden" or name == "aria-hidden" and value == "true" or name == "style" and "display:none" in value.replace(" ", "").lower():
                    hidden = True
                elif name in ("class", "id", "role"):
                    names.append(value)
            text = " ".join(names)
            if text:
                bad, good = int(bool(BAD_NAMES.search(text))), int(bool(GOOD_NAMES.search(text)))
        inside = up.content or tag in CONTENT
        chrome = up.chrome or tag in CHROME or tag == "header" and not up.content
        nodes.append(Node(tag, stack[-1], up.depth + 1, up.hidden or hidden, up.form or tag in FORMS, chrome, inside, up.bad + (bad if tag not in WHOLE else 0), up.good + good))
        stack.append(len(nodes) - 1)
        holders.append(holders[-1] if tag in INLINE else stack[-1])
        standing[tag] += 1
        if tag == "a":
            links += 1
        if tag in RAW:
            end = re.compile(f"</{re.escape(tag)}(?=[\\s/>])", re.I).search(source, at)
            if not up.hidden and tag not in HIDDEN:
                say(source[at : end.start() if end else size])
            at = end.start() if end else size
    for b in blocks:
        b.text = SPACE.sub(" ", html_module.unescape("".join(b.parts))).strip()
    return nodes, [b for b in blocks if b.text]


def costs(node: Node, block: Block) -> tuple[float, float]:
    """(cost of calling the block boilerplate, cost of calling it content): the terminal capacities."""
    if node.form or node.chrome:
        return 0.0, CERTAIN
    n = len(block.text)
    linked = min(1.0, block.linked / n)
    score = -1.0 + min(3.0, n / 60.0) - 4.0 * linked
    score += 2.5 * (node.tag in TEXTUAL) + 2.0 * (node.tag[0] == "h" and node.tag[1:].isdigit()) + 3.0 * node.content + 1.5 * min(node.good, 2)
    score += 0.8 * (block.text[-1] in ".!?:…\"”»")
    score -= 6.0 * min(node.bad, 2) + (node.tag == "li") * linked
    return (score, 0.0) if score > 0 else (0.0, -score)


def edges_between(nodes: list[Node], blocks: list[Block]) -> Iterator[tuple[int, int, float]]:
    """Smoothness edges: neighbours on the page, weaker the further apart in the DOM, and the block before under the same
    parent, or else under the same grandparent."""
    last: dict[int, int] = {}
    for i, b in enumerate(blocks):
        parent = nodes[b.node].parent
        above = nodes[parent].parent if parent >= 0 else -1
        if i:
            yield i - 1, i, NEIGHBOUR / (1 + distance(nodes, blocks[i - 1].node, b.node))
        if parent in last:
            yield last[parent], i, SIBLING if nodes[blocks[last[parent]].node].tag == nodes[b.node].tag else SIBLING / 2
        elif above in last:
            yield last[above], i, SIBLING / 3
        last[parent] = i
        if above >= 0:
            last.setdefault(above, i)


def distance(nodes: list[Node], a: int, b: int) -> int:
    """Steps between two nodes of the DOM, FAR at most."""
    n = 0
    while a != b and n < FAR:
        if nodes[a].depth >= nodes[b].depth:
            a = nodes[a].parent
        else:
            b = nodes[b].parent
        n += 1
    return n


def minimum_cut(n: int, terminals: list[tuple[float, float]], edges: list[tuple[int, int, float]]) -> list[bool]:
    """For each node, whether it stays with the source. Max-flow by shortest augmenting paths over level graphs; a node's two
    terminal capacities are first reduced by what flows straight through it."""
    source, sink = n, n + 1
    heads: list[list[int]] = [[] for _ in range(n + 2)]
    to: list[int] = []
    room: list[float] = []

    def join(a: int, b: int, forth: float, back: float) -> None:
        heads[a].append(len(to))
        to.append(b)
        room.append(forth)
        heads[b].append(len(to))
        to.append(a)
        room.append(back)

    for i, (up, down) in enumerate(terminals):
        both = min(up, down)
        if up > both:
            join(source, i, up - both, 0.0)
        elif down > both:
            join(i, sink, down - both, 0.0)
    for a, b, w in edges:
        join(a, b, w, w)
    while True:
        level = [-1] * (n + 2)
        level[source], queue = 0, deque([source])
        while queue:
            x = queue.popleft()
            for e in heads[x]:
                if room[e] > 1e-12 and level[to[e]] < 0:
                    level[to[e]] = level[x] + 1
                    queue.append(to[e])
        if level[sink] < 0:
            return [level[i] >= 0 for i in range(n)]
        turn = [0] * (n + 2)
        path: list[int] = []
        x = source
        while True:
            if x == sink:
                push = min(room[e] for e in path)
                for e in path:
                    room[e] -= push
                    room[e ^ 1] += push
                k = next(i for i, e in enumerate(path) if room[e] <= 1e-12)
                x = to[path[k] ^ 1]
                del path[k:]
                continue
            while turn[x] < len(heads[x]):
                e = heads[x][turn[x]]
                if room[e] > 1e-12 and level[to[e]] == level[x] + 1:
                    break
                turn[x] += 1
            if turn[x] < len(heads[x]):
                path.append(heads[x][turn[x]])
                x = to[path[-1]]
            elif path:
                e = path.pop()
                x = to[e ^ 1]
                turn[x] += 1
            else:
                break


def main_text(source: str | None) -> str:
    """The content blocks of a page, joined by empty lines."""
    if not source:
        return ""
    nodes, blocks = parse(source)
    if not blocks:
        return ""
    kept = minimum_cut(len(blocks), [costs(nodes[b.node], b) for b in blocks], list(edges_between(nodes, blocks)))
    return "\n\n".join(b.text for b, x in zip(blocks, kept) if x)


def _extracted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        texts = [main_text(h.as_py()) for h in batch.column(2)]
        yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], names=["page_id", "url", "text", "n_chars"])


def extract(pages: DataFrame, page_id: str = "page_id", url: str = "url", html: str = "html") -> DataFrame:
    """(page_id, url, text, n_chars) of each page."""
    rows = pages.select(F.col(page_id).cast("long").alias("page_id"), F.col(url).cast("string").alias("url"), F.col(html).cast("string").alias("html"))
    return map_arrow(rows, _extracted, "page_id long, url string, text string, n_chars long")
