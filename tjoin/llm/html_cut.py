"""Main text of web pages by minimum-cut labelling.

A page is cut into text blocks.  A linear classifier of a block's own looks (length,
links, sentence end, tag) prices it as content and as boilerplate; elements whose tag or
names speak for or against content are priced too, by the blocks in them.  The prices
are terminal capacities of a graph.  Smoothness edges tie neighbours in page order, blocks
close in the DOM (same parent, same grandparent), and every block and priced element to the
nearest priced element around it.  The minimum cut, found by maximum flow over the whole graph,
separates content from boilerplate at the least total price: a sentence in a footer looks like
content and an item in an article does not, and the ties turn both.

Defined results: a null or empty page has the empty text; markup that is never
closed ends with the page; an unclosed comment or script hides the rest; repeated
rows get equal texts; an empty table gives an empty table.  Time is linear in the page but for the flow.
"""

from __future__ import annotations

import html
import re

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from tjoin.llm.common import arrow_schema, free_name, struct_of

_MARK = re.compile(r"""<(?:!--|(/?)([a-zA-Z][^\s/>]*+)((?:[^>"']++|"[^"]*"|'[^']*'|["'])*+)>|[!?/][^>]*>)""")
_OPEN_TAG = re.compile(r"<(?:/?[a-zA-Z]|[!?])[^>]*\Z")
_ATTRIBUTE = re.compile(r"""([a-zA-Z-]+)\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+))""")

# Fixed word lists of the format.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
INLINE = frozenset("a abbr acronym b bdi bdo big br cite code data dfn em font i img ins kbd mark q rp rt ruby s samp small span strike strong sub sup time tt u var wbr".split())
HIDDEN = frozenset("script style noscript template title iframe object svg math canvas audio video textarea select datalist".split())
RAW = frozenset("script style title textarea iframe".split())
CONTROL = frozenset("button form fieldset label legend input option".split())
CLOSES_P = frozenset("address article aside blockquote details div dl fieldset figure footer form h1 h2 h3 h4 h5 h6 header hr main menu nav ol p pre section table ul".split())
CLOSES_SAME = {"li": ("li",), "dt": ("dt", "dd"), "dd": ("dt", "dd"), "tr": ("tr", "td", "th"), "td": ("td", "th"), "th": ("td", "th")}
LISTS = frozenset(("ul", "ol", "dl", "table"))
SCOPE = frozenset("ul ol dl table div section article body nav aside footer header main form".split())
#: Words in class, id and role that name boilerplate.
NOISE = frozenset(
    "ad ads adv advert adverts advertisement advertising banner breadcrumb breadcrumbs byline comment comments commentlist consent cookie cookies copyright dialog disclaimer disqus "
    "footer footnav gdpr header login masthead menu menubar modal nav navbar navigation newsletter notice notices notification outbrain overlay pager pagination popup privacy promo "
    "promoted promotion recommended related replies reply respond rss search share sharing sidebar sidenav signin signup skip social sponsor sponsored subscribe taboola tags toc toolbar topbar widget widgets "
    "alertbar navigationbar complementary contentinfo".split()
)
BODY = frozenset("article articlebody body content entry entrycontent main maincontent post postcontent story storybody text".split())
DROPPED = frozenset("nav footer aside menu dialog".split())


class Element:
    """A priced element: its number, the nearest priced element around it, what speaks for content (+1) or against (-1)."""

    __slots__ = ("around", "sign")

    def __init__(self, around: int, sign: int):
        self.around, self.sign = around, sign


class Block:
    """Text, characters in links, tag, number of the parent and grandparent, index of the nearest priced element (-1: none)."""

    __slots__ = ("text", "links", "tag", "parent", "grand", "element")

    def __init__(self, text, links, tag, parent, grand, element):
        self.text, self.links, self.tag, self.parent, self.grand, self.element = text, links, tag, parent, grand, element


def _names(attributes: str) -> set[str]:
    found: set[str] = set()
    for name, *values in _ATTRIBUTE.findall(attributes):
        if name.lower() in ("class", "id", "role"):
            for word in re.split(r"\s+", next((v for v in values if v), "").strip()):
                plain = re.sub(r"([a-z])([A-Z])", r"\1-\2", word).lower()
                found.update(p for p in re.split(r"[-_:\d]+", plain) if p)
                found.add(re.sub(r"[-_]", "", plain))
    return found


_NAMED = re.compile(r"class|id|role", re.I)
_UNSEEN = re.compile(r"""(?:^|\s)hidden(?:\s|=|/|$)|display\s*:\s*none|aria-hidden\s*=\s*["']?true""", re.I)


def evidence(tag: str, attributes: str, in_body: bool) -> int:
    """+1 where the element's tag or names speak for content, -1 against, 0 where they say nothing."""
    names = _names(attributes) if attributes and tag not in ("body", "html") and _NAMED.search(attributes) else set()
    body = not BODY.isdisjoint(names)
    if tag in DROPPED or tag in CONTROL or (tag == "header" and not in_body):
        return -1
    if attributes and _UNSEEN.search(attributes):
        return -1
    if not NOISE.isdisjoint(names) and not (tag in ("article", "main") and body):
        return -1
    return int(tag in ("article", "main") or body)


def blocks_of(page: str) -> tuple[list[Block], list[Element]]:
    """Text blocks in page order, and the priced elements that they lie in."""
    out: list[Block] = []
    elements: list[Element] = []
    # open elements that are not inline: tag, number, nearest priced element, whether within an article's body
    stack: list[tuple[str, int, int, bool]] = [("", 0, -1, False)]
    where: dict[str, list[int]] = {}  # places in the stack of each tag
    scopes, lists = [0], [0]  # places of elements that end the search for an open paragraph or item
    parts: list[str] = []
    links = number = 0
    anchor = -1  # height of the stack at which a link was opened
    at, n = 0, len(page)
    unclosed: set[str] = set()

    def flush():
        nonlocal links
        if parts:
            text = "".join(parts)
            if "&" in text:
                text = html.unescape(text)
            text = " ".join(text.split())
            if text:
                top = stack[-1]
                out.append(Block(text, links, top[0], top[1], stack[-2][1] if len(stack) > 1 else 0, top[2]))
            parts.clear()
        links = 0

    def pop_to(height: int):
        nonlocal anchor
        while len(stack) > height:
            tag = stack.pop()[0]
            where[tag].pop()
            if tag in SCOPE:
                scopes.pop()
            if tag in LISTS:
                lists.pop()
        if anchor > height:
            anchor = -1

    search, last = _MARK.search, page.rfind(">")
    while at < n:
        m = search(page, at) if at <= last else None  # no tag can end any more
        start = m.start() if m else n
        if start > at:
            piece = page[at:start] if m else _OPEN_TAG.sub("", page[at:])
            parts.append(piece)
            if anchor >= 0:
                links += len(piece.strip())
        if not m:
            break
        at = m.end()
        tag = m[2]
        if not tag:
            if page.startswith("<!--", start):
                end = page.find("-->", start + 4)
                at = n if end < 0 else end + 3
            continue
        tag = tag.lower()
        if m[1]:
            if tag == "a":
                anchor = -1
            elif tag not in INLINE:
                flush()
                if where.get(tag):
                    pop_to(where[tag][-1])
            continue
        if tag in HIDDEN and not m[3].rstrip().endswith("/"):
            if tag not in ("svg", "math"):
                flush()
            end = None if tag in unclosed else re.compile(f"</{tag}(?=[\\s/>])", re.I).search(page, at)
            if end is None and tag not in RAW:
                unclosed.add(tag)
                continue
            at = n if end is None else (page.find(">", end.end()) + 1 or n)
            continue
        if tag in INLINE:
            if tag == "br":
                parts.append(" ")
            elif tag == "a":
                anchor = len(stack)
            continue
        flush()
        if tag in CLOSES_P and where.get("p") and where["p"][-1] > scopes[-1]:
            pop_to(where["p"][-1])
        for other in CLOSES_SAME.get(tag, ()):
            if where.get(other) and where[other][-1] > lists[-1]:
                pop_to(where[other][-1])
        if tag not in VOID:
            number += 1
            _, _, priced, in_body = stack[-1]
            sign = evidence(tag, m[3], in_body)
            if sign > 0 and in_body:
                sign = 0  # one body is enough
            if sign:
                elements.append(Element(priced, sign))
                priced = len(elements) - 1
            where.setdefault(tag, []).append(len(stack))
            if tag in SCOPE:
                scopes.append(len(stack))
            if tag in LISTS:
                lists.append(len(stack))
            stack.append((tag, number, priced, in_body or sign > 0))
    flush()
    return out, elements


_END = re.compile(r"[.!?…:;。！？]['\"»”’)]*$")
#: Prices of the classifier: what a block's own looks add to content minus boilerplate.
WEIGHTS = {"bias": -0.6, "length": 0.55, "links": -3.5, "sentence": 0.8, "heading": 0.9, "paragraph": 0.8, "item": -0.3}
#: Prices of an element for each block in it, and the ties of a block to such an element.
AGAINST, FOR, TIE_AGAINST, TIE_FOR = 10.0, 5.0, 6.0, 3.0
#: Ties of neighbours in page order, of blocks of one parent, of blocks of one grandparent.
TIE_NEXT, TIE_PARENT, TIE_GRAND = 0.3, 0.5, 0.4


def price(block: Block) -> float:
    """Price of calling the block boilerplate, less that of calling it content, by its looks."""
    n = len(block.text)
    score = WEIGHTS["bias"] + WEIGHTS["length"] * min(max(n, 1) / 40, 4) + WEIGHTS["links"] * min(block.links / max(n, 1), 1)
    score += WEIGHTS["sentence"] * bool(_END.search(block.text))
    tag = block.tag
    return score + (WEIGHTS["heading"] if tag in ("h1", "h2", "h3", "h4", "h5", "h6") else WEIGHTS["paragraph"] if tag in ("p", "blockquote", "pre", "figcaption") else WEIGHTS["item"] if tag in ("li", "td", "th") else 0)


def graph_of(blocks: list[Block], elements: list[Element]) -> tuple[list[float], list[tuple[int, int, float]]]:
    """Prices of the blocks, then of the elements; smoothness edges among them."""
    m = len(blocks)
    inside = [0] * len(elements)
    for b in blocks:
        if b.element >= 0:
            inside[b.element] += 1
    for e in range(len(elements) - 1, -1, -1):  # elements are listed before those in them
        if elements[e].around >= 0:
            inside[elements[e].around] += inside[e]
    prices = [price(b) for b in blocks] + [(FOR if e.sign > 0 else -AGAINST) * k for e, k in zip(elements, inside, strict=True)]
    tie = [TIE_FOR if e.sign > 0 else TIE_AGAINST for e in elements]
    edges: list[tuple[int, int, float]] = [(i - 1, i, TIE_NEXT) for i in range(1, m)]
    parent: dict[int, int] = {}
    grand: dict[int, int] = {}
    for i, b in enumerate(blocks):
        for seen, of, weight in ((parent, b.parent, TIE_PARENT), (grand, b.grand, TIE_GRAND)):
            if of in seen:
                edges.append((seen[of], i, weight))
            seen[of] = i
        if b.element >= 0:
            edges.append((i, m + b.element, tie[b.element]))
    edges += [(m + e.around, m + i, tie[e.around] * inside[i]) for i, e in enumerate(elements) if e.around >= 0 and inside[i]]
    return prices, edges


def minimum_cut(prices: list[float], edges: list[tuple[int, int, float]]) -> list[bool]:
    """True on the content side of a minimum cut, by blocking flows over shortest levels.

    A node with price p has an edge of capacity p from the source if p > 0, of -p to
    the sink if p < 0; an edge (a, b, w) has capacity w both ways.  Of several minimum
    cuts the one with the fewest content nodes is given.
    """
    n = len(prices)
    source, sink = n, n + 1
    to: list[int] = []
    room: list[float] = []
    out: list[list[int]] = [[] for _ in range(n + 2)]

    def add(a: int, b: int, there: float, back: float):
        out[a].append(len(to))
        out[b].append(len(to) + 1)
        to.extend((b, a))
        room.extend((there, back))

    for i, p in enumerate(prices):
        if p > 0:
            add(source, i, p, 0.0)
        elif p < 0:
            add(i, sink, -p, 0.0)
    for a, b, w in edges:
        add(a, b, w, w)
    while True:
        level = [-1] * (n + 2)
        level[source] = 0
        queue = [source]
        for u in queue:
            for e in out[u]:
                v = to[e]
                if level[v] < 0 and room[e] > 1e-9:
                    level[v] = level[u] + 1
                    queue.append(v)
        if level[sink] < 0:
            return [x >= 0 for x in level[:n]]
        tried = [0] * (n + 2)
        path: list[int] = []
        u = source
        while True:
            if u == sink:
                low = min([room[e] for e in path])
                cut = 0
                for k in range(len(path) - 1, -1, -1):
                    e = path[k]
                    room[e] -= low
                    room[e ^ 1] += low
                    if room[e] <= 1e-9:
                        cut = k
                u = to[path[cut] ^ 1]
                del path[cut:]
                continue
            arcs, k = out[u], tried[u]
            while k < len(arcs) and not (room[arcs[k]] > 1e-9 and level[to[arcs[k]]] == level[u] + 1):
                k += 1
            tried[u] = k
            if k < len(arcs):
                path.append(arcs[k])
                u = to[arcs[k]]
            elif path:
                level[u] = -1
                u = to[path.pop() ^ 1]
            else:
                break


def labels(page: str | None) -> list[tuple[Block, float, bool]]:
    """Each block with the classifier's price and the cut's label; they differ where the cut has turned it."""
    blocks, elements = blocks_of(page or "")
    prices, edges = graph_of(blocks, elements)
    return list(zip(blocks, prices, minimum_cut(prices, edges), strict=False))


def main_text(page: str | None) -> str:
    """Content blocks in page order, one a line."""
    return "\n".join(b.text for b, _, content in labels(page) if content)


def extract(pages: DataFrame, column: str = "html", name: str = "text") -> DataFrame:
    """Replace the page's source by its main text in the column ``name``; other columns stay."""
    kept = [f for f in pages.schema.fields if f.name not in (name, column)]
    schema = T.StructType([*kept, *struct_of(f"{name} string").fields])
    into = arrow_schema(schema)
    source = free_name(pages, "page")

    def run(batches):
        for b in batches:
            texts = [main_text(x) for x in b.column(source).to_pylist()]
            yield pa.RecordBatch.from_arrays([*(b.column(f.name).cast(into.field(f.name).type) for f in kept), pa.array(texts, pa.string())], schema=into)

    return pages.select(*[F.col(f"`{f.name}`") for f in kept], F.col(f"`{column}`").cast("string").alias(source)).mapInArrow(run, schema)
