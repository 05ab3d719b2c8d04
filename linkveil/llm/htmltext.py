"""HTML extraction by composite text density.

A tolerant scanner builds the element tree of each page: comments, declarations, scripts, styles and other raw elements are markup
and left out, end tags that may be omitted are implied, unknown end tags are ignored, and inline elements stay part of the block
around them. Nothing else is cut off beforehand: menus, headers, footers and adverts are nodes like others.

- Every node, and every run of text between child blocks, has its characters per tag, adjusted by the share of link characters
  and link tags here and in the body. A node's density sum is the sum over its children, and the subtree of greatest sum is the core.
- Names are evidence, not a verdict: an element whose tag, role, class or id speaks of menus, footers, adverts, forms or comments has a
  thousandth of its density, and an article or main element counts double as the core.
- The threshold is half the least mean density of text on the path from the core to the body, where means are weighted by characters and
  evidence.

A run of text stays

- in the core, unless there is evidence against it and its density is below the threshold (or, where the core is the body, it is links);
- in the outermost article or main element around the core, unless it is links or is ruled out in the same way;
- elsewhere if it isn't links and its density reaches the threshold, an eighth of it counting outside an article or main element around
  the core. Without such an element also the own text of nodes on the path, and headings directly before text that stays.

Defined results: a null, empty or text-free page gives ''. Character references are decoded, white space in a block becomes
one blank, blocks are joined by one line feed in page order. Repeated rows and null ids give rows; other columns are ignored.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator
from html import unescape
from math import e, log

import pyarrow as pa
from pyspark.sql import DataFrame

from linkveil.llm.arrow import narrow, slices
from linkveil.runtime import ship

# Element names by their part in the tree.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title noscript iframe template svg math select object".split())
INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i ins kbd label mark q rp rt ruby s samp small span strike strong sub sup time tt u var".split())
CLOSES = {  # a start tag that ends open elements, and which
    "li": ("li",), "dt": ("dt", "dd"), "dd": ("dt", "dd"), "tr": ("td", "th", "tr"), "td": ("td", "th"), "th": ("td", "th"), "option": ("option",), "tbody": ("td", "th", "tr", "tbody", "thead"), "thead": ("td", "th", "tr", "tbody", "thead"), "body": ("head",),
}
ENDS_P = frozenset("address article aside blockquote details div dl fieldset figure footer form h1 h2 h3 h4 h5 h6 header hr main menu nav ol p pre section table ul".split())
SCOPE = frozenset("ul ol table dl article section div body main td th".split())
HEADINGS = frozenset("h1 h2 h3 h4 h5 h6".split())
ARTICLES = frozenset("article main".split())
# Names that speak against a block; those of headers do so outside articles only.
AGAINST_TAGS = frozenset("nav footer aside form button menu dialog".split())
AGAINST_ROLES = frozenset("navigation contentinfo complementary search form dialog alert alertdialog menu menubar".split())
AGAINST_NAMES = re.compile(r"(?:^|[\s_-])(?:ads?|advert\w*|sponsor\w*|promo\w*|cookies?|consent|notice|popup|modal|newsletter|subscribe|nav\w*|menu\w*|breadcrumbs?|sidebar\w*|related|recommend\w*|share|sharing|social|comments?|disqus|respond|replies|footer\w*|login|signup|search)(?:$|[\s_-])", re.IGNORECASE)
HEADER_NAMES = re.compile(r"(?:^|\s)(?:(?:site|page|main|top)[_-])?(?:header|masthead|banner)(?:$|\s)", re.IGNORECASE)
TOKEN = re.compile(r"<!--.*?(?:-->|$)|<[!?][^>]*(?:>|$)|</([A-Za-z][^\s/>]*)[^>]*(?:>|$)|<([A-Za-z][^\s/>]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*)(?:>|$)|[^<]+|<", re.DOTALL)
ATTRIBUTE = re.compile(r"""(class|id|role|hidden|aria-hidden)(?:\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+)))?(?=[\s/]|$)""", re.IGNORECASE)

AGAINST = 0.001  # weight of the density of a block with evidence against it
OUTSIDE = 0.125  # and of one outside the article or main element around the core
FIT = 2.0  # weight of the density sum of an article or main element
LEAST = 0.5  # the threshold as a share of the least mean density on the path
HELD = 0.8  # a container that holds this share of its parent's density sum is the core in its place


class Run:
    """A run of text between child blocks, with the weight of the evidence around it."""

    __slots__ = ("chars", "density", "link_chars", "links", "node", "texts")

    def __init__(self, node: Node, parts: list):
        self.node, self.density = node, 0.0
        self.texts = [x[0] for x in parts]
        self.chars = self.link_chars = self.links = 0
        before = 0
        for text, flag in parts:
            n = len("".join(text.split()))
            self.chars += n
            self.link_chars += n * flag
            self.links += flag and not before
            before = flag

    @property
    def is_links(self) -> bool:
        return self.link_chars * 3 > self.chars * 2


class Node:
    """A block element; ``parts`` holds its own text, as (text, 1 inside a link), and child nodes in page order."""

    __slots__ = ("against", "best", "chars", "children", "density", "header", "heft", "link_chars", "links", "mass", "name", "parent", "parts", "sum", "tags", "weight")

    def __init__(self, name: str, parent: Node | None, against: bool = False, header: bool = False):
        self.name, self.parent, self.against, self.header = name, parent, against, header
        self.parts: list = []
        self.children: list[Node] = []
        self.chars = self.tags = self.link_chars = self.links = 0
        self.density = self.sum = self.mass = self.heft = 0.0
        self.weight = 1.0
        self.best: tuple[float, int, Node] | None = None  # of the subtree: density sum by fit, place in the order of nodes, node


def evidence(name: str, attributes: str) -> tuple[bool, bool]:
    """Whether an element's names speak against it, and whether they call it a header."""
    if name in ("html", "body", "main", "article"):
        return False, False
    against, header = name in AGAINST_TAGS, name == "header"
    if attributes and not attributes.isspace():
        found = {m[1].lower(): m[2] or m[3] or m[4] or "" for m in ATTRIBUTE.finditer(attributes)}
        role = found.get("role", "").lower()
        names = found.get("class", ""), found.get("id", "")
        against = against or "hidden" in found or found.get("aria-hidden") == "true" or role in AGAINST_ROLES or any(map(AGAINST_NAMES.search, names))
        header = header or role == "banner" or any(map(HEADER_NAMES.search, names))
    return against, header


def parse(html: str) -> Node:
    """The tree of all block elements but the head."""
    root = Node("#root", None)
    at, end = 0, len(html)
    stack: list[tuple[str, Node, int]] = []  # open elements: name, the block that text goes to, 1 inside a link, -1 in the head
    opened: Counter[str] = Counter()  # names in the stack, so that an end tag of none isn't searched for
    block, flag = root, 0
    low = None

    def close(i: int) -> tuple[Node, int]:
        opened.subtract(x[0] for x in stack[i:])
        _, block, flag = stack[i]
        del stack[i:]
        return block, flag

    while at < end:
        m = TOKEN.match(html, at)
        at = m.end()
        closing, opening = m[1], m[2]
        if opening is None and closing is None:
            if m[0][:2] not in ("<!", "<?") and flag >= 0:
                block.parts.append((unescape(m[0]) if "&" in m[0] else m[0], flag))
            continue
        if opening is None:
            name = closing.lower()
            if name == "br" and flag >= 0:
                block.parts.append((" ", flag))
            for i in range(len(stack) - 1, -1, -1) if opened[name] else ():
                if stack[i][0] == name:
                    block, flag = close(i)
                    break
                if name in INLINE and stack[i][0] not in INLINE:
                    break
            continue
        name = opening.lower()
        if name in RAW:
            if not m[3].rstrip().endswith("/"):
                low = html.lower() if low is None else low
                if len(low) != end:  # lower-casing changed positions
                    found = re.compile(f"</{name}", re.IGNORECASE).search(html, at)
                    stop = found.start() if found else -1
                else:
                    stop = low.find(f"</{name}", at)
                stop = html.find(">", stop) if stop >= 0 else -1
                at = stop + 1 if stop >= 0 else end
            continue
        if name in VOID:
            if flag >= 0:
                block.parts.append((" ", flag) if name in ("br", "hr", "wbr") else ("", flag))
            continue
        closes = CLOSES.get(name, ()) + (("p",) if name in ENDS_P else ()) + (("head",) if flag < 0 else ())
        for ended in closes:
            for i in range(len(stack) - 1, -1, -1) if opened[ended] else ():
                if stack[i][0] == ended:
                    block, flag = close(i)
                    break
                if stack[i][0] in SCOPE and ended != "body":
                    break
        stack.append((name, block, flag))
        opened[name] += 1
        if name == "head":
            flag = -1
        elif name in INLINE:
            flag = 1 if name == "a" else flag
        else:
            node = Node(name, block, *evidence(name, m[3]))
            block.parts.append(node)
            block.children.append(node)
            block = node
    return root


def _order(root: Node) -> list[Node]:
    out = [root]
    for node in out:
        out += node.children
    return out


def _runs(root: Node) -> list[Run]:
    """The text runs of a subtree in page order, but those without text."""
    out: list[Run] = []
    todo: list[tuple[Node, int]] = [(root, 0)]
    while todo:
        node, at = todo.pop()
        first = at
        while at < len(node.parts) and not isinstance(node.parts[at], Node):
            at += 1
        if at > first:
            run = Run(node, node.parts[first:at])
            if run.chars:
                out.append(run)
        if at < len(node.parts):
            todo += [(node, at + 1), (node.parts[at], 0)]
    return out


def density(chars: int, tags: int, link_chars: int, links: int, share: float) -> float:
    """Characters per tag, adjusted by links; ``share`` is the share of link characters in the body. One is added to both logarithms."""
    tags, lc, lt = max(1, tags), max(1, link_chars), max(1, links)
    base = log(chars / max(1, chars - link_chars) * link_chars + share * chars + e)
    return chars / tags * (1 + log(max(1.0, chars / lc * tags / lt))) / (1 + log(base))


def measure(root: Node) -> tuple[Node, list[Run]]:
    """Fill in counts, weights, densities, density sums and masses; gives the body (the root if the page has none) and all runs."""
    nodes = _order(root)
    runs = _runs(root)
    for node in nodes[1:]:
        up = node.parent
        inside = up.name in ARTICLES or up.tags < 0  # tags: -1 marks the inside of an article until tags are counted
        node.tags = -1 if inside else 0
        node.weight = up.weight * (AGAINST if node.against or node.header and not inside else 1.0)
    for node in nodes:
        node.tags = 0
    for run in runs:
        node = run.node
        node.chars += run.chars
        node.link_chars += run.link_chars
        node.links += run.links
    for node in reversed(nodes[1:]):
        up = node.parent
        up.chars += node.chars
        up.link_chars += node.link_chars
        up.links += node.links
        up.tags += node.tags + 1
    body = next((n for n in nodes if n.name == "body"), root)
    share = body.link_chars / body.chars if body.chars else 0.0
    for run in runs:
        run.density = run.node.weight * density(run.chars, 1, run.link_chars, run.links, share)
        run.node.sum += run.density
        run.node.mass += run.density * run.chars * run.node.weight
        run.node.heft += run.chars * run.node.weight
    for node in reversed(nodes[1:]):
        if node.chars:
            node.density = node.weight * density(node.chars, node.tags, node.link_chars, node.links, share)
            node.parent.sum += node.density
            node.parent.mass += node.mass
            node.parent.heft += node.heft
    for at, node in reversed(list(enumerate(nodes))):  # of equal sums the first in the order, so the outermost
        own = (node.sum * (FIT if node.name in ARTICLES else 1.0), -at, node)
        node.best = max([own, *(c.best for c in node.children)], key=lambda b: b[:2])
    return body, runs


def find_core(body: Node) -> Node:
    """The subtree of greatest density sum, or what is below it where one container holds nearly all."""
    core = body.best[2]
    while core.name not in ARTICLES:
        below = [x for x in (c.best[2] for c in core.children if c.children) if x.children and x.sum >= HELD * core.sum]
        if not below:
            break
        core = max(below, key=lambda n: n.sum)
    return core


def content(root: Node) -> list[Run]:
    """The runs of the main text, in page order."""
    body, runs = measure(root)
    core = find_core(body)
    path = [core]
    while path[-1] is not body and path[-1].parent is not None:
        path.append(path[-1].parent)
    on_path = set(map(id, path))
    threshold = LEAST * min(n.mass / n.heft if n.heft else 0.0 for n in path)
    scope = next((n for n in reversed(path) if n.name in ARTICLES), None)
    place = {id(n): "core" for n in _order(core)}
    for n in _order(scope) if scope else ():
        place.setdefault(id(n), "scope")

    def stays(run: Run, within: Node) -> bool:
        return run.node.weight >= within.weight or run.density >= threshold

    out: list[Run] = []
    for at, run in enumerate(runs):
        where = place.get(id(run.node))
        if where == "core":
            kept = stays(run, core) and not (run.is_links and core is body)
        elif run.is_links:
            kept = False
        elif where == "scope":
            kept = stays(run, scope)
        else:
            kept = run.density * (OUTSIDE if scope else 1.0) >= threshold or scope is None and id(run.node) in on_path
            if not kept and scope is None and run.node.name in HEADINGS and run.node.weight >= core.weight:
                kept = None  # as the run after it
        out.append((run, kept))
    after = False
    for at in range(len(out) - 1, -1, -1):
        run, kept = out[at]
        if kept is None:
            kept = after and out[at + 1][0].node.name not in HEADINGS
            out[at] = run, kept
        after = kept
    return [run for run, kept in out if kept]


def main_text(html: str | None) -> str:
    """The main text of one page."""
    return "\n".join(" ".join("".join(run.texts).split()) for run in content(parse(html))) if html else ""


def extract(pages: DataFrame) -> DataFrame:
    """Columns page_id, url, text for every row of ``pages`` (page_id, url, html)."""
    ship(pages.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, "html"):
            text = [main_text(x) for x in batch.column("html").to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column("page_id"), batch.column("url"), pa.array(text, pa.string())], ["page_id", "url", "text"])

    return narrow(pages, page_id="page_id", url="url", html="html").mapInArrow(run, "page_id long, url string, text string")
