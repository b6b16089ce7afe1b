"""Main text of web pages by a minimum cut.

The page's text blocks and its named regions (elements whose tag or class says what they hold) are the vertices. For
blocks a linear classifier over links, length, headings and wording gives a cost for being called content and one for
being called boilerplate, for regions their names do; these are the capacities to the two terminals. A block is tied to
the region around it, the stronger the clearer that is, and to the block before it and the last one with the same
parent, weaker with the distance in the tree and across regions. The minimum cut is the cheapest labelling: it overrules
the classifier on blocks that their surroundings speak against.

Null and empty pages give an empty text. Broken markup (open or stray tags, cut ends) is read as browsers do in the
main: an open paragraph ends where a block begins, a stray end tag is dropped. Nothing is capped; time and memory follow
the size of a page, however deeply it is nested. A vertex on which both labels cost the same is boilerplate. Repeated rows
are extracted each. An empty table gives an empty result. Other columns are ignored.
"""

from __future__ import annotations

import html
import re
from bisect import bisect_left
from collections import Counter, deque

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


TOKEN = re.compile(r"<!--.*?(?:-->|\Z)|<[!?][^>]*(?:>|\Z)|<(/?)([a-zA-Z][^\s/>]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*+)(?:>|\Z)|<(/?)([a-zA-Z][^\s/>]*)([^>]*)(?:>|\Z)", re.S)
ATTRIBUTE = re.compile(r"\b(?:class|id|role|itemprop)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+))", re.I)
NAME = re.compile(r"[A-Za-z][a-z]+|[A-Z]+(?![a-z])")
#: Fixed sets of tags.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
INLINE = frozenset("a abbr acronym b bdi bdo big br cite code data del dfn em font i img ins kbd label mark q s samp small span strike strong sub sup time tt u var wbr".split())
RAW = frozenset("script style textarea title xmp noembed noframes iframe".split())
SILENT = frozenset("script style textarea title head noscript template select option button svg math canvas object iframe audio video datalist dialog".split())
CLOSES = {"li": ("li",), "dt": ("dt", "dd"), "dd": ("dt", "dd"), "tr": ("tr", "td", "th"), "td": ("td", "th"), "th": ("td", "th"), "option": ("option",)}
#: What tags and names say of the region they open: above zero for content.
TAG_HINTS = {"article": 4.0, "main": 3.0, "nav": -5.0, "footer": -5.0, "aside": -5.0, "form": -4.0, "header": -3.0, "menu": -4.0, "fieldset": -3.0, "figcaption": 0.5, "blockquote": 0.5, "address": -2.0}
CONTENT_NAMES = frozenset("article content post entry story main articlebody text hentry".split())
BOILERPLATE_NAMES = frozenset(
    "nav navbar navigation menu menubar sidebar aside footer header masthead topbar ad ads adv advert advertisement adverts adbox sponsor sponsored promo promotion banner cookie cookies consent gdpr notice notices alert "
    "comment comments respond reply replies disqus discussion share sharing social related recommended recommendations breadcrumb breadcrumbs pagination pager subscribe subscription newsletter signup login search form "
    "popup modal overlay widget widgets legal copyright disclaimer tags tagcloud toolbar skip".split()
)
TIE, PARENT_TIE, ACROSS = 0.8, 0.4, 0.1
#: How much surer a region's name is of the region than of a block in it: no number of blocks outweighs it.
REGION = 1e6


class Block:
    __slots__ = ("heading", "hint", "linked", "node", "region", "text")

    def __init__(self, text: str, linked: int, node: int, region: int, hint: float, heading: bool):
        self.text, self.linked, self.node, self.region, self.hint, self.heading = text, linked, node, region, hint, heading


class Page:
    """Text blocks in page order, and the elements as parents and depths by number."""

    def __init__(self):
        self.blocks: list[Block] = []
        self.parent, self.depth = [0], [0]

    def apart(self, a: int, b: int) -> int:
        """Steps in the tree from one element to another. Over blocks that follow each other these add up to the size of
        the tree."""
        steps = 0
        while a != b:
            if self.depth[a] < self.depth[b]:
                a, b = b, a
            a = self.parent[a]
            steps += 1
        return steps


def hint_of(tag: str, attributes: str, inside_content: bool) -> float:
    """What an element says of the text in it; zero if nothing."""
    hint = TAG_HINTS.get(tag, 0.0)
    if tag == "header" and inside_content:
        return 0.0
    if attributes and tag not in ("html", "body"):
        for groups in ATTRIBUTE.findall(attributes):
            names = {n.lower() for n in NAME.findall("".join(groups))}
            if names & BOILERPLATE_NAMES and not (hint > 0 and names & CONTENT_NAMES):
                hint = min(hint, -5.0) if hint <= 0 else -4.0
            elif names & CONTENT_NAMES:
                hint = hint or 2.0
    return hint


class Marks:
    """Where a page has ends of forms, main parts and paragraphs; looked for once."""

    END, MAIN, PARAGRAPH = (re.compile(x, re.I) for x in ("</form", "<(?:article|main)", "<p"))

    def __init__(self, page: str):
        self.page, self.found = page, None

    def wraps(self, at: int) -> bool:
        """Whether a form is only a shell round the page, as some frameworks make it."""
        if self.found is None:
            self.found = [[m.start() for m in p.finditer(self.page)] for p in (self.END, self.MAIN, self.PARAGRAPH)]
        ends, mains, paragraphs = self.found
        k = bisect_left(ends, at)
        end = ends[k] if k < len(ends) else len(self.page)
        within = lambda places: bisect_left(places, end) - bisect_left(places, at)
        return within(mains) > 0 or within(paragraphs) > 2


def blocks_of(page: str) -> Page:
    """The page's text blocks."""
    out, marks = Page(), Marks(page)
    # open elements: tag, number, region number, combined hint, silent or not, place of the nearest that isn't inline
    stack: list[tuple[str, int, int, float, bool, int]] = [("", 0, 0, 0.0, False, 0)]
    open_tags: Counter = Counter()
    parts: list[str] = []
    linked = 0
    at = 0

    def flush() -> None:
        nonlocal linked
        if parts:
            text = " ".join(html.unescape("".join(parts)).split())
            if text:
                tag, number, region, hint, _, _ = stack[stack[-1][5]]
                out.blocks.append(Block(text, linked, number, region, hint, tag[:1] == "h" and tag[1:].isdigit()))
            parts.clear()
        linked = 0

    def close(place: int) -> None:
        open_tags.subtract([x[0] for x in stack[place:]])
        del stack[place:]

    while at < len(page):
        begin = page.find("<", at)
        if begin < 0:
            begin = len(page)
        if begin > at and not stack[-1][4]:
            parts.append(page[at:begin])
            if open_tags["a"] > 0:
                linked += begin - at
        if begin == len(page):
            break
        m = TOKEN.match(page, begin)
        if m is None:  # a bare "<" is text
            if not stack[-1][4]:
                parts.append("<")
            at = begin + 1
            continue
        at = m.end()
        tag = m[2] or m[5]
        if tag is None:
            continue
        tag, closing, attributes = tag.lower(), m[1] or m[4], m[3] or m[6] or ""
        if tag not in INLINE:
            flush()
        elif tag == "br":
            parts.append(" ")
            continue
        if closing:
            if open_tags[tag] > 0:
                close(next(i for i in range(len(stack) - 1, 0, -1) if stack[i][0] == tag))
            continue
        if tag in VOID:
            continue
        if tag not in INLINE:
            place = stack[-1][5]
            if place and (stack[place][0] == "p" or stack[place][0] in CLOSES.get(tag, ())):
                close(place)
        _, above, region, hint, silent, place = stack[-1]
        out.parent.append(above)
        out.depth.append(out.depth[above] + 1)
        number = len(out.parent) - 1
        own = 0.0 if tag == "form" and marks.wraps(at) else hint_of(tag, attributes, hint > 2)
        if own:
            # content inside a boilerplate region stays boilerplate: an article among the comments is a comment
            region, hint = number, own + hint * (1.3 if own > 0 > hint else 0.5)
        open_tags[tag] += 1
        stack.append((tag, number, region, hint, silent or tag in SILENT, place if tag in INLINE else len(stack)))
        if tag in RAW:
            end = re.compile(rf"</{re.escape(tag)}\b", re.I).search(page, at)
            at = end.start() if end else len(page)
    flush()
    return out


def score(b: Block) -> float:
    """Log-odds that a block is content, from what it says itself."""
    words = b.text.count(" ") + 1
    links = min(1.0, b.linked / max(len(b.text), 1))
    ends = b.text[-1] in ".!?…\"'”»)"
    return -3.0 * links + min(words, 40) / 20 + (0.7 if ends else -0.3) + (1.0 if b.heading else 0.0) - 0.4


def graph_of(page: Page) -> tuple[list[float], list[tuple[int, int, float]]]:
    """Values of the vertices, blocks first and then regions, and the smoothness edges."""
    blocks = page.blocks
    values, edges, last, regions = [score(b) for b in blocks], [], {}, {}
    for i, b in enumerate(blocks):
        if b.hint:
            if b.region not in regions:
                regions[b.region] = len(values)
                values.append(REGION * b.hint)
            edges.append((i, regions[b.region], abs(b.hint)))
        if i:
            a = blocks[i - 1]
            edges.append((i - 1, i, TIE / (1 + 0.5 * page.apart(a.node, b.node)) * (1.0 if a.region == b.region else ACROSS)))
        above = page.parent[b.node]
        if (j := last.get(above)) is not None and j < i - 1:
            edges.append((j, i, PARENT_TIE * (1.0 if blocks[j].region == b.region else ACROSS)))
        last[above] = i
    return values, edges


def cut(unary: list[float], edges: list[tuple[int, int, float]]) -> list[bool]:
    """True for the vertices on the source side of a minimum cut; positive values tie to the source.

    A vertex whose own value outweighs all its edges has its side in every minimum cut; it is settled first and its
    edges become part of its neighbours' values. What is left is solved by augmenting paths.
    """
    n = len(unary)
    near: list[dict[int, float]] = [{} for _ in range(n)]
    for i, j, c in edges:
        near[i][j] = near[i].get(j, 0.0) + c
        near[j][i] = near[j].get(i, 0.0) + c
    value, side = list(unary), [None] * n
    queue = deque(range(n))
    while queue:
        i = queue.popleft()
        if side[i] is None and abs(value[i]) >= sum(near[i].values()):
            side[i] = value[i] > 0
            for j, c in near[i].items():
                value[j] += c if side[i] else -c
                del near[j][i]
                queue.append(j)
            near[i] = {}
    rest = [i for i in range(n) if side[i] is None]
    if rest:
        source, sink = n, n + 1
        flow: dict[int, dict[int, float]] = {i: dict(near[i]) for i in rest} | {source: {}, sink: {}}
        for i in rest:
            a, b = (source, i) if value[i] > 0 else (i, sink)
            flow[a][b] = abs(value[i])
            flow[b].setdefault(a, 0.0)
        while True:
            back, todo = {source: source}, deque([source])
            while todo and sink not in back:
                i = todo.popleft()
                for j, c in flow[i].items():
                    if c > 1e-9 and j not in back:
                        back[j] = i
                        todo.append(j)
            if sink not in back:
                break
            path, j = [], sink
            while j != source:
                path.append((back[j], j))
                j = back[j]
            least = min(flow[i][j] for i, j in path)
            for i, j in path:
                flow[i][j] -= least
                flow[j][i] = flow[j].get(i, 0.0) + least
        for i in rest:
            side[i] = i in back
    return side


def labels_of(page: Page) -> list[bool]:
    """For each block whether it is content."""
    return cut(*graph_of(page))[: len(page.blocks)]


def main_text(page: str | None) -> str:
    found = blocks_of(page or "")
    return " ".join(b.text for b, kept in zip(found.blocks, labels_of(found), strict=True) if kept)


def extract(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """page_id, url, text and n_chars of every page. The url travels behind the id, so nothing is joined."""
    import pyarrow as pa

    from .common import slices, task_memory

    schema = pa.schema([("page_id", pa.int64()), ("url", pa.string()), ("text", pa.string()), ("n_chars", pa.int64())])

    def run(batches):
        with task_memory():
            for part in (p for batch in batches for p in slices(batch)):
                found = [main_text(x) for x in part.column(2).to_pylist()]
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1).cast(pa.string()), pa.array(found, pa.string()), pa.array(map(len, found), pa.int64())], schema=schema)

    columns = [F.col(f"`{id_col}`").cast("long").alias("page_id"), F.col(f"`{url_col}`").cast("string").alias("url"), F.col(f"`{html_col}`").cast("string").alias("html")]
    return pages.select(*columns).mapInArrow(run, "page_id long, url string, text string, n_chars long")
