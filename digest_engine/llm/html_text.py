"""Operator 5: main text of web pages by a minimum cut between content and boilerplate.

A page is cut into text blocks at block-level tags. A linear classifier on a block's containers (tag names and words of
class, id and role), link share and length gives two costs, which become the capacities to the terminals; neighbouring
blocks and blocks under one parent get smoothness edges, weaker the further apart they are in the tree. A maximum flow
then separates content from boilerplate. Nodes whose own preference outweighs all their edges are settled beforehand,
which leaves the minimum cut as it is.

Defined cases: null html is empty and gives an empty text; unclosed tags, cut-off pages and unknown references are read
as browsers do; repeated pages are extracted each; other columns are ignored.
"""

from __future__ import annotations

import html as html_lib
import re
from collections import deque
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Element names by role.
BLOCK_TAGS = frozenset("address article aside blockquote body caption center dd details dialog div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 head header hr html legend li main menu nav ol option p pre section select summary table tbody tfoot thead tr ul".split())
VOID_TAGS = frozenset("area base br col embed hr img input link meta param source track wbr".split())
SPACE_TAGS = frozenset("br td th img".split())
RAW_TAGS = "script|style|noscript|template|svg|math|iframe|object|canvas|audio|video|textarea|button|title"
#: What opening a tag closes, if it is the innermost open block.
CLOSES = {"li": {"li", "p"}, "dt": {"dt", "dd", "p"}, "dd": {"dt", "dd", "p"}, "tr": {"tr"}, "option": {"option"}}

TAG_WEIGHT = {"article": 4.0, "main": 3.0, "nav": -9.0, "footer": -9.0, "header": -9.0, "aside": -9.0, "form": -9.0, "menu": -9.0, "head": -9.0, "dialog": -9.0, "select": -9.0, "fieldset": -9.0}
BAD_WORDS = frozenset("ad ads adv advert adverts advertisement advertising sponsor sponsored banner cookie cookies consent gdpr notice notices alert popup modal overlay sidebar side widget menu nav navbar navigation breadcrumb breadcrumbs header masthead footer foot copyright legal comment comments discussion reply replies disqus respond share sharing social related recommended promo promotion newsletter subscribe subscription signup login form search pagination pager toolbar tags hidden".split())
GOOD_WORDS = frozenset("article content post entry story main body text".split())
BAD_WEIGHT, GOOD_WEIGHT = -9.0, 1.0

_TOKEN = re.compile(rf"<!--.*?(?:-->|\Z)|<({RAW_TAGS})\b(?:[^>\"']|\"[^\"]*\"|'[^']*')*>.*?(?:</\1\s*>|\Z)|<(/?)([a-zA-Z][a-zA-Z0-9-]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*)>|<[!?/a-zA-Z][^>]*(?:>|\Z)", re.S | re.I)
_MARKS = re.compile(r"\b(class|id|role|aria-label)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>\"']+))", re.I)
_HIDDEN = re.compile(r"(?:^|\s)hidden(?:\s|=|/|$)|display\s*:\s*none|aria-hidden\s*=\s*[\"']?true", re.I)
_WORD = re.compile(r"[A-Za-z]+")


class Block:
    __slots__ = ("bias", "links", "parent", "path", "tag", "text")

    def __init__(self, text: str, links: int, tag: str, bias: float, path: tuple[int, ...]):
        self.text, self.links, self.tag, self.bias, self.path = text, links, tag, bias, path


def container_weight(tag: str, attributes: str) -> float:
    weight = TAG_WEIGHT.get(tag, 0.0)
    if attributes:
        if _HIDDEN.search(attributes):
            weight += BAD_WEIGHT
        for m in _MARKS.finditer(attributes):
            words = {w.lower() for w in _WORD.findall(re.sub(r"(?<=[a-z])(?=[A-Z])", " ", m[2] or m[3] or m[4] or ""))}
            if words & BAD_WORDS:
                weight += BAD_WEIGHT
            elif words & GOOD_WORDS:
                weight += GOOD_WEIGHT
    return weight


def blocks_of(page: str) -> list[Block]:
    """Text blocks in page order."""
    out: list[Block] = []
    stack: list[tuple[str, float, int]] = [("", 0.0, 0)]  # tag, weight of all containers so far, number of the element
    elements = links = in_link = at = 0
    text: list[str] = []

    def flush() -> None:
        nonlocal links
        if text:
            words = " ".join(html_lib.unescape("".join(text)).split())
            text.clear()
            if words:
                out.append(Block(words, links, stack[-1][0], stack[-1][1], tuple(x[2] for x in stack)))
        links = 0

    for m in _TOKEN.finditer(page):
        if m.start() > at:
            piece = page[at : m.start()]
            text.append(piece)
            if in_link:
                links += len(piece)
        at = m.end()
        tag = m[3]
        if not tag:
            if m[1]:
                text.append(" ")
            continue
        tag = tag.lower()
        if tag == "a":
            in_link = 0 if m[2] else 1
        elif tag in SPACE_TAGS:
            text.append(" ")
        if tag not in BLOCK_TAGS:
            continue
        flush()
        if m[2]:
            for k in range(len(stack) - 1, 0, -1):
                if stack[k][0] == tag:
                    del stack[k:]
                    break
        else:
            while stack[-1][0] in CLOSES.get(tag, {"p"}):
                stack.pop()
            if tag not in VOID_TAGS:
                elements += 1
                stack.append((tag, stack[-1][1] + container_weight(tag, m[4]), elements))
    text.append(page[at:])
    if in_link:
        links += len(page) - at
    flush()
    return out


def preference(b: Block) -> float:
    """The classifier's log odds that a block is content."""
    n = len(b.text)
    share = min(1.0, b.links / n)
    score = b.bias - 4.0 * share + min(n, 400) / 200.0 - 0.5
    if b.tag in ("h1", "h2", "h3", "h4", "h5", "h6", "p", "pre", "blockquote"):
        score += 0.5
    return score


def smoothness(blocks: list[Block]) -> list[tuple[int, int, float]]:
    """Edges (i, j, weight) between neighbours in the page and between the nearest blocks under one parent."""
    edges = []
    last: dict[int, int] = {}
    for j, b in enumerate(blocks):
        if j:
            a = blocks[j - 1].path
            shared = sum(x == y for x, y in zip(a, b.path, strict=False))
            edges.append((j - 1, j, 0.6 * 0.5 ** (len(a) + len(b.path) - 2 * shared - 1)))
        parent = b.path[-2] if len(b.path) > 1 else -1
        i = last.get(parent)
        if i is not None and i != j - 1:
            edges.append((i, j, 0.3))
        last[parent] = j
    return edges


def min_cut(source: list[float], sink: list[float], edges: list[tuple[int, int, float]]) -> list[bool]:
    """Which nodes stay with the source, for capacities from it and to the sink and symmetric edges; ties: the sink."""
    n = len(source)
    gain = [a - b for a, b in zip(source, sink, strict=True)]
    near: list[list[tuple[int, float]]] = [[] for _ in range(n)]
    for i, j, w in edges:
        near[i].append((j, w))
        near[j].append((i, w))
    slack = [sum(w for _, w in x) for x in near]
    label: list[bool | None] = [None] * n
    todo = deque(range(n))
    while todo:
        i = todo.popleft()
        if label[i] is None and abs(gain[i]) > slack[i]:
            label[i] = gain[i] > 0
            for j, w in near[i]:
                if label[j] is None:
                    slack[j] -= w
                    gain[j] += w if label[i] else -w
                    todo.append(j)
    open_nodes = [i for i in range(n) if label[i] is None]
    if open_nodes:
        for i, kept in zip(open_nodes, _max_flow(open_nodes, gain, near, label), strict=True):
            label[i] = kept
    return [bool(x) for x in label]


def _max_flow(nodes: list[int], gain: list[float], near, label) -> list[bool]:
    """Shortest augmenting paths on what is not settled; a node's gain is its one remaining terminal capacity."""
    place = {i: k for k, i in enumerate(nodes)}
    s, t = len(nodes), len(nodes) + 1
    room: list[dict[int, float]] = [{} for _ in range(t + 1)]
    for i, k in place.items():
        if gain[i] > 0:
            room[s][k] = gain[i]
            room[k].setdefault(s, 0.0)
        elif gain[i] < 0:
            room[k][t] = -gain[i]
        for j, w in near[i]:
            if label[j] is None:
                room[k][place[j]] = room[k].get(place[j], 0.0) + w
    while True:
        came = {s: s}
        queue = deque([s])
        while queue and t not in came:
            x = queue.popleft()
            for y, c in room[x].items():
                if c > 1e-9 and y not in came:
                    came[y] = x
                    queue.append(y)
        if t not in came:
            return [k in came for k in range(s)]
        path, y = [], t
        while y != s:
            path.append((came[y], y))
            y = came[y]
        amount = min(room[x][y] for x, y in path)
        for x, y in path:
            room[x][y] -= amount
            room[y][x] = room[y].get(x, 0.0) + amount


def main_text(page: str) -> str:
    blocks = blocks_of(page)
    score = [preference(b) for b in blocks]
    kept = min_cut([max(x, 0.0) for x in score], [max(-x, 0.0) for x in score], smoothness(blocks))
    return "\n\n".join(b.text for b, k in zip(blocks, kept, strict=True) if k)


def extract(pages: DataFrame) -> DataFrame:
    """page_id, url, text, n_chars of every page."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for a in range(0, batch.num_rows, 500):
                part = batch.slice(a, 500)
                texts = [main_text(h or "") for h in part.column(2).to_pylist()]
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array(texts, pa.string()), pa.array(map(len, texts), pa.int64())], names=["page_id", "url", "text", "n_chars"])

    return pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), F.col("html").cast("string").alias("html")).mapInArrow(run, "page_id long, url string, text string, n_chars long")
