"""Main text of HTML pages by a minimum cut.

The page is read into blocks, runs of text between block-level tags, each with its chain of
open elements. A log-linear classifier over the chain, link share, length and punctuation
gives the costs of calling a block content or boilerplate; these are the capacities of the edges
to the two terminals. Neighbouring blocks, and consecutive blocks below one container, are tied by
smoothness edges whose weight falls with their distance in the tree. The maximum flow settles
the labels: what the source still reaches is content.

Cases: null and empty pages give an empty text; unclosed and stray tags, comments and quotes are
borne; text outside any element counts as a block; equal rows are extracted each; an empty table
gives no rows; extra columns are ignored. Nothing of a content block is dropped or capped.
"""

from __future__ import annotations

import html
import math
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kshell.llm import common

# Names of HTML elements, by their role.
RAW = frozenset("script style noscript template svg iframe select textarea option datalist head title".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
BLOCK = frozenset(
    "address article aside blockquote body button caption center dd details dialog dir div dl dt fieldset figcaption figure footer form frameset h1 h2 h3 h4 h5 h6 "
    "header hgroup hr html label legend li main menu nav ol p pre section summary table tbody td tfoot th thead tr ul".split()
)
CLOSES = {"p": {"p"}, "li": {"li", "p"}, "dt": {"dt", "dd", "p"}, "dd": {"dt", "dd", "p"}, "tr": {"tr", "td", "th", "p"}, "td": {"td", "th", "p"}, "th": {"td", "th", "p"}, "option": {"option"}}
PARAGRAPH_ENDS = frozenset("address article aside blockquote details div dl fieldset figure footer form h1 h2 h3 h4 h5 h6 header hr main menu nav ol pre section table ul".split())
#: Weights of elements and of words in class, id and role, in favour of content.
ELEMENT = {"nav": -6.0, "footer": -6.0, "aside": -5.0, "form": -5.0, "menu": -5.0, "button": -5.0, "dialog": -4.0, "fieldset": -4.0, "label": -3.0, "header": -3.0, "address": -1.0, "article": 3.5, "main": 3.0, "p": 0.8, "pre": 0.8, "blockquote": 0.6, "h1": 0.8, "h2": 0.4, "h3": 0.4, "li": -0.4, "td": -0.2}
NAMES = (
    (re.compile(r"(?:^|[\s_-])(?:ad|ads|adv|advert\w*|adsense|adbox|banner|promo\w*|sponsor\w*|dfp)(?:$|[\s_\d-])"), -6.0),
    (re.compile(r"(?:^|[\s_-])(?:comments?|replies|reply|disqus|discussion|respond|commentlist)(?:$|[\s_\d-])"), -7.0),
    (re.compile(r"(?:^|[\s_-])(?:nav\w*|menu\w*|breadcrumbs?|toolbar|tabs|pagination|pager|toc|skip\w*)(?:$|[\s_\d-])"), -6.0),
    (re.compile(r"(?:^|[\s_-])(?:foot\w*|copyright|colophon|legal|imprint|contentinfo)(?:$|[\s_\d-])"), -6.0),
    (re.compile(r"(?:^|[\s_-])(?:head|header|masthead|topbar|site-title|logo)(?:$|[\s_\d-])"), -3.5),
    (re.compile(r"(?:^|[\s_-])(?:side\w*|aside|widget\w*|related\w*|recommend\w*|popular|trending|complementary|rail|more-\w+)(?:$|[\s_\d-])"), -5.0),
    (re.compile(r"(?:^|[\s_-])(?:cookie\w*|consent|gdpr|notice\w*|alert\w*|popup|modal|overlay|newsletter|subscri\w*|signup|sign-up|login|paywall|disclaimer)(?:$|[\s_\d-])"), -6.0),
    (re.compile(r"(?:^|[\s_-])(?:share|sharing|social\w*|follow|tags|search\w*|author-box|hidden)(?:$|[\s_\d-])"), -5.0),
    (re.compile(r"(?:^|[\s_-])(?:article\w*|content|main|post|entry\w*|story\w*|body|text|prose)(?:$|[\s_\d-])"), 2.0),
)
TAG = re.compile(r"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*(?:>|\Z)|<(/?)([a-zA-Z][^\s/>]*)((?:\"[^\"]*\"|'[^']*'|[^'\">])*+)>|<(/?)([a-zA-Z][^\s/>]*)([^>]*)(?:>|\Z)", re.S)
ATTRIBUTE = re.compile(r"(?:^|\s)(class|id|role)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+))", re.I)
#: An element that isn't shown; its weight, and the weight from which on the names of an inline element make it a block of its own.
UNSEEN = re.compile(r"(?:^|\s)(?:hidden(?=[\s=/]|$)|aria-hidden\s*=\s*[\"']?true|style\s*=\s*(?:\"[^\"]*|'[^']*)display\s*:\s*none)", re.I)
HIDDEN, APART = -9.0, -5.0
SPACE = re.compile(r"\s+")
BLOCKISH = re.compile(r"[.!?;:,。，]")


def named_weight(attributes: str) -> float:
    """What class, id, role and being hidden say about an element."""
    own = 0.0
    if attributes:
        for name in ATTRIBUTE.finditer(attributes):
            value = (name[2] or name[3] or name[4] or "").lower()
            own += sum(w for pattern, w in NAMES if pattern.search(value))
        if UNSEEN.search(attributes):
            own += HIDDEN
    return own


class Node:
    """An open element: its tag, the sum of the weights down to it, its depth, and how many elements of the same name are open
    within it (of an inline element alone, so that its own end tag is known)."""

    __slots__ = ("depth", "inside", "inline", "parent", "tag", "weight", "within")

    def __init__(self, tag: str, attributes: str, parent: Node | None):
        self.tag, self.parent = tag, parent
        self.depth = parent.depth + 1 if parent else 0
        self.inside = bool(parent and parent.inside) or tag in ("article", "main")
        own = ELEMENT.get(tag, 0.0)
        if tag == "header" and self.inside:
            own = 0.0  # an article's own heading
        self.inline, self.within = tag not in BLOCK, 0
        own += named_weight(attributes)
        self.weight = own + (parent.weight if parent else 0.0)


def blocks_of(page: str) -> list[list]:
    """[text, characters in links, node] of each block, in page order."""
    root = node = Node("", "", None)
    out: list[list] = []
    held: list[str] = []
    at = links = anchor = 0

    def flush() -> None:
        nonlocal links
        if held:
            text = SPACE.sub(" ", html.unescape("".join(held))).strip()
            if text:
                out.append([text, links, node])
            held.clear()
        links = 0

    while at < len(page):
        m = TAG.search(page, at)
        if m is None:
            held.append(page[at:])
            break
        if m.start() > at:
            held.append(page[at : m.start()])
            if anchor:
                links += m.start() - at
        at = m.end()
        tag = m[2] or m[5]
        if not tag:
            if m[0].startswith("<![CDATA["):
                held.append(m[0][9:].removesuffix("]]>").replace("&", "&amp;"))
            continue
        tag = tag.lower()
        closing, attributes = m[1] or m[4], m[3] or m[6] or ""
        if tag in RAW and not closing:
            if tag == "head":
                continue
            if attributes.endswith("/") and tag in ("svg", "iframe"):
                continue
            end = re.compile(rf"</{tag}(?=[\s/>])[^>]*>", re.I).search(page, at)
            at = end.end() if end else len(page)
            held.append(" ")
            continue
        if tag == "br":
            held.append(" ")
        if tag in VOID:
            if tag == "hr":
                flush()
            continue
        if tag == "a":
            anchor = 0 if closing else 1
            continue
        if tag not in BLOCK:
            # an inline element of boilerplate is a block of its own, all others are part of theirs
            up = node
            while up.inline and up is not root and up.tag != tag:
                up = up.parent
            mine = up.inline and up is not root
            if not closing and not attributes.endswith("/") and named_weight(attributes) <= APART:
                flush()
                node = Node(tag, attributes, node)
            elif mine and not closing:
                up.within += 1
            elif mine and up.within:
                up.within -= 1
            elif mine:
                flush()
                node = up.parent
            continue
        flush()
        if closing:
            up = node
            while up is not root and up.tag != tag:
                up = up.parent
            if up is not root:
                node = up.parent
        else:
            ends = CLOSES.get(tag) or (("p",) if tag in PARAGRAPH_ENDS else ())
            while node.tag in ends:
                node = node.parent
            node = Node(tag, attributes, node)
    flush()
    return out


def content_logit(text: str, links: int, node: Node) -> float:
    """Log odds of a block being content."""
    n = len(text)
    marks = len(BLOCKISH.findall(text))
    return node.weight - 0.8 + 0.45 * min(math.log1p(n), 7.0) + (0.8 if marks >= 2 else 0.3 if marks else -0.4) - 4.0 * min(1.0, links / n)


def tree_distance(a: Node, b: Node) -> int:
    steps = 0
    while a is not b:
        if a.depth >= b.depth:
            a = a.parent
        else:
            b = b.parent
        steps += 1
    return steps


def minimum_cut(source: list[float], sink: list[float], edges: dict[tuple[int, int], float]) -> list[bool]:
    """Sides of a minimum cut, True for the source's, by augmenting paths. ``edges`` hold both ways."""
    n = len(source)
    # What flows straight through a node is cancelled first; each has a surplus or a lack then.
    excess = [s - t for s, t in zip(source, sink, strict=True)]
    near: list[dict[int, float]] = [{} for _ in range(n)]
    for (i, j), w in edges.items():
        near[i][j] = near[i].get(j, 0.0) + w
        near[j][i] = near[j].get(i, 0.0) + w
    reach = [False] * n
    for start in range(n):
        while excess[start] > 1e-9:
            came, queue, end = {start: start}, [start], -1
            for x in queue:
                if excess[x] < -1e-9:
                    end = x
                    break
                for y, c in near[x].items():
                    if c > 1e-9 and y not in came:
                        came[y] = x
                        queue.append(y)
            if end < 0:
                break
            flow, x = min(excess[start], -excess[end]), end
            while x != start:
                flow, x = min(flow, near[came[x]][x]), came[x]
            x = end
            while x != start:
                near[came[x]][x] -= flow
                near[x][came[x]] = near[x].get(came[x], 0.0) + flow
                x = came[x]
            excess[start] -= flow
            excess[end] += flow
    todo = [i for i in range(n) if excess[i] > 1e-9]
    for i in todo:
        reach[i] = True
    while todo:
        x = todo.pop()
        for y, c in near[x].items():
            if c > 1e-9 and not reach[y]:
                reach[y] = True
                todo.append(y)
    return reach


def labels(blocks: list[list]) -> list[bool]:
    logits = [content_logit(*b) for b in blocks]
    soft = lambda x: max(x, 0.0) + math.log1p(math.exp(-abs(x)))
    # Called boilerplate, a block costs -log(1 - p); called content, -log p.
    source, sink = [soft(x) for x in logits], [soft(-x) for x in logits]
    edges: dict[tuple[int, int], float] = {}
    last: dict[int, int] = {}
    for i, (_, _, node) in enumerate(blocks):
        if i:
            edges[i - 1, i] = 1.6 / (1 + tree_distance(blocks[i - 1][2], node)) ** 1.5
        holder = id(node.parent)
        if last.get(holder, i - 1) < i - 1:
            edges[last[holder], i] = 0.5
        last[holder] = i
    return minimum_cut(source, sink, edges)


def main_text(page: str | None) -> str:
    """The content blocks of a page, joined by one space."""
    if not page:
        return ""
    blocks = blocks_of(page)
    return " ".join(b[0] for b, keep in zip(blocks, labels(blocks), strict=True) if keep)


def extract(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """(page_id, url, text, n_chars) of every page."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, 500):
                part = batch.slice(at, 500)
                texts = [main_text(x.as_py()) for x in part.column("html")]
                yield pa.RecordBatch.from_arrays([part.column("page_id"), part.column("url"), pa.array(texts, pa.string()), pa.array([len(x) for x in texts], pa.int64())], ["page_id", "url", "text", "n_chars"])

    rows = common.bound_batches(pages).select(F.col(id_col).cast("long").alias("page_id"), F.col(url_col).cast("string").alias("url"), F.col(html_col).cast("string").alias("html"))
    return rows.mapInArrow(run, "page_id bigint, url string, text string, n_chars bigint")
