"""Main text of web pages by minimum-cut labelling.

The page is cut into text blocks at block-level tags. A classifier's costs of calling a block content
or boilerplate become its capacities from the source and to the sink; blocks that follow one another
and blocks with the same parent element are joined by smoothness edges. The minimum cut, found by
maximum flow, separates content from boilerplate, and nothing overrules it. The classifier's features
are the elements around the block, its length, its share of link text and its punctuation.

What surrounds a block counts by degrees. Named parts of a page (nav, footer, dialog, menu, buttons,
hidden elements, the page's header, asides outside the article) are boilerplate for certain, as are
forms and elements whose class or id says so (sidebar, comments, adverts, ...). Such a word does not
count where it cannot mean that: on the body or an element with all running text of the page, on a
form around the whole page, on a heading, or around the page's only article or main element. On a
paragraph or quotation within the article it is a cost only, as an aside there is. Headers, quotations,
figures, formulas, drawings' labels and fallback content of an article are text of it. Scripts, styles,
comments and markup never become text.

The logistic weights of length, links and punctuation are trained on a bounded sample of pages
(some ``SAMPLE_PAGES`` of up to ``SAMPLE_PAGE_CHARS``, by hash), whose blocks the surrounding elements label
where they are explicit.

A page with nothing but boilerplate, null or empty html give an empty text. Character references are
decoded, white space within a block becomes one space, blocks are joined by blank lines, and nothing is
shortened or capped. Repeated rows are extracted alike; extra columns are ignored.
"""

from __future__ import annotations

import html as html_lib
import re
from collections.abc import Iterator
from dataclasses import dataclass
from operator import mul

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tierfold.llm import common

SAMPLE_PAGES = 400
SAMPLE_PAGE_CHARS = 1 << 16
#: Elements by their part in a page.
RAW = frozenset("script style template iframe canvas textarea select option title annotation annotation-xml metadata desc".split())
BLOCKS = frozenset(
    "address article aside blockquote body button caption center dd details dialog dir div dl dt fieldset figcaption figure footer form frameset h1 h2 h3 h4 h5 h6 "
    "head header hgroup hr html legend li main menu nav noscript object ol p pre search section summary table tbody td tfoot th thead tr ul".split()
)
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
FOREIGN = frozenset("svg math".split())
REGIONS = frozenset("article main".split())
FIRM_TAGS = frozenset("nav footer button dialog menu search".split())
CONTENT_WORDS = frozenset("article content post entry story body main text".split())
BOILER_WORDS = frozenset(
    "ad ads advert advertisement banner promo sponsor sponsored nav navbar navigation menu breadcrumb breadcrumbs footer header masthead sidebar aside related recommended "
    "cookie cookies consent notice popup modal newsletter subscribe signup login share social comment comments commentlist respond replies disqus widget pagination pager toolbar".split()
)
#: Of these, those that hold for a paragraph or quotation of the article too, and those of readers' comments.
ADVERT_WORDS = frozenset("ad ads advert advertisement promo sponsor sponsored cookie cookies consent newsletter subscribe signup login share social pagination pager".split())
COMMENT_WORDS = frozenset("comment comments commentlist respond replies disqus".split())
BOILER_ROLES = frozenset("navigation banner contentinfo complementary search form dialog alert menu menubar".split())
QUOTE_WORDS = frozenset("pull pullquote quote callout epigraph".split())
HEADINGS = frozenset("h1 h2 h3 h4 h5 h6".split())
LEAVES = HEADINGS | frozenset("p li dt dd td th pre blockquote figcaption".split())
TEXTUAL = HEADINGS | frozenset("p blockquote pre figure figcaption table tbody tr td th dt dd".split())
#: An opening of one of these ends an open element of the same group, as pages often leave them open.
CLOSES = {"p": "p", "li": "li", "dt": "dd", "dd": "dd", "tr": "tr", "td": "td", "th": "td"}
#: A quotation mark opens a value right after an equals sign only; one that never closes is no value.
_TAG = re.compile(r"<(/?)([A-Za-z][A-Za-z0-9:_-]*)((?:[^>=]++|=\s*+(?:\"[^\"]*\"|'[^']*'|(?![\"'])[^\s>]*+))*+)>")
_LOOSE_TAG = re.compile(r"<(/?)([A-Za-z][A-Za-z0-9:_-]*)([^>]*)>")
_ATTR = re.compile(r"(?<![^\s\"'/])(class|id|role|hidden|aria-hidden|style)(?:\s*=\s*(\"[^\"]*\"|'[^']*'|[^\s\"'>]+))?(?=[\s/]|$)", re.I)
_NAME = re.compile(r"[a-z]+")
_NEXT = re.compile(r"<(?=[!/?A-Za-z])")
_UNSEEN = re.compile(r"display\s*:\s*none|visibility\s*:\s*hidden")
PROSE_WORDS = 8


@dataclass
class Block:
    text: str
    parent: int  # number of the element that holds it and its siblings
    held: bool  # within an element that is boilerplate for certain
    lean: float  # what the elements around it add to its being content
    link: int  # characters within links
    heading: bool
    element: int = 0
    article: bool = False


#: Why an element is boilerplate: it is not, by a word or form that an article within outweighs, for certain.
FREE, LIFTABLE, FIRM = range(3)


@dataclass
class Element:
    tag: str
    parent: int
    firm: bool = False
    region: bool = False
    quote: bool = False
    boiler: frozenset[str] = frozenset()
    content: bool = False
    prose: int = 0  # blocks of running text within
    regions: int = 0  # articles and mains within


def _element(tag: str, attributes: str, parent: int) -> Element:
    """What an opening tag says of its element."""
    out = Element(tag, parent, firm=tag in FIRM_TAGS, region=tag in REGIONS, quote=tag == "blockquote")
    for m in _ATTR.finditer(attributes) if attributes else ():
        name, value = m[1].lower(), (m[2] or "").strip("\"'").lower()
        if name in ("class", "id"):
            names = frozenset(_NAME.findall(value))
            out.quote |= bool(names & QUOTE_WORDS)
            if not names & CONTENT_WORDS:
                out.boiler |= names & BOILER_WORDS
            elif not names & BOILER_WORDS:
                out.content = True
        elif name == "role":
            out.firm |= value in BOILER_ROLES
            out.region |= value in REGIONS
        elif name == "hidden" or name == "aria-hidden" and value == "true" or name == "style" and _UNSEEN.search(value):
            out.firm = True
    return out


def blocks_of(page: str) -> list[Block]:
    """The page's text blocks in order, with what their elements say of them."""
    blocks, elements = parsed(page)
    weigh(blocks, elements)
    return blocks


def parsed(page: str) -> tuple[list[Block], list[Element]]:
    """Blocks and elements. Reads forward only; unclosed comments, tags and elements are borne."""
    out: list[Block] = []
    elements = [Element("", 0)]
    stack = [0]
    text: list[str] = []
    link = links = foreign = 0
    open_count: dict[str, int] = {}
    no_end: set[str] = set()
    at, n = 0, len(page)

    def end_block() -> None:
        nonlocal link
        raw = "".join(text)
        joined = " ".join((html_lib.unescape(raw) if "&" in raw else raw).split())
        text.clear()
        if joined:
            top = elements[stack[-1]]
            parent = stack[-2] if top.tag in LEAVES else stack[-1]
            out.append(Block(joined, parent, False, 0.0, min(link, len(joined)), top.tag in HEADINGS or elements[parent].tag in HEADINGS, stack[-1]))
        link = 0

    def close_to(depth: int) -> None:
        for k in stack[depth:]:
            open_count[elements[k].tag] -= 1
        del stack[depth:]

    while at < n:
        m = _NEXT.search(page, at)
        start = m.start() if m else n
        if start > at:
            piece = page[at:start]
            text.append(piece)
            link += len(piece) * (links > 0)
        if start == n:
            break
        if page.startswith("<!--", start):
            end = page.find("-->", start + 4)
            if end < 0:
                break  # an unclosed comment runs to the end of the page
            at = end + 3
            continue
        tag = _TAG.match(page, start) or _LOOSE_TAG.match(page, start)
        if not tag:
            end = page.find(">", start)
            if end < 0:
                break  # so does an unclosed tag
            at = end + 1
            continue
        at, name = tag.end(), tag[2].lower()
        closing = bool(tag[1])
        if name in RAW:
            if not closing and not tag[3].endswith("/"):
                end = re.compile(rf"</{name}\s*>", re.I).search(page, at) if name not in no_end else None
                if end:
                    at = end.end()
                else:
                    no_end.add(name)
                    if name in ("script", "style"):
                        break
            continue
        if name in FOREIGN:
            foreign = max(0, foreign + (-1 if closing else 0 if tag[3].endswith("/") else 1))
            text.append(" ")
            continue
        if name not in BLOCKS:
            if name == "a":
                links = 0 if closing else 1
            elif name in ("br", "img") or foreign:
                text.append(" ")
            continue
        end_block()
        links = foreign = 0
        if closing:
            if open_count.get(name):
                depth = len(stack) - 1
                while elements[stack[depth]].tag != name:
                    depth -= 1
                close_to(depth)
            continue
        if name in VOID or tag[3].endswith("/"):
            continue
        group, top = CLOSES.get(name), elements[stack[-1]].tag
        if top == "p" or group and CLOSES.get(top) == group:
            close_to(len(stack) - 1)
        elements.append(_element(name, tag[3], stack[-1]))
        stack.append(len(elements) - 1)
        open_count[name] = open_count.get(name, 0) + 1
    end_block()
    return out, elements


ARTICLE, NAMED, ASIDE, WORDED, FALLBACK = 6.0, 2.0, -5.0, -1.5, -3.0


def weigh(blocks: list[Block], elements: list[Element]) -> None:
    """Set each block's ``held``, ``lean`` and ``article`` from the elements around it."""
    for b in blocks:
        elements[b.element].prose += b.text.count(" ") + 1 >= PROSE_WORDS and 2 * b.link < len(b.text)
    for e in reversed(elements[1:]):  # children come after their parents
        elements[e.parent].prose += e.prose
        elements[e.parent].regions += e.regions + e.region
    marks = _marks(elements, False)
    if not any(marks[b.element][1] and not marks[b.element][0] for b in blocks):
        marks = _marks(elements, True)
    for b in blocks:
        why, b.article, b.lean = marks[b.element]
        b.held = why != FREE


def _marks(elements: list[Element], lift: bool) -> list[tuple[int, bool, float]]:
    """Per element why it is boilerplate, whether it is in an article, and its lean; top down.

    With ``lift`` an article outweighs forms and words around it: there is no other on the page.
    """
    every = elements[0].prose
    marks = [(FREE, False, 0.0)]
    for e in elements[1:]:
        why, article, lean = marks[e.parent]
        words = e.boiler
        if e.tag in ("html", "body") or e.tag in HEADINGS or e.tag == "header" and article:
            words = frozenset()
        if e.prose and e.prose == every and not words & COMMENT_WORDS:
            words = frozenset()  # all that could be the article lies within
        whole_form = e.tag == "form" and e.prose > 1 and 5 * e.prose >= 4 * every
        if e.firm or e.tag == "aside" and not article:
            why = FIRM
        elif why == FREE and (e.tag == "form" and not whole_form or e.tag == "header" and not article):
            why = LIFTABLE
        elif why == FREE and words:
            if article and e.tag in TEXTUAL and not words & ADVERT_WORDS:
                lean += WORDED
            else:
                why = LIFTABLE
        if e.region and (not words or lift):
            if why == LIFTABLE and lift:
                why = FREE
            article = article or why == FREE
        if e.tag == "aside" and article and not e.quote:
            lean += ASIDE
        if e.tag == "noscript" and not article:
            lean += FALLBACK
        if e.content and not article:
            lean = min(2 * NAMED, lean + NAMED)
        marks.append((why, article, lean))
    return marks


# --- costs ----------------------------------------------------------------------


def features(b: Block) -> tuple[float, ...]:
    n = len(b.text)
    words = b.text.count(" ") + 1
    return (1.0, min(words, 60) / 20.0, b.link / n, float(b.text[-1] in ".!?:;\"'»”…"), float(words < 4), float(b.heading))


#: Costs before any training, and what training is drawn to where the sample says nothing.
PRIOR = np.array([-0.5, 1.5, -3.0, 1.0, -0.7, 0.6])


def train(pages: list[str], ridge: float = 0.05) -> np.ndarray:
    """Logistic weights from blocks that explicit elements label as content or boilerplate."""
    rows, labels = [], []
    for page in pages:
        for b in blocks_of(page):
            if b.held or b.article:
                rows.append(features(b))
                labels.append(0.0 if b.held else 1.0)
    w = PRIOR.copy()
    if not rows or len(set(labels)) < 2:
        return w
    x, y = np.array(rows), np.array(labels)
    share = np.where(y > 0, 0.5 / y.sum(), 0.5 / (len(y) - y.sum()))
    for _ in range(25):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        hess = (x * (share * np.maximum(p * (1 - p), 1e-6))[:, None]).T @ x + ridge * np.eye(x.shape[1])
        w = w + np.linalg.solve(hess, x.T @ (share * (y - p)) - ridge * (w - PRIOR))
    return w


HOLD = 1e6
FOLLOW, SIBLING = 0.8, 0.6
#: Leans of unlinked text on a page without an article, and of what stands outside of one that has most text, or less.
PLAIN, OUTSIDE, ASTRAY = 1.5, -6.0, -2.0


def capacities(blocks: list[Block], weights: np.ndarray) -> list[float]:
    """Cost of calling each block boilerplate minus the cost of calling it content."""
    w = weights.tolist()
    size = lambda some: sum(len(b.text) - b.link for b in some if not b.held)
    within, every = size([b for b in blocks if b.article]), size(blocks)
    elsewhere = None if not any(b.article and not b.held for b in blocks) else OUTSIDE if 2 * within >= every else ASTRAY
    out = []
    for b in blocks:
        score = max(-4.0, min(4.0, sum(map(mul, w, features(b)))))
        if b.held:
            out.append(-HOLD)
        elif b.article:
            out.append(score + ARTICLE + b.lean)
        elif elsewhere is None:
            out.append(score + b.lean + PLAIN * (3 * b.link < len(b.text)))
        else:
            out.append(score + b.lean + elsewhere)
    return out


class Flow:
    """Maximum flow by shortest augmenting levels, on arrays; finds the minimum cut's source side."""

    def __init__(self, n: int):
        self.n = n
        self.to: list[int] = []
        self.room: list[float] = []
        self.out: list[list[int]] = [[] for _ in range(n)]

    def edge(self, a: int, b: int, room: float, back: float = 0.0) -> None:
        self.out[a].append(len(self.to))
        self.to.append(b)
        self.room.append(room)
        self.out[b].append(len(self.to))
        self.to.append(a)
        self.room.append(back)

    def _levels(self, s: int) -> list[int]:
        level = [-1] * self.n
        level[s] = 0
        queue = [s]
        for a in queue:
            for e in self.out[a]:
                if self.room[e] > 1e-9 and level[self.to[e]] < 0:
                    level[self.to[e]] = level[a] + 1
                    queue.append(self.to[e])
        return level

    def source_side(self, s: int, t: int) -> list[bool]:
        to, room, out = self.to, self.room, self.out
        while (level := self._levels(s))[t] >= 0:
            nxt = [0] * self.n
            path: list[int] = []
            a = s
            while True:
                if a == t:
                    least = min(room[e] for e in path)
                    for e in path:
                        room[e] -= least
                        room[e ^ 1] += least
                    keep = next(i for i, e in enumerate(path) if room[e] <= 1e-9)
                    a = to[path[keep] ^ 1]
                    del path[keep:]
                    continue
                edges = out[a]
                while nxt[a] < len(edges):
                    e = edges[nxt[a]]
                    if room[e] > 1e-9 and level[to[e]] == level[a] + 1:
                        break
                    nxt[a] += 1
                if nxt[a] < len(edges):
                    path.append(edges[nxt[a]])
                    a = to[edges[nxt[a]]]
                elif path:
                    level[a] = -1
                    a = to[path.pop() ^ 1]
                else:
                    break
        return [x >= 0 for x in self._levels(s)]


def content_blocks(blocks: list[Block], weights: np.ndarray) -> list[bool]:
    """The minimum cut's source side: smooth along the page and among siblings. Held blocks never are."""
    if not blocks:
        return []
    lean = capacities(blocks, weights)
    if all(x > 0 for x in lean) or all(x <= 0 for x in lean):
        return [x > 0 for x in lean]  # cutting no edge and paying nothing is already minimal
    n = len(blocks)
    flow = Flow(n + 2)
    s, t = n, n + 1
    last_of: dict[int, int] = {}
    for i, (b, x) in enumerate(zip(blocks, lean, strict=True)):
        flow.edge(*((s, i) if x > 0 else (i, t)), abs(x))
        if i:
            flow.edge(i - 1, i, FOLLOW, FOLLOW)
        before = last_of.get(b.parent, -1)
        if 0 <= before < i - 1:
            flow.edge(before, i, SIBLING, SIBLING)
        last_of[b.parent] = i
    return flow.source_side(s, t)[:n]


def main_text(page: str | None, weights: np.ndarray) -> str:
    if not page:
        return ""
    blocks = blocks_of(page)
    return "\n\n".join(b.text for b, keep in zip(blocks, content_blocks(blocks, weights), strict=True) if keep)


# --- on Spark -------------------------------------------------------------------


def learn(pages: DataFrame, bound: int = SAMPLE_PAGES) -> np.ndarray:
    """Weights from the blocks of up to ``bound`` pages, those of the smallest hashes.

    A share of the pages that holds some more than ``bound`` goes by its hash first, so that no task
    sends more pages to the driver than the few that its part of that share has.
    """
    place = F.pmod(F.xxhash64("page_id", "url"), F.lit(1 << 30))
    share = min(1.0, (1.2 * bound + 100) / max(1, pages.count()))
    some = pages.where((place < int(share * (1 << 30))) & F.length("html").between(1, SAMPLE_PAGE_CHARS))
    rows = some.orderBy(place, "page_id").select("html").limit(bound).collect()
    return train(sorted(r["html"] for r in rows))


def extract(pages: DataFrame, weights: np.ndarray) -> DataFrame:
    """Per row: page_id, url and the main text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in common.slices(batches, "html"):
            texts = [main_text(p, weights) for p in batch.column("html").to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column("page_id"), batch.column("url"), pa.array(texts, pa.string())], ["page_id", "url", "text"])

    common.bound_batches(pages.sparkSession)
    return pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), F.col("html").cast("string").alias("html")).mapInArrow(common.lean(run), "page_id long, url string, text string")


def op5_extract(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The main text of every page."""
    pages = common.table(spark, sf_dir, "pages", "page_id", "url", "html")
    return extract(pages, learn(pages)).withColumn("n_chars", F.length("text").cast("long"))
