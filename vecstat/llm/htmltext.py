"""Main text of web pages: text blocks labelled content or boilerplate by a minimum cut.

The nodes of a page's graph are its text blocks and the elements around them. A block's capacities to the
terminals "content" and "boilerplate" come from a classifier of its text alone: length, share in links and
punctuation. An element's capacities come from what its tag and names say. Smoothness edges
run between neighbouring blocks, the more so the fewer elements lie between them, and between each block
or element and the element around it, so what a container says reaches its blocks over the tree, and
blocks in containers that say nothing agree with their like. The minimum cut is the labelling of least
total cost; on the given pages it turns one in nine of the labels that the blocks' own texts would get.

The classifier labels itself: it is fitted to blocks inside containers that speak for themselves, counted
in cells of like blocks over a bounded sample of pages. Then a page is handled whole and alone, in one
narrow pass.
"""

from __future__ import annotations

import html
import math
import re
from collections import Counter
from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import arrow_pass, free_name
from .logistic import Logistic
from .mincut import min_cut_labels

# Element kinds and name parts of HTML pages.
RAW = "script style noscript template iframe svg canvas title textarea select"
BLOCKS = set("address article aside blockquote body button caption center dd details dialog div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 head header hr html legend li main menu nav ol option p pre section summary table tbody td tfoot th thead tr ul".split())
VOID = set("area base br col embed hr img input link meta param source track wbr".split())
BOILERPLATE_TAGS = set("nav footer aside form menu button dialog fieldset head".split())
CONTENT_TAGS = set("article main".split())
BOILERPLATE_NAMES = set("ad ads advert adverts advertisement banner bio breadcrumb breadcrumbs byline-share comment comments commentlist consent contentinfo cookie cookies copyright disclaimer disqus footer gdpr header login masthead menu modal nav navbar navigation newsletter notice overlay pagination pager popup privacy promo promotion recommended related replies reply respond search share sharing sidebar signup skip social sponsor sponsored subscribe tags teaser toolbar widget complementary alert dialog".split())
CONTENT_NAMES = set("article body-text content entry main post story".split())

TOKEN = re.compile(
    rf"<!--.*?(?:-->|\Z)|<svg\b(?:\"[^\"]*+\"|'[^']*+'|[^>\"'/]|/(?!>))*+/>|<({'|'.join(RAW.split())})\b[^>]*+>.*?(?:</\1\s*+>|\Z)|<(/?)([a-zA-Z][^\s/>]*+)((?:\"[^\"]*+\"|'[^']*+'|[^>\"'])*+)>|<[!?/][^>]*+>",
    re.S | re.I,
)
NAMES = re.compile(r"""\b(?:class|id|role)\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+))""", re.I)
PARTS = re.compile(r"[A-Z]?[a-z]+|[A-Z]+")
MARKS = re.compile(r"[.,;:!?…。、]")
WHOLE = ("", "html", "body")  # elements that tie nothing together
#: Pages that the classifier is fitted on, at most about this many.
FIT_PAGES = 2000
#: Log-odds that a block's text gives at most, and that a speaking element gives for each block in it.
TEXT_MOST, SPEAKS = 2.5, 6.0
#: Smoothness between neighbours, between a block and its element, for each block in a silent element
#: between it and the one around it, and between a speaking element and the one around it.
NEXT_TO, INSIDE, SILENT, SEAM = 0.6, 4.5, 4.5, 0.5
#: Without pages to fit on: weights of log-length, share in links, marks, and the bias.
UNFITTED = (0.9, -4.0, 0.8, -1.6)


@dataclass(slots=True)
class Block:
    """A text with the share of it that is linked and the numbers of the elements around it."""

    text: str
    linked: float
    path: list[int]


@dataclass(slots=True)
class Page:
    """Blocks in order, and for each element that encloses one what it says: 1, 0 or -1."""

    blocks: list[Block]
    says: dict[int, int]


def said_by(tag: str, attributes: str, in_content: bool) -> int:
    """-1 boilerplate, 1 content, 0 neither, from the element alone and whether it lies in content. Of a
    class, id or role like reader-comments every part counts; with-sidebar and the like only describe a
    layout."""
    if tag in BOILERPLATE_TAGS or (tag == "header" and not in_content):
        return -1
    content = tag in CONTENT_TAGS
    if attributes and tag not in ("body", "html"):
        for found in NAMES.finditer(attributes):
            for token in (found[1] or found[2] or found[3] or "").split():
                parts = {p.lower() for p in PARTS.findall(token)} | {token.lower()}
                if parts & {"with", "has", "no"}:
                    continue
                if (parts & BOILERPLATE_NAMES if not content else token.lower() in BOILERPLATE_NAMES) or ("header" in parts and not in_content and not parts & CONTENT_NAMES):
                    return -1
                content = content or bool(parts & CONTENT_NAMES)
    return int(content)


def page_of(page: str) -> Page:
    """The page's text blocks. White space in a block is one space; references are decoded."""
    out = Page([], {})
    stack: list[tuple[str, int]] = [("", 0)]  # tag and number of the element
    says = {0: 0}
    pieces: list[str] = []
    links: list[str] = []
    anchor = number = at = 0

    def flush() -> None:
        text = " ".join(html.unescape("".join(pieces)).split())
        if text:
            linked = len(" ".join(html.unescape(" ".join(links)).split()))
            path = [n for t, n in stack if t not in WHOLE]
            out.blocks.append(Block(text, min(1.0, linked / len(text)), path))
            out.says.update((n, says[n]) for n in path)
        pieces.clear()
        links.clear()

    for m in TOKEN.finditer(page):
        if m.start() > at:
            pieces.append(page[at : m.start()])
            if anchor:
                links.append(pieces[-1])
        at = m.end()
        if m[3] is None:
            continue
        tag = m[3].lower()
        if tag == "br":
            pieces.append(" ")
        elif tag == "a":
            anchor = 0 if m[2] else 1
        elif tag in BLOCKS:
            flush()
            if m[2]:
                for k in range(len(stack) - 1, 0, -1):
                    if stack[k][0] == tag:
                        del stack[k:]
                        break
            elif tag not in VOID:
                if stack[-1][0] == "p" or (tag in ("li", "option", "td", "th", "tr", "dt", "dd") and stack[-1][0] == tag):
                    stack.pop()
                number += 1
                if not m[4].rstrip().endswith("/") or tag != "p":
                    around = [says[n] for _, n in stack]
                    # inside boilerplate nothing is content
                    says[number] = min(0 if -1 in around else 1, said_by(tag, m[4], 1 in around))
                    stack.append((tag, number))
    pieces.append(page[at:])
    flush()
    return out


def features(b: Block) -> tuple[float, float, float]:
    """What the classifier sees of a block, on a grid that many blocks share."""
    return round(4 * math.log1p(len(b.text) / 12)) / 4, round(10 * b.linked) / 10, min(4, len(MARKS.findall(b.text))) / 2


class TextEvidence:
    """Log-odds for content of a block's text: a linear function of its features, within TEXT_MOST."""

    def __init__(self, weights: tuple[float, ...] = UNFITTED):
        self.weights, self.known = weights, {}

    def __getstate__(self):
        return {"weights": self.weights, "known": {}}

    def __call__(self, b: Block) -> float:
        x = features(b)
        if x not in self.known:
            odds = sum(w * v for w, v in zip(self.weights, (*x, 1.0), strict=True))
            self.known[x] = max(-TEXT_MOST, min(TEXT_MOST, odds))
        return self.known[x]


def own_label(b: Block, says: dict[int, int]) -> int:
    """What the innermost speaking element around a block says."""
    return next((says[n] for n in reversed(b.path) if says[n]), 0)


def fit(pages: DataFrame, html_col: str = "html", fit_pages: int = FIT_PAGES) -> TextEvidence:
    """The classifier fitted to about `fit_pages` pages, chosen by a hash of their text; both labels count
    alike. Without blocks of both labels it has the weights UNFITTED."""
    text = F.col(html_col).cast("string")
    n = pages.count()
    some = pages.where(F.pmod(F.xxhash64(text), F.lit(1 << 20)) < math.ceil(fit_pages / max(1, n) * (1 << 20))).select(text)

    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        cells: Counter = Counter()
        for p in map(page_of, filter(None, batch.column(0).to_pylist())):
            cells.update((*features(b), float(y)) for b in p.blocks if (y := own_label(b, p.says)))
        return pa.RecordBatch.from_arrays([*(pa.array([c[i] for c in cells], pa.float64()) for i in range(4)), pa.array(list(cells.values()), pa.int64())], [*"abcy", "n"])

    found = arrow_pass(some, run, "a double, b double, c double, y double, n long").groupBy(*"abcy").agg(F.sum("n").alias("n")).collect()
    found.sort()
    cells = np.array([list(r) for r in found], float).reshape(-1, 5)
    x, y, n_each = cells[:, :3], (cells[:, 3] > 0).astype(float), cells[:, 4]
    if len(set(y)) < 2:
        return TextEvidence()
    of = {k: n_each[y == k].sum() for k in (0.0, 1.0)}
    fitted = Logistic(x, y, n_each * np.where(y == 1, n_each.sum() / of[1.0], n_each.sum() / of[0.0]) / 2, l2=1.0)
    slope = fitted.beta[1:] / fitted.scale
    return TextEvidence((*slope.tolist(), float(fitted.beta[0] - slope @ fitted.mean)))


def graph_of(page: Page, evidence: Callable[[Block], float]) -> tuple[list[float], list[tuple[int, int, float]]]:
    """Log-odds for content of each node, blocks first, and the smoothness edges."""
    blocks, says = page.blocks, page.says
    held = Counter(n for b in blocks for n in b.path)
    node = {n: len(blocks) + i for i, n in enumerate(held)}
    odds, edges, around = [evidence(b) for b in blocks] + [SPEAKS * says[n] * held[n] for n in held], [], {}
    for i, b in enumerate(blocks):
        around.update(zip(b.path[1:], b.path, strict=False))
        if b.path:
            edges.append((i, node[b.path[-1]], INSIDE))
        if i:
            before = blocks[i - 1].path
            shared = sum(x == y for x, y in zip(before, b.path, strict=False))
            edges.append((i - 1, i, NEXT_TO * 2 / (2 + len(before) + len(b.path) - 2 * shared)))
    edges += [(node[outer], node[n], SEAM if says[n] else SILENT * held[n]) for n, outer in around.items()]
    return odds, edges


def labels(page: Page, evidence: Callable[[Block], float]) -> list[bool]:
    """True for the blocks on the content side of the minimum cut."""
    odds, edges = graph_of(page, evidence)
    whole = lambda x: int(1000 * x)
    return min_cut_labels([whole(max(0.0, x)) for x in odds], [whole(max(0.0, -x)) for x in odds], [(a, b, whole(w)) for a, b, w in edges])[: len(page.blocks)]


def main_text(html_text: str, evidence: Callable[[Block], float] | None = None) -> str:
    page = page_of(html_text)
    return "\n".join(b.text for b, keep in zip(page.blocks, labels(page, evidence or TextEvidence()), strict=True) if keep)


def extracted(pages: DataFrame, html_col: str = "html", evidence: TextEvidence | None = None) -> DataFrame:
    """pages' other columns with `text`, the main text, a row for each row of pages. A null or empty page,
    or one without content, has an empty text; rows that repeat are handled each; an empty table gives an
    empty one; a column named text is replaced. `evidence` is fit() of the pages unless given."""
    shared = pages.sparkSession.sparkContext.broadcast(evidence or fit(pages, html_col))
    name = free_name(pages, "_html")
    frame = pages.drop("text") if html_col != "text" else pages
    frame = frame.withColumn(name, F.col(html_col).cast("string")).drop(html_col)
    at = frame.columns.index(name)
    names = [c for c in frame.columns if c != name]
    schema = frame.drop(name).withColumn("text", F.lit("")).schema

    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        texts = [main_text(p, shared.value) if p else "" for p in batch.column(at).to_pylist()]
        return pa.RecordBatch.from_arrays([*(c for i, c in enumerate(batch.columns) if i != at), pa.array(texts, pa.string())], [*names, "text"])

    return arrow_pass(frame, run, schema)
