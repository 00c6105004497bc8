"""Main text of web pages by the maximum-scoring run of words and tags.

A page is a sequence of text runs and tags. Words score positive, tags negative, by weights learnt
from labelled pages; one linear scan finds the contiguous region with the highest sum. The region
is the article, widened to the borders of blocks. Article-like elements only label the pages that
weights are learnt from: in the scan their own tags cost nothing, so marked and unmarked pages give
the same text, and an article may be dealt over several elements.
"""

from __future__ import annotations

import html
import math
import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import thrifty

#: Pages of the labelled sample at most, and code points of a page to be eligible.
TRAIN_PAGES = 500
TRAIN_MAX_CHARS = 200_000

# Elements by kind.
NEVER_CONTENT = frozenset("nav header footer aside form script style noscript template iframe svg canvas button select textarea input dialog menu object embed title head".split())
CONTAINERS = frozenset(["article", "main"])
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
BLOCKS = frozenset("address article aside blockquote body br center dd details dialog div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr html li main menu nav ol option p pre section summary table tbody td tfoot th thead tr ul".split())
UNWANTED = frozenset("ad ads advert adverts advertisement advertisements advertising adsbygoogle sponsor sponsored promo promotion banner nav navbar navigation menu breadcrumb breadcrumbs header footer sidebar sidenav widget notice notices alert cookie cookies consent gdpr popup modal overlay newsletter subscribe signup comment comments commentlist disqus replies respond share sharing social related recommended pagination pager".split())
UNWANTED_ROLES = frozenset("navigation banner contentinfo complementary search form dialog alert alertdialog menu menubar toolbar".split())

_TOKEN = re.compile(
    r"""<!--.*?(?:-->|\Z)                                   # comment
      | <!\[CDATA\[.*?(?:\]\]>|\Z)
      | <(?P<raw>script|style|noscript|template|textarea|title|iframe|xmp)\b(?:[^>"']|"[^"]*"|'[^']*')*>.*?(?:</(?P=raw)\s*[^>]*>|\Z)
      | <(?P<close>/?)(?P<name>[a-zA-Z][^\s/>]*)(?P<rest>(?:[^>"']|"[^"]*"|'[^']*')*)>
      | <[!?/][^>]*(?:>|\Z)
      | </?[a-zA-Z][^>]*(?:>|\Z)                            # quotes that never close
    """,
    re.S | re.I | re.X,
)
_ATTRIBUTE = re.compile(r"""\b(class|id|role|hidden|aria-hidden|itemprop)\s*(?:=\s*(?:"([^"]*)"|'([^']*)'|([^\s>]+)))?""", re.I)
_PART = re.compile(r"[^a-zA-Z0-9]+")


@dataclass
class Node:
    name: str
    key: str
    unwanted: bool
    start: int
    container: bool = False


@dataclass
class Page:
    #: Text runs (decoded) and tags in page order: ("t", text) or ("g", key, is_block).
    items: list[tuple] = field(default_factory=list)
    #: Item ranges of article-like elements.
    containers: list[tuple[int, int]] = field(default_factory=list)


def _described(name: str, rest: str) -> tuple[str, bool, bool]:
    """Weight key of a tag, whether its element is never content, whether it holds the article."""
    unwanted, container, label = name in NEVER_CONTENT, name in CONTAINERS, ""
    if "=" in rest or "hidden" in rest:
        for m in _ATTRIBUTE.finditer(rest):
            attribute, value = m[1].lower(), (m[2] or m[3] or m[4] or "").lower()
            if attribute == "hidden" or attribute == "aria-hidden" and value == "true":
                unwanted = True
            elif attribute == "role":
                unwanted = unwanted or value in UNWANTED_ROLES
                container = container or value in ("main", "article")
            elif attribute == "itemprop":
                container = container or value == "articlebody"
            elif attribute in ("class", "id") and name not in ("html", "body", "article", "main"):
                label = label or value
                unwanted = unwanted or not UNWANTED.isdisjoint(_PART.split(value))
    return f"{name}.{label}" if label else name, unwanted, container


def parse(page: str) -> Page:
    """Items of a page. What lies in an element that is never content is one tag item."""
    out = Page()
    items = out.items
    stack: list[Node] = []
    skipping = 0  # open elements that are never content
    last = 0

    def text(run: str) -> None:
        if not skipping and run:
            items.append(("t", html.unescape(run)))

    def pop() -> None:
        nonlocal skipping
        node = stack.pop()
        if node.unwanted:
            skipping -= 1
        elif node.container and not skipping:
            out.containers.append((node.start, len(items)))

    for m in _TOKEN.finditer(page):
        if m.start() > last:
            text(page[last : m.start()])
        last = m.end()
        raw = m["raw"]
        if raw:
            if not skipping:
                items.append(("g", raw.lower(), False))
            continue
        name = m["name"]
        if not name:
            continue
        name = name.lower()
        if m["close"]:
            if any(n.name == name for n in reversed(stack)):
                while stack[-1].name != name:
                    pop()
                pop()
            if not skipping:
                items.append(("g", name, name in BLOCKS))
            continue
        key, unwanted, container = _described(name, m["rest"])
        # Elements whose end tag may be left out.
        if stack and name in BLOCKS and name not in ("br", "hr"):
            if stack[-1].name == "p" or name == stack[-1].name and name in ("li", "dd", "dt", "option", "tr", "td", "th"):
                pop()
            elif name == "p" or name in ("div", "ul", "ol", "section", "table", "h1", "h2", "h3", "blockquote"):
                for depth in range(len(stack) - 1, -1, -1):
                    if stack[depth].name == "p":
                        while len(stack) > depth:
                            pop()
                        break
                    if stack[depth].name in BLOCKS:
                        break
        if not skipping:
            items.append(("g", key, name in BLOCKS))
        if name in VOID or m["rest"].rstrip().endswith("/") and name not in BLOCKS:
            continue
        stack.append(Node(name, key, unwanted, len(items), container))
        skipping += unwanted
    if last < len(page):
        text(page[last:])
    while stack:
        pop()
    return out


#: Weights where no labelled page says otherwise: a word, a tag of running text, a tag of another key.
WORD_WEIGHT = 1.0
TEXT_TAG_WEIGHT = -0.25
TAG_WEIGHT = -1.5
# Elements of running text.
TEXT_TAGS = frozenset("p h1 h2 h3 h4 h5 h6 b i em strong blockquote pre code br li ul ol dl dt dd figure figcaption".split())


def _weight(key: str, weights: dict[str, float]) -> float:
    known = weights.get(key)
    if known is not None:
        return known
    return TEXT_TAG_WEIGHT if key.partition(".")[0] in TEXT_TAGS else TAG_WEIGHT


def train(pages: list[str]) -> dict[str, float]:
    """Tag weights from labelled pages; the label is what a page's own article elements hold.

    A tag weighs minus the log-odds of lying outside the article, and always costs something, save
    the tags of the label itself.
    """
    inside, outside = Counter(), Counter()
    for page in pages:
        p = parse(page)
        if not p.containers:
            continue
        held = {i for a, b in p.containers for i in range(a, b)}
        for i, item in enumerate(p.items):
            if item[0] == "g":
                (inside if i in held else outside)[item[1]] += 1
    weights = {k: -max(0.25, 4 * (1 + math.log((outside[k] + 1) / (inside[k] + 1)))) for k in inside.keys() | outside.keys()}
    return weights | dict.fromkeys(CONTAINERS, 0.0)


def best_region(page: Page, weights: dict[str, float]) -> tuple[int, int]:
    """Item range with the highest sum of scores; the first of equal ones; (0, 0) without a word."""
    best, best_range = 0.0, (0, 0)
    run, start = 0.0, 0
    for i, item in enumerate(page.items):
        run += len(item[1].split()) * WORD_WEIGHT if item[0] == "t" else _weight(item[1], weights)
        if run <= 0:
            run, start = 0.0, i + 1
        elif run > best:
            best, best_range = run, (start, i + 1)
    return best_range


def snapped(page: Page, start: int, end: int) -> tuple[int, int]:
    """A region widened to the next block tags, so that no block is cut."""
    border = lambda i: page.items[i][0] == "g" and page.items[i][2]
    while start > 0 and not border(start - 1):
        start -= 1
    while end < len(page.items) and not border(end):
        end += 1
    return start, end


def main_text(page: str | None, weights: dict[str, float]) -> str:
    """The article's text: blocks in page order, white space squeezed; empty for null and wordless pages."""
    if not page:
        return ""
    p = parse(page)
    start, end = best_region(p, weights)
    if start == end:
        return ""
    start, end = snapped(p, start, end)
    parts = [i[1] if i[0] == "t" else " " if i[2] else "" for i in p.items[start:end]]
    return " ".join("".join(parts).split())


def training_sample(pages: DataFrame, most: int = TRAIN_PAGES) -> list[str]:
    """About `most` pages that mark an article, chosen by a hash of page_id."""
    known = pages.filter(F.lower("html").contains("<article") | F.lower("html").contains("<main")).filter(F.char_length("html") <= TRAIN_MAX_CHARS)
    n = pages.count()
    share = min(1.0, most / max(n, 1))
    rows = known.filter(F.pmod(F.xxhash64("page_id"), F.lit(1_000_003)) <= int(share * 1_000_003)).select("html").limit(2 * most).toArrow()
    return rows.column("html").to_pylist()


def _extracting(weights):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        w = weights.value
        for batch in batches:
            at = batch.schema.get_field_index
            texts = [main_text(p, w) for p in batch.column(at("html")).to_pylist()]
            yield pa.record_batch(
                [batch.column(at("page_id")), batch.column(at("url")), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], names=["page_id", "url", "text", "n_chars"]
            )

    return run


def extract(pages: DataFrame, weights: dict[str, float] | None = None) -> DataFrame:
    """page_id, url, text, n_chars for each row of pages, from the whole html.

    Null, empty and wordless pages give an empty text. Repeated rows are treated alike; extra
    columns are ignored.
    """
    weights = train(training_sample(pages)) if weights is None else weights
    sent = pages.sparkSession.sparkContext.broadcast(weights)  # one number for each kind of tag
    return pages.select(F.col("page_id").cast("bigint").alias("page_id"), "url", "html").mapInArrow(thrifty(_extracting(sent)), "page_id bigint, url string, text string, n_chars bigint")
