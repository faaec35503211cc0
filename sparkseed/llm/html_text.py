"""Main text of a web page by line-block distribution.

The page is stripped to text blocks (one per block element, in page order); blocks of non-content
elements (scripts, styles, menus, forms, notices, adverts, comments ...) vanish with their markup, but
those that only a class, id, role or style marks stay if they hold most of the page's plain text and no
unmarked article is there. The text lengths, without link text, are summed over sliding windows of ``window`` blocks. A surge point is
where that sum rises over ``threshold``, the dive point where it falls back; the text between all surge
and dive points, and what lies between two such regions, is the core unless it is mostly links. Articles (outermost article or main elements) that the core reaches are
taken whole, so short paragraphs at either end stay. Text outside of them is left out only where one of
them holds as much of the core as all text outside.

Defined results: null or empty html gives an empty text; a page without any region over the threshold
gives the article's blocks, or without an article all blocks that aren't mostly links; unclosed elements
end with the page; very long pages cost linear time.
"""

from __future__ import annotations

import html as _html
import re
from collections import Counter
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import bounded_batches, give_back

WINDOW = 3
THRESHOLD = 86

#: Elements whose whole content is no text.
SKIPPED = frozenset("head script style noscript template svg math iframe object canvas button select textarea audio video map".split())
#: Elements marked by their name as no part of the article.
DROPPED = frozenset("nav footer aside form dialog menu".split())
#: Elements that begin and end a text block.
BLOCKS = frozenset("address article blockquote body caption center dd details div dl dt fieldset figcaption figure h1 h2 h3 h4 h5 h6 header hgroup hr html legend li main ol p pre section summary table tbody td tfoot th thead tr ul".split())
#: Open elements that the begin of one ends, innermost first; of other blocks, a paragraph.
ENDS = {"li": ("p", "li"), "dt": ("p", "dd", "dt"), "dd": ("p", "dd", "dt"), "td": ("p", "td", "th"), "th": ("p", "td", "th"), "tr": ("p", "td", "th", "tr"), **{x: ("p", "td", "th", "tr", "thead", "tbody", "tfoot") for x in ("thead", "tbody", "tfoot")}}
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
#: Words of a class, id or role that mark an element as no part of the article.
MARKS = frozenset(
    "ad ads adv advert advertisement adverts advertising adsense banner sponsor sponsored promo promotion sidebar comment comments disqus replies respond cookie cookies consent gdpr "
    "notice notices notification alert popup modal overlay newsletter subscribe subscription menu nav navbar navigation breadcrumb breadcrumbs footer topbar masthead share sharing social "
    "related recommended pagination pager login signin signup search toolbar complementary contentinfo widget skip".split()
)
#: Raw text elements: markup inside them is not markup.
_TAG = re.compile(r"<!--.*?(?:-->|$)|<(script|style|textarea|noscript|template|iframe)\b[^>]*>.*?(?:</\1\s*>|$)|<[!?][^>]*>|<(/?)([a-zA-Z][a-zA-Z0-9:-]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*)>", re.S | re.I)
_ATTR = re.compile(r"\b(class|id|role)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+))", re.I)
_HIDDEN = re.compile(r"(?:^|\s)hidden(?:\s|=|/|$)|display\s*:\s*none", re.I)


def _marked(attrs: str) -> bool:
    """Whether a whole class, id or role is a mark, or made of marks only (``ad-banner``)."""
    if not attrs.strip():
        return False
    for m in _ATTR.finditer(attrs):
        for token in (m[2] or m[3] or m[4] or "").lower().split():
            parts = [x for x in re.split(r"[^a-z0-9]+", token) if x]
            if parts and MARKS.issuperset(parts):
                return True
    return bool(_HIDDEN.search(attrs))


def text_blocks(page: str) -> list[tuple[str, int, int]]:
    """(text, characters of link text, number of the outermost enclosing article or main, or 0) of every block, in page order.

    Blocks of marked elements are left out, unless a class, id, role or style marks an element that holds most
    of the page's plain text, and no article has text without a mark: comments may be longer than their article.
    """
    out: list[tuple[str, int, int, int]] = []
    parts: list[str] = []
    links = in_link = skip_depth = articles = inside = 0
    skip_name, opened = "", []
    around = [0]  # by marked element: the marked element around it
    sure = [False]  # whether its name marks it
    open_names: list[tuple[str, int]] = []  # open block and marked elements: name, marked element so far
    count: Counter[str] = Counter()
    mark = 0

    def flush() -> None:
        nonlocal links
        text = " ".join(_html.unescape("".join(parts)).split())
        if text:
            out.append((text, min(links, len(text)), inside, mark))
        parts.clear()
        links = 0

    def close() -> None:
        nonlocal mark
        name, _ = open_names.pop()
        count[name] -= 1
        mark = open_names[-1][1] if open_names else 0

    at = 0
    for m in _TAG.finditer(page):
        if not skip_depth and m.start() > at:
            parts.append(page[at : m.start()])
            links += in_link and m.start() - at
        at = m.end()
        if m[3] is None:  # a comment, a declaration or a raw text element
            continue
        name, closing, attrs = m[3].lower(), bool(m[2]), m[4]
        if skip_depth:
            if name == skip_name:
                skip_depth += -1 if closing else not attrs.endswith("/")
            elif name == "body" and skip_name == "head":
                skip_depth = 0
            continue
        if name == "a":
            in_link = int(not closing)
        elif name == "br":
            parts.append(" ")
        if name in SKIPPED:
            if not closing and name not in VOID and not attrs.endswith("/"):
                flush()
                skip_depth, skip_name = 1, name
            continue
        block = name in BLOCKS or name in DROPPED
        if block:
            flush()
            in_link = 0
        if not closing and name not in VOID and name not in ("html", "body"):
            if block:
                for ended in ENDS.get(name, ("p",)):
                    if open_names and open_names[-1][0] == ended:
                        close()
            drop = name in DROPPED or (name == "header" and not inside) or _marked(attrs)
            if (block or drop) and not (drop and attrs.endswith("/")):
                flush()
                if drop:
                    around.append(mark)
                    sure.append(name in DROPPED or name == "header")
                    mark = len(around) - 1
                open_names.append((name, mark))
                count[name] += 1
            elif open_names and open_names[-1][0] == name:  # within a marked inline element of the same name
                open_names.append((name, mark))
                count[name] += 1
        elif closing and count[name] and (block or open_names[-1][0] == name):
            flush()
            while open_names[-1][0] != name:
                close()
            close()
        if name in ("article", "main"):
            if closing:
                if opened:
                    opened.pop()
            else:
                articles += 1
                opened.append(articles)
            inside = opened[0] if opened else 0
    if not skip_depth:
        parts.append(page[at:])
    flush()
    held = [0] * len(around)
    for t, a, _, k in out:
        held[k] += len(t) - a
    total = sum(held)
    for k in range(len(around) - 1, 0, -1):
        held[around[k]] += held[k]
    article = any(i and not k for _, _, i, k in out)
    gone = [False]
    for k in range(1, len(around)):
        gone.append(gone[around[k]] or sure[k] or article or held[k] * 2 <= total)
    return [(t, a, i) for t, a, i, k in out if not gone[k]]


def main_text(page: str | None, window: int = WINDOW, threshold: int = THRESHOLD) -> str:
    blocks = text_blocks(page) if page else []
    if not blocks:
        return ""
    plain = [len(t) - a for t, a, _ in blocks]
    sums, run = [], sum(plain[:window])
    for i in range(len(plain)):
        sums.append(run)
        run += (plain[i + window] if i + window < len(plain) else 0) - plain[i]
    def mostly_text(some: range) -> bool:
        return sum(plain[j] for j in some) * 2 >= sum(len(blocks[j][0]) for j in some)

    regions, i = [], 0
    while i < len(sums):
        if sums[i] <= threshold:
            i += 1
            continue
        surge = i
        while i < len(sums) and sums[i] > threshold:
            i += 1
        region = range(surge, min(len(plain), i + window - 1))
        # A window hangs over the ends: links there go, links inside stay.
        running = [j for j in region if plain[j] * 2 > len(blocks[j][0])]
        region = range(running[0], running[-1] + 1) if running else region
        if mostly_text(region):
            if regions and mostly_text(range(regions[-1].stop, region.start)):
                region = range(regions.pop().start, region.stop)
            regions.append(region)
    weight: dict[int, int] = {}
    core = sorted({j for r in regions for j in r}) or range(len(blocks))
    for j in core:
        weight[blocks[j][2]] = weight.get(blocks[j][2], 0) + plain[j]
    outside = weight.pop(0, None)
    if weight and max(weight.values()) >= (outside or 0):
        return "\n".join(t for t, _, a in blocks if a in weight)
    kept = set(core) if regions else {j for j in core if plain[j] * 2 > len(blocks[j][0])}
    return "\n".join(t for j, (t, _, a) in enumerate(blocks) if j in kept or a in weight)


def extract(pages: DataFrame, html: str = "html", out: str = "text") -> DataFrame:
    """``pages`` with the column ``out``; all other columns stay."""

    @F.pandas_udf("string")
    def texts(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        for batch in batches:
            yield batch.map(main_text, na_action=None)
        give_back()

    return bounded_batches(pages).withColumn(out, texts(F.col(html)))


def query(spark, sf_dir: str) -> DataFrame:
    pages = spark.read.parquet(f"{sf_dir}/pages.parquet").select("page_id", "url", "html")
    return extract(pages).select("page_id", "url", "text", F.length("text").cast("long").alias("n_chars"))
