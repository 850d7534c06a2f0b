"""Operator 2, main text of web pages by the distribution of text over line blocks.

Markup is stripped into lines: one for each block-level piece of a page, in page order.  A line weighs
the length of its text, or nothing if most of it is link text.  What cannot be main text by its element
or by the words in its class, id or role (menus, headers and footers of the page, sidebars, notices,
adverts, forms, reader comments, scripts, styles, hidden parts) gives no line, but ends the unit that
the lines before it form.  The lines of a marked article are a unit of their own, whatever lies between
them.  In each unit lengths are summed over sliding windows of `WINDOW` lines; a window that reaches
`LEAST` is a surge point, the first one after it that falls below is a dive point, and the lines between
are main text.  Marks only choose among the surges: if an article surges, surges outside of one are
left, and the text of the article reaches from its first line to its last, short lines included, but
for windows that are all links.  Where nothing surges, the lines with weight are kept, those of articles
if they have any.

Defined results: null and empty pages give the empty text; unclosed elements end with the element
around them; a tag, comment, script or style that the page's end cuts off is dropped; repeated rows
get equal texts; an empty table gives no row; other columns do not matter.
"""

from __future__ import annotations

import html
import re
from collections.abc import Iterator
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from leakscope.llm.base import bounded_batches, table

WINDOW, LEAST = 3, 80

PIECE = re.compile(
    r"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)"
    r"|<(?P<raw>script|style|textarea|title|xmp|noscript|template|iframe|svg|math|select|object)\b(?:[^>\"']|\"[^\"]*\"|'[^']*')*>.*?(?:</(?P=raw)\s*>|\Z)"
    r"|<(?P<end>/?)(?P<tag>[a-zA-Z][\w:-]*)(?P<attrs>(?:[^>\"']|\"[^\"]*\"|'[^']*')*)>"
    r"|<[!?/][^>]*(?:>|\Z)|<[a-zA-Z][^<>]*(?:>|\Z)",
    re.S | re.I,
)
ATTRIBUTE = re.compile(r"([\w:-]+)(?:\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+)))?")
TOKENS = re.compile(r"[A-Z]?[a-z]+|[A-Z]+|[0-9]+")

CONTAINERS = frozenset("html body div section article main aside nav header footer form ul ol dl table tbody thead tr figure blockquote details fieldset dialog menu button center".split())
LIGHT = frozenset("p li h1 h2 h3 h4 h5 h6 td th dt dd pre address figcaption caption summary legend hr option hgroup search".split())
DROPPED = frozenset("nav aside form footer dialog menu button fieldset head search".split())
CORE = frozenset(("article", "main"))
#: Words of class, id and role that mark what is not main text.
BESIDE = frozenset(
    """ad ads adv advert adverts advertisement advertising adsense adslot banner banners sponsor sponsored sponsors promo promos promotion
    sidebar sidebars side rail widget widgets menu menus nav navbar navigation breadcrumb breadcrumbs toc footer foot masthead topbar toolbar
    cookie cookies consent gdpr notice notices alert alerts popup popups modal overlay newsletter subscribe subscription signup login paywall
    share sharing social related recommended recommendations teaser teasers trending popular pagination pager search form
    contentinfo complementary dialog tooltip skip copyright legal disclaimer""".split()
)
COMMENTS = frozenset("comment comments commentlist disqus respond reply replies discussion usercomments readercomments reviews".split())
BODY_WORDS = frozenset("article post entry content story body main".split())


class Line(NamedTuple):
    text: str
    weight: int
    article: int  # the number of its outermost article, or 0
    unit: int  # lines outside of articles: how many parts beside the text came before


def _beside(tag: str, attrs: str, core: int) -> bool:
    """Whether an element with these attributes holds no main text."""
    if tag in DROPPED or (tag == "header" and not core):
        return True
    if not attrs or attrs.isspace():
        return False
    words: set[str] = set()
    for name, a, b, c in ATTRIBUTE.findall(attrs):
        name, value = name.lower(), a or b or c
        if name == "hidden" or (name == "aria-hidden" and value.lower() == "true"):
            return True
        if name == "style" and re.search(r"display\s*:\s*none|visibility\s*:\s*hidden", value, re.I):
            return True
        if name in ("class", "id", "role", "itemprop", "data-role"):
            words.update(w.lower() for w in TOKENS.findall(value))
    if words & COMMENTS:
        return True
    hit = words & BESIDE
    if not hit and "header" in words:
        hit = {"header"} if not core else set()
    if hit and words & BODY_WORDS:  # a part of the article that is named after its place
        return bool(hit - {"header", "side", "form", "legal", "main"})
    return bool(hit) and tag not in ("html", "body", "main", "article")


def lines_of(page: str) -> list[Line]:
    """The lines of a page, without what lies beside the main text."""
    out: list[Line] = []
    held: list[str] = []
    links = core = articles = units = 0
    linked = False
    stack: list[tuple[str, bool]] = []
    skip_at: int | None = None
    light: str | None = None

    def flush() -> None:
        nonlocal links
        text = " ".join("".join(held).split())
        held.clear()
        if text:
            size = len(text)
            out.append(Line(text, size if 2 * links < size else 0, articles if core else 0, units))
        links = 0

    def add(raw: str) -> None:
        nonlocal links
        if raw and skip_at is None and light is None:
            text = html.unescape(raw) if "&" in raw else raw
            held.append(text)
            if linked:
                links += len(text.strip())

    at = 0
    for m in PIECE.finditer(page):
        if m.start() > at:
            add(page[at : m.start()])
        at = m.end()
        tag = m.group("tag")
        if tag is None:
            if m.group("raw"):
                add(" ")
            continue
        tag, end, attrs = tag.lower(), bool(m.group("end")), m.group("attrs") or ""
        if tag == "br":
            add(" ")
        elif tag == "a":
            linked = not end
        elif tag in CONTAINERS or tag == "head":
            if light:
                light = None
            if skip_at is None:
                flush()
            linked = False
            if end:
                for i in range(len(stack) - 1, -1, -1):
                    if stack[i][0] == tag:
                        core -= sum(c for _, c in stack[i:])
                        del stack[i:]
                        break
                if skip_at is not None and len(stack) < skip_at:
                    skip_at = None
            elif not attrs.endswith("/"):
                beside = skip_at is None and _beside(tag, attrs, core)
                is_core = tag in CORE and skip_at is None and not beside
                stack.append((tag, is_core))
                articles += is_core and not core
                core += is_core
                if beside:
                    skip_at = len(stack)
                    units += 1
        elif tag in LIGHT:
            light = None
            if skip_at is None:
                flush()
                if not end and attrs and _beside(tag, attrs, core):
                    light = tag
                    units += 1
        elif skip_at is None and light is None and not end and attrs and _beside(tag, attrs, core) and tag not in ("img", "input", "link", "meta", "source", "b", "i", "em", "strong"):
            light = tag
        elif end and light == tag:
            light = None
    if at < len(page):
        add(page[at:])
    if skip_at is None:
        flush()
    return out


def between_surges(weights: np.ndarray) -> np.ndarray:
    """Which lines of a unit lie between a surge point and its dive point."""
    n = len(weights)
    sums = np.concatenate([[0], np.cumsum(weights)])
    block = sums[np.minimum(np.arange(n) + WINDOW, n)] - sums[:-1]
    high = (block >= LEAST).astype(np.int64)
    edges = np.diff(np.concatenate([[0], high, [0]]))
    cover = np.zeros(n + 1, np.int64)
    for surge, dive in zip(np.flatnonzero(edges > 0), np.flatnonzero(edges < 0), strict=True):
        cover[surge] += 1
        cover[min(n, dive + WINDOW - 1)] -= 1
    return np.cumsum(cover[:-1]) > 0


def link_windows(weights: np.ndarray) -> np.ndarray:
    """Which lines lie in a window of lines that all lack weight, as in a menu."""
    n = len(weights)
    bare = np.concatenate([[0], np.cumsum(weights == 0)])
    first = np.flatnonzero(bare[WINDOW:] - bare[:-WINDOW] == WINDOW) if n >= WINDOW else np.zeros(0, np.int64)
    cover = np.zeros(n + 1, np.int64)
    np.add.at(cover, first, 1)
    np.add.at(cover, first + WINDOW, -1)
    return np.cumsum(cover[:-1]) > 0


def main_text(page: str | None) -> str:
    """The kept lines of a page, joined by an empty line."""
    lines = lines_of(page) if page else []
    units: dict[tuple[int, int], list[int]] = {}
    for i, x in enumerate(lines):
        units.setdefault((x.article, 0 if x.article else x.unit), []).append(i)
    surging: dict[bool, list[int]] = {True: [], False: []}
    for (article, _), at in units.items():
        weights = np.array([lines[i].weight for i in at], np.int64)
        text = between_surges(weights)
        if article and text.any():
            text = ~link_windows(weights)
        elif not article:
            text &= weights > 0
        surging[article > 0] += [i for i, keep in zip(at, text, strict=True) if keep]
    kept = surging[True] or surging[False]
    if not kept:
        kept = [i for i, x in enumerate(lines) if x.article and x.weight] or [i for i, x in enumerate(lines) if x.weight]
    return "\n\n".join(lines[i].text for i in sorted(kept))


def extract(df: DataFrame, page: str = "html", keep: list[str] | None = None) -> DataFrame:
    """`keep` columns (all but `page`) with `text` and `n_chars`; one pass, no shuffle."""
    bounded_batches(df.sparkSession)
    keep = [c for c in df.columns if c not in (page, "text", "n_chars")] if keep is None else keep
    schema = ", ".join(f"`{c}` {df.schema[c].dataType.simpleString()}" for c in keep)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = [main_text(x.as_py()) for x in batch.column(len(keep))]
            yield pa.RecordBatch.from_arrays(
                [*batch.columns[: len(keep)], pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], names=[*keep, "text", "n_chars"]
            )

    return df.select(*keep, F.col(page).alias("_page")).mapInArrow(run, f"{schema}, text string, n_chars long")


def op2_line_block_extraction(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract(table(spark, sf_dir, "pages"), keep=["page_id", "url"])
