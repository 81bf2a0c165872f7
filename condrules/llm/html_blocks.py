"""Main text of web pages by line-block distribution.

Markup is stripped to *lines*: one for each block of the page.  A line weighs as
many characters as it has outside links.  Hints only lower weights: lines of
boilerplate containers (menus, footers, adverts, forms, comments, told by element
or by class, id and role) weigh nothing and leave the distribution; so do the
lines outside a marked article, unless the article's densest place is under
``MARKED`` of the densest place beside it, in which case the mark is not believed.

What remains is decided by sums.  The weights of ``DEPTH`` lines in a row are
summed for every line.  The page sets its own threshold: half of its greatest sum,
``SURGE`` at most.  A *surge* is a line whose sum reaches the threshold.  From
there the text reaches back to the last *dive*, a place where a sum is 0, and on to
the next one, and is kept whole: short lines between valleys go with the dense
ones beside them, while stretches that never surge are left out.  Inside an
article that is believed every stretch with text is a surge, as nothing but the
article is left.  A page without any text outside links is taken whole,
boilerplate apart.

On pages whose article is marked and whose boilerplate is named, the hints empty
everything but the article, and the sums have little left to decide; they decide
on pages without marks.

Map-only, one page at a time, in time linear in the page.  Defined results: a null
or empty page, or one without main text, gives an empty text of 0 characters; open
elements end with their parents or with the page; closing tags of elements that
are not open are passed over; repeated pages are treated each; an empty table
gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import html
import re
from collections import Counter
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from condrules.llm.common import small_batches, trimmed

DEPTH = 3
SURGE = 80
#: Share of the density beside it that a marked article must have.
MARKED = 0.5

# Elements by their part in a page.
_RAW = "script|style|noscript|template|textarea|select|svg|math|iframe|noframes|object|audio|video|canvas|button|head"
_VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
_BLOCK = frozenset(
    "address article aside blockquote body br caption center dd details dialog dir div dl dt fieldset figcaption figure "
    "footer form h1 h2 h3 h4 h5 h6 header hr html legend li main menu nav ol option p pre section summary table tbody "
    "td tfoot th thead tr ul".split()
)
_DROPPED = frozenset("nav footer aside form menu dialog fieldset".split())
_ARTICLE = frozenset(("article", "main"))
_ROLES = frozenset("navigation banner contentinfo complementary search form menu menubar dialog alert alertdialog".split())
_WORDS = frozenset(
    "ad ads adv advert adverts advertisement advertising adsense banner breadcrumb breadcrumbs comment comments consent "
    "cookie cookies disqus disclaimer footer gdpr header login masthead menu modal nav navbar navigation newsletter notice "
    "pagination popup promo promoted promotion related replies respond share sharing sidebar signup social sponsor "
    "sponsored subscribe subscription toolbar widget".split()
)

_TOKEN = re.compile(
    r"<!--(?:>|->|.*?(?:--!?>|\Z))"
    rf"|<({_RAW})(?=[\s/>])[^>]*>.*?(?:</\1(?=[\s/>])[^>]*>|\Z)"
    r"|<[!?][^>]*(?:>|\Z)"
    r"""|<(/?)([a-zA-Z][^\s/>]*)((?:[^>"']|"[^"]*"|'[^']*')*+)>"""
    r"|<(/?)([a-zA-Z][^\s/>]*)([^>]*)(?:>|\Z)",
    re.S | re.I,
)
_MARK = re.compile(r"""(?<![\w-])(class|id|role)\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+))""", re.I)
_NAME = re.compile(r"[a-z]+")


def _is_boilerplate(tag: str, attributes: str, in_article: bool) -> bool:
    if tag in _DROPPED or (tag == "header" and not in_article):
        return True
    if tag in ("html", "body", *_ARTICLE) or not attributes:
        return False
    for m in _MARK.finditer(attributes):
        value = (m[2] or m[3] or m[4] or "").lower()
        if m[1].lower() == "role":
            if value in _ROLES:
                return True
            continue
        for name in value.split():
            parts = _NAME.findall(name)
            # "has-sidebar" speaks of the page, "sidebar-left" of the element
            if parts and parts[0] not in ("has", "with", "no", "without") and not _WORDS.isdisjoint(parts):
                return True
    return False


class Line:
    """A block's text; its links' share; where it stands."""

    __slots__ = ("text", "linked", "dropped", "inside")

    def __init__(self, text: str, linked: int, dropped: bool, inside: bool):
        self.text, self.linked, self.dropped, self.inside = text, linked, dropped, inside


def lines_of(page: str) -> list[Line]:
    """The blocks of a page in order."""
    lines: list[Line] = []
    parts: list[str] = []
    linked = at = 0
    stack: list[tuple[str, bool, bool]] = []  # element, drops its content, is an article
    unclosed: Counter[str] = Counter()
    dropped = inside = links = 0

    def flush() -> None:
        nonlocal linked
        if parts:
            text = "".join(parts)
            parts.clear()
            if "&" in text:
                text = html.unescape(text)
            text = " ".join(text.split())
            if text:
                lines.append(Line(text, min(linked, len(text)), dropped > 0, inside > 0))
        linked = 0

    def take(text: str) -> None:
        nonlocal linked
        if text:
            parts.append(text)
            if links:
                linked += len(text)

    for m in _TOKEN.finditer(page):
        take(page[at : m.start()])
        at = m.end()
        tag = m[3] or m[6]
        if tag is None:
            continue
        tag = tag.lower()
        closing = bool(m[2] or m[5])
        if tag in _BLOCK:
            flush()
        if tag in _VOID:
            continue
        if closing:
            name = "" if unclosed[tag] else tag
            while name != tag:  # every element is taken off once
                name, drops, article = stack.pop()
                unclosed[name] -= 1
                dropped -= drops
                inside -= article
                links -= name == "a"
        else:
            attributes = m[4] or m[7] or ""
            if attributes.endswith("/"):
                continue
            drops = _is_boilerplate(tag, attributes, inside > 0)
            article = tag in _ARTICLE and not dropped
            if drops or article or tag == "a" or tag in _BLOCK:
                stack.append((tag, drops, article))
                unclosed[tag] += 1
                dropped += drops
                inside += article
                links += tag == "a"
    take(page[at:])
    flush()
    return lines


def window_sums(weights: list[int], depth: int = DEPTH) -> list[int]:
    """For each line the sum of its weight and of those of the lines after it, ``depth`` in all."""
    sums, total = [], sum(weights[:depth])
    for i, w in enumerate(weights):
        sums.append(total)
        total += (weights[i + depth] if i + depth < len(weights) else 0) - w
    return sums


def kept_lines(weights: list[int], least: int | None = None) -> list[bool]:
    """Which lines lie in a stretch that surges: between the dives around a great sum."""
    sums = window_sums(weights)
    if least is None:
        least = min(SURGE, -(-max(sums, default=0) // 2))
    kept = [False] * len(weights)
    start = 0
    while start < len(weights):
        # a stretch begins with a line that weighs something and ends where nothing follows for a whole window
        if not weights[start]:
            start += 1
            continue
        end, surges = start, False
        while end < len(weights) and sums[end]:
            surges |= sums[end] >= least
            end += 1
        if surges:
            kept[start:end] = [True] * (end - start)
        start = end
    return kept


def main_text(page: str) -> str:
    """The text between the dives around each surge of a page's line-block distribution."""
    lines = [x for x in lines_of(page) if not x.dropped]
    weights = [len(x.text) - x.linked for x in lines]
    within = window_sums([len(x.text) if x.inside else 0 for x in lines])
    beside = window_sums([0 if x.inside else w for x, w in zip(lines, weights)])
    if max(within, default=0) > MARKED * max(beside, default=0):
        kept = kept_lines([len(x.text) if x.inside else 0 for x in lines], 1)
        return " ".join(x.text for x, k in zip(lines, kept) if k and x.inside)
    kept = kept_lines(weights)
    if not any(kept):  # links and nothing else
        kept = [True] * len(lines)
    return " ".join(x.text for x, k in zip(lines, kept) if k)


def extract(pages: DataFrame) -> DataFrame:
    """``page_id, url, text, n_chars`` of every page."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = [main_text(x.as_py()) for x in batch.column(2)]
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), batch.column(1), pa.array(texts, pa.string()), pa.array(map(len, texts), pa.int64())],
                names=["page_id", "url", "text", "n_chars"],
            )

    given = small_batches(pages).select(F.col("page_id").cast("long").alias("page_id"), "url", F.coalesce("html", F.lit("")).alias("html"))
    return given.mapInArrow(trimmed(run), "page_id long, url string, text string, n_chars long")
