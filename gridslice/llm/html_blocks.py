"""Main text of a page by the distribution of text over its lines.

Markup falls away and leaves lines: one per block element, with the text length and the
share of it inside links.  Lengths summed over a sliding window of lines surge where text
begins and dive where it ends; what stands between is kept, in as many stretches as the
page has.  What a surge is follows from the fullest window of the page, so short pages
are judged like long ones.

Marks of the page are weights in the distribution.  Lines of elements that are never
article text (menus, headers, footers, sidebars, forms, notices, adverts, reader comments,
hidden parts) and lines that are links for the most part weigh nothing.  Where a page
marks its article (``article``, ``main`` or its role), each line inside weighs as much as
a surge more, and lines outside a quarter of their length.  Lines of the first kind are
never part of the result; all others stay or go by the windows they lie in.
"""

from __future__ import annotations

import html as entities
import re
from collections.abc import Iterator
from dataclasses import dataclass

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from gridslice.llm.common import replace_columns, text_or_empty

WINDOW_LINES = 3
#: Characters of a window that are a surge on a page of long texts; on others, a share of its fullest window is.
SURGE_CHARS = 80
#: Below so many characters in every window around it a line ends a stretch.
DIVE_CHARS = 10

_RAW = ("script", "style", "iframe", "textarea", "head", "title")
#: Elements without article text that hold markup: they end at their own or a parent's end tag, ``svg`` and ``math`` also at a self-closing mark.
_SILENT = frozenset("noscript template object svg select option datalist button canvas audio video math".split())
_BOILER = frozenset("nav header footer aside form menu dialog fieldset".split())
_BLOCK = frozenset(
    "address article aside blockquote body caption center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr html legend li main menu nav ol p pre section summary table tbody td tfoot th thead tr ul".split()
)
_VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
#: Elements that a new paragraph or heading closes.
_ENDS_P = _BLOCK
#: Parts of a class or id that name what is no article text.
_BOILER_WORDS = re.compile(
    r"(?:^|[_-])(?:ad|ads|advert\w*|banner|sponsor\w*|promo\w*|nav|navbar|navigation|menu|breadcrumbs?|sidebar|side-?bar|footer|header|masthead|comments?|commentlist|disqus|replies|respond|cookies?|consent|gdpr|notice|popup|modal|newsletter|subscribe|subscription|share|sharing|social|related|recommend\w*|widget|login|signup|search|toolbar|pagination|pager|skip|hidden|copyright|legal|disclaimer|tags?)(?:$|[_-])",
    re.IGNORECASE,
)
#: Beginnings of names that tell about the rest of the page.
_ABOUT_OTHERS = re.compile(r"(?:has|no|with|without)[_-]", re.IGNORECASE)
_BOILER_ROLES = frozenset("navigation banner contentinfo complementary search form menu menubar dialog alert alertdialog".split())
_PIECE = re.compile(
    r"<!--.*?(?:-->|\Z)|<![^>]*>|<\?[^>]*>|<(/?)([A-Za-z][A-Za-z0-9:-]*+)((?:[^<>\"']++|\"[^\"]*\"|'[^']*')*+)>|<(/?)([A-Za-z][A-Za-z0-9:-]*+)([^>]*+)(?:>|\Z)", re.DOTALL
)
_ATTRIBUTE = re.compile(r"""([A-Za-z-]+)\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+))""")
_RAW_END = {t: re.compile(rf"</{t}\b[^>]*>", re.IGNORECASE) for t in _RAW}
_WHITE = re.compile(r"\s+")
_BODY = re.compile(r"<body\b", re.IGNORECASE)


@dataclass
class Line:
    text: str
    links: int
    boiler: bool
    article: bool
    named: int  # the innermost container around it that a class or id calls boilerplate, or 0
    head: int | None  # the named container of its marked article, or of itself if it is a headline of the highest order


class _Open:
    """The open elements; the last one of a tag is found without a search."""

    def __init__(self):
        self.stack: list[tuple] = []  # tag, boilerplate, article, link, silent, named container, the one of its article
        self.places: dict[str, list[int]] = {}

    @property
    def top(self) -> tuple:
        return self.stack[-1] if self.stack else ("", False, False, False, False, 0, None)

    def last(self, *tags: str) -> int:
        return max((self.places[t][-1] for t in tags if self.places.get(t)), default=-1)

    def push(self, *element) -> None:
        self.places.setdefault(element[0], []).append(len(self.stack))
        self.stack.append(element)

    def close(self, place: int) -> None:
        while len(self.stack) > place >= 0:
            self.places[self.stack.pop()[0]].pop()


def _is_boiler(tag: str, attributes: str, in_article: bool) -> bool | None:
    """None where only a class or id says so."""
    if tag in _BOILER and not (tag == "header" and in_article):
        return True
    if not attributes or "=" not in attributes and "hidden" not in attributes:
        return False
    if tag in ("body", "html", "article", "main"):
        return False
    found = {m[1].lower(): m[2] or m[3] or m[4] or "" for m in _ATTRIBUTE.finditer(attributes)}
    if found.get("role", "").lower() in _BOILER_ROLES or found.get("aria-hidden", "").lower() == "true" or re.search(r"(?:^|\s)hidden(?:\s|$|=)", _ATTRIBUTE.sub("", attributes)):
        return True
    if re.search(r"display\s*:\s*none|visibility\s*:\s*hidden", found.get("style", ""), re.IGNORECASE):
        return True
    names = (*found.get("class", "").split(), *found.get("id", "").split())
    named = not (tag == "header" and in_article) and any(_BOILER_WORDS.search(x) and not _ABOUT_OTHERS.match(x) for x in names)
    return None if named else False


def lines_of(page: str) -> tuple[list[Line], list[int]]:
    """The lines of a page, without markup, and for each named container the one around it.

    Unclosed and stray tags are put up with.
    """
    lines: list[Line] = []
    around = [0]
    held: list[str] = []
    linked = 0
    opened = _Open()

    def flush() -> None:
        nonlocal linked
        text = _WHITE.sub(" ", entities.unescape("".join(held))).strip()
        if text:
            _, boiler, article, _, _, named, head = opened.top
            lines.append(Line(text, linked, boiler, article, named, named if head is None and opened.last("h1") >= 0 else head))
        held.clear()
        linked = 0

    at = 0
    while at < len(page):
        cut = page.find("<", at)
        if cut < 0:
            cut = len(page)
        if cut > at and not opened.top[4]:
            held.append(page[at:cut])
            if opened.top[3]:
                linked += cut - at
        if cut == len(page):
            break
        m = _PIECE.match(page, cut)
        if not m:
            held.append("<")
            at = cut + 1
            continue
        at = m.end()
        tag = (m[2] or m[5] or "").lower()
        if not tag:
            continue
        closing, attributes = bool(m[1] or m[4]), m[3] or m[6] or ""
        if tag in _RAW_END and not closing:
            end = _RAW_END[tag].search(page, at)
            if tag == "head" and not end:
                end = _BODY.search(page, at)
                at = end.start() if end else at
            else:
                at = end.end() if end else len(page)
            continue
        if tag == "br":
            held.append(" ")
            continue
        if tag in _BLOCK:
            flush()
        if closing:
            opened.close(opened.last(tag))
            continue
        if tag in _VOID:
            continue
        if tag in _ENDS_P:
            opened.close(opened.last("p"))
        if tag == "li" and (place := opened.last("li")) > opened.last("ul", "ol"):
            opened.close(place)
        if tag in ("svg", "math") and attributes.rstrip().endswith("/"):
            continue
        if tag == "option" and opened.top[0] == "option":
            opened.close(len(opened.stack) - 1)
        _, boiler, article, link, silent, named, head = opened.top
        main = tag in ("article", "main") or 'role="main"' in attributes
        found = _is_boiler(tag, attributes, article)
        if main and head is None:
            head = named
        if found is None:
            around.append(named)
            named = len(around) - 1
        opened.push(tag, boiler or bool(found), article or main, link or tag == "a", silent or tag in _SILENT, named, head)
    flush()
    return lines, around


def boilerplate(lines: list[Line], around: list[int]) -> list[bool]:
    """Which lines are boilerplate by their elements or by a name around them.

    A name says nothing of a container with the page's headline or marked article, unless
    another one stands outside all such containers (then it is a card or a comment), nor
    of any container if no text at all is outside.
    """
    plain = [not x.boiler and not x.named for x in lines]
    heads = {x.head for x in lines if x.head is not None and not x.boiler}
    if heads and 0 not in heads:
        holds = {0}
        for at in heads:
            while at not in holds:
                holds.add(at)
                at = around[at]
        return [x.boiler or x.named not in holds for x in lines]
    return [not p for p in plain] if any(plain) else [x.boiler for x in lines]


def window_sums(weights: list[float], window: int = WINDOW_LINES) -> list[float]:
    """The sum over the window that begins at each line."""
    sums, total = [0.0] * len(weights), 0.0
    for i in range(len(weights) - 1, -1, -1):
        total += weights[i]
        if i + window < len(weights):
            total -= weights[i + window]
        sums[i] = total
    return sums


def surge_of(weights: list[float], window: int = WINDOW_LINES) -> float:
    """The window sum that is a surge on a page of these weights."""
    peak = max(window_sums(weights, window), default=0)
    return max(min(SURGE_CHARS, peak / 4), peak / 10)


def stretches(weights: list[float], surge: float, window: int = WINDOW_LINES, dive: float = DIVE_CHARS) -> list[tuple[int, int]]:
    """First and last line of each stretch between a surge and the dive after it.

    A stretch is a run of lines that all lie in a window of ``dive`` or more, less the
    lines without weight at its edges; it counts if one of its windows reaches ``surge``.
    """
    sums, n = window_sums(weights, window), len(weights)
    dive = min(dive, surge)
    found, i = [], 0
    while i < n:
        if not weights[i] or max(sums[max(0, i - window + 1) : i + 1]) < dive:
            i += 1
            continue
        first = last = i
        peak = 0.0
        while i < n and max(sums[max(0, i - window + 1) : i + 1]) >= dive:
            if weights[i]:
                last, peak = i, max(peak, sum(weights[max(first, i - window + 1) : i + 1]))
            i += 1
        if peak >= surge > 0:
            found.append((first, last))
    return found


def kept_lines(lines: list[Line], around: list[int]) -> list[bool]:
    """Which lines lie between a surge and a dive and are no boilerplate."""
    boiler = boilerplate(lines, around)
    lengths = [0 if b or 2 * x.links > len(x.text) else len(x.text) for x, b in zip(lines, boiler)]
    surge = surge_of(lengths)
    weights: list[float] = list(lengths)
    if any(x.article and n for x, n in zip(lines, lengths)):
        surge = surge_of([n for x, n in zip(lines, lengths) if x.article])
        weights = [(n + surge if x.article else n / 4) if n else 0 for x, n in zip(lines, lengths)]
    kept = [False] * len(lines)
    for first, last in stretches(weights, surge):
        for i in range(first, last + 1):
            kept[i] = not boiler[i]
    return kept


def main_text(page: str) -> str:
    lines, around = lines_of(page)
    return "\n".join(x.text for x, k in zip(lines, kept_lines(lines, around)) if k)


@F.pandas_udf(T.StringType())
def _main_text(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
    for pages in batches:
        yield pd.Series([main_text(p) for p in pages], dtype=object)


def extract(df: DataFrame, html: str = "html", out: str = "text") -> DataFrame:
    """Add ``out``, the main text of each whole page; null, empty and textless pages give ''.

    Blocks follow the order of the page, joined by one newline, white space inside each
    turned into single spaces.  Time grows with the length of a page, however deep it nests.  Repeated rows give the same text; a column of ``df``
    named ``out`` gives way.
    """
    return replace_columns(df, {out: _main_text(text_or_empty(html))})
