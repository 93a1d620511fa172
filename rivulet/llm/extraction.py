"""Main text of HTML pages from streaming parser events and text-to-tag ratios.

The standard library's parser reads the whole page once. Block elements and line breaks cut it into lines with their text, their tags and
the elements they lie in. A line's ratio is its characters over its tags; in elements that never hold main text (navigation, forms, scripts,
adverts, notices, reader comments, ...: by name, role, class or id) the characters weigh nothing, so the ratio is 0. Ratios are smoothed with a Gaussian
over neighbouring lines, not across the border of such an element, and the smoothed ratios of all lines are split into two clusters at a threshold (two means).

The upper cluster's lines, the core, choose the regions on every page. The content is the innermost container of most of the core's text with the headings just
before, and the containers of all other core lines (of such a container that also encloses the content, the line alone). Containers are
the page and the divisions, articles and mains of more than one line; paragraphs, items, cells and sections belong to what encloses them. Of the chosen regions every line
is kept, however short, whose smoothed ratio isn't 0. Where the page itself is the content, its containers of several lines without any core line are left out.

Defined cases: null or empty pages, and pages without text, give an empty text; unclosed elements end with what
encloses them or with the page; equal and repeated rows are extracted alike; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator
from html.parser import HTMLParser
from math import exp

import pyarrow as pa
from pyspark.sql import DataFrame

from .common import text_batches

#: Smoothing radius and width in lines, share of the upper lines' text that a block must hold.
RADIUS, WIDTH, MOST = 2, 1.0, 0.8
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
BLOCKS = frozenset("address article aside blockquote body br caption center dd details div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hr html li main nav ol p pre section summary table tbody td tfoot th thead tr ul".split())
NEVER = frozenset("head script style noscript template iframe svg canvas object nav aside footer form menu select button textarea option dialog audio video map".split())
MAIN = frozenset(("article", "main"))
HEADINGS = frozenset("h1 h2 h3 h4 h5 h6".split())
PAGE = frozenset(("", "html", "body"))
CONTAINERS = PAGE | {"div"} | MAIN
#: What ends when another of its kind, or a block, begins.
PARAGRAPHS = frozenset(("p", "dt", "dd", "li", "option"))
ROLES = frozenset("navigation banner complementary contentinfo search form dialog alert alertdialog menu menubar toolbar".split())
NAMES = re.compile(
    r"(?:^|[-_\s])(?:ads?|adverts?|advertise\w*|adsense|banners?|promo\w*|sponsor\w*|sidebar\w*|menus?|nav|navbar|navigation|breadcrumbs?|cookies?|consent|gdpr|notices?|alerts?|popups?|modals?|overlay|newsletter\w*|subscri\w*|share|sharing|social\w*|related|recommend\w*|comments?|commentlist|discussion|disqus|respond|replies|footer|masthead|widgets?|toolbar|pagination|pager|login|signup|search\w*)(?:$|[-_\s])"
    r"|(?:^|[-_\s])(?:site|page|top|global)[-_]header(?:$|[-_\s])",
    re.I,
)


class _Lines(HTMLParser):
    """Collects lines: text, tags, innermost element's number, number of the outermost element whose text weighs nothing (0: none)."""

    def __init__(self):
        super().__init__(convert_charrefs=True)
        self.parts: list[str] = []
        self.tags = 0
        self.lines: list[tuple[str, int, int, int]] = []
        #: Of every element by its number: its parent's number and its name.
        self.elements: list[tuple[int, str]] = [(-1, "")]
        #: Open elements: name, number, outermost weightless element.
        self.open: list[tuple[str, int, int]] = [("", 0, 0)]

    def cut(self) -> None:
        text = " ".join("".join(self.parts).split())
        if text:
            _, number, region = self.open[-1]
            self.lines.append((text, self.tags, number, region))
            self.tags = 0
        self.parts.clear()

    def handle_data(self, data: str) -> None:
        self.parts.append(data)

    def _weightless(self, tag: str, attrs: list) -> bool:
        inside_main = any(name in MAIN for name, _, _ in self.open)
        if tag in NEVER or (tag == "header" and not inside_main):
            return True
        for key, value in attrs:
            if key == "hidden" or (key == "role" and value and value.lower() in ROLES):
                return True
            if key in ("class", "id") and value and tag not in ("html", "body", *MAIN, *HEADINGS) and NAMES.search(value):
                return True
        return False

    def handle_starttag(self, tag: str, attrs: list) -> None:
        if tag in BLOCKS:
            self.cut()
        self.tags += 1
        if tag in VOID:
            return
        region, begins = self.open[-1][2], False
        if not region and self._weightless(tag, attrs):
            self.cut()
            begins = True
        if tag in BLOCKS or region or begins:
            if tag in PARAGRAPHS and self.open[-1][0] == tag and not region:
                self.open.pop()
            self.elements.append((self.open[-1][1], tag))
            number = len(self.elements) - 1
            self.open.append((tag, number, number if begins else region))

    def handle_startendtag(self, tag: str, attrs: list) -> None:
        if tag in BLOCKS:
            self.cut()
        self.tags += 1

    def handle_endtag(self, tag: str) -> None:
        self.tags += 1
        if tag in VOID:
            return
        for i in range(len(self.open) - 1, 0, -1):
            if self.open[i][0] == tag:
                self.cut()
                del self.open[i:]
                return
        if tag in BLOCKS:
            self.cut()


def smoothed(ratios: list[float], regions: list[int]) -> list[float]:
    """Gaussian means over neighbours; a line's neighbours end where the region changes."""
    weight = [exp(-(d * d) / (2 * WIDTH * WIDTH)) for d in range(RADIUS + 1)]
    out = []
    for i in range(len(ratios)):
        near = [i]
        for step in (-1, 1):
            j = i + step
            while 0 <= j < len(ratios) and abs(j - i) <= RADIUS and regions[j] == regions[i]:
                near.append(j)
                j += step
        total = sum(weight[abs(i - j)] for j in near)
        out.append(sum(weight[abs(i - j)] * ratios[j] for j in near) / total)
    return out


def threshold(values: list[float]) -> float:
    """Midpoint of two clusters (two means from the extremes)."""
    low, high = min(values), max(values)
    for _ in range(20):
        cut = (low + high) / 2
        below, above = [v for v in values if v < cut], [v for v in values if v >= cut]
        new = (sum(below) / len(below) if below else low, sum(above) / len(above) if above else high)
        if new == (low, high):
            break
        low, high = new
    return (low + high) / 2


def line_values(lines: list[tuple[str, int, int, int]]) -> list[float]:
    """The smoothed text-to-tag ratio of every line (text, tags, element, region); 0 in a region whose text weighs nothing."""
    return smoothed([0.0 if region else len(text) / (1 + tags) for text, tags, _, region in lines], [region for *_, region in lines])


def main_text(html: str | None) -> str:
    page = _Lines()
    page.feed(html or "")
    page.close()
    page.cut()
    lines, elements = page.lines, page.elements
    values = line_values(lines)
    if not any(v > 0 for v in values):
        return ""
    level = threshold(values)
    counted = [i for i, v in enumerate(values) if v > 0]
    core = [i for i in counted if values[i] >= level]

    places: dict[int, list[int]] = {}
    for i in counted:
        places[i], n = [], lines[i][2]
        while n >= 0:
            places[i].append(n)
            n = elements[n][0]
    held = Counter(n for i in counted for n in places[i])
    inside: Counter = Counter()
    for i in core:
        for n in places[i]:
            inside[n] += len(lines[i][0])

    def container(own: list[int]) -> int:
        """The first of own, from the innermost, that is a container."""
        return next(n for n in own if n == 0 or (elements[n][1] in CONTAINERS and held[n] > 1))

    inner = max(n for n, mass in inside.items() if mass >= MOST * inside[0])
    block = container(next(own[own.index(inner) :] for own in places.values() if inner in own))
    enclosing = next(own[own.index(block) :] for own in places.values() if block in own)
    chosen, stays = {block}, {i for i in counted if block in places[i]}
    if elements[block][1] in PAGE:
        stays = {i for i in stays if inside[container(places[i])]}
        chosen = set()
    first = counted.index(min(stays))
    while first and elements[lines[counted[first - 1]][2]][1] in HEADINGS:
        first -= 1
        stays.add(counted[first])
    for i in core:
        own = container(places[i])
        if own in enclosing:
            stays.add(i)
        else:
            chosen.add(own)
    return " ".join(lines[i][0] for i in counted if i in stays or not chosen.isdisjoint(places[i]))


def extracted(pages: DataFrame) -> DataFrame:
    """page_id, url, text of every row of pages (page_id, url, html)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in text_batches(batches, "html"):
            texts = [main_text(x) for x in batch.column(2).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(texts, pa.string())], names=["page_id", "url", "text"])

    return pages.select("page_id", "url", "html").mapInArrow(run, f"page_id {pages.schema['page_id'].dataType.simpleString()}, url string, text string")
