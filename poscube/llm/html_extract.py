"""Main text of web pages by line-block distribution.

The page is cut into lines at block-level tags; where a container begins or ends, stripping its tag leaves a blank line. Every line
has a weighted length: its text's length, LIFT times as much inside an article or main element, and 1/FADE of it where tags speak
against it: in navigation, asides, forms and containers that their names tell to be no article, outside the article where the page has one, and in lines that are mostly links.
The distribution is the sum of these lengths over sliding windows of `window` lines. It surges where a window rises from
zero and dives where it falls back to zero; the lines between form a run, and a run is kept if its highest window reaches `surge` characters; where none does, the run
of the highest window is. That alone decides: tags only weigh. A container with tags against it is a distribution of its own and stands for one blank line in the one around it.

Defined cases: a null or empty page and one without text have the empty text; unclosed elements end with the element around them
or, as paragraphs and items do, at their next sibling; a tag or comment
cut off by the end of the page is dropped; repeated pages are treated alike; an empty table gives no rows; other columns are dropped.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from html import unescape

import pyarrow as pa
from pyspark.sql import DataFrame

from .common import tidied
from .shingles import slices

WINDOW, SURGE = 2, 86
#: Factors of the lengths of lines; by default any text inside an article weighs enough to surge.
LIFT, FADE = SURGE, 64
#: Share of a line's characters in links from which it counts as a menu.
LINKED = 0.75

# The element names of HTML by their part in a page.
RAW = ("script", "style", "title", "noscript", "template", "svg", "iframe", "object", "canvas", "textarea", "select", "math")
ASIDE = frozenset("nav footer aside form menu dialog button figure header".split())
ARTICLE = ("article", "main")
INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i img ins kbd label mark q ruby rt rp s samp small span strike strong sub sup time tt u var wbr input".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
#: Blocks that end at their next sibling, by the containers that siblings share; a paragraph ends at any block.
SIBLINGS = {"li": ("ul", "ol", "menu"), "dt": ("dl",), "dd": ("dl",), "tr": ("table",), "td": ("tr", "table"), "th": ("tr", "table"), "option": ("select",)}
#: Blocks that are lines of their container.
LINES = frozenset("p h1 h2 h3 h4 h5 h6 li dt dd tr td th caption figcaption summary legend address pre br hr".split())
NAMED = re.compile(
    r"(?:^|[\s_-])(?<!has-)(?<!no-)(?<!with-)(?:ads?|advert\w*|sponsor\w*|promo\w*|banner|sidebar|menu|nav\w*|breadcrumbs?|header|masthead|footer|cookies?|consent|notices?|popup|modal|overlay|newsletter|subscri\w*|signup|login|comments?|commentlist|replies|disqus|respond|share|sharing|social|related|recommend\w*|widget|toolbar|pagination|pager|copyright)(?:$|[\s_-])",
    re.I,
)

_PART = re.compile(r"<!--.*?(?:-->|$)|<(/?)([a-zA-Z][a-zA-Z0-9:-]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*)>|<[!?][^>]*>|<(?:/|[a-zA-Z!?])[^>]*$", re.S)
_ATTRIBUTE = re.compile(r"\b(?:class|id|role)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+))", re.I)
_RAW_END = {name: re.compile(rf"</{name}\s*>", re.I) for name in RAW}


class _Line:
    """A line, blank where a container begins or ends. `main`: in an article; `told`: tags since the article's began speak against it, `ever`: or those around the article do."""

    __slots__ = ("ever", "linked", "main", "text", "told")

    def __init__(self, text: str, linked: int, main: bool, told: bool, ever: bool) -> None:
        self.text, self.linked, self.main, self.told, self.ever = text, linked, main, told, ever


def _lines(page: str) -> list[_Line]:
    lines: list[_Line] = []
    pieces: list[str] = []
    linked = in_link = 0
    main = told = ever = False
    stack: list[tuple[str, bool, bool, bool]] = []  # open blocks, and main, told and ever outside of them
    open_count: dict[str, int] = {}

    def end_line() -> None:
        nonlocal linked
        text = " ".join(unescape("".join(pieces)).split())
        if text:
            lines.append(_Line(text, linked, main, told, ever))
        pieces.clear()
        linked = 0

    def close(to: int) -> None:
        """Closes the open blocks down to the given depth."""
        nonlocal main, told, ever
        while len(stack) > to:
            inside = told, ever
            name, main, told, ever = stack.pop()
            open_count[name] -= 1
            if name not in LINES and (told, ever) == inside:
                lines.append(_Line("", 0, main, told, ever))

    def last_open(name: str) -> int:
        return next(i for i in range(len(stack) - 1, -1, -1) if stack[i][0] == name)

    at = 0
    while True:
        m = _PART.search(page, at)
        text = page[at : m.start()] if m else page[at:]
        if text:
            pieces.append(text)
            if in_link:
                linked += len(text)
        if m is None:
            break
        at = m.end()
        name = (m[2] or "").lower()
        if not name:
            continue
        closing = bool(m[1])
        if name in RAW:
            if not closing and not m[3].endswith("/"):
                end = _RAW_END[name].search(page, at)
                at = end.end() if end else len(page)
            continue
        if name == "a":
            in_link = 0 if closing else 1
        if name in INLINE:
            continue
        end_line()
        if name in VOID or name in ("body", "html", "head"):
            continue
        if closing:
            if open_count.get(name):
                close(last_open(name))
            continue
        if stack and stack[-1][0] == "p":
            close(len(stack) - 1)
        if name in SIBLINGS and open_count.get(name):
            sibling = last_open(name)
            if not any(block[0] in SIBLINGS[name] for block in stack[sibling + 1 :]):
                close(sibling)
        if m[3].endswith("/"):
            continue
        stack.append((name, main, told, ever))
        open_count[name] = open_count.get(name, 0) + 1
        if name in ARTICLE:
            told, main = told and main, True
        if (name in ASIDE and not (name in ("header", "figure") and main)) or (name not in ARTICLE and any(NAMED.search(a or b or c) for a, b, c in _ATTRIBUTE.findall(m[3]))):
            told = ever = True
        if name not in LINES and stack[-1][2:] == (told, ever):
            lines.append(_Line("", 0, *stack[-1][1:]))
    end_line()
    return lines


def _runs(sizes: list[int], window: int) -> Iterator[tuple[int, int, int]]:
    """(first line, line after the last, highest window) between each surge and its dive."""
    start, peak, gap, total = None, 0, 0, 0
    for i, size in enumerate(sizes):
        total += size - (sizes[i - window] if i >= window else 0)
        if size:
            start = i if start is None else start
            gap, last = 0, i
            peak = max(peak, total)
        elif start is not None:
            gap += 1
            if gap >= window:
                yield start, last + 1, peak
                start, peak = None, 0
    if start is not None:
        yield start, last + 1, peak


def main_text(page: str | None, window: int = WINDOW, surge: int = SURGE) -> str:
    lines = _lines(page or "")
    sure = any(line.main and not line.ever and line.text for line in lines)
    bounded = sure or any(line.main and not line.told and line.text for line in lines)
    # The distributions: one of the lines that no tag speaks against, and one of each stretch of others.
    parts: list[tuple[bool, list[_Line], list[int]]] = [(False, [], [])]
    places: list[tuple[int, int]] = []
    faded = 0
    for line in lines:
        against = (line.ever if sure or not bounded else line.told) or (bounded and not line.main)
        if against and not faded:
            parts.append((True, [], []))
            faded = len(parts) - 1
            parts[0][1].append(_Line("", 0, False, False, False))
            parts[0][2].append(0)
        elif not against:
            faded = 0
        _, own, sizes = parts[faded]
        size = len(line.text) * (LIFT if bounded and not against else 1)
        places.append((faded, len(own)))
        own.append(line)
        sizes.append(size // FADE if against or (not bounded and line.text and line.linked >= LINKED * len(line.text)) else size)
    kept = [[False] * len(own) for _, own, _ in parts]
    runs = [(part, *run) for part, (_, _, sizes) in enumerate(parts) for run in _runs(sizes, window)]
    for part, first, last, _ in [r for r in runs if r[3] >= surge] or sorted(runs, key=lambda r: -r[3])[:1]:
        kept[part][first:last] = [size > 0 for size in parts[part][2][first:last]]
    return " ".join(line.text for line, (part, i) in zip(lines, places, strict=True) if kept[part][i])


def extract(pages: DataFrame, window: int = WINDOW, surge: int = SURGE) -> DataFrame:
    """page_id, url, text and n_chars of every page."""

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = [main_text(h, window, surge) for _, some in slices(batch.column(2)) for h in some.to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(texts, pa.string()), pa.array(map(len, texts), pa.int64())], ["page_id", "url", "text", "n_chars"])

    return pages.select("page_id", "url", "html").mapInArrow(tidied(each), "page_id long, url string, text string, n_chars long")
