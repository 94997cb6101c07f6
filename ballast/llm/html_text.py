"""Main text of HTML pages: parser events, text-to-tag ratio by line, Gaussian smoothing and threshold clustering.

The standard library's parser is fed a page in pieces and its events make lines: a block element ends a line, and a
line keeps its characters of text, those inside links, its tags and the element that encloses it. Elements that by name, role or class
are never main text (navigation, headers and footers of the page, sidebars, forms, scripts, adverts, notices, comments) are marked
as they open. Each line's ratio is text by tags; ratios are smoothed by a Gaussian over lines and two clusters
are split at the threshold that 2-means finds. The content region is the outermost articles and mains of the page together where they
hold all lines of the upper cluster. Else it is the smallest element that holds all these lines, and every element around that one as long as
no line that is mostly links comes in with it. The region's unmarked lines, short ones too, are the result in page order.

Every step takes time in proportion to the page: what is open is kept by tag, so no event walks the stack, and regions are ranges of
the numbers that elements get as they open.

Defined results: null and empty HTML give empty text; a page without any upper line gives its unmarked lines; repeated
rows each get their own; markup that never closes is closed at the end.
"""

from __future__ import annotations

import re
from bisect import bisect_right
from collections import defaultdict
from html.parser import HTMLParser
from typing import NamedTuple

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import ident

#: Element names.
VOID = set("area base br col embed hr img input link meta param source track wbr".split())
BLOCK = set(
    "address article aside blockquote body caption center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 head header hgroup html legend li main menu nav "
    "noscript ol optgroup option p pre section select summary table tbody td tfoot th thead title tr ul".split()
)
SKIP = set("script style noscript template title head nav footer aside form button select textarea iframe object svg canvas dialog menu input label option".split())
CLOSES = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}}
BARRIER = ("ul", "ol", "dl", "table", "select")
#: Words of a class or an id that mark what is not main text, and those that do so outside articles only.
MARKS = re.compile(
    r"(?:^|[\s_-])(?:ads?|advert\w*|sponsor\w*|promo\w*|nav|navbar|navigation|menu|breadcrumbs?|pagination|pager|toolbar|sidebar|footer|cookies?|consent|notice|popup|modal|overlay|newsletter|subscribe|"
    r"comments?|disqus|replies|respond)(?:$|[\s_-])",
    re.I,
)
PAGE_MARKS = re.compile(r"(?:^|[\s_-])(?:header|masthead|banner|copyright)(?:$|[\s_-])", re.I)
ROLES = set("navigation banner contentinfo complementary search form dialog alert menu menubar toolbar".split())
#: A tag, comment or declaration that the page ends in is no text.
UNENDED = re.compile(r"<[a-zA-Z/!?]")
WHITE = re.compile(r"\s+")
PIECE = 65_536


class Line(NamedTuple):
    """text, how many of its characters are in links, tags, the number of the block around it, that of the outermost article (0: none), marked."""

    text: str
    linked: int
    tags: int
    block: int
    root: int
    marked: bool


class Lines(HTMLParser):
    """Events to lines. Elements are numbered as they open; ends has the number of each one's last descendant."""

    def __init__(self) -> None:
        super().__init__(convert_charrefs=True)
        self.stack: list[tuple[str, int, int, bool]] = [("", 0, 0, False)]  # tag, number, outermost article, marked
        self.open: dict[str, list[int]] = defaultdict(list)  # where on the stack each tag is
        self.blocks: list[int] = [0]  # where blocks other than paragraphs are
        self.parent, self.ends = [0], [0]
        self.lines: list[Line] = []
        self.text: list[str] = []
        self.tags, self.linked = 0, 0

    def flush(self) -> None:
        text = WHITE.sub(" ", "".join(self.text)).strip()
        if text or self.tags:
            at = max(self.blocks[-1], *self.open["p"][-1:], 0)
            _, _, root, marked = self.stack[-1]
            self.lines.append(Line(text, min(self.linked, len(text)), self.tags, self.stack[at][1], root, marked))
        self.text, self.tags, self.linked = [], 0, 0

    def pop(self, at: int) -> None:
        """Closes all from this place on the stack."""
        while len(self.stack) > at:
            tag, number, _, _ = self.stack.pop()
            self.open[tag].pop()
            self.ends[number] = len(self.parent) - 1
            if self.blocks[-1] == len(self.stack):
                self.blocks.pop()

    def handle_starttag(self, tag: str, attrs: list) -> None:
        if tag in BLOCK:
            self.flush()
            self.end_implied(tag)
        self.tags += 1
        if tag == "br":
            self.text.append(" ")
        if tag in VOID:
            return
        _, around, root, marked = self.stack[-1]
        number = len(self.parent)
        given = dict(attrs)
        names = f"{given.get('class') or ''} {given.get('id') or ''}".strip()
        marked = marked or tag in SKIP or (tag == "header" and not root) or (given.get("role") or "").lower() in ROLES or "hidden" in given
        if names and not marked and tag not in ("html", "body", "article", "main"):
            marked = bool(MARKS.search(names) or (not root and PAGE_MARKS.search(names)))
        root = root or (number if tag in ("article", "main") else 0)
        self.parent.append(around)
        self.ends.append(number)
        self.open[tag].append(len(self.stack))
        if tag in BLOCK and tag != "p":
            self.blocks.append(len(self.stack))
        self.stack.append((tag, number, root, marked))

    def end_implied(self, tag: str) -> None:
        """A block ends an open paragraph, an item ends the items before it, up to the nearest list or table."""
        if self.open["p"] and self.open["p"][-1] > self.blocks[-1]:
            self.pop(self.open["p"][-1])
        if tag in CLOSES:
            barrier = max(*(x[-1] for t in BARRIER if (x := self.open[t])), 0, 0)
            inside = [x[i] for t in CLOSES[tag] if (i := bisect_right(x := self.open[t], barrier)) < len(x)]
            if inside:
                self.pop(min(inside))

    def handle_startendtag(self, tag: str, attrs: list) -> None:
        self.handle_starttag(tag, attrs)
        if tag not in VOID and tag not in BLOCK:
            self.handle_endtag(tag)

    def handle_endtag(self, tag: str) -> None:
        if tag in BLOCK:
            self.flush()
        self.tags += 1
        if self.open[tag]:
            self.pop(self.open[tag][-1])

    def handle_data(self, data: str) -> None:
        self.text.append(data)
        if self.open["a"]:
            self.linked += len(data)


def smoothed(ratios: np.ndarray, sigma: float) -> np.ndarray:
    reach = int(3 * sigma) + 1
    kernel = np.exp(-0.5 * (np.arange(-reach, reach + 1) / sigma) ** 2)
    return np.convolve(np.pad(ratios, reach, mode="edge"), kernel / kernel.sum(), mode="valid")


def threshold(values: np.ndarray) -> float:
    """The midpoint between the means of two clusters, by Lloyd's steps from the extremes."""
    low, high = float(values.min()), float(values.max())
    for _ in range(50):
        cut = (low + high) / 2
        upper = values > cut
        if upper.all() or not upper.any():
            return cut
        new = float(values[~upper].mean()), float(values[upper].mean())
        if new == (low, high):
            return cut
        low, high = new
    return (low + high) / 2


def region(parser: Lines, lines: list[Line], upper: np.ndarray) -> tuple[int, int]:
    """First and last element of the smallest element around all upper lines, widened while no line that is mostly links comes in."""
    blocks = np.array([x.block for x in lines])
    held = blocks[upper & np.array([bool(x.text) for x in lines])]
    if not len(held):
        return 0, len(parser.parent)
    at, last = int(held.min()), int(held.max())
    while at and parser.ends[at] < last:
        at = parser.parent[at]
    links = np.sort(blocks[[2 * x.linked > len(x.text) for x in lines]])
    within = lambda n: np.searchsorted(links, parser.ends[n], "right") - np.searchsorted(links, n)
    now = within(at)
    while at and within(parser.parent[at]) == now:
        at = parser.parent[at]
    return at, parser.ends[at]


def main_text(html: str | None, sigma: float = 1.0) -> str:
    """Text of the content region."""
    parser = Lines()
    at, html = 0, html or ""
    while at < len(html):
        # what waits for the end of a tag is read again with the next piece, which is as long at least
        size = max(PIECE, len(parser.rawdata))
        parser.feed(html[at : at + size])
        at += size
    if UNENDED.match(parser.rawdata):
        parser.rawdata = ""
    parser.close()
    parser.flush()
    parser.pop(1)
    parser.ends[0] = len(parser.parent)
    lines = [x for x in parser.lines if not x.marked]
    if not any(x.text for x in lines):
        return ""
    ratios = np.array([len(x.text) / max(1, x.tags) for x in lines], dtype=np.float64)
    smooth = smoothed(ratios, sigma)
    upper = smooth > threshold(smooth) if smooth.max() > smooth.min() else np.ones(len(lines), dtype=bool)
    if all(x.root for x, up in zip(lines, upper) if x.text and up):
        return "\n".join(x.text for x in lines if x.text and x.root)
    first, last = region(parser, lines, upper)
    return "\n".join(x.text for x in lines if x.text and first <= x.block <= last)


def extracted(pages: DataFrame, keep: list[str] | None = None) -> DataFrame:
    """The columns to keep (all by default) as struct `row`, and text."""
    import pyarrow as pa

    row = F.struct(*[F.col(ident(c)) for c in (pages.columns if keep is None else keep)]).alias("row")
    df = pages.select(row, F.col("html"))

    def run(batches):
        for b in batches:
            for at in range(0, b.num_rows, 256):
                part = b.slice(at, 256)
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array([main_text(x) for x in part.column(1).to_pylist()], pa.string())], names=["row", "text"])

    return df.mapInArrow(run, df.select("row", F.lit("").alias("text")).schema)
