"""Main text of web pages from a stream of parser events.

The standard library's parser gives events; text between two block-level tags is one
line. A line's text-to-tag ratio (its characters over the tags met since the line
before) is smoothed with a Gaussian, and a two-means threshold parts the lines into
content and the rest. The content lines choose the region: from the page downwards, the
container that holds nearly all of their text, as long as no content line, no heading and,
below the body, no paragraph stays behind. All lines of its own are returned, and whatever
stands from the part that holds its first content line (below the body: paragraph) to the
one that holds its last.

Names of tags and classes are priors. Menus, footers, sidebars, scripts and the like never
count. Forms, headers and elements whose class, id or role consists of such words do not
count either, unless they hold an article and most of the content text. Where articles
hold a fair share of the content text, they are the region, all of them and whole.

Null and empty pages give an empty text, as do pages without a line of text. Markup
that is never closed ends with its parent. Repeated rows and ties (the first region
wins) are defined; an empty table gives an empty result; further columns are ignored.
A page is handled whole, in time proportional to its length however deep it nests.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator
from html.parser import HTMLParser
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Fixed values of HTML: elements that never close, and elements that part lines.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
BLOCK = frozenset(
    "address article aside blockquote body caption center dd details dialog dir div dl dt fieldset figcaption figure footer form "
    "h1 h2 h3 h4 h5 h6 head header hgroup hr html legend li main menu nav ol option p pre search section summary table tbody td "
    "tfoot th thead title tr ul".split()
)
#: Elements whose text nobody sees, and elements whose text is no content.
UNSEEN = frozenset("canvas datalist head iframe noscript object script select style svg template textarea title".split())
DROPPED = UNSEEN | frozenset("aside button dialog footer menu nav".split())
#: Elements that may be no content.
DOUBTFUL = frozenset("form header".split())
#: Words of a class, id or role that mark what may be no content, and words that may stand beside them.
MARKS = frozenset(
    "ad ads advert adverts advertisement advertising alert banner breadcrumb breadcrumbs comment comments complementary contentinfo cookie cookies consent "
    "disclaimer disqus footer header masthead menu menubar modal nav navbar navigation newsletter notice notices notification popup promo "
    "promoted promotion recommended related reply replies search share sharing sidebar sidebars skip skyscraper social sponsor sponsored "
    "subscribe toolbar widget widgets".split()
)
BESIDE = frozenset("area bar block bottom box column container div form global group inner item left links list main outer page primary right secondary section site stories thread top wrap wrapper".split())
SECTIONS = frozenset("article main".split())
CONTAINERS = frozenset("article main div section td body".split())
HEADINGS = frozenset("h1 h2 h3 h4 h5 h6".split())
SIGMA = 1.0
#: Share of the content text that a region holds, and that articles hold where they are preferred.
NEARLY_ALL, FAIR = 0.9, 0.25

_split = re.compile(r"[^a-z0-9]+").split
_camel = re.compile(r"(?<=[a-z0-9])(?=[A-Z])")


def marked(attrs: list[tuple[str, str | None]]) -> bool:
    """Whether the element is hidden, or a word of its class, id or role is a mark, maybe with words beside it."""
    for name, value in attrs:
        if name == "hidden":
            return True
        if value and name in ("class", "id", "role"):
            for word in value.split():
                parts = [x for x in _split(_camel.sub("-", word).lower()) if x and not x.isdigit()]
                if not MARKS.isdisjoint(parts) and all(x in MARKS or x in BESIDE for x in parts):
                    return True
    return False


class Line(NamedTuple):
    text: str
    tags: int  # met since the line before
    node: int  # innermost container or doubtful element
    dropped: bool
    heading: bool
    paragraph: bool


class _Lines(HTMLParser):
    """Lines of a page, and the tree of its containers and doubtful elements."""

    def __init__(self) -> None:
        super().__init__(convert_charrefs=True)
        self.stack: list[tuple[str, bool, int]] = [("", False, 0)]  # open elements: tag, dropped, node
        self.parent, self.doubtful, self.section, self.outer = [0], [False], [False], [True]
        self.open: Counter[str] = Counter()
        self.inside: list[Counter[str]] = [Counter()]  # open elements within each open container
        self.unseen = self.headings = self.tags = 0
        self.parts: list[str] = []
        self.lines: list[Line] = []

    def cut(self) -> None:
        if self.parts:
            text = " ".join("".join(self.parts).split())
            self.parts = []
            if text:
                _, dropped, node = self.stack[-1]
                self.lines.append(Line(text, self.tags, node, dropped, self.headings > 0, self.inside[-1]["p"] > 0))
                self.tags = 0

    def push(self, tag: str, dropped: bool, node: int) -> None:
        self.stack.append((tag, dropped, node))
        self.open[tag] += 1
        self.inside[-1][tag] += 1
        if tag in CONTAINERS:
            self.inside.append(Counter())
        self.unseen += tag in UNSEEN
        self.headings += tag in HEADINGS

    def pop(self) -> None:
        tag = self.stack.pop()[0]
        if tag in CONTAINERS:
            self.inside.pop()
        self.open[tag] -= 1
        self.inside[-1][tag] -= 1
        self.unseen -= tag in UNSEEN
        self.headings -= tag in HEADINGS

    def handle_starttag(self, tag: str, attrs: list[tuple[str, str | None]]) -> None:
        doubtful = tag in DOUBTFUL or (bool(attrs) and marked(attrs))
        if tag == "br":
            self.parts.append(" ")
        elif tag in BLOCK or tag in DROPPED or doubtful:
            self.cut()
            if tag in ("p", "li", "option", "tr", "td", "th", "dt", "dd") and self.stack[-1][0] == tag:
                self.pop()  # their end tags may be left out
        self.tags += 1
        if tag in VOID:
            return
        _, dropped, node = self.stack[-1]
        if tag in CONTAINERS or doubtful:
            self.parent.append(node)
            self.doubtful.append(doubtful)
            self.section.append(tag in SECTIONS)
            self.outer.append(tag == "body")
            node = len(self.parent) - 1
        self.push(tag, dropped or tag in DROPPED, node)

    def handle_startendtag(self, tag: str, attrs: list[tuple[str, str | None]]) -> None:
        self.handle_starttag(tag, attrs)
        if tag not in VOID:
            self.handle_endtag(tag)

    def handle_endtag(self, tag: str) -> None:
        self.tags += 1
        if tag in BLOCK or tag in DROPPED:
            self.cut()
        beyond = tag in CONTAINERS or tag in DROPPED or tag in DOUBTFUL
        if not (self.open if beyond else self.inside[-1])[tag]:
            return  # a stray end tag closes nothing, and others nothing beyond their container
        while True:
            last, dropped, node = self.stack[-1]
            if (dropped, node) != self.stack[-2][1:]:
                self.cut()
            self.pop()
            if last == tag:
                return

    def handle_data(self, data: str) -> None:
        if not self.unseen:
            self.parts.append(data)

    def close(self) -> None:
        super().close()
        self.cut()


def smoothed(ratios: np.ndarray, sigma: float = SIGMA) -> np.ndarray:
    """Gaussian smoothing; beyond the ends the weights are those of the lines that exist."""
    reach = max(1, int(3 * sigma))
    kernel = np.exp(-0.5 * (np.arange(-reach, reach + 1) / sigma) ** 2)
    mass = np.convolve(np.ones(len(ratios)), kernel)[reach : reach + len(ratios)]
    return np.convolve(ratios, kernel)[reach : reach + len(ratios)] / mass


def threshold(values: np.ndarray) -> float:
    """Midpoint of two means, from the extremes on; equal values all count as content."""
    low, high = float(values.min()), float(values.max())
    for _ in range(20):
        middle = (low + high) / 2
        upper = values >= middle
        if upper.all():
            break
        new = float(values[~upper].mean()), float(values[upper].mean())
        if new == (low, high):
            break
        low, high = new
    return (low + high) / 2


def ratios(lines: list[Line]) -> np.ndarray:
    """Characters of each line over the tags before it."""
    return np.array([len(line.text) / max(line.tags, 1) for line in lines])


def _sums(parent: list[int], own: np.ndarray) -> np.ndarray:
    """Sums over the subtree of each node; a parent has a smaller number than its children."""
    out = own.astype(float).tolist()
    for node in range(len(parent) - 1, 0, -1):
        out[parent[node]] += out[node]
    return np.array(out)


def _below(parent: list[int], own: list[bool]) -> np.ndarray:
    """Whether a node or one above it has the mark."""
    out = list(own)
    for node in range(1, len(parent)):
        out[node] = out[node] or out[parent[node]]
    return np.array(out)


def _chosen(lines: list[Line], parent: list[int], section: list[bool], doubtful: list[bool], outer: list[bool], sigma: float) -> list[str]:
    """The texts of the region that the content lines choose."""
    node = np.array([line.node for line in lines])
    size = np.array([len(line.text) for line in lines], float)
    even = smoothed(ratios(lines), sigma)
    seen = ~np.array([line.dropped for line in lines])
    if not seen.any():
        return []
    mass = lambda some: _sums(parent, np.bincount(node, size * some, len(parent)))
    # Doubtful elements that hold an article and most of the content text count after all.
    held = mass(seen & (even >= threshold(even[seen])))
    articles = _sums(parent, np.array(section))
    closed = _below(parent, [d and not (articles[n] and 2 * held[n] > held[0]) for n, d in enumerate(doubtful)])
    seen &= ~closed[node]
    if not seen.any():
        return []
    content = seen & (even >= threshold(even[seen]))
    inside = _below(parent, section)[node]
    if size[content & inside].sum() >= FAIR * size[content].sum():
        return [lines[i].text for i in np.flatnonzero(seen & inside)]
    lead = seen & (content | np.array([line.heading for line in lines]))
    text = lead | (seen & np.array([line.paragraph for line in lines]))
    held, led, said = mass(content), mass(lead), mass(text)
    children: dict[int, list[int]] = {}
    for n in range(1, len(parent)):
        children.setdefault(parent[n], []).append(n)
    region = 0
    while region in children:
        best = max(children[region], key=lambda n: (held[n], -n))
        if held[best] < NEARLY_ALL * held[region] or led[best] < led[region] or (said[best] < said[region] and not outer[region]):
            break
        region = best
    part = _parts(parent, region)[node]
    own = seen & (part >= 0)
    at = np.flatnonzero((content if outer[region] else text) & own)
    reach = np.arange(len(lines))
    own &= ((reach >= at[0]) & (reach <= at[-1])) | np.isin(part, [part[at[0]], part[at[-1]], region])
    return [lines[i].text for i in np.flatnonzero(own)]


def _parts(parent: list[int], region: int) -> np.ndarray:
    """For every node the child of the region that holds it; the region for itself, -1 for what is outside."""
    out = [-1] * len(parent)
    out[region] = region
    for n in range(region + 1, len(parent)):
        out[n] = n if parent[n] == region else out[parent[n]]
    return np.array(out)


def main_text(html: str | None, sigma: float = SIGMA) -> str:
    parser = _Lines()
    parser.feed(html or "")
    parser.close()
    if not parser.lines:
        return ""
    return "\n\n".join(_chosen(parser.lines, parser.parent, parser.section, parser.doubtful, parser.outer, sigma))


def extract(pages: DataFrame) -> DataFrame:
    """page_id, url, text and its code points, for every page."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            html = batch.column("html")
            for i in range(0, len(batch), 64):
                texts = [main_text(x.as_py()) for x in html.slice(i, 64)]
                rest = [batch.column(c).slice(i, 64) for c in ("page_id", "url")]
                yield pa.RecordBatch.from_arrays([*rest, pa.array(texts, pa.string()), pa.array(list(map(len, texts)), pa.int64())], ["page_id", "url", "text", "n_chars"])

    return pages.select(F.col("page_id").cast("bigint").alias("page_id"), F.col("url").cast("string").alias("url"), "html").mapInArrow(run, "page_id bigint, url string, text string, n_chars bigint")
