"""Main text of HTML pages by text-to-tag ratios.

The standard library's parser streams events into lines, one a block element. Each line has its count of text characters
and of tags; the ratios are smoothed with a Gaussian, and lines above a threshold (the deviation of the smoothed ratios)
cluster into the content region. The region votes for the element that holds most of its text; every block of that
element, but for parts marked as menus, notices, forms, adverts, comments and the like, is the main text. Thereby short
paragraphs between long ones stay.

Cases: a null or empty page, or one without text, has an empty text; unclosed and stray tags are repaired as browsers
do for paragraphs, list items and table cells; repeated rows give repeated results; extra columns are ignored.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from html.parser import HTMLParser

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import slices, table

# Element names by their role.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
BLOCK = frozenset("address article aside blockquote body caption center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr html legend li main menu nav ol p pre search section summary table tbody td tfoot th thead tr ul".split())
SILENT = frozenset("script style noscript template head title iframe object svg canvas audio video map annotation annotation-xml select option button textarea datalist".split())
IN_HEAD = frozenset("base link meta noscript script style template title".split())
BOILERPLATE = frozenset("nav header footer aside form menu dialog".split())
CONTAINERS = frozenset("article main section div body td center form blockquote html".split())
ROLES = frozenset("navigation banner contentinfo complementary search dialog alert alertdialog menu menubar form".split())
MARKED = re.compile(
    r"(?<!with-)(?<!has-)(?<!no-)(?<![a-z0-9])(?:ads?|advert\w*|adsense|banner|sponsor\w*|promo\w*|nav\w*|menu|breadcrumbs?|sidebar|side|header|footer|foot|cookies?|consent|gdpr|notice|popup|modal|overlay|newsletter|subscribe|signup|login|comments?|respond|replies|disqus|share|sharing|social|related|recommend\w*|widget|pagination|pager|copyright|legal|disclaimer|skip|toolbar|masthead)(?:$|[\s_-])",
    re.IGNORECASE,
)
#: Marks that hold even around an article: what readers wrote.
READERS = re.compile(r"(?<![a-z0-9])(?:comments?|comment-\w+|respond|replies|disqus)(?:$|[\s_-])", re.IGNORECASE)
#: Which open elements a start tag ends.
CLOSES = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}, "tbody": {"tbody", "thead", "tfoot", "tr", "td", "th"}}
#: Elements beyond which an implied end does not reach.
SCOPE = {"li": {"ul", "ol", "menu", "dir"}, "dt": {"dl"}, "dd": {"dl"}, "tr": {"table"}, "td": {"table", "tr"}, "th": {"table", "tr"}, "option": {"select"}, "tbody": {"table"}}
#: Standard deviation of the smoothing, in lines.
SIGMA = 1.0


class Lines(HTMLParser):
    """Turns parser events into lines: text, tags, whether the line is marked as boilerplate, and its chain of containers."""

    def __init__(self) -> None:
        super().__init__(convert_charrefs=True)
        self.stack: list[tuple[str, int, int, bool]] = []  # name, element number, mark (0, 1 by a name, 2 for sure), silent
        self.n_elements = 0
        self.names: dict[int, str] = {}
        self.lines: list[tuple[str, int, bool, tuple[int, ...]]] = []
        self.text: list[str] = []
        self.tags = 0
        self.where: tuple[bool, tuple[int, ...]] | None = None

    def end_line(self) -> None:
        text = " ".join("".join(self.text).split())
        if text:
            marked, chain = self.where or (False, ())
            self.lines.append((text, self.tags, marked, chain))
            self.tags = 0
        self.text, self.where = [], None

    def pop_to(self, at: int) -> None:
        if any(x[0] in BLOCK for x in self.stack[at:]):
            self.end_line()
        del self.stack[at:]

    def end_head(self) -> None:
        """The head may be left open; the first thing that cannot be in it ends it."""
        for i, x in enumerate(self.stack[:4]):
            if x[0] == "head":
                self.pop_to(i)
                return

    def handle_starttag(self, tag: str, attrs: list[tuple[str, str | None]]) -> None:
        self.tags += 1
        if self.stack and self.stack[-1][0] == "head" and tag not in IN_HEAD:
            self.end_head()
        if tag == "br":
            self.text.append(" ")
            return
        if tag in BLOCK:
            self.end_line()
            for i in range(len(self.stack) - 1, -1, -1):  # a block ends an open paragraph
                name = self.stack[i][0]
                if name == "p":
                    self.pop_to(i)
                    break
                if name in BLOCK:
                    break
        if tag in CLOSES:
            for i in range(len(self.stack) - 1, -1, -1):
                name = self.stack[i][0]
                if name in SCOPE[tag]:
                    break
                if name in CLOSES[tag]:
                    self.pop_to(i)
                    break
        if tag in VOID:
            return
        outer = self.stack[-1] if self.stack else ("", 0, 0, False)
        own = self.mark(tag, attrs)
        # a wrapper whose name sounds like boilerplate does not hold an article down
        marked = own if tag in ("article", "main") and outer[2] == 1 else max(outer[2], own)
        self.n_elements += 1
        self.names[self.n_elements] = tag
        self.stack.append((tag, self.n_elements, marked, outer[3] or tag in SILENT))

    def mark(self, tag: str, attrs: list[tuple[str, str | None]]) -> int:
        if tag in BOILERPLATE and not (tag == "header" and any(x[0] == "article" for x in self.stack)):
            # a form may wrap the whole page: an article inside it is lifted out
            return 1 if tag == "form" else 2
        if tag in ("html", "body"):
            return 0
        mark = 0
        for name, value in attrs:
            if name in ("hidden", "inert") or (name == "aria-hidden" and value == "true"):
                return 2
            if value and name == "role" and value.lower() in ROLES:
                return 2
            if value and name in ("class", "id"):
                if READERS.search(value):
                    return 2
                found = tag not in ("article", "main") and MARKED.search(value)
                # a head inside an article is its own
                if found and not ("head" in found[0].lower() and any(x[0] == "article" for x in self.stack)):
                    mark = 1
            if value and name == "style" and "display:none" in value.replace(" ", "").lower():
                return 2
        return mark

    def handle_startendtag(self, tag: str, attrs: list[tuple[str, str | None]]) -> None:
        self.handle_starttag(tag, attrs)
        if tag not in VOID and tag not in ("br",) and self.stack and self.stack[-1][0] == tag and tag in ("svg", "iframe", "path"):
            self.handle_endtag(tag)

    def handle_endtag(self, tag: str) -> None:
        self.tags += 1
        for i in range(len(self.stack) - 1, -1, -1):
            if self.stack[i][0] == tag:
                self.pop_to(i)
                return
            if tag not in BLOCK and self.stack[i][0] in BLOCK:
                return  # a stray inline end does not close a block

    def handle_data(self, data: str) -> None:
        if self.stack and self.stack[-1][0] == "head" and not data.isspace():
            self.end_head()
        if self.stack and self.stack[-1][3]:
            return
        if self.where is None:
            if data.isspace():
                return
            chain = tuple(x[1] for x in self.stack if x[0] in CONTAINERS)
            self.where = (bool(self.stack) and self.stack[-1][2] > 0, chain)
        elif self.stack and self.stack[-1][2] > 0 and not self.where[0]:
            return  # a marked inline part of a block
        self.text.append(data)

    def finish(self) -> list[tuple[str, int, bool, tuple[int, ...]]]:
        self.close()
        self.end_line()
        return self.lines


def smoothed(ratio: np.ndarray, sigma: float = SIGMA) -> np.ndarray:
    radius = max(1, int(np.ceil(2 * sigma)))
    x = np.arange(-radius, radius + 1)
    kernel = np.exp(-(x**2) / (2 * sigma**2))
    total = np.convolve(ratio, kernel, "full")[radius : radius + len(ratio)]
    return total / np.convolve(np.ones(len(ratio)), kernel, "full")[radius : radius + len(ratio)]


def content_lines(lines: list[tuple[str, int, bool, tuple[int, ...]]]) -> np.ndarray:
    """Marks the lines whose smoothed ratio of text to tags is at least the deviation of all of them."""
    ratio = np.array([len(t) / max(1, n) for t, n, _, _ in lines])
    s = smoothed(ratio)
    return s >= min(s.std(), s.max())


def main_text(html: str | None) -> str:
    if not html:
        return ""
    parser = Lines()
    parser.feed(html)
    lines = [x for x in parser.finish() if not x[2]]
    if not lines:
        return ""
    chosen = content_lines(lines)
    weight: dict[int, int] = {}
    depth: dict[int, int] = {}
    total = 0
    for (text, _, _, chain), ok in zip(lines, chosen, strict=True):
        if ok:
            total += len(text)
            for d, element in enumerate(chain):
                weight[element] = weight.get(element, 0) + len(text)
                depth[element] = d
    # the deepest article or main element with most of the content region, else the deepest element with nearly all of it
    holders = [e for e, w in weight.items() if 2 * w > total and parser.names[e] in ("article", "main")] or [e for e, w in weight.items() if w >= 0.95 * total]
    if not holders:
        return "\n".join(x[0] for x in lines)
    best = max(holders, key=lambda e: (depth[e], -e))
    return "\n".join(text for text, _, _, chain in lines if best in chain)


def extracted(pages: DataFrame, html_column: str = "html") -> DataFrame:
    """(page_id, url, text) for every page."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for b in slices(whole, "html"):
                texts = [main_text(t.as_py()) for t in b.column(2)]
                yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(texts, pa.string())], ["page_id", "url", "text"])

    return pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), F.col(html_column).cast("string").alias("html")).mapInArrow(run, "page_id long, url string, text string")


def op2_html_extraction(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The main text of every page."""
    return extracted(table(spark, sf_dir, "pages")).withColumn("n_chars", F.length("text").cast("long"))
