"""Main text of web pages: parser events, text-to-tag ratios of their lines, smoothing, threshold clustering."""

from __future__ import annotations

from collections.abc import Iterator
from html.parser import HTMLParser

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

# Element names of HTML.
#: Text inside is no part of a page's main text.
APART = frozenset("head title script style noscript template nav header footer aside form button select option textarea input menu dialog iframe object svg canvas math audio video datalist".split())
#: Their start and end break a line of text.
BLOCKS = frozenset("html body main article section div p h1 h2 h3 h4 h5 h6 ul ol li dl dt dd table caption thead tbody tfoot tr td th blockquote pre figure figcaption address hr center details summary hgroup fieldset legend".split()) | APART
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
#: Words of a class, id or role that name what stands beside the main text.
BESIDE = frozenset("ad ads advert adverts advertisement advertising banner promo promoted sponsor sponsored sidebar sidebars side rail widget nav navbar navigation menu menubar breadcrumb breadcrumbs header masthead footer comment comments reply replies respond disqus notice notices cookie cookies consent gdpr alert popup modal overlay newsletter subscribe subscription signup login share sharing social related recommended recommendations search toolbar skip pagination pager copyright complementary contentinfo advertorial".split())
#: Elements whose start ends an open paragraph, as browsers do.
_ENDS_P = BLOCKS - frozenset(("html", "body", "head"))


#: Elements in which a paragraph that is open outside stays open.
_HOLDS_P = frozenset("html table caption td th button object template".split())
#: What the ratios of an article or main element with all the page's text are multiplied by, less 1; with a part of it by as much less.
HINT = 2.0


def _beside(tag: str, attrs) -> bool:
    """Do the attributes name what stands beside the main text? An article is judged by whole names: one may well be "with-sidebar"."""
    for name, value in attrs:
        if name == "hidden" or name == "aria-hidden" and value == "true":
            return True
        if value and name in ("class", "id", "role"):
            value = value.lower() if tag == "article" else value.lower().replace("-", " ").replace("_", " ")
            if not BESIDE.isdisjoint(value.split()):
                return True
    return False


class LineEvents(HTMLParser):
    """Collects the lines of a page as the parser streams through it: text, tags met in it, whether it stands apart, and the article or main
    element that it stands in (numbers from 1 on for outermost ones, 0 outside).

    Memory is that of the page's text and open elements. Elements that stand apart hold all inside them; an end
    tag closes everything that was opened after its start, and is ignored if it was never opened. Unclosed elements end with the page;
    marked sections, which HTML does not have, are skipped as comments.
    """

    def __init__(self):
        super().__init__(convert_charrefs=True)
        self.lines: list[tuple[str, int, bool, int]] = []
        self.open: list[tuple[str, bool]] = []
        self.count: dict[str, int] = {}
        self.apart = self.inner = self.tags = self.regions = 0
        self.text: list[str] = []

    def line(self) -> None:
        if self.text:
            words = " ".join("".join(self.text).split())
            if words or self.apart:
                self.lines.append((words, self.tags, self.apart > 0, self.regions if self.inner else 0))
            self.text = []
        self.tags = 0

    def push(self, tag: str, apart: bool) -> None:
        self.open.append((tag, apart))
        self.count[tag] = self.count.get(tag, 0) + 1
        self.apart += apart
        if tag in ("article", "main"):
            self.regions += not self.inner
            self.inner += 1

    def pop(self, at: int) -> None:
        for tag, apart in self.open[at:]:
            self.count[tag] -= 1
            self.apart -= apart
            self.inner -= tag in ("article", "main")
        del self.open[at:]

    def handle_starttag(self, tag, attrs):
        if tag in BLOCKS:
            self.line()
            if tag in _ENDS_P and self.count.get("p"):
                self.close_paragraph()
            self.tags += 1
            if tag not in VOID:
                self.push(tag, tag in APART and not (tag == "header" and self.inner) or bool(attrs) and tag not in ("html", "body", "main") and _beside(tag, attrs))
            return
        self.tags += 1
        if tag == "br":
            self.text.append(" ")
        elif tag not in VOID:
            apart = bool(attrs) and _beside(tag, attrs)
            if apart:
                self.line()
            self.push(tag, apart)

    def handle_startendtag(self, tag, attrs):
        self.handle_starttag(tag, attrs)
        if tag not in VOID:
            self.handle_endtag(tag)

    def close_paragraph(self):
        for at in range(len(self.open) - 1, -1, -1):
            if self.open[at][0] == "p":
                self.pop(at)
                return
            if self.open[at][0] in _HOLDS_P:
                return

    def handle_endtag(self, tag):
        block = tag in BLOCKS
        if block:
            self.line()
        self.tags += 1
        if not self.count.get(tag):
            return
        for at in range(len(self.open) - 1, -1, -1):
            if self.open[at][0] == tag:
                if not block and any(apart for _, apart in self.open[at:]):
                    self.line()
                self.pop(at)
                return
            if not block and self.open[at][0] in BLOCKS:
                return

    def handle_data(self, data):
        self.text.append(data)

    def parse_marked_section(self, i, report=1):
        end = self.rawdata.find(">", i + 3)
        return end + 1 if end >= 0 else -1


def page_lines(html: str) -> list[tuple[str, int, bool, int]]:
    """(text, tags, stands apart, number of the article or main element around it) of each line of a page."""
    parser = LineEvents()
    parser.feed(html)
    parser.close()
    parser.line()
    return parser.lines


def smooth(ratios: np.ndarray, sigma: float) -> np.ndarray:
    """Gaussian smoothing over neighbouring lines; weights at the ends are those of the lines that are there."""
    radius = max(1, int(np.ceil(2 * sigma)))
    kernel = np.exp(-0.5 * (np.arange(-radius, radius + 1) / sigma) ** 2)
    return np.convolve(ratios, kernel, "full")[radius:-radius] / np.convolve(np.ones(len(ratios)), kernel, "full")[radius:-radius]


def content_lines(lines: list[tuple[str, int, bool, int]], sigma: float = 1.0) -> list[str]:
    """Lines of the content regions of a page.

    A region is what stands in one outermost article or main element, or a run of lines outside between lines of such elements or
    lines that stand apart. Each line has its text-to-tag ratio, 0 if it stands apart; in an article or main element it is
    multiplied by 1 + HINT * the element's share of the page's text. The ratios of a region are smoothed, and those of the page split into a low and
    a high cluster at their standard deviation. A region is content if a line of it is in the high cluster, or if it is the best of the page;
    its lines stay together, short ones too.
    """
    inside = np.array([not x[2] and bool(x[0]) for x in lines], bool)
    if not inside.any():
        return []
    chars, element = np.array([len(x[0]) for x in lines]) * inside, np.array([x[3] for x in lines])
    share = np.bincount(element, chars) / chars.sum()
    share[0] = 0
    ratios = chars / np.maximum(1, [x[1] for x in lines]) * (1 + HINT * share[element])
    runs = np.cumsum(np.r_[False, (inside[1:] != inside[:-1]) | (element[1:] != element[:-1])])
    region = np.where(element > 0, len(lines) + element, runs)
    regions: dict[int, list[int]] = {}
    for k in np.flatnonzero(inside).tolist():
        regions.setdefault(int(region[k]), []).append(k)
    heights = {r: float(smooth(ratios[held], sigma).max()) for r, held in regions.items()}
    threshold = min(float(ratios.std()), max(heights.values()))
    return [lines[k][0] for k in sorted(k for r, held in regions.items() if heights[r] >= threshold for k in held)]


def main_text(html: str) -> str:
    """Blocks of the main text in page order, white space inside each made one blank, joined by an empty line."""
    return "\n\n".join(content_lines(page_lines(html)))


def extract(df: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """(page_id, url, text, n_chars) of each row; a null or empty page, or one without main text, gives an empty text. Broken markup is read as far as
    browsers do. Rows don't meet, repeated and null ids are rows like any other, other columns are left out, nothing is exchanged; an empty table gives an empty result."""

    def work(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in it:
            texts = [main_text(x) if x else "" for x in batch.column("html").to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column("page_id"), batch.column("url"), pa.array(texts, pa.string()), pa.array(map(len, texts), pa.int64())], ["page_id", "url", "text", "n_chars"])

    pages = df.select(F.col(id_col).alias("page_id"), F.col(url_col).alias("url"), F.col(html_col).alias("html"))
    return pages.mapInArrow(work, f"page_id {pages.schema['page_id'].dataType.simpleString()}, url {pages.schema['url'].dataType.simpleString()}, text string, n_chars bigint")
