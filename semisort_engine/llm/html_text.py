"""Main text of web pages from streamed parser events.

The standard library's parser streams tags and text. Block tags end a line; each line knows how many characters of text
and how many tags it has, its text-to-tag ratio, and the containers it stands in. Ratios are smoothed along the page by
a Gaussian and split into two clusters around a threshold (two means); lines above it are content, whatever stands round
them. Lines under page furniture (menus, headers and footers, sidebars, notices, adverts, forms, reader comments) are
left out before. Content is then extended: a container marked as an article that holds content is taken whole, so a
short paragraph between long ones stays; without such a container so is all between the first and the last content
line. A marked container without content is not taken.

Character references are decoded, white space becomes one space, lines are joined by one space. Nulls: a null page is
empty and its text too. Broken markup (tags that don't close, close twice or end the page) is read as far as it goes.
Rows with equal ids are separate pages. Other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from html.parser import HTMLParser

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Width of the smoothing in lines; how far apart two clusters of ratios must be to be two.
SIGMA, APART = 1.5, 2.0
BLOCKS = frozenset("address article aside blockquote body center dd details dialog dir div dl dt fieldset figcaption figure footer form frameset h1 h2 h3 h4 h5 h6 head header hgroup hr html li main menu nav ol p pre section summary table tbody td tfoot th thead title tr ul".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
#: Never text of the page.
SILENT = frozenset("script style noscript template head title svg math iframe object canvas audio video select button textarea option datalist".split())
FURNITURE = frozenset("nav footer aside form menu dialog".split())
ARTICLE = frozenset("article main".split())
_FURNITURE_NAME = regex.compile(
    r"(?<![a-z])(ads?|advert\w*|adsense|banner|sponsor\w*|promo\w*|nav\w*|menu\w*|breadcrumbs?|footer|foot|masthead|header|site-?header|page-?header|sidebar\w*|side-?bar|widget\w*|related|recommend\w*|share|sharing|social|cookies?|consent|gdpr|notice|notification|alert|newsletter|subscribe|signup|login|search|popup|modal|overlay|comments?|comment-?\w*|replies|reply|respond|disqus|pagination|pager|toolbar|skip-?link)(?![a-z])"
)
_ARTICLE_NAME = regex.compile(r"(?<![a-z])(article|post|entry|story|main|content)(-?(body|content|text|main))?(?![a-z])")
_SPACE = regex.compile(r"\s+")


@dataclass
class Line:
    text: str
    tags: int
    furniture: bool
    article: int


@dataclass
class _Open:
    tag: str
    silent: bool
    furniture: bool
    article: int


class LineReader(HTMLParser):
    """Turns events into lines. ``article`` numbers the outermost marked container a line stands in; 0: none."""

    def __init__(self) -> None:
        super().__init__(convert_charrefs=True)
        self.lines: list[Line] = []
        self.stack: list[_Open] = [_Open("", False, False, 0)]
        self.parts: list[str] = []
        self.tags = self.articles = 0

    def _end_line(self) -> None:
        text = _SPACE.sub(" ", "".join(self.parts)).strip()
        top = self.stack[-1]
        if text:
            self.lines.append(Line(text, self.tags, top.furniture, top.article))
            self.tags = 0
        self.parts = []

    def handle_starttag(self, tag: str, attrs: list[tuple[str, str | None]]) -> None:
        if tag in BLOCKS:
            self._end_line()
        self.tags += 1
        if tag == "br":
            self.parts.append(" ")
        if tag in VOID:
            return
        if tag in ("p", "li") and self.stack[-1].tag == tag:
            self.stack.pop()
        up = self.stack[-1]
        names = " ".join(v.lower() for k, v in attrs if v and k in ("class", "id", "role"))
        hidden = any(k == "hidden" or (k == "aria-hidden" and v == "true") or (k == "style" and v and "display:none" in v.replace(" ", "").lower()) for k, v in attrs)
        is_article = tag in ARTICLE or bool(names and _ARTICLE_NAME.search(names) and tag in ("div", "section"))
        named = bool(names and tag not in ("body", "html", *ARTICLE) and _FURNITURE_NAME.search(names))
        # a heading block inside the article is its own; one of the page isn't
        furniture = up.furniture or tag in FURNITURE or named or hidden or (tag == "header" and not up.article)
        article = up.article
        if is_article and not furniture and not article:
            self.articles += 1
            article = self.articles
        self.stack.append(_Open(tag, up.silent or tag in SILENT, furniture, article))

    def handle_startendtag(self, tag: str, attrs: list[tuple[str, str | None]]) -> None:
        if tag in VOID:
            self.handle_starttag(tag, attrs)
        else:
            self.handle_starttag(tag, attrs)
            self.handle_endtag(tag)

    def handle_endtag(self, tag: str) -> None:
        self.tags += 1
        if tag in BLOCKS:
            self._end_line()
        for i in range(len(self.stack) - 1, 0, -1):
            if self.stack[i].tag == tag:
                del self.stack[i:]
                return

    def handle_data(self, data: str) -> None:
        if not self.stack[-1].silent:
            self.parts.append(data)


def read_lines(html: str) -> list[Line]:
    reader = LineReader()
    reader.feed(html)
    reader.close()
    reader._end_line()
    return reader.lines


def smoothed(ratios: np.ndarray, sigma: float = SIGMA) -> np.ndarray:
    reach = max(1, int(np.ceil(3 * sigma)))
    kernel = np.exp(-0.5 * (np.arange(-reach, reach + 1) / sigma) ** 2)
    total = np.convolve(ratios, kernel)[reach : reach + len(ratios)]
    return total / np.convolve(np.ones(len(ratios)), kernel)[reach : reach + len(ratios)]


def threshold(values: np.ndarray) -> float:
    """Between the two means that the values cluster around."""
    cut = float(values.mean())
    for _ in range(50):
        low, high = values[values <= cut], values[values > cut]
        if not len(low) or not len(high):
            break
        if high.mean() < APART * low.mean():
            return float(values.min())  # one cluster: all of it is content
        nxt = float(low.mean() + high.mean()) / 2
        if abs(nxt - cut) < 1e-9:
            break
        cut = nxt
    return cut


def main_text(html: str | None) -> str:
    lines = read_lines(html or "")
    body = [x for x in lines if not x.furniture]
    if not body:
        return ""
    ratio = np.array([len(x.text) / max(1, x.tags) for x in body])
    smooth = smoothed(ratio)
    content = smooth >= threshold(smooth)
    at = np.flatnonzero(content)
    chosen = {body[i].article for i in at} - {0}
    loose = [i for i in at if not body[i].article]
    reach = range(loose[0], loose[-1] + 1) if loose and not chosen else loose
    taken = {*reach, *(i for i, x in enumerate(body) if x.article in chosen)}
    return " ".join(body[i].text for i in sorted(taken))


def extract(df: DataFrame) -> DataFrame:
    """``page_id, url, text, n_chars`` of every page."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            texts = [main_text(h.as_py()) for h in b.column(2)]
            n = pa.array([len(t) for t in texts], pa.int64())
            safe = pa.array([t.encode("utf-8", "replace").decode() for t in texts], pa.string())
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), safe, n], ["page_id", "url", "text", "n_chars"])

    rows = df.select(F.col("page_id").cast("bigint"), F.col("url").cast("string"), F.col("html").cast("string"))
    return rows.mapInArrow(run, "page_id bigint, url string, text string, n_chars bigint")
