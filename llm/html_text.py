"""Main text of web pages: parser events, text-to-tag ratios, Gaussian smoothing and a threshold."""

from __future__ import annotations

import re
from collections.abc import Iterator
from html.parser import HTMLParser

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from llm.common import slices

# Element and attribute names with a known role.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
SILENT = frozenset("script style noscript template head title svg iframe object canvas audio video select option textarea button".split())
BLOCK = frozenset("address article aside blockquote body caption center dd details dialog div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr html legend li main menu nav ol p pre section summary table tbody td tfoot th thead tr ul".split())
#: Elements that can hold an article whole, and elements that usually hold something else.
HOLDERS = frozenset("article main body section div table tbody tr td center".split())
BESIDE = frozenset("nav aside footer dialog menu".split())
ROLES = frozenset("navigation banner contentinfo complementary search dialog alertdialog menu menubar form".split())
#: Words of class and id that hint at what is not the article.
ASIDE = re.compile(r"(?:^|[-_ ])(?:ads?|advert\w*|adsense|sponsor\w*|promo\w*|banner|cookie\w*|consent|gdpr|notice|notices|alert|popup|modal|overlay|newsletter|subscribe|subscription|signup|sidebar\w*|side|widget\w*|nav\w*|menu\w*|breadcrumb\w*|pagination|pager|footer\w*|header|masthead|comment\w*|disqus|respond|replies|reply|share|sharing|social|related|recommend\w*|toolbar|login|search|toc|skip\w*|hidden)(?:$|[-_ ])", re.I)
#: Inside an article, its own header belongs to it.
HEADER = re.compile(r"(?<![a-z])(?:header|masthead)(?![a-z])", re.I)
HIDDEN = re.compile(r"display\s*:\s*none|visibility\s*:\s*hidden", re.I)
SPACE = re.compile(r"\s+")
SIGMA = 1.0


class Blocks(HTMLParser):
    """Collects lines ``(text, tags, element)``: the white-space folded text between two block tags, the tags met in it, and the number of
    the element that holds it. ``tags``, ``above`` and ``beside`` describe the elements: name, holder, and
    how surely they are no part of the article (0: nothing says so, 1: a class, id, role or form hints at it, 2: the element's name says it)."""

    def __init__(self):
        super().__init__(convert_charrefs=True)
        self.lines: list[tuple[str, int, int]] = []
        self.tags, self.above, self.beside = ["#page"], [-1], [0]
        self.open: list[tuple[str, bool, int]] = []
        self.mute, self.article, self.seen, self.text = 0, 0, 0, []

    def holder(self) -> int:
        return self.open[-1][2] if self.open else 0

    def flush(self) -> None:
        if body := SPACE.sub(" ", "".join(self.text)).strip():
            self.lines.append((body, self.seen, self.holder()))
        self.text, self.seen = [], 0

    def hinted(self, tag: str, attrs: list[tuple[str, str | None]]) -> int:
        if tag in ("html", "body", "article", "main"):
            return 0
        if tag in BESIDE or tag == "header" and not self.article:
            return 2
        return int(tag == "form" or any(k == "role" and v and v.lower() in ROLES or k in ("class", "id") and v and ASIDE.search(HEADER.sub("", v) if self.article else v) for k, v in attrs))

    def handle_starttag(self, tag, attrs):
        if tag in BLOCK:
            self.flush()
        if tag == "body":  # ends a head that was left open
            self.pop_to(next((i for i, (t, *_) in enumerate(self.open) if t == "head"), len(self.open)))
        self.seen += 1
        if tag in VOID:
            if tag == "br":
                self.text.append(" ")
            return
        if tag in ("p", "li", "dt", "dd", "td", "th", "tr", "option"):  # an open one of these ends where the next begins
            self.close_implied(tag)
        quiet = tag in SILENT or any(k == "hidden" or k == "aria-hidden" and v == "true" or k == "style" and v and HIDDEN.search(v) for k, v in attrs)
        element = self.holder()
        if tag in BLOCK:  # inline elements belong to the line they stand in
            self.tags.append(tag)
            self.above.append(element)
            self.beside.append(self.hinted(tag, attrs))
            element = len(self.tags) - 1
        self.open.append((tag, quiet, element))
        self.mute += quiet
        self.article += tag in ("article", "main")

    def handle_startendtag(self, tag, attrs):
        self.handle_starttag(tag, attrs)
        if tag not in VOID:
            self.handle_endtag(tag)

    def close_implied(self, tag: str) -> None:
        for i in range(len(self.open) - 1, -1, -1):
            if self.open[i][0] == tag:
                self.pop_to(i)
                return
            if self.open[i][0] in BLOCK:
                return

    def pop_to(self, i: int) -> None:
        for tag, quiet, _ in self.open[i:]:
            self.mute -= quiet
            self.article -= tag in ("article", "main")
        del self.open[i:]

    def handle_endtag(self, tag):
        if tag in BLOCK:
            self.flush()
        self.seen += 1
        for i in range(len(self.open) - 1, -1, -1):
            if self.open[i][0] == tag:
                self.pop_to(i)
                break

    def handle_data(self, data):
        if not self.mute:
            self.text.append(data)


def smoothed(ratios: np.ndarray, sigma: float = SIGMA) -> np.ndarray:
    reach = max(1, int(3 * sigma))
    kernel = np.exp(-0.5 * (np.arange(-reach, reach + 1) / sigma) ** 2)
    padded = np.pad(ratios, reach, mode="edge")
    return np.convolve(padded, kernel / kernel.sum(), mode="valid")


def two_clusters(values: np.ndarray) -> float:
    """The threshold between two one-dimensional clusters that least squares make."""
    ordered = np.sort(values)
    low, high = ordered[0], ordered[-1]
    for _ in range(50):
        cut = (low + high) / 2
        below, above = ordered[ordered <= cut], ordered[ordered > cut]
        if not len(below) or not len(above):
            break
        new = below.mean(), above.mean()
        if new == (low, high):
            break
        low, high = new
    return (low + high) / 2


def content_lines(ratios: np.ndarray) -> np.ndarray:
    """Which lines belong to the cluster of high ratios, by their smoothed or their own ratio; all of them where there is one cluster only."""
    smooth = smoothed(ratios)
    if len(ratios) < 3 or smooth.max() <= 2 * smooth.min():
        return np.ones(len(ratios), bool)
    return np.maximum(smooth, ratios) >= min(two_clusters(smooth), smooth.mean())


def _sums(parser: Blocks, amounts: list[tuple[int, float]]) -> list[float]:
    """Each element's amounts, those of the elements in it included."""
    out = [0.0] * len(parser.tags)
    for element, x in amounts:
        out[element] += x
    for e in range(len(out) - 1, 0, -1):
        out[parser.above[e]] += out[e]
    return out


def _holders(parser: Blocks, element: int) -> Iterator[int]:
    while (element := parser.above[element]) > 0:
        yield element


def _outside(parser: Blocks) -> list[bool]:
    """Elements that a name or a hint excludes.

    A hint is ignored if no article or main element outside such elements has text, and all that stands outside them is
    less than a quarter of the element's text: then the hint, not the text, is out of place.
    """
    chars = _sums(parser, [(e, len(t)) for t, _, e in parser.lines])
    hinted, marked = [False] * len(parser.tags), [False] * len(parser.tags)
    for e in range(1, len(hinted)):
        hinted[e] = parser.beside[e] > 0 or hinted[parser.above[e]]
        marked[e] = parser.tags[e] in ("article", "main") or marked[parser.above[e]]
    plain = sum(len(t) for t, _, e in parser.lines if not hinted[e])
    trusted = any(marked[e] and not hinted[e] for *_, e in parser.lines)
    out = [False] * len(parser.tags)
    for e in range(1, len(out)):
        out[e] = out[parser.above[e]] or parser.beside[e] == 2 or parser.beside[e] == 1 and (trusted or 4 * plain >= chars[e])
    return out


def main_text(html: str) -> str:
    """The article's lines joined by line ends.

    A line is the text between two block tags. Its ratio of characters to tags, smoothed over its neighbours, puts it into the
    high or the low of two clusters; lines of elements hinted at as menus, notices and the like take no part. The high
    lines' text is summed by element: the content region is the article (or else main) element that holds at least half of
    it, with all its lines. On pages without such an element the region is the innermost holder of four fifths, from its first to
    its last high line.
    """
    parser = Blocks()
    parser.feed(html)
    parser.close()
    parser.flush()
    outside = _outside(parser)
    lines = [line for line in parser.lines if not outside[line[2]]]
    if not lines:
        return ""
    high = content_lines(np.array([len(text) / max(1, tags) for text, tags, _ in lines]))
    mass = _sums(parser, [(e, len(text)) for (text, _, e), h in zip(lines, high) if h])
    regions: list[int] = []
    for kind in ("article", "main"):
        outer = [e for e in range(1, len(mass)) if parser.tags[e] == kind and not any(parser.tags[h] == kind for h in _holders(parser, e))]
        most = max((mass[e] for e in outer), default=0)
        regions = regions or [e for e in outer if most and 2 * mass[e] >= most]
        if 2 * sum(mass[e] for e in regions) < mass[0]:
            regions = []
    marked = bool(regions)
    if not marked:
        region = 0
        for e in range(1, len(mass)):  # holders come before what they hold
            if parser.above[e] == region and parser.tags[e] in HOLDERS | {"html"} and 5 * mass[e] >= 4 * mass[0]:
                region = e
        regions = [region]
    within = [False] * len(mass)
    for e in range(len(mass)):
        within[e] = e in regions or e > 0 and within[parser.above[e]]
    inside = [i for i, (*_, e) in enumerate(lines) if within[e]]
    if not marked and parser.tags[region] in ("#page", "html", "body"):
        ends = [i for i in inside if high[i]]
        inside = [i for i in inside if ends[0] <= i <= ends[-1]]
    return "\n".join(lines[i][0] for i in inside)


def extract(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """``(page_id, url, text, n_chars)`` per page from its whole html.

    Null or empty html gives the empty string, null ids and urls stay null, repeated rows come back as often as they came, an empty table gives none,
    and columns besides the three are not read, whatever their names.
    """
    own = pages.select(pages[id_col].alias("page_id"), pages[url_col].alias("url"), pages[html_col].alias("html"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in slices(batches, 64):
            texts = [main_text(h) if h else "" for h in part.column("html").to_pylist()]
            yield pa.RecordBatch.from_arrays([part.column("page_id").cast(pa.int64()), part.column("url").cast(pa.string()), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], ["page_id", "url", "text", "n_chars"])

    return own.mapInArrow(run, "page_id long, url string, text string, n_chars long")


def query(spark, sf_dir: str) -> DataFrame:
    return extract(spark.read.parquet(f"{sf_dir}/pages.parquet"))
