"""Main text of web pages by line-block distribution.

Markup is stripped into lines, one per block element. A line weighs the characters outside links, and
double, links included, within an article or main element. Sums over sliding windows of `WINDOW`
lines are taken along the page: a surge is a window of at least `SURGE`, a dive a window of nothing.
The text between a surge and its dive is a hill; within an article or main element it reaches back to
the dive before the surge. Hills are kept if they weigh `SHARE` of the heaviest one. A page without a
surge keeps its heaviest stretch between dives.

Menus, footers, sidebars, forms and page headers by element name or role, and hidden elements, are
empty lines. Class and id names are hints only: an element that sounds like an advert, comments of
readers, a notice and the like is judged by itself, its lines weighing a 16th (or, if the word has
other uses, half), and is cut out of the text around it unless it surges all the same.

Null or empty html gives an empty text. Broken markup: an unclosed element that would be left out is
left out up to the next block only; an unfinished tag at the end is dropped. Every row gives one row,
repeated rows included. Empty tables give no rows; other columns are ignored.
"""

from __future__ import annotations

import re
from html import unescape

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from .common import sliced, small_batches

WINDOW = 3
SURGE = 60
SHARE = 0.1
# Element names and name parts.
_GONE = frozenset("script style noscript template svg math iframe object canvas head title select button textarea".split())
_OUTSIDE = frozenset("nav footer aside form dialog menu".split())
_BLOCK = frozenset(
    "address article aside blockquote body caption center dd details div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hr html legend li main menu nav ol p pre section summary table tbody td tfoot th thead tr ul".split()
)
_VOID = frozenset("area base br col embed hr img input link meta source track wbr".split())
_STRONG = re.compile(
    r"(?:^|[\s_-])(?:ads?|advert\w*|adsense|sponsor\w*|cookies?|notices?|consent|gdpr|newsletter|subscri\w+|signup|sidebar|breadcrumbs?|menu|nav|navbar|navigation|footer|masthead|comments?|disqus|respond|replies|popup|modal|pagination|pager|toolbar|copyright|login)(?:$|[\s_-])",
    re.I,
)
_WEAK = re.compile(r"(?:^|[\s_-])(?:promo\w*|banner|share|sharing|social|side|header|related|recommend\w*|overlay|widgets?|search|skip)(?:$|[\s_-])", re.I)
_ROLES = frozenset("navigation banner contentinfo complementary search form menu menubar dialog alert".split())
_TOKEN = re.compile(r"<!--.*?(?:-->|$)|<![^>]*>|<\?[^>]*>|<(/?)([a-zA-Z][^\s/>]*)((?:\"[^\"]*\"|'[^']*'|[^>\"'])*)>|<[a-zA-Z/!?][^>]*$", re.S)
_ATTRIBUTE = re.compile(r"\b(class|id|role|hidden|aria-hidden)(?:\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+)))?", re.I)
_SPACE = re.compile(r"\s+")


def _judged(name: str, attributes: str, in_main: bool) -> float:
    """Factor on the weight of an element's lines: 0 is left out, 1 plain."""
    if name in _OUTSIDE or (name == "header" and not in_main):
        return 0.0
    factor = 1.0
    if not attributes or name in ("html", "body", "article", "main"):
        return factor
    for key, a, b, c in _ATTRIBUTE.findall(attributes):
        value, key = a or b or c, key.lower()
        if key == "hidden" or (key == "aria-hidden" and value.lower() == "true") or (key == "role" and value.lower() in _ROLES):
            return 0.0
        if key in ("class", "id"):
            factor = min(factor, 1 / 16 if _STRONG.search(value) else 1 / 2 if _WEAK.search(value) else 1.0)
    return factor


class _Closing:
    """Places of closing tags; searched in the page itself, as lower case may have another length."""

    def __init__(self, html: str):
        self.html, self.last = html, {}

    def next(self, name: str, at: int) -> int:
        m = re.compile(f"</{re.escape(name)}", re.I).search(self.html, at)
        return m.start() if m else -1

    def follows(self, name: str, at: int) -> bool:
        if name not in self.last:
            self.last[name] = max((m.start() for m in re.finditer(f"</{re.escape(name)}", self.html, re.I)), default=-1)
        return self.last[name] >= at


def lines_of(html: str) -> list[tuple[str, float, bool, int]]:
    """(text, weight, in article or main, hinted element) for each block, in page order; "" at borders.
    The hinted element is 0 or the running number of an element that a class name speaks against."""
    lines: list[tuple[str, float, bool, int]] = []
    held: list[str] = []
    main = link = plain = hints = 0
    until, depth, factor = "", 0, 1.0  # the element that is left out or hinted, its nesting and factor
    closing = _Closing(html)
    border = [("", 0.0, False, 0)] * WINDOW

    def flush():
        nonlocal plain
        text = _SPACE.sub(" ", unescape("".join(held))).strip()
        if text:
            weight = 2 * len(text) if main else plain
            lines.append((text, weight * factor, main > 0, hints if until else 0))
        held.clear()
        plain = 0

    def gap():
        lines.extend(border[:1] if main else border)

    at = 0
    while True:
        m = _TOKEN.search(html, at)
        text = html[at : m.start() if m else len(html)]
        if text and factor:
            held.append(text)
            if not link:
                plain += len(text)
        if not m:
            break
        at = m.end()
        if m[2] is None:
            continue
        name, close = m[2].lower(), bool(m[1])
        if until:
            over = until == "p?" and name in _BLOCK
            if not over and name == until and m[3][-1:] != "/":
                depth += -1 if close else 1
                over = depth == 0
            if over:
                if factor:
                    flush()
                    gap()
                ended, until, factor = until, "", 1.0
                if ended != "p?":
                    continue
            elif not factor:
                continue
        if name in _GONE:
            if not close:
                stop = closing.next(name, at)
                if stop >= 0:
                    at = stop
                elif name not in ("head", "title"):
                    at = len(html)
                if name not in ("button",):
                    held.append(" ")
            continue
        if name in _BLOCK:
            flush()
        elif name == "br":
            held.append(" ")
        if name in ("article", "main"):
            main = max(0, main + (-1 if close else 1))
            lines.extend(border)
        elif name == "a":
            link = 0 if close else 1
        if not close and not until and name not in _VOID:
            found = _judged(name, m[3], main > 0)
            if found < 1:
                if name not in _BLOCK:
                    flush()
                if name in ("p", "li", "dt", "dd", "td", "tr"):
                    until = "p?"
                elif closing.follows(name, at):
                    until, depth = name, 1
                elif found:
                    until = "p?"
                gap()
                if until:
                    factor, hints = found, hints + 1
    flush()
    return lines


def hills(weights: list[float], reach_back: list[bool], surge: float) -> list[tuple[int, int, float]]:
    """(first line, line after the last, weight) from each surge to its dive."""
    n = len(weights)
    sums = [sum(weights[i : i + WINDOW]) for i in range(n)]
    out, i, dive = [], 0, 0
    while i < n:
        if sums[i] == 0:
            dive = i + 1
        if not weights[i] or sums[i] < surge:
            i += 1
            continue
        end = i
        while end < n and sums[end] > 0:
            end += 1
        start = dive if reach_back[i] else i
        out.append((start, end, sum(weights[start:end])))
        i = dive = end
    return out


def main_text(html: str | None) -> str:
    lines = lines_of(html or "")
    if not lines:
        return ""
    # hinted elements stand by themselves; the text around them has a gap there
    groups: dict[int, list[int]] = {}
    for i, x in enumerate(lines):
        groups.setdefault(x[3], []).append(i)
    found = []
    for surge in (SURGE, 0.0):
        for hinted, own in groups.items():
            if hinted and not surge:
                continue
            for a, b, weight in hills([lines[i][1] if lines[i][0] else 0.0 for i in own], [lines[i][2] for i in own], surge):
                found.append((weight, [i for i in own[a:b] if lines[i][0]]))
        if found:
            break
    most = max((w for w, _ in found), default=0.0)
    if found and not surge:
        found = [max(found, key=lambda x: x[0])]
    kept = sorted(i for w, own in found if w >= SHARE * most for i in own)
    return "\n".join(lines[i][0] for i in kept)


def extract(pages: DataFrame) -> DataFrame:
    """page_id, url, text and n_chars (code points) of every page."""

    def run(batches):
        for part in sliced(batches, "html"):
            texts = [main_text(x) for x in part.column("html").to_pylist()]
            yield pa.RecordBatch.from_arrays([part.column("page_id"), part.column("url"), pa.array(texts, pa.string()), pa.array([len(x) for x in texts], pa.int64())], ["page_id", "url", "text", "n_chars"])

    kinds = dict(pages.dtypes)
    small_batches(pages.sparkSession)
    return pages.select("page_id", "url", "html").mapInArrow(run, f"page_id {kinds['page_id']}, url {kinds['url']}, text string, n_chars bigint")


def op8_html_extraction(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract(spark.read.parquet(f"{sf_dir}/pages.parquet"))
