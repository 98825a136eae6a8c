"""Main text of web pages by line-block distribution.

Markup is stripped to lines, one per block element, with the length of each line's text outside
links.  Sums over windows of consecutive lines surge where the article begins and dive where it
ends; the lines between are kept.  Elements that state that they are no article (scripts, menus,
forms, notices, adverts, comments and so on) become stretches of empty lines, so a window never
joins text over them.
"""

from __future__ import annotations

import html
import re

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .workspace import set_aside

WINDOW = 3
SURGE = 80
GAP = WINDOW

# Element names of HTML by role.
HIDDEN = frozenset("script style noscript template head title svg math canvas iframe object embed video audio map select option textarea button input label datalist".split())
APART = frozenset("nav header footer aside form menu dialog fieldset".split())
BLOCK = frozenset(
    "address article aside blockquote body center dd details dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 "
    "header hr html li main menu nav ol p pre section summary table tbody td tfoot th thead tr ul".split()
)
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
CLOSES_P = BLOCK - {"td", "th", "tr", "tbody", "thead", "tfoot", "body", "html"}
_WORDS = re.compile(
    r"(?:^|[\s_-])(?:ads?|advert\w*|banner|sponsor\w*|promo\w*|popup|modal|cookies?|consent|gdpr|notice|alert|newsletter|subscribe|signup|"
    r"nav\w*|menu|breadcrumbs?|sidebar|side|rail|widget|related|recommended|share|sharing|social|comments?|disqus|replies|respond|"
    r"footer|header|masthead|copyright|legal|toolbar|pagination|pager|login|search|skip)(?=$|[\s_\d-])",
    re.IGNORECASE,
)
#: Words that name a part of the page on a container, but may as well say what a paragraph is about.
_PARTS = re.compile(r"(?:^|[\s_-])(?:search|legal|side|rail|header|skip|login|social|widget)(?=$|[\s_\d-])", re.IGNORECASE)
PARAGRAPHS = frozenset("p h1 h2 h3 h4 h5 h6 blockquote pre li dd dt figcaption".split())
_ROLES = frozenset("navigation banner contentinfo complementary search form dialog alert alertdialog menu menubar toolbar".split())
_TOKEN = re.compile(
    r"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*>?|<(/?)([a-zA-Z][^\s/>]*)((?:[^>=]++|=\s*+(?:\"[^\"]*+\"|'[^']*+')?+)*+)(?:>|\Z)",
    re.DOTALL,
)
_RAW_END = {name: re.compile(rf"</{name}[\s/>]", re.IGNORECASE) for name in ("script", "style", "textarea", "title", "noscript", "iframe", "template")}
_ATTRIBUTE = re.compile(r"\b(class|id|role|hidden|aria-hidden|style)\b(?:\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+)))?", re.IGNORECASE)
_BLANK = re.compile(r"\s+")


def _boilerplate(name: str, attributes: str) -> bool:
    if name in APART:
        return True
    if not attributes or name in ("body", "html", "article", "main"):
        return False
    for key, a, b, c in _ATTRIBUTE.findall(attributes):
        key, value = key.lower(), a or b or c
        if key in ("class", "id") and _WORDS.search(_PARTS.sub(" ", value) if name in PARAGRAPHS else value):
            return True
        if key == "role" and value.lower() in _ROLES or key == "hidden" or key == "aria-hidden" and value.lower() == "true":
            return True
        if key == "style" and re.search(r"display\s*:\s*none|visibility\s*:\s*hidden", value, re.IGNORECASE):
            return True
    return False


def lines_of(page: str) -> list[tuple[str, int, int, bool]]:
    """(text, length outside links, number of the innermost article or main element, 0: none, whether it
    stands in a paragraph or heading) of each block in page order.
    Stretches taken out by their element are ``GAP`` empty lines."""
    lines: list[tuple[str, int, int, bool]] = []
    stack: list[tuple[str, bool]] = []  # open elements that matter, and whether each is taken out
    text: list[str] = []
    articles: list[int] = []  # numbers of the open article and main elements
    out = seen = links = linked = 0
    at = 0

    def flush():
        nonlocal linked
        line = _BLANK.sub(" ", html.unescape("".join(text))).strip()
        if line:
            inner = next((name for name, _ in reversed(stack) if name in BLOCK), "")
            lines.append((line, max(0, len(line) - linked), articles[-1] if articles else 0, inner in PARAGRAPHS))
        text.clear()
        linked = 0

    def close(k: int):
        nonlocal out, links
        for name, taken in reversed(stack[k:]):
            if taken:
                out -= 1
                if not out:
                    lines.extend([("", 0, 0, False)] * GAP)
            if name in ("article", "main"):
                articles.pop()
            links -= name == "a"
        del stack[k:]

    size = len(page)
    while at < size:
        mark = page.find("<", at)
        if mark < 0:
            mark = size
        if mark > at and not out:
            piece = page[at:mark]
            text.append(piece)
            if links:
                linked += len(piece)
        if mark >= size:
            break
        found = _TOKEN.match(page, mark)
        if not found:
            if not out:
                text.append("<")
            at = mark + 1
            continue
        at = found.end()
        name = found[2]
        if name is None:
            continue
        name = name.lower()
        if found[1]:  # end tag
            if name in BLOCK and not out:
                flush()
            for k in range(len(stack) - 1, -1, -1):
                if stack[k][0] == name:
                    if out and name in BLOCK and not stack[k][1] and any(t for _, t in stack[k + 1 :]) and name not in ("article", "main", "body", "html", "div", "section"):
                        break
                    close(k)
                    break
            continue
        if name in _RAW_END:
            end = _RAW_END[name].search(page, at)
            at = page.find(">", end.start()) + 1 or size if end else size
            continue
        if name in VOID:
            if not out:
                if name == "hr":
                    flush()
                elif name == "br":
                    text.append(" ")
            continue
        if name in BLOCK:
            if not out:
                flush()
            # an open paragraph or list item ends where the next block or item begins
            if stack and (stack[-1][0] == "p" and name in CLOSES_P or stack[-1][0] == name and name in ("li", "dt", "dd", "tr", "td", "th", "option")):
                close(len(stack) - 1)
        elif name not in HIDDEN and name != "a" and not found[3].strip():
            continue  # plain inline element
        taken = name in HIDDEN or _boilerplate(name, found[3])
        if found[3].rstrip().endswith("/") and name not in BLOCK:
            continue
        if name in BLOCK or taken or name == "a":
            if taken:
                if not out:
                    flush()
                    lines.extend([("", 0, 0, False)] * GAP)
                out += 1
            if name in ("article", "main"):
                seen += 1
                articles.append(seen)
            links += name == "a"
            stack.append((name, taken))
    if not out:
        flush()
    return lines


def text_regions(sizes: list[int], window: int = WINDOW, surge: int = SURGE) -> list[tuple[int, int]]:
    """Line ranges between surge and dive points.

    A window's sum reaching ``surge`` starts a region, which reaches back over the non-empty lines
    before it and on until a window without text."""
    n = len(sizes)
    sums = [sum(sizes[i : i + window]) for i in range(n)]
    regions = []
    i = 0
    while i < n:
        if sums[i] < surge:
            i += 1
            continue
        begin = i
        while begin > 0 and any(sizes[max(0, begin - window + 1) : begin]) and (not regions or begin > regions[-1][1]):
            begin -= 1
        end = i
        while end < n and sums[end]:
            end += 1
        i = max(end, i + 1)
        while begin < end and not sizes[begin]:  # links alone do not open or close an article
            begin += 1
        while end > begin and not sizes[end - 1]:
            end -= 1
        regions.append((begin, end))
    return regions


def main_text(page: str | None, window: int = WINDOW, surge: int = SURGE) -> str:
    """Article text of a page, its blocks joined by empty lines; empty if there is none.

    Windows decide on all pages.  An article or main element is evidence only: where a region has
    text of one, any further text of that element, links apart, is enough for a surge.  On a page without
    a surge, the largest window of article elements, or else of paragraphs and headings, stands for one;
    without those there is no article."""
    if not page:
        return ""
    lines = lines_of(page)
    sizes = [line[1] for line in lines]
    regions = text_regions(sizes, window, surge)
    if not regions:
        for held in ([line[1] if line[2] else 0 for line in lines], [line[1] if line[3] else 0 for line in lines]):
            if top := max((sum(held[i : i + window]) for i in range(len(held))), default=0):
                regions = text_regions(held, window, top)
                break
    found = {lines[i][2] for begin, end in regions for i in range(begin, end) if sizes[i]} - {0}
    regions += text_regions([line[1] if line[2] in found else 0 for line in lines], window, 1)
    kept = sorted({i for begin, end in regions for i in range(begin, end)})
    return "\n\n".join(lines[i][0] for i in kept if lines[i][0])


def _extract(batches):
    for batch in batches:
        texts = [main_text(page) for page in batch.column(0).to_pylist()]
        yield pa.RecordBatch.from_arrays([batch.column(1), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], names=["kept", MAIN, LENGTH])


MAIN, LENGTH = "main_text", "main_chars"


def extract(pages: DataFrame, html_col: str = "html") -> DataFrame:
    """``pages`` with ``main_text`` (null or empty html: empty) and its length in code points,
    ``main_chars``.  Columns of those names are replaced, all others stay.  Rows stay as they are,
    repeated ones too; whole pages count; an empty table gives an empty result.
    """
    kept, back = set_aside(pages, MAIN, LENGTH)
    rows = pages.select(F.col(html_col).cast("string").alias("html"), kept.alias("kept"))
    schema = T.StructType([rows.schema["kept"], T.StructField(MAIN, T.StringType()), T.StructField(LENGTH, T.LongType())])
    return rows.mapInArrow(_extract, schema).select(*back, MAIN, LENGTH)
