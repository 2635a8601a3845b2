"""Main text of web pages by line-block distribution.

Markup is stripped to lines: a block element ends a line, white space inside one
becomes one space, character references are decoded. Scripts, styles, forms and
elements that are menus, headers, footers, sidebars, notices, adverts or comments
by their tag, role, class or id are blanked. A class or id that only has such a
word as a part, or a word of two meanings, is a hint: a block with it goes if its
text is mostly links, and outside an article also if it is short, or holds less
than half of the page's text and no article. Inside an article what is blanked
leaves nothing; elsewhere, and at both ends of an article, it leaves ``window``
empty lines, so that windows don't reach across.

Over the line lengths a window of ``window`` lines slides, and its sum is the
density at its first line. Where the density falls to nothing is a *dive point*. A
*surge point* is the foot of a rise to the threshold: the first line behind a dive
whose text, read on, becomes dense. Text between a surge and the next dive is main
text. This decides on every page and every line, an article's or not; on a page
that never reaches the threshold its densest window takes the threshold's place.

Defined results: a null or empty page, and one without text that is not blanked,
gives the empty text. Unclosed and stray tags are fine; pages of any length are
read whole. Rows are judged one by one, so repeated rows and null ids or urls
change nothing; an empty table gives no rows. Extra columns are ignored.
"""

from __future__ import annotations

import html
import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class LineBlockSpec:
    window: int = 3
    threshold: int = 40


# fixed values: elements by what they do to the text around them
_VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
_RAW = frozenset("script style textarea title xmp noembed noframes iframe template svg annotation annotation-xml".split())
_GONE = frozenset(
    "nav header footer aside form button select option menu dialog noscript head object applet canvas audio video".split()
)
_BLOCK = frozenset(
    "address article blockquote body caption center dd details div dl dt fieldset figcaption figure h1 h2 h3 h4 h5 h6 hr html "
    "legend li main ol p pre section summary table tbody td tfoot th thead tr ul".split()
)
_ARTICLE = frozenset("article main".split())
_BAD_ROLES = frozenset("navigation banner contentinfo complementary search dialog alert menu menubar form".split())
_BAD_NAME = re.compile(
    r"(?:^|[\s_-])(?:ads?|advert\w*|banner|sponsor\w*|promo\w*|nav\w*|menu\w*|breadcrumbs?|header|footer|side-?bar\w*|aside|"
    r"comments?|disqus\w*|repl(?:y|ies)|discussion|cookies?|consent|gdpr|notice|alert|pop-?up|modal|overlay|newsletter|subscribe|"
    r"signup|login|share|sharing|social|related|recommend\w*|pagination|pager|widget|toolbar|copyright|legal|disclaimer|search|form)"
    r"(?:$|[\s_-])",
    re.I,
)
# a class or id that is one of these names the element, alone or between a place and a kind of box; any other word of _BAD_NAME is a hint
_SURE = (
    r"ads?|advert\w*|banner|sponsor\w*|promo\w*|nav\w*|menu\w*|breadcrumbs?|footer|side-?bar\w*|aside|comments?|disqus\w*|repl(?:y|ies)|"
    r"cookies?|consent|gdpr|pop-?up|modal|overlay|newsletter|subscribe|signup|login|pagination|pager|toolbar"
)
_WITH_BOX = r"share|sharing|social|related|recommend\w*|search|legal|copyright|disclaimer|notice|alert|header|widget"
_PLACE = r"(?:(?:site|page|main|global|top|bottom|left|right|primary|secondary)[_-])?"
_BOX = r"[_-](?:box|bar|buttons?|links?|list|section|area|wrapper|container|block|icons?|tools|form|thread|posts?|articles?|stories|items?)"
_SURE_NAME = re.compile(rf"{_PLACE}(?:(?:{_SURE})(?:{_BOX})?|(?:{_WITH_BOX}){_BOX})", re.I)
_TOKEN = re.compile(r"<!--.*?(?:-->|$)|<!\[CDATA\[.*?(?:\]\]>|$)|<[!?][^>]*(?:>|$)|<(/?)([a-zA-Z][^\s/>]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*)(?:>|$)", re.S)
_ATTRIBUTE = re.compile(r"([^\s=/\"'>]+)(?:\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+)))?")
_SPACE = re.compile(r"\s+")


@dataclass
class Line:
    text: str
    article: bool
    linked: int = 0


def _unwanted(tag: str, attributes: str, inside_article: bool) -> bool | None:
    """None: its class or id hints at boilerplate, so its text decides."""
    hint = False
    if tag in _GONE:
        return not (tag == "header" and inside_article)
    if not attributes or attributes.isspace():
        return False
    for m in _ATTRIBUTE.finditer(attributes):
        name = m.group(1).lower()
        value = m.group(2) or m.group(3) or m.group(4) or ""
        if name == "hidden" or (name == "aria-hidden" and value == "true"):
            return True
        if name == "style" and re.search(r"display\s*:\s*none", value):
            return True
        if name == "role" and value.lower() in _BAD_ROLES:
            return True
        if name in ("class", "id") and tag not in ("html", "body", "article", "main", "h1", "h2", "h3", "h4", "h5", "h6"):
            if any(_SURE_NAME.fullmatch(x) for x in value.split()):
                return True
            hint = hint or bool(_BAD_NAME.search(value))
    return None if hint else False


def _judge(out: list[Line], hinted: list[tuple[int, int, bool]], least: int) -> None:
    """Blank the lines of hinted elements (first line, last, inside an article) that hold mostly links, or outside an article little."""
    for a, b, inside in hinted:
        size = sum(len(x.text) for x in out[a:b])
        own = size - sum(x.linked for x in out[a:b])
        kept = 2 * own >= size
        if kept and not inside and not any(x.article for x in out[a:b]):
            kept = own >= least and 2 * own >= sum(len(x.text) - x.linked for x in out)
        if not kept:
            out[a:b] = [Line("", inside)] * (b - a)


def lines(page: str, spec: LineBlockSpec = LineBlockSpec()) -> list[Line]:
    """Lines of a page in order, with empty ones where the text is interrupted."""
    out: list[Line] = []
    text: list[str] = []
    article = 0
    skipped: list[str] = []  # open elements inside one that is left out, that one first
    opened: list[list] = []  # hinted elements that are open: tag, depth of that tag, first line, inside an article
    hinted: list[tuple[int, int, bool]] = []
    link, linked = False, 0
    at = 0

    def close() -> None:
        nonlocal linked
        joined = _SPACE.sub(" ", "".join(text)).strip()
        text.clear()
        if joined:
            out.append(Line(joined, article > 0, min(linked, len(joined))))
        linked = 0

    def gap() -> None:
        close()
        if not article:
            out.extend([Line("", False)] * spec.window)

    while at < len(page):
        m = _TOKEN.search(page, at)
        if not skipped:
            text.append(html.unescape(page[at : m.start() if m else len(page)]))
            linked += len(text[-1]) if link else 0
        if not m:
            break
        at = m.end()
        if m.group(2) is None:
            continue
        closing, tag = bool(m.group(1)), m.group(2).lower()
        if not closing and tag in _RAW:
            end = re.compile(rf"</{re.escape(tag)}\b[^>]*>", re.I).search(page, at)
            if not skipped and tag == "xmp":
                close()
                text.append(page[at : end.start() if end else len(page)])
                close()
            at = end.end() if end else len(page)
            if not skipped and tag not in ("svg", "annotation", "annotation-xml", "xmp"):
                gap()
            continue
        if skipped:
            if closing:
                if tag in skipped:
                    while skipped.pop() != tag:
                        pass
            elif tag not in _VOID and tag not in ("p", "li", "option", "dt", "dd", "tr", "td", "th", "b", "i"):
                skipped.append(tag)
            continue
        if tag == "a":
            link = not closing
        unwanted = not closing and _unwanted(tag, m.group(3), article > 0)
        if opened and tag not in _VOID and not unwanted:
            for x in opened:
                x[1] += (-1 if closing else 1) if x[0] == tag else 0
            while any(x[1] == 0 for x in opened):
                close()
                _, _, a, inside = opened.pop()
                hinted.append((a, len(out), inside))
        if closing:
            if tag in _BLOCK:
                close()
            if tag in _ARTICLE and article:
                article -= 1
                gap()
        elif unwanted:
            gap()
            if tag not in _VOID and not m.group(3).endswith("/"):
                skipped.append(tag)
        elif tag == "br":
            text.append(" ")
        elif tag in _BLOCK:
            close()
            if unwanted is None:
                opened.append([tag, 1, len(out), article > 0])
            if tag in _ARTICLE:
                gap()
                article += 1
    close()
    hinted += [(a, len(out), inside) for _, _, a, inside in reversed(opened)]
    _judge(out, hinted, spec.threshold)
    return [x for x in out if x.text or not x.article]


def dense(lengths: np.ndarray, spec: LineBlockSpec) -> np.ndarray:
    """Mask of the lines between a surge and the dive that follows it."""
    n = len(lengths)
    if not lengths.any():
        return np.zeros(n, bool)
    sums = np.concatenate([[0], np.cumsum(lengths), np.full(spec.window, lengths.sum())])
    density = sums[spec.window : spec.window + n] - sums[:n]
    threshold = min(spec.threshold, int(density.max()))
    rise = np.flatnonzero((density > 0) & (lengths > 0))
    # a block runs from one dive to the next; it surges if its density reaches the threshold anywhere
    dives = np.cumsum(density == 0)
    surged = np.zeros(int(dives[-1]) + 1, bool)
    surged[dives[rise[density[rise] >= threshold]]] = True
    return surged[dives] & (lengths > 0)


def main_text(page: str | None, spec: LineBlockSpec = LineBlockSpec()) -> str:
    found = lines(page or "", spec)
    keep = dense(np.array([len(x.text) for x in found], np.int64), spec)
    return "\n\n".join(x.text for x, k in zip(found, keep, strict=True) if k)


def _text_batches(batches: Iterator[pa.RecordBatch], spec: LineBlockSpec) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        texts = [main_text(page, spec) for page in batch.column(2).to_pylist()]
        yield pa.RecordBatch.from_arrays(
            [batch.column(0), batch.column(1), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())],
            names=["page_id", "url", "text", "n_chars"],
        )


def extract(pages: DataFrame, spec: LineBlockSpec = LineBlockSpec()) -> DataFrame:
    """page_id, url, text, n_chars: one row per page. Narrow."""
    return pages.select(F.col("page_id").cast("long"), "url", "html").mapInArrow(
        lambda it: _text_batches(it, spec), "page_id long, url string, text string, n_chars long"
    )
