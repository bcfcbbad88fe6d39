"""Main text of a web page by the distribution of text over line blocks.

Markup is stripped into lines, one for each block element; lines of menus,
forms, scripts and other furniture are left empty, so that they thin the
distribution out.  Lengths are summed over sliding windows of lines.  Text is
kept from every surge, where a window first holds enough characters, to the
dive, where a whole window is empty again.  This decides on every page.  A page
that marks its article has only that article's lines filled, and they weigh
more, so that shorter runs of it surge.  A page without any surge keeps its
fullest run of lines.

Results by case: null and empty pages give an empty text; broken markup is read
as far as it goes, in time linear in the page's length, however long it is;
rows with null page_id or url keep them; repeated rows get equal values each;
equally full runs of a page without a surge: the first one stays; other columns
are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import html
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridrounds.llm import common, markup, wordscan

WINDOW, SURGE = 3, 80
MARKED = 4  # weight of a line within a marked article
SCHEMA = "page_id long, url string, text string, n_chars long"
# Elements of HTML by their part in a page, and words that name furniture in class, id or role.
BLOCKS = frozenset("address article aside blockquote body br button center dd details dialog div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 head header hr html legend li main menu nav ol option p pre section summary table tbody td tfoot th thead title tr ul".split())
FURNITURE = frozenset("aside audio button canvas dialog fieldset footer form head header iframe input menu nav noscript object option search select svg template textarea title video".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
NAMES = frozenset("ad ads advert adverts advertisement advertising alert banner breadcrumb breadcrumbs byline-ads comment comments commentlist consent cookie cookies disqus disclaimer footer gdpr header login masthead menu menubar modal nav navbar navigation newsletter notice notices pagination pager paywall popup promo promoted promotion recommended related respond search share sharing sidebar signup social sponsor sponsored subscribe toolbar widget".split())
ROLES = frozenset("alert alertdialog banner complementary contentinfo dialog form menu menubar navigation search toolbar".split())

_ATTR = re.compile(r"\b(class|id|role|hidden|aria-hidden)\s*(?:=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+)))?", re.I)
_WORD = re.compile(r"[^A-Za-z0-9]+")


def _is_furniture(name: str, attrs: str) -> bool:
    if name in FURNITURE:
        return True
    for key, *values in _ATTR.findall(attrs) if attrs else ():
        key, value = key.lower(), "".join(values).lower()
        if key == "hidden" or key == "aria-hidden" and value == "true" or key == "role" and value in ROLES:
            return True
        if key in ("class", "id") and name not in ("body", "html", "article", "main") and any(n in NAMES for t in value.split() for n in (t, *_WORD.split(t))):
            return True
    return False


def lines_of(page: str) -> list[tuple[str, bool]]:
    """Lines of a page as (text, within a marked article); furniture leaves empty lines."""
    lines: list[tuple[str, bool]] = []
    held: list[str] = []
    skipped: list[list] = []  # [name, open elements of that name] of the outermost furniture
    article = 0

    def close() -> None:
        lines.append((" ".join(html.unescape("".join(held)).split()), article > 0))
        held.clear()

    for kind, name, attrs in markup.events(page):
        if kind == markup.TEXT:
            if not skipped:
                held.append(name)
            continue
        end = kind == markup.CLOSE
        if skipped:
            if name == skipped[0][0] and not attrs.endswith("/"):
                skipped[0][1] += -1 if end else 1
            if not skipped[0][1] or end and name in ("body", "html"):
                skipped.clear()
                close()
            continue
        if name in BLOCKS or name in FURNITURE:
            close()
        if end:
            article -= name in ("article", "main") and article > 0
        elif name in ("article", "main"):
            article += 1
        elif name not in VOID and not attrs.endswith("/") and _is_furniture(name, attrs):
            close()
            skipped.append([name, 1])
    close()
    return lines


def kept_lines(lengths: list[int], window: int = WINDOW, surge: int = SURGE) -> list[bool]:
    """Lines between surges and dives of the sums over windows of lines."""
    n = len(lengths)
    upto = [0]
    for x in lengths:
        upto.append(upto[-1] + x)
    blocks = [upto[min(n, i + window)] - upto[i] for i in range(n)]
    keep, best, best_sum = [False] * n, (0, 0), 0
    i = 0
    while i < n:
        if not lengths[i]:
            i += 1
            continue
        end, surged = i, False
        while end < n and blocks[end]:
            surged |= blocks[end] >= surge
            end += 1
        if upto[end] - upto[i] > best_sum:
            best, best_sum = (i, end), upto[end] - upto[i]
        if surged:
            keep[i:end] = [True] * (end - i)
        i = end
    if not any(keep):
        keep[best[0] : best[1]] = [True] * (best[1] - best[0])
    return keep


def main_text(page: str | None, window: int = WINDOW, surge: int = SURGE) -> str:
    """The article's text, blocks joined by one space."""
    if not page:
        return ""
    lines = lines_of(page)
    marked = any(inside and text for text, inside in lines)
    keep = kept_lines([len(text) * (MARKED * inside if marked else 1) for text, inside in lines], window, surge)
    return " ".join(text for (text, _), k in zip(lines, keep) if k and text)


def extract_pages(pages: DataFrame, window: int = WINDOW, surge: int = SURGE) -> DataFrame:
    """One row per page: page_id, url, text, n_chars."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = [main_text(p, window, surge) for _, _, part in wordscan.arrow_chunks(batch.column(2)) for p in part]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], ["page_id", "url", "text", "n_chars"])

    return pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), F.col("html").alias("html")).mapInArrow(common.lean(run), SCHEMA)
