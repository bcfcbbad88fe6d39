"""Markup of a page as a stream of events, in one forward scan.

Every character is looked at a bounded number of times, whatever the page: an
element without its end takes the rest of the page, a tag without its `>` is
text, and quotes that never close are ignored after a few of them.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

TEXT, OPEN, CLOSE = 0, 1, 2
# Elements whose content is no text of the page.
RAW = frozenset("script style noscript template iframe svg textarea".split())
#: Tags with quotes that never close, after which quotes in tags count as any other character.
BAD_QUOTES = 64

_NAME = re.compile(r"[a-zA-Z][a-zA-Z0-9:-]*")
_REST = re.compile(r"(?:[^>\"']++|\"[^\"]*\"|'[^']*')*+>")
_ENDS = {name: re.compile(rf"</{name}\s*>", re.I) for name in RAW}


def events(page: str) -> Iterator[tuple[int, str, str]]:
    """(TEXT, characters, ""), (OPEN, name, attributes) and (CLOSE, name, attributes) in page order; what holds no text becomes a space."""
    at, n, bad = 0, len(page), 0
    while at < n:
        mark = page.find("<", at)
        if mark < 0:
            break
        if mark > at:
            yield TEXT, page[at:mark], ""
        at = mark
        nxt = page[mark + 1 : mark + 2]
        if nxt in ("!", "?") and nxt:
            opening, closing = next((x for x in (("<!--", "-->"), ("<![CDATA[", "]]>")) if page.startswith(x[0], mark)), ("<", ">"))
            end = page.find(closing, mark + len(opening))
            if end < 0 and closing == ">":
                break
            yield TEXT, " ", ""
            at = n if end < 0 else end + len(closing)
            continue
        closes = nxt == "/"
        name = _NAME.match(page, mark + 1 + closes)
        if not name:
            yield TEXT, "<", ""
            at = mark + 1
            continue
        rest = _REST.match(page, name.end()) if bad < BAD_QUOTES else None
        if rest:
            end = rest.end() - 1
        else:
            bad += 1
            end = page.find(">", name.end())
            if end < 0:
                break
        word, attributes = name[0].lower(), page[name.end() : end]
        at = end + 1
        if word in RAW and not closes:
            found = _ENDS[word].search(page, at)
            yield TEXT, " ", ""
            at = found.end() if found else n
            continue
        yield (CLOSE if closes else OPEN), word, attributes
    if at < n:
        yield TEXT, page[at:], ""
