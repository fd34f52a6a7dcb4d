"""A forgiving HTML token stream, shared by the page kernels. No browser, no recursion, no exception on bad input."""

from __future__ import annotations

import re
from collections.abc import Iterator

VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title xmp iframe noembed noframes plaintext".split())
#: Tags whose start ends an open paragraph.
BLOCK = frozenset("address article aside blockquote center details dialog dd dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr li main menu nav ol p pre section summary table tbody td tfoot th thead tr ul".split())
#: Start tag -> open tags that it ends, and the tags that shield them.
IMPLIED = {"li": ({"li"}, {"ul", "ol", "menu"}), "dt": ({"dt", "dd"}, {"dl"}), "dd": ({"dt", "dd"}, {"dl"}), "tr": ({"tr", "td", "th"}, {"table"}), "td": ({"td", "th"}, {"tr", "table"}), "th": ({"td", "th"}, {"tr", "table"}), "option": ({"option"}, {"select"})}
_TOKEN = re.compile(r"<!--.*?(?:-->|\Z)|<(/?)([a-zA-Z][^\s/>]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*)>|<[!?][^>]*>", re.S)
_ATTR = re.compile(r"([^\s=/\"'>][^\s=/>]*)(?:\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]*)))?")


def attributes(source: str) -> list[tuple[str, str]]:
    """Names in lower case and raw values, in source order; of repeated names the first counts."""
    found: dict[str, str] = {}
    for m in _ATTR.finditer(source):
        found.setdefault(m[1].lower(), m[2] if m[2] is not None else m[3] if m[3] is not None else m[4] or "")
    return list(found.items())


def tokens(html: str) -> Iterator[tuple[str, str, str]]:
    """("text", raw, ""), ("open", tag, attribute source), ("close", tag, ""); raw-text elements give one text."""
    at = 0
    while m := _TOKEN.search(html, at):
        if m.start() > at:
            yield "text", html[at : m.start()], ""
        at = m.end()
        if m[2] is None:
            continue
        tag = m[2].lower()
        if m[1]:
            yield "close", tag, ""
            continue
        yield "open", tag, m[3]
        if tag in RAW and not m[3].rstrip().endswith("/"):
            end = re.compile(rf"</{re.escape(tag)}(?=[\s/>])[^>]*>", re.I).search(html, at)
            stop = end.start() if end else len(html)
            if stop > at:
                yield "text", html[at:stop], ""
            yield "close", tag, ""
            at = end.end() if end else len(html)
    if at < len(html):
        yield "text", html[at:], ""


def implied_ends(tag: str, open_tags: list[str]) -> int:
    """How many of the innermost open elements the start of ``tag`` ends."""
    if tag in BLOCK:
        for k, t in enumerate(reversed(open_tags)):
            if t == "p":
                return k + 1
            if t in BLOCK or t in ("td", "th", "button"):
                break
    if tag in IMPLIED:
        ends, shields = IMPLIED[tag]
        last = 0
        for k, t in enumerate(reversed(open_tags)):
            if t in shields:
                break
            if t in ends:
                last = k + 1
        return last
    return 0


def matching_end(tag: str, open_tags: list[str], shield: frozenset[str] = frozenset(("table", "td", "th", "button"))) -> int:
    """How many of the innermost open elements an end tag closes; 0 where none matches and the tag is ignored."""
    for k, t in enumerate(reversed(open_tags)):
        if t == tag:
            return k + 1
        if t in shield and tag not in BLOCK and tag not in shield:
            return 0
    return 0
