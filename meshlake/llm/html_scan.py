"""Tags of raw HTML in one pass, in time linear in the page whatever it holds: unclosed quotes, comments and tags included."""

from __future__ import annotations

import re
from bisect import bisect_left
from collections.abc import Iterator
from typing import NamedTuple

# Elements whose content is text up to their own end tag.
RAW = frozenset("script style textarea title iframe xmp noembed noframes".split())

_OPEN = re.compile(r"<(?:(/?)([a-zA-Z][^\s/>]*+)|(!--)|[!?/])")
# Possessive, so a tag that does not fit is given up in one step.
_REST = re.compile(r"(?:[^>\"']++|\"[^\"]*+\"|'[^']*+')*+>")
_SPECIAL = re.compile(r"[>\"']")
_CLOSE = {name: re.compile(rf"</{name}(?=[\s/>])", re.I) for name in RAW}
_ATTRIBUTE = re.compile(r"([^\s\"'>/=]++)(?:\s*+=\s*+(?:\"([^\"]*+)\"|'([^']*+)'|([^\s>]++)))?+")


class Tag(NamedTuple):
    """name is lower case, '' for comments and declarations; end is behind the tag, or behind the whole raw element; content is a raw element's text."""

    start: int
    end: int
    name: str
    closing: bool
    attributes: str
    content: str | None


class _Ends:
    """Where tags end from a place on, with quotes heeded: found for all quotes and brackets at once, from the last to the first."""

    def __init__(self, source: str, at: int):
        found = [(m.start(), m[0]) for m in _SPECIAL.finditer(source, at)]
        n = len(found)
        self.places, self.end, self.plain = [p for p, _ in found], [-1] * (n + 1), [-1] * (n + 1)
        quote = {'"': n, "'": n}
        for k in range(n - 1, -1, -1):
            place, c = found[k]
            self.plain[k] = self.plain[k + 1]
            if c == ">":
                self.end[k] = self.plain[k] = place
            else:
                # A quote that is not closed is an ordinary character.
                self.end[k] = self.end[quote[c] + 1] if quote[c] < n else self.end[k + 1]
                quote[c] = k

    def after(self, at: int) -> int:
        """The bracket that ends a tag whose attributes start at ``at``; the next bracket at all where quotes hide every one; -1 without any."""
        k = bisect_left(self.places, at)
        return self.end[k] if self.end[k] >= 0 else self.plain[k]


def tags(source: str) -> Iterator[Tag]:
    """Tags, comments and declarations in page order.  What is unfinished at the end of the page ends there, as in a browser."""
    at, n, ends = 0, len(source), None
    while m := _OPEN.search(source, at):
        start, name = m.start(), m[2]
        if name is None:
            close = source.find("-->", start + 2) if m[3] else source.find(">", start + 2)
            at = n if close < 0 else close + (3 if m[3] else 1)
            yield Tag(start, at, "", False, "", None)
            continue
        rest = _REST.match(source, m.end()) if ends is None else None
        if rest:
            close = rest.end() - 1
        else:
            ends = ends or _Ends(source, m.end())
            close = ends.after(m.end())
        if close < 0:
            yield Tag(start, n, "", False, "", None)
            return
        name, closing, attributes, at, content = name.lower(), bool(m[1]), source[m.end() : close], close + 1, None
        if name in RAW and not closing:
            last = _CLOSE[name].search(source, at)
            content = source[at : last.start()] if last else source[at:]
            close = source.find(">", last.end()) if last else -1
            at = n if close < 0 else close + 1
        yield Tag(start, at, name, closing, attributes, content)


def attribute(attributes: str, name: str) -> str | None:
    """The value of an attribute ('' without one); None where the tag lacks it."""
    for m in _ATTRIBUTE.finditer(attributes):
        if m[1].lower() == name:
            return next((v for v in m.groups()[1:] if v is not None), "")
    return None


def closes_itself(attributes: str) -> bool:
    """Whether a start tag ends in a slash that is not the end of an unquoted value."""
    if not attributes.endswith("/"):
        return False
    last = None
    for m in _ATTRIBUTE.finditer(attributes):
        last = m
    return last is None or last[4] is None or not last[4].endswith("/") or last.end() < len(attributes)
