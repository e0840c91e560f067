"""Tags of a text in document order, with recovery from tags that do not match.

Rules of recovery ``nearest``: declarations, comments and processing instructions are
dropped; script and style bodies are opaque; void elements open and close at once; an end
tag closes everything above its nearest open match, or is ignored without one; the end
of the text closes the rest. ``strict`` raises where the last two would act.
"""

from __future__ import annotations

import html
import re
from collections.abc import Iterator

# The void elements of HTML, and elements with opaque text.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
OPAQUE = ("script", "style")

_TOKEN = re.compile(
    r"<!--.*?-->|<![^>]*>|<\?.*?\?>|<(/?)([A-Za-z][\w:.\-]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*)>",
    re.DOTALL,
)
_ATTRIBUTE = re.compile(r"""([\w:.\-]+)\s*=\s*("[^"]*"|'[^']*'|[^\s"'>]+)""")

START, END, TEXT = "S", "E", "V"
Event = tuple[str, str]


class MalformedDocument(ValueError):
    """Strict reading met tags that do not nest."""


def _escapes(text: str) -> str:
    """The text as it was before ``&``, ``<`` and ``>`` were escaped, without the spaces around it."""
    return text.strip(" ").replace("&lt;", "<").replace("&gt;", ">").replace("&amp;", "&")


def tag_events(
    text: str | None, fmt: str = "html", values: str = "string", attrs: str = "drop", recovery: str = "nearest", entities: str = "all"
) -> Iterator[Event]:
    """Well-nested ``('S', tag)``, ``('E', tag)`` and ``('V', string)`` events.

    ``values``: ``string`` (a trimmed text is one value), ``words`` or ``none``. ``attrs='child'``
    turns attributes into ``@name`` elements before other children. ``entities``: ``all`` that HTML names are
    decoded, or of texts only the ``escapes`` ``&lt;``, ``&gt;`` and ``&amp;``, with nothing but spaces trimmed.
    """
    text, is_html = text or "", fmt == "html"
    stack: list[str] = []
    at, piece = 0, []

    def spoken() -> list[Event]:
        whole = _escapes("".join(piece)) if entities == "escapes" else html.unescape("".join(piece)).strip()
        piece.clear()
        if not whole or values == "none" or not stack:
            return []
        return [(TEXT, w) for w in (whole.split() if values == "words" else [whole])]

    while at < len(text):
        found = _TOKEN.search(text, at)
        if not found:
            break
        if found.start() > at:
            piece.append(text[at : found.start()])
        at = found.end()
        if found[2] is None:
            continue
        tag = found[2].lower() if is_html else found[2]
        if found[1]:
            if tag not in stack:
                if recovery == "strict":
                    raise MalformedDocument(f"</{tag}> closes nothing")
                continue
            yield from spoken()
            while stack:
                top = stack.pop()
                if top != tag and recovery == "strict":
                    raise MalformedDocument(f"</{tag}> comes before </{top}>")
                yield END, top
                if top == tag:
                    break
            continue
        yield from spoken()
        yield START, tag
        stack.append(tag)
        if attrs == "child":
            for name, quoted in _ATTRIBUTE.findall(found[3]):
                yield START, "@" + name
                if values != "none" and quoted.strip("\"'"):
                    yield TEXT, html.unescape(quoted.strip("\"'"))
                yield END, "@" + name
        if (is_html and tag in VOID) or found[3].rstrip().endswith("/"):
            stack.pop()
            yield END, tag
        elif is_html and tag in OPAQUE:
            close = re.compile(rf"</{tag}\s*>", re.IGNORECASE).search(text, at)
            stop = close.start() if close else len(text)
            if values != "none" and text[at:stop].strip():
                yield TEXT, text[at:stop].strip()
            at = close.end() if close else len(text)
            stack.pop()
            yield END, tag
    piece.append(text[at:])
    yield from spoken()
    if stack and recovery == "strict":
        raise MalformedDocument(f"{stack} stay open")
    while stack:
        yield END, stack.pop()
