"""A tolerant reader of HTML: block elements, their places in the tree, and runs of text inside blocks."""

from __future__ import annotations

import re
from dataclasses import dataclass, field
from html import unescape

_TAG = re.compile(r"<(?:!--.*?(?:-->|\Z)|(/?)([a-zA-Z][^\s/>]*+)((?:[^>\"']|\"[^\"]*\"|'[^']*')*+)>|([!?/])[^>]*+(?:>|\Z)|([a-zA-Z])[^>]*+(?:>|\Z))", re.S)
_ATTRS = re.compile(r"(?:class|id|role|aria-label)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+))", re.I)
_WORDS = re.compile(r"[a-z]+|[A-Z][a-z]*")
#: Element names by what the reader does with them.
VOID = frozenset("area base basefont bgsound br col embed hr img input link meta param source track wbr".split())
SKIPPED = frozenset("script style template noscript iframe object svg math select textarea button head title canvas video audio datalist noframes".split())
RAW = frozenset("script style textarea title iframe noframes noscript template".split())
BLOCKS = frozenset(
    "address article aside blockquote body caption center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr html legend li main menu nav ol p pre search section summary table tbody td tfoot th thead tr ul".split()
)
#: What may stand in a head; anything else, and text, ends it.
HEAD = frozenset("base basefont bgsound head html link meta noframes noscript script style template title".split())
#: What an opening element ends: (names it closes, names at which the search stops).
_ENDS_P = frozenset("address article aside blockquote center details dialog dir div dl fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr main menu nav ol p pre search section table ul dd dt li".split())
_CLOSES = {
    "li": ({"li"}, {"ul", "ol", "menu", "dir"}),
    "dt": ({"dt", "dd"}, {"dl"}),
    "dd": ({"dt", "dd"}, {"dl"}),
    "tr": ({"tr", "td", "th", "caption"}, {"table"}),
    "td": ({"td", "th"}, {"tr", "table"}),
    "th": ({"td", "th"}, {"tr", "table"}),
    "tbody": ({"tbody", "thead", "tfoot", "tr", "td", "th"}, {"table"}),
    "tfoot": ({"tbody", "thead", "tr", "td", "th"}, {"table"}),
    "option": ({"option"}, {"select"}),
}


@dataclass
class Page:
    """Block elements in page order (parents first) and the runs of text that they own."""

    tag: list[str] = field(default_factory=list)
    parent: list[int] = field(default_factory=list)
    words: list[list[str]] = field(default_factory=list)  # lower-case tokens of class, id, role and label
    tags_inside: list[int] = field(default_factory=list)  # inline elements it holds directly
    run_owner: list[int] = field(default_factory=list)
    run_text: list[str] = field(default_factory=list)
    run_links: list[int] = field(default_factory=list)  # characters inside links


def read(html: str) -> Page:
    """Parse whole HTML; open elements end where HTML's rules for optional end tags say so."""
    page = Page([""], [-1], [[]], [0])
    stack: list[tuple[str, int]] = [("", 0)]  # element name, block it belongs to
    parts: list[str] = []
    links, in_link, skip_depth, at = 0, 0, 0, 0

    def flush() -> None:
        nonlocal links
        if parts:
            text = " ".join("".join(parts).split())
            if text:
                page.run_owner.append(stack[-1][1])
                page.run_text.append(text)
                page.run_links.append(min(links, len(text)))
            parts.clear()
        links = 0

    def pop_to(depth: int) -> None:
        nonlocal in_link, skip_depth
        while len(stack) > depth:
            name = stack[-1][0]
            if name in BLOCKS:
                flush()
            if name == "a":
                in_link -= 1
            if name in SKIPPED:
                skip_depth -= 1
            stack.pop()

    def end_head() -> None:
        for depth in range(len(stack) - 1, 0, -1):
            if stack[depth][0] == "head":
                pop_to(depth)
                break

    def say(raw: str) -> None:
        nonlocal links
        if stack[-1][0] == "head" and not raw.isspace():
            end_head()
        if not skip_depth and raw:
            text = unescape(raw) if "&" in raw else raw
            parts.append(text)
            if in_link:
                links += len(text.strip())

    size = len(html)
    while at < size:
        m = _TAG.search(html, at)
        if m is None:
            say(html[at:])
            break
        if m.start() > at:
            say(html[at : m.start()])
        at = m.end()
        name = m[2]
        if name is None:
            continue
        name = name.lower()
        if m[1]:
            if name in ("body", "br", "html"):
                end_head()
            if name == "br":
                parts.append(" ")
                continue
            for depth in range(len(stack) - 1, 0, -1):
                if stack[depth][0] == name:
                    pop_to(depth)
                    break
                if name not in BLOCKS and stack[depth][0] in BLOCKS and name != "a":
                    break
            continue
        if name == "head" and (page.run_text or any(x not in ("", "html") for x, _ in stack)):
            continue
        if name not in HEAD:
            end_head()
        if name in _ENDS_P:
            for depth in range(len(stack) - 1, 0, -1):
                own = stack[depth][0]
                if own == "p":
                    pop_to(depth)
                    break
                if own in BLOCKS and own != "p":
                    break
        if name in _CLOSES:
            ends, stops = _CLOSES[name]
            low = None
            for depth in range(len(stack) - 1, 0, -1):
                if stack[depth][0] in stops:
                    break
                if stack[depth][0] in ends:
                    low = depth
            if low is not None:
                pop_to(low)
        if name in ("br", "hr", "img", "wbr"):
            if name == "hr":
                flush()
            elif name != "wbr":
                parts.append(" ")
        closed = name in VOID or m[3].endswith("/") and name not in BLOCKS and name not in RAW
        if name in BLOCKS and name not in VOID:
            flush()
            page.tag.append(name)
            page.parent.append(stack[-1][1])
            found = _ATTRS.findall(m[3]) if m[3] else ()
            page.words.append([w.lower() for x in found for part in x if part for w in _WORDS.findall(part)])
            page.tags_inside.append(0)
            stack.append((name, len(page.tag) - 1))
        elif not closed:
            page.tags_inside[stack[-1][1]] += 1
            stack.append((name, stack[-1][1]))
            if name == "a":
                in_link += 1
            if name in SKIPPED:
                skip_depth += 1
                if name in RAW:
                    end = re.compile(rf"</{name}\b[^>]*(?:>|\Z)", re.I).search(html, at)
                    at = end.end() if end else size
                    pop_to(len(stack) - 1)
    pop_to(1)
    flush()
    return page
