"""HTML to blocks: one linear pass, whole pages, broken markup included."""

from __future__ import annotations

import html
import re
from collections import Counter
from dataclasses import dataclass

#: Elements that do not end a block of text.
INLINE = frozenset("a abbr acronym b bdi bdo big br cite code data del dfn em font i img ins kbd mark q rp rt ruby s samp small span strike strong sub sup time tt u var wbr".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
#: Elements whose content is never text of a page, beside those that are one token below; one left open ends with the element around it.
SILENT = frozenset("object canvas audio video".split())
#: A new one of these closes an open one of the same kind.
CLOSES_OWN = frozenset("p li dt dd tr td th option".split())

_TOKEN = re.compile(r"<!--.*?(?:-->|\Z)|<(script|style|svg|math|noscript|template|iframe|textarea|select|title)\b(?:[^>\"']|\"[^\"]*\"|'[^']*')*>.*?(?:</\1\s*>|\Z)|<[!?][^>]*(?:>|\Z)|</?[a-zA-Z](?:[^>\"']|\"[^\"]*\"|'[^']*')*>|</?[a-zA-Z][^>]*(?:>|\Z)|[^<]+|<", re.S | re.I)
_NAME = re.compile(r"</?([a-zA-Z][a-zA-Z0-9:-]*)")
_MARKS = re.compile(r"\b(?:class|id|role|itemprop)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+))", re.I)
_PIECES = re.compile(r"[a-z]+|[A-Z][a-z]*")


@dataclass
class Block:
    text: str
    path: tuple[str, ...]  # different element names and class, id and role pieces of all open elements; the innermost element's name last
    linked: float  # share of characters inside links


def _marks(tag: str) -> list[str]:
    return [p.lower() for m in _MARKS.finditer(tag) for p in _PIECES.findall(m[1] or m[2] or m[3] or "")] if "=" in tag else []


def blocks(page: str | None) -> list[Block]:
    """Blocks of text in page order. Text inside silent elements is left out; references are decoded; white space
    inside a block is one space; line breaks and inline elements do not end a block. Tags of the head may be left out: what it
    may hold has no text of the page, and anything else ends it. Null or empty: no blocks."""
    out: list[Block] = []
    stack: list[tuple[str, tuple[str, ...]]] = []
    held: Counter[str] = Counter()  # names and pieces of the open elements, so that nesting alone makes no path longer
    parts: list[str] = []
    in_link = linked = 0
    silent = 0  # open silent elements

    def flush() -> None:
        nonlocal parts, linked, in_link
        if parts:
            text = " ".join("".join(parts).split())
            if text:
                out.append(Block(text, (*held, stack[-1][0] if stack else ""), min(1.0, linked / len(text))))
        parts, linked = [], 0

    def shut(k: int) -> None:
        nonlocal silent
        for name, own in stack[k:]:
            silent -= name in SILENT
            for x in own:
                held[x] -= 1
                if not held[x]:
                    del held[x]
        del stack[k:]

    for m in _TOKEN.finditer(page or ""):
        token = m[0]
        if token[0] != "<" or len(token) == 1:
            if not silent:
                text = html.unescape(token) if "&" in token else token
                parts.append(text)
                if in_link:
                    linked += len(text.strip())
            continue
        if m[1] or token[1] in "!?":
            continue  # silent element as a whole, comment or declaration
        name = _NAME.match(token)[1].lower()
        close = token[1] == "/"
        if name in INLINE:
            if name == "a":
                in_link = 0 if close else 1
            elif name == "br":
                parts.append(" ")
            continue
        if name == "head":
            continue
        flush()
        if close:
            if held[name]:
                shut(next(k for k in range(len(stack) - 1, -1, -1) if stack[k][0] == name))
            in_link = 0
        elif name not in VOID and not token.endswith("/>"):
            if stack and (name in CLOSES_OWN and stack[-1][0] == name or stack[-1][0] == "p"):
                shut(len(stack) - 1)  # a block element ends an open paragraph
            marks = _marks(token)
            stack.append((name, (name, *(f"{name}.{x}" for x in marks), *(f".{x}" for x in marks))))
            held.update(stack[-1][1])
            silent += name in SILENT
    flush()
    return out
