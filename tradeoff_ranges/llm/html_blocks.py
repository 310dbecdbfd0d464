"""Pages to leaf blocks: text between block-level tags, with the path of tags above it."""

from __future__ import annotations

import re
from dataclasses import dataclass
from html import unescape

# Element names of HTML by how they break or hold text
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i ins kbd label mark q rp rt ruby s samp small span strike strong sub sup time tt u var object math mi mn mo ms mtext mrow msup msub msubsup mfrac msqrt mroot mover munder munderover mstyle semantics".split())
RAW = "script style".split()
UNSEEN = "noscript template textarea svg iframe select canvas audio video".split()  # not shown, or not as text
CLOSED_BY = {"p": frozenset("p div ul ol dl table h1 h2 h3 h4 h5 h6 section article aside nav header footer main form pre blockquote address fieldset figure hr li dt dd td th tr".split()), "li": frozenset(["li"]), "dt": frozenset(["dt", "dd"]), "dd": frozenset(["dt", "dd"]), "tr": frozenset(["tr"]), "td": frozenset(["td", "th", "tr"]), "th": frozenset(["td", "th", "tr"]), "option": frozenset(["option"])}
SCOPE = frozenset("ul ol dl table div section article main body nav aside".split())

_MARKUP = re.compile(
    r"<!--.*?(?:-->|\Z)|<(?P<raw>" + "|".join(RAW) + r")(?=[\s/>])[^>]*>.*?(?:</(?P=raw)\s*>|\Z)"
    r"|<svg(?=[\s/>])[^>]*/>|<(?P<unseen>" + "|".join(UNSEEN) + r")(?=[\s/>])[^>]*>.*?</(?P=unseen)\s*>"
    r"|<(?P<end>/?)(?P<tag>[a-z][a-z0-9:-]*)(?P<rest>(?>[^<>\"']+|\"[^\"]*\"|'[^']*')*+|[^<>]*)>|<[!?/][^>]*>",
    re.S | re.I,
)
_NAMES = re.compile(r"\b(?:class|id|role)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+))", re.I)
_PARTS = re.compile(r"[A-Z]?[a-z]+|[A-Z]+(?![a-z])")


@dataclass
class Block:
    text: str
    path: tuple[str, ...]  # one entry per open element: its tag and the words of its names
    linked: int  # characters inside links


def _entry(tag: str, attributes: str) -> str:
    names = " ".join(a or b or c for a, b, c in _NAMES.findall(attributes)) if "=" in attributes else ""
    return " ".join([tag, *(w.lower() for w in _PARTS.findall(names))])


def blocks(html: str) -> list[Block]:
    """Leaf blocks in page order. White space is one blank, references are decoded."""
    out: list[Block] = []
    stack: list[tuple[str, str]] = []
    parts: list[str] = []
    linked = links = 0

    def close() -> None:
        nonlocal linked
        if parts:
            text = " ".join(unescape("".join(parts)).split())
            if text:
                out.append(Block(text, tuple(e for t, e in stack if t not in INLINE), min(linked, len(text))))
            parts.clear()
        linked = 0

    at = 0
    for m in _MARKUP.finditer(html):
        if m.start() > at:
            piece = html[at : m.start()]
            parts.append(piece)
            linked += len(piece) * (links > 0)
        at = m.end()
        tag = m["tag"]
        if tag is None:
            continue
        tag = tag.lower()
        if tag in VOID:
            if tag == "hr":
                close()
            else:
                parts.append(" ")
            continue
        if tag in INLINE:
            if tag == "a":
                links = max(0, links + (-1 if m["end"] else 1))
            if not m["end"]:
                stack.append((tag, ""))
            else:
                for i in range(len(stack) - 1, -1, -1):
                    if stack[i][0] == tag:
                        del stack[i]
                        break
                    if stack[i][0] not in INLINE:
                        break
            continue
        close()
        if not m["end"]:
            for i in range(len(stack) - 1, -1, -1):
                if tag in CLOSED_BY.get(stack[i][0], ()):
                    del stack[i:]
                    break
                if stack[i][0] in SCOPE:
                    break
            if not m["rest"].endswith("/"):
                stack.append((tag, _entry(tag, m["rest"])))
        else:
            for i in range(len(stack) - 1, -1, -1):
                if stack[i][0] == tag:
                    del stack[i:]
                    break
            links = 0
    parts.append(html[at:])
    close()
    return out
