"""HTML to leaf blocks: text between block-level tags with the open elements above it."""

from __future__ import annotations

import html
import re
from dataclasses import dataclass, field

#: Fixed lists of HTML element names.
BLOCK = frozenset("address article aside blockquote body button caption center dd details dialog div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr html legend li main menu nav ol optgroup option p pre search section select summary table tbody td tfoot th thead tr ul".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("iframe noembed noframes noscript object script style svg template textarea title xmp head-raw".split())
#: Of these, those that hold markup and may be self-closed or left open.
HOLDERS = frozenset("noscript object svg template".split())
CLOSES_P = BLOCK - frozenset("body html button caption td th tr tbody thead tfoot option optgroup legend summary select".split())
#: An opening tag ends open elements of the second kind unless one of the third stands between.
IMPLIED = {
    "li": ({"li"}, {"ul", "ol", "menu"}),
    "dt": ({"dt", "dd"}, {"dl"}),
    "dd": ({"dt", "dd"}, {"dl"}),
    "tr": ({"tr", "td", "th"}, {"table"}),
    "td": ({"td", "th"}, {"tr", "table"}),
    "th": ({"td", "th"}, {"tr", "table"}),
    "option": ({"option"}, {"select"}),
}
_TOKEN = re.compile(r"<!--.*?(?:-->|\Z)|<!\[CDATA\[(?P<cdata>.*?)(?:\]\]>|\Z)|<[!?][^>]*(?:>|\Z)|<(?P<close>/?)(?P<tag>[a-zA-Z][^\s/>]*)(?P<attrs>(?:=\s*\"[^\"]*(?:\"|\Z)|=\s*'[^']*(?:'|\Z)|[^>])*?)(?:>|\Z)", re.S)
_NAMES = re.compile(r"\b(?:class|id|role)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+))", re.I)
_HIDDEN = re.compile(r"\bhidden\b|display\s*:\s*none|aria-hidden\s*=\s*[\"']?true", re.I)


@dataclass
class Block:
    text: str
    tags: tuple[str, ...]
    names: tuple[str, ...]
    link: float  # share of the characters that stand in links
    hidden: bool = False
    index: int = field(default=0)


def parse(page: str | None) -> list[Block]:
    """Blocks with text, in page order. Unclosed, misnested and cut-off markup is read as browsers would, roughly."""
    page = page or ""
    stack: list[tuple[str, tuple[str, ...], bool]] = []
    out: list[Block] = []
    text: list[str] = []
    linked = [0]

    def flush() -> None:
        s = " ".join(html.unescape("".join(text)).split())
        if s:
            out.append(Block(s, tuple(t for t, _, _ in stack), tuple(n for _, ns, _ in stack for n in ns), min(1.0, linked[0] / len(s)), any(h for _, _, h in stack), len(out)))
        text.clear()
        linked[0] = 0

    def add(s: str) -> None:
        text.append(s)
        if any(t == "a" for t, _, _ in stack):
            linked[0] += len(s.strip())

    def pop_to(at: int) -> None:
        if any(t in BLOCK for t, _, _ in stack[at:]):
            flush()
        del stack[at:]

    at = 0
    while True:
        m = _TOKEN.search(page, at)
        if m is None:
            add(page[at:])
            break
        if m.start() > at:
            add(page[at : m.start()])
        at = m.end()
        if m["cdata"] is not None:
            add(html.escape(m["cdata"]))
        if m["tag"] is None:
            continue
        tag = m["tag"].lower()
        if m["close"]:
            if tag in BLOCK:
                flush()
            for k in range(len(stack) - 1, -1, -1):
                if stack[k][0] == tag:
                    pop_to(k)
                    break
                if stack[k][0] in ("td", "th", "table") and tag not in ("table", "tr", "tbody", "thead", "tfoot", "body", "html"):
                    break
            continue
        if tag in RAW:
            if tag in HOLDERS and m["attrs"].rstrip().endswith("/"):
                continue
            end = re.compile(rf"</{re.escape(tag)}\b[^>]*(?:>|\Z)", re.I).search(page, at)
            if end or tag not in HOLDERS:
                at = end.end() if end else len(page)
                continue
            flush()
            stack.append((tag, (), True))  # left open: hidden as far as its parent goes
            continue
        if tag in BLOCK:
            flush()
        if tag in CLOSES_P:
            for k in range(len(stack) - 1, -1, -1):
                if stack[k][0] == "p":
                    del stack[k:]
                    break
                if stack[k][0] in BLOCK:
                    break
        if tag in IMPLIED:
            ended, scope = IMPLIED[tag]
            last = None
            for k in range(len(stack) - 1, -1, -1):
                if stack[k][0] in scope:
                    break
                if stack[k][0] in ended:
                    last = k
            if last is not None:
                del stack[last:]
        if tag == "br" or tag == "wbr":
            text.append(" " if tag == "br" else "")
        if tag in VOID or m["attrs"].rstrip().endswith("/") and tag not in BLOCK:
            continue
        attrs = m["attrs"]
        names = tuple(n.lower() for g in _NAMES.findall(attrs) for n in (g[0] or g[1] or g[2]).split()) if attrs else ()
        stack.append((tag, names, bool(attrs and _HIDDEN.search(attrs))))
    flush()
    return out
