"""A forgiving parser from HTML text to text blocks with the elements around them."""

from __future__ import annotations

import html
import re
from collections import Counter
from dataclasses import dataclass, field

#: Element names of the HTML standard.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title xmp iframe noembed noframes".split())
BLOCK = frozenset(
    "address article aside blockquote body br button caption center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 "
    "head header hgroup hr html legend li main menu nav ol optgroup option p pre section select summary table tbody td textarea tfoot th thead title tr ul noscript template".split()
)
ENDS_P = frozenset("address article aside blockquote center details dialog dir div dl fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr main menu nav ol p pre section table ul".split())
#: An element that ends an open one of its kind, and the elements that such an end doesn't reach across.
SIBLINGS = {"li": ("li",), "dt": ("dt", "dd"), "dd": ("dt", "dd"), "tr": ("tr", "td", "th"), "td": ("td", "th"), "th": ("td", "th"), "option": ("option",)}
SCOPES = frozenset("ul ol dl table select menu nav article aside section header footer main form body html div".split())

_P_SCOPES = frozenset(SCOPES | {"li", "td", "th", "button"})

_TAG = re.compile(r"<(?:(!--)|(/?)([a-zA-Z][^\s/>]*)|([!?/]))")
_ATTR = re.compile(r"""([^\s"'<>/=]+)(?:\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+)))?""")
_TAG_END = re.compile(r"""(?:[^>"']|"[^"]*"|'[^']*')*>""")
_SPACE = re.compile(r"\s+")


@dataclass
class Node:
    """An element, or a text block (`tag` is "#text") with its decoded text."""

    tag: str
    attrs: dict[str, str] = field(default_factory=dict)
    parent: Node | None = None
    children: list[Node] = field(default_factory=list)
    text: str = ""
    linked: int = 0


def _close(node: Node, tags: tuple[str, ...], scopes: frozenset[str]) -> Node:
    """The parent of the nearest open element of `tags`, or `node` if a scope comes first."""
    at: Node | None = node
    while at is not None and at.tag not in scopes:
        if at.tag in tags and at.parent is not None:
            return at.parent
        at = at.parent
    return node


def parse(source: str) -> Node:
    """The tree of a page. Inline elements leave no node: their text belongs to the block around them.

    A page that ends inside a tag, a comment or a script loses that rest, as in browsers.
    """
    root = Node("#root")
    at = root
    inline: list[str] = []  # open inline elements
    opened: Counter[str] = Counter()  # block elements around the place, by name: a stray end tag finds none and climbs nowhere
    inside_of: Counter[str] = Counter()  # the same for inline ones
    parts: list[str] = []
    linked = 0

    def leave(to: Node) -> Node:
        """Close all elements below `to`."""
        x = at
        while x is not to:
            opened[x.tag] -= 1
            x = x.parent
        return to

    def flush() -> None:
        nonlocal linked
        text = _SPACE.sub(" ", "".join(parts)).strip()
        if text:
            at.children.append(Node("#text", parent=at, text=text, linked=min(linked, len(text))))
        parts.clear()
        linked = 0

    def take(raw: str) -> None:
        nonlocal linked
        text = html.unescape(raw) if "&" in raw else raw
        parts.append(text)
        if inside_of["a"]:
            linked += len(text)

    pos, n = 0, len(source)
    while pos < n:
        m = _TAG.search(source, pos)
        if m is None:
            take(source[pos:])
            break
        if m.start() > pos:
            take(source[pos : m.start()])
        if m[1]:
            end = source.find("-->", m.start() + 4)
            if source.startswith(("<!-->", "<!--->"), m.start()):
                pos = source.index(">", m.start()) + 1
            elif end < 0:
                break
            else:
                pos = end + 3
            continue
        if m[4]:
            end = source.find(">", m.end())
            if end < 0:
                break
            pos = end + 1
            continue
        tag = m[3].lower()
        ended = _TAG_END.match(source, m.end())
        if ended is None:
            end = source.find(">", m.end())
            if end < 0:
                break
            stop = end + 1
        else:
            stop = ended.end()
        inside = source[m.end() : stop - 1]
        pos = stop
        if m[2]:
            if tag in BLOCK:
                flush()
                if tag == "br":
                    continue
                up: Node | None = at if opened[tag] else None
                while up is not None and up.tag != tag:
                    up = up.parent
                if up is not None and up.parent is not None:
                    at = leave(up.parent)
                    inline.clear()
                    inside_of.clear()
            elif inside_of[tag]:
                inside_of[tag] -= 1
                for k in range(len(inline) - 1, -1, -1):
                    if inline[k] == tag:
                        del inline[k]
                        break
            continue
        if tag in RAW:
            end = re.compile(rf"</{re.escape(tag)}(?=[\s/>])", re.IGNORECASE).search(source, pos)
            body = source[pos : end.start()] if end else source[pos:]
            flush()
            node = Node(tag, parent=at)
            at.children.append(node)
            if tag in ("title", "textarea") and body.strip():
                node.children.append(Node("#text", parent=node, text=_SPACE.sub(" ", html.unescape(body)).strip()))
            if end is None:
                break
            close = source.find(">", end.end())
            pos = n if close < 0 else close + 1
            continue
        if tag in BLOCK:
            flush()
            if tag in ("br", "hr"):
                continue
            if tag in ENDS_P and opened["p"]:
                at = leave(_close(at, ("p",), _P_SCOPES))
            if tag in SIBLINGS and any(opened[x] for x in SIBLINGS[tag]):
                at = leave(_close(at, SIBLINGS[tag], SCOPES - set(SIBLINGS[tag])))
            attrs = {k.lower(): a or b or c for k, a, b, c in _ATTR.findall(inside)} if inside.strip(" /") else {}
            node = Node(tag, attrs, at)
            at.children.append(node)
            if tag not in VOID:
                at = node
                opened[tag] += 1
        elif tag not in VOID and not inside.endswith("/"):
            inline.append(tag)
            inside_of[tag] += 1
    flush()
    return root


def walk(root: Node) -> list[Node]:
    """All nodes, each before its children, in page order."""
    out, stack = [], [root]
    while stack:
        node = stack.pop()
        out.append(node)
        stack.extend(reversed(node.children))
    return out
