"""From a parsed page to candidates: body cut, raw string, blank removal, melting."""

from __future__ import annotations

import re
from dataclasses import dataclass

from .markup.tree import Tree, parse
from .params import Params
from .style.cascade import Style, resolve

#: White_Space of Unicode 6.0 (with U+180E), one list for Python, Spark and DuckDB.
SPACE_POINTS = (
    (0x0009, 0x000D), (0x0020, 0x0020), (0x0085, 0x0085), (0x00A0, 0x00A0), (0x1680, 0x1680), (0x180E, 0x180E),
    (0x2000, 0x200A), (0x2028, 0x2029), (0x202F, 0x202F), (0x205F, 0x205F), (0x3000, 0x3000),
)
#: The class in the notation of Java and RE2 patterns.
SPACE_CLASS = "[" + "".join(f"\\x{{{a:04X}}}" + (f"-\\x{{{b:04X}}}" if b > a else "") for a, b in SPACE_POINTS) + "]"
_WS = "".join(f"\\u{a:04x}" + (f"-\\u{b:04x}" if b > a else "") for a, b in SPACE_POINTS)
_SPACES = re.compile(f"[{_WS}]+")
_INK = re.compile(f"[^{_WS}]")
#: Where Python's own notion of white space is another.
_APART = re.compile("[\x1c-\x1f\u180e]")
INLINE = frozenset("a abbr acronym b bdo big br cite code dfn em font i ins del kbd label q s samp small span strike strong sub sup tt u var mark time".split())
_HIDDEN = frozenset("script style title noscript template head".split())


def collapse(s: str) -> str:
    """White space runs to one space, ends trimmed."""
    return _SPACES.sub(" ", s).strip(" ") if _APART.search(s) else " ".join(s.split())


def _runs(s: str) -> str:
    """White space runs to one space, ends kept."""
    if not s or _APART.search(s):
        return _SPACES.sub(" ", s)
    core = " ".join(s.split())
    return (" " if s[0].isspace() else "") + core + (" " if core and s[-1].isspace() else "")


@dataclass
class Page:
    """Preorder arrays of the chosen body. ``kind`` is e (element), t (text) or i (image).

    ``start``/``stop`` are a leaf's range in the raw string, ``content`` its collapsed text or image source.
    """

    kind: list[str]
    tag: list[str]
    parent: list[int]
    depth: list[int]
    last: list[int]
    sib: list[int]
    path: list[str]
    style: list[Style]
    height: list[int | None]
    content: list[str]
    start: list[int]
    stop: list[int]
    raw: str = ""
    title: str = ""
    truncated: bool = False
    n_blank: int = 0
    n_melted: int = 0
    n_breaking_struct: int = 0
    n_breaking: int = 0
    #: Leaves with a part in the raw string, kept when first asked for.
    seen: list[int] | None = None

    def ancestors(self, i: int) -> list[int]:
        out = []
        while i >= 0:
            out.append(i)
            i = self.parent[i]
        return out[::-1]


def find_body(tree: Tree, selector: str | None) -> int:
    """First node of a selector (tag, .class, #id or tag.class), else body, else the root."""
    for want in (selector, "body"):
        if not want:
            continue
        m = re.fullmatch(r"([\w-]*)(?:\.([\w-]+))?(?:#([\w-]+))?", want)
        if not m:
            raise ValueError(f"unsupported selector {want!r}")
        tag, cls, name = m.groups()
        for i, t in enumerate(tree.tag):
            a = tree.attrs[i]
            if a is None:
                continue
            if (not tag or t == tag) and (not cls or cls in (a.get("class") or "").split()) and (not name or a.get("id") == name):
                return i
    return 0


class _Node:
    __slots__ = ("kind", "tag", "style", "height", "pieces", "kids", "start", "stop", "breaking", "path")

    def __init__(self, kind: str, tag: str, style: Style, height: int | None):
        self.kind, self.tag, self.style, self.height = kind, tag, style, height
        self.pieces: list[str] = []
        self.kids: list[_Node] = []
        self.start = self.stop = -1
        self.breaking = False
        self.path = ""


def _leaves(node: _Node) -> list[_Node]:
    out, todo = [], [node]
    while todo:
        x = todo.pop()
        if x.kind == "e":
            todo.extend(reversed(x.kids))
        else:
            out.append(x)
    return out


def prepare(html: str | None, params: Params, tree: Tree | None = None, computed: tuple[list[Style], list[int | None]] | None = None) -> Page:
    """Parse, style, cut, measure and clean one page. ``tree`` and its ``computed`` styles may be given."""
    tree = tree if tree is not None else parse(html, params.recovery, params.max_nodes, params.bare_refs)
    if tree.truncated:
        raise ValueError(f"a page has more than max_nodes = {params.max_nodes} nodes")
    styles, heights = computed or resolve(tree)
    body = find_body(tree, params.selector)
    title = next((collapse(tree.text[i + 1] or "") for i, t in enumerate(tree.tag) if t == "title" and tree.last[i] > i), "")

    nodes: dict[int, _Node] = {}
    raw_len, raw_parts, space = 0, [], True
    skip_to = -1
    for i in range(body, tree.last[body] + 1):
        if i <= skip_to:
            continue
        tag, text = tree.tag[i], tree.text[i]
        if text is None and tag in _HIDDEN and i != body:
            skip_to = tree.last[i]
            continue
        kind = "t" if text is not None else "i" if tag == "img" else "e"
        node = _Node(kind, tag, styles[i], heights[i])
        nodes[i] = node
        if i != body:
            nodes[tree.parent[i]].kids.append(node)
        if kind == "e":
            continue
        content = text if text is not None else (tree.attrs[i] or {}).get("src", "")
        node.pieces.append(content)
        s = _runs(content)
        if space and s.startswith(" "):
            s = s[1:]
        if s:
            lead = len(s) - len(s.lstrip(" "))
            node.start, node.stop = raw_len + lead, raw_len + len(s.rstrip(" "))
            raw_parts.append(s)
            raw_len += len(s)
            space = s.endswith(" ")
        else:
            node.start = node.stop = raw_len
    raw = "".join(raw_parts)
    root = nodes[body]

    page = Page([], [], [], [], [], [], [], [], [], [], [], [], raw.rstrip(" "), title, tree.truncated)
    _drop_blank(root, page)
    _paths(root)
    if params.melt:
        _melt(root, params, page)
        _paths(root)
    _flatten(root, page)
    return page


def _drop_blank(root: _Node, page: Page) -> None:
    todo = [root]
    while todo:
        x = todo.pop()
        kept = [k for k in x.kids if k.kind != "t" or any(map(_INK.search, k.pieces))]
        page.n_blank += len(x.kids) - len(kept)
        x.kids = kept
        todo.extend(k for k in kept if k.kind == "e")


def _paths(root: _Node) -> None:
    root.path = "/" + root.tag
    todo = [root]
    while todo:
        x = todo.pop()
        for k in x.kids:
            k.path = f"{x.path}/{'text()' if k.kind == 't' else k.tag}"
            if k.kind == "e":
                todo.append(k)


def _melt(root: _Node, params: Params, page: Page) -> None:
    """Fragments inside sentences become text and fuse with their neighbours; the outermost flagged node wins."""
    flagged = set()
    todo = [root]
    inner = []
    while todo:
        x = todo.pop()
        texts = [k for k, y in enumerate(x.kids) if y.kind == "t"]
        for k, y in enumerate(x.kids):
            if y.kind != "e":
                continue
            todo.append(y)
            if not y.kids or (params.inline_only and y.tag not in INLINE):
                continue
            inner.append(y)
            if params.adjacency == "any":
                between = bool(texts) and texts[0] < k < texts[-1]
            else:
                between = 0 < k < len(x.kids) - 1 and x.kids[k - 1].kind == "t" and x.kids[k + 1].kind == "t"
            if between:
                y.breaking = True
                flagged.add((y.path, y.style))
                page.n_breaking_struct += 1
    if params.propagate:
        for y in inner:
            y.breaking = y.breaking or (y.path, y.style) in flagged
    page.n_breaking = sum(y.breaking for y in inner)

    todo = [root]
    while todo:
        x = todo.pop()
        fused: list[_Node] = []
        for y in x.kids:
            if y.kind == "e" and y.breaking:
                page.n_melted += 1
                leaf = _Node("t", "#text", x.style, None)
                parts = _leaves(y)
                leaf.pieces = [p for z in parts for p in z.pieces]
                seen = [z for z in parts if z.stop > z.start]
                leaf.start, leaf.stop = (min(z.start for z in seen), max(z.stop for z in seen)) if seen else (-1, -1)
            else:
                leaf = y
            if leaf.kind == "t" and fused and fused[-1].kind == "t" and (leaf is not y or fused[-1].breaking):
                before = fused[-1]
                before.pieces = before.pieces + leaf.pieces
                if leaf.start >= 0:
                    before.start = leaf.start if before.start < 0 else before.start
                    before.stop = max(before.stop, leaf.stop)
                before.breaking = True
            else:
                fused.append(leaf)
                if leaf is not y:
                    leaf.breaking = True  # marks a leaf that fuses with the text after it
        x.kids = fused
        todo.extend(k for k in fused if k.kind == "e")


def _flatten(root: _Node, page: Page) -> None:
    todo = [(root, -1, 0, 0)]
    while todo:
        x, parent, depth, sib = todo.pop()
        i = len(page.kind)
        page.kind.append(x.kind)
        page.tag.append(x.tag)
        page.parent.append(parent)
        page.depth.append(depth)
        page.last.append(i)
        page.sib.append(sib)
        page.path.append(x.path)
        page.style.append(x.style)
        page.height.append(x.height)
        page.content.append(collapse("".join(x.pieces)) if x.kind != "e" else "")
        page.start.append(x.start)
        page.stop.append(x.stop)
        todo.extend((k, i, depth + 1, s) for s, k in reversed(list(enumerate(x.kids))))
    for i in range(len(page.last) - 1, 0, -1):
        p = page.parent[i]
        page.last[p] = max(page.last[p], page.last[i])
