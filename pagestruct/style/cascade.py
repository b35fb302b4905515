"""Style resolution: browser defaults, style sheets, inline styles, inheritance."""

from __future__ import annotations

import re
from functools import lru_cache
from typing import NamedTuple

from ..markup.tree import Tree

#: Public browser defaults.
SIZES = {
    "h1": 2.0, "h2": 1.5, "h3": 1.17, "h4": 1.0, "h5": 0.83, "h6": 0.67,
    "small": 1 / 1.2, "sub": 1 / 1.2, "sup": 1 / 1.2, "big": 1.2,
}
BOLD = frozenset("h1 h2 h3 h4 h5 h6 th".split())
BOLDER = frozenset(("b", "strong"))
ITALIC = frozenset("i em cite var dfn address".split())
UNDERLINED = frozenset(("u", "ins"))
STRUCK = frozenset("s strike del".split())
MONO = frozenset("code kbd samp tt pre".split())
FONT_SIZES = (10, 13, 16, 18, 24, 32, 48)
KEYWORDS = {"xx-small": 9.0, "x-small": 10.0, "small": 13.0, "medium": 16.0, "large": 18.0, "x-large": 24.0, "xx-large": 32.0}
COLORS = {
    "black": 0x000000, "silver": 0xC0C0C0, "gray": 0x808080, "grey": 0x808080, "white": 0xFFFFFF, "maroon": 0x800000,
    "red": 0xFF0000, "purple": 0x800080, "fuchsia": 0xFF00FF, "green": 0x008000, "lime": 0x00FF00, "olive": 0x808000,
    "yellow": 0xFFFF00, "navy": 0x000080, "blue": 0x0000FF, "teal": 0x008080, "aqua": 0x00FFFF, "orange": 0xFFA500,
}
LINK = 0x0000EE


class Style(NamedTuple):
    font_px: float = 16.0
    font_style: str = "normal"
    font_weight: int = 400
    decoration: str = "none"
    color: int = 0


_RULE = re.compile(r"([^{}]+)\{([^{}]*)\}")
_COMMENT = re.compile(r"/\*.*?\*/", re.S)
_AT_BLOCK = re.compile(r"@[a-z-]+[^{;]*(?:;|\{(?:[^{}]*\{[^{}]*\})*[^{}]*\})", re.I)
_SIMPLE = re.compile(r"(^[A-Za-z][\w-]*|\*)|\.([\w-]+)|#([\w-]+)")
_USED = frozenset(("font-size", "font-style", "font-weight", "text-decoration", "text-decoration-line", "color", "font", "height"))


@lru_cache(4096)
def declarations(source: str) -> tuple[tuple[str, str, bool], ...]:
    """(property, value, important) of the properties that matter here."""
    out = []
    for part in source.split(";"):
        name, colon, value = part.partition(":")
        name, value = name.strip().lower(), value.strip().lower()
        if colon and name in _USED:
            important = value.endswith("!important")
            out.append((name, value.removesuffix("!important").strip(), important))
    return tuple(out)


Compound = tuple[str | None, tuple[str, ...], str | None]


@lru_cache(1024)
def style_sheet(source: str) -> tuple[tuple[tuple[int, int, int], tuple[tuple[str, Compound], ...], tuple[tuple[str, str, bool], ...]], ...]:
    """Rules (specificity, steps from the target upwards, declarations). Unknown selectors and at-rules are left out."""
    rules = []
    for selectors, body in _RULE.findall(_AT_BLOCK.sub("", _COMMENT.sub("", source))):
        said = declarations(body)
        if not said:
            continue
        for selector in selectors.split(","):
            steps, spec, combinator = [], [0, 0, 0], ""
            for word in re.sub(r"\s*>\s*", " > ", selector.strip()).split():
                if word == ">":
                    combinator = ">"
                    continue
                parts = _SIMPLE.findall(word)
                if "".join(t + ("." + c if c else "") + ("#" + i if i else "") for t, c, i in parts) != word:
                    steps = []
                    break
                tag = next((t.lower() for t, _, _ in parts if t and t != "*"), None)
                classes = tuple(c for _, c, _ in parts if c)
                name = next((i for _, _, i in parts if i), None)
                spec[0] += name is not None
                spec[1] += len(classes)
                spec[2] += tag is not None
                steps.append((combinator or " ", (tag, classes, name)))
                combinator = ""
            if steps:
                rules.append((tuple(spec), tuple(reversed(steps)), said))
    return tuple(rules)


def _fits(tree: Tree, i: int, compound: Compound) -> bool:
    tag, classes, name = compound
    if tag is not None and tree.tag[i] != tag:
        return False
    attrs = tree.attrs[i] or {}
    return (name is None or attrs.get("id") == name) and (not classes or set(classes) <= set((attrs.get("class") or "").split()))


def _matches(tree: Tree, i: int, steps: tuple[tuple[str, Compound], ...]) -> bool:
    if not _fits(tree, i, steps[0][1]):
        return False
    if len(steps) == 1:
        return True
    up = tree.parent[i]
    if steps[0][0] == ">":
        return up >= 0 and _matches(tree, up, steps[1:])
    while up >= 0:
        if _matches(tree, up, steps[1:]):
            return True
        up = tree.parent[up]
    return False


def color(value: str) -> int | None:
    if value in COLORS:
        return COLORS[value]
    if m := re.fullmatch(r"#([0-9a-f]{3}|[0-9a-f]{6})", value):
        h = m[1]
        return int(h if len(h) == 6 else "".join(c * 2 for c in h), 16)
    if m := re.fullmatch(r"rgba?\(\s*(\d+)\s*,\s*(\d+)\s*,\s*(\d+)\s*(?:,[^)]*)?\)", value):
        r, g, b = (min(255, int(x)) for x in m.groups())
        return r << 16 | g << 8 | b
    return None


def size(value: str, parent: float) -> float | None:
    if value in KEYWORDS:
        return KEYWORDS[value]
    if value in ("smaller", "larger"):
        return parent / 1.2 if value == "smaller" else parent * 1.2
    if m := re.fullmatch(r"([0-9]*\.?[0-9]+)(px|pt|em|rem|%)", value):
        x = float(m[1])
        return {"px": x, "pt": x * 4 / 3, "em": x * parent, "rem": x * 16, "%": x * parent / 100}[m[2]]
    return None


def weight(value: str, parent: int) -> int | None:
    if value in ("normal", "bold"):
        return 400 if value == "normal" else 700
    if value == "bolder":
        return 400 if parent <= 300 else 700 if parent <= 500 else 900
    if value == "lighter":
        return 100 if parent <= 500 else 400 if parent <= 700 else 700
    return int(value) if re.fullmatch(r"[1-9]00", value) else None


def resolve(tree: Tree) -> tuple[list[Style], list[int | None]]:
    """Computed style of each node (a text leaf has its parent's) and height of each image."""
    sheet = style_sheet("\n".join(tree.text[i] or "" for i in range(len(tree.tag)) if tree.text[i] is not None and tree.tag[tree.parent[i]] == "style"))
    styles: list[Style] = []
    heights: list[int | None] = []
    root = Style()
    for i, tag in enumerate(tree.tag):
        up = styles[tree.parent[i]] if tree.parent[i] >= 0 else root
        if tree.text[i] is not None:
            styles.append(up)
            heights.append(None)
            continue
        attrs = tree.attrs[i] or {}
        px, slant, heavy, line, ink, height = up.font_px, up.font_style, up.font_weight, "none", up.color, None
        if tag in SIZES:
            px = px * SIZES[tag]
        elif tag in MONO:
            px = 13.0
        if tag in BOLD:
            heavy = 700
        elif tag in BOLDER:
            heavy = weight("bolder", heavy) or heavy
        if tag in ITALIC:
            slant = "italic"
        if tag in UNDERLINED or (tag == "a" and "href" in attrs):
            line = "underline"
        elif tag in STRUCK:
            line = "line-through"
        if tag == "a" and "href" in attrs:
            ink = LINK
        if tag == "font":
            if re.fullmatch(r"[1-7]", attrs.get("size", "")):
                px = float(FONT_SIZES[int(attrs["size"]) - 1])
            ink = color(attrs.get("color", "").lower()) if color(attrs.get("color", "").lower()) is not None else ink
        if tag == "img" and (m := re.match(r"\s*(\d+)", attrs.get("height", ""))):
            height = int(m[1])
        said = [((0, *spec), k, d) for k, (spec, steps, d) in enumerate(sheet) if _matches(tree, i, steps)] if sheet else []
        if "style" in attrs:
            said.append(((1, 0, 0, 0), len(sheet), declarations(attrs["style"])))
        flat = sorted(((important, spec, order, k, name, value) for spec, order, d in said for k, (name, value, important) in enumerate(d)), key=lambda x: x[:4])
        for *_, name, value in flat:
            if name == "font-size":
                px = size(value, up.font_px) or (up.font_px if value == "inherit" else px)
            elif name == "font-weight":
                heavy = weight(value, up.font_weight) or (up.font_weight if value == "inherit" else heavy)
            elif name == "font-style" and value in ("normal", "italic", "oblique"):
                slant = "normal" if value == "normal" else "italic"
            elif name.startswith("text-decoration"):
                line = next((w for w in ("underline", "line-through", "overline", "none") if w in value.split()), line)
            elif name == "color":
                found = color(value)
                ink = ink if found is None else found
            elif name == "height" and tag == "img" and (m := re.fullmatch(r"(\d+)(?:\.\d+)?px", value)):
                height = int(m[1])
            elif name == "font":
                for word in value.split():
                    if word in ("italic", "oblique"):
                        slant = "italic"
                    elif word in ("bold", "bolder", "lighter") or re.fullmatch(r"[1-9]00", word):
                        heavy = weight(word, up.font_weight) or heavy
                    else:
                        px = size(word.split("/")[0], up.font_px) or px
        styles.append(Style(round(px, 3), slant, heavy, line, ink))
        heights.append(height)
    return styles, heights
