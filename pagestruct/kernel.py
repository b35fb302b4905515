"""Page-local segmentation on interval arrays: style lists, front nodes, ranking, recursive cutting."""

from __future__ import annotations

from bisect import bisect_left, insort
from dataclasses import dataclass, field

from .params import Params
from .prep import Page


@dataclass
class StyleList:
    members: list[int]
    style: tuple
    front_depth: int = 0
    fronts: list[int] = field(default_factory=list)
    rank: int = 0


@dataclass
class Verdict:
    rank: int
    size: int
    shares: tuple[float, float, float, float, float]
    accepted: bool
    members: list[int]
    ends: list[int]


@dataclass
class Block:
    s: int
    e: int
    heading: int  # -1 for the page itself
    parent: int
    level: int
    depth: int


def style_key(page: Page, i: int, use: tuple[str, ...], tolerance: float = 0.0) -> tuple:
    """What two candidates must share to be of one visual style."""
    key: list[object] = []
    if "tag_path" in use:
        key.append(page.path[i])
    if "path_len" in use:
        key.append(page.depth[i])
    if "css" in use:
        st = page.style[i]
        key.append(st._replace(font_px=round(st.font_px / tolerance) * tolerance) if tolerance else st)
    if "img_height" in use and page.kind[i] == "i":
        key.append(("height", page.height[i]))
    return tuple(key)


def style_lists(page: Page, params: Params) -> list[StyleList]:
    """Candidates (text and image leaves) by visual style, each list in document order."""
    lists: dict[tuple, list[int]] = {}
    for i, kind in enumerate(page.kind):
        if kind != "e":
            lists.setdefault((kind, *style_key(page, i, params.style_use, params.style_tolerance)) if "tag_path" not in params.style_use else style_key(page, i, params.style_use, params.style_tolerance), []).append(i)
    return [StyleList(m, k) for k, m in lists.items()]


def front_nodes(page: Page, members: list[int]) -> tuple[int, list[int]]:
    """Depth at which the members become separate, and their ancestors there.

    Two members part just below their deepest common ancestor; the deepest of all is
    met by neighbours in document order. Members of one list lie at one depth unless
    paths are not compared; then no front lies below its member.
    """
    if len(members) == 1:
        return 0, [0]
    chains = [page.ancestors(m) for m in members]
    depth = 0
    for a, b in zip(chains, chains[1:]):
        k = 0
        for u, v in zip(a, b):
            if u != v:
                break
            k += 1
        depth = max(depth, k)
    return depth, [c[min(depth, len(c) - 1)] for c in chains]


def rank_lists(page: Page, lists: list[StyleList], by: tuple[str, ...]) -> list[StyleList]:
    """Most significant first: shallow blocks, large font, heavy font, early position."""
    for x in lists:
        x.front_depth, x.fronts = front_nodes(page, x.members)

    def order(x: StyleList) -> tuple:
        st = page.style[x.members[0]]
        keys = {"depth": x.front_depth, "size": -st.font_px, "weight": -st.font_weight, "doc": x.members[0]}
        return (*[keys[k] for k in by], x.members[0])

    lists.sort(key=order)
    for r, x in enumerate(lists, 1):
        x.rank = r
    return lists


class _State:
    def __init__(self, page: Page):
        self.page = page
        n = len(page.kind)
        self.leaves = [i for i in range(n) if page.kind[i] != "e"]
        self.blocks = [Block(0, n - 1, -1, -1, 0, 0)]
        self.owner = [0] * n
        self.headings: list[int] = []

    def chars(self, s: int, e: int) -> int:
        """Length of a preorder stretch in the raw string."""
        a, b = bisect_left(self.leaves, s), bisect_left(self.leaves, e + 1)
        p = self.page
        while a < b and p.stop[self.leaves[a]] <= p.start[self.leaves[a]]:
            a += 1
        while a < b and p.stop[self.leaves[b - 1]] <= p.start[self.leaves[b - 1]]:
            b -= 1
        return max(0, p.stop[self.leaves[b - 1]] - p.start[self.leaves[a]]) if a < b else 0

    def count(self, s: int, e: int) -> int:
        return bisect_left(self.leaves, e + 1) - bisect_left(self.leaves, s)

    def holds_heading(self, s: int, e: int) -> bool:
        k = bisect_left(self.headings, s)
        return k < len(self.headings) and self.headings[k] <= e

    def ends(self, members: list[int], fronts: list[int]) -> list[int]:
        """Last node of the trial block of each front: before the next front, an upper heading or the parent's end."""
        p = self.page
        following: dict[int, list[int]] = {}
        for f in fronts:
            following.setdefault(p.parent[f], []).append(f)
        out = []
        for m, f in zip(members, fronts):
            up = p.parent[f]
            if up < 0:
                out.append(p.last[f])
                continue
            stop = p.last[up] + 1
            row = following[up]
            k = bisect_left(row, f + 1)
            if k < len(row):
                stop = min(stop, row[k])
            k = bisect_left(self.headings, p.last[f] + 1)
            if k < len(self.headings) and self.headings[k] <= p.last[up]:
                h = self.headings[k]
                while p.parent[h] != up:
                    h = p.parent[h]
                stop = min(stop, h)
            # siblings after the parent block's end stay out; the front itself always belongs to its block
            out.append(max(p.last[f], min(stop - 1, self.blocks[self.owner[m]].e)))
        return out


def segment(page: Page, params: Params, ranked: list[StyleList] | None = None) -> tuple[list[Block], list[Verdict]]:
    """Blocks (the page first) and what was found about each list."""
    if not page.kind:
        return [], []
    if ranked is None:
        ranked = rank_lists(page, style_lists(page, params), params.rank_by)
    st = _State(page)
    verdicts = []
    level = 0
    alone_rejects = 3 not in params.off and params.theta[2] < 1
    for x in ranked:
        n = len(x.members)
        if n == 1 and alone_rejects:  # a lone candidate always falls to condition 3
            verdicts.append(Verdict(x.rank, 1, (0.0, 0.0, 1.0, 0.0, 0.0), False, x.members, []))
            continue
        ends = st.ends(x.members, x.fronts)
        homes = [st.owner[m] for m in x.members]
        per_home: dict[int, int] = {}
        per_text: dict[tuple[int, str], int] = {}
        for m, h in zip(x.members, homes):
            per_home[h] = per_home.get(h, 0) + 1
            t = (h, page.content[m])
            per_text[t] = per_text.get(t, 0) + 1
        flags = []
        for m, f, e, h in zip(x.members, x.fronts, ends, homes):
            own = max(1, page.stop[m] - page.start[m])
            flags.append((st.holds_heading(f, page.last[f]), st.count(f, e) == 1, per_home[h] == 1, per_text[h, page.content[m]] > 1, st.chars(f, e) / own < params.t))
        shares = tuple(sum(c) / n for c in zip(*flags))
        accepted = not any(s > th for k, (s, th) in enumerate(zip(shares, params.theta), 1) if k not in params.off)
        verdicts.append(Verdict(x.rank, n, shares, accepted, x.members, ends))
        if not accepted:
            continue
        stay = [k for k in range(n) if not any(flags[k][c - 1] for c in params.member_conds)]
        members, fronts = [x.members[k] for k in stay], [x.fronts[k] for k in stay]
        ends = st.ends(members, fronts) if params.rescan else [ends[k] for k in stay]
        homes = [homes[k] for k in stay]
        if not members:
            continue
        level += 1
        for m, f, e, h in zip(members, fronts, ends, homes):
            st.blocks.append(Block(f, e, m, h, level, st.blocks[h].depth + 1))
        base = len(st.blocks) - len(members)
        for k, (m, f, e) in enumerate(zip(members, fronts, ends)):
            for i in range(f, e + 1):
                st.owner[i] = base + k
            insort(st.headings, m)
    return st.blocks, verdicts


def text_range(page: Page, s: int, e: int) -> tuple[int, int] | None:
    """Range of a preorder stretch in the raw string; None without text."""
    seen = page.seen
    if seen is None:
        seen = page.seen = [i for i, kind in enumerate(page.kind) if kind != "e" and page.stop[i] > page.start[i]]
    a = bisect_left(seen, s)
    b = bisect_left(seen, e + 1, a)
    return (page.start[seen[a]], page.stop[seen[b - 1]]) if a < b else None
