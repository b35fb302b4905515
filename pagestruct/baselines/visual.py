"""Visual-cue segmenter without geometry: a coherence dial from 1 to 10, deeper is finer.

A node with one visible child is passed through. A node of inline content only is
atomic (coherence 10 with one font, else 9). A node with block children, a rule or
different backgrounds is divided; any other is atomic with a coherence that falls with
its share of the page's text. Neighbours parted by weak separators only are one block
while the dial is below the separator's weight.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import cache

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .. import schema as S
from ..extract import page_pass
from ..kernel import text_range
from ..measures.accuracy import page_prf
from ..params import DEFAULT, Params
from ..prep import INLINE, Page, prepare

DIALS = range(1, 11)


def _children(p: Page, i: int) -> list[int]:
    out, k = [], i + 1
    while k <= p.last[i]:
        if text_range(p, k, p.last[k]) is not None or p.tag[k] == "hr":
            out.append(k)
        k = p.last[k] + 1
    return out


def _coherence(p: Page, i: int, kids: list[int], total: int) -> int:
    inline = all(p.kind[k] != "e" or p.tag[k] in INLINE for k in range(i + 1, p.last[i] + 1))
    if p.kind[i] != "e" or inline:
        fonts = {(p.style[k].font_px, p.style[k].font_weight) for k in range(i, p.last[i] + 1) if p.kind[k] == "t"}
        return 10 if len(fonts) <= 1 else 9
    span = text_range(p, i, p.last[i])
    share = (span[1] - span[0]) / max(1, total) if span else 0
    base = 5 if share > 0.5 else 6 if share > 0.2 else 7 if share > 0.05 else 8
    divided = any(p.tag[k] == "hr" or (p.kind[k] == "e" and p.tag[k] not in INLINE) for k in kids)
    return base - 4 if divided else base


def _weight(p: Page, a: int, b: int) -> int:
    """How strongly two neighbouring siblings are parted."""
    if "hr" in (p.tag[a], p.tag[b]):
        return 10
    first = lambda k: next((p.style[x] for x in range(k, p.last[k] + 1) if p.kind[x] == "t"), p.style[k])
    u, v = first(a), first(b)
    return 8 if u.font_px != v.font_px else 6 if u.font_weight != v.font_weight else 3 if p.tag[a] != p.tag[b] else 2


class Cues:
    """What the dial values of a page share: visible children, coherence and separators, each found once."""

    def __init__(self, p: Page):
        self.p, self.total = p, len(p.raw)
        self.children = cache(lambda i: _children(p, i))
        self.coherence = cache(lambda i: _coherence(p, i, self.children(i), self.total))
        self.weight = cache(lambda a, b: _weight(p, a, b))


def blocks_at(p: Page, dial: int, cues: Cues | None = None) -> list[tuple[int, int]]:
    """Preorder stretches of the flat blocks at one dial value, in document order."""
    if not p.kind or text_range(p, 0, p.last[0]) is None:
        return []
    cues = cues or Cues(p)
    out: list[tuple[int, int]] = []
    todo = [(0, p.last[0])]
    while todo:
        s, e = todo.pop()
        kids = cues.children(s) if p.last[s] == e else []
        while len(kids) == 1 and p.last[s] == e and p.kind[kids[0]] == "e":
            s, e = kids[0], p.last[kids[0]]
            kids = cues.children(s)
        if not kids or cues.coherence(s) >= dial:
            out.append((s, e))
            continue
        groups: list[list[int]] = []
        for k in kids:
            if p.tag[k] == "hr":
                groups.append([])
                continue
            # weak separators hold only while the dial asks for little coherence
            if groups and groups[-1] and dial <= 10 - cues.weight(groups[-1][-1], k):
                groups[-1].append(k)
            else:
                groups.append([k])
        groups = [g for g in groups if g]
        if len(groups) == 1 and len(groups[0]) == len(kids):
            out.append((s, e))
            continue
        for g in reversed(groups):
            if len(g) == 1:
                todo.append((g[0], p.last[g[0]]))
            else:
                todo.append((g[0], p.last[g[-1]]))
    return sorted(out)


def visual_blocks(pages: DataFrame, dials: range = DIALS, params: Params = DEFAULT) -> DataFrame:
    """Blocks at each dial value, all from one parse."""

    def fn(i: object, h: str | None) -> Iterator[tuple]:
        p = prepare(h, params.but(melt=False))
        cues = Cues(p)
        for dial in dials:
            for n, (s, e) in enumerate(blocks_at(p, dial, cues), 1):
                span = text_range(p, s, e)
                if span:
                    yield (i, dial, n, [{"s": span[0], "e": span[1]}], span[1] - span[0])

    return page_pass(pages, fn, S.VISUAL)


def _prf(blocks: DataFrame, truth: DataFrame, **by: object) -> DataFrame:
    return page_prf(blocks.select("page_id", "dial", F.col("block_id").alias("item"), F.col("block_ranges").alias("ranges")), truth, **by)


def dial_prf(blocks: DataFrame, truth: DataFrame) -> DataFrame:
    """``page_prf`` at every dial value, matched in one job against one truth, which is not repeated for them."""
    return _prf(blocks, truth, by="dial", values=DIALS)


def best_dial_precision(blocks: DataFrame, truth: DataFrame) -> DataFrame:
    """page_id, dial, p: the dial value of best precision of each page (never one without blocks; ties: the lowest)."""
    every = dial_prf(blocks, truth).where("n_extracted > 0 and n_true > 0").select("page_id", "dial", "p")
    best = F.row_number().over(Window.partitionBy("page_id").orderBy(F.desc("p"), "dial"))
    return every.withColumn("k", best).where("k = 1").drop("k")


def max_dial_recall(blocks: DataFrame, truth: DataFrame) -> DataFrame:
    """page_id, r at the greatest dial value."""
    return _prf(blocks.where(F.col("dial") == max(DIALS)), truth).where("n_true > 0").select("page_id", "r")


def best_p_and_r(blocks: DataFrame, truth: DataFrame) -> DataFrame:
    """page_id, p of the best dial value, r of the greatest, from one matching."""
    every = dial_prf(blocks, truth).where("n_true > 0")
    return every.groupBy("page_id").agg(F.max("p").alias("p"), F.max(F.when(F.col("dial") == max(DIALS), F.col("r"))).alias("r"))
