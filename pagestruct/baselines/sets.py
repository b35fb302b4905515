"""Heading tags and naive candidate sets as headings."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame

from .. import schema as S
from ..extract import page_pass
from ..kernel import text_range
from ..params import DEFAULT, Params
from ..prep import Page, collapse, prepare

TAGS = frozenset(("h1", "h2", "h3", "h4", "h5", "h6", "dt"))


def _spans(p: Page, pick: str) -> Iterator[tuple[int, int]]:
    """Ranges of the nodes of a kind, in document order."""
    seen = set()
    for k, kind in enumerate(p.kind):
        if pick == "tags" and not (kind == "e" and p.tag[k] in TAGS):
            continue
        if pick == "text" and kind != "t" or pick == "img" and kind != "i" or pick == "text+img" and kind == "e":
            continue
        span = text_range(p, k, p.last[k])
        if span is None or (pick == "all" and span in seen):
            continue
        seen.add(span)
        yield span


def _headings(pages: DataFrame, pick: str, params: Params) -> DataFrame:
    params = params.but(melt=False)

    def fn(i: object, h: str | None) -> Iterator[tuple]:
        p = prepare(h, params)
        for n, span in enumerate(_spans(p, pick), 1):
            yield (i, n, collapse(p.raw[span[0] : span[1]]), [{"s": span[0], "e": span[1]}])

    return page_pass(pages, fn, S.HEADINGS)


def every_set(pages: DataFrame, picks: dict[str, str], params: Params = DEFAULT) -> DataFrame:
    """method, page_id, item, ranges of several sets from one parse; ``picks`` names each and gives its kind."""
    params = params.but(melt=False)

    def fn(i: object, h: str | None) -> Iterator[tuple]:
        p = prepare(h, params)
        for name, pick in picks.items():
            for n, span in enumerate(_spans(p, pick), 1):
                yield (name, i, n, [{"s": span[0], "e": span[1]}])

    return page_pass(pages, fn, f"method string, page_id long, item int, ranges {S.RANGES}")


def tag_headings(pages: DataFrame, params: Params = DEFAULT) -> DataFrame:
    """Elements with heading tags."""
    return _headings(pages, "tags", params)


def all_candidates(pages: DataFrame, kinds: str, params: Params = DEFAULT) -> DataFrame:
    """Every node of a kind: text, img, text+img, or all (equal ranges once)."""
    if kinds not in ("text", "img", "text+img", "all"):
        raise ValueError(f"unknown kinds {kinds!r}")
    return _headings(pages, kinds, params)
