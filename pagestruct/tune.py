"""Greedy fitting of conditions and thresholds on annotated pages.

Pages and their truth are one row each; a round is one job that measures every single
change of the grid on every page, from one parse per page.
"""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .extract import page_pass
from .kernel import rank_lists, segment, style_lists, text_range
from .params import DEFAULT, Params
from .prep import prepare

GRID = {1: (0.0, 0.1, 0.3), 2: (0.1, 0.2, 0.5), 3: (0.5, 0.7, 0.9), 4: (0.3, 0.6), 5: (0.1, 0.3, 0.5)}
T_GRID = (1.2, 1.5, 2.0)


def moves(now: Params, grid: dict[int, tuple[float, ...]] = GRID, t_grid: tuple[float, ...] = T_GRID) -> list[Params]:
    """Every single change: a condition switched on at a threshold or moved to it, or another t."""
    out = []
    for k, values in grid.items():
        for v in values:
            theta = tuple(v if j == k else x for j, x in enumerate(now.theta, 1))
            if theta != now.theta or k in now.off:
                out.append(now.but(theta=theta, off=now.off - {k}))
    out += [now.but(t=t) for t in t_grid if t != now.t]
    return out


def page_scores(pages: DataFrame, candidates: list[Params]) -> DataFrame:
    """params_id, page_id, and numbers of extracted, true and right headings and blocks.

    ``pages``: page_id, html, truth (array of structs hs, he, bs, be).
    """
    truth_of = pages.select("page_id", F.to_json(F.struct("html", "truth")).alias("both"))

    def fn(i: object, both: str | None) -> Iterator[tuple]:
        import json

        row = json.loads(both or "{}")
        p = prepare(row.get("html"), candidates[0])
        ranked = rank_lists(p, style_lists(p, candidates[0]), candidates[0].rank_by)
        truth = row.get("truth") or []
        heads, blocks = {(t["hs"], t["he"]) for t in truth}, {(t["bs"], t["be"]) for t in truth}
        for n, params in enumerate(candidates):
            found = segment(p, params, ranked)[0][1:]
            h = {(p.start[b.heading], p.stop[b.heading]) for b in found}
            s = [text_range(p, b.s, b.e) for b in found]
            yield (n, i, len(found), len(truth), len(h & heads), len(set(s) & blocks))

    return page_pass(truth_of, fn, "params_id int, page_id long, n int, n_true int, right_h int, right_b int", html="both")


def objective(scores: DataFrame, kind: str) -> DataFrame:
    """params_id, f: macro F of headings, blocks or their sum."""

    def f(right: str) -> tuple:
        p = F.avg(F.when(F.col("n") > 0, F.col(right) / F.col("n")))
        r = F.avg(F.when(F.col("n_true") > 0, F.col(right) / F.col("n_true")))
        return p, r

    (ph, rh), (pb, rb) = f("right_h"), f("right_b")
    m = scores.groupBy("params_id").agg(ph.alias("ph"), rh.alias("rh"), pb.alias("pb"), rb.alias("rb"))
    one = lambda p, r: F.coalesce(2 * F.col(p) * F.col(r) / F.nullif(F.col(p) + F.col(r), F.lit(0.0)), F.lit(0.0))
    value = {"f_h": one("ph", "rh"), "f_b": one("pb", "rb"), "sum": one("ph", "rh") + one("pb", "rb")}[kind]
    return m.select("params_id", F.round(value, 9).alias("f"))


def fit_params(pages: DataFrame, kind: str = "sum", start: Params | None = None, rounds: int | None = None, grid: dict[int, tuple[float, ...]] = GRID, t_grid: tuple[float, ...] = T_GRID) -> tuple[Params, float]:
    """Start with every condition off; take the best single change until none gains, or for ``rounds`` rounds (ties: the first of the grid)."""
    now = start or DEFAULT.but(off=frozenset(range(1, 6)))
    best = objective(page_scores(pages, [now]), kind).first()[1]
    while rounds is None or rounds > 0:
        rounds = None if rounds is None else rounds - 1
        options = moves(now, grid, t_grid)
        rows = objective(page_scores(pages, options), kind).orderBy(F.desc("f"), "params_id").limit(1).collect()
        if not rows or rows[0]["f"] <= best:
            break
        now, best = options[rows[0]["params_id"]], rows[0]["f"]
    return now, best
