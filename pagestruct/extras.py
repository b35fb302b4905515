"""Extensions that the method itself does not use: outline distance, block search, extra cues."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

Outline = list[tuple[int, str]]  # (depth, label) in document order, the root first


def tree_edit_distance(a: Outline, b: Outline) -> int:
    """Least number of insertions, deletions and renamings between two small ordered trees."""

    def indexed(t: Outline) -> tuple[list[str], list[int], list[int]]:
        """Postorder labels, leftmost leaves, and the roots of the distinct left paths."""
        kids: list[list[int]] = [[] for _ in t]
        stack: list[int] = []
        for i, (d, _) in enumerate(t):
            while stack and t[stack[-1]][0] >= d:
                stack.pop()
            if stack:
                kids[stack[-1]].append(i)
            stack.append(i)
        labels: list[str] = []
        left: list[int] = []

        def walk(i: int) -> int:
            firsts = [walk(k) for k in kids[i]]
            labels.append(t[i][1])
            left.append(firsts[0] if firsts else len(labels) - 1)
            return left[-1]

        if t:
            walk(0)
        last = {l: i for i, l in enumerate(left)}
        return labels, left, sorted(last.values())

    la, fa, ra = indexed(a)
    lb, fb, rb = indexed(b)
    if not la or not lb:
        return len(la) + len(lb)
    dist = [[0] * len(lb) for _ in la]
    for i in ra:
        for j in rb:
            m, n = i - fa[i] + 2, j - fb[j] + 2
            f = [[0] * n for _ in range(m)]
            for x in range(1, m):
                f[x][0] = x
            for y in range(1, n):
                f[0][y] = y
            for x in range(1, m):
                for y in range(1, n):
                    u, v = fa[i] + x - 1, fb[j] + y - 1
                    whole = fa[u] == fa[i] and fb[v] == fb[j]
                    keep = f[x - 1][y - 1] + (la[u] != lb[v]) if whole else f[fa[u] - fa[i]][fb[v] - fb[j]] + dist[u][v]
                    f[x][y] = min(f[x - 1][y] + 1, f[x][y - 1] + 1, keep)
                    if whole:
                        dist[u][v] = f[x][y]
    return dist[-1][-1]


def search_blocks(blocks: DataFrame, query: str, k: int = 10) -> DataFrame:
    """The k blocks whose own and upper headings share most words with a query (ties: page, block)."""
    words = sorted(set(re.findall(r"\w+", query.lower())))
    up = blocks.select("page_id", F.col("block_id").alias("up"), F.col("heading_text").alias("h"))
    trail = blocks.select("page_id", "block_id", F.explode("path").alias("up")).join(up, ["page_id", "up"]).groupBy("page_id", "block_id").agg(F.array_sort(F.collect_list(F.struct("up", "h"))).alias("t"))
    text = F.concat_ws(" > ", F.transform("t", lambda x: x["h"]))
    hits = F.size(F.array_intersect(F.regexp_extract_all(F.lower(text), F.lit(r"(\w+)"), F.lit(1)), F.array(*map(F.lit, words))))
    return trail.select("page_id", "block_id", text.alias("trail"), hits.alias("score")).where("score > 0").orderBy(F.desc("score"), "page_id", "block_id").limit(k)


def search_by_text(blocks: DataFrame, raws: DataFrame, queries: DataFrame, k: int = 3) -> DataFrame:
    """item_id, page_id, block_id, score: for each query the k blocks whose text has most of its distinct words (ties: page, block).

    ``raws``: page_id, raw; ``queries``: item_id, text. Words are letters a to z and digits.
    """
    words = lambda c: F.array_distinct(F.regexp_extract_all(F.lower(c), F.lit("([a-z0-9]+)"), F.lit(1)))
    r = F.col("block_ranges")[0]
    text = F.expr("substring(raw, block_ranges[0].s + 1, block_ranges[0].e - block_ranges[0].s)")
    own = blocks.where(r.isNotNull()).join(raws, "page_id").select("page_id", "block_id", F.explode(words(text)).alias("word"))
    asked = queries.select("item_id", F.explode(words(F.col("text"))).alias("word"))
    hits = own.join(asked, "word").groupBy("item_id", "page_id", "block_id").agg(F.count(F.lit(1)).alias("score"))
    place = F.row_number().over(Window.partitionBy("item_id").orderBy(F.desc("score"), "page_id", "block_id"))
    return hits.withColumn("place", place).where(F.col("place") <= k).drop("place")


MARKERS = re.compile(r"^(?:[•▪■●○◆►▶*–—-]|\(?\d+[.)]|[IVX]+\.)\s")


def has_marker(text: str) -> bool:
    """Whether a leaf begins with a list marker, one more cue of a heading."""
    return MARKERS.match(text) is not None
