"""Precision and recall of hierarchical relations between correctly extracted items.

``hierarchy`` tables: page_id, id, parent (null or 0 for children of the page).
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..ship import keep

RELATIONS = ("parent", "ancestor", "sibling", "child", "descendant")


def ancestor_pairs(h: DataFrame) -> DataFrame:
    """page_id, id, other: every proper ancestor at any depth.

    The reach doubles each round: an ancestor's ancestors are ancestors. The rounds end
    when none adds a pair, so a cycle ends them too.
    """
    now = h.where("parent is not null and parent <> 0").select("page_id", "id", F.col("parent").alias("other")).distinct()
    n = -1
    while True:
        now = keep(now, "ancestors")
        before, n = n, now.count()
        if n == before:
            return now
        up = now.select("page_id", F.col("id").alias("other"), F.col("other").alias("next"))
        now = now.unionByName(now.join(up, ["page_id", "other"]).select("page_id", "id", F.col("next").alias("other"))).distinct()


def pairs(h: DataFrame, rel: str) -> DataFrame:
    """page_id, id, other: ``other`` stands in the relation to ``id``."""
    if rel == "parent":
        return h.where("parent is not null and parent <> 0").select("page_id", "id", F.col("parent").alias("other"))
    if rel == "child":
        return h.where("parent is not null and parent <> 0").select("page_id", F.col("parent").alias("id"), F.col("id").alias("other"))
    if rel == "ancestor":
        return ancestor_pairs(h)
    if rel == "descendant":
        return ancestor_pairs(h).select("page_id", F.col("other").alias("id"), F.col("id").alias("other"))
    if rel == "sibling":
        up = F.coalesce(F.col("parent"), F.lit(0))
        a = h.select("page_id", "id", up.alias("up"))
        return a.join(a.select("page_id", F.col("id").alias("other"), "up"), ["page_id", "up"]).where("id <> other").select("page_id", "id", "other")
    raise ValueError(f"unknown relation {rel!r}")


def pair_counts(h: DataFrame, rel: str) -> DataFrame:
    """page_id, id, k: relatives of each item; siblings by group sizes, without pairs."""
    if rel == "sibling":
        up = F.coalesce(F.col("parent"), F.lit(0)).alias("up")
        sizes = h.groupBy("page_id", up).agg((F.count(F.lit(1)) - 1).alias("k"))
        return h.select("page_id", "id", up).join(sizes, ["page_id", "up"]).select("page_id", "id", "k")
    return pairs(h, rel).groupBy("page_id", "id").agg(F.count(F.lit(1)).alias("k"))


def _right_pairs(extracted: DataFrame, truth: DataFrame, m: DataFrame, rel: str) -> DataFrame:
    """page_id, n_c: relatives that match themselves and stand in the relation on both sides."""
    e = pairs(extracted, rel).select("page_id", F.col("id").alias("ei"), F.col("other").alias("eo"))
    t = pairs(truth, rel).select("page_id", F.col("id").alias("ti"), F.col("other").alias("to"))
    met = e.join(m, ["page_id", "ei"]).join(m.select("page_id", F.col("ei").alias("eo"), F.col("ti").alias("to")), ["page_id", "eo"])
    return met.join(t, ["page_id", "ti", "to"], "left_semi").groupBy("page_id").agg(F.count(F.lit(1)).alias("n_c"))


def _right_siblings(extracted: DataFrame, truth: DataFrame, m: DataFrame) -> DataFrame:
    """The same for siblings by sizes: matched items under one parent on both sides are siblings of each other; no pairs."""
    up = F.coalesce(F.col("parent"), F.lit(0))
    e = extracted.select("page_id", F.col("id").alias("ei"), up.alias("up_e"))
    t = truth.select("page_id", F.col("id").alias("ti"), up.alias("up_t"))
    groups = m.join(e, ["page_id", "ei"]).join(t, ["page_id", "ti"]).groupBy("page_id", "up_e", "up_t").agg(F.count(F.lit(1)).alias("k"))
    return groups.groupBy("page_id").agg(F.sum(F.col("k") * (F.col("k") - 1)).alias("n_c")).where("n_c > 0")


def relation_prf(extracted: DataFrame, truth: DataFrame, matched: DataFrame, rel: str, average: str = "macro") -> DataFrame:
    """p, r, f of one relation, anchored on matched items (page_id, item, block)."""
    m = keep(matched.select("page_id", F.col("item").alias("ei"), F.col("block").alias("ti")), "matched")
    e_all = pair_counts(extracted, rel).join(m.select("page_id", F.col("ei").alias("id")), ["page_id", "id"]).groupBy("page_id").agg(F.sum("k").alias("n_e"))
    t_all = pair_counts(truth, rel).join(m.select("page_id", F.col("ti").alias("id")), ["page_id", "id"]).groupBy("page_id").agg(F.sum("k").alias("n_t"))
    right = _right_siblings(extracted, truth, m) if rel == "sibling" else _right_pairs(extracted, truth, m, rel)
    page = e_all.join(t_all, "page_id", "full").join(right, "page_id", "left").select("page_id", "n_e", "n_t", F.coalesce("n_c", F.lit(0)).alias("n_c"))
    if average == "micro":
        s = page.agg(F.try_divide(F.sum("n_c"), F.sum("n_e")).alias("p"), F.try_divide(F.sum("n_c"), F.sum("n_t")).alias("r"))
    else:
        s = page.agg(F.avg(F.when(F.col("n_e") > 0, F.try_divide("n_c", "n_e"))).alias("p"), F.avg(F.when(F.col("n_t") > 0, F.try_divide("n_c", "n_t"))).alias("r"))
    return s.select(F.lit(rel).alias("relation"), F.round("p", 6).alias("p"), F.round("r", 6).alias("r"), F.round(F.when(F.col("p") + F.col("r") > 0, 2 * F.col("p") * F.col("r") / (F.col("p") + F.col("r"))), 6).alias("f"))


def relative_change(value: DataFrame, new: str, base: str) -> DataFrame:
    """Change in percent of the base."""
    return value.withColumn("change_pct", F.round(100 * (F.col(new) - F.col(base)) / F.col(base), 1))
