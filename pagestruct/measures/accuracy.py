"""Exact-match precision, recall and F of headings and blocks.

Tables: ``extracted`` page_id, item, ranges; ``truth`` page_id, block, ranges,
transitions (one row per alternative of a block). Everything is keyed by page_id.
"""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions import ranges as R


def match_items(extracted: DataFrame, truth: DataFrame, by: str | None = None) -> DataFrame:
    """page_id, item, block: correct extractions; a block is hit once, an item hits once.

    Truth without transitions meets by equality of its canonical ranges (a hash join);
    only truth with transitions is compared inside its page. With ``by``, a column of
    ``extracted`` alone, each of its values is matched for itself. Both sides grow with the
    pages and files say little about how many rows they hold, so the joins are never broadcast.
    """
    own = ["page_id", *([by] if by else [])]
    e = extracted.select(*own, "item", R.normalise(F.col("ranges")).alias("r")).hint("merge")
    t = truth.select("page_id", "block", R.normalise(F.col("ranges")).alias("r"), F.coalesce("transitions", F.array().cast(R.TYPE)).alias("z"))
    exact = e.join(t.where(F.size("z") == 0), ["page_id", "r"]).select(*own, "item", "block")
    loose = e.alias("e").join(t.where(F.size("z") > 0).alias("t"), "page_id").where(R.equal_modulo(F.col("e.r"), F.col("t.r"), F.col("t.z"))).select(*own, "item", "block")
    pairs = exact.unionByName(loose).distinct()
    once = lambda key, first: F.row_number().over(Window.partitionBy(*own, key).orderBy(first))
    return pairs.withColumn("a", once("block", "item")).where("a = 1").withColumn("b", once("item", "block")).where("b = 1").select(*own, "item", "block")


def page_prf(extracted: DataFrame, truth: DataFrame, matched: DataFrame | None = None, by: str | None = None, values: Iterable[object] = ()) -> DataFrame:
    """page_id, n_extracted, n_true, n_correct, p, r: p is null without extractions, r without truth.

    With ``by``, a column of ``extracted``, one row per page and each of its ``values``; the truth of a page is the same for all.
    """
    own = ["page_id", *([by] if by else [])]
    matched = match_items(extracted, truth, by) if matched is None else matched
    n_e = extracted.groupBy(*own).agg(F.count_distinct("item").alias("n_extracted"))
    n_t = truth.groupBy("page_id").agg(F.count_distinct("block").alias("n_true"))
    if by:
        n_t = n_t.withColumn(by, F.explode(F.array(*map(F.lit, values))))
    n_c = matched.groupBy(*own).agg(F.count(F.lit(1)).alias("n_correct"))
    joined = n_e.hint("merge").join(n_t, own, "full").join(n_c.hint("merge"), own, "left")
    zero = lambda c: F.coalesce(F.col(c), F.lit(0))
    return joined.select(*own, zero("n_extracted").alias("n_extracted"), zero("n_true").alias("n_true"), zero("n_correct").alias("n_correct"), F.try_divide(zero("n_correct"), F.col("n_extracted")).alias("p"), F.try_divide(zero("n_correct"), F.col("n_true")).alias("r"))


def f_measure(p: Column, r: Column) -> Column:
    return F.when(p + r > 0, 2 * p * r / (p + r)).when(p + r == 0, F.lit(0.0))


def macro(prf: DataFrame, by: list[str] | None = None, places: int = 6) -> DataFrame:
    """Mean of page p and page r over the pages that have them; F of the means."""
    return prf.groupBy(*(by or [])).agg(F.avg("p").alias("p"), F.avg("r").alias("r")).select(*(by or []), F.round("p", places).alias("p"), F.round("r", places).alias("r"), F.round(f_measure(F.col("p"), F.col("r")), places).alias("f"))


def split_of(page_id: Column) -> Column:
    """Train for 416 of each 1,219 residues, else test."""
    return F.when(F.pmod(page_id * 37, F.lit(1219)) < 416, "train").otherwise("test")


def annotator_of(page_id: Column) -> Column:
    return F.pmod(page_id, F.lit(5))


def by_split(prf: DataFrame, places: int = 6) -> DataFrame:
    """One row for train, test and total, by rollup."""
    return (
        prf.withColumn("split", split_of(F.col("page_id"))).rollup("split").agg(F.avg("p").alias("p"), F.avg("r").alias("r"))
        .select(F.coalesce("split", F.lit("total")).alias("split"), F.round("p", places).alias("p"), F.round("r", places).alias("r"), F.round(f_measure(F.col("p"), F.col("r")), places).alias("f"))
    )


def overfit_gap(prf: DataFrame, places: int = 6) -> DataFrame:
    """Test minus train of p and r."""
    wide = prf.withColumn("split", split_of(F.col("page_id"))).groupBy().pivot("split", ["train", "test"]).agg(F.avg("p").alias("p"), F.avg("r").alias("r"))
    return wide.select(F.round(F.col("test_p") - F.col("train_p"), places).alias("gap_p"), F.round(F.col("test_r") - F.col("train_r"), places).alias("gap_r"))


def worst_pages(prf: DataFrame, k: int = 100) -> DataFrame:
    """The k pages of lowest precision (ties by id)."""
    return prf.where("p is not null").orderBy("p", "page_id").limit(k).select("page_id", F.round("p", 6).alias("p"))


def block_precision_given_heading(heading_hits: DataFrame, block_hits: DataFrame) -> DataFrame:
    """Share of blocks that are right among those whose heading is; items are shared by both tables."""
    j = heading_hits.select("page_id", "item").join(block_hits.select("page_id", "item", F.lit(1).alias("hit")), ["page_id", "item"], "left")
    return j.agg(F.round(F.avg(F.coalesce("hit", F.lit(0))), 6).alias("share"))


def coverage(candidates: DataFrame, truth: DataFrame) -> DataFrame:
    """Share of annotated items whose ranges are a candidate's."""
    c = candidates.select("page_id", R.normalise(F.col("ranges")).alias("r")).distinct()
    t = truth.select("page_id", "block", R.normalise(F.col("ranges")).alias("r"))
    hit = t.join(c.withColumn("hit", F.lit(1)), ["page_id", "r"], "left").groupBy("page_id", "block").agg(F.max(F.coalesce("hit", F.lit(0))).alias("hit"))
    return hit.agg(F.round(F.avg("hit"), 6).alias("coverage"))
