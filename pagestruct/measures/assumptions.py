"""How far a page's headings behave as the method assumes, and statistics of a data set.

``blocks`` tables are those of ``extract_structure`` or of truth in the same shape;
``nodes`` are node rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

STYLE = ("tag_path", "font_px", "font_style", "font_weight", "decoration", "color", "img_h")


def position(blocks: DataFrame) -> DataFrame:
    """Share of blocks that begin with their heading."""
    b = blocks.where("block_id <> 0 and size(heading_ranges) > 0")
    return b.agg(F.round(F.avg((F.element_at("heading_ranges", 1)["s"] == F.element_at("block_ranges", 1)["s"]).cast("int")), 6).alias("share"))


def _styled_headings(blocks: DataFrame, nodes: DataFrame) -> DataFrame:
    h = blocks.where("block_id <> 0").select("page_id", "level", F.element_at("heading_ranges", 1)["s"].alias("raw_start"), F.lit(1).alias("is_heading"))
    leaves = nodes.where("kind <> 'e'").select("page_id", "pre", "raw_start", F.struct(*STYLE).alias("style"))
    return leaves.join(h, ["page_id", "raw_start"], "left")


def purity(blocks: DataFrame, nodes: DataFrame) -> DataFrame:
    """Mean over pages of the share of headings whose style no other leaf of the page has."""
    all_leaves = _styled_headings(blocks, nodes)
    other = all_leaves.where("is_heading is null").select("page_id", "style").distinct().withColumn("shared", F.lit(1))
    heads = all_leaves.where("is_heading = 1").join(other, ["page_id", "style"], "left")
    page = heads.groupBy("page_id").agg(F.avg(F.when(F.col("shared").isNull(), 1).otherwise(0)).alias("share"))
    return page.agg(F.round(F.avg("share"), 6).alias("share"), F.count(F.lit(1)).alias("pages"))


def uniform(blocks: DataFrame, nodes: DataFrame) -> DataFrame:
    """Mean over pages of the share of heading lists (levels) that have one style."""
    lists = _styled_headings(blocks, nodes).where("is_heading = 1").groupBy("page_id", "level").agg((F.count_distinct("style") == 1).cast("int").alias("one"))
    return lists.groupBy("page_id").agg(F.avg("one").alias("share")).agg(F.round(F.avg("share"), 6).alias("share"), F.count(F.lit(1)).alias("pages"))


def prominence(blocks: DataFrame, nodes: DataFrame) -> DataFrame:
    """Share of parent and child headings whose parent is no less prominent (size, then weight)."""
    h = blocks.where("block_id <> 0").select("page_id", "block_id", "parent_block_id", F.element_at("heading_ranges", 1)["s"].alias("raw_start"))
    s = h.join(nodes.where("kind <> 'e'").select("page_id", "raw_start", "font_px", "font_weight"), ["page_id", "raw_start"])
    up = s.select("page_id", F.col("block_id").alias("parent_block_id"), F.col("font_px").alias("px"), F.col("font_weight").alias("w"))
    ordered: Column = (F.col("px") > F.col("font_px")) | ((F.col("px") == F.col("font_px")) & (F.col("w") >= F.col("font_weight")))
    return s.join(up, ["page_id", "parent_block_id"]).agg(F.round(F.avg(ordered.cast("int")), 6).alias("share"), F.count(F.lit(1)).alias("pairs"))


def dataset_stats(blocks: DataFrame) -> DataFrame:
    """Pages, pages with blocks and with hierarchy, blocks, deepest level, median blocks per page and per list."""
    page = blocks.groupBy("page_id").agg(F.count_if(F.col("block_id") != 0).alias("n"), F.max("logical_depth").alias("deep"))
    lists = blocks.where("block_id <> 0").groupBy("page_id", "parent_block_id", "level").agg(F.count(F.lit(1)).alias("k"))
    a = page.agg(F.count(F.lit(1)).alias("pages"), F.count_if(F.expr("n > 0")).alias("with_blocks"), F.count_if(F.expr("deep > 1")).alias("with_hierarchy"), F.sum("n").alias("blocks"), F.max("deep").cast("long").alias("deepest"), F.median(F.when(F.col("n") > 0, F.col("n"))).alias("median_per_page"))
    return a.crossJoin(lists.agg(F.median("k").alias("median_per_list")))


def domain_stats(pages: DataFrame) -> DataFrame:
    """Hosts, pages of the largest host, hosts with one page."""
    hosts = pages.select(F.regexp_extract("url", r"^[a-z]+://([^/?#]+)", 1).alias("host")).groupBy("host").agg(F.count(F.lit(1)).alias("k"))
    return hosts.agg(F.count(F.lit(1)).alias("hosts"), F.max("k").alias("largest"), F.count_if(F.expr("k = 1")).alias("single"))
