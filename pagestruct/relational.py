"""Relational twin of the segmenter: windows and joins over candidate rows, one round per list rank.

It exists to be compared with the fused pass and to show the plan. Every round is a
driver round trip, so it is never the production path. All joins are keyed by
page_id; state is cut by checkpoints in the shared folder.
"""

from __future__ import annotations


from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import schema as S
from .extract import parse_pages, style_lists_relational
from .params import Params
from .ship import keep


def blocks_relational(pages: DataFrame, params: Params) -> DataFrame:
    """Blocks as ``extract_structure`` gives them, without heading text of the page itself."""
    if params.rank_by != ("depth", "size", "weight", "doc") or "tag_path" not in params.style_use or params.member_conds != frozenset((1, 2)) or not params.rescan:
        raise ValueError("the twin covers the default ranking, styles with tag paths and the default member filter")
    nodes = keep(parse_pages(pages, params), "twin")
    lists = style_lists_relational(nodes, params.style_use)
    if 3 not in params.off and params.theta[2] < 1:
        lists = lists.where("n > 1")  # a lone candidate always falls to condition 3
    leaves = nodes.where("kind <> 'e'").select("page_id", "pre", "raw_start", "raw_end")
    member = lists.select("page_id", "list_rank", "front_depth", F.explode("members").alias("pre"))
    own = nodes.select("page_id", "pre", "anc", F.col("text").alias("content"), F.col("raw_start").alias("hs"), F.col("raw_end").alias("he"))
    member = member.join(own, ["page_id", "pre"]).withColumn("front", F.element_at("anc", F.col("front_depth") + 1))
    shape = nodes.select("page_id", F.col("pre").alias("front"), F.col("last_desc").alias("f_last"), F.col("parent").alias("up"))
    up_last = nodes.select("page_id", F.col("pre").alias("up"), F.col("last_desc").alias("up_last"))
    member = keep(member.join(shape, ["page_id", "front"]).join(up_last, ["page_id", "up"], "left"), "twin")
    ranks = [r[0] for r in member.select("list_rank").distinct().orderBy("list_rank").collect()]  # a page's number of lists, not data

    state = keep(nodes.where("pre = 0").select("page_id", F.lit(0).alias("s"), F.col("last_desc").alias("e"), F.lit(-1).alias("heading"), F.lit(0).alias("list_rank")), "twin")
    in_page = ["page_id"]
    for rank in ranks:
        m = member.where(F.col("list_rank") == rank)
        s = state.select("page_id", F.col("s").alias("b_s"), F.col("e").alias("b_e"), F.col("list_rank").alias("b_rank"))
        home = m.join(s, in_page).where("b_s <= pre and pre <= b_e").groupBy("page_id", "pre").agg(F.max(F.struct("b_s", "b_rank", "b_e")).alias("home"))
        m = m.join(home, ["page_id", "pre"])
        heads = state.where("heading >= 0").select("page_id", F.col("heading").alias("h"))

        def trial(x: DataFrame) -> DataFrame:
            following = F.lead("front").over(Window.partitionBy("page_id", "up").orderBy("front"))
            x = x.withColumn("next_front", F.when(F.col("up") >= 0, following))
            # the sibling that holds the next accepted heading: its ancestor at the fronts' depth
            at = nodes.select("page_id", F.col("pre").alias("h"), F.col("anc").alias("h_anc"))
            ahead = x.select("page_id", "front", "front_depth", "f_last", "up_last").join(heads, in_page).where("h > f_last and h <= up_last")
            stop = ahead.groupBy("page_id", "front", "front_depth").agg(F.min("h").alias("h")).join(at, ["page_id", "h"]).select("page_id", "front", F.element_at("h_anc", F.col("front_depth") + 1).alias("held"))
            x = x.join(stop, ["page_id", "front"], "left")
            end = F.least(F.coalesce(F.col("next_front"), F.lit(2**31 - 1)), F.coalesce(F.col("held"), F.lit(2**31 - 1)), F.coalesce(F.col("up_last") + 1, F.col("f_last") + 1)) - 1
            return x.withColumn("end", F.greatest("f_last", F.least(end, F.col("home.b_e")))).drop("held")

        t = trial(m)
        inside = t.select("page_id", "front", "end").distinct().join(leaves, in_page).where("front <= pre and pre <= end").groupBy("page_id", "front").agg(F.count(F.lit(1)).alias("leaves"), (F.max(F.when(F.col("raw_end") > F.col("raw_start"), F.col("raw_end"))) - F.min(F.when(F.col("raw_end") > F.col("raw_start"), F.col("raw_start")))).alias("chars"))
        held = t.select("page_id", "front", "f_last").distinct().join(heads, in_page).where("front <= h and h <= f_last").select("page_id", "front").distinct().withColumn("c1", F.lit(True))
        t = t.join(inside, ["page_id", "front"], "left").join(held, ["page_id", "front"], "left")
        at_home = Window.partitionBy("page_id", "home")
        t = t.select(
            "*", F.coalesce("c1", F.lit(False)).alias("f1"), (F.col("leaves") == 1).alias("f2"), (F.count(F.lit(1)).over(at_home) == 1).alias("f3"),
            (F.count(F.lit(1)).over(Window.partitionBy("page_id", "home", "content")) > 1).alias("f4"),
            (F.coalesce("chars", F.lit(0)) / F.greatest(F.lit(1), F.col("he") - F.col("hs")) < params.t).alias("f5"),
        )
        bad = F.lit(False)
        for k in range(1, 6):
            if k not in params.off:
                bad = bad | (F.avg(F.col(f"f{k}").cast("int")) > params.theta[k - 1])
        fine = t.groupBy("page_id").agg(bad.alias("bad")).where("not bad").select("page_id")
        kept = trial(t.join(fine, in_page, "left_semi").where("not f1 and not f2").select(*m.columns))
        state = keep(state.unionByName(kept.select("page_id", F.col("front").alias("s"), F.col("end").alias("e"), F.col("pre").alias("heading"), F.lit(rank).alias("list_rank"))), "twin")

    levels = state.where("heading >= 0").select("page_id", "list_rank").distinct().withColumn("level", F.row_number().over(Window.partitionBy("page_id").orderBy("list_rank")))
    b = state.join(levels, ["page_id", "list_rank"], "left").withColumn("level", F.coalesce("level", F.lit(0)))
    b = b.withColumn("block_id", (F.row_number().over(Window.partitionBy("page_id").orderBy("s", F.desc("e"), "level")) - 1).cast("int"))
    up = b.select("page_id", F.col("block_id").alias("u"), F.col("s").alias("us"), F.col("e").alias("ue"))
    path = b.join(up, in_page).where("us <= s and e <= ue and u <= block_id").groupBy("page_id", "block_id").agg(F.sort_array(F.collect_list("u")).alias("path"))
    text = b.select("page_id", "block_id", "s", "e").join(leaves.where("raw_end > raw_start"), in_page).where("s <= pre and pre <= e").groupBy("page_id", "block_id").agg(F.min("raw_start").alias("bs"), F.max("raw_end").alias("be"))
    head = nodes.select("page_id", F.col("pre").alias("heading"), F.col("text").alias("heading_text"), F.col("raw_start").alias("hs"), F.col("raw_end").alias("he"))
    out = b.join(path, ["page_id", "block_id"]).join(text, ["page_id", "block_id"], "left").join(head, ["page_id", "heading"], "left")
    rng = lambda s, e: F.when(F.col(s).isNull(), F.array().cast(S.RANGES)).otherwise(F.array(F.struct(F.col(s).alias("s"), F.col(e).alias("e"))))
    return out.select(
        "page_id", "block_id", F.coalesce(F.try_element_at("path", F.lit(-2)), F.lit(-1)).alias("parent_block_id"), "level", (F.size("path") - 1).alias("logical_depth"), "heading_text",
        rng("hs", "he").alias("heading_ranges"), rng("bs", "be").alias("block_ranges"), F.coalesce(F.col("be") - F.col("bs"), F.lit(0)).alias("block_chars"), "path",
    )
