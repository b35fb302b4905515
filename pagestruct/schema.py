"""Declared schemas of the engine's tables."""

from __future__ import annotations

RANGES = "array<struct<s:int,e:int>>"
NODES = (
    "page_id long, pre int, last_desc int, depth int, parent int, sib_ord int, kind string, tag string, tag_path string, text string, "
    "img_h int, font_px decimal(9,3), font_weight int, font_style string, decoration string, color int, raw_start int, raw_end int, anc array<int>"
)
LISTS = "page_id long, list_rank int, n int, front_depth int, members array<int>, fronts array<int>, font_px decimal(9,3), font_weight int, kind string"
VERDICTS = "page_id long, list_rank int, n int, share1 double, share2 double, share3 double, share4 double, share5 double, accepted boolean, members array<int>, ends array<int>"
BLOCKS = (
    "page_id long, block_id int, parent_block_id int, level int, logical_depth int, heading_text string, "
    f"heading_ranges {RANGES}, block_ranges {RANGES}, block_chars int, path array<int>"
)
PAGE_FACTS = "page_id long, title string, raw string, n_nodes int, max_depth int, n_text int, n_img int, n_blank int, n_breaking_struct int, n_breaking int, n_melted int, truncated boolean"
HEADINGS = f"page_id long, item int, heading_text string, heading_ranges {RANGES}"
VISUAL = f"page_id long, dial int, block_id int, block_ranges {RANGES}, block_chars int"
