"""Queries of methods (m), variants (v), baselines (b), measures (a), workloads (w), sources (src) and functions (u)."""

from __future__ import annotations

import functools

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .. import render
from ..baselines import sets, tree, visual
from ..extras import search_by_text
from ..extract import extract_structure, list_verdicts, outline_json, page_facts, parse_pages, ranked_lists, spread, style_lists_relational, variant_blocks
from ..functions import ranges as R
from ..functions.register import block_outline, register
from ..measures import accuracy, agreement, assumptions, relations
from ..operators.catalogue import ORACLES, QUERIES, plan, sql, table
from ..params import DEFAULT, VARIANTS
from ..ship import keep
from ..sources import io
from ..streaming import streams  # noqa: F401  registers its queries
from ..streaming.streams import _folder, pages_stream
from ..tune import fit_params
from . import fixtures as X
from . import traps

pages = lambda spark, d: table(spark, d, "pages").select("page_id", "url", "html")

_ARTICLE = "SELECT page_id, regexp_extract(html, '<article>(.*?)(</article>|$)', 1, 's') AS a FROM pages"
_DECODE = "replace(replace(replace(replace(replace(replace({0}, '&lt;', '<'), '&gt;', '>'), '&quot;', '\"'), '&copy;', '©'), '&middot;', '·'), '&amp;', '&')"
_plain = lambda e: "trim(regexp_replace(" + _DECODE.replace("{0}", f"regexp_replace({e}, '<[^>]*>', '', 'g')") + ", '[ \\t\\n\\r]+', ' ', 'g'))"


# --- parser, styles, cleaning -----------------------------------------------------------------------------------------
@plan("m_parse_tag_counts", " UNION ALL ".join(f"SELECT '{t}' AS tag, CAST(sum(len(regexp_extract_all(html, '<{t}[ >]'))) AS BIGINT) AS n FROM pages" for t in ("p", "b", "li", "a", "h1", "nav", "article", "footer", "div", "br")))
def _(spark, d):
    n = parse_pages(pages(spark, d), DEFAULT.but(selector=None, melt=False)).where("kind = 'e'")
    return n.where(F.col("tag").isin("p", "b", "li", "a", "h1", "nav", "article", "footer", "div", "br")).groupBy("tag").agg(F.count(F.lit(1)).alias("n"))


@plan("m_parse_node_depths", "SELECT CAST(n_regionkey AS BIGINT) AS page_id, CAST(1 + 32 * count(*) AS BIGINT) AS n_nodes, CAST(2 AS BIGINT) AS max_depth FROM nation GROUP BY n_regionkey")
def _(spark, d):
    f = page_facts(render.pages(spark, d, "r1"))
    return f.select("page_id", F.col("n_nodes").cast("long").alias("n_nodes"), F.col("max_depth").cast("long").alias("max_depth"))


@plan("m_parse_recovery_modes")
def _(spark, d):
    both = None
    for mode in ("close_inline", "reopen_inline"):
        n = parse_pages(pages(spark, d), DEFAULT.but(recovery=mode)).where("kind = 't'").groupBy(F.lit(mode).alias("mode")).agg(F.count_if(F.col("tag_path").contains("/b/")).alias("bold_leaves"), F.count(F.lit(1)).alias("leaves"))
        both = n if both is None else both.unionByName(n)
    return both


@plan("m_style_font_px", "SELECT 'h2' AS up, CAST(24.0 AS DOUBLE) AS px, CAST(700 AS BIGINT) AS weight UNION ALL SELECT 'h3', 18.72, 700 UNION ALL SELECT 'p', 16.0, 400 UNION ALL SELECT 'address', 16.0, 400")
def _(spark, d):
    n = parse_pages(render.pages(spark, d, "r1")).where("kind = 't'")
    return n.select(F.regexp_extract("tag_path", r"/([a-z0-9]+)/text\(\)$", 1).alias("up"), F.col("font_px").cast("double").alias("px"), F.col("font_weight").cast("long").alias("weight")).distinct()


@plan("m_raw_string", f"SELECT page_id, CAST(length(r) AS BIGINT) AS chars, md5(r) AS digest FROM (SELECT page_id, {_plain('a')} AS r FROM ({_ARTICLE}))")
def _(spark, d):
    return page_facts(pages(spark, d)).select("page_id", F.length("raw").cast("long").alias("chars"), F.md5("raw").alias("digest"))


@plan("m_body_cut", f"SELECT page_id, CAST(len(list_filter(string_split_regex(a, '<[^>]*>'), lambda x: trim(x) <> '')) AS BIGINT) AS leaves FROM ({_ARTICLE})")
def _(spark, d):
    return page_facts(pages(spark, d), DEFAULT.but(melt=False)).select("page_id", F.col("n_text").cast("long").alias("leaves"))


@plan("m_blank_nodes", "SELECT CAST(n_regionkey AS BIGINT) AS page_id, CAST(2 * count(*) + count_if(n_nationkey % 2 = 0) AS BIGINT) AS blanks FROM nation GROUP BY n_regionkey")
def _(spark, d):
    """Leaves of white space alone: two around each paragraph, a third inside one of every second nation."""
    body = "concat(' <p>', name, CASE WHEN n_nationkey % 2 = 0 THEN '<span>&#160;\\n </span>' ELSE '' END, '</p> ', '<hr>')"
    sections = "SELECT cast(n_regionkey AS bigint) AS page_id, n_nationkey, n_name AS name FROM {nation}"
    p = render._run(spark, d, f"WITH s AS ({sections}) SELECT page_id, {render._page('page_id', render._agg('spark', body, 'n_nationkey'))} AS html FROM s GROUP BY page_id")
    return page_facts(p).select("page_id", F.col("n_blank").cast("long").alias("blanks"))


_YM = render.duckdb_sql(render._year_months("duckdb"))


@plan("m_breaking_struct", f"SELECT CAST(n_nationkey AS BIGINT) AS page_id, CAST(count_if(m % 2 = 0) AS BIGINT) AS n FROM ({_YM}) GROUP BY n_nationkey")
def _(spark, d):
    return page_facts(render.pages(spark, d, "r4")).select("page_id", F.col("n_breaking_struct").cast("long").alias("n"))


@plan("m_breaking_style", f"SELECT CAST(n_nationkey AS BIGINT) AS page_id, CAST(CASE WHEN bool_or(m % 2 = 0) THEN count(*) ELSE 0 END AS BIGINT) AS n FROM ({_YM}) GROUP BY n_nationkey")
def _(spark, d):
    return page_facts(render.pages(spark, d, "r4")).select("page_id", F.col("n_breaking").cast("long").alias("n"))


@plan("m_melted_leaves", f"SELECT CAST(n_nationkey AS BIGINT) AS page_id, CASE WHEN m % 2 = 0 THEN 'saw ' || cnt || ' orders starting with number ' || low || ' of the whole book' ELSE 'saw ' || cnt || ' orders, and more are found in the book of number ' || low END AS sentence FROM ({_YM}) WHERE n_nationkey IN (SELECT n_nationkey FROM ({_YM}) GROUP BY n_nationkey HAVING bool_or(m % 2 = 0))")
def _(spark, d):
    n = parse_pages(render.pages(spark, d, "r4")).where("kind = 't' and tag_path like '%/li/text()'")
    return n.select("page_id", F.col("text").alias("sentence"))


@plan("m_candidates", "SELECT CAST(n_regionkey AS BIGINT) AS page_id, CAST(5 * count(*) AS BIGINT) AS texts, CAST(6 * count(*) AS BIGINT) AS images FROM nation GROUP BY n_regionkey")
def _(spark, d):
    return page_facts(render.pages(spark, d, "r5")).select("page_id", F.col("n_text").cast("long").alias("texts"), F.col("n_img").cast("long").alias("images"))


_R1_LISTS = "SELECT CAST(n_regionkey AS BIGINT) AS page_id, 1 AS list_rank, CAST(count(*) AS BIGINT) AS n, 1 AS front_depth FROM nation GROUP BY n_regionkey UNION ALL SELECT CAST(n_regionkey AS BIGINT), 2, CAST(5 * count(*) AS BIGINT), 1 FROM nation GROUP BY n_regionkey UNION ALL SELECT CAST(n_regionkey AS BIGINT), 3, CAST(5 * count(*) AS BIGINT), 1 FROM nation GROUP BY n_regionkey UNION ALL SELECT CAST(n_regionkey AS BIGINT), 4, CAST(5 * count(*) AS BIGINT), 1 FROM nation GROUP BY n_regionkey"


@plan("m_style_lists", _R1_LISTS)
def _(spark, d):
    return ranked_lists(render.pages(spark, d, "r1")).select("page_id", "list_rank", F.col("n").cast("long").alias("n"), "front_depth")


@plan("m_list_rank", _R1_LISTS)
def _(spark, d):
    """The relational form: windows over node rows, one exchange."""
    return style_lists_relational(parse_pages(render.pages(spark, d, "r1"))).select("page_id", "list_rank", F.col("n").cast("long").alias("n"), "front_depth")


@plan("m_front_depth", f"WITH ym AS ({_YM}), ok AS (SELECT n_nationkey FROM ym GROUP BY n_nationkey HAVING bool_or(m % 2 = 0) AND count(DISTINCT y) > 1) SELECT CAST(n_nationkey AS BIGINT) AS page_id, 1 AS list_rank, CAST(count(DISTINCT y) AS BIGINT) AS n, 2 AS front_depth FROM ym WHERE n_nationkey IN (FROM ok) GROUP BY n_nationkey UNION ALL SELECT CAST(n_nationkey AS BIGINT), r.r, CAST(count(*) AS BIGINT), 3 FROM ym CROSS JOIN (SELECT 2 AS r UNION ALL SELECT 3) r WHERE n_nationkey IN (FROM ok) GROUP BY n_nationkey, r.r")
def _(spark, d):
    x = ranked_lists(render.pages(spark, d, "r4"))
    ok = x.groupBy("page_id").agg(F.count(F.lit(1)).alias("k"), F.min_by("n", "list_rank").alias("years")).where("k = 3 and years > 1").select("page_id")
    return x.join(ok, "page_id", "left_semi").select("page_id", "list_rank", F.col("n").cast("long").alias("n"), "front_depth")


@plan("q_recursive_climb", "SELECT CAST(n_regionkey AS BIGINT) AS page_id, CAST(16 * count(*) AS BIGINT) AS leaves, CAST(32 * count(*) AS BIGINT) AS steps FROM nation GROUP BY n_regionkey")
def _(spark, d):
    """The climb to the root as a recursive query over node rows."""
    n = parse_pages(render.pages(spark, d, "r1")).select("page_id", "pre", "parent", "kind")
    text = """WITH RECURSIVE climb(page_id, leaf, up, k) AS (
      SELECT page_id, pre, parent, 1 FROM {n} WHERE kind <> 'e'
      UNION ALL SELECT c.page_id, c.leaf, p.parent, c.k + 1 FROM climb c JOIN {n} p ON p.page_id = c.page_id AND p.pre = c.up WHERE p.parent >= 0)
    SELECT page_id, count(DISTINCT leaf) AS leaves, count(*) AS steps FROM climb GROUP BY page_id"""
    return spark.sql(text, n=n)


# --- segmentation -----------------------------------------------------------------------------------------------------
_PARAS = f"""paras AS (SELECT page_id, i, starts_with(q, '<b>') AS bold, t, length(t) AS n FROM (
  SELECT page_id, i, q, {_plain('q')} AS t FROM (SELECT page_id, unnest(string_split(a, '<p>')) AS q, generate_subscripts(string_split(a, '<p>'), 1) AS i FROM ({_ARTICLE})) WHERE i > 1) WHERE t <> ''),
total AS (SELECT page_id, max(i) AS last_i FROM paras GROUP BY page_id),
heads AS (SELECT page_id, i, t, n, coalesce(lead(i) OVER (PARTITION BY page_id ORDER BY i), 1000000) AS nx FROM paras WHERE bold),
sized AS (SELECT h.page_id, h.i, any_value(h.t) AS t, any_value(h.n) AS n, count(*) AS k, sum(p.n) AS chars FROM heads h JOIN paras p ON p.page_id = h.page_id AND p.i >= h.i AND p.i < h.nx GROUP BY h.page_id, h.i),
shares AS (SELECT page_id, count(*) AS n, avg(CASE WHEN k = 1 THEN 1.0 ELSE 0 END) AS s2, avg(CASE WHEN chars / n < 1.5 THEN 1.0 ELSE 0 END) AS s5, avg(CASE WHEN rep > 1 THEN 1.0 ELSE 0 END) AS s4 FROM (SELECT *, count(*) OVER (PARTITION BY page_id, t) AS rep FROM sized) GROUP BY page_id),
good AS (SELECT page_id FROM shares WHERE n > 1 AND s2 <= 0.2 AND s5 <= 0.3 AND s4 <= 0.6),
kept AS (SELECT page_id, i, t, coalesce(lead(i) OVER (PARTITION BY page_id ORDER BY i), 1000000) AS nx FROM sized WHERE k > 1 AND page_id IN (FROM good))"""


@plan("m_blocks_pages", f"WITH {_PARAS} SELECT k.page_id, k.t AS heading_text, CAST(sum(p.n) AS BIGINT) AS block_chars FROM kept k JOIN paras p ON p.page_id = k.page_id AND p.i >= k.i AND p.i < k.nx GROUP BY k.page_id, k.i, k.t")
def _(spark, d):
    return extract_structure(pages(spark, d)).where("block_id <> 0").select("page_id", "heading_text", F.col("block_chars").cast("long").alias("block_chars"))


@plan("m_verdicts", f"WITH {_PARAS} SELECT page_id, n, round(s2, 6) AS share2, round(s4, 6) AS share4, round(s5, 6) AS share5, page_id IN (FROM good) AS accepted FROM shares WHERE n > 1")
def _(spark, d):
    """Shares and verdict of the bold list of each page."""
    v = list_verdicts(pages(spark, d))
    leaf = parse_pages(pages(spark, d)).where("kind = 't' and font_weight = 700 and tag_path like '%/p/b/text()'").select("page_id", F.col("pre").alias("first"))
    v = v.withColumn("first", F.element_at("members", 1)).join(leaf, ["page_id", "first"], "left_semi").where("n > 1")
    return v.select("page_id", F.col("n").cast("long").alias("n"), *[F.round(f"share{k}", 6).alias(f"share{k}") for k in (2, 4, 5)], "accepted")


@plan("m_conditions", f"WITH {_PARAS} SELECT CAST(sum(n) AS BIGINT) AS members, CAST(round(sum(s2 * n)) AS BIGINT) AS empty, CAST(round(sum(s4 * n)) AS BIGINT) AS repeated, CAST(round(sum(s5 * n)) AS BIGINT) AS short FROM shares WHERE n > 1")
def _(spark, d):
    v = QUERIES["m_verdicts"](spark, d)
    return v.agg(F.sum("n").alias("members"), *[F.round(F.sum(F.col(c) * F.col("n"))).cast("long").alias(a) for c, a in (("share2", "empty"), ("share4", "repeated"), ("share5", "short"))])


_R4_OK = f"ym AS ({_YM}), ok AS (SELECT n_nationkey FROM ym GROUP BY n_nationkey HAVING bool_or(m % 2 = 0) AND count(DISTINCT y) > 1)"


@plan("m_cond1", f"WITH {_R4_OK} SELECT CAST(n_nationkey AS BIGINT) AS page_id, CAST(count(*) AS BIGINT) AS n, CAST(1 AS DOUBLE) AS share, FALSE AS accepted FROM ym WHERE n_nationkey IN (FROM ok) GROUP BY n_nationkey")
def _(spark, d):
    """The sentences of the running example: their fronts are the items that already hold a month."""
    v = list_verdicts(render.pages(spark, d, "r4"))
    ok = v.groupBy("page_id").agg(F.max("list_rank").alias("k"), F.max(F.expr("CASE WHEN list_rank = 1 THEN n END")).alias("years")).where("k = 3 and years > 1").select("page_id")
    return v.where("list_rank = 3").join(ok, "page_id", "left_semi").select("page_id", F.col("n").cast("long").alias("n"), F.col("share1").alias("share"), "accepted")


@plan("m_cond3", f"WITH cells AS ({render.duckdb_sql(render._cells('varchar'))}), per AS (SELECT n_regionkey, n_nationkey, count(*) AS k FROM cells GROUP BY ALL) SELECT CAST(n_regionkey AS BIGINT) AS page_id, 1 AS list_rank, CASE WHEN count(*) = 1 THEN 1.0 ELSE 0.0 END AS share, count(*) > 1 AS accepted FROM per GROUP BY n_regionkey UNION ALL SELECT CAST(n_regionkey AS BIGINT), 2, sum(CASE WHEN k = 1 THEN k ELSE 0 END) / sum(k), sum(CASE WHEN k = 1 THEN k ELSE 0 END) / sum(k) <= 0.7 FROM per GROUP BY n_regionkey UNION ALL SELECT CAST(n_regionkey AS BIGINT), 3, 1.0, FALSE FROM per GROUP BY n_regionkey")
def _(spark, d):
    """Share of members alone in their parent block: nations, segments, and paragraphs, of which each block has one."""
    v = list_verdicts(render.pages(spark, d, "r1")).where("list_rank <= 3")
    return v.select("page_id", "list_rank", F.col("share3").alias("share"), "accepted")


def _named_blocks(spark: SparkSession, d: str, name: str, params=DEFAULT) -> DataFrame:
    b = extract_structure(render.pages(spark, d, name), params)
    up = b.select("page_id", F.col("block_id").alias("parent_block_id"), F.col("heading_text").alias("parent"))
    return b.join(up, ["page_id", "parent_block_id"], "left").select("page_id", "level", F.col("heading_text").alias("heading"), "parent")


def _block_query(name: str):
    def run(spark, d):
        return _named_blocks(spark, d, name)

    return run


for _name in render.SETS:
    plan(f"m_blocks_{_name}", render.duckdb_sql(render.TRUTHS[_name]("duckdb")) if _name in render.TRUTHS else None)(_block_query(_name))


plan("st_pages_stream", f"WITH {_PARAS} SELECT page_id, row_number() OVER (PARTITION BY page_id ORDER BY i) AS block_id, heading_text, block_chars FROM (SELECT k.page_id, k.i, k.t AS heading_text, CAST(sum(p.n) AS BIGINT) AS block_chars FROM kept k JOIN paras p ON p.page_id = k.page_id AND p.i >= k.i AND p.i < k.nx GROUP BY k.page_id, k.i, k.t)")(pages_stream)


@plan("m_blocks_relational", f"WITH {_PARAS} SELECT k.page_id, k.t AS heading_text, CAST(sum(p.n) AS BIGINT) AS block_chars FROM kept k JOIN paras p ON p.page_id = k.page_id AND p.i >= k.i AND p.i < k.nx GROUP BY k.page_id, k.i, k.t")
def _(spark, d):
    """The relational twin on pages."""
    return extract_structure(pages(spark, d), engine="relational").where("block_id <> 0").select("page_id", "heading_text", F.col("block_chars").cast("long").alias("block_chars"))


@plan("m_member_filter", f"WITH {_PARAS} SELECT s.page_id, CAST(s.n AS BIGINT) AS members, coalesce(k.kept, 0) AS kept FROM shares s LEFT JOIN (SELECT page_id, count(*) AS kept FROM kept GROUP BY page_id) k ON k.page_id = s.page_id WHERE s.page_id IN (FROM good)")
def _(spark, d):
    """Members dropped from accepted lists by conditions 1 and 2."""
    v = list_verdicts(pages(spark, d)).where("accepted").groupBy("page_id").agg(F.sum("n").alias("members"))
    b = extract_structure(pages(spark, d)).where("block_id <> 0").groupBy("page_id").agg(F.count(F.lit(1)).alias("kept"))
    return v.join(b, "page_id", "left").select("page_id", "members", F.coalesce("kept", F.lit(0)).alias("kept"))


@plan("m_trial_blocks_r3", f"WITH {render.duckdb_sql(render._r3_pages('duckdb'))} SELECT page_id, count(DISTINCT p_type) AS n, 1 + 2 * count(DISTINCT p_type) + 2 * count(*) AS last_end FROM own GROUP BY page_id HAVING count(DISTINCT p_type) > 1")
def _(spark, d):
    """Terms of a definition list: a block stops at the next term, the last one at the end of the list."""
    v = list_verdicts(render.pages(spark, d, "r3")).where("list_rank = 1 and n > 1")
    return v.select("page_id", F.col("n").cast("long").alias("n"), F.array_max("ends").cast("long").alias("last_end"))


@plan("m_front_climb_r4", f"WITH {_R4_OK} SELECT CAST(n_nationkey AS BIGINT) AS page_id, CAST(3 * count(DISTINCT y) + 9 * count(*) AS BIGINT) AS steps FROM ym WHERE n_nationkey IN (FROM ok) GROUP BY n_nationkey")
def _(spark, d):
    """All steps from the leaves of the running example to the root: years 3, months 5, sentences 4."""
    n = parse_pages(render.pages(spark, d, "r4"))
    melted = n.where("kind = 't'").groupBy("page_id").agg(F.count_distinct(F.expr("CASE WHEN tag_path LIKE '%/li/a/%' THEN 1 END")).alias("links"), F.count_distinct(F.expr("CASE WHEN tag_path NOT LIKE '%/li/%' THEN text END")).alias("years")).where("links = 0 and years > 1").select("page_id")
    return n.where("kind = 't'").join(melted, "page_id", "left_semi").groupBy("page_id").agg(F.sum("depth").cast("long").alias("steps"))


@plan("m_trial_blocks", "SELECT CAST(n_regionkey AS BIGINT) AS page_id, CAST(count(*) AS BIGINT) AS n, CAST(32 * count(*) AS BIGINT) AS last_end FROM nation GROUP BY n_regionkey")
def _(spark, d):
    """Ends of the first list's blocks on the flat pages: the last one closes with the page."""
    v = list_verdicts(render.pages(spark, d, "r1")).where("list_rank = 1")
    return v.select("page_id", F.col("n").cast("long").alias("n"), F.array_max("ends").cast("long").alias("last_end"))


@plan("m_logical_depth_vs_level", f"SELECT level, CAST(CASE WHEN level = 3 AND parent NOT LIKE 'band%' THEN 2 ELSE level END AS INT) AS logical_depth, count(*) AS n FROM ({render.duckdb_sql(render.r7_truth('duckdb'))}) GROUP BY ALL")
def _(spark, d):
    return extract_structure(render.pages(spark, d, "r7")).groupBy("level", "logical_depth").agg(F.count(F.lit(1)).alias("n"))


_OUTLINE = f"""WITH cells AS ({render.duckdb_sql(render._cells('varchar'))}), rows AS (SELECT n_regionkey AS page_id, n_nationkey AS a, 0 AS b, 1 AS depth, n_name AS heading FROM nation UNION ALL SELECT n_regionkey, n_nationkey, k, 2, seg FROM cells UNION ALL SELECT r_regionkey, -1, 0, 0, r_name FROM region WHERE r_regionkey IN (SELECT n_regionkey FROM nation))
SELECT CAST(page_id AS BIGINT) AS page_id, '[' || string_agg('{{"depth":' || depth || ',"heading":"' || heading || '"}}', ',' ORDER BY a, b) || ']' AS outline FROM rows GROUP BY page_id"""


@plan("m_outline_json", _OUTLINE)
def _(spark, d):
    return outline_json(extract_structure(render.pages(spark, d, "r1")))


#: Sets whose headings are text, so that truth has ranges in the raw string.
TEXT_SETS = ("r1", "r2", "r3", "r4", "r6", "r7", "r8")

#: What truth and features of nodes are made of.
NODE_COLUMNS = ("page_id", "pre", "depth", "parent", "sib_ord", "kind", "tag", "text", "font_px", "font_weight", "font_style", "decoration", "color", "raw_start", "raw_end")


def _text_pages(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame, DataFrame]:
    """The pages of the text sets, their nodes, and their true blocks (page_id, block, level, hs, he, bs, be): what the relational tables say, placed on the parsed leaves."""
    p = keep(render.all_pages(spark, d, TEXT_SETS), "pages")
    nodes = keep(parse_pages(spread(p), columns=NODE_COLUMNS), "nodes")
    return spread(p), nodes, keep(render.truth_ranges(nodes, render.all_truth(spark, d, TEXT_SETS)), "truth")


def _of(df: DataFrame, what: str) -> DataFrame:
    """page_id, block, ranges, transitions of true headings or blocks."""
    s, e = ("hs", "he") if what == "headings" else ("bs", "be")
    return df.select("page_id", "block", F.array(F.struct(F.col(s).alias("s"), F.col(e).alias("e"))).alias("ranges"), F.array().cast(R.TYPE).alias("transitions"))


@plan("m_truth_ranges", " UNION ALL ".join(f"SELECT '{n}' AS pages, level, count(*) AS n, count(*) AS found FROM ({render.duckdb_sql(render.TRUTHS[n]('duckdb'))}) WHERE level > 0 GROUP BY level" for n in TEXT_SETS))
def _(spark, d):
    """True blocks by set and level, and how many of them the segmenter finds at the same ranges."""
    p, _, t = _text_pages(spark, d)
    rng = lambda c: F.struct(F.col(c)[0]["s"].alias("s"), F.col(c)[0]["e"].alias("e"))
    b = extract_structure(p).where("block_id <> 0").select("page_id", rng("heading_ranges").alias("h"), rng("block_ranges").alias("b"), F.lit(1).alias("hit"))
    both = t.withColumn("h", F.struct(F.col("hs").alias("s"), F.col("he").alias("e"))).withColumn("b", F.struct(F.col("bs").alias("s"), F.col("be").alias("e"))).join(b, ["page_id", "h", "b"], "left")
    return both.groupBy(render.set_of(F.col("page_id"), TEXT_SETS).alias("pages"), "level").agg(F.count(F.lit(1)).alias("n"), F.count("hit").alias("found"))


def _annotated(spark: SparkSession, d: str) -> DataFrame:
    """page_id, html, truth of the training pages of all text sets."""
    p, _, t = _text_pages(spark, d)
    t = t.groupBy("page_id").agg(F.collect_list(F.struct("hs", "he", "bs", "be")).alias("truth"))
    return p.where(accuracy.split_of(F.col("page_id")) == "train").join(t, "page_id", "left")


@plan("m_fit_params")
def _(spark, d):
    """Greedy fit on the training pages until no change gains."""
    p, f = fit_params(keep(_annotated(spark, d), "annotated"))
    return spark.createDataFrame([(*[float(x) for x in p.theta], float(p.t), ",".join(map(str, sorted(p.off))), float(f))], "th1 double, th2 double, th3 double, th4 double, th5 double, t double, off string, f double")


# --- variants ---------------------------------------------------------------------------------------------------------
def _block_scores(found: DataFrame, truth: DataFrame, by: list[str]) -> DataFrame:
    """``by``, p, r, f of blocks, found by heading and parent, against the relational truth; macro over pages."""
    key = [*by, "page_id", "heading", "parent"]
    got = found.where("level > 0").groupBy(*key).agg(F.count(F.lit(1)).alias("n"))
    want = truth.where("level > 0").groupBy(*key).agg(F.count(F.lit(1)).alias("m"))
    hit = got.join(want, key, "full").groupBy(*by, "page_id").agg(F.sum(F.least(F.coalesce("n", F.lit(0)), F.coalesce("m", F.lit(0)))).alias("c"), F.sum("n").alias("n"), F.sum("m").alias("m"))
    return accuracy.macro(hit.select(*by, "page_id", F.try_divide("c", "n").alias("p"), F.try_divide("c", "m").alias("r")), by)


def _variant_scores(spark: SparkSession, d: str, params, sets_: tuple[str, ...] = tuple(render.SETS)) -> DataFrame:
    """pages, p, r, f of blocks by heading and parent against the relational truth."""
    where = render.set_of(F.col("page_id"), sets_).alias("pages")
    found = variant_blocks(render.all_pages(spark, d, sets_), {"it": params}).select("*", where)
    return _block_scores(found, render.all_truth(spark, d, sets_).select("*", where), ["pages"])


for _name in VARIANTS:
    plan(f"v_{_name}", traps.oracle(_name))(traps.query(_name))


@plan("v_default", " UNION ALL ".join(f"SELECT '{n}' AS pages, CAST(1 AS DOUBLE) AS p, CAST(1 AS DOUBLE) AS r, CAST(1 AS DOUBLE) AS f, count(*) AS blocks FROM ({render.duckdb_sql(render.TRUTHS[n]('duckdb'))}) WHERE level > 0" for n in render.SETS))
def _(spark, d):
    n = render.all_truth(spark, d).where("level > 0").groupBy(render.set_of(F.col("page_id")).alias("pages")).agg(F.count(F.lit(1)).alias("blocks"))
    return _variant_scores(spark, d, DEFAULT).join(n, "pages").select("pages", "p", "r", "f", "blocks")


@plan("w_ablation_table")
def _(spark, d):
    """Blocks under every variant on all rendered sets, from one pass over the pages."""
    every = {"default": DEFAULT, **VARIANTS}
    where = render.set_of(F.col("page_id")).alias("pages")
    found = variant_blocks(spread(render.all_pages(spark, d)), every).select("*", where)
    truth = render.all_truth(spark, d).select("*", where, F.explode(F.array(*map(F.lit, every))).alias("variant"))
    return _block_scores(found, truth, ["variant", "pages"])


# --- baselines --------------------------------------------------------------------------------------------------------
@plan("b_heading_tags", f"SELECT page_id, {_plain('h')} AS heading FROM (SELECT page_id, regexp_extract(a, '<h1>(.*?)</h1>', 1, 's') AS h FROM ({_ARTICLE}))")
def _(spark, d):
    return sets.tag_headings(pages(spark, d)).select("page_id", F.col("heading_text").alias("heading"))


@plan("b_heading_tags_dt", f"SELECT page_id, heading FROM ({render.duckdb_sql(render.r3_truth('duckdb'))}) WHERE level = 1")
def _(spark, d):
    return sets.tag_headings(render.pages(spark, d, "r3")).select("page_id", F.col("heading_text").alias("heading"))


@plan("b_text_leaves", f"SELECT page_id, CAST(len(list_filter(string_split_regex(a, '<[^>]*>'), lambda x: trim(x) <> '')) AS BIGINT) AS n FROM ({_ARTICLE})")
def _(spark, d):
    return sets.all_candidates(pages(spark, d), "text").groupBy("page_id").agg(F.count(F.lit(1)).alias("n"))


@plan("b_img_leaves", f"SELECT page_id, heading FROM ({render.duckdb_sql(render.r5_truth('duckdb'))}) WHERE level > 0")
def _(spark, d):
    return sets.all_candidates(render.pages(spark, d, "r5"), "img").select("page_id", F.col("heading_text").alias("heading"))


@plan("b_text_img", "SELECT CAST(n_regionkey AS BIGINT) AS page_id, CAST(11 * count(*) AS BIGINT) AS n FROM nation GROUP BY n_regionkey")
def _(spark, d):
    return sets.all_candidates(render.pages(spark, d, "r5"), "text+img").groupBy("page_id").agg(F.count(F.lit(1)).alias("n"))


@plan("b_all_nodes", "SELECT CAST(n_regionkey AS BIGINT) AS page_id, CAST(1 + 16 * count(*) AS BIGINT) AS n FROM nation GROUP BY n_regionkey")
def _(spark, d):
    return sets.all_candidates(render.pages(spark, d, "r1"), "all").groupBy("page_id").agg(F.count(F.lit(1)).alias("n"))


def _heading_nodes(spark: SparkSession, d: str) -> DataFrame:
    """Features of the leaves of all text sets, labelled by the relational truth."""
    return _labelled(*_text_pages(spark, d)[1:])


def _labelled(nodes: DataFrame, t: DataFrame) -> DataFrame:
    rows = tree.node_features(nodes, t.select("page_id", F.col("hs").alias("raw_start")))
    return keep(rows.withColumn("split", accuracy.split_of(F.col("page_id"))), "features")


@plan("b_tree_classifier")
def _(spark, d):
    """Ten balanced samples, a tree each, best first."""
    rows = _heading_nodes(spark, d)
    return tree.best_of(rows.where("split = 'train'"), rows.where("split = 'test'"))


@plan("b_tree_cv10")
def _(spark, d):
    return tree.cross_validate(tree.balanced_sample(_heading_nodes(spark, d)), k=10)


@plan("b_tree_mllib")
def _(spark, d):
    rows = _heading_nodes(spark, d)
    return tree.prf(tree.mllib_predictions(tree.balanced_sample(rows.where("split = 'train'")), rows.where("split = 'test'")))


@plan("b_visual_blocks")
def _(spark, d):
    return visual.visual_blocks(pages(spark, d)).groupBy("dial").agg(F.count(F.lit(1)).alias("blocks"))


def _visual(spark: SparkSession, d: str, measure) -> DataFrame:
    """A measure of the visual segmenter on every page of the text sets."""
    p, _, t = _text_pages(spark, d)
    return measure(keep(visual.visual_blocks(p), "visual"), _of(t, "blocks"))


@plan("b_visual_best_dial")
def _(spark, d):
    best = _visual(spark, d, visual.best_dial_precision)
    return best.groupBy(render.set_of(F.col("page_id"), TEXT_SETS).alias("pages"), "dial").agg(F.count(F.lit(1)).alias("n"), F.round(F.avg("p"), 6).alias("p"))


@plan("b_visual_max_dial")
def _(spark, d):
    most = _visual(spark, d, visual.max_dial_recall)
    return most.groupBy(render.set_of(F.col("page_id"), TEXT_SETS).alias("pages")).agg(F.count(F.lit(1)).alias("n"), F.round(F.avg("r"), 6).alias("r"))


# --- measures ---------------------------------------------------------------------------------------------------------
def _prf(spark: SparkSession, d: str, what: str) -> DataFrame:
    return accuracy.page_prf(X.extracted(spark, d, what), X.truth_headings(spark, d) if what == "headings" else X.truth_blocks(spark, d))


_PRF_COLS = "page_id, n_extracted, n_true, n_correct, round(p, 6) AS p, round(r, 6) AS r"
_F = "CASE WHEN p + r > 0 THEN 2 * p * r / (p + r) WHEN p + r = 0 THEN 0 END"
_SPLIT = "CASE WHEN page_id * 37 % 1219 < 416 THEN 'train' ELSE 'test' END"


@plan("a_match", f"{X.MATCH_H} SELECT page_id, block_id AS block, item FROM mh")
def _(spark, d):
    return accuracy.match_items(X.extracted(spark, d, "headings"), X.truth_headings(spark, d))


@plan("a_match_blocks", f"{X.MATCH_H} SELECT page_id, block_id AS block, item FROM mb")
def _(spark, d):
    return accuracy.match_items(X.extracted(spark, d, "blocks"), X.truth_blocks(spark, d))


for _what, _cte in (("headings", "mh"), ("blocks", "mb")):

    def _page(spark, d, what=_what):
        return _prf(spark, d, what).select("page_id", "n_extracted", "n_true", "n_correct", F.round("p", 6).alias("p"), F.round("r", 6).alias("r"))

    def _macro(spark, d, what=_what):
        return accuracy.macro(_prf(spark, d, what))

    plan(f"a_page_prf_{_what}", f"{X.prf_sql(_cte)} SELECT {_PRF_COLS} FROM prf")(_page)
    plan(f"a_macro_prf_{_what}", f"{X.prf_sql(_cte)} SELECT round(p, 6) AS p, round(r, 6) AS r, round({_F}, 6) AS f FROM (SELECT avg(p) AS p, avg(r) AS r FROM prf)")(_macro)


@plan("a_f_measure", "SELECT p, r, round(CASE WHEN p + r > 0 THEN 2 * p * r / (p + r) ELSE 0 END, 6) AS f FROM (SELECT n_nationkey / 24.0 AS p, n_regionkey / 4.0 AS r FROM nation)")
def _(spark, d):
    n = table(spark, d, "nation").select((F.col("n_nationkey") / 24.0).alias("p"), (F.col("n_regionkey") / 4.0).alias("r"))
    return n.select("p", "r", F.round(accuracy.f_measure(F.col("p"), F.col("r")), 6).alias("f"))


@plan("a_by_split_rollup", f"{X.prf_sql('mh')}, s AS (SELECT coalesce(split, 'total') AS split, p, r FROM (SELECT {_SPLIT} AS split, avg(p) AS p, avg(r) AS r FROM prf GROUP BY ROLLUP ({_SPLIT}))) SELECT split, round(p, 6) AS p, round(r, 6) AS r, round({_F}, 6) AS f FROM s")
def _(spark, d):
    return accuracy.by_split(_prf(spark, d, "headings"))


@plan("a_by_annotator", f"{X.prf_sql('mb')}, s AS (SELECT page_id % 5 AS annotator, avg(p) AS p, avg(r) AS r FROM prf GROUP BY page_id % 5) SELECT annotator, round(p, 6) AS p, round(r, 6) AS r, round({_F}, 6) AS f FROM s")
def _(spark, d):
    return accuracy.macro(_prf(spark, d, "blocks").withColumn("annotator", accuracy.annotator_of(F.col("page_id"))), ["annotator"])


@plan("a_overfit_gap", f"{X.prf_sql('mh')} SELECT round(avg(p) FILTER (WHERE {_SPLIT} = 'test') - avg(p) FILTER (WHERE {_SPLIT} = 'train'), 6) AS gap_p, round(avg(r) FILTER (WHERE {_SPLIT} = 'test') - avg(r) FILTER (WHERE {_SPLIT} = 'train'), 6) AS gap_r FROM prf")
def _(spark, d):
    return accuracy.overfit_gap(_prf(spark, d, "headings"))


@plan("a_worst_pages", f"{X.prf_sql('mh')} SELECT page_id, round(p, 6) AS p FROM prf WHERE p IS NOT NULL ORDER BY prf.p, page_id LIMIT 10")
def _(spark, d):
    return accuracy.worst_pages(_prf(spark, d, "headings"), 10)


@plan("a_block_p_given_heading", f"{X.MATCH_H} SELECT round(avg(CASE WHEN mb.item IS NULL THEN 0.0 ELSE 1.0 END), 6) AS share FROM mh LEFT JOIN mb ON mb.page_id = mh.page_id AND mb.item = mh.item")
def _(spark, d):
    return accuracy.block_precision_given_heading(QUERIES["a_match"](spark, d), QUERIES["a_match_blocks"](spark, d))


@plan("a_coverage", f"{X.MATCH_H}, c AS (SELECT DISTINCT page_id, hs, he FROM e) SELECT round(avg(hit), 6) AS coverage FROM (SELECT h.page_id, h.block_id, max(CASE WHEN c.hs IS NULL THEN 0.0 ELSE 1.0 END) AS hit FROM heads h LEFT JOIN c ON c.page_id = h.page_id AND c.hs = h.hs AND c.he = h.he GROUP BY h.page_id, h.block_id)")
def _(spark, d):
    return accuracy.coverage(X.extracted(spark, d, "headings"), X.truth_headings(spark, d))


_RATERS = "(SELECT 1 AS rater, 13 AS m UNION ALL SELECT 2, 17 UNION ALL SELECT 3, 19 UNION ALL SELECT 4, 23 UNION ALL SELECT 5, 29)"
_RATINGS = f"SELECT r.n_regionkey AS page_id, r.n_nationkey * 6 + k.k AS item, q.rater AS rater, CASE WHEN ((r.n_nationkey * 6 + k.k) * 31 + q.rater * 7) % q.m = 0 THEN 1 - (CASE WHEN k.k < 3 THEN 1 ELSE 0 END) ELSE CASE WHEN k.k < 3 THEN 1 ELSE 0 END END AS label FROM {{nation}} r CROSS JOIN (SELECT 0 AS k UNION ALL SELECT 1 UNION ALL SELECT 2 UNION ALL SELECT 3 UNION ALL SELECT 4 UNION ALL SELECT 5) k CROSS JOIN {_RATERS} q"


@plan("a_kappa", f"WITH r AS ({_RATINGS.replace('{nation}', 'nation')}), i AS (SELECT page_id, item, sum(label) AS h, count(*) AS n FROM r GROUP BY page_id, item), p AS (SELECT page_id, avg((h * (h - 1) + (n - h) * (n - h - 1)) / (n * (n - 1))) AS seen, sum(h) / sum(n) AS q FROM i GROUP BY page_id), k AS (SELECT CASE WHEN q * q + (1 - q) * (1 - q) < 1 THEN (seen - (q * q + (1 - q) * (1 - q))) / (1 - (q * q + (1 - q) * (1 - q))) END AS kappa FROM p) SELECT round(avg(kappa), 6) AS kappa, count(kappa) AS pages FROM k")
def _(spark, d):
    return agreement.fleiss_kappa(spark.sql(_RATINGS, nation=table(spark, d, "nation")))


_NATIONS = "(SELECT n_regionkey, n_nationkey, row_number() OVER (PARTITION BY n_regionkey ORDER BY n_nationkey) - 1 AS i FROM nation)"
#: Block-level elements of the flat pages: per nation an h2, then five times h3, p and small print.
_ELEMENTS = f"SELECT n_regionkey AS page_id, 1 + 32 * i + k.k AS item, CASE WHEN k.k = 0 OR k.k % 6 = 2 THEN 1 ELSE 0 END AS starts FROM {_NATIONS} CROSS JOIN (SELECT unnest(range(0, 32, 2)) AS k) k"
_KAPPA = "i AS (SELECT page_id, item, sum(label) AS h, count(*) AS n FROM r GROUP BY page_id, item), p AS (SELECT page_id, avg((h * (h - 1) + (n - h) * (n - h - 1)) / (n * (n - 1))) AS seen, sum(h) / sum(n) AS q FROM i GROUP BY page_id), k AS (SELECT CASE WHEN q * q + (1 - q) * (1 - q) < 1 THEN (seen - (q * q + (1 - q) * (1 - q))) / (1 - (q * q + (1 - q) * (1 - q))) END AS kappa FROM p) SELECT round(avg(kappa), 6) AS kappa, count(kappa) AS pages FROM k"


@plan("a_kappa_blocks", f"WITH r AS (SELECT e.page_id, e.item, CASE WHEN (e.item * 31 + q.rater * 7) % q.m = 0 THEN 1 - e.starts ELSE e.starts END AS label FROM ({_ELEMENTS}) e CROSS JOIN {_RATERS} q), {_KAPPA}")
def _(spark, d):
    """Agreement of five raters on which block-level elements begin a block, over the parsed elements of the flat pages."""
    elements = parse_pages(render.pages(spark, d, "r1")).where("kind = 'e' and depth > 0").select("page_id", F.col("pre").alias("item"), F.col("tag").isin("h2", "h3").cast("int").alias("starts"))
    flipped = "(item * 31 + rater * 7) % m = 0"
    rated = elements.crossJoin(spark.sql(f"SELECT * FROM {_RATERS}")).select("page_id", "item", "rater", F.expr(f"CASE WHEN {flipped} THEN 1 - starts ELSE starts END").alias("label"))
    return agreement.fleiss_kappa(rated)


def _rel_sql(rel: str, what: str = "mb") -> str:
    """One relation in DuckDB, anchored on matched blocks (mb) or headings (mh); ancestors by recursion."""
    up = "SELECT page_id, id, parent AS other FROM {h} WHERE parent <> 0"
    over = "SELECT DISTINCT page_id, id, other FROM {h}_over"
    pairs = {
        "parent": up,
        "child": f"SELECT page_id, other AS id, id AS other FROM ({up})",
        "ancestor": over,
        "descendant": f"SELECT page_id, other AS id, id AS other FROM ({over})",
        "sibling": "SELECT a.page_id, a.id, b.id AS other FROM {h} a JOIN {h} b ON a.page_id = b.page_id AND a.parent = b.parent AND a.id <> b.id",
    }[rel]
    climb = lambda h: f"{h}_over AS ({up.replace('{h}', h)} UNION SELECT o.page_id, o.id, h.parent FROM {h}_over o JOIN {h} h ON h.page_id = o.page_id AND h.id = o.other WHERE h.parent <> 0)"
    return f"""{X.MATCH_H.replace('WITH', 'WITH RECURSIVE', 1)}, et AS (SELECT page_id, item AS id, parent FROM e), tt AS (SELECT page_id, block_id AS id, parent FROM t), {climb('et')}, {climb('tt')}, pe AS ({pairs.replace('{h}', 'et')}), pt AS ({pairs.replace('{h}', 'tt')}),
mm AS (SELECT page_id, block_id, item FROM (SELECT *, row_number() OVER (PARTITION BY page_id, item ORDER BY block_id) AS k FROM {what}) WHERE k = 1),
ne AS (SELECT pe.page_id, count(*) AS n FROM pe JOIN mm ON mm.page_id = pe.page_id AND mm.item = pe.id GROUP BY pe.page_id), nt AS (SELECT pt.page_id, count(*) AS n FROM pt JOIN mm ON mm.page_id = pt.page_id AND mm.block_id = pt.id GROUP BY pt.page_id),
nc AS (SELECT pe.page_id, count(*) AS n FROM pe JOIN mm a ON a.page_id = pe.page_id AND a.item = pe.id JOIN mm b ON b.page_id = pe.page_id AND b.item = pe.other JOIN pt ON pt.page_id = pe.page_id AND pt.id = a.block_id AND pt.other = b.block_id GROUP BY pe.page_id),
s AS (SELECT avg(CASE WHEN ne.n > 0 THEN coalesce(nc.n, 0) / ne.n END) AS p, avg(CASE WHEN nt.n > 0 THEN coalesce(nc.n, 0) / nt.n END) AS r FROM ne FULL JOIN nt ON ne.page_id = nt.page_id LEFT JOIN nc ON nc.page_id = coalesce(ne.page_id, nt.page_id))
SELECT '{rel}' AS relation, round(p, 6) AS p, round(r, 6) AS r, round({_F}, 6) AS f FROM s"""


for _rel in relations.RELATIONS:
    for _end, _cte, _matched in (("", "mb", "a_match_blocks"), ("_headings", "mh", "a_match")):

        def _relation(spark, d, rel=_rel, matched=_matched):
            return relations.relation_prf(X.hierarchy(spark, d, "extracted"), X.hierarchy(spark, d, "truth"), QUERIES[matched](spark, d), rel)

        plan(f"a_rel_{_rel}{_end}", _rel_sql(_rel, _cte))(_relation)


@plan("a_rel_change", f"WITH base AS ({ORACLES['a_macro_prf_blocks']}), rel AS ({' UNION ALL '.join(f'SELECT relation, f FROM ({_rel_sql(r)})' for r in relations.RELATIONS)}) SELECT relation, rel.f AS new_f, base.f AS base_f, round(100 * (rel.f - base.f) / base.f, 1) AS change_pct FROM rel CROSS JOIN base")
def _(spark, d):
    """How far each relation's F lies from the F of plain blocks, in percent."""
    base = QUERIES["a_macro_prf_blocks"](spark, d).select(F.col("f").alias("base_f"))
    out = None
    for rel in relations.RELATIONS:
        one = QUERIES[f"a_rel_{rel}"](spark, d).select("relation", F.col("f").alias("new_f"))
        out = one if out is None else out.unionByName(one)
    return relations.relative_change(out.crossJoin(base), "new_f", "base_f")


@plan("a_assume_position", f"SELECT round(avg(CASE WHEN hs = bs THEN 1.0 ELSE 0.0 END), 6) AS share FROM ({X.EXTRACTED.replace('{nation}', 'nation')})")
def _(spark, d):
    """Blocks that begin with their heading, where some headings and blocks are shifted."""
    h = X.extracted(spark, d, "headings").select("page_id", F.col("item").alias("block_id"), F.col("ranges").alias("heading_ranges"))
    return assumptions.position(h.join(X.extracted(spark, d, "blocks").select("page_id", F.col("item").alias("block_id"), F.col("ranges").alias("block_ranges")), ["page_id", "block_id"]))


def _loose(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    """True blocks and nodes of pages that break the assumptions: some nations in italics, some kinds larger than their nation, and on every second page a note that looks like a nation."""
    size = "CASE WHEN n_nationkey % 3 = 0 THEN '24' ELSE '16' END"
    kind = lambda k: f"'<div style=\"font-weight:bold;font-size:', {size}, 'px\">kind {k} of ', n_name, '</div><p>some words on the kind {k}</p>'"
    section = f"concat('<div style=\"font-size:20px', CASE WHEN n_nationkey % 4 = 0 THEN ';font-style:italic' ELSE '' END, '\">', n_name, '</div>', {kind('a')}, {kind('b')})"
    note = "CASE WHEN n_regionkey % 2 = 0 THEN '<div style=\"font-size:20px\">a note of the editor</div>' ELSE '' END"
    p = render._run(spark, d, f"SELECT cast(n_regionkey AS bigint) AS page_id, {render._page('n_regionkey', f'concat({render._agg('spark', section, 'n_nationkey')}, {note})')} AS html FROM {{nation}} GROUP BY n_regionkey")
    n = table(spark, d, "nation").select(F.col("n_regionkey").cast("long").alias("page_id"), "n_name")
    kinds = n.select("page_id", F.lit(2).alias("level"), F.explode(F.array(*[F.concat(F.lit(f"kind {k} of "), "n_name") for k in "ab"])).alias("heading"))
    nodes = parse_pages(p)
    t = render.truth_ranges(nodes, n.select("page_id", F.lit(1).alias("level"), F.col("n_name").alias("heading")).unionByName(kinds))
    up = F.last(F.when(F.col("level") == 1, F.col("block")), True).over(Window.partitionBy("page_id").orderBy("block"))
    t = t.withColumn("parent_block_id", F.when(F.col("level") == 1, 0).otherwise(up))
    return t.select("page_id", F.col("block").alias("block_id"), "parent_block_id", "level", F.array(F.struct(F.col("hs").alias("s"), F.col("he").alias("e"))).alias("heading_ranges")), nodes


@plan("a_assume_purity", "SELECT round(avg(share), 6) AS share, count(*) AS pages FROM (SELECT n_regionkey, 1 - (CASE WHEN n_regionkey % 2 = 0 THEN count_if(n_nationkey % 4 <> 0) ELSE 0 END) / (3 * count(*)) AS share FROM nation GROUP BY n_regionkey)")
def _(spark, d):
    return assumptions.purity(*_loose(spark, d))


@plan("a_assume_uniform", "SELECT round(avg(share), 6) AS share, count(*) AS pages FROM (SELECT n_regionkey, (CASE WHEN count(DISTINCT n_nationkey % 4 = 0) = 1 THEN 0.5 ELSE 0 END) + (CASE WHEN count(DISTINCT n_nationkey % 3 = 0) = 1 THEN 0.5 ELSE 0 END) AS share FROM nation GROUP BY n_regionkey)")
def _(spark, d):
    return assumptions.uniform(*_loose(spark, d))


@plan("a_assume_prominence", "SELECT round(avg(CASE WHEN n_nationkey % 3 = 0 THEN 0.0 ELSE 1.0 END), 6) AS share, 2 * count(*) AS pairs FROM nation")
def _(spark, d):
    return assumptions.prominence(*_loose(spark, d))


@plan("w_assumption_rates")
def _(spark, d):
    """The rates on the blocks of every rendered text set."""
    out = None
    for name in TEXT_SETS:
        p = render.pages(spark, d, name)
        b, n = extract_structure(p), parse_pages(p)
        one = assumptions.purity(b, n).select(F.col("share").alias("purity"), "pages").crossJoin(assumptions.uniform(b, n).select(F.col("share").alias("uniform"))).crossJoin(assumptions.prominence(b, n).select(F.col("share").alias("prominence"))).withColumn("name", F.lit(name))
        out = one if out is None else out.unionByName(one)
    return out


_R3T = render.duckdb_sql(render.r3_truth("duckdb"))


@plan("a_dataset_stats", f"WITH t AS ({_R3T}), p AS (SELECT page_id, count_if(level > 0) AS n FROM t GROUP BY page_id) SELECT count(*) AS pages, count_if(n > 0) AS with_blocks, 0 AS with_hierarchy, CAST(sum(n) AS BIGINT) AS blocks, CAST(1 AS BIGINT) AS deepest, median(n) AS median_per_page, (SELECT median(n) FROM p WHERE n > 0) AS median_per_list FROM p")
def _(spark, d):
    return assumptions.dataset_stats(extract_structure(render.pages(spark, d, "r3")))


sql("a_domain_stats", "SELECT count(*) AS hosts, max(k) AS largest, count_if(k = 1) AS single FROM (SELECT regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) AS host, count(*) AS k FROM {pages} GROUP BY 1)")


@plan("a_domain_stats_df", ORACLES["a_domain_stats"])
def _(spark, d):
    return assumptions.domain_stats(table(spark, d, "pages"))


@plan("a_tag_usage", f"WITH {_PARAS}, h AS (SELECT count(*) AS n FROM kept), g AS (SELECT count(*) AS n FROM pages) SELECT h.n AS headings, g.n AS tagged, 0 AS both FROM h, g")
def _(spark, d):
    """Headings found, elements with heading tags, and how many are both."""
    p = pages(spark, d)
    h = extract_structure(p).where("block_id <> 0").select("page_id", F.col("heading_ranges")[0].alias("r"))
    t = sets.tag_headings(p).select("page_id", F.col("heading_ranges")[0].alias("r"))
    return h.agg(F.count(F.lit(1)).alias("headings")).crossJoin(t.agg(F.count(F.lit(1)).alias("tagged"))).crossJoin(h.join(t, ["page_id", "r"], "left_semi").agg(F.count(F.lit(1)).alias("both")))


@plan("a_cost", f"SELECT CAST(page_id AS BIGINT) AS page_id, CAST(strlen(html) AS BIGINT) AS bytes, 1 + 32 * n.n AS nodes, CAST(4 AS BIGINT) AS lists, 6 * n.n AS blocks, 0 AS exchanges FROM ({render.duckdb_sql(render.r1('duckdb'))}) p JOIN (SELECT n_regionkey, count(*) AS n FROM nation GROUP BY n_regionkey) n ON n.n_regionkey = p.page_id")
def _(spark, d):
    """What each flat page costs: bytes, nodes, lists, blocks, and the exchanges in the plan of the pass that finds them."""
    p = render.pages(spark, d, "r1")
    found = extract_structure(pages(spark, d))
    exchanges = found._jdf.queryExecution().executedPlan().toString().count("Exchange ")
    lists = list_verdicts(p).groupBy("page_id").agg(F.count(F.lit(1)).alias("lists"))
    blocks = extract_structure(p).where("block_id <> 0").groupBy("page_id").agg(F.count(F.lit(1)).alias("blocks"))
    size = p.select("page_id", F.octet_length("html").cast("long").alias("bytes"))
    return size.join(page_facts(p).select("page_id", F.col("n_nodes").cast("long").alias("nodes")), "page_id").join(lists, "page_id").join(blocks, "page_id").withColumn("exchanges", F.lit(exchanges))


# --- workloads --------------------------------------------------------------------------------------------------------
_HOST = "regexp_extract(url, '^[a-z]+://([^/?#]+)', 1)"
sql(
    "w_funnel",
    f"""WITH h AS (SELECT page_id, url, html, {_HOST} AS host FROM {{pages}}), big AS (SELECT host FROM h GROUP BY host ORDER BY count(*) DESC, host LIMIT 1),
    useful AS (SELECT doc_id FROM {{labels}} WHERE quality = 1)
    SELECT 1 AS step, 'all pages' AS what, count(*) AS n FROM h
    UNION ALL SELECT 2, 'useful', count(*) FROM h WHERE page_id IN (SELECT doc_id FROM useful)
    UNION ALL SELECT 3, 'without the largest host', count(*) FROM h WHERE page_id IN (SELECT doc_id FROM useful) AND host NOT IN (SELECT host FROM big)
    UNION ALL SELECT 4, 'with a body', count(*) FROM h WHERE page_id IN (SELECT doc_id FROM useful) AND host NOT IN (SELECT host FROM big) AND html LIKE '%<article>%'
    UNION ALL SELECT 5, 'sampled', count(*) FROM h WHERE page_id IN (SELECT doc_id FROM useful) AND host NOT IN (SELECT host FROM big) AND html LIKE '%<article>%' AND page_id * 7919 % 10 < 5
    UNION ALL SELECT 6, 'annotatable', count(*) FROM h WHERE page_id IN (SELECT doc_id FROM useful) AND host NOT IN (SELECT host FROM big) AND html LIKE '%<article>%' AND page_id * 7919 % 10 < 5 AND length(html) <= 20000""",
)


@plan("w_split_crosstab", f"SELECT coalesce(CAST(page_id % 5 AS VARCHAR), 'all') AS annotator, count_if({_SPLIT} = 'train') AS train, count_if({_SPLIT} = 'test') AS test, count(*) AS total FROM pages GROUP BY ROLLUP (page_id % 5)")
def _(spark, d):
    p = table(spark, d, "pages").select(accuracy.annotator_of(F.col("page_id")).alias("a"), accuracy.split_of(F.col("page_id")).alias("split"))
    r = p.rollup("a").agg(F.count_if(F.expr("split = 'train'")).alias("train"), F.count_if(F.expr("split = 'test'")).alias("test"), F.count(F.lit(1)).alias("total"))
    return r.select(F.coalesce(F.col("a").cast("string"), F.lit("all")).alias("annotator"), "train", "test", "total")


@plan("w_topic_search", f"WITH t AS ({render.duckdb_sql(render.r4_truth('duckdb'))}) SELECT page_id, parent AS topic, heading FROM t WHERE level = 2 AND heading = 'Jul.'")
def _(spark, d):
    """Blocks under one repeated heading, told apart by the heading above."""
    return _named_blocks(spark, d, "r4").where("level = 2 and heading = 'Jul.'").select("page_id", F.col("parent").alias("topic"), "heading")


@plan("w_breadcrumb", f"WITH t AS ({render.duckdb_sql(render.r1_truth('duckdb'))}) SELECT a.page_id, b.parent || ' > ' || a.parent || ' > ' || a.heading AS crumb FROM t a JOIN t b ON a.page_id = b.page_id AND a.parent = b.heading AND b.level = 1 WHERE a.level = 2")
def _(spark, d):
    b = extract_structure(render.pages(spark, d, "r1"))
    steps = b.where("level = 2").select("page_id", "block_id", F.posexplode("path").alias("k", "up"))
    names = b.select("page_id", F.col("block_id").alias("up"), "heading_text")
    j = steps.join(names, ["page_id", "up"]).groupBy("page_id", "block_id").agg(F.array_sort(F.collect_list(F.struct("k", "heading_text"))).alias("c"))
    return j.select("page_id", F.array_join(F.transform("c", lambda x: x["heading_text"]), " > ").alias("crumb"))


@plan("w_outline_scan", f"SELECT page_id, count(*) AS n FROM ({render.duckdb_sql(render.r3_truth('duckdb'))}) WHERE level = 1 GROUP BY page_id")
def _(spark, d):
    o = outline_json(extract_structure(render.pages(spark, d, "r3")))
    return o.select("page_id", F.size(F.filter(F.from_json("outline", "array<struct<depth:int,heading:string>>"), lambda x: x["depth"] == 1)).cast("long").alias("n"))


@plan("w_block_search", f"""WITH {_PARAS}, found AS (SELECT k.page_id, k.i, row_number() OVER (PARTITION BY k.page_id ORDER BY k.i) AS block_id, string_agg(p.t, '' ORDER BY p.i) AS t FROM kept k JOIN paras p ON p.page_id = k.page_id AND p.i >= k.i AND p.i < k.nx GROUP BY k.page_id, k.i),
own AS (SELECT page_id, block_id, unnest(list_distinct(regexp_extract_all(lower(t), '[a-z0-9]+'))) AS word FROM found), asked AS (SELECT item_id, unnest(list_distinct(regexp_extract_all(lower(text), '[a-z0-9]+'))) AS word FROM benchmark)
SELECT item_id, page_id, block_id, score FROM (SELECT item_id, page_id, block_id, count(*) AS score, row_number() OVER (PARTITION BY item_id ORDER BY count(*) DESC, page_id, block_id) AS place FROM own JOIN asked USING (word) GROUP BY item_id, page_id, block_id) WHERE place <= 3""")
def _(spark, d):
    """For every benchmark passage the three blocks of the pages that have most of its words."""
    p = pages(spark, d)
    found = extract_structure(p).where("block_id <> 0").withColumn("block_id", F.col("block_id").cast("long"))
    return search_by_text(found, page_facts(p).select("page_id", "raw"), table(spark, d, "benchmark"))


def _table_rows(prf: DataFrame, what: str) -> DataFrame:
    own = prf.withColumn("pages", render.set_of(F.col("page_id"), TEXT_SETS))
    return accuracy.macro(own, ["method", "pages"]).select("method", F.lit(what).alias("what"), "pages", "p", "r", "f")


@plan("w_method_table")
def _(spark, d):
    """Headings and blocks of the method and of every baseline on all text sets, against the relational truth."""
    p, nodes, truth = _text_pages(spark, d)
    heads, blocks = _of(truth, "headings"), _of(truth, "blocks")
    found = keep(extract_structure(p).where("block_id <> 0").select("page_id", F.col("block_id").alias("item"), "heading_ranges", "block_ranges"), "blocks")
    own = found.select(F.lit("segmenter").alias("method"), "page_id", "item", F.col("heading_ranges").alias("ranges"))
    picks = {"heading tags": "tags", **{k: k for k in ("text", "img", "text+img", "all")}}
    got = keep(sets.every_set(p, picks), "items").unionByName(own)
    out = [_table_rows(accuracy.page_prf(got, heads, by="method", values=("segmenter", *picks)), "headings")]
    rows = _labelled(nodes, truth)
    grown = tree.fit_all(rows.where("split = 'train'"), depth=6)
    said = rows.where("split = 'test'").withColumn("said", grown.predict()).where("said = 1").select("page_id", "pre")
    leaf = F.array(F.struct(F.col("raw_start").alias("s"), F.col("raw_end").alias("e"))).alias("ranges")
    tested = heads.where(accuracy.split_of(F.col("page_id")) == "test")
    called = lambda name: F.lit(name).alias("method")
    out.append(_table_rows(accuracy.page_prf(nodes.join(said, ["page_id", "pre"]).select("page_id", F.col("pre").alias("item"), leaf), tested).select("*", called("tree classifier")), "headings"))
    out.append(_table_rows(accuracy.page_prf(found.select("page_id", "item", F.col("block_ranges").alias("ranges")), blocks).select("*", called("segmenter")), "blocks"))
    seen = keep(visual.visual_blocks(p), "visual")
    out.append(_table_rows(visual.best_p_and_r(seen, blocks).select("*", called("visual cues")), "blocks"))
    return functools.reduce(DataFrame.unionByName, out)


# --- sources, sinks and functions -------------------------------------------------------------------------------------
sql("src_parquet_prune", "SELECT page_id, length(url) AS n FROM {pages} WHERE url >= 'https://m'")


def _roundtrip(fmt: str):
    def run(spark, d):
        n = table(spark, d, "nation").select("n_nationkey", "n_name", "n_regionkey")
        at = f"{_folder(spark)}/{fmt}"
        io.write(n, at, fmt)
        return io.read(spark, at, fmt, "n_nationkey int, n_name string, n_regionkey int")

    return run


for _fmt in ("json", "csv", "orc"):
    plan(f"src_{_fmt}_roundtrip", "SELECT n_nationkey, n_name, n_regionkey FROM nation")(_roundtrip(_fmt))


@plan("src_text_lines", "SELECT count(*) AS n FROM (SELECT unnest(string_split(text, chr(10))) AS l FROM documents)")
def _(spark, d):
    at = f"{_folder(spark)}/text"
    table(spark, d, "documents").select("text").write.text(at)
    return spark.read.text(at).agg(F.count(F.lit(1)).alias("n"))


@plan("src_partitioned_write", "SELECT c_nationkey, count(*) AS n FROM customer WHERE c_nationkey < 5 GROUP BY c_nationkey")
def _(spark, d):
    at = f"{_folder(spark)}/parts"
    io.write(table(spark, d, "customer").select("c_custkey", "c_nationkey"), at, "parquet", ("c_nationkey",))
    return spark.read.parquet(at).where("c_nationkey < 5").groupBy("c_nationkey").agg(F.count(F.lit(1)).alias("n"))


@plan("f_ranges_algebra", "SELECT CAST(n_nationkey AS BIGINT) AS k, CAST(n_nationkey + 10 - CASE WHEN n_regionkey > 0 THEN n_regionkey ELSE 0 END AS BIGINT) AS left_over, CAST(n_regionkey AS BIGINT) AS shared FROM nation")
def _(spark, d):
    """[0, k + 10) less and with [5, 5 + region), split into two touching parts."""
    n = table(spark, d, "nation")
    rng = lambda a, b: F.struct(a.cast("int").alias("s"), b.cast("int").alias("e"))
    a = F.array(rng(F.lit(3), F.col("n_nationkey") + 10), rng(F.lit(0), F.lit(3)))
    b = F.array(rng(F.lit(5), F.lit(5) + F.col("n_regionkey")))
    return n.select(F.col("n_nationkey").cast("long").alias("k"), R.length(R.minus(a, b)).cast("long").alias("left_over"), R.length(R.intersect(a, b)).cast("long").alias("shared"))


@plan("f_ws_normalise", f"SELECT doc_id, md5(trim(regexp_replace(text, '[ \\t\\n\\r]+', ' ', 'g'))) AS digest FROM documents")
def _(spark, d):
    from ..prep import SPACE_CLASS

    return table(spark, d, "documents").select("doc_id", F.md5(F.trim(F.regexp_replace("text", SPACE_CLASS + "+", " "))).alias("digest"))


@plan("u_arrow_scalar", _OUTLINE)
def _(spark, d):
    return render.pages(spark, d, "r1").select("page_id", block_outline("html").alias("outline"))


@plan("u_udtf_blocks", ORACLES["m_blocks_pages"])
def _(spark, d):
    register(spark)
    return spark.sql("SELECT p.page_id, b.heading AS heading_text, CAST(b.chars AS BIGINT) AS block_chars FROM {p} p, LATERAL page_blocks(p.html, 9) b WHERE b.block_id <> 0", p=pages(spark, d))


@plan("u_sql_udf_f", "SELECT p, r, CASE WHEN p + r > 0 THEN round(2 * p * r / (p + r), 6) END AS f FROM (SELECT n_nationkey / 24.0 AS p, n_regionkey / 4.0 AS r FROM nation)")
def _(spark, d):
    register(spark)
    return spark.sql("SELECT p, r, round(f_measure(p, r), 6) AS f FROM (SELECT CAST(n_nationkey / 24.0D AS DOUBLE) AS p, CAST(n_regionkey / 4.0D AS DOUBLE) AS r FROM {n})", n=table(spark, d, "nation"))


@plan("u_pandas_agg", f"WITH r AS ({_RATINGS.replace('{nation}', 'nation')}), i AS (SELECT page_id, item, sum(label) AS h, count(*) AS n FROM r GROUP BY page_id, item) SELECT page_id, round(avg((h * (h - 1) + (n - h) * (n - h - 1)) / (n * (n - 1))), 6) AS seen FROM i GROUP BY page_id")
def _(spark, d):
    from ..functions.register import fleiss_agreement

    items = spark.sql(_RATINGS, nation=table(spark, d, "nation")).groupBy("page_id", "item").agg(F.sum("label").alias("h"), F.count(F.lit(1)).alias("n"))
    return items.groupBy("page_id").agg(F.round(fleiss_agreement("h", "n"), 6).alias("seen"))
