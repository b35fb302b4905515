"""Synthetic pages with a known hierarchy, rendered from the star schema in SQL.

One SQL text serves Spark and DuckDB: ids and arithmetic only, lists ordered
explicitly, text escaped. Markup differs on purpose, so that every rule of the method
is exercised. ``{table}`` stands for a source table.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

ENGINE = {
    "spark": {"agg": "array_join(transform(array_sort(collect_list(named_struct('o', {order}, 'h', {html}))), x -> x.h), '')", "str": "string"},
    "duckdb": {"agg": "string_agg({html}, '' ORDER BY {order})", "str": "varchar"},
}


def _agg(engine: str, html: str, order: str) -> str:
    return ENGINE[engine]["agg"].replace("{order}", order).replace("{html}", html)


def _esc(e: str) -> str:
    return f"replace(replace(replace({e}, '&', '&amp;'), '<', '&lt;'), '>', '&gt;')"


def _page(title: str, body: str, style: str = "") -> str:
    sheet = f"<style>{style}</style>" if style else ""
    return f"concat('<!DOCTYPE html><html><head><title>', {title}, '</title>{sheet}</head><body><nav><a href=\"/\">home</a></nav><article>', {body}, '</article><footer>end</footer></body></html>')"


SEGMENTS = "(SELECT 'AUTOMOBILE' AS seg, 1 AS k UNION ALL SELECT 'BUILDING', 2 UNION ALL SELECT 'FURNITURE', 3 UNION ALL SELECT 'HOUSEHOLD', 4 UNION ALL SELECT 'MACHINERY', 5)"


def _cells(s: str) -> str:
    return f"""SELECT n.n_nationkey, n.n_name, n.n_regionkey, s.seg, s.k, count(c.c_custkey) AS cnt,
 CASE WHEN count(c.c_custkey) = 0 THEN 'no customers at all in this cell of the market'
 ELSE concat('has ', cast(count(c.c_custkey) AS {s}), ' customers, the first of them with key ', cast(min(c.c_custkey) AS {s}), ' in the list') END AS body
 FROM {{nation}} n CROSS JOIN {SEGMENTS} s LEFT JOIN {{customer}} c ON c.c_nationkey = n.n_nationkey AND c.c_mktsegment = s.seg
 GROUP BY n.n_nationkey, n.n_name, n.n_regionkey, s.seg, s.k"""


def r1(engine: str) -> str:
    """Region pages: nation (h2), segment (h3), a paragraph and a line in small print each, all siblings. Only its loneliness keeps a paragraph from being a heading."""
    s = ENGINE[engine]["str"]
    seg = _agg(engine, "concat('<h3>', seg, '</h3><p>', body, '</p><address>', 'as counted by the office of the market at the end of the last year', '</address>')", "k")
    nat = _agg(engine, "concat('<h2>', n_name, '</h2>', inner_html)", "n_nationkey")
    return f"""WITH cells AS ({_cells(s)}), nations AS (SELECT n_nationkey, n_name, n_regionkey, {seg} AS inner_html FROM cells GROUP BY n_nationkey, n_name, n_regionkey)
SELECT cast(r.r_regionkey AS bigint) AS page_id, {_page("r.r_name", "h.body_html")} AS html
FROM {{region}} r JOIN (SELECT n_regionkey, {nat} AS body_html FROM nations GROUP BY n_regionkey) h ON h.n_regionkey = r.r_regionkey"""


def r1_truth(engine: str) -> str:
    """page_id, level, heading, parent of every block of R1."""
    s = ENGINE[engine]["str"]
    return f"""WITH cells AS ({_cells(s)})
SELECT cast(r_regionkey AS bigint) AS page_id, 0 AS level, r_name AS heading, cast(NULL AS {s}) AS parent FROM {{region}} WHERE r_regionkey IN (SELECT n_regionkey FROM {{nation}})
UNION ALL SELECT cast(n_regionkey AS bigint), 1, n_name, r_name FROM {{nation}} JOIN {{region}} ON r_regionkey = n_regionkey
UNION ALL SELECT cast(n_regionkey AS bigint), 2, seg, n_name FROM cells"""


_HINT = "<div style=\"font-size:14px;font-weight:bold\">{}</div><div style=\"font-size:12px\">"


def r2(engine: str) -> str:
    """Type pages: brand, size band, two hints in each band, in styled divisions. Two hints come first, before any brand: the first list seen is the lowest."""
    s = ENGINE[engine]["str"]
    many, cheap = _HINT.format("how many"), _HINT.format("how cheap")
    hints = f"'{many}', 'there are ', cast(cnt AS {s}), ' parts of this brand and kind</div>{cheap}', 'the cheapest is at ', cast(low AS {s}), ' dollars and not less</div>'"
    band = _agg(engine, f"concat('<div style=\"font-size:18px\">sizes from ', cast(band * 10 AS {s}), '</div>', {hints})", "band")
    brand = _agg(engine, "concat('<div style=\"font-size:26px\">', p_brand, '</div>', inner_html)", "p_brand")
    first = f"'{many}one kind of part is kept on each page</div>{cheap}that depends on what is bought</div>'"
    return f"""WITH bands AS (SELECT p_type, p_brand, cast(floor((p_size - 1) / 10.0) AS int) AS band, count(*) AS cnt, cast(floor(min(p_retailprice)) AS int) AS low FROM {{part}} GROUP BY p_type, p_brand, cast(floor((p_size - 1) / 10.0) AS int)),
brands AS (SELECT p_type, p_brand, {band} AS inner_html FROM bands GROUP BY p_type, p_brand),
types AS (SELECT p_type, row_number() OVER (ORDER BY p_type) AS page_id FROM (SELECT DISTINCT p_type FROM {{part}}) q)
SELECT cast(t.page_id AS bigint) AS page_id, {_page("t.p_type", "h.body_html")} AS html
FROM types t JOIN (SELECT p_type, concat({first}, {brand}) AS body_html FROM brands GROUP BY p_type) h ON h.p_type = t.p_type"""


def _r3_pages(engine: str) -> str:
    """Parts with their page: one page for each brand and each lot of 2,000 part keys, so that pages stay small however many parts there are."""
    return """lots AS (SELECT p_partkey, p_size, p_brand, p_type, cast(floor(p_partkey / 2000.0) AS bigint) AS lot FROM {part}),
brands AS (SELECT p_brand, row_number() OVER (ORDER BY p_brand) AS nr FROM (SELECT DISTINCT p_brand FROM {part}) q),
own AS (SELECT l.p_partkey, l.p_size, l.p_brand, l.p_type, cast(1000 * l.lot + b.nr AS bigint) AS page_id FROM lots l JOIN brands b ON b.p_brand = l.p_brand)"""


def r3(engine: str) -> str:
    """Brand pages: a definition list with one dt per type and a dd per part."""
    s = ENGINE[engine]["str"]
    parts = _agg(engine, f"concat('<dd>part ', cast(p_partkey AS {s}), ' of size ', cast(p_size AS {s}), ' is kept in store</dd>')", "p_partkey")
    types = _agg(engine, "concat('<dt>', p_type, '</dt>', inner_html)", "p_type")
    return f"""WITH {_r3_pages(engine)}, types AS (SELECT page_id, p_brand, p_type, {parts} AS inner_html FROM own GROUP BY page_id, p_brand, p_type)
SELECT page_id, {_page("p_brand", f"concat('<dl>', {types}, '</dl>')")} AS html FROM types GROUP BY page_id, p_brand"""


def r3_truth(engine: str) -> str:
    """A page of one type has no list of types."""
    s = ENGINE[engine]["str"]
    return f"""WITH {_r3_pages(engine)}, own_types AS (SELECT DISTINCT page_id, p_brand, p_type FROM own), many AS (SELECT page_id FROM own_types GROUP BY page_id HAVING count(*) > 1)
SELECT DISTINCT page_id, 0 AS level, p_brand AS heading, cast(NULL AS {s}) AS parent FROM own
UNION ALL SELECT page_id, 1, p_type, p_brand FROM own_types WHERE page_id IN (SELECT page_id FROM many)"""


MONTHS = "'Jan.', 'Feb.', 'Mar.', 'Apr.', 'May', 'Jun.', 'Jul.', 'Aug.', 'Sep.', 'Oct.', 'Nov.', 'Dec.'"


def _month(engine: str, e: str) -> str:
    return f"element_at(array({MONTHS}), cast({e} AS int))" if engine == "spark" else f"list_extract([{MONTHS}], cast({e} AS int))"


def _year_months(engine: str) -> str:
    return """SELECT n.n_nationkey, n.n_name, extract(year FROM o.o_orderdate) AS y, extract(month FROM o.o_orderdate) AS m, count(*) AS cnt, min(o.o_orderkey) AS low
 FROM {nation} n JOIN {customer} c ON c.c_nationkey = n.n_nationkey JOIN {orders} o ON o.o_custkey = c.c_custkey GROUP BY n.n_nationkey, n.n_name, extract(year FROM o.o_orderdate), extract(month FROM o.o_orderdate)"""


def r4(engine: str) -> str:
    """Nation pages: years as b under one division, months as b in list items, sentences with inline fragments."""
    s = ENGINE[engine]["str"]
    mid = f"concat(' saw ', cast(cnt AS {s}), ' orders <a href=\"/o\">starting</a> with number ', cast(low AS {s}), ' of the whole book')"
    tail = f"concat(' saw ', cast(cnt AS {s}), ' orders, and more are found in the book of number <a href=\"/o\">', cast(low AS {s}), '</a>')"
    month = _agg(engine, f"concat('<li><b>', {_month(engine, 'm')}, '</b>', CASE WHEN m % 2 = 0 THEN {mid} ELSE {tail} END, '</li>')", "m")
    year = _agg(engine, f"concat('<b>', cast(y AS {s}), '</b><ul>', inner_html, '</ul>')", "y")
    return f"""WITH ym AS ({_year_months(engine)}), years AS (SELECT n_nationkey, n_name, y, {month} AS inner_html FROM ym GROUP BY n_nationkey, n_name, y)
SELECT cast(n_nationkey AS bigint) AS page_id, {_page("n_name", "concat('<div>', body_html, '</div>')")} AS html
FROM (SELECT n_nationkey, n_name, {year} AS body_html FROM years GROUP BY n_nationkey, n_name) h"""


def r4_truth(engine: str) -> str:
    s = ENGINE[engine]["str"]
    return f"""WITH ym AS ({_year_months(engine)})
SELECT DISTINCT cast(n_nationkey AS bigint) AS page_id, 0 AS level, n_name AS heading, cast(NULL AS {s}) AS parent FROM ym
UNION ALL SELECT DISTINCT cast(n_nationkey AS bigint), 1, cast(y AS {s}), n_name FROM ym
UNION ALL SELECT cast(n_nationkey AS bigint), 2, {_month(engine, 'm')}, cast(y AS {s}) FROM ym"""


def r5(engine: str) -> str:
    """As R1 with image headings of one path and style; the heights are 40 and 24."""
    s = ENGINE[engine]["str"]
    seg = _agg(engine, "concat('<img src=\"/s/', lower(seg), '/', lower(n_name), '.png\" height=\"24\"><p>', body, '</p>')", "k")
    nat = _agg(engine, "concat('<img src=\"/n/', lower(n_name), '.png\" height=\"40\">', inner_html)", "n_nationkey")
    return f"""WITH cells AS ({_cells(s)}), nations AS (SELECT n_nationkey, n_name, n_regionkey, {seg} AS inner_html FROM cells GROUP BY n_nationkey, n_name, n_regionkey)
SELECT cast(r.r_regionkey AS bigint) AS page_id, {_page("r.r_name", "h.body_html")} AS html
FROM {{region}} r JOIN (SELECT n_regionkey, {nat} AS body_html FROM nations GROUP BY n_regionkey) h ON h.n_regionkey = r.r_regionkey"""


def r5_truth(engine: str) -> str:
    s = ENGINE[engine]["str"]
    return f"""WITH cells AS ({_cells(s)})
SELECT cast(r_regionkey AS bigint) AS page_id, 0 AS level, r_name AS heading, cast(NULL AS {s}) AS parent FROM {{region}} WHERE r_regionkey IN (SELECT n_regionkey FROM {{nation}})
UNION ALL SELECT cast(n_regionkey AS bigint), 1, concat('/n/', lower(n_name), '.png'), r_name FROM {{nation}} JOIN {{region}} ON r_regionkey = n_regionkey
UNION ALL SELECT cast(n_regionkey AS bigint), 2, concat('/s/', lower(seg), '/', lower(n_name), '.png'), concat('/n/', lower(n_name), '.png') FROM cells"""


def _r6_items(engine: str) -> str:
    """Documents with their page: one page for each source, language and lot of 300 document numbers."""
    return """groups AS (SELECT source, lang, row_number() OVER (ORDER BY source, lang) AS nr FROM (SELECT DISTINCT source, lang FROM {documents}) q),
items AS (SELECT d.doc_id, d.text, d.source, d.lang, cast(1000 * cast(floor(d.doc_id / 300.0) AS bigint) + g.nr AS bigint) AS page_id FROM {documents} d JOIN groups g ON g.source = d.source AND g.lang = d.lang)"""


def r6(engine: str) -> str:
    """Result-list pages: items of different inner structure with nothing in common but their headings, with whole texts."""
    s = ENGINE[engine]["str"]
    head = f"concat('Document number ', cast(doc_id AS {s}))"
    text = _esc("replace(coalesce(text, ''), chr(10), ' ')")
    body = f"CASE WHEN doc_id % 3 = 0 THEN concat('<p>', {text}, ' and so on</p>') WHEN doc_id % 3 = 1 THEN concat('<ul><li>', {text}, ' first</li><li>more of the same</li></ul>') ELSE concat('<img src=\"/d/', cast(doc_id AS {s}), '.jpg\"><p>', {text}, ' below</p>') END"
    items = _agg(engine, f"concat('<div class=\"item\"><span style=\"font-size:20px;color:#003366\">', {head}, '</span>', {body}, '</div>')", "doc_id")
    return f"""WITH {_r6_items(engine)}
SELECT page_id, {_page("concat(source, ' ', lang)", items)} AS html FROM items GROUP BY page_id, source, lang"""


def r6_truth(engine: str) -> str:
    s = ENGINE[engine]["str"]
    return f"""WITH {_r6_items(engine)}
SELECT DISTINCT page_id, 0 AS level, concat(source, ' ', lang) AS heading, cast(NULL AS {s}) AS parent FROM items
UNION ALL SELECT page_id, 1, concat('Document number ', cast(doc_id AS {s})), concat(source, ' ', lang) FROM items WHERE page_id IN (SELECT page_id FROM items GROUP BY page_id HAVING count(*) > 1)"""


def r7(engine: str) -> str:
    """Brand-group pages: brand (h2), band (h3), type (h4); types of the first band stand right under the brand."""
    s = ENGINE[engine]["str"]
    typ = _agg(engine, f"concat('<h4>', p_type, '</h4><p>has ', cast(cnt AS {s}), ' parts in this band of sizes, all of them in stock</p>')", "p_type")
    band = _agg(engine, f"concat(CASE WHEN band = 0 THEN '' ELSE concat('<h3>band ', cast(band AS {s}), '</h3>') END, inner_html)", "band")
    brand = _agg(engine, "concat('<h2>', p_brand, '</h2>', brand_html)", "p_brand")
    return f"""WITH cells AS (SELECT p_brand, cast(floor((p_size - 1) / 10.0) AS int) AS band, p_type, count(*) AS cnt FROM {{part}} GROUP BY p_brand, cast(floor((p_size - 1) / 10.0) AS int), p_type),
bands AS (SELECT p_brand, band, {typ} AS inner_html FROM cells GROUP BY p_brand, band),
brands AS (SELECT p_brand, {band} AS brand_html FROM bands GROUP BY p_brand),
numbered AS (SELECT p_brand, brand_html, cast(floor((row_number() OVER (ORDER BY p_brand) - 1) / 5.0) AS bigint) AS page_id FROM brands)
SELECT page_id, {_page(f"concat('Group ', cast(page_id AS {s}))", "body_html")} AS html FROM (SELECT page_id, {brand} AS body_html FROM numbered GROUP BY page_id) h"""


def r8(engine: str) -> str:
    """Conversation pages: numbered turns, repeated role labels, bold paragraphs, heading tags used for metadata."""
    s = ENGINE[engine]["str"]
    text = _esc("replace(coalesce(text, ''), chr(10), ' ')")
    turn = _agg(engine, f"concat('<strong>Turn ', cast(turn AS {s}), '</strong><em>', role, '</em><p>', {text}, ' ...</p><p><b>', {text}, '</b></p>')", "turn")
    return f"""SELECT cast(conv_id AS bigint) AS page_id, {_page(f"concat('Conversation ', cast(conv_id AS {s}))", f"concat('<h5>source conversation ', cast(conv_id AS {s}), '</h5><h6>number of turns ', cast(n AS {s}), '</h6>', body_html)")} AS html
FROM (SELECT conv_id, count(*) AS n, {turn} AS body_html FROM {{conversations}} GROUP BY conv_id) h"""




SETS = {"r1": r1, "r2": r2, "r3": r3, "r4": r4, "r5": r5, "r6": r6, "r7": r7, "r8": r8}


def r2_truth(engine: str) -> str:
    s = ENGINE[engine]["str"]
    return f"""WITH types AS (SELECT p_type, row_number() OVER (ORDER BY p_type) AS page_id FROM (SELECT DISTINCT p_type FROM {{part}}) q),
bands AS (SELECT DISTINCT t.page_id, p.p_type, p.p_brand, cast(floor((p.p_size - 1) / 10.0) AS int) AS band FROM {{part}} p JOIN types t ON t.p_type = p.p_type)
SELECT cast(page_id AS bigint) AS page_id, 0 AS level, p_type AS heading, cast(NULL AS {s}) AS parent FROM types
UNION ALL SELECT DISTINCT cast(page_id AS bigint), 1, p_brand, p_type FROM bands
UNION ALL SELECT cast(page_id AS bigint), 2, concat('sizes from ', cast(band * 10 AS {s})), p_brand FROM bands
UNION ALL SELECT cast(page_id AS bigint), 3, h.hint, concat('sizes from ', cast(band * 10 AS {s})) FROM bands CROSS JOIN (SELECT 'how many' AS hint UNION ALL SELECT 'how cheap') h
UNION ALL SELECT cast(page_id AS bigint), 3, h.hint, p_type FROM types CROSS JOIN (SELECT 'how many' AS hint UNION ALL SELECT 'how cheap') h"""


def r7_truth(engine: str) -> str:
    s = ENGINE[engine]["str"]
    return f"""WITH brands AS (SELECT p_brand, cast(floor((row_number() OVER (ORDER BY p_brand) - 1) / 5.0) AS bigint) AS page_id FROM (SELECT DISTINCT p_brand FROM {{part}}) q),
cells AS (SELECT DISTINCT b.page_id, p.p_brand, cast(floor((p.p_size - 1) / 10.0) AS int) AS band, p.p_type FROM {{part}} p JOIN brands b ON b.p_brand = p.p_brand)
SELECT DISTINCT page_id, 0 AS level, concat('Group ', cast(page_id AS {s})) AS heading, cast(NULL AS {s}) AS parent FROM brands
UNION ALL SELECT page_id, 1, p_brand, concat('Group ', cast(page_id AS {s})) FROM brands
UNION ALL SELECT DISTINCT page_id, 2, concat('band ', cast(band AS {s})), p_brand FROM cells WHERE band > 0
UNION ALL SELECT page_id, 3, p_type, CASE WHEN band = 0 THEN p_brand ELSE concat('band ', cast(band AS {s})) END FROM cells"""


def r8_truth(engine: str) -> str:
    s = ENGINE[engine]["str"]
    return f"""SELECT DISTINCT cast(conv_id AS bigint) AS page_id, 0 AS level, concat('Conversation ', cast(conv_id AS {s})) AS heading, cast(NULL AS {s}) AS parent FROM {{conversations}}
UNION ALL SELECT cast(conv_id AS bigint), 1, concat('Turn ', cast(turn AS {s})), concat('Conversation ', cast(conv_id AS {s})) FROM {{conversations}} WHERE conv_id IN (SELECT conv_id FROM {{conversations}} GROUP BY conv_id HAVING count(*) > 1)"""


TRUTHS = {"r1": r1_truth, "r2": r2_truth, "r3": r3_truth, "r4": r4_truth, "r5": r5_truth, "r6": r6_truth, "r7": r7_truth, "r8": r8_truth}
TABLES = ("region", "nation", "customer", "part", "orders", "documents", "conversations")


def _run(spark: SparkSession, sf_dir: str, sql: str) -> DataFrame:
    used = {t: spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in TABLES if "{" + t + "}" in sql}
    return spark.sql(sql, **used)


def pages(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """page_id, html of one rendered set."""
    return _run(spark, sf_dir, SETS[name]("spark"))


def truth(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """page_id, level, heading, parent of every block of a set that has them in SQL."""
    return _run(spark, sf_dir, TRUTHS[name]("spark"))


#: Page ids of the sets do not meet when this times the set's number is added.
APART = 1_000_000_000_000


def all_pages(spark: SparkSession, sf_dir: str, names: tuple[str, ...] = tuple(SETS)) -> DataFrame:
    """page_id, html of several sets in one table."""
    return _together(names, lambda name: pages(spark, sf_dir, name))


def all_truth(spark: SparkSession, sf_dir: str, names: tuple[str, ...] = tuple(SETS)) -> DataFrame:
    return _together(names, lambda name: truth(spark, sf_dir, name))


def _together(names: tuple[str, ...], one: Callable[[str], DataFrame]) -> DataFrame:
    out = None
    for k, name in enumerate(names):
        df = one(name).withColumn("page_id", F.col("page_id") + k * APART)
        out = df if out is None else out.unionByName(df)
    return out


def set_of(page_id: Column, names: tuple[str, ...] = tuple(SETS)) -> Column:
    """Name of the set a page of such a table comes from."""
    return F.element_at(F.array(*map(F.lit, names)), (F.floor(page_id / APART) + 1).cast("int"))


def truth_ranges(nodes: DataFrame, truth: DataFrame) -> DataFrame:
    """page_id, block, level, hs, he, bs, be of the true blocks, from the relational truth and parsed leaves alone.

    A leaf that reads like a true heading of its page is one; a block goes on to the next
    heading of its own or an upper level.
    """
    leaves = nodes.where("kind <> 'e'").select("page_id", "pre", "text", "raw_start", "raw_end")
    ends = leaves.groupBy("page_id").agg(F.max("raw_end").alias("last"))
    want = truth.where("level > 0").groupBy("page_id", F.col("heading").alias("text")).agg(F.min("level").alias("level"))
    heads = leaves.join(want, ["page_id", "text"])
    after = Window.partitionBy("page_id").orderBy("pre").rowsBetween(1, Window.unboundedFollowing)
    stops = F.array(*[F.min(F.when(F.col("level") <= k, F.col("raw_start"))).over(after) for k in (1, 2, 3)])
    heads = heads.withColumn("stop", F.element_at(stops, F.col("level")))
    return heads.join(ends, "page_id").select("page_id", F.col("pre").alias("block"), "level", F.col("raw_start").alias("hs"), F.col("raw_end").alias("he"), F.col("raw_start").alias("bs"), F.coalesce("stop", "last").alias("be"))


def duckdb_sql(sql: str) -> str:
    """The same text over DuckDB's tables."""
    for t in TABLES:
        sql = sql.replace("{" + t + "}", t)
    return sql
