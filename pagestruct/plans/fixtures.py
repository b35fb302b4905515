"""Truth and extraction tables with planted errors, in SQL for both engines.

Fifty pages of thirty blocks, under one another up to four deep; which blocks are missing,
shifted, doubled or given alternatives and transitions follows from the remainders of
block and page.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_BASE = """SELECT n.n_regionkey + 5 * j.j AS page_id, 1 + 6 * n.i + k.k AS block_id, CASE k.k WHEN 0 THEN 0 WHEN 3 THEN 3 + 6 * n.i WHEN 4 THEN 4 + 6 * n.i WHEN 5 THEN 2 + 6 * n.i ELSE 1 + 6 * n.i END AS parent, CASE WHEN k.k = 0 THEN 1 ELSE 2 END AS level
FROM (SELECT n_regionkey, row_number() OVER (PARTITION BY n_regionkey ORDER BY n_nationkey) - 1 AS i FROM {nation}) n
CROSS JOIN (SELECT 0 AS k UNION ALL SELECT 1 UNION ALL SELECT 2 UNION ALL SELECT 3 UNION ALL SELECT 4 UNION ALL SELECT 5) k
CROSS JOIN (SELECT 0 AS j UNION ALL SELECT 1 UNION ALL SELECT 2 UNION ALL SELECT 3 UNION ALL SELECT 4 UNION ALL SELECT 5 UNION ALL SELECT 6 UNION ALL SELECT 7 UNION ALL SELECT 8 UNION ALL SELECT 9) j"""
_RANGED = f"""SELECT page_id, block_id, parent, level, block_id + page_id AS z, 100 * block_id AS hs, 100 * block_id + 10 + level AS he, 100 * block_id AS bs, 100 * block_id + CASE WHEN level = 1 THEN 600 ELSE 100 END AS be FROM ({_BASE}) b"""
TRUTH = f"SELECT CAST(page_id AS BIGINT) AS page_id, CAST(block_id AS INT) AS block_id, CAST(parent AS INT) AS parent, CAST(level AS INT) AS level, CAST(hs AS INT) AS hs, CAST(he AS INT) AS he, CAST(bs AS INT) AS bs, CAST(be AS INT) AS be, z % 13 = 0 AS alt, z % 17 = 0 AS trans FROM ({_RANGED}) r WHERE page_id <> 3"
EXTRACTED = f"""SELECT CAST(page_id AS BIGINT) AS page_id, CAST(block_id AS INT) AS item, CAST(parent AS INT) AS parent, CAST(level AS INT) AS level, CAST(hs + CASE WHEN z % 11 = 0 THEN 1 ELSE 0 END AS INT) AS hs, CAST(he AS INT) AS he, CAST(bs AS INT) AS bs, CAST(be - CASE WHEN z % 17 = 0 OR z % 19 = 0 THEN 1 ELSE 0 END AS INT) AS be FROM ({_RANGED}) r WHERE z % 7 <> 0 AND page_id % 5 <> 4
UNION ALL SELECT CAST(page_id AS BIGINT), CAST(block_id + 1000 AS INT), CAST(parent AS INT), CAST(level AS INT), CAST(hs + 20 AS INT), CAST(he + 20 AS INT), CAST(bs + 50 AS INT), CAST(be + 50 AS INT) FROM ({_RANGED}) r WHERE z % 26 = 0 AND page_id % 5 <> 4
UNION ALL SELECT DISTINCT CAST(page_id AS BIGINT), 999, 0, 1, 90000, 90010, 90000, 90100 FROM ({_RANGED}) r WHERE page_id % 5 <> 4"""


def _sql(spark: SparkSession, sf_dir: str, text: str) -> DataFrame:
    return spark.sql(text, nation=spark.read.parquet(f"{sf_dir}/nation.parquet"))


def _range(s: str, e: str):
    return F.array(F.struct(F.col(s).alias("s"), F.col(e).alias("e")))


def truth_headings(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One row for each heading of a block; some blocks have two."""
    t = _sql(spark, sf_dir, TRUTH)
    none = F.array().cast("array<struct<s:int,e:int>>")
    first = t.select("page_id", F.col("block_id").alias("block"), _range("hs", "he").alias("ranges"), none.alias("transitions"))
    other = t.where("alt").select("page_id", "block_id", (F.col("hs") + 20).alias("hs"), (F.col("he") + 20).alias("he"))
    return first.unionByName(other.select("page_id", F.col("block_id").alias("block"), _range("hs", "he").alias("ranges"), none.alias("transitions")))


def truth_blocks(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = _sql(spark, sf_dir, TRUTH)
    z = F.when(F.col("trans"), F.array(F.struct((F.col("be") - 1).alias("s"), F.col("be").alias("e")))).otherwise(F.array().cast("array<struct<s:int,e:int>>"))
    return t.select("page_id", F.col("block_id").alias("block"), _range("bs", "be").alias("ranges"), z.alias("transitions"))


def extracted(spark: SparkSession, sf_dir: str, what: str) -> DataFrame:
    s, e = ("hs", "he") if what == "headings" else ("bs", "be")
    return _sql(spark, sf_dir, EXTRACTED).select("page_id", "item", _range(s, e).alias("ranges"))


def hierarchy(spark: SparkSession, sf_dir: str, which: str) -> DataFrame:
    if which == "truth":
        return _sql(spark, sf_dir, TRUTH).select("page_id", F.col("block_id").alias("id"), "parent")
    return _sql(spark, sf_dir, EXTRACTED).select("page_id", F.col("item").alias("id"), "parent")


_T, _E = TRUTH.replace("{nation}", "nation"), EXTRACTED.replace("{nation}", "nation")
#: matched headings and blocks in DuckDB: page_id, block_id, item
MATCH_H = f"""WITH t AS ({_T}), e AS ({_E}), heads AS (SELECT page_id, block_id, hs, he FROM t UNION ALL SELECT page_id, block_id, hs + 20, he + 20 FROM t WHERE alt),
mh AS (SELECT e.page_id, h.block_id, min(e.item) AS item FROM e JOIN heads h ON e.page_id = h.page_id AND e.hs = h.hs AND e.he = h.he GROUP BY e.page_id, h.block_id),
mb AS (SELECT e.page_id, t.block_id, min(e.item) AS item FROM e JOIN t ON e.page_id = t.page_id AND e.bs = t.bs AND (e.be = t.be OR (t.trans AND e.be = t.be - 1)) GROUP BY e.page_id, t.block_id)"""


def prf_sql(matched: str) -> str:
    """Per-page counts, p and r in DuckDB, as further CTEs."""
    return f"""{MATCH_H}, ne AS (SELECT page_id, count(DISTINCT item) AS n_extracted FROM e GROUP BY page_id), nt AS (SELECT page_id, count(DISTINCT block_id) AS n_true FROM t GROUP BY page_id), nc AS (SELECT page_id, count(*) AS n_correct FROM {matched} GROUP BY page_id),
prf AS (SELECT coalesce(ne.page_id, nt.page_id) AS page_id, coalesce(n_extracted, 0) AS n_extracted, coalesce(n_true, 0) AS n_true, coalesce(n_correct, 0) AS n_correct, coalesce(n_correct, 0) / n_extracted AS p, coalesce(n_correct, 0) / n_true AS r
FROM ne FULL JOIN nt ON ne.page_id = nt.page_id LEFT JOIN nc ON nc.page_id = coalesce(ne.page_id, nt.page_id))"""
