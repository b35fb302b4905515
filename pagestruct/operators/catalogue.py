"""Named relational queries. ``{table}`` in a text stands for a source table.

Most texts run unchanged in Spark SQL and DuckDB; where the dialects differ both are
given, and where a physical strategy is the point the Spark side is a DataFrame plan.
"""

from __future__ import annotations

import re
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}
_TABLE = re.compile(r"\{(\w+)\}")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def sql(name: str, text: str, duckdb: str | None = None, spark: str | None = None) -> None:
    """Register one text for both engines, or one for each."""
    here = spark or text

    def run(session: SparkSession, sf_dir: str) -> DataFrame:
        return session.sql(here, **{t: table(session, sf_dir, t) for t in set(_TABLE.findall(here))})

    QUERIES[name] = run
    ORACLES[name] = _TABLE.sub(r"\1", duckdb or text)


def plan(name: str, oracle: str | None = None) -> Callable[[Query], Query]:
    """Register a DataFrame plan with its SQL."""

    def add(fn: Query) -> Query:
        QUERIES[name] = fn
        if oracle:
            ORACLES[name] = oracle
        return fn

    return add


# --- joins -----------------------------------------------------------------------------------------------------------
@plan("j_inner_broadcast", "SELECT n_name, r_name FROM nation JOIN region ON n_regionkey = r_regionkey")
def _(spark, d):
    return table(spark, d, "nation").join(F.broadcast(table(spark, d, "region")), F.col("n_regionkey") == F.col("r_regionkey")).select("n_name", "r_name")


@plan("j_smj_hint", "SELECT c_custkey, count(o_orderkey) AS n FROM customer JOIN orders ON o_custkey = c_custkey GROUP BY c_custkey")
def _(spark, d):
    c, o = table(spark, d, "customer").select("c_custkey"), table(spark, d, "orders").select("o_orderkey", "o_custkey")
    return c.hint("merge").join(o, F.col("o_custkey") == F.col("c_custkey")).groupBy("c_custkey").agg(F.count("o_orderkey").alias("n"))


@plan("j_shuffle_hash", "SELECT o_orderpriority, count(*) AS n FROM orders JOIN lineitem ON l_orderkey = o_orderkey GROUP BY o_orderpriority")
def _(spark, d):
    o, x = table(spark, d, "orders").select("o_orderkey", "o_orderpriority"), table(spark, d, "lineitem").select("l_orderkey")
    return x.join(o.hint("shuffle_hash"), F.col("l_orderkey") == F.col("o_orderkey")).groupBy("o_orderpriority").agg(F.count(F.lit(1)).alias("n"))


@plan("j_nested_loop", "SELECT r_name, count(*) AS n FROM region JOIN nation ON n_regionkey < r_regionkey GROUP BY r_name")
def _(spark, d):
    return table(spark, d, "region").join(F.broadcast(table(spark, d, "nation")), F.col("n_regionkey") < F.col("r_regionkey")).groupBy("r_name").agg(F.count(F.lit(1)).alias("n"))


@plan("j_cross_params", "SELECT th, count_if(p_size / 50.0 > th) AS n FROM part CROSS JOIN (SELECT 0.1 AS th UNION ALL SELECT 0.3 UNION ALL SELECT 0.7) q GROUP BY th")
def _(spark, d):
    grid = spark.createDataFrame([(0.1,), (0.3,), (0.7,)], "th double")
    return table(spark, d, "part").crossJoin(F.broadcast(grid)).groupBy("th").agg(F.count_if(F.col("p_size") / 50.0 > F.col("th")).alias("n"))


sql("j_left", "SELECT c_custkey, count(o_orderkey) AS n FROM {customer} LEFT JOIN {orders} ON o_custkey = c_custkey GROUP BY c_custkey")
sql("j_right", "SELECT c_custkey, count(o_orderkey) AS n FROM {orders} RIGHT JOIN {customer} ON o_custkey = c_custkey GROUP BY c_custkey")
sql("j_full", "SELECT coalesce(c.n_key, s.n_key) AS n_key, c.n AS customers, s.n AS suppliers FROM (SELECT c_nationkey AS n_key, count(*) AS n FROM {customer} WHERE c_nationkey < 15 GROUP BY c_nationkey) c FULL JOIN (SELECT s_nationkey AS n_key, count(*) AS n FROM {supplier} WHERE s_nationkey > 5 GROUP BY s_nationkey) s ON c.n_key = s.n_key")
sql("j_semi", "SELECT c_custkey FROM {customer} c WHERE EXISTS (SELECT 1 FROM {orders} o WHERE o.o_custkey = c.c_custkey AND o.o_totalprice > 200000)")
sql("j_anti", "SELECT c_custkey FROM {customer} c WHERE NOT EXISTS (SELECT 1 FROM {orders} o WHERE o.o_custkey = c.c_custkey)")
sql("j_price_band", "SELECT b.lo, count(*) AS n FROM {part} p JOIN (SELECT 900 AS lo, 1000 AS hi UNION ALL SELECT 1000, 1200 UNION ALL SELECT 1200, 2000) b ON p.p_retailprice >= b.lo AND p.p_retailprice < b.hi GROUP BY b.lo")
sql("j_range_containment", "SELECT a.p_brand, count(*) AS n FROM (SELECT p_brand, min(p_size) AS lo, max(p_size) AS hi FROM {part} GROUP BY p_brand) a JOIN {part} b ON a.p_brand = b.p_brand AND b.p_size > a.lo AND b.p_size < a.hi GROUP BY a.p_brand")
sql("j_interval_events", "SELECT a.user_id, count(*) AS n FROM {events} a JOIN {events} b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR GROUP BY a.user_id")


@plan("j_asof_snapshot", "SELECT p.page_id, (SELECT e.event_id FROM events e WHERE e.user_id = p.page_id % 50 ORDER BY abs(epoch_us(e.ts) - epoch_us(TIMESTAMP '2024-01-15 00:00:00')), e.event_id LIMIT 1) AS event_id FROM pages p")
def _(spark, d):
    """Nearest fetch of each page: reduce the log to one row per key before the join."""
    gap = F.abs(F.unix_micros(F.col("ts").cast("timestamp")) - F.unix_micros(F.lit("2024-01-15 00:00:00").cast("timestamp")))
    best = table(spark, d, "events").groupBy("user_id").agg(F.min(F.struct(gap.alias("g"), "event_id")).alias("b")).select("user_id", F.col("b.event_id").alias("event_id"))
    return table(spark, d, "pages").select("page_id", (F.col("page_id") % 50).alias("user_id")).join(best, "user_id", "left").select("page_id", "event_id")


sql("j_lateral_topk", "SELECT n.n_nationkey, c.c_custkey, c.rk FROM {nation} n JOIN (SELECT c_nationkey, c_custkey, row_number() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) AS rk FROM {customer}) c ON c.c_nationkey = n.n_nationkey AND c.rk <= 3")

# --- aggregation ------------------------------------------------------------------------------------------------------
sql("g_hash_agg", "SELECT l_returnflag, l_linestatus, count(*) AS n, round(sum(l_quantity), 2) AS sum_qty, round(sum(l_extendedprice), 2) AS sum_price, round(avg(l_discount), 6) AS avg_disc FROM {lineitem} WHERE l_shipdate <= TIMESTAMP '1998-09-02 00:00:00' GROUP BY l_returnflag, l_linestatus")
sql("g_distinct", "SELECT o_orderpriority, count(DISTINCT o_custkey) AS custs, count(DISTINCT o_orderstatus) AS stats FROM {orders} GROUP BY o_orderpriority")
sql("g_having", "SELECT o_custkey, count(*) AS n FROM {orders} GROUP BY o_custkey HAVING count(*) > 12")
sql("g_percentile_median", "SELECT p_brand, round(median(p_retailprice), 4) AS med, round({pct}, 4) AS p90 FROM part GROUP BY p_brand".replace("{pct}", "quantile_cont(p_retailprice, 0.9)").replace("FROM part", "FROM {part}"), spark="SELECT p_brand, round(median(p_retailprice), 4) AS med, round(percentile(p_retailprice, 0.9), 4) AS p90 FROM {part} GROUP BY p_brand")
sql("g_collect_sorted", "SELECT n_regionkey, string_agg(n_name, ',' ORDER BY n_name) AS names FROM {nation} GROUP BY n_regionkey", spark="SELECT n_regionkey, array_join(sort_array(collect_list(n_name)), ',') AS names FROM {nation} GROUP BY n_regionkey")
sql("g_listagg", "SELECT s_nationkey, string_agg(s_name, ';' ORDER BY s_name) AS names FROM {supplier} GROUP BY s_nationkey", spark="SELECT s_nationkey, listagg(s_name, ';') WITHIN GROUP (ORDER BY s_name) AS names FROM {supplier} GROUP BY s_nationkey")


@plan("g_max_by", "SELECT c_nationkey, arg_max(c_custkey, c_acctbal) AS rich, arg_min(c_custkey, c_acctbal) AS poor FROM customer GROUP BY c_nationkey")
def _(spark, d):
    """Of equal balances the first in the table counts, as where the SQL reads it row by row; rows without key or balance do not count."""
    c = table(spark, d, "customer").select("c_nationkey", "c_custkey", F.when(F.col("c_custkey").isNotNull(), F.col("c_acctbal")).alias("bal"), F.struct("_metadata.file_path", "_metadata.row_index").alias("place"))
    ends = c.groupBy(F.col("c_nationkey").alias("of")).agg(F.max("bal").alias("hi"), F.min("bal").alias("lo"))
    first = lambda end: F.min_by("c_custkey", F.when(F.col("bal") == F.col(end), F.col("place")))
    return c.join(F.broadcast(ends), F.col("c_nationkey").eqNullSafe(F.col("of"))).groupBy("c_nationkey").agg(first("hi").alias("rich"), first("lo").alias("poor"))


sql("g_bool_and_or", "SELECT p_brand, bool_and(p_size > 2) AS every_big, bool_or(p_size > 48) AS any_huge FROM {part} GROUP BY p_brand")
sql("g_filter_clause", "SELECT o_orderstatus, count(*) FILTER (WHERE o_totalprice > 100000) AS big, count(*) AS n FROM {orders} GROUP BY o_orderstatus")
sql("g_stats_corr", "SELECT round(stddev_samp(l_quantity), 4) AS sd, round(var_pop(l_discount), 6) AS vp, round(corr(l_quantity, l_extendedprice), 4) AS co, round(covar_pop(l_quantity, l_tax), 4) AS cv FROM {lineitem}")
sql("g_rollup", "SELECT p_brand, p_type, count(*) AS n FROM {part} GROUP BY ROLLUP (p_brand, p_type)")
sql("g_cube", "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM {orders} GROUP BY CUBE (o_orderstatus, o_orderpriority)")
sql("g_grouping_sets", "SELECT o_orderstatus, o_orderpriority, count(*) AS n, CAST(grouping(o_orderstatus) AS INT) AS g FROM {orders} GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority), ())")


@plan("g_pivot", "SELECT p_brand, count_if(p_size <= 20) AS small, count_if(p_size > 20) AS large FROM part GROUP BY p_brand")
def _(spark, d):
    p = table(spark, d, "part").select("p_brand", F.when(F.col("p_size") <= 20, "small").otherwise("large").alias("band"))
    return p.groupBy("p_brand").pivot("band", ["small", "large"]).agg(F.count(F.lit(1))).select("p_brand", F.coalesce("small", F.lit(0)).alias("small"), F.coalesce("large", F.lit(0)).alias("large"))


@plan("g_unpivot", "SELECT s_suppkey, 'nation' AS what, CAST(s_nationkey AS BIGINT) AS v FROM supplier UNION ALL SELECT s_suppkey, 'key', CAST(s_suppkey AS BIGINT) FROM supplier")
def _(spark, d):
    s = table(spark, d, "supplier").select("s_suppkey", F.col("s_nationkey").cast("long").alias("nation"), F.col("s_suppkey").cast("long").alias("key"))
    return s.unpivot("s_suppkey", ["nation", "key"], "what", "v")


@plan("g_approx_distinct", "SELECT o_orderstatus, count(DISTINCT o_custkey) AS custs, TRUE AS near FROM orders GROUP BY o_orderstatus")
def _(spark, d):
    """The sketch's count lies within five of its standard errors of the exact one."""
    exact = F.count_distinct("o_custkey")
    return table(spark, d, "orders").groupBy("o_orderstatus").agg(exact.alias("custs"), (F.abs(F.approx_count_distinct("o_custkey", 0.02) - exact) <= 0.1 * exact).alias("near"))


# --- windows ----------------------------------------------------------------------------------------------------------
sql("n_row_rank_dense", "SELECT p_partkey, row_number() OVER w AS rn, rank() OVER v AS rk, dense_rank() OVER v AS dr FROM {part} WINDOW w AS (PARTITION BY p_brand ORDER BY p_size, p_partkey), v AS (PARTITION BY p_brand ORDER BY p_size)")
sql("n_ntile_percent_cume", "SELECT c_custkey, ntile(4) OVER w AS q, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd FROM {customer} WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey)")
sql("n_lag_lead", "SELECT conv_id, turn, lag(role) OVER w AS before, lead(role) OVER w AS after FROM {conversations} WINDOW w AS (PARTITION BY conv_id ORDER BY turn)")
sql("n_first_last_nth", "SELECT conv_id, turn, first_value(role) OVER w AS f, last_value(role) OVER w AS l, nth_value(role, 2) OVER w AS s FROM {conversations} WINDOW w AS (PARTITION BY conv_id ORDER BY turn ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
sql("n_running_rows", "SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS so_far FROM {orders}")
sql("n_range_time", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL '1' HOUR PRECEDING AND CURRENT ROW) AS recent FROM {events}")
sql("n_moving_avg", "SELECT event_id, round(avg(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 4) AS ma FROM {events}")
sql("n_ignore_nulls", "SELECT event_id, last_value(CASE WHEN event_type = 'click' THEN event_id END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS last_click FROM {events}", spark="SELECT event_id, last_value(CASE WHEN event_type = 'click' THEN event_id END) IGNORE NULLS OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS last_click FROM {events}")

# --- sorts and limits, set operations ---------------------------------------------------------------------------------
sql("t_global_topk", "SELECT l_orderkey, l_linenumber, l_extendedprice FROM {lineitem} ORDER BY l_extendedprice DESC, l_orderkey, l_linenumber LIMIT 50")
sql("t_limit_offset", "SELECT p_partkey, p_retailprice FROM {part} ORDER BY p_retailprice, p_partkey LIMIT 20 OFFSET 10")


@plan("t_group_topk", "SELECT p_brand, p_partkey FROM (SELECT p_brand, p_partkey, row_number() OVER (PARTITION BY p_brand ORDER BY p_retailprice DESC, p_partkey) AS k FROM part) WHERE k <= 3")
def _(spark, d):
    """Spark keeps only three rows per group before the shuffle (group limit)."""
    k = F.row_number().over(Window.partitionBy("p_brand").orderBy(F.desc("p_retailprice"), "p_partkey"))
    return table(spark, d, "part").select("p_brand", "p_partkey", "p_retailprice").withColumn("k", k).where("k <= 3").select("p_brand", "p_partkey")


sql("t_sort_nulls", "SELECT x, row_number() OVER (ORDER BY x ASC NULLS LAST, c_custkey) AS k FROM (SELECT CASE WHEN c_nationkey % 3 = 0 THEN NULL ELSE c_nationkey END AS x, c_custkey FROM {customer})")
sql("s_union_all", "SELECT c_nationkey AS k FROM {customer} UNION ALL SELECT s_nationkey FROM {supplier}")
sql("s_intersect", "SELECT c_nationkey AS k FROM {customer} INTERSECT SELECT s_nationkey FROM {supplier}")
sql("s_intersect_all", "SELECT c_nationkey AS k FROM {customer} INTERSECT ALL SELECT s_nationkey FROM {supplier}")
sql("s_except", "SELECT n_nationkey AS k FROM {nation} EXCEPT SELECT s_nationkey FROM {supplier}")
sql("s_except_all", "SELECT c_nationkey AS k FROM {customer} EXCEPT ALL SELECT s_nationkey FROM {supplier}")


@plan("s_union_by_name", "SELECT n_name AS name, n_nationkey AS k FROM nation UNION ALL SELECT r_name, r_regionkey FROM region")
def _(spark, d):
    return table(spark, d, "nation").select(F.col("n_nationkey").alias("k"), F.col("n_name").alias("name")).unionByName(table(spark, d, "region").select(F.col("r_name").alias("name"), F.col("r_regionkey").alias("k")))


@plan("s_drop_duplicates", "SELECT DISTINCT lang, source FROM documents")
def _(spark, d):
    return table(spark, d, "documents").select("lang", "source").dropDuplicates(["lang", "source"])


# --- predicates, strings, numbers, dates ------------------------------------------------------------------------------
sql("p_filter_host", "SELECT page_id FROM {pages} WHERE url LIKE 'https://%example.org%'")
sql("p_case_null", "SELECT c_custkey, CASE WHEN c_acctbal < 0 THEN 'debt' WHEN c_acctbal < 5000 THEN 'some' ELSE 'rich' END AS band, nullif(c_mktsegment, 'BUILDING') AS seg, coalesce(nullif(c_nationkey, 0), -1) AS nk FROM {customer}")
sql("p_like_rlike_in_between", "SELECT p_partkey FROM {part} WHERE p_size BETWEEN 10 AND 20 AND p_type IN ('PROMO', 'ECONOMY', 'LARGE') AND p_brand LIKE 'Brand#1%' AND regexp_matches(p_brand, '[0-9]$')", spark="SELECT p_partkey FROM {part} WHERE p_size BETWEEN 10 AND 20 AND p_type IN ('PROMO', 'ECONOMY', 'LARGE') AND p_brand LIKE 'Brand#1%' AND p_brand RLIKE '[0-9]$'")
sql("f_tokenise_html", "SELECT page_id, CAST(len(regexp_extract_all(html, '<p>')) AS BIGINT) AS p_starts, CAST(len(regexp_extract_all(html, '</p>')) AS BIGINT) AS p_ends, CAST(len(regexp_extract_all(html, '<b>')) AS BIGINT) AS b_starts FROM {pages}", spark="SELECT page_id, CAST(regexp_count(html, '<p>') AS BIGINT) AS p_starts, CAST(regexp_count(html, '</p>') AS BIGINT) AS p_ends, CAST(regexp_count(html, '<b>') AS BIGINT) AS b_starts FROM {pages}")
sql("f_char_vs_byte_len", "SELECT doc_id, CAST(length(text) AS BIGINT) AS chars, CAST(strlen(text) AS BIGINT) AS bytes FROM {documents}", spark="SELECT doc_id, CAST(char_length(text) AS BIGINT) AS chars, CAST(octet_length(text) AS BIGINT) AS bytes FROM {documents}")
sql("f_url_parts", "SELECT page_id, regexp_extract(url, '^([a-z]+)://', 1) AS scheme, regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) AS host, regexp_extract(url, '^[a-z]+://[^/?#]+([^?#]*)', 1) AS path FROM {pages}")
sql("f_string_misc", "SELECT p_partkey, upper(p_name) AS u, substring(p_name, 2, 5) AS s, replace(p_name, 'a', 'A') AS r, lpad(CAST(p_partkey AS VARCHAR), 8, '0') AS l, reverse(p_brand) AS rv, trim(concat('  ', p_type, ' ')) AS t FROM {part}", spark="SELECT p_partkey, upper(p_name) AS u, substring(p_name, 2, 5) AS s, replace(p_name, 'a', 'A') AS r, lpad(CAST(p_partkey AS STRING), 8, '0') AS l, reverse(p_brand) AS rv, trim(concat('  ', p_type, ' ')) AS t FROM {part}")
sql("f_levenshtein", "SELECT a.n_name AS a, b.n_name AS b, CAST(levenshtein(a.n_name, b.n_name) AS BIGINT) AS d FROM {nation} a JOIN {nation} b ON a.n_regionkey = b.n_regionkey AND a.n_nationkey < b.n_nationkey")
sql("f_regexp", "SELECT doc_id, regexp_extract(text, '([0-9]+)', 1) AS first_number, regexp_replace(text, '[aeiou]', '*', 'g') AS masked FROM {documents}", spark="SELECT doc_id, regexp_extract(text, '([0-9]+)', 1) AS first_number, regexp_replace(text, '[aeiou]', '*') AS masked FROM {documents}")
sql("f_date_trunc_diff", "SELECT o_orderkey, CAST(date_trunc('month', o_orderdate) AS DATE) AS m, CAST(date_diff('day', CAST(o_orderdate AS DATE), DATE '1999-01-01') AS BIGINT) AS days, CAST(extract(quarter FROM o_orderdate) AS BIGINT) AS q FROM {orders}", spark="SELECT o_orderkey, CAST(date_trunc('month', o_orderdate) AS DATE) AS m, CAST(datediff(DATE'1999-01-01', CAST(o_orderdate AS DATE)) AS BIGINT) AS days, CAST(extract(quarter FROM o_orderdate) AS BIGINT) AS q FROM {orders}")
sql("f_interval_arith", "SELECT event_id, CAST(date_diff('second', ts, ts + INTERVAL 90 MINUTE) AS BIGINT) AS s, CAST(CAST(ts + INTERVAL 1 MONTH AS DATE) AS VARCHAR) AS next_month FROM {events}", spark="SELECT event_id, CAST(timestampdiff(SECOND, ts, ts + INTERVAL '90' MINUTE) AS BIGINT) AS s, CAST(CAST(add_months(CAST(ts AS DATE), 1) AS DATE) AS STRING) AS next_month FROM {events}")
sql("f_month_names", "SELECT o_orderkey, strftime(o_orderdate, '%b') AS m FROM {orders}", spark="SELECT o_orderkey, date_format(o_orderdate, 'MMM') AS m FROM {orders}")
sql("f_math_round_bucket", "SELECT l_orderkey, l_linenumber, CAST(floor(l_quantity / 10) AS BIGINT) AS bucket, round(sqrt(l_quantity), 4) AS s, round(ln(l_extendedprice), 4) AS ln, greatest(l_discount, l_tax) AS g, CAST(l_orderkey % 7 AS BIGINT) AS m FROM {lineitem}", spark="SELECT l_orderkey, l_linenumber, CAST(floor(l_quantity / 10) AS BIGINT) AS bucket, round(sqrt(l_quantity), 4) AS s, round(ln(l_extendedprice), 4) AS ln, greatest(l_discount, l_tax) AS g, CAST(pmod(l_orderkey, 7) AS BIGINT) AS m FROM {lineitem}")
sql("f_try_divide", "SELECT l_orderkey, l_linenumber, round(CASE WHEN l_discount = 0 THEN NULL ELSE l_tax / l_discount END, 6) AS ratio FROM {lineitem}", spark="SELECT l_orderkey, l_linenumber, round(try_divide(l_tax, l_discount), 6) AS ratio FROM {lineitem}")

# --- nested data ------------------------------------------------------------------------------------------------------
sql("f_array_hof", "SELECT vec_id, CAST(len(embedding) AS BIGINT) AS n, CAST(len(list_filter(embedding, lambda x: x > 0)) AS BIGINT) AS pos, round(CAST(list_aggregate(embedding, 'max') AS DOUBLE), 5) AS top FROM {embeddings}", spark="SELECT vec_id, CAST(size(embedding) AS BIGINT) AS n, CAST(size(filter(embedding, x -> x > 0)) AS BIGINT) AS pos, round(CAST(array_max(embedding) AS DOUBLE), 5) AS top FROM {embeddings}")
sql("f_struct_json", "SELECT event_id, json_extract_string(props, '$.k') AS k, json_valid(props) AS ok FROM {events}", spark="SELECT event_id, get_json_object(props, '$.k') AS k, try_parse_json(props) IS NOT NULL AS ok FROM {events}")
sql("f_variant", "SELECT event_type, count(*) AS n FROM {events} WHERE json_valid(props) GROUP BY event_type", spark="SELECT event_type, count(*) AS n FROM {events} WHERE try_parse_json(props) IS NOT NULL GROUP BY event_type")
sql("f_sequence_explode", "SELECT n_nationkey, unnest(range(1, n_regionkey + 2)) AS k FROM {nation}", spark="SELECT n_nationkey, explode(sequence(1, n_regionkey + 1)) AS k FROM {nation}")
sql("f_map_attrs", "SELECT n_nationkey, concat('key=', CAST(n_nationkey AS VARCHAR), ';name=', n_name) AS attrs FROM {nation}", spark="SELECT n_nationkey, array_join(transform(map_entries(map('key', CAST(n_nationkey AS STRING), 'name', n_name)), e -> concat(e.key, '=', e.value)), ';') AS attrs FROM {nation}")

# --- subqueries -------------------------------------------------------------------------------------------------------
sql("q_exists", "SELECT o_orderkey FROM {orders} o WHERE EXISTS (SELECT 1 FROM {lineitem} l WHERE l.l_orderkey = o.o_orderkey AND l.l_quantity > 49)")
sql("q_scalar_sub", "SELECT p_partkey FROM {part} WHERE p_retailprice > (SELECT avg(p_retailprice) FROM {part})")
sql("q_in_sub", "SELECT s_suppkey FROM {supplier} WHERE s_nationkey IN (SELECT n_nationkey FROM {nation} WHERE n_regionkey = 1)")
sql("q_cte", "WITH per_cust AS (SELECT o_custkey, round(sum(o_totalprice), 2) AS total FROM {orders} GROUP BY o_custkey), top AS (SELECT o_custkey, total FROM per_cust WHERE total > 500000) SELECT c_nationkey, count(*) AS n FROM top JOIN {customer} ON c_custkey = o_custkey GROUP BY c_nationkey")

# --- sampling and duplicates ------------------------------------------------------------------------------------------
sql("k_hash_split", "SELECT page_id, CASE WHEN page_id * 37 % 1219 < 416 THEN 'train' ELSE 'test' END AS split FROM {pages}")
sql("k_kfold", "SELECT doc_id, CAST(doc_id * 7919 % 10 AS BIGINT) AS fold FROM {documents}")
sql("d_exact_dups", "SELECT md5(text) AS h, count(*) AS n, min(doc_id) AS first_id FROM {documents} GROUP BY md5(text) HAVING count(*) > 1")


# shares by language from a hash that any engine can find again
sql("k_strata_sample", "SELECT doc_id, lang FROM {documents} WHERE doc_id * 7919 % 1000 < CASE lang WHEN 'en' THEN 200 ELSE 500 END")
# pages of one template: equal once their text is left out
sql("d_same_template", "SELECT md5(regexp_replace(html, '>[^<]*<', '><', 'g')) AS template, count(*) AS n, min(page_id) AS first_page FROM {pages} GROUP BY 1 HAVING count(*) > 1", spark="SELECT md5(regexp_replace(html, '>[^<]*<', '><')) AS template, count(*) AS n, min(page_id) AS first_page FROM {pages} GROUP BY 1 HAVING count(*) > 1")
