"""Pages and fetch logs as streams, drained by ``availableNow`` into a table and compared with batch.

The structure pass is stateless, so it runs in append mode without a state store. State
is kept only for windows, duplicates and the latest snapshot of a page.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..extract import extract_structure
from ..operators.catalogue import plan
from ..ship import shared_folder

PAGES = "page_id long, url string, html string"
EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def _folder(spark: SparkSession) -> str:
    """A place for checkpoints and drained tables in the shared folder."""
    return f"{shared_folder(spark)}/stream-{uuid.uuid4().hex}"


def read_stream(spark: SparkSession, sf_dir: str, name: str, schema: str) -> DataFrame:
    """A table as a stream; the declared schema is narrowed to what its files hold.

    A table is one file or a folder of files; a pattern meets both, a plain path only folders.
    """
    rows = spark.readStream.schema(schema).parquet(f"{sf_dir}/{name}.parque[t]")
    return rows.withColumn("ts", F.col("ts").cast("timestamp")) if "ts" in rows.columns else rows


def drain(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Run a stream over all it has and give the result as a table.

    Append results go to Parquet; update and complete results pass through foreachBatch, where each
    batch is written under its number (a replayed batch overwrites itself).
    """
    spark, at = stream.sparkSession, _folder(stream.sparkSession)
    w = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{at}/checkpoint").trigger(availableNow=True)
    if mode == "append":
        q = w.format("parquet").option("path", f"{at}/out").start()
    else:
        q = w.foreachBatch(lambda df, n: df.withColumn("batch", F.lit(n)).write.mode("overwrite").parquet(f"{at}/out/batch={n}")).start()
    q.awaitTermination()
    if q.exception() is not None:
        raise q.exception()
    out = spark.read.schema(stream.schema).parquet(f"{at}/out") if mode == "append" else spark.read.parquet(f"{at}/out")
    return out


def structure_stream(pages: DataFrame) -> DataFrame:
    return extract_structure(pages)


def pages_stream(spark: SparkSession, d: str) -> DataFrame:
    """Blocks of pages that come as a stream; the batch pass gives the same rows."""
    return drain(structure_stream(read_stream(spark, d, "pages", PAGES))).where("block_id <> 0").select("page_id", F.col("block_id").cast("long").alias("block_id"), "heading_text", F.col("block_chars").cast("long").alias("block_chars"))


def _at(c: str):
    """A window's start as text, the same in every session time zone."""
    return F.date_format(c, "yyyy-MM-dd HH:mm:ss").alias("start")


def _marked(events: DataFrame, delay: str = "10 minutes") -> DataFrame:
    return events.withWatermark("ts", delay)


@plan("st_tumbling", "SELECT strftime(time_bucket(INTERVAL 1 HOUR, ts), '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n FROM events GROUP BY ALL")
def _(spark, d):
    e = _marked(read_stream(spark, d, "events", EVENTS)).groupBy(F.window("ts", "1 hour"), "event_type").agg(F.count(F.lit(1)).alias("n"))
    done = drain(e.select(_at("window.start"), "event_type", "n"), "complete")
    return done.where(F.col("batch") == done.agg(F.max("batch")).first()[0]).select("start", "event_type", "n")


@plan("st_sliding", "SELECT strftime(time_bucket(INTERVAL 30 MINUTE, ts) - s.s * INTERVAL 30 MINUTE, '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n FROM events CROSS JOIN (SELECT 0 AS s UNION ALL SELECT 1) s GROUP BY ALL")
def _(spark, d):
    e = _marked(read_stream(spark, d, "events", EVENTS)).groupBy(F.window("ts", "1 hour", "30 minutes")).agg(F.count(F.lit(1)).alias("n"))
    done = drain(e.select(_at("window.start"), "n"), "complete")
    return done.where(F.col("batch") == done.agg(F.max("batch")).first()[0]).select("start", "n")


_SESSIONS = """SELECT user_id, min(ts) AS first, max(ts) AS last, count(*) AS n FROM (SELECT user_id, ts, sum(CASE WHEN before IS NULL OR ts >= before + INTERVAL 30 MINUTE THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s
FROM (SELECT user_id, ts, event_id, lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS before FROM events)) GROUP BY user_id, s"""
_MARK = "(SELECT date_trunc('millisecond', max(ts)) FROM events)"


@plan("st_session", f"SELECT strftime(first, '%Y-%m-%d %H:%M:%S') AS start, user_id, n FROM ({_SESSIONS}) WHERE last + INTERVAL 30 MINUTE <= {_MARK} - INTERVAL 10 MINUTE")
def _(spark, d):
    """Sessions of a user with gaps under half an hour (append: closed sessions only)."""
    e = _marked(read_stream(spark, d, "events", EVENTS)).groupBy(F.session_window("ts", "30 minutes"), "user_id").agg(F.count(F.lit(1)).alias("n"))
    return drain(e.select(_at("session_window.start"), "user_id", "n"))


@plan("st_late_drop", f"SELECT strftime(h, '%Y-%m-%d %H:%M:%S') AS start, n FROM (SELECT time_bucket(INTERVAL 1 HOUR, ts) AS h, count(*) AS n FROM events GROUP BY ALL) WHERE h + INTERVAL 1 HOUR <= {_MARK} - INTERVAL 5 MINUTE")
def _(spark, d):
    """Hourly counts in append mode: an hour is given out once the watermark has passed it."""
    e = _marked(read_stream(spark, d, "events", EVENTS), "5 minutes").groupBy(F.window("ts", "1 hour")).agg(F.count(F.lit(1)).alias("n"))
    return drain(e.select(_at("window.start"), "n"))


@plan("st_dedup_watermark", "SELECT count(DISTINCT event_id) AS n FROM events")
def _(spark, d):
    e = _marked(read_stream(spark, d, "events", EVENTS), "2 hours").select("event_id", "ts").dropDuplicatesWithinWatermark(["event_id"])
    return drain(e).agg(F.count(F.lit(1)).alias("n"))


@plan("st_static_join", "SELECT e.event_id, c.c_mktsegment FROM events e JOIN customer c ON c.c_custkey = e.user_id")
def _(spark, d):
    c = spark.read.parquet(f"{d}/customer.parquet").select("c_custkey", "c_mktsegment")
    return drain(read_stream(spark, d, "events", EVENTS).select("event_id", "user_id").join(c, F.col("c_custkey") == F.col("user_id")).select("event_id", "c_mktsegment"))


@plan("st_stream_join", "SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")
def _(spark, d):
    """Fetch and visit within an hour: interval join of two streams, state bounded by both watermarks."""
    kind = lambda k, p: read_stream(spark, d, "events", EVENTS).where(F.col("event_type") == k).select(F.col("event_id").alias(f"{p}_id"), F.col("ts").alias(f"{p}_ts"), F.col("user_id").alias(f"{p}_user")).withWatermark(f"{p}_ts", "2 hours")
    a, b = kind("click", "a"), kind("purchase", "b")
    j = a.join(b, F.expr("a_user = b_user AND b_ts >= a_ts AND b_ts <= a_ts + INTERVAL 1 HOUR"))
    return drain(j.select(F.col("a_id").alias("a"), F.col("b_id").alias("b")))


def latest_snapshot(rows: DataFrame, key: str, ts: str, item: str) -> DataFrame:
    """key, item, ts of the latest row of each key, as state: one small row per key."""

    def step(k: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        best = state.get if state.exists else None
        for f in frames:
            top = f.sort_values([ts, item]).iloc[-1]
            mine = (pd.Timestamp(top[ts]).value // 1000, int(top[item]))
            best = mine if best is None or mine > tuple(best) else best
        state.update(best)
        yield pd.DataFrame({key: [k[0]], "item": [best[1]], "micros": [best[0]]})

    return rows.select(key, ts, item).groupBy(key).applyInPandasWithState(step, f"{key} long, item long, micros long", "micros long, item long", "update", GroupStateTimeout.NoTimeout)


@plan("st_latest_snapshot", "SELECT user_id, arg_max(event_id, (ts, event_id)) AS item FROM events GROUP BY user_id")
def _(spark, d):
    out = drain(latest_snapshot(read_stream(spark, d, "events", EVENTS), "user_id", "ts", "event_id"), "update")
    return out.groupBy("user_id").agg(F.max_by("item", "micros").alias("item"))
