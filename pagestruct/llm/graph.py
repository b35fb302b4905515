"""Connected components of an edge table by alternating star contractions, all in the cluster."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ._common import materialise


def _stars(edges: DataFrame, large: bool) -> DataFrame:
    """Hang neighbours on the least node of each star: the larger ones, or the node and its smaller ones."""
    if large:
        around = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
    else:
        around = edges  # a > b throughout, so b are the smaller neighbours
    least = around.groupBy("a").agg(F.min("b").alias("m")).withColumn("m", F.least("a", "m"))
    met = around.join(least, "a")
    out = met.where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b"))
    if not large:
        out = met.select(F.col("b").alias("a"), F.col("m").alias("b")).unionByName(least.select("a", F.col("m").alias("b")))
    return out.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct()


def components(edges: DataFrame) -> DataFrame:
    """node, root: the least node each node of ``edges`` (a, b) is connected with; roots are listed too."""
    now = edges.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct()
    seen = None
    while True:
        now = materialise(_stars(_stars(now, True), False), "components")
        mark = now.agg(F.count(F.lit(1)), F.bit_xor(F.xxhash64("a", "b"))).first()
        if mark == seen:
            break
        seen = mark
    hung = now.select(F.col("a").alias("node"), F.col("b").alias("root"))
    return hung.unionByName(now.select(F.col("b").alias("node"), F.col("b").alias("root")).distinct())
