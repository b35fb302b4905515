"""Fleiss' kappa of binary ratings, per page and on average."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def kappa_by_page(ratings: DataFrame) -> DataFrame:
    """page_id, kappa from rows page_id, item, rater, label (0 or 1); null where chance agreement is complete."""
    items = ratings.groupBy("page_id", "item").agg(F.sum("label").alias("h"), F.count(F.lit(1)).alias("n"))
    own = (F.col("h") * (F.col("h") - 1) + (F.col("n") - F.col("h")) * (F.col("n") - F.col("h") - 1)) / (F.col("n") * (F.col("n") - 1))
    page = items.groupBy("page_id").agg(F.avg(own).alias("seen"), (F.sum("h") / F.sum("n")).alias("p"))
    by_chance = F.col("p") * F.col("p") + (1 - F.col("p")) * (1 - F.col("p"))
    return page.withColumn("chance", by_chance).select("page_id", F.when(F.col("chance") < 1, (F.col("seen") - F.col("chance")) / (1 - F.col("chance"))).alias("kappa"))


def fleiss_kappa(ratings: DataFrame) -> DataFrame:
    return kappa_by_page(ratings).agg(F.round(F.avg("kappa"), 6).alias("kappa"), F.count("kappa").alias("pages"))
