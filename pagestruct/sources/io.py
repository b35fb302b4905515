"""Sources and sinks: formats, whole-file pages, host buckets."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

FORMATS = ("parquet", "orc", "json", "csv")


def read_pages(spark: SparkSession, path: str, columns: tuple[str, ...] = ("page_id", "url", "html")) -> DataFrame:
    """Pages with only the wanted columns, so that html is read only where needed."""
    return spark.read.parquet(path).select(*columns)


def read_html_files(spark: SparkSession, path: str) -> DataFrame:
    """page_id (hash of the path), url, html of whole files."""
    return spark.read.text(path, wholetext=True).select(F.xxhash64(F.input_file_name()).alias("page_id"), F.input_file_name().alias("url"), F.col("value").alias("html"))


def read_binary_pages(spark: SparkSession, path: str, glob: str = "*.html") -> DataFrame:
    """page_id, url, fetched_at, html of files read as bytes."""
    b = spark.read.format("binaryFile").option("pathGlobFilter", glob).load(path)
    return b.select(F.xxhash64("path").alias("page_id"), F.col("path").alias("url"), F.col("modificationTime").alias("fetched_at"), F.decode("content", "UTF-8").alias("html"))


def host_bucket(url: Column, buckets: int = 256) -> Column:
    """Bucket of a page: by host and page, so that one host never fills one bucket."""
    host = F.regexp_extract(url, r"^[a-z]+://([^/?#]+)", 1)
    return F.pmod(F.xxhash64(host, F.pmod(F.xxhash64(url), F.lit(16))), F.lit(buckets)).cast("int")


def write(df: DataFrame, path: str, fmt: str = "parquet", partition_by: tuple[str, ...] = (), mode: str = "error") -> None:
    if fmt not in FORMATS:
        raise ValueError(f"unknown format {fmt!r}")
    w = df.write.mode(mode).format(fmt)
    if fmt == "csv":
        w = w.option("header", True).option("escape", '"').option("quoteAll", True)
    (w.partitionBy(*partition_by) if partition_by else w).save(path)


def read(spark: SparkSession, path: str, fmt: str, schema: str) -> DataFrame:
    """Read back with a declared schema, never an inferred one."""
    r = spark.read.schema(schema)
    if fmt == "csv":
        return r.csv(path, header=True, escape='"', multiLine=True)
    return r.format(fmt).load(path)


def write_outlines(outlines: DataFrame, path: str) -> None:
    """page_id and JSON outline, one line per page."""
    outlines.select(F.to_json(F.struct("page_id", "outline")).alias("value")).write.mode("overwrite").text(path)
