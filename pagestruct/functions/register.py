"""SQL functions of the engine: a measure, an outline, a table function."""

import json

import pandas as pd
import pyarrow as pa
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..extract import block_rows
from ..kernel import segment
from ..params import DEFAULT, Params
from ..prep import prepare


def outline(html: str | None, params: Params = DEFAULT) -> str:
    """Headings of one page with their depths, as JSON."""
    page = prepare(html, params)
    return json.dumps([{"depth": r[4], "heading": r[5]} for r in block_rows(0, page, segment(page, params)[0])], ensure_ascii=False, separators=(",", ":"))


@F.arrow_udf(T.StringType())
def block_outline(html: pa.Array) -> pa.Array:
    return pa.array([outline(h.as_py()) for h in html], pa.string())


@F.pandas_udf(T.DoubleType())
def fleiss_agreement(votes: pd.Series, raters: pd.Series) -> float:
    """Mean agreement of items with ``votes`` of ``raters`` in favour."""
    h, n = votes.astype(float), raters.astype(float)
    return float(((h * (h - 1) + (n - h) * (n - h - 1)) / (n * (n - 1))).mean())


_INT = T.IntegerType()
_BLOCK = T.StructType([*[T.StructField(n, _INT) for n in ("block_id", "parent_block_id", "level", "logical_depth")], T.StructField("heading", T.StringType()), T.StructField("chars", _INT)])


@F.udtf(returnType=_BLOCK)
class PageBlocks:
    """page_blocks(html, max_level): blocks of one page, no deeper than a level."""

    def eval(self, html: str, max_level: int):
        page = prepare(html, DEFAULT)
        for r in block_rows(0, page, segment(page, DEFAULT)[0]):
            if r[3] <= max_level:
                yield r[1], r[2], r[3], r[4], r[5], r[8]


def register(spark: SparkSession) -> None:
    spark.udtf.register("page_blocks", PageBlocks)
    spark.udf.register("block_outline", block_outline)
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION f_measure(p DOUBLE, r DOUBLE) RETURNS DOUBLE RETURN CASE WHEN p + r > 0 THEN 2 * p * r / (p + r) END")
