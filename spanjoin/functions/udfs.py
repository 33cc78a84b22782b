"""User-facing functions: SQL functions that Catalyst inlines, Arrow functions, a table function."""

from __future__ import annotations

import html
from collections.abc import Iterator

import pandas as pd
import pyarrow as pa
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, StringType, StructType


@F.arrow_udf(StringType())
def decode_entities(text: pa.Array) -> pa.Array:
    """Mark-up entities as characters."""
    return pa.array([None if t is None else html.unescape(t) for t in text.to_pylist()], pa.string())


@F.pandas_udf(DoubleType())
def mean_log2(lengths: pd.Series) -> float:
    """Mean of log2(1 + x): the shape of seek lengths in one number."""
    import numpy as np

    return float(np.log2(1 + lengths).mean()) if len(lengths) else 0.0


@F.udtf(returnType=StructType().add("term", "string").add("start_pos", "long").add("end_pos", "long").add("depth", "integer"))
class TokenizePage:
    """``FROM pages, LATERAL tokenize_page(html)``: the elements of each page."""

    def eval(self, markup: str) -> Iterator[tuple[str, int, int, int]]:
        from spanjoin.sources.pages import parse_page

        yield from (row[1:] for row in parse_page(markup or "") if row[0] == "element")


def register_sql(spark: SparkSession) -> None:
    """``span_inside``, ``span_child``, ``span_exact`` and ``span_near`` for SQL text; bodies are inlined into plans."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION span_inside(s BIGINT, e BIGINT, p BIGINT) RETURNS BOOLEAN RETURN s < p AND p < e")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION span_child(s BIGINT, e BIGINT, d INT, p BIGINT, pd INT) RETURNS BOOLEAN RETURN s < p AND p < e AND pd = d + 1")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION span_exact(s BIGINT, e BIGINT, p BIGINT, q BIGINT) RETURNS BOOLEAN RETURN p = s + 1 AND q = e - 1")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION span_near(a BIGINT, b BIGINT, k BIGINT) RETURNS BOOLEAN RETURN b > a AND b <= a + k")
