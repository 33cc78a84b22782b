"""Posting tables through every file format, and partition-pruned scans."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

FORMATS = ("parquet", "orc", "json", "csv", "text")
ELEMENTS = "term STRING, doc_id BIGINT, start_pos BIGINT, end_pos BIGINT, depth INT"
WORDS = "term STRING, doc_id BIGINT, pos BIGINT, depth INT"


def save(rows: DataFrame, path: str, kind: str = "parquet", partition_by: tuple[str, ...] = ()) -> None:
    """Write rows in a format; names of partition columns become folders."""
    if kind not in FORMATS:
        raise ValueError("format is one of " + ", ".join(FORMATS))
    if kind == "text":  # a line for each row, tabs between columns: no term has white space
        rows = rows.select(F.concat_ws("\t", *(F.col(c).cast("string") for c in rows.columns)).alias("value"))
    writer = rows.write.mode("overwrite").format(kind)
    writer = writer.option("header", True).option("quote", '"').option("escape", '"').option("emptyValue", "") if kind == "csv" else writer
    (writer.partitionBy(*partition_by) if partition_by else writer).save(path)


def load(spark: SparkSession, path: str, schema: str, kind: str = "parquet") -> DataFrame:
    """Read rows with a given schema; nothing is inferred."""
    if kind == "text":
        cells = F.split("value", "\t", -1)
        columns = [c.split() for c in schema.split(", ")]
        return spark.read.text(path).select(*(cells[n].cast(t).alias(c) for n, (c, t) in enumerate(columns)))
    reader = spark.read.schema(schema).format(kind)
    return (reader.option("header", True).option("quote", '"').option("escape", '"') if kind == "csv" else reader).load(path)


def save_bucketed(rows: DataFrame, name: str, buckets: int = 16) -> None:
    """A managed table bucketed and sorted by document, so that joins on the document need no exchange."""
    rows.write.mode("overwrite").bucketBy(buckets, "doc_id").sortBy("doc_id").saveAsTable(name)


def of_term(rows: DataFrame, term: str) -> DataFrame:
    """The postings of a term; over the covering layout the scan skips other row groups."""
    return rows.where(F.col("term") == term)
