"""Shards as runs of a Hilbert curve over quantised metadata."""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from spanjoin.plans.durable import ranked, scratch


def hilbert_index(cells: np.ndarray, bits: int) -> np.ndarray:
    """Place of each row of ``cells`` (rows x dimensions, below 2**bits) on the Hilbert curve.

    Gray-code walk from the highest bit plane down: a set bit mirrors the lower planes of the first
    axis, a clear one exchanges them with the first axis; then the planes are interleaved.
    """
    axes = [cells[:, i].astype(np.uint64) for i in range(cells.shape[1])]
    one = np.uint64(1)
    for plane in range(bits - 1, 0, -1):
        low = np.uint64((1 << plane) - 1)
        for i in range(len(axes)):
            is_set = (axes[i] >> np.uint64(plane)) & one == one
            change = np.where(is_set, np.uint64(0), (axes[0] ^ axes[i]) & low)
            axes[0] = np.where(is_set, axes[0] ^ low, axes[0] ^ change)
            if i:
                axes[i] = axes[i] ^ change
    for i in range(1, len(axes)):
        axes[i] = axes[i] ^ axes[i - 1]
    turn = np.zeros(len(cells), np.uint64)
    for plane in range(bits - 1, 0, -1):
        hit = (axes[-1] >> np.uint64(plane)) & one == one
        turn = np.where(hit, turn ^ np.uint64((1 << plane) - 1), turn)
    out = np.zeros(len(cells), np.uint64)
    for plane in range(bits - 1, -1, -1):
        for axis in axes:
            out = (out << one) | (((axis ^ turn) >> np.uint64(plane)) & one)
    return out.astype(np.int64)


def category_cell(column: Column, bits: int) -> Column:
    """Cell of a category: equal values share one, so ``read_shards`` skips whole shards for an equality filter; null is cell 0."""
    return F.coalesce(F.pmod(F.xxhash64(column), F.lit(1 << bits)), F.lit(0))


def measure_cell(column: Column, bits: int) -> Column:
    """Cell of a non-negative measure on a scale of half octaves; null is cell 0."""
    return F.least(F.coalesce(F.floor(2 * F.log2(column + 1)), F.lit(0)), F.lit((1 << bits) - 1)).cast("long")


def curve_shards(rows: DataFrame, cells: Sequence[Column], ties: Sequence[str], shards: int, bits: int = 6) -> DataFrame:
    """Add ``curve, shard, slot``: rows sorted by curve index and cut into runs of equal row counts.

    Counts differ by one at most; slots run gapless from 0 in each shard.  ``ties`` are columns that
    order rows of one cell, so that a cell with a third of all rows still spreads over tasks.  All
    columns of ``rows`` move, once.  Exact repeats get slots of their own.
    """
    count = len(cells)

    @F.pandas_udf("long")
    def curve(*axes: pd.Series) -> pd.Series:
        return pd.Series(hilbert_index(np.stack([a.to_numpy(np.int64) for a in axes], axis=1), bits))

    placed = rows.withColumn("curve", curve(*cells) if count > 1 else cells[0])
    numbered = ranked(placed, "curve", *ties, name="_rank")
    total = numbered.count()
    shard = F.expr(f"_rank * {shards} div {max(total, 1)}")
    first = F.expr(f"(shard * {total} + {shards - 1}) div {shards}")
    return numbered.withColumn("shard", shard.cast("int")).withColumn("slot", F.col("_rank") - first).drop("_rank")


def write_shards(docs: DataFrame, path: str, shards: int = 16, bits: int = 6) -> None:
    """Write the whole rows of ``docs`` under ``path``, a folder of files for each shard, and the ranges of each shard.

    ``rows/shard=N`` holds ``doc_id, size, text_crc32, slot, curve`` and the row itself as ``row``;
    ``ranges`` has a row for each shard: its count, and least and greatest language, source, size
    and cells of the first two.  Language, source and size are the dimensions of the curve.
    """
    text = F.coalesce("text", F.lit(""))
    facts = docs.select(
        "doc_id",
        (F.octet_length(text).cast("long") + 1).alias("size"),
        F.crc32(text.cast("binary")).alias("text_crc32"),
        category_cell(F.col("lang"), bits).alias("_lang"),
        category_cell(F.col("source"), bits).alias("_source"),
        F.struct(*(F.col(f"`{c}`") for c in docs.columns)).alias("row"),
    )
    cells = [F.col("_lang"), F.col("_source"), measure_cell(F.col("size"), bits)]
    placed = curve_shards(facts, cells, ["text_crc32", "doc_id"], shards, bits)
    placed.write.option("compression", "zstd").partitionBy("shard").parquet(f"{path}/rows")
    spark = docs.sparkSession
    spark.createDataFrame([], placed.schema).coalesce(1).write.parquet(f"{path}/schema")
    dimensions = {"lang": F.col("row.lang"), "source": F.col("row.source"), "size": F.col("size"), "lang_cell": F.col("_lang"), "source_cell": F.col("_source")}
    ends = [f(c).alias(f"{n}_{end}") for n, c in dimensions.items() for end, f in (("min", F.min), ("max", F.max))]
    _rows(spark, path).groupBy("shard").agg(F.count("*").alias("n"), F.lit(bits).alias("bits"), *ends).write.parquet(f"{path}/ranges")


def _rows(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema(spark.read.parquet(f"{path}/schema").schema).parquet(f"{path}/rows")


def shards_within(spark: SparkSession, path: str, lang: str | None = None, source: str | None = None, size: tuple[int, int] | None = None) -> list[int]:
    """Numbers of the shards whose ranges leave room for a row of this language, source and size (ends included)."""
    found = spark.read.parquet(f"{path}/ranges")
    first = found.first()
    bits = first["bits"] if first else 0
    for name, value in (("lang", lang), ("source", source)):
        if value is not None:
            found = found.where(F.lit(value).between(F.col(f"{name}_min"), F.col(f"{name}_max")))
            found = found.where(category_cell(F.lit(value), bits).between(F.col(f"{name}_cell_min"), F.col(f"{name}_cell_max")))
    if size is not None:
        found = found.where((F.col("size_max") >= size[0]) & (F.col("size_min") <= size[1]))
    return sorted(r["shard"] for r in found.select("shard").collect())


def read_shards(spark: SparkSession, path: str, lang: str | None = None, source: str | None = None, size: tuple[int, int] | None = None) -> DataFrame:
    """The whole rows of ``write_shards`` of this language, source and size; only files of shards that can hold one are read."""
    rows = _rows(spark, path).where(F.col("shard").isin(shards_within(spark, path, lang, source, size)))
    for name, value in (("lang", lang), ("source", source)):
        if value is not None:
            rows = rows.where(F.col(f"row.{name}") == value)
    if size is not None:
        rows = rows.where(F.col("size").between(*size))
    return rows.select("row.*")


def shard_documents(docs: DataFrame, shards: int = 16, bits: int = 6) -> DataFrame:
    """Return ``doc_id, size, text_crc32, law, shard, slot, grown_shard, curve`` of every document, read from the shards written.

    Size is UTF-8 bytes plus 1; a null text has none and counts as empty for its checksum.  The law
    is ``rows``.  Language, source and size are the dimensions; equal texts of one cell lie together
    because the checksum orders a cell.  The size and the checksum are of the text as it was placed.
    Repeated rows get slots of their own; long texts move once, with their row; other columns go to
    the files and not to the result, whatever their names; an empty table gives an empty result.
    """
    path = scratch(docs.sparkSession, "shards")
    write_shards(docs, path, shards, bits)
    text = F.coalesce("row.text", F.lit(""))
    placed = _rows(docs.sparkSession, path).select(F.col("row.doc_id").alias("doc_id"), (F.octet_length(text).cast("long") + 1).alias("size"), F.crc32(text.cast("binary")).alias("text_crc32"), "shard", "slot", "curve")
    return placed.select("doc_id", "size", "text_crc32", F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"), "curve")
