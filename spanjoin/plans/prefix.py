"""Running sums that do not put a whole group into one task."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def sum_before(df: DataFrame, group: str, order: str | list[str], value: str, name: str, chunk: Column) -> DataFrame:
    """Add the sum of ``value`` over the rows of the group with a smaller ``order``.

    ``chunk`` cuts the order into ranges (it must not decrease along ``order``).  Ranges are summed
    by themselves, their totals are added up over the small table of ranges, and rows add both.
    """
    marked = df.withColumn("_chunk", chunk)
    totals = marked.groupBy(group, "_chunk").agg(F.sum(value).alias("_total"))
    earlier = Window.partitionBy(group).orderBy("_chunk").rowsBetween(Window.unboundedPreceding, -1)
    base = totals.select(group, "_chunk", F.coalesce(F.sum("_total").over(earlier), F.lit(0)).alias("_base"))
    inside = Window.partitionBy(group, "_chunk").orderBy(*([order] if isinstance(order, str) else order)).rowsBetween(Window.unboundedPreceding, -1)
    local = marked.withColumn("_local", F.coalesce(F.sum(value).over(inside), F.lit(0)))
    return local.join(base, [group, "_chunk"]).withColumn(name, F.col("_base") + F.col("_local")).drop("_chunk", "_base", "_local")
