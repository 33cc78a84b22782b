"""Joins on keys of which some have a large part of all rows."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Rows of a key from which it is heavy, and the most heavy keys that there can be.
LEAST_ROWS, MOST_KEYS = 100_000, 10_000


def join_counted(rows: DataFrame, table: DataFrame, keys: list[str], weight: str, least: int = LEAST_ROWS, most: int = MOST_KEYS) -> DataFrame:
    """Inner join of ``rows`` with a written table that has each key once and its number of rows in ``weight``, which is dropped.

    A key is heavy above ``least`` rows and above the ``most``-th part of all rows, so fewer than ``most`` are:
    that bounds what is broadcast.  Rows of heavy keys stay where they are, only the others are
    shuffled by key.  Keys are not null.
    """
    total = table.agg(F.sum(weight)).first()[0] or 0
    bound = max(least, total // most)
    if total <= bound or (heavy := table.where(F.col(weight) > bound)).isEmpty():
        return rows.join(table.drop(weight), keys)
    near = rows.join(F.broadcast(heavy.drop(weight)), keys)
    others = rows.join(F.broadcast(heavy.select(*keys)), keys, "left_anti")
    return near.unionByName(others.join(table.where(F.col(weight) <= bound).drop(weight), keys))
