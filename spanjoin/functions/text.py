"""The one tokeniser of the engine, and rules that turn other values into words."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Characters between words; everything else belongs to a word.
BREAKS = r' \t\r\n\f.,;:!?"()<>'


def tokens(text: Column) -> Column:
    """Lower-cased words of a string column as an array; null gives none."""
    return F.regexp_extract_all(F.lower(F.coalesce(text, F.lit(""))), F.lit(f"([^{BREAKS}]+)"), F.lit(1))


def lines(text: Column) -> Column:
    return F.split(F.coalesce(text, F.lit("")), "\n", -1)


def sentences(line: Column) -> Column:
    return F.split(line, r"\. ", -1)


def date_word(column: Column) -> Column:
    return F.date_format(column, "yyyy-MM-dd")


def json_words(column: Column) -> Column:
    """``key=value`` words of a flat JSON object."""
    pairs = F.map_entries(F.from_json(column, "map<string,string>"))
    return F.coalesce(F.transform(pairs, lambda e: F.lower(F.concat_ws("=", e["key"], e["value"]))), F.array().cast("array<string>"))
