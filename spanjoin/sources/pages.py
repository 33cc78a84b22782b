"""Tolerant parser of raw pages: mark-up to element and word postings, a page at a time."""

from __future__ import annotations

import html
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from spanjoin.functions.text import BREAKS
from spanjoin.operators.encode import Index

#: Tags without content, and tags whose content is skipped.
VOID = frozenset("area base br col embed hr img input link meta source track wbr".split())
OPAQUE = frozenset(("script", "style"))
_MARKUP = re.compile(r"<!--.*?(?:-->|\Z)|<![^>]*>|<(?P<end>/)?(?P<name>[A-Za-z][A-Za-z0-9]*)(?P<rest>(?:\"[^\"]*\"|'[^']*'|[^>\"'])*)>", re.S)
_ATTRIBUTE = re.compile(r"""([A-Za-z_:][-\w:.]*)(?:\s*=\s*("[^"]*"|'[^']*'|[^\s"'>/]+))?""")
_WORD = re.compile(f"[^{BREAKS}]+")
_SCHEMA = "doc_id long, kind string, term string, start_pos long, end_pos long, depth int"


def parse_page(markup: str, attributes: bool = True) -> list[tuple[str, str, int, int, int]]:
    """``(kind, term, start, end, depth)`` of every element and word of a page.

    Comments and the document type are dropped, script and style are empty elements, void tags too.
    A ``p`` closes an open ``p``; an end tag closes its nearest namesake and all above it, or is
    ignored without one; the end of the page closes the rest.  An attribute is an element ``@name``
    whose content is its value's words.  Words of text outside any element have depth 0.
    """
    rows: list[tuple[str, str, int, int, int]] = []
    stack: list[tuple[str, int]] = []
    at, place = 0, 0

    def text(chunk: str) -> None:
        nonlocal at
        for word in _WORD.findall(html.unescape(chunk).lower()):
            at += 1
            rows.append(("word", word, at, at, len(stack)))

    def open_(name: str) -> None:
        nonlocal at
        at += 1
        stack.append((name, at))

    def close() -> None:
        nonlocal at
        at += 1
        name, start = stack.pop()
        rows.append(("element", name, start, at, len(stack)))

    while found := _MARKUP.search(markup, place):
        text(markup[place : found.start()])
        place = found.end()
        name = (found["name"] or "").lower()
        if not name:
            continue
        if found["end"]:
            if any(n == name for n, _ in stack):
                while stack[-1][0] != name:
                    close()
                close()
            continue
        if name == "p" and any(n == "p" for n, _ in stack):
            while stack[-1][0] != "p":
                close()
            close()
        open_(name)
        if attributes:
            for key, value in _ATTRIBUTE.findall(found["rest"].rstrip("/")):
                open_("@" + key.lower())
                text(value.strip("\"'"))
                close()
        if name in OPAQUE:
            last = re.compile(rf"</{name}\s*>", re.I).search(markup, place)
            place = last.end() if last else len(markup)
            close()
        elif name in VOID or found["rest"].endswith("/"):
            close()
    text(markup[place:])
    while stack:
        close()
    return rows


def encode_pages(pages: DataFrame, attributes: bool = True) -> Index:
    """Postings of ``page_id, html``; row-local, no shuffle.  A null page has none."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            columns: list[list] = [[] for _ in range(6)]
            for doc, markup in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                for row in parse_page(markup or "", attributes):
                    for column, value in zip(columns, (doc, *row), strict=True):
                        column.append(value)
            kinds = (pa.int64(), pa.string(), pa.string(), pa.int64(), pa.int64(), pa.int32())
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds, strict=True)], names=[x.split()[0] for x in _SCHEMA.split(", ")])

    rows = pages.select(F.col("page_id").alias("doc_id"), "html").mapInArrow(kernel, _SCHEMA)
    both = rows.select("term", "doc_id", "start_pos", F.when(F.col("kind") == "element", F.col("end_pos")).alias("end_pos"), "depth")
    return Index(both.where("end_pos IS NOT NULL"), both.where("end_pos IS NULL").select("term", "doc_id", F.col("start_pos").alias("pos"), "depth"), both)
