"""Architectures around the joins: list engine, coupled engines, native plans, and the chooser between algorithms."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from spanjoin.operators.joins import ALGORITHMS, layered_asof, multi_merge
from spanjoin.operators.layouts import fetch
from spanjoin.operators.relations import INSIDE, Relation
from spanjoin.plans.durable import written

#: Inner rows for each outer row from which seeking beats merging.
SEEK_RATIO = 128
#: Rows for each task from which a few long documents are split.
FEW_ROWS = 1_000_000
#: Inner comparisons of a seek in a four-level index with 256 keys a page.
WORST_SEEK = 32


@dataclass(frozen=True)
class ListEngine:
    """Answers from packed lists alone: both records are read whole, then merged."""

    lists: DataFrame

    def postings(self, term: str, kind: str) -> DataFrame:
        flat = self.lists.where(F.col("term") == term).select("term", F.inline("postings"))
        if kind == "word":
            return flat.where("end_pos IS NULL").select("term", "doc_id", F.col("start_pos").alias("pos"), "depth")
        return flat.where("end_pos IS NOT NULL").select("term", "doc_id", "start_pos", "end_pos", "depth")

    def merge(self, element: str, term: str, relation: Relation = INSIDE, kind: str = "word") -> DataFrame:
        return multi_merge(self.postings(element, "element"), self.postings(term, kind), relation)


def coupled(engine: ListEngine, element: str, term: str, table: DataFrame, on: str = "doc_id") -> tuple[DataFrame, DataFrame]:
    """The list engine answers first, its rows cross a staging table, then the relational side joins.

    Returns the joined rows and ``boundary_rows``, what crossed.  No optimizer sees both halves: the
    table's predicates cannot prune the lists.
    """
    staged = written(engine.merge(element, term), "boundary")
    return staged.join(table, on), staged.agg(F.count("*").alias("boundary_rows"))


def native_cover(cover_elements: DataFrame, cover_words: DataFrame, element: str, term: str, relation: Relation = INSIDE, algorithm: str = "equi_merge") -> DataFrame:
    """The join over the covering layout."""
    return ALGORITHMS[algorithm](cover_elements.where(F.col("term") == element), cover_words.where(F.col("term") == term), relation)


def native_two_col(elements: tuple[DataFrame, DataFrame], words: tuple[DataFrame, DataFrame], element: str, term: str, relation: Relation = INSIDE, algorithm: str = "equi_merge") -> DataFrame:
    """The join over narrow indexes, rows fetched from the heaps first."""
    return ALGORITHMS[algorithm](fetch(*elements, element), fetch(*words, term), relation)


def choose(
    n_outer: int, n_inner: int, exists_only: bool = False, largest_document: int = 0, task_rows: int = 50_000_000, seek_ratio: float = SEEK_RATIO, documents: int = 0, tasks: int = 0
) -> str:
    """Name of the algorithm for two lists of known sizes.

    Existence needs running counts only.  A document above a task's rows is split by dyadic cells, and
    so are documents that are fewer than the tasks to be kept busy with long lists.  Where the longer list is ``seek_ratio`` times the shorter, seeking from the shorter skips most of
    it; else the merge reads both once.
    """
    if exists_only:
        return "count_by_prefix"
    few = 0 < documents < tasks and n_outer + n_inner > tasks * FEW_ROWS
    if largest_document > task_rows or few:
        return "dyadic"
    short, long = sorted((max(n_outer, 1), max(n_inner, 1)))
    return "seek_loop" if long / short > seek_ratio else "layered_asof"


def shorter_record_seek(n_outer: int, n_inner: int) -> bool:
    """Whether stepping over records costs less for each outer row than a worst descent of the index."""
    short, long = sorted((max(n_outer, 1), max(n_inner, 1)))
    return long / short < WORST_SEEK


def contains(stats: DataFrame, elements: DataFrame, words: DataFrame, element: str, term: str, relation: Relation = INSIDE, layers: int | None = None) -> DataFrame:
    """Element contains word, by the algorithm that the two terms' statistics call for; a term that is absent gives no rows."""
    known = {(r["kind"], r["term"]): r for r in stats.where(((F.col("kind") == "element") & (F.col("term") == element)) | ((F.col("kind") == "word") & (F.col("term") == term))).collect()}
    e, w = known.get(("element", element)), known.get(("word", term))
    outer, inner = elements.where(F.col("term") == element), words.where(F.col("term") == term)
    if e is None or w is None:
        return layered_asof(outer.limit(0), inner.limit(0), relation, layers=1)
    tasks = int(elements.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    name = choose(e["postings"], w["postings"], largest_document=max(e["max_per_doc"], w["max_per_doc"]), documents=min(e["docs"], w["docs"]), tasks=tasks)
    if name == "layered_asof":
        return layered_asof(outer, inner, relation, layers)
    return ALGORITHMS[name](outer, inner, relation)
