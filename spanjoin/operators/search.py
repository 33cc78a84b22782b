"""Queries above single joins: joined and mixed search, nested conjunctions, ranking."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from spanjoin.operators.encode import Index
from spanjoin.operators.joins import holds, multi_merge
from spanjoin.operators.relations import CHILD, INSIDE, exact_join, near, near_by_cells


def _elements(pairs: DataFrame, side: str) -> DataFrame:
    """One side of a join result as element postings."""
    names = {"o": ("outer_term", "o_start", "o_end", "o_depth"), "i": ("inner_term", "i_pos", "i_end", "i_depth")}[side]
    return pairs.select(*(F.col(c).alias(n) for c, n in zip(names, ("term", "start_pos", "end_pos", "depth"), strict=True)), "doc_id").select("term", "doc_id", "start_pos", "end_pos", "depth")


def contents(index: Index, parent: DataFrame, child: str) -> DataFrame:
    """``doc_id, p_start, p_end, content``: the one word that a direct child of the parents is exactly."""
    pairs = multi_merge(parent, index.element(child), CHILD)
    fits = exact_join(_elements(pairs, "i").distinct(), index.words).select("doc_id", F.col("o_start").alias("i_pos"), F.col("inner_term").alias("content"))
    return pairs.join(fits, ["doc_id", "i_pos"]).select("doc_id", F.col("o_start").alias("p_start"), F.col("o_end").alias("p_end"), "content")


def joined_search(citing: Index, parent: str, cite: str, cited: Index, entry: str, key: str, condition: tuple[str, str], distinct: bool = True) -> DataFrame:
    """Parents whose ``cite`` child is the key of an entry whose ``condition`` child holds a word.

    Two branches bound by equal content, a word that is not a constant: the entries' keys are found
    first and, with ``distinct``, once each; the branches meet in an equality join on the content.
    """
    child, word = condition
    holding = _elements(multi_merge(cited.element(child), cited.word(word)), "o").distinct()
    wanted = _elements(multi_merge(cited.element(entry), holding, CHILD), "o")
    keys = contents(cited, wanted.distinct() if distinct else wanted, key).select("content")
    found = contents(citing, citing.element(parent), cite).join(keys.distinct() if distinct else keys, "content")
    return found.distinct() if distinct else found


def mixed_search(index: Index, element: str, table: DataFrame, columns: Sequence[str], distinct: bool = True) -> DataFrame:
    """Rows of a table whose columns name words that one element holds, in any order.

    The table's words meet the word postings first, so only words that it names are joined with
    elements; then every column's word must be found in the same element.
    """
    keyed = table.withColumn("_row", F.struct(*columns))
    named = keyed.select("_row", F.explode(F.array_distinct(F.array(*(F.lower(F.col(c)) for c in columns)))).alias("term")).distinct()
    postings = index.words.join(named.select("term").distinct(), "term", "left_semi")
    inside = multi_merge(index.element(element), postings.select("term", "doc_id", "pos", "depth")).select("doc_id", "o_start", F.col("inner_term").alias("term")).distinct()
    needed = named.groupBy("_row").agg(F.count("*").alias("_needed"))
    met = inside.join(named, "term").groupBy("doc_id", "o_start", "_row").agg(F.count("*").alias("_n")).join(needed, "_row").where("_n = _needed")
    rows = met.select("_row", "doc_id", "o_start")
    if distinct:
        return keyed.join(rows.select("_row").distinct(), "_row", "left_semi").drop("_row")
    return keyed.join(rows, "_row").drop("_row")


def filter_by_table(rows: DataFrame, table: DataFrame, on: str = "doc_id", keep: bool = True) -> DataFrame:
    """Containment rows of the documents that a table names, or of the others."""
    return rows.join(table.select(on).distinct(), on, "left_semi" if keep else "left_anti")


def lines_said_by(index: Index, group: str, label: str, name: str, line: str, word: str) -> DataFrame:
    """Lines that hold ``word`` in groups whose ``label`` is exactly ``name``; the rarer side drives."""
    labels = _elements(exact_join(index.element(label), index.word(name)), "o").distinct()
    groups = _elements(multi_merge(index.element(group), labels), "o").distinct()
    hits = holds(index.element(line), index.word(word)).select(F.col("outer_term").alias("term"), "doc_id", F.col("o_start").alias("start_pos"), F.col("o_end").alias("end_pos"), F.col("o_depth").alias("depth"))
    return _elements(multi_merge(groups, hits), "i").distinct()


def names_close(index: Index, elements: DataFrame, first: str, second: str, k: int = 2, distinct: bool = False) -> DataFrame:
    """Elements that hold ``first`` followed by ``second`` at most ``k`` positions on; a row for each pair unless ``distinct``."""
    pairs = near_by_cells(index.word(first), index.word(second), near(k, "weak"))
    spans = pairs.select(F.lit("near").alias("term"), "doc_id", F.col("o_start").alias("start_pos"), F.col("i_pos").alias("end_pos"), F.col("o_depth").alias("depth"))
    found = multi_merge(elements, spans, INSIDE).where("i_end < o_end").select("doc_id", F.col("outer_term").alias("term"), F.col("o_start").alias("start_pos"), F.col("o_end").alias("end_pos"), F.col("i_pos").alias("first_pos"), F.col("i_end").alias("second_pos"))
    return found.drop("first_pos", "second_pos").distinct() if distinct else found


def ranked(index: Index, terms: Sequence[str], k: int = 10, model: str = "tfidf", k1: float = 1.2, b: float = 0.75) -> DataFrame:
    """The ``k`` documents with the highest score for the terms, ties by document; an extension beside the containment queries."""
    if model not in ("tfidf", "bm25"):
        raise ValueError("model is tfidf or bm25")
    tf = index.words.where(F.col("term").isin(list(terms))).groupBy("term", "doc_id").agg(F.count("*").alias("tf"))
    sizes = index.words.groupBy("doc_id").agg(F.count("*").alias("size"))
    df = tf.groupBy("term").agg(F.count("*").alias("df"))
    total = sizes.agg(F.count("*").alias("docs"), F.avg("size").alias("mean"))
    rows = tf.join(F.broadcast(df), "term").join(F.broadcast(total))  # df: a row for each query term; total: one row
    if model == "tfidf":
        weight = F.col("tf") * F.log(F.col("docs") / F.col("df"))
    else:
        rows = rows.join(sizes, "doc_id")
        idf = F.log(1 + (F.col("docs") - F.col("df") + 0.5) / (F.col("df") + 0.5))
        weight = idf * F.col("tf") * (k1 + 1) / (F.col("tf") + k1 * (1 - b + b * F.col("size") / F.col("mean")))
    return rows.groupBy("doc_id").agg(F.round(F.sum(weight), 6).alias("score")).orderBy(F.desc("score"), "doc_id").limit(k)
