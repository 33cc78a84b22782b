"""Physical layouts of an index, its statistics, its checks and its refresh."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from spanjoin.operators.encode import Index
from spanjoin.plans.durable import ranked, written

CHUNK_POSTINGS = 1 << 16


def _unified(index: Index) -> DataFrame:
    words = index.words.select("term", "doc_id", F.col("pos").alias("start_pos"), F.lit(None).cast("long").alias("end_pos"), "depth")
    return index.elements.select("term", "doc_id", "start_pos", "end_pos", "depth").unionByName(words)


def layout_cover(postings: DataFrame, path: str | None = None) -> DataFrame:
    """Postings ordered by (term, document, position) with all columns in place: a scan of a term skips the other row groups.

    Files are ranges of (term, document), so a frequent term spreads over many files and co-ranges by
    document.  Without a path the copy lies in the shared folder of the session.
    """
    at = "pos" if "pos" in postings.columns else "start_pos"
    ordered = postings.repartitionByRange("term", "doc_id").sortWithinPartitions("term", "doc_id", at)
    if path is None:
        return written(ordered, "cover")
    ordered.write.mode("overwrite").parquet(path)
    return postings.sparkSession.read.schema(postings.schema).parquet(path)


def layout_two_col(postings: DataFrame) -> tuple[DataFrame, DataFrame]:
    """A narrow index ``term, doc_id, row_id`` and the heap ``row_id, ...`` that its rows must be fetched from."""
    heap = written(postings.withColumn("row_id", F.monotonically_increasing_id()), "heap")
    index = heap.select("term", "doc_id", "row_id").repartitionByRange("term", "doc_id").sortWithinPartitions("term", "doc_id")
    return written(index, "two-col"), heap


def fetch(index: DataFrame, heap: DataFrame, term: str) -> DataFrame:
    """Postings of a term through the narrow index: the extra join by row is what the cover layout saves."""
    columns = [c for c in heap.columns if c != "row_id"]
    return index.where(F.col("term") == term).select("row_id").join(heap, "row_id").select(*columns)


def layout_packed(index: Index, chunk_postings: int = CHUNK_POSTINGS) -> DataFrame:
    """One record per term and run of postings: ``term, chunk, doc_lo, doc_hi, postings``; words have no end.

    Chunks are cut by the rank of a posting in the order of (term, document, position), so a record
    holds at most ``chunk_postings`` of them however long a term's list or a document is.
    """
    at = F.struct("doc_id", "start_pos", "end_pos", "depth")
    placed = ranked(_unified(index), "term", "doc_id", "start_pos", "end_pos")
    grouped = placed.groupBy("term", F.floor(F.col("rank") / chunk_postings).alias("chunk"))
    return grouped.agg(F.min("doc_id").alias("doc_lo"), F.max("doc_id").alias("doc_hi"), F.sort_array(F.collect_list(at)).alias("postings"))


def unpack(lists: DataFrame) -> DataFrame:
    return lists.select("term", F.inline("postings")).select("term", "doc_id", "start_pos", "end_pos", "depth")


def index_stats(index: Index) -> DataFrame:
    """``term, kind, postings, docs, max_per_doc`` for every term; two partial aggregations, no list is collected."""
    kind = F.when(F.col("end_pos").isNull(), "word").otherwise("element").alias("kind")
    per_doc = _unified(index).groupBy("term", kind, "doc_id").agg(F.count("*").alias("n"))
    return per_doc.groupBy("term", "kind").agg(F.sum("n").alias("postings"), F.count("*").alias("docs"), F.max("n").alias("max_per_doc"))


def corpus_stats(index: Index) -> DataFrame:
    """Distinct and total terms of each kind, one row."""
    stats = index_stats(index)
    pick = lambda kind, what: F.sum(F.when(F.col("kind") == kind, what).otherwise(0))
    return stats.agg(
        pick("element", F.lit(1)).alias("distinct_elements"), pick("word", F.lit(1)).alias("distinct_words"),
        pick("element", F.col("postings")).alias("total_elements"), pick("word", F.col("postings")).alias("total_words"),
    )


def check_postings(index: Index) -> DataFrame:
    """Violations ``doc_id, rule, example`` of the numbering; an index in order gives no rows.

    Rules: ``order`` (an element ends after it starts), ``unique`` (a position is taken once),
    ``dense`` (positions are 1 to 2 elements + words), ``nested`` (intervals nest or are apart) and
    ``depth`` (depth is the number of open elements).
    """
    opens = index.elements.select("doc_id", F.col("start_pos").alias("at"), F.lit(1).alias("step"), "depth")
    closes = index.elements.select("doc_id", F.col("end_pos").alias("at"), F.lit(-1).alias("step"), F.col("depth"))
    points = index.words.select("doc_id", F.col("pos").alias("at"), F.lit(0).alias("step"), "depth")
    rows = opens.unionByName(closes).unionByName(points)
    running = Window.partitionBy("doc_id").orderBy("at", F.desc("step"))
    so_far = running.rowsBetween(Window.unboundedPreceding, Window.currentRow)
    walked = rows.withColumns({"before": F.lag("at").over(running), "level": F.sum("step").over(so_far)})
    wrong_level = F.when(F.col("step") == 1, F.col("level") - 1).otherwise(F.col("level")) != F.col("depth")
    found = [
        index.elements.where("start_pos >= end_pos").select("doc_id", F.lit("order").alias("rule"), F.col("start_pos").alias("example")),
        walked.where("at = before").select("doc_id", F.lit("unique").alias("rule"), F.col("at").alias("example")),
        rows.groupBy("doc_id").agg(F.count("*").alias("n"), F.min("at").alias("a"), F.max("at").alias("b")).where("a <> 1 OR b <> n").select("doc_id", F.lit("dense").alias("rule"), F.col("b").alias("example")),
        walked.where("level < 0").select("doc_id", F.lit("nested").alias("rule"), F.col("at").alias("example")),
        walked.where(wrong_level).select("doc_id", F.lit("depth").alias("rule"), F.col("at").alias("example")),
    ]
    out = found[0]
    for part in found[1:]:
        out = out.unionByName(part)
    return out.select("doc_id", "rule", F.col("example").cast("long").alias("example"))


def refresh_index(postings: DataFrame, batch: DataFrame) -> DataFrame:
    """Postings with the documents of ``batch`` replaced by its postings."""
    changed = batch.select("doc_id").distinct()
    return postings.join(changed, "doc_id", "left_anti").select(*batch.columns).unionByName(batch)
