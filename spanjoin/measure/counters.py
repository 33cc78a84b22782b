"""Cost measures: times, ratios, pairs, seeks and scans, sizes, plans, a cache model."""

from __future__ import annotations

import math
import time
from collections import OrderedDict
from collections.abc import Sequence
from statistics import median

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from spanjoin.operators.joins import _bucketed, _Lists, buckets_for, count_by_prefix, merge_counters
from spanjoin.operators.relations import INSIDE, Relation, as_inner


def elapsed_ms(df: DataFrame, runs: int = 3, hot: bool = True) -> float:
    """Median wall time of running the plan into a sink that keeps nothing; a warm-up run first if ``hot``."""
    times = []
    for _ in range(runs + hot):
        began = time.perf_counter()
        df.write.format("noop").mode("overwrite").save()
        times.append(1000 * (time.perf_counter() - began))
    return median(times[hot:])


def ratio(a: float, b: float) -> float:
    return a / b if b else math.inf


def term_counts(outer: DataFrame, inner: DataFrame, result: DataFrame) -> DataFrame:
    """``n_outer, n_inner, result_rows`` in one row."""
    tagged = [d.select(F.lit(n).alias("side")) for n, d in (("o", outer), ("i", inner), ("r", result))]
    count = lambda s: F.sum(F.when(F.col("side") == s, 1).otherwise(0))
    return tagged[0].unionByName(tagged[1]).unionByName(tagged[2]).agg(*(F.coalesce(count(s), F.lit(0)).alias(n) for s, n in (("o", "n_outer"), ("i", "n_inner"), ("r", "result_rows"))))


def doc_pairs(outer: DataFrame, inner: DataFrame) -> DataFrame:
    """Pairs that an equality join tries: the sum over documents of the product of counts, none made."""
    o = outer.groupBy("doc_id").agg(F.count("*").alias("e"))
    i = inner.groupBy("doc_id").agg(F.count("*").alias("t"))
    return o.join(i, "doc_id").agg(F.coalesce(F.sum(F.col("e") * F.col("t")), F.lit(0)).cast("long").alias("doc_pairs"))


def merge_work(outer: DataFrame, inner: DataFrame, relation: Relation = INSIDE, mode: str = "vector", words_outer: bool = False, buckets: int | None = None) -> DataFrame:
    """The counters of the merge and of the index nested loop over all buckets, with means for each outer row.

    ``avg_record_seek`` and ``avg_scan`` are the merge's; ``avg_index_seek`` and ``avg_index_scan`` are the
    index's, for each row of its outer list (the words with ``words_outer``).
    """
    names = ("n_outer", "n_inner", "result_rows", "merge_tests", "seek_tests", "scan", "index_seek", "index_scan")
    total = merge_counters(outer, inner, relation, mode, buckets, words_outer=words_outer).agg(*(F.coalesce(F.sum(c), F.lit(0)).alias(c) for c in names))
    each = lambda c, n: F.round(F.col(c) / F.greatest(F.col(n), F.lit(1)), 6)
    by = "n_inner" if words_outer else "n_outer"
    return total.select(
        "n_outer", "n_inner", "result_rows", "merge_tests", "seek_tests", each("seek_tests", "n_outer").alias("avg_record_seek"), each("scan", "n_outer").alias("avg_scan"),
        each("index_seek", by).alias("avg_index_seek"), each("index_scan", by).alias("avg_index_scan"),
    )


def merge_tests_closed(outer: DataFrame, inner: DataFrame) -> DataFrame:
    """The merge's tests from the data alone: matches plus, for each outer row, one if the document has a later inner row.

    Matches are differences of running counts and the later row is the document's last, so no pair is made.
    """
    last = as_inner(inner).groupBy("doc_id").agg(F.max("i_pos").alias("last"))
    tests = F.col("matches") + F.when(F.col("last") >= F.col("o_end"), 1).otherwise(0)
    return count_by_prefix(outer, inner).join(last, "doc_id", "left").agg(F.coalesce(F.sum(tests), F.lit(0)).cast("long").alias("merge_tests"))


#: Positions of a document that are counted together; longer documents are counted in pieces.
PIECE = 1 << 20
_PIECES = "query int, doc_id long, piece long, n_outer long, closes long, n_inner long, matches long, stops long"


def work_by_query(lists: DataFrame, queries: Sequence[tuple[int, int]], piece: int = PIECE) -> DataFrame:
    """``query, n_outer, n_inner, result_rows, merge_tests`` of the merge for pairs of an element list and a word list, all in one pass.

    ``lists`` is a written table ``list, doc_id, a, b`` (a word has its position in both) and a query its number in ``queries``.
    Rows are shuffled once whatever the number of queries, a document longer than ``piece`` positions in pieces: an element is a
    start in one and an end in another.  A piece has its counts and how many words its starts and ends have before them in it;
    sums over the pieces of a document add the words of the pieces before, and tell whether any comes later.
    """
    n, longest = lists.agg(F.count("*"), F.coalesce(F.max("b"), F.lit(0))).first()
    whole = longest < piece
    spark = lists.sparkSession
    buckets = max(4 * int(spark.conf.get("spark.sql.shuffle.partitions")), buckets_for(n))
    doc = F.coalesce(F.col("doc_id"), F.lit(-1 << 63)).alias("doc_id")
    if whole:
        placed = lists.select("list", doc, "a", "b", F.lit(0).cast("long").alias("piece"))
    else:
        at = lambda c: F.floor(F.col(c) / piece).cast("long")
        placed = lists.select("list", doc, "a", "b", F.explode(F.array_distinct(F.array(at("a"), at("b")))).alias("piece"))
    placed = placed.withColumn("bucket", F.pmod(F.xxhash64("doc_id", "piece"), F.lit(buckets)))

    def kernel(rows: pa.Table) -> pa.Table:
        of, docs, a, b, part = (rows[c].to_numpy() for c in ("list", "doc_id", "a", "b", "piece"))
        order = np.lexsort((a, part, docs))
        of, docs, a, b, part = of[order], docs[order], a[order], b[order], part[order]
        first = np.flatnonzero(np.concatenate([[True], (docs[1:] != docs[:-1]) | (part[1:] != part[:-1])]))
        group = np.repeat(np.arange(len(first)), np.diff(np.append(first, len(docs))))
        width, zero = piece + 1, part * (0 if whole else piece)
        base = group * width - zero
        starts = np.ones(len(a), bool) if whole else a // piece == part
        ends = np.ones(len(a), bool) if whole else b // piece == part
        found = []
        for query, (outer, inner) in enumerate(queries):
            words, o = of == inner, of == outer
            points, by_group = base[words] + a[words], np.bincount(group[words], minlength=len(first))
            before = np.cumsum(by_group) - by_group
            opens, closes = o & starts, o & ends
            g_open, g_close = group[opens], group[closes]
            low = np.searchsorted(points, base[opens] + a[opens], side="right") - before[g_open]
            high = np.searchsorted(points, base[closes] + b[closes], side="left") - before[g_close]
            stop = high < by_group[g_close]
            if whole:
                found.append(([query], [0], [0], [len(low)], [len(high)], [len(points)], [high.sum() - low.sum()], [stop.sum()]))
                continue
            add = lambda g, w=None: np.bincount(g, w, len(first)).astype(np.int64)
            n_open, n_close = add(g_open), add(g_close)
            some = np.flatnonzero(n_open + n_close + by_group)
            values = (docs[first], part[first], n_open, n_close, by_group, add(g_close, high) - add(g_open, low), add(g_close, stop))
            found.append((np.full(len(some), query), *(v[some] for v in values)))
        columns = [np.concatenate(c) for c in zip(*found, strict=True)]
        return pa.table({c.split()[0]: pa.array(v, pa.int32() if c.endswith("int") else pa.int64()) for c, v in zip(_PIECES.split(", "), columns, strict=True)})

    counted = placed.groupBy("bucket").applyInArrow(kernel, _PIECES)
    earlier = F.lit(0) if whole else F.coalesce(F.sum("n_inner").over(Window.partitionBy("query", "doc_id").orderBy("piece").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    total = F.col("n_inner") if whole else F.sum("n_inner").over(Window.partitionBy("query", "doc_id"))
    pieces = counted.select("*", earlier.alias("earlier"), total.alias("total"))
    matches = F.col("matches") + (F.col("closes") - F.col("n_outer")) * F.col("earlier")
    stops = F.when(F.col("total") > F.col("earlier") + F.col("n_inner"), F.col("closes")).otherwise(F.col("stops"))
    sums = [F.sum("n_outer").alias("n_outer"), F.sum("n_inner").alias("n_inner"), F.sum(matches).alias("result_rows"), F.sum(matches + stops).alias("merge_tests")]
    known = pieces.groupBy("query").agg(*sums)
    every = spark.createDataFrame([(q,) for q in range(len(queries))], "query int")
    names = ("n_outer", "n_inner", "result_rows", "merge_tests")
    return every.join(known, "query", "left").select("query", *(F.coalesce(c, F.lit(0)).cast("long").alias(c) for c in names))


def index_seek_len(levels: int, fanout: int = 256) -> tuple[float, float]:
    """Worst and mean comparisons of one descent by binary search in each page."""
    worst = levels * math.log2(fanout)
    return worst, worst / 2


def bindout_bound(ms: float, rows: int, other_rows: int) -> float:
    """Upper bound of the time to hand out ``other_rows``: a large answer's whole time, shared by its rows."""
    return ms / rows * other_rows


def plan_shape(df: DataFrame) -> list[str]:
    """Join, exchange, sort, window and Python nodes of the physical plan, in plan order."""
    text = df._jdf.queryExecution().executedPlan().toString()
    names = ("SortMergeJoin", "ShuffledHashJoin", "BroadcastHashJoin", "BroadcastNestedLoopJoin", "CartesianProduct", "Exchange", "Window", "MapInArrow", "FlatMapCoGroupsInArrow", "ArrowEvalPython")
    return [n for line in text.splitlines() for n in names if n in line.split("(")[0].split("[")[0] or f" {n} " in f" {line} "]


def selectivity_class(stats: DataFrame) -> DataFrame:
    """Stats with ``size_class``: small below the lower third of list sizes of its kind, large above the upper."""
    cuts = stats.groupBy("kind").agg(F.percentile("postings", [1 / 3, 2 / 3]).alias("c"))
    size = F.when(F.col("postings") <= F.col("c")[0], "small").when(F.col("postings") <= F.col("c")[1], "medium").otherwise("large")
    return stats.join(F.broadcast(cuts), "kind").select("term", "kind", "postings", size.alias("size_class"))


def same_rows(a: DataFrame, b: DataFrame) -> DataFrame:
    """Rows that one side has more often than the other; none if both are the same multiset."""
    b = b.select(*a.columns)
    return a.exceptAll(b).withColumn("side", F.lit("left")).unionByName(b.exceptAll(a).withColumn("side", F.lit("right")))


def path_bytes(spark, path: str) -> int:
    """Bytes of all files below a path, from file system metadata."""
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    return where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getContentSummary(where).getLength()


def sizes(spark, text_path: str, packed_path: str, relational_paths: Sequence[str]) -> dict[str, float]:
    """Bytes of the text, the packed lists and the posting tables, and both as multiples of the text."""
    text, packed, tables = path_bytes(spark, text_path), path_bytes(spark, packed_path), sum(path_bytes(spark, p) for p in relational_paths)
    return {"text": text, "lists": packed, "tables": tables, "lists_by_text": ratio(packed, text), "tables_by_text": ratio(tables, text)}


def cpu_share(spark) -> float:
    """CPU time over run time of the tasks of the stages that the session still remembers."""
    store = spark.sparkContext._jsc.sc().statusStore()
    stages = store.stageList(None, False, False, spark.sparkContext._gateway.new_array(spark._jvm.double, 0), None)
    cpu = run = 0.0
    for k in range(stages.size()):
        cpu += stages.apply(k).executorCpuTime() / 1e6
        run += stages.apply(k).executorRunTime()
    return ratio(cpu, run) if run else 0.0


class Cache:
    """Least-recently-used lines."""

    def __init__(self, size: int, line: int):
        self.line, self.capacity, self.held, self.accesses, self.misses = line, max(1, size // line), OrderedDict(), 0, 0

    def touch(self, address: int) -> bool:
        self.accesses += 1
        key = address // self.line
        if hit := key in self.held:
            self.held.move_to_end(key)
        else:
            self.misses += 1
            self.held[key] = None
            if len(self.held) > self.capacity:
                self.held.popitem(last=False)
        return hit


def cache_model(trace: Sequence[int], line: int = 32, l1: int = 16 << 10, l2: int = 256 << 10) -> dict[str, int]:
    """Accesses and misses of two levels of data cache for a trace of byte addresses (instructions are not modelled)."""
    first, second = Cache(l1, line), Cache(l2, line)
    for address in trace:
        if not first.touch(address):
            second.touch(address)
    return {"l1_accesses": first.accesses, "l1_misses": first.misses, "l2_accesses": second.accesses, "l2_misses": second.misses}


def merge_trace(outer: Sequence[tuple[int, int]], inner: Sequence[int], record: int = 24) -> list[int]:
    """Addresses that the merge touches over two sorted lists of one document: sequential but for rewinds to the mark."""
    trace, mark, base = [], 0, record * len(inner) + (1 << 20)
    for n, (start, end) in enumerate(outer):
        trace.append(base + n * record)
        at = mark
        while at < len(inner) and inner[at] <= start:
            trace.append(at * record)
            at += 1
        mark = at
        while at < len(inner):
            trace.append(at * record)
            if inner[at] >= end:
                break
            at += 1
    return trace


def seek_trace(outer: Sequence[tuple[int, int]], inner: Sequence[int], record: int = 24) -> list[int]:
    """Addresses that binary searches from every outer row touch, then the scan."""
    trace, base = [], record * len(inner) + (1 << 20)
    for n, (start, end) in enumerate(outer):
        trace.append(base + n * record)
        low, high = 0, len(inner)
        while low < high:
            mid = (low + high) // 2
            trace.append(mid * record)
            low, high = (mid + 1, high) if inner[mid] <= start else (low, mid)
        while low < len(inner):
            trace.append(low * record)
            if inner[low] >= end:
                break
            low += 1
    return trace


_CACHE = "bucket long, algorithm string, l1_accesses long, l1_misses long, l2_accesses long, l2_misses long"


def cache_counts(outer: DataFrame, inner: DataFrame, line: int = 32, l1: int = 16 << 10, l2: int = 256 << 10, buckets: int | None = None) -> DataFrame:
    """``algorithm, l1_accesses, l1_misses, l2_accesses, l2_misses`` of the merge and of seeking over two whole lists.

    Each bucket of documents replays its own accesses where its rows are, with caches of its own; the
    sums over buckets are the join's.
    """

    def kernel(left: pa.Table, right: pa.Table) -> pa.Table:
        lists = _Lists(left, right, INSIDE)
        bucket = (left if left.num_rows else right)["bucket"][0].as_py()
        spans, points = list(zip(lists.start.tolist(), lists.end.tolist(), strict=True)), lists.at.tolist()
        rows = [(bucket, name, *cache_model(trace(spans, points), line, l1, l2).values()) for name, trace in (("merge", merge_trace), ("seek", seek_trace))]
        kinds = (pa.int64(), pa.string(), *[pa.int64()] * 4)
        return pa.table([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], names=[c.split()[0] for c in _CACHE.split(", ")])

    counted = _bucketed(outer, inner, buckets).applyInArrow(kernel, _CACHE)
    return counted.groupBy("algorithm").agg(*(F.sum(c).alias(c) for c in ("l1_accesses", "l1_misses", "l2_accesses", "l2_misses")))
