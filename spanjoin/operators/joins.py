"""Containment join algorithms.  All give the same rows; they differ in work."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401  binds pa.compute
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from spanjoin.operators.relations import INSIDE, RESULT, Relation, as_inner, as_outer
from spanjoin.plans.durable import written
from spanjoin.plans.skew import join_counted

_SCHEMA = "doc_id long, outer_term string, o_start long, o_end long, o_depth int, inner_term string, i_pos long, i_end long, i_depth int"
_COUNTERS = "bucket long, n_outer long, n_inner long, result_rows long, merge_tests long, seek_tests long, record_seek long, scan long, index_seek long, index_scan long"
#: Bytes of the outer list that the seek loop may broadcast.
BROADCAST_BYTES = 64 << 20
_ROW_BYTES = 64
BUCKET_ROWS = 2_000_000


# --- equality baselines -------------------------------------------------------------------------


def _equality(outer: DataFrame, inner: DataFrame, relation: Relation, hint: str) -> DataFrame:
    return as_outer(outer).join(as_inner(inner).hint(hint), "doc_id").where(relation.condition()).select(*RESULT)


def equi_merge(outer: DataFrame, inner: DataFrame, relation: Relation = INSIDE) -> DataFrame:
    """Sort-merge join on the document; every same-document pair is tested."""
    return _equality(outer, inner, relation, "merge")


def equi_hash(outer: DataFrame, inner: DataFrame, relation: Relation = INSIDE) -> DataFrame:
    """Shuffled hash join on the document; the same pairs."""
    return _equality(outer, inner, relation, "shuffle_hash")


def broadcast_hash(outer: DataFrame, inner: DataFrame, relation: Relation = INSIDE) -> DataFrame:
    """Hash join with the shorter list shipped whole; above the bound the shuffled form is used."""
    n_outer, n_inner = outer.count(), inner.count()
    if min(n_outer, n_inner) * _ROW_BYTES > BROADCAST_BYTES:
        return equi_hash(outer, inner, relation)
    o, i = as_outer(outer), as_inner(inner)
    joined = F.broadcast(o).join(i, "doc_id") if n_outer <= n_inner else o.join(F.broadcast(i), "doc_id")
    return joined.where(relation.condition()).select(*RESULT)


def brute(outer: DataFrame, inner: DataFrame, relation: Relation = INSIDE) -> DataFrame:
    """Every pair of rows, for tests on small lists."""
    i = as_inner(inner).withColumnRenamed("doc_id", "_doc")
    return as_outer(outer).crossJoin(i).where((F.col("doc_id") == F.col("_doc")) & relation.condition()).select(*RESULT)


# --- the multi-predicate merge -------------------------------------------------------------------


def _planned_bytes(df: DataFrame) -> int:
    """The optimizer's estimate of the bytes of a plan, from file sizes."""
    return int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))


def _columns(table: pa.Table, side: tuple[str, ...]) -> dict[str, np.ndarray]:
    """Arrays by name; a cogroup without rows on one side brings no columns there."""
    if not table.num_rows:
        return {n: np.zeros(0, object if n.endswith("term") else np.int64) for n in side}
    return {n: table[n].to_numpy(zero_copy_only=False) for n in side}


def _reach(o: dict[str, np.ndarray], relation: Relation) -> tuple[np.ndarray, np.ndarray]:
    if relation.kind != "near":
        return o["o_start"], o["o_end"]
    last = o["o_end"] if relation.gap else o["o_start"]
    low = o["o_start"] - relation.k - 1 if relation.order == "any" else last - (relation.order == "weak")
    return low, last + relation.k + 1


def _fits(o: dict[str, np.ndarray], i: dict[str, np.ndarray], at: np.ndarray, to: np.ndarray, relation: Relation) -> np.ndarray:
    if relation.kind == "child":
        return i["i_depth"][to] == o["o_depth"][at] + 1
    if relation.kind == "exact":
        return (i["i_pos"][to] == o["o_start"][at] + 1) & (i["i_end"][to] == o["o_end"][at] - 1)
    if relation.kind == "near" and relation.order == "any":
        same = (i["i_pos"][to] == o["o_start"][at]) & (i["i_end"][to] == o["o_end"][at])
        near = i["i_pos"][to] + relation.k >= o["o_start"][at]
        return ~same & near & ((i["i_end"][to] + relation.k >= o["o_start"][at]) if relation.gap else True)
    return np.ones(len(at), bool)


def _ordered(rows: dict[str, np.ndarray], at: str) -> dict[str, np.ndarray]:
    """Rows by (document, position); those that are in order already stay as they are."""
    doc, pos = rows["doc_id"], rows[at]
    if np.all((doc[1:] > doc[:-1]) | ((doc[1:] == doc[:-1]) & (pos[1:] >= pos[:-1]))):
        return rows
    order = np.lexsort((pos, doc))
    return {n: v[order] for n, v in rows.items()}


class _Lists:
    """Both lists of a bucket in (document, position) order, positions made comparable over documents."""

    def __init__(self, outer: pa.Table, inner: pa.Table, relation: Relation):
        self.o, self.i = _columns(outer, RESULT[:5]), _columns(inner, ("i_doc", *RESULT[5:]))
        self.i = {"doc_id": self.i.pop("i_doc"), **self.i}
        self.o, self.i = _ordered(self.o, "o_start"), _ordered(self.i, "i_pos")
        docs = np.unique(np.concatenate([self.o["doc_id"], self.i["doc_id"]]))
        low, high = _reach(self.o, relation)
        span = int(max([self.i["i_pos"].max(initial=0), high.max(initial=0)])) + 2
        floor = min(0, int(low.min(initial=0)))
        width = span - floor + 2
        place = lambda doc, pos: np.searchsorted(docs, doc) * width + (pos - floor)
        self.start = place(self.o["doc_id"], np.maximum(low, floor))
        self.end = place(self.o["doc_id"], high)
        self.at = place(self.i["doc_id"], self.i["i_pos"])
        self.low = np.searchsorted(self.at, self.start, side="right")
        self.high = np.maximum(self.low, np.searchsorted(self.at, self.end, side="left"))
        self.first, self.last = (np.searchsorted(self.i["doc_id"], self.o["doc_id"], side=s) for s in ("left", "right"))

    def pairs(self, relation: Relation) -> tuple[np.ndarray, np.ndarray]:
        size = self.high - self.low
        at = np.repeat(np.arange(len(size)), size)
        to = np.arange(len(at)) - np.repeat(np.cumsum(size) - size, size) + self.low[at]
        keep = _fits(self.o, self.i, at, to, relation)
        return at[keep], to[keep]

    def tested(self, relation: Relation, block: int = 1 << 20) -> tuple[np.ndarray, np.ndarray]:
        """Pairs of the ranges ``low`` to ``high`` that lie between start and end, every pair of a range tested, block by block."""
        size, found = self.high - self.low, [(np.zeros(0, np.int64),) * 2]
        cuts = np.unique(np.append(np.searchsorted(np.cumsum(size), np.arange(0, int(size.sum()), block), side="left"), len(size)))
        for a, b in zip(cuts, cuts[1:], strict=False):
            at = np.repeat(np.arange(a, b), size[a:b])
            to = np.arange(len(at)) - np.repeat(np.cumsum(size[a:b]) - size[a:b], size[a:b]) + self.low[at]
            keep = (self.at[to] > self.start[at]) & (self.at[to] < self.end[at])
            at, to = at[keep], to[keep]
            keep = _fits(self.o, self.i, at, to, relation)
            found.append((at[keep], to[keep]))
        return tuple(np.concatenate(x) for x in zip(*found, strict=True))

    def count(self, relation: Relation) -> int:
        """How many pairs there are; ranges are counted unseen, pairs are made in blocks only where more is to be tested."""
        if relation.kind == "inside" or relation.kind == "near" and relation.order != "any":
            return int((self.high - self.low).sum())
        return len(self.tested(relation)[0])

    def pairs_by_word(self, relation: Relation) -> tuple[np.ndarray, np.ndarray]:
        """The same pairs with the inner list outside: the elements before a word's stop key, from the first that may still be open."""
        order, skip = self.openness()
        low, high = self.open_range(order, skip)
        size = np.maximum(high - low, 0)
        to = np.repeat(np.arange(len(size)), size)
        at = order[np.arange(len(to)) - np.repeat(np.cumsum(size) - size, size) + low[to]]
        inside = self.end[at] > self.at[to]
        at, to = at[inside], to[inside]
        keep = _fits(self.o, self.i, at, to, relation)
        return at[keep], to[keep]

    def openness(self) -> tuple[np.ndarray, np.ndarray]:
        """Outer rows by start key, and the running maximum of their ends: below it no element before is open."""
        order = np.argsort(self.start, kind="stable")
        return order, np.maximum.accumulate(self.end[order]) if len(order) else self.end

    def open_range(self, order: np.ndarray, skip: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """For each inner row the range of outer rows that start before it, from the first whose running end is past it."""
        return np.searchsorted(skip, self.at, side="right"), np.searchsorted(self.start[order], self.at, side="left")

    def rows(self, at: np.ndarray, to: np.ndarray) -> pa.Table:
        taken = {n: v[at] for n, v in self.o.items()} | {n: v[to] for n, v in self.i.items() if n != "doc_id"}
        kinds = {"outer_term": pa.string(), "inner_term": pa.string(), "o_depth": pa.int32(), "i_depth": pa.int32()}
        return pa.table({n: pa.array(taken[n], kinds.get(n, pa.int64())) for n in RESULT})


def _walk(lists: _Lists, relation: Relation) -> tuple[np.ndarray, np.ndarray, dict[str, int]]:
    """The merge with two cursors and a mark, one comparison at a time; counts what it does.

    The inner cursor never falls behind the mark of the outer row before; from there it seeks the
    first inner row after the outer's start, remembers it, and reads on to the first row past the
    outer's end.  Documents are part of the position, so crossing into another document ends a scan.
    """
    mark, at, to, tests, seeks = 0, [], [], 0, 0
    for n in range(len(lists.start)):
        cursor = mark
        while cursor < len(lists.at) and lists.at[cursor] <= lists.start[n]:
            cursor += 1
            seeks += 1
        mark = cursor
        while cursor < lists.last[n]:
            tests += 1
            if lists.at[cursor] >= lists.end[n]:
                break
            at.append(n)
            to.append(cursor)
            cursor += 1
    a, t = np.array(at, np.int64), np.array(to, np.int64)
    keep = _fits(lists.o, lists.i, a, t, relation)
    return a[keep], t[keep], {"merge_tests": tests, "seek_tests": seeks}


def _walk_words(lists: _Lists) -> tuple[np.ndarray, np.ndarray]:
    """The same pairs with the words outside: elements that are still open wait on a stack."""
    stack: list[int] = []
    at, to, n = [], [], 0
    for w in range(len(lists.at)):
        while n < len(lists.start) and lists.start[n] < lists.at[w]:
            stack.append(n)
            n += 1
        stack = [s for s in stack if lists.end[s] > lists.at[w]]
        at += stack
        to += [w] * len(stack)
    return np.array(at, np.int64), np.array(to, np.int64)


def buckets_for(rows: int) -> int:
    """Document buckets that keep a bucket's lists near ``BUCKET_ROWS``."""
    return max(1, -(-rows // BUCKET_ROWS))


def _bucketed(outer: DataFrame, inner: DataFrame, buckets: int | None):
    # Both lists may come from one table; a new name keeps their document columns apart.
    o, i = as_outer(outer), as_inner(inner).withColumnRenamed("doc_id", "i_doc")
    if buckets is None:
        # Planned sizes are upper bounds that cost nothing; only lists that could be large are counted.
        buckets = 4 * int(outer.sparkSession.conf.get("spark.sql.shuffle.partitions"))
        if max(_planned_bytes(outer), _planned_bytes(inner)) > buckets * BUCKET_ROWS * _ROW_BYTES:
            buckets = max(buckets, buckets_for(outer.count() + inner.count()))
    bucket = lambda doc: F.pmod(F.xxhash64(doc), F.lit(buckets)).alias("bucket")
    return o.select("*", bucket("doc_id")).groupBy("bucket").cogroup(i.select("*", bucket("i_doc")).groupBy("bucket"))


def multi_merge(outer: DataFrame, inner: DataFrame, relation: Relation = INSIDE, mode: str = "vector", side: str = "elements", buckets: int | None = None) -> DataFrame:
    """Merge of two position-sorted lists that is driven by every predicate.

    One shuffle by document bucket; inside a bucket the record seek is a binary search over the
    composite position and the scan a range.  ``mode="cursor"`` walks with cursors and a mark as the
    reference; ``side="words"`` puts the inner list outside, in both modes.  ``buckets`` bounds what a
    task holds; by default there are enough for lists of any size to stay near ``BUCKET_ROWS`` each.
    """
    if mode not in ("vector", "cursor") or side not in ("elements", "words", "shorter"):
        raise ValueError("mode is vector or cursor; side is elements, words or shorter")

    def kernel(left: pa.Table, right: pa.Table) -> pa.Table:
        lists = _Lists(left, right, relation)
        words_out = side == "words" or side == "shorter" and len(lists.at) < len(lists.start)
        if mode == "vector":
            at, to = lists.pairs_by_word(relation) if words_out else lists.pairs(relation)
        elif words_out and relation.kind != "near":
            at, to = _walk_words(lists)
            keep = _fits(lists.o, lists.i, at, to, relation)
            at, to = at[keep], to[keep]
        else:
            at, to, _ = _walk(lists, relation)
        return lists.rows(at, to)

    return _bucketed(outer, inner, buckets).applyInArrow(kernel, _SCHEMA)


def _descend(keys: np.ndarray, wanted: np.ndarray, fanout: int, after: bool) -> np.ndarray:
    """Comparisons of each descent to a wanted key in a tree of pages over sorted keys, by binary search in every page.

    All descents go down together; a comparison is counted when it is made.
    """
    levels = [keys]
    while len(levels[-1]) > fanout:
        levels.append(levels[-1][fanout - 1 :: fanout])  # the largest key of each full page guides to it
    done, node = np.zeros(len(wanted), np.int64), np.zeros(len(wanted), np.int64)
    for level in reversed(levels):
        low = np.minimum(node * fanout, len(level))
        high = np.minimum(low + fanout, len(level))
        while (open_ := low < high).any():
            middle = (low + high) // 2
            key = level[np.minimum(middle, max(len(level) - 1, 0))]
            right = open_ & ((key <= wanted) if after else (key < wanted))
            done += open_
            high = np.where(open_ & ~right, middle, high)
            low = np.where(right, middle + 1, low)
        node = low
    return done


def merge_counters(outer: DataFrame, inner: DataFrame, relation: Relation = INSIDE, mode: str = "vector", buckets: int | None = None, fanout: int = 256, words_outer: bool = False) -> DataFrame:
    """A row of work counters for each bucket; sums over buckets are the join's.

    ``merge_tests``: attempts to join, the failing one that ends a scan included; ``seek_tests`` and
    ``record_seek``: inner rows passed to reach the scan; ``scan``: rows read plus the stop;
    ``index_seek``: the comparisons that the index nested loop makes to reach its start keys, a
    descent for each outer row (for each word with ``words_outer``) through pages of ``fanout`` keys,
    and ``index_scan`` those from the start to the stop key.
    """

    def kernel(left: pa.Table, right: pa.Table) -> pa.Table:
        lists = _Lists(left, right, relation)
        bucket = (left if left.num_rows else right)["bucket"][0].as_py()
        if mode == "cursor":
            at, _, done = _walk(lists, relation)
            found = len(at)
        else:
            found = lists.count(relation)
            marks = np.concatenate([[0], np.maximum.accumulate(lists.low)]).astype(np.int64) if len(lists.low) else np.zeros(1, np.int64)
            done = {"merge_tests": int((lists.high - lists.low + (lists.high < lists.last)).sum()), "seek_tests": int(np.maximum(marks[1:] - marks[:-1], 0).sum())}
        if words_outer:
            order, skip = lists.openness()
            low, high = lists.open_range(order, skip)
            seeks, scans = _descend(skip, lists.at, fanout, after=True), np.maximum(high - low, 0) + 1
        else:
            seeks, scans = _descend(lists.at, lists.start, fanout, after=True), lists.high - lists.low + 1
        n_outer, n_inner, scan = len(lists.start), len(lists.at), int((lists.high - lists.low + 1).sum())
        values = [bucket, n_outer, n_inner, found, done["merge_tests"], done["seek_tests"], done["seek_tests"], scan, int(seeks.sum()), int(scans.sum())]
        return pa.table({c.split()[0]: pa.array([v], pa.int64()) for c, v in zip(_COUNTERS.split(", "), values, strict=True)})

    return _bucketed(outer, inner, buckets).applyInArrow(kernel, _COUNTERS)


def sweep(outer: DataFrame, inner: DataFrame, relation: Relation = INSIDE) -> DataFrame:
    """One pass over tagged rows sorted by position; between batches only the elements that are still open are held.

    For documents larger than a bucket may be: nothing is grouped, rows stream through, and inside a
    batch the pairs are ranges as in the merge.
    """
    if relation.kind == "near":
        raise ValueError("the sweep follows nesting; use the merge or cells for near")
    o = as_outer(outer).select("doc_id", F.col("o_start").alias("at"), F.lit(0).alias("kind"), F.col("outer_term").alias("term"), F.col("o_start").alias("a"), F.col("o_end").alias("b"), F.col("o_depth").alias("depth"))
    i = as_inner(inner).select("doc_id", F.col("i_pos").alias("at"), F.lit(1).alias("kind"), F.col("inner_term").alias("term"), F.col("i_pos").alias("a"), F.col("i_end").alias("b"), F.col("i_depth").alias("depth"))
    rows = o.unionByName(i).repartition("doc_id").sortWithinPartitions("doc_id", "at", F.col("kind").desc())

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        # Elements still open at the end of a batch are all that is carried: the nesting depth of one document.
        opened = pa.table({n: pa.array([], t) for n, t in zip(RESULT[:5], (pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.int32()), strict=True)})
        for batch in batches:
            if not batch.num_rows:
                continue
            table = pa.Table.from_batches([batch])
            fresh, words = (table.filter(pa.compute.equal(table["kind"], k)) for k in (0, 1))
            fresh = fresh.select(["doc_id", "term", "a", "b", "depth"]).rename_columns(RESULT[:5])
            outer = pa.concat_tables([opened, fresh.cast(opened.schema)])
            inner = words.select(["doc_id", "term", "a", "b", "depth"]).rename_columns(["i_doc", *RESULT[5:]])
            lists = _Lists(outer, inner, relation)
            yield from lists.rows(*lists.pairs(relation)).to_batches()
            last, place = table["doc_id"][-1], table["at"][-1]
            opened = outer.filter(pa.compute.and_(pa.compute.equal(outer["doc_id"], last), pa.compute.greater(outer["o_end"], place))).combine_chunks()

    return rows.mapInArrow(kernel, _SCHEMA)


def contained_in(inner: DataFrame, outer: DataFrame, relation: Relation = INSIDE) -> DataFrame:
    """The converse of the relation: same rows, the inner list drives the merge."""
    return multi_merge(outer, inner, relation, side="words")


def contents(elements: DataFrame, words: DataFrame) -> DataFrame:
    """``doc_id, start_pos, content``: the words of each element in order, joined by spaces; elements without a word are left out.

    Words meet their elements by the merge; what is gathered is one element's own text.
    """
    listed = multi_merge(elements, words).groupBy("doc_id", F.col("o_start").alias("start_pos")).agg(F.sort_array(F.collect_list(F.struct("i_pos", "inner_term"))).alias("w"))
    return listed.select("doc_id", "start_pos", F.concat_ws(" ", F.transform("w", lambda x: x["inner_term"])).alias("content"))


def content_classes(left: DataFrame, right: DataFrame, words: DataFrame) -> DataFrame:
    """``content, l_count, r_count, l_doc, l_start, r_doc, r_start`` for every content that elements of both lists have.

    A class has its counts and its first element on each side; no pair of a class is made, so a
    content that millions share costs a row.
    """
    sides = []
    for side, elements in (("l", left), ("r", right)):
        first = F.min(F.struct("doc_id", "start_pos"))
        counted = contents(elements, words).groupBy("content").agg(F.count("*").alias(f"{side}_count"), first.alias(side))
        sides.append(counted.select("content", f"{side}_count", F.col(f"{side}.doc_id").alias(f"{side}_doc"), F.col(f"{side}.start_pos").alias(f"{side}_start")))
    return sides[0].join(sides[1], "content").select("content", "l_count", "r_count", "l_doc", "l_start", "r_doc", "r_start")


def content_members(elements: DataFrame, words: DataFrame) -> DataFrame:
    """``doc_id, start_pos, content, class_doc, class_start``: a row an element with the first element of the same content.

    Two elements have the same content if and only if they name the same first one, so the rows stand
    for every pair without any being made.  Rows of a content that very many share stay where they are.
    """
    table = written(contents(elements, words), "contents")
    first = table.groupBy("content").agg(F.count("*").alias("n"), F.min(F.struct("doc_id", "start_pos")).alias("first"))
    classes = written(first.select("content", "n", F.col("first.doc_id").alias("class_doc"), F.col("first.start_pos").alias("class_start")), "classes")
    return join_counted(table, classes, ["content"], "n").select("doc_id", "start_pos", "content", "class_doc", "class_start")


def same_content(left: DataFrame, right: DataFrame, words: DataFrame) -> DataFrame:
    """``l_doc, l_start, r_doc, r_start, content`` for every pair of elements with the same words in the same order.

    The rows are the pairs that the caller asks for, as many as the squares of the classes; ``content_members``
    says the same in a row an element, ``content_classes`` in a row a class.
    """
    l, r = (contents(e, words).select(F.col("doc_id").alias(f"{s}_doc"), F.col("start_pos").alias(f"{s}_start"), "content") for s, e in (("l", left), ("r", right)))
    return l.join(r, "content").select("l_doc", "l_start", "r_doc", "r_start", "content")


# --- index-style seek loop -----------------------------------------------------------------------


def seek_loop(outer: DataFrame, inner: DataFrame, relation: Relation = INSIDE, index: str = "cover", side: str = "shorter") -> DataFrame:
    """Index nested loop: for each row of the shorter list, seek a start key in the longer one and scan to the stop key.

    The shorter list is counted and broadcast (beyond ``BROADCAST_BYTES`` the merge runs).  The longer
    one is read in the order of its index and pruned first to the documents of the shorter, by range
    and by a semi join.  With elements outside, the start key is the element's start and the stop key
    its end, over word positions.  With words outside, the stop key is the word's position over the
    elements' starts; as ends do not grow with starts, the start key is sought in their running
    maximum, below which no element is open any more.  ``index="two_col"`` knows documents only: a
    seek finds the document and the scan reads all of it.  ``side`` is elements, words or shorter.
    """
    if index not in ("cover", "two_col") or side not in ("elements", "words", "shorter"):
        raise ValueError("index is cover or two_col; side is elements, words or shorter")
    o, i = as_outer(outer), as_inner(inner).withColumnRenamed("doc_id", "i_doc")
    n_outer, n_inner = o.count(), i.count()
    words_out = side == "words" or side == "shorter" and n_inner < n_outer
    if (n_inner if words_out else n_outer) * _ROW_BYTES > BROADCAST_BYTES:
        return multi_merge(outer, inner, relation)
    short, long, key, other, at = (i, o, "i_doc", "doc_id", "o_start") if words_out else (o, i, "doc_id", "i_doc", "i_pos")
    held = short.orderBy(key, "i_pos" if words_out else "o_start").toArrow().combine_chunks()
    docs = held[key].to_numpy() if held.num_rows else np.zeros(0, np.int64)
    shared = outer.sparkSession.sparkContext.broadcast(held)
    low, high = (int(docs[0]), int(docs[-1])) if len(docs) else (1, 0)
    pruned = long.where(F.col(other).between(low, high)).join(F.broadcast(short.select(key).distinct()), F.col(other) == F.col(key), "left_semi")

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        listed = shared.value
        mine = listed[key].to_numpy() if listed.num_rows else np.zeros(0, np.int64)
        for batch in batches:
            if not batch.num_rows:
                continue
            table = pa.Table.from_batches([batch])
            there = table[other].to_numpy()
            near = listed.slice(a := int(np.searchsorted(mine, there[0])), int(np.searchsorted(mine, there[-1], side="right")) - a)
            lists = _Lists(table, near, relation) if words_out else _Lists(near, table, relation)
            if index == "two_col":
                lists.low, lists.high = lists.first, lists.last
                pairs = lists.tested(relation)
            else:
                pairs = lists.pairs_by_word(relation) if words_out else lists.pairs(relation)
            yield from lists.rows(*pairs).to_batches()

    return pruned.sortWithinPartitions(other, at).mapInArrow(kernel, _SCHEMA)


# --- all-Catalyst forms --------------------------------------------------------------------------


def _tagged(outer: DataFrame, inner: DataFrame) -> DataFrame:
    """Opens, closes and inner rows of both lists in one frame; ``step`` is +1 at an open and -1 at a close."""
    o = as_outer(outer)
    opened = F.struct("o_start", "o_end", "o_depth", "outer_term")
    blank = F.lit(None).cast("struct<inner_term:string,i_pos:bigint,i_end:bigint,i_depth:int>")
    nothing = F.lit(None).cast("struct<o_start:bigint,o_end:bigint,o_depth:int,outer_term:string>")
    opens = o.select("doc_id", F.col("o_start").alias("at"), F.lit(2).alias("turn"), F.lit(1).alias("step"), opened.alias("o"), blank.alias("i"))
    closes = o.select("doc_id", F.col("o_end").alias("at"), F.lit(0).alias("turn"), F.lit(-1).alias("step"), nothing.alias("o"), blank.alias("i"))
    points = as_inner(inner).select("doc_id", F.col("i_pos").alias("at"), F.lit(1).alias("turn"), F.lit(0).alias("step"), nothing.alias("o"), F.struct("inner_term", "i_pos", "i_end", "i_depth").alias("i"))
    return opens.unionByName(closes).unionByName(points)


def nesting(elements: DataFrame) -> int:
    """How deep elements of the list nest in each other; one row reaches the driver."""
    o = as_outer(elements)
    ends = o.select("doc_id", F.col("o_start").alias("at"), F.lit(1).alias("step")).unionByName(o.select("doc_id", F.col("o_end").alias("at"), F.lit(-1).alias("step")))
    open_now = F.sum("step").over(Window.partitionBy("doc_id").orderBy("at", "step").rowsBetween(Window.unboundedPreceding, Window.currentRow))
    return ends.select(open_now.alias("n")).agg(F.coalesce(F.max("n"), F.lit(0))).first()[0]


def layered_asof(outer: DataFrame, inner: DataFrame, relation: Relation = INSIDE, layers: int | None = None) -> DataFrame:
    """The merge's rows without Python: in one nesting layer the latest open before a point is the only candidate.

    Opens, closes and points are sorted once by (document, position); a running sum tells the layer
    of an open, and a running last value per layer its latest open, which counts if it ends after the
    point.  ``layers`` is the self-nesting of the outer list (asked for with one row where unknown).
    """
    if relation.kind == "near":
        raise ValueError("the layers follow nesting; use the merge or cells for near")
    count = nesting(outer) if layers is None else layers
    running = Window.partitionBy("doc_id").orderBy("at", "turn").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    placed = _tagged(outer, inner).withColumn("layer", F.sum("step").over(running))
    latest = [F.last(F.when((F.col("step") == 1) & (F.col("layer") == n), F.col("o")), True).over(running) for n in range(1, count + 1)]
    seen = placed.select("doc_id", "i", F.array(*latest).alias("candidates") if latest else F.array().cast("array<struct<o_start:bigint,o_end:bigint,o_depth:int,outer_term:string>>").alias("candidates"))
    found = seen.where("i IS NOT NULL").select("doc_id", "i.*", F.explode("candidates").alias("o")).where("o.o_end > i_pos AND o.o_start < i_pos")
    return found.select("doc_id", "o.*", "inner_term", "i_pos", "i_end", "i_depth").where(relation.condition()).select(*RESULT)


def count_by_prefix(outer: DataFrame, inner: DataFrame) -> DataFrame:
    """``doc_id, outer_term, o_start, o_end, o_depth, matches`` for every outer row, by running counts; no pair is made.

    The number of inner rows inside an element is the running count at its end less that at its start.
    """
    running = F.sum(F.when(F.col("turn") == 1, 1).otherwise(0)).over(Window.partitionBy("doc_id").orderBy("at", "turn").rowsBetween(Window.unboundedPreceding, Window.currentRow))
    o = as_outer(outer)
    opened = F.struct("o_start", "o_end", "o_depth", "outer_term")
    opens = o.select("doc_id", F.col("o_start").alias("at"), F.lit(2).alias("turn"), F.lit(-1).alias("sign"), opened.alias("o"))
    closes = o.select("doc_id", F.col("o_end").alias("at"), F.lit(0).alias("turn"), F.lit(1).alias("sign"), opened.alias("o"))
    points = as_inner(inner).select("doc_id", F.col("i_pos").alias("at"), F.lit(1).alias("turn"), F.lit(0).alias("sign"), F.lit(None).cast("struct<o_start:bigint,o_end:bigint,o_depth:int,outer_term:string>").alias("o"))
    counted = opens.unionByName(closes).unionByName(points).withColumn("n", running)
    ends = counted.where("sign <> 0").groupBy("doc_id", "o").agg(F.sum(F.col("n") * F.col("sign")).alias("matches"))
    return ends.select("doc_id", "o.outer_term", "o.o_start", "o.o_end", "o.o_depth", "matches")


def holds(outer: DataFrame, inner: DataFrame, wanted: bool = True) -> DataFrame:
    """Outer rows that hold an inner row, or with ``wanted=False`` none: the semi and anti join without pairs."""
    return count_by_prefix(outer, inner).where("matches > 0" if wanted else "matches = 0").drop("matches")


_CELL_BITS = 40


def dyadic(outer: DataFrame, inner: DataFrame, relation: Relation = INSIDE, longest: int | None = None) -> DataFrame:
    """Range join as an equality join on aligned cells, which also splits one giant document over tasks.

    The open interval of an outer row is the disjoint union of cells of power-of-two sizes, at most
    two for each size; a point lies in one cell of each size.  Equal cells are matches, with nothing
    left over to test but depth or fit.  ``longest``, the length of the longest interval, bounds the
    sizes; where statistics do not give it, one row is asked for.
    """
    low, high = relation.reach()
    o = as_outer(outer).withColumn("_a", F.greatest(low + 1, F.lit(0))).withColumn("_b", high)
    if longest is None:
        longest = o.agg(F.max(F.col("_b") - F.col("_a"))).first()[0] or 0
    scales = F.sequence(F.lit(0), F.lit(min(_CELL_BITS, max(0, int(longest)).bit_length())))

    def cells(s):
        size = F.call_function("shiftleft", F.lit(1).cast("long"), s)
        up, down = F.call_function("shiftright", F.col("_a") + size - 1, s), F.call_function("shiftright", F.col("_b"), s)
        nonempty = up < down
        left = F.when(nonempty & (up % 2 == 1), F.struct(s.alias("s"), up.alias("c")))
        right = F.when(nonempty & (down % 2 == 1), F.struct(s.alias("s"), (down - 1).alias("c")))
        return F.array_compact(F.array(left, right))  # a border that is not on the next larger grid ends here

    cut = o.withColumn("_cell", F.explode(F.flatten(F.transform(scales, cells))))
    outer_cells = cut.select("doc_id", "outer_term", "o_start", "o_end", "o_depth", F.col("_cell.s").alias("_s"), F.col("_cell.c").alias("_c"))
    i = as_inner(inner).withColumn("_s", F.explode(scales)).withColumn("_c", F.call_function("shiftright", F.col("i_pos"), F.col("_s")))
    return outer_cells.join(i, ["doc_id", "_s", "_c"]).where(relation.condition()).select(*RESULT)


def grid(outer: DataFrame, inner: DataFrame, relation: Relation = INSIDE, width: int = 64) -> DataFrame:
    """Range join on cells of one width: an interval is listed in each cell that it touches and tested there."""
    low, high = relation.reach()
    touched = F.sequence(F.floor(F.greatest(low, F.lit(0)) / width), F.floor(F.greatest(high, F.lit(0)) / width))
    o = as_outer(outer).withColumn("_c", F.explode(touched))
    i = as_inner(inner).withColumn("_c", F.floor(F.col("i_pos") / width))
    return o.join(i, ["doc_id", "_c"]).where(relation.condition()).select(*RESULT)


ALGORITHMS = {
    "multi_merge": multi_merge, "equi_merge": equi_merge, "equi_hash": equi_hash, "broadcast_hash": broadcast_hash, "seek_loop": seek_loop, "layered_asof": layered_asof,
    "dyadic": dyadic, "grid": grid, "sweep": sweep,
}
