"""Sequences of fixed length, filled by deficit round-robin over source queues."""

from __future__ import annotations

from collections.abc import Iterator, Mapping
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from spanjoin.llm.tokens import VOCABULARY, word_pieces
from spanjoin.plans.durable import written
from spanjoin.plans.prefix import sum_before

END_ID = 2
_PIECES = "doc_id long, start long, length long, ids binary, doc_tokens long, sequence_id long, offset long, queue int"


def round_robin(queue: np.ndarray, tokens: np.ndarray, share: np.ndarray, deficit: np.ndarray, window: int, segment: int, room: int | None = None) -> Iterator[tuple[int, int, int]]:
    """Yield ``(document, start, length)`` in the order in which a scheduler serves documents.

    A round fills one window (the first one ``room``): it adds to every waiting queue its share of the
    window, and the window's segments go to the queues with the most credit.  What a queue got too
    much or too little stays with it for the next rounds, so in every window each queue is within a
    segment of its share while it has documents.  ``deficit`` is the credit to begin with.  Queues that
    run dry leave their share to the others, in the same window.
    """
    order = np.argsort(queue, kind="stable")
    names, first = np.unique(queue[order], return_index=True)
    docs = [list(x[::-1]) for x in np.split(order, first[1:])] if len(order) else []
    waiting, credit, done = np.arange(len(names)), deficit[names].astype(float), {}
    left = room or window
    while len(waiting):
        weight = share[names[waiting]]
        credit[waiting] += left * (weight / weight.sum() if weight.sum() > 0 else 1 / len(waiting))
        due, units = credit[waiting], -(-left // segment)
        amount = np.maximum(np.floor(due / segment), 0).astype(np.int64)
        while short := units - int(amount.sum()):
            rest = due - segment * amount
            if short > 0:
                amount[np.argsort(-rest, kind="stable")[:short]] += 1
            else:
                able = np.flatnonzero(amount)
                amount[able[np.argsort(rest[able], kind="stable")[:-short]]] -= 1
        amount *= segment
        if spare := int(amount.sum()) - left:  # a window that is no whole number of segments
            amount[np.flatnonzero(amount)[-1]] -= spare
        unserved = 0
        for q, wanted in zip(waiting.tolist(), amount.tolist(), strict=True):
            mine = docs[q]
            credit[q] -= wanted
            while wanted and mine:
                doc = mine[-1]
                start = done.get(doc, 0)
                length = min(wanted, int(tokens[doc]) - start)
                yield int(doc), start, length
                wanted -= length
                if start + length >= tokens[doc]:
                    mine.pop()
                    done.pop(doc, None)
                else:
                    done[doc] = start + length
            unserved += wanted
        waiting = np.array([q for q in waiting.tolist() if docs[q]], np.int64)
        left = unserved or window


def _tokenised(vocabulary: str):
    """Kernel from texts to ids; ``before`` is what the source's texts earlier in the same task came to."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pieces = word_pieces(vocabulary)
        sums: dict[str, int] = {}
        for whole in batches:
            for at in range(0, whole.num_rows, 1000):
                batch = whole.slice(at, 1000)
                ids, counts = pieces.batch_ids([t or "" for t in batch.column(2).to_pylist()], END_ID)
                before = []
                for source, n in zip(batch.column(1).to_pylist(), counts.tolist(), strict=True):
                    before.append(sums.get(source, 0))
                    sums[source] = before[-1] + n
                cuts = np.concatenate([[0], np.cumsum(counts) * ids.itemsize]).astype(np.int32)
                packed = pa.Array.from_buffers(pa.binary(), len(counts), [None, pa.py_buffer(cuts), pa.py_buffer(np.ascontiguousarray(ids))])
                columns = [batch.column(0), batch.column(1), pa.array(counts, pa.int64()), pa.array(before, pa.int64()), packed]
                yield pa.RecordBatch.from_arrays(columns, names=["doc_id", "source", "tokens", "before", "ids"])

    return kernel


def _lay_out(window: int, segment: int, schedule: Schedule):
    """Kernel of one packing partition: its stretches of documents and its place in the whole in, pieces out."""

    def kernel(docs: pa.Table, place: pa.Table) -> pa.Table:
        position, clock = place["offset"][0].as_py(), float(schedule.border(place["part"][0].as_py()))
        names, queue = np.unique(docs["queue"].to_numpy(), return_inverse=True)
        at = docs["at"].to_numpy()
        order = np.lexsort([docs["start"].to_numpy(), at, queue])
        queue, at, tokens = queue[order], at[order], docs["length"].to_numpy()[order]
        first = np.searchsorted(queue, np.arange(len(names)))
        share, begin = docs["share"].to_numpy()[order][first], docs["begin"].to_numpy()[order][first]
        deficit = share * (clock - begin) - at[first]
        doc_id, start_of, doc_tokens = (docs[c].to_numpy(zero_copy_only=False)[order] for c in ("doc_id", "start", "tokens"))
        ids = docs["ids"].combine_chunks()
        held: tuple[int, np.ndarray] = (-1, np.zeros(0, np.uint32))
        runs: list[list[int]] = []
        for doc, start, length in round_robin(queue, tokens, share, deficit, window, segment, window - position % window):
            if runs and runs[-1][0] == doc and runs[-1][1] + runs[-1][2] == start:
                runs[-1][2] += length
            else:
                runs.append([doc, start, length])
        out: list[tuple] = []
        for doc, start, length in runs:
            if held[0] != doc:
                raw = ids[int(order[doc])].as_buffer()
                held = doc, np.frombuffer(raw, {2: "<u2", 4: "<u4"}[len(raw) // int(tokens[doc])]).astype("<u4")
            while length:
                take = min(length, window - position % window)
                out.append((doc_id[doc], start_of[doc] + start, take, held[1][start : start + take].tobytes(), doc_tokens[doc], position // window, position % window, names[queue[doc]]))
                start, length, position = start + take, length - take, position + take
        kinds = [*[pa.int64()] * 3, pa.binary(), *[pa.int64()] * 3, pa.int32()]
        return pa.table([pa.array(c, k) for c, k in zip(zip(*out, strict=True), kinds, strict=True)], names=[c.split()[0] for c in _PIECES.split(", ")])

    return kernel


def _queues(sums: DataFrame, targets: Mapping[str, float] | None) -> DataFrame:
    """``source, queue, total, share, begin`` of every source: its tokens, its share, and when its turn begins.

    The clock counts tokens as long as every queue waits: at clock ``c`` a queue is due
    ``share * (c - begin)`` tokens.  Sources without a share begin when all others have ended.
    """
    queues = sums.groupBy("source").agg(F.sum("t").alias("total"))
    everything = Window.partitionBy(F.lit(0))
    if targets:
        if min(targets.values()) < 0:
            raise ValueError("a share is not negative")
        whole = max(1.0, sum(targets.values()))
        aims = sums.sparkSession.createDataFrame([(s, w / whole) for s, w in targets.items()], "source string, aim double")
        queues = queues.join(F.broadcast(aims), "source", "left")
        rest = F.when(F.col("aim").isNull(), F.col("total"))
        queues = queues.withColumn("share", F.coalesce("aim", F.lit(max(0.0, 1 - sum(targets.values()))) * rest / F.sum(rest).over(everything)))
    else:
        queues = queues.withColumn("share", F.col("total") / F.sum("total").over(everything))
    idle = F.col("share") <= 0
    ends = F.max(F.when(~idle, F.col("total") / F.col("share"))).over(everything)
    late = F.col("total") / F.sum(F.when(idle, F.col("total"))).over(everything)
    queues = queues.withColumn("begin", F.when(idle, F.coalesce(ends, F.lit(0.0))).otherwise(0.0)).withColumn("share", F.when(idle, late).otherwise(F.col("share")))
    return queues.withColumn("queue", F.row_number().over(Window.orderBy(F.desc("total"), "source")) - 1)


@dataclass(frozen=True)
class Schedule:
    """The line of tokens due over the clock, which bends where a queue begins or ends; every ``part_tokens`` due begin a packing partition."""

    clock: np.ndarray
    due: np.ndarray
    part_tokens: int

    @property
    def parts(self) -> int:
        return max(1, -(-int(self.due[-1]) // self.part_tokens))

    def border(self, part: np.ndarray | int) -> np.ndarray:
        """Clock at which a packing partition begins."""
        return np.interp(np.asarray(part, float) * self.part_tokens, self.due, self.clock)

    def part_at(self, clock: np.ndarray) -> np.ndarray:
        """Partition of a clock, give or take one where rounding decides."""
        return np.floor(np.interp(clock, self.clock, self.due) / self.part_tokens).astype(np.int64)


def _schedule(queues: DataFrame, part_tokens: int) -> Schedule:
    """Two bends for each source reach the driver."""
    bends = queues.select(F.inline(F.array(F.struct(F.col("begin").alias("clock"), F.col("share").alias("turn")), F.struct((F.col("begin") + F.col("total") / F.col("share")).alias("clock"), (-F.col("share")).alias("turn")))))
    rows = bends.groupBy("clock").agg(F.sum("turn").alias("turn")).orderBy("clock").toPandas()
    if not len(rows):
        return Schedule(np.zeros(1), np.zeros(1), part_tokens)
    clock = rows["clock"].to_numpy(float)
    slope = np.maximum(np.cumsum(rows["turn"].to_numpy(float))[:-1], 0)
    due = np.concatenate([[0], np.cumsum(slope * np.diff(clock))])
    forward = np.concatenate([[True], np.diff(due) > 0])
    return Schedule(clock[forward], due[forward], part_tokens)


def _stretches(schedule: Schedule, segment: int):
    """Function of a document's place in its queue: the stretches of whole segments that each packing partition gets."""

    @F.pandas_udf("array<struct<part: int, start: long, length: long>>")
    def stretches(at: pd.Series, tokens: pd.Series, share: pd.Series, begin: pd.Series) -> pd.Series:
        at, tokens, share, begin = (x.to_numpy() for x in (at, tokens, share, begin))
        count = -(-tokens // segment)
        low = np.clip(schedule.part_at(begin + at / share) - 1, 0, schedule.parts - 1)
        high = np.clip(schedule.part_at(begin + (at + tokens) / share) + 1, 0, schedule.parts - 1)
        many = high - low + 1
        doc = np.repeat(np.arange(len(at)), many)
        part = np.arange(len(doc)) - np.repeat(np.cumsum(many) - many, many) + low[doc]
        cuts = np.clip(np.ceil((share[doc] * (schedule.border(part) - begin[doc]) - at[doc]) / segment), 0, count[doc]).astype(np.int64) * segment
        start = np.minimum(cuts, tokens[doc])
        first = np.cumsum(many) - many
        start[first] = 0
        end = np.append(start[1:], 0)
        end[first + many - 1] = tokens
        out: list[list[dict]] = [[] for _ in range(len(at))]
        for i, p, a, b in zip(doc.tolist(), part.tolist(), start.tolist(), end.tolist(), strict=True):
            if b > a:
                out[i].append({"part": p, "start": a, "length": b - a})
        return pd.Series(out)

    return stretches


def sequences(
    docs: DataFrame,
    window: int = 4096,
    vocabulary: str = VOCABULARY,
    targets: Mapping[str, float] | None = None,
    segment: int = 16,
    part_tokens: int = 2_000_000,
) -> DataFrame:
    """Return the pieces of all documents with their ids: ``doc_id, start, length, ids, doc_tokens, sequence_id, offset, queue``.

    ``ids`` are ``length`` little-endian numbers of four bytes; the pieces of a sequence in the order
    of ``offset`` are the sequence.  A document is its ids and the end id 2.  Every source is a
    queue, in the order of the table; ``targets`` gives token shares (the sources it leaves out share
    what is left to 1, by their tokens; without a share they come last), else each source's share of
    all tokens is aimed at in every window.

    The work is cut into packing partitions of about ``part_tokens``.  A segment's place in its queue
    (a prefix sum) says when it is due, hence its partition, so each partition holds what every queue
    is due in it, to a segment; a long document goes on in the next ones.  A partition begins with the
    credit that each queue's place leaves it and the position at which the ones before end, so windows run on
    over the borders and only the very last one is padded.

    A queue is served ``segment`` ids at a time, which bounds the number of pieces where sources are
    more than a window has room for.

    Null and empty texts are one id (the end); null sources form a queue; repeated rows are packed
    each; an empty table gives no pieces; other columns, whatever their names, are not read.  A very
    long text is cut into pre-tokens a slice at a time, and its ids are dealt to many partitions.
    """
    texts = docs.select(F.col("doc_id").cast("long"), F.coalesce("source", F.lit("")).alias("source"), "text")
    ids = texts.mapInArrow(_tokenised(vocabulary), "doc_id long, source string, tokens long, before long, ids binary")
    table = written(ids.withColumn("task", F.spark_partition_id()), "tokens")
    sums = written(table.groupBy("source", "task").agg(F.sum("tokens").alias("t")), "queues")
    queues = written(_queues(sums, targets), "shares")
    earlier = Window.partitionBy("source").orderBy("task").rowsBetween(Window.unboundedPreceding, -1)
    bases = sums.withColumn("base", F.coalesce(F.sum("t").over(earlier), F.lit(0))).join(queues, "source").select("source", "task", "base", "queue", "share", "begin")
    bases = written(bases, "places")
    schedule = _schedule(queues, part_tokens)
    cut = _stretches(schedule, segment)

    placed = table.join(bases, ["source", "task"]).withColumn("at", F.col("base") + F.col("before"))
    dealt = placed.select("doc_id", "queue", "share", "begin", "at", "tokens", "ids", F.explode(cut("at", "tokens", "share", "begin")).alias("cut"))
    width = F.expr("octet_length(ids) div tokens")
    bytes_of = F.col("ids").substr((F.col("cut.start") * width + 1).cast("int"), (F.col("cut.length") * width).cast("int"))
    dealt = dealt.select("cut.part", "doc_id", "queue", "share", "begin", (F.col("at") + F.col("cut.start")).alias("at"), "cut.start", "cut.length", "tokens", bytes_of.alias("ids"))
    sizes = placed.select(F.explode(cut("at", "tokens", "share", "begin")).alias("cut")).groupBy("cut.part").agg(F.sum("cut.length").alias("size"))
    starts = sum_before(sizes.withColumn("all", F.lit(0)), "all", "part", "size", "offset", F.floor(F.col("part") / 1024)).select("part", "offset")
    return dealt.groupBy("part").cogroup(starts.groupBy("part")).applyInArrow(_lay_out(window, segment, schedule), _PIECES)


def pack(docs: DataFrame, **options) -> DataFrame:
    """The pieces of ``sequences`` with a checksum of the ids in the place of the ids; takes the same options."""
    return sequences(docs, **options).select("doc_id", "start", "length", F.crc32("ids").alias("ids_crc32"), "doc_tokens", "sequence_id", "offset", "queue")
