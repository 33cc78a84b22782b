"""SimHash near-duplicates found by deletion variants of fingerprint segments."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from spanjoin.llm.codepoints import distinct_pairs
from spanjoin.plans.components import components
from spanjoin.plans.durable import drop_since, tables, written
from spanjoin.plans.skew import join_counted

SHINGLE_WORDS = 4
SEED = 42
MAX_BITS = 4
#: First bit of each segment and the end: three segments, so of four differing bits one has at most one.
SEGMENTS = (0, 21, 42, 64)
#: Runs up to the first are compared pair by pair, those above the second by parts of so many bits.
_SHORT_RUN, _LONG_RUN, _PART_BITS = 12, 512, 13
_CHUNK = 1 << 16


def fingerprint(text: str | None) -> int:
    """64 majority bits of the XXH64 hashes of the 4-word shingles, as a signed number; none: zero."""
    from xxhash import xxh64_intdigest as digest

    words = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not words:
        return 0
    line = b" ".join(words)
    if len(words) < SHINGLE_WORDS:
        hashes, count = np.array([digest(line, SEED)], np.uint64), 1
        return int(hashes.view(np.int64)[0])
    size = np.fromiter(map(len, words), np.int64, len(words))
    end = np.cumsum(size + 1) - 1
    starts, ends = (end - size)[: len(words) - SHINGLE_WORDS + 1].tolist(), end[SHINGLE_WORDS - 1 :].tolist()
    count, ones = len(starts), np.zeros(64, np.int64)
    for at in range(0, count, _CHUNK):
        part = zip(starts[at : at + _CHUNK], ends[at : at + _CHUNK], strict=True)
        hashes = np.fromiter((digest(line[a:b], SEED) for a, b in part), np.uint64, min(_CHUNK, count - at))
        ones += np.unpackbits(hashes.astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * ones > count, bitorder="little").view("<i8")[0])


def _fingerprints(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        prints = pa.array([fingerprint(t.as_py()) for t in batch.column(1)], pa.int64())
        yield pa.RecordBatch.from_arrays([batch.column(0), prints], names=["doc_id", "fp"])


def _spread(prints: np.ndarray, ids: np.ndarray) -> list[tuple[int, int]]:
    """Links of a forest that joins every pair within reach; each print is looked at once from each it reaches first."""
    links, left = [], np.arange(len(prints))
    while len(left):
        queue, left = [left[0]], left[1:]
        while queue and len(left):
            node = queue.pop()
            near = np.bitwise_count(prints[left] ^ prints[node]) <= MAX_BITS
            if near.any():
                hit, left = left[near], left[~near]
                links += [(int(ids[node]), int(ids[h])) for h in hit]
                queue += hit.tolist()
    return links


def _linked(keys: np.ndarray, prints: np.ndarray, ids: np.ndarray, parts: bool = True) -> tuple[np.ndarray, np.ndarray]:
    """Verified links inside runs of equal keys.

    Of prints within reach one of five parts is equal, so a long run is taken apart by each part in turn.
    """
    starts = np.flatnonzero(np.diff(keys, prepend=keys[0] - 1))
    size = np.diff(starts, append=len(keys))
    short = np.repeat(size <= _SHORT_RUN, size)
    left, right = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
    for step in range(1, min(_SHORT_RUN, int(size.max()))):
        same = (keys[step:] == keys[:-step]) & short[step:]
        at = np.flatnonzero(same)
        at = at[np.bitwise_count(prints[at] ^ prints[at + step]) <= MAX_BITS]
        left.append(ids[at])
        right.append(ids[at + step])
    for a, n in zip(starts[size > _SHORT_RUN], size[size > _SHORT_RUN], strict=True):
        if parts and n > _LONG_RUN:
            for low in range(0, 64, _PART_BITS):
                part = (prints[a : a + n] >> np.uint64(low)) & np.uint64((1 << _PART_BITS) - 1)
                order = np.argsort(part, kind="stable")
                x, y = _linked(part[order].astype(np.int64), prints[a : a + n][order], ids[a : a + n][order], parts=False)
                left.append(x)
                right.append(y)
        elif links := _spread(prints[a : a + n], ids[a : a + n]):
            x, y = np.array(links, np.int64).T
            left.append(x)
            right.append(y)
    return np.concatenate(left), np.concatenate(right)


def _verified(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows sorted by key in, links out; the last run of a batch waits for the next."""
    held: list[list[np.ndarray]] = []

    def emit(parts: list[list[np.ndarray]]) -> pa.RecordBatch:
        keys, prints, ids = (np.concatenate(x) for x in zip(*parts, strict=True))
        a, b = _linked(keys, prints.view(np.uint64), ids)
        a, b, _ = distinct_pairs(np.minimum(a, b), np.maximum(a, b))
        return pa.RecordBatch.from_arrays([pa.array(a), pa.array(b)], names=["a", "b"])

    for batch in batches:
        columns = [c.to_numpy() for c in batch.columns]
        if not batch.num_rows:
            continue
        cut = int(np.searchsorted(columns[0], columns[0][-1]))
        if held and (cut or held[-1][0][-1] != columns[0][0]):
            yield emit([*held, [c[:cut] for c in columns]])
            held = []
        elif cut:
            yield emit([[c[:cut] for c in columns]])
        held.append([c[cut:] for c in columns])
    if held:
        yield emit(held)


def near_links(prints: DataFrame) -> DataFrame:
    """Links ``a, b`` between ids of distinct fingerprints (``fp, id``) at most four bits apart, none lost.

    Each of three segments is indexed with each of its bits left out, 64 variants in all: of four
    differing bits some segment has at most one, and two segments that differ in one bit or none
    share the variant without it.  Equal variants meet by hash partitioning; every pair of a run is
    compared (long runs by spreading from print to print), and links of a forest leave the task.
    """
    bit = F.col("_bit")
    keys = [F.when(bit < stop, F.shiftleft(bit, 22) + F.shiftrightunsigned("fp", at).bitwiseAND(F.lit((1 << (stop - at)) - 1)).bitwiseAND(F.bitwise_not(F.expr(f"shiftleft(1L, cast(_bit - {at} as int))")))) for at, stop in zip(SEGMENTS, SEGMENTS[1:], strict=False)]
    variants = prints.select("fp", "id", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(63).cast("long"))).alias("_bit")).select(F.coalesce(*keys).alias("key"), "fp", "id")
    met = variants.repartition("key").sortWithinPartitions("key")
    return met.mapInArrow(_verified, "a long, b long")


def simhash_classes(docs: DataFrame) -> DataFrame:
    """Return ``doc_id, fingerprint, component_id`` for every row.

    Equal fingerprints stand as one print with their smallest id, so groups of copies cost one row
    from there on, and a print that many rows share stays where its rows are.  Null and empty texts
    have the fingerprint zero, which links like any other; texts of fewer than four words are one
    shingle; a very long text is hashed shingle by shingle; repeated rows get the same class; rows
    without an id link nothing and are in the class of their print, if a row with an id has it, else
    in none (null); an empty table gives an empty result; other columns are not read.
    """
    before = tables()
    prints = written(docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(_fingerprints, "doc_id long, fp long"), "fingerprints")
    distinct = written(prints.groupBy("fp").agg(F.min("doc_id").alias("id"), F.count("*").alias("n")), "distinct-prints")
    rows = distinct.count()
    classes = components(near_links(distinct.where("id IS NOT NULL").select("fp", "id")), rows=rows)
    named = distinct.join(classes, F.col("id") == F.col("node"), "left").select("fp", F.coalesce("component", "id").alias("component_id"), "n")
    named = written(named, "named-prints", rows=rows)
    drop_since(before, prints, named)
    joined = join_counted(prints, named, ["fp"], "n")
    return joined.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def keep_first_of_class(docs: DataFrame) -> DataFrame:
    """One document of each near-duplicate class: the one with the smallest id, once if it is repeated.

    Rows without an id stay; columns of any name pass through.
    """
    before = tables()
    heads = simhash_classes(docs).where("doc_id = component_id").groupBy(F.col("doc_id").alias("_head")).agg(F.count("*").alias("_rows"))
    heads = written(heads, "heads")
    drop_since(before, heads)
    boxed = docs.select(F.struct("*").alias("_row"), F.col("doc_id").cast("long").alias("_id"))
    kept = boxed.join(heads, F.col("_id") == F.col("_head"), "left").where("_head IS NOT NULL OR _id IS NULL")
    whole = [F.col("_row").getField(c).alias(c) for c in docs.columns]
    if heads.where("_rows > 1").isEmpty():
        return kept.select(*whole)
    again = kept.where("_rows > 1").dropDuplicates(["_id"])
    return kept.where("coalesce(_rows, 1) = 1").union(again).select(*whole)
