"""Benchmark items inside long documents: size-partitioned MinHash containment search."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from spanjoin.llm.codepoints import chunks, distinct, distinct_pairs, word_shingles
from spanjoin.plans.durable import written
from spanjoin.plans.prefix import sum_before

WIDTH = 5
CONTAINMENT = 0.8
#: Item shingles of one block of queries; its index (about 40 bytes a shingle) is all that is broadcast.
BLOCK_SHINGLES = 1_000_000
#: Minima of a sketch, of an item and of a window alike.
BINS = 64
#: Shingles of the largest items of the first partition; each partition goes to twice the one before.  Smaller items need no sketch.
FIRST_SIZE, SHORT_SHINGLES = 16, 8
_FILTER_BITS = 22
_NONE = np.uint64(np.iinfo(np.uint64).max)


def partition_of(sizes: np.ndarray) -> np.ndarray:
    """Number of the size partition of items with so many shingles; short items have none, -1."""
    level = np.ceil(np.log2(np.maximum(sizes, 1) / FIRST_SIZE)).astype(np.int64)
    return np.where(sizes <= SHORT_SHINGLES, -1, np.maximum(level, 0))


def sketches(hashes: np.ndarray, owner: np.ndarray, count: int) -> np.ndarray:
    """One-permutation MinHash: for each of ``count`` owners the least hash of each of ``BINS`` ranges."""
    least = np.full(count * BINS, _NONE, np.uint64)
    np.minimum.at(least, owner * BINS + (hashes // np.uint64(2**64 // BINS)).astype(np.int64), hashes)
    return least.reshape(count, BINS)


def window_sketches(hashes: np.ndarray, owner: np.ndarray, texts: int, levels: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """For each size partition the sketches of the windows of all texts, and the text of each.

    A partition's windows are twice as long as its largest items and overlap by half, so what fits an
    item fits a window.  The least hashes of a stretch are those of its halves, so every partition
    comes from the one before and shingles are looked at once.
    """
    size = np.bincount(owner, minlength=texts)
    within = np.arange(len(hashes)) - np.repeat(np.cumsum(size) - size, size)
    blocks = -(-size // FIRST_SIZE)
    first = np.cumsum(blocks) - blocks
    least = sketches(hashes, first[owner] + within // FIRST_SIZE, int(blocks.sum()))
    for _ in range(levels):
        of = np.repeat(np.arange(texts), blocks)
        paired = of[1:] == of[:-1]
        alone = np.flatnonzero(blocks == 1)
        first = np.cumsum(blocks) - blocks
        yield np.concatenate([np.minimum(least[:-1][paired], least[1:][paired]), least[first[alone]]]), np.concatenate([of[:-1][paired], alone])
        halved = -(-blocks // 2)
        inside = np.arange(int(halved.sum())) - np.repeat(np.cumsum(halved) - halved, halved)
        if len(inside):
            least = np.minimum.reduceat(least, np.repeat(first, halved) + 2 * inside, axis=0)
        blocks = halved


@dataclass
class Table:
    """Items by hash, behind a bit filter."""

    hashes: np.ndarray
    items: np.ndarray
    bits: np.ndarray = field(init=False)

    def __post_init__(self):
        order = np.argsort(self.hashes, kind="stable")
        self.hashes, self.items = self.hashes[order], self.items[order]
        self.bits = np.zeros(1 << _FILTER_BITS, bool)
        self.bits[self._bit(self.hashes)] = True

    @staticmethod
    def _bit(hashes: np.ndarray) -> np.ndarray:
        return (hashes & np.uint64((1 << _FILTER_BITS) - 1)).astype(np.int64)

    def find(self, hashes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """``(place in hashes, item)`` for every hash that an item has."""
        maybe = np.flatnonzero(self.bits[self._bit(hashes)])
        low, high = (np.searchsorted(self.hashes, hashes[maybe], side=s) for s in ("left", "right"))
        many = high - low
        place = np.repeat(maybe, many)
        return place, self.items[np.repeat(low - np.cumsum(many) + many, many) + np.arange(len(place))]


@dataclass
class Index:
    """A block of items: exact shingles of all, shingles of the short ones by width, sketches of the others by size partition."""

    ids: list
    sizes: np.ndarray
    exact: Table
    short: dict[int, Table]
    partitions: dict[int, Table]

    @classmethod
    def of(cls, ids: list, owners: np.ndarray, hashes: np.ndarray, widths: np.ndarray) -> Index:
        sizes = np.bincount(owners, minlength=len(ids))
        level = partition_of(sizes)
        small = level[owners] < 0
        short = {int(w): Table(hashes[small & (widths == w)], owners[small & (widths == w)]) for w in np.unique(widths[small])}
        partitions = {}
        for k in sorted({*level.tolist()} - {-1}):
            members = np.flatnonzero(level == k)
            mine = level[owners] == k
            least = sketches(hashes[mine], np.searchsorted(members, owners[mine]), len(members))
            item, column = np.nonzero(least != _NONE)
            partitions[k] = Table(least[item, column], members[item])
        return cls(ids, sizes, Table(hashes, owners), short, partitions)


def contained_items(texts: list[str], index: Index, share: float) -> list[tuple[int, int, int]]:
    """``(text, item, shared shingles)`` for every item with ``share`` of its shingles in the text."""
    out: list[tuple[int, int, int]] = []
    for a, b in chunks(texts):
        found = word_shingles(texts[a:b], WIDTH)
        text, item = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]

        def met(of: np.ndarray, hits: tuple[np.ndarray, np.ndarray], text=text, item=item) -> None:
            text.append(of[hits[0]])
            item.append(hits[1])

        brief = {w: found if w == WIDTH else word_shingles(texts[a:b], w) for w in index.short}
        for w, shingles in brief.items():
            met(shingles.owner, index.short[w].find(shingles.hashes))
        for k, (least, of) in enumerate(window_sketches(found.hashes, found.owner, b - a, max(index.partitions, default=-1) + 1)):
            if k in index.partitions:
                window, column = np.nonzero(least != _NONE)
                met(of[window], index.partitions[k].find(least[window, column]))
        text, item, _ = distinct_pairs(np.concatenate(text), np.concatenate(item))
        if not len(text):
            continue
        chosen = np.zeros(b - a, bool)
        chosen[text] = True
        held: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
        for shingles in {id(s): s for s in (found, *brief.values())}.values():
            mine = chosen[shingles.owner]
            hashes, owner = shingles.hashes[mine], shingles.owner[mine]
            place, hit = index.exact.find(hashes)
            held.append((owner[place], hit, hashes[place]))
        owner, hit, hashes = (np.concatenate(x) for x in zip(*held, strict=True))
        key = owner * len(index.ids) + hit
        key, _, _ = distinct_pairs(key, hashes)
        key, shared = distinct(key), distinct_pairs(key, np.zeros_like(key))[2]
        wanted = np.isin(key, text * len(index.ids) + item) & (shared >= share * index.sizes[key % len(index.ids)])
        out += zip((a + key[wanted] // len(index.ids)).tolist(), (key[wanted] % len(index.ids)).tolist(), shared[wanted].tolist(), strict=True)
    return out


def _shingles_of(texts: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Owner, distinct shingle and its width; a text of fewer words than a shingle is one shingle of all its words."""
    found = word_shingles(texts, WIDTH)
    parts = [(found.owner, found.hashes, np.full(len(found.owner), WIDTH))]
    left = np.setdiff1d(np.arange(len(texts)), found.owner)
    for w in range(WIDTH - 1, 0, -1):
        less = word_shingles([texts[i] for i in left], w)
        parts.append((left[less.owner], less.hashes, np.full(len(less.owner), w)))
        left = np.setdiff1d(left, left[less.owner])
    owner, hashes, width = (np.concatenate(x) for x in zip(*parts, strict=True))
    order = np.lexsort((hashes, owner))
    owner, hashes, width = owner[order], hashes[order], width[order]
    first = np.ones(len(owner), bool)
    first[1:] = (owner[1:] != owner[:-1]) | (hashes[1:] != hashes[:-1])
    return owner[first].astype(np.int64), hashes[first], width[first]


def _listed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Key and text in; key, shingle and width out."""
    for batch in batches:
        texts = [t or "" for t in batch.column(1).to_pylist()]
        for a, b in chunks(texts):
            owner, hashes, width = _shingles_of(texts[a:b])
            yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(owner + a)), pa.array(hashes.view(np.int64)), pa.array(width, pa.int32())], names=["key", "shingle", "width"])


def _items(items: DataFrame, block_shingles: int) -> DataFrame:
    """``item_id, shingle, width, n, block``: the distinct shingles of each item, its size and its block.

    Items are laid end to end and cut into blocks of half the bound, which none with at most half the
    bound can exceed; larger items have no block.
    """
    listed = items.select(F.col("item_id").cast("long"), "text").mapInArrow(_listed, "key long, shingle long, width int").distinct()
    table = written(listed.withColumnRenamed("key", "item_id"), "items")
    sizes = table.groupBy("item_id").agg(F.count("*").alias("n"))
    half = max(1, block_shingles // 2)
    fits = sizes.where(F.col("n") <= half).withColumn("all", F.lit(0)).withColumn("_order", F.coalesce("item_id", F.lit(0)))
    placed = sum_before(fits, "all", ["item_id"], "n", "before", F.floor(F.col("_order") / 4096)).select(F.col("item_id").alias("_placed"), F.floor(F.col("before") / half).alias("block"))
    sized = sizes.join(placed, F.col("item_id").eqNullSafe(F.col("_placed")), "left").select(F.col("item_id").alias("_item"), "n", "block")
    return written(table.join(sized, F.col("item_id").eqNullSafe(F.col("_item"))).drop("_item"), "item-blocks")


def _blocks(table: DataFrame) -> Iterator[Index]:
    """Indexes over blocks of items of a bounded size; without any item, none."""
    last = table.agg(F.max("block")).first()[0]
    for k in range(-1 if last is None else int(last) + 1):
        rows = table.where(F.col("block") == k).select("item_id", "shingle", "width").toArrow()
        if rows.num_rows:
            coded = rows["item_id"].combine_chunks().dictionary_encode(null_encoding="encode")
            yield Index.of(coded.dictionary.to_pylist(), coded.indices.to_numpy().astype(np.int64), rows["shingle"].to_numpy().view(np.uint64), rows["width"].to_numpy())


def _text_key() -> list[Column]:
    return [F.xxhash64("text").alias("_h"), F.xxhash64(F.lit(1), "text").alias("_g")]


def _with_giants(docs: DataFrame, table: DataFrame, share: float) -> DataFrame | None:
    """``_h, _g, item_id, shared, item_shingles`` of texts that hold an item too large for a block; None if there is no such item.

    Such an item fits few texts: only those with enough characters are taken apart, and their
    shingles meet the item's in an equality join.
    """
    giants = table.where("block IS NULL")
    least = giants.agg(F.min("n")).first()[0]
    if least is None:
        return None
    large = docs.select("text").where(F.char_length("text") >= int(share * least)).select(F.struct(*_text_key()).alias("key"), "text").dropDuplicates(["key"])
    listed = large.mapInArrow(_listed, "key struct<_h:bigint,_g:bigint>, shingle long, width int").select("key", "shingle")
    counted = listed.join(giants.select("item_id", "shingle", "n"), "shingle").groupBy("key", "item_id", "n").agg(F.count("*").alias("shared"))
    return counted.where(F.col("shared") >= share * F.col("n")).select("key._h", "key._g", "item_id", "shared", F.col("n").alias("item_shingles"))


_PAIRS = "doc_id long, item_id long, shared long, item_shingles long"


def contaminated_pairs(docs: DataFrame, items: DataFrame, share: float = CONTAINMENT, block_shingles: int = BLOCK_SHINGLES) -> DataFrame:
    """Return ``doc_id, item_id, shared, item_shingles`` for every benchmark item found in a document.

    Found means: at least ``share`` of the item's distinct five-word shingles are in the document
    (words are runs of letters and digits, case aside); an item of fewer words is one shingle of all
    its words.  Items are the query set, broadcast in blocks of bounded size; documents are scanned
    once for each block, not shuffled.

    Items are partitioned by their number of shingles, up to 16, 32, 64 and so on, and each has a
    sketch of ``BINS`` minima.  For a partition up to u every stretch of 2u shingles of a document, a
    step of u on, has a sketch of the same size; an item that shares a minimum with one is a
    candidate, and is verified by its exact shingles over the whole document.  A containment of 0.8
    in a window is a Jaccard of 0.8q / (q + 2u - 0.8q), at least 0.19 as u is below 2q: 64 rows
    of one minimum each miss it with probability 1e-6.  Items of at most ``SHORT_SHINGLES`` shingles
    are looked up among all shingles, so none of them is missed; items of more shingles than half a
    block meet the documents in an equality join instead.

    Null and empty texts hold nothing, and a null or empty item is in nothing; an item whose id is
    null comes back with a null id; items with the same id count as one; repeated document rows give
    repeated pairs; empty tables give an empty result; other columns are not read.  A very long text
    is hashed in pieces and takes about 10 bytes for each of its words in each step.
    """
    table, found = _items(items, block_shingles), docs.sparkSession.createDataFrame([], _PAIRS)
    for index in _blocks(table):
        shared = docs.sparkSession.sparkContext.broadcast(index)

        def search(batches: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                hits = contained_items([t or "" for t in batch.column(1).to_pylist()], shared.value, share)
                text, item, n = (np.array([h[i] for h in hits], np.int64) for i in range(3))
                known = shared.value
                columns = [batch.column(0).take(pa.array(text)), pa.array([known.ids[i] for i in item], pa.int64()), pa.array(n), pa.array(known.sizes[item])]
                yield pa.RecordBatch.from_arrays(columns, names=["doc_id", "item_id", "shared", "item_shingles"])

        found = found.union(docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(search, _PAIRS))
    giants = _with_giants(docs, table, share)
    if giants is None:
        return found
    keyed = docs.select(F.col("doc_id").cast("long").alias("doc_id"), *_text_key())
    return found.union(keyed.join(giants, ["_h", "_g"]).select("doc_id", "item_id", "shared", "item_shingles"))


def drop_contaminated(docs: DataFrame, items: DataFrame, share: float = CONTAINMENT, block_shingles: int = BLOCK_SHINGLES) -> DataFrame:
    """The rows of ``docs`` in which no item is found, with all their columns, whatever their names; a filter without a shuffle."""
    at, kept = docs.columns.index("text"), docs
    table = _items(items, block_shingles)
    for index in _blocks(table):
        shared = docs.sparkSession.sparkContext.broadcast(index)

        def clean(batches: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                texts = [t or "" for t in batch.column(at).to_pylist()]
                hit = {t for t, _, _ in contained_items(texts, shared.value, share)}
                yield batch.filter(pa.array([i not in hit for i in range(len(texts))], pa.bool_()))

        kept = kept.mapInArrow(clean, docs.schema)
    giants = _with_giants(docs, table, share)
    if giants is None:
        return kept
    boxed = kept.select(F.struct("*").alias("_row"), *_text_key())
    return boxed.join(giants.select("_h", "_g").distinct(), ["_h", "_g"], "left_anti").select(*(F.col("_row").getField(c).alias(c) for c in docs.columns))
