"""Fuzzy line dedup: MinHash bands over character shingles, exact Jaccard, one line kept of each class."""

from __future__ import annotations

import functools
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401  binds pa.compute
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from spanjoin.llm.codepoints import CHUNK_CHARS, char_shingles, chunks, distinct, distinct_pairs, mix, slide, sorted_places, with_like_prefix
from spanjoin.plans.components import components
from spanjoin.plans.durable import drop_since, tables, written
from spanjoin.plans.skew import join_counted

WIDTH = 9
JACCARD = 0.8
#: A pair at Jaccard 0.8 shares a band with probability 1 - (1 - 0.8**5)**16 = 0.998.
BANDS, ROWS = 16, 5
#: Members, and characters of all members, of a candidate group that one task compares; larger groups are cut into blocks.
BLOCK_LINES, BLOCK_CHARS = 2048, 4_000_000
#: Members of a large group that all its blocks see first.
HEADS = 16
#: A line that holds a character which is not white space.
_WORD = r"[^\p{IsWhite_Space}\x1C-\x1F]"
_BINS = BANDS * ROWS
_EMPTY = np.uint32(0xFFFFFFFF)
_MAP_BITS = (20, 28)
#: Keys that a task remembers as banded, and rows of a bucket of bands that it holds before it looks for heavy ones.
_SEEN_KEYS, _RUN_ROWS = 200_000, 2_000_000
#: Rows of bands that a task gathers before it sends them, and the most that go as one packed row.
_SENT_ROWS, _PACK_ROWS = 1 << 20, 256
#: About how many rows of bands a bucket has, the fewest buckets, and the most until buckets grow with the input.
_BUCKET_ROWS, _BUCKETS = 1 << 15, (1 << 10, 1 << 16)
#: Bytes of text of whole tiles whose shingles are held at once.
_TILE_CHARS = 200_000


@functools.cache
def _lenders() -> np.ndarray:
    """For each attempt and bin, the bin that an empty one borrows from."""
    column = np.arange(_BINS, dtype=np.uint64) * np.uint64(64)
    return np.stack([(mix(column + np.uint64(attempt)) % np.uint64(_BINS)).astype(np.int64) for attempt in range(64)])


def signatures(texts: list[str]) -> np.ndarray:
    """One-permutation MinHash of character shingles: a row of 32-bit minima for each text.

    Bins that no shingle fell into borrow from others in an order that depends on the bin alone, so
    like texts borrow alike.  A text longer than a chunk is hashed in overlapping pieces.
    """
    flat = np.full(len(texts) * _BINS, _EMPTY, np.uint32)
    pieces, owner = slide(texts, WIDTH - 1)
    for a, b in chunks(pieces):
        found = char_shingles(pieces[a:b], WIDTH, ordered=False)
        halves = found.hashes.astype("<u8", copy=False).view("<u4")
        bins = halves[1::2].astype(np.int64)
        bins *= _BINS
        bins >>= 32
        bins += owner[a:b][found.owner] * _BINS
        np.minimum.at(flat, bins, halves[::2] & np.uint32(0xFFFFFFFE))
    first = flat.reshape(-1, _BINS)
    empty = first == _EMPTY
    single = empty.sum(axis=1) >= _BINS - 1  # all bins of such a row borrow one number
    out = np.where(single[:, None], first.min(axis=1)[:, None], first)
    at = np.flatnonzero(empty & ~single[:, None])
    column = at % _BINS
    base, filled = at - column, out.reshape(-1)
    for lender in _lenders()[1:]:
        if not len(at):
            break
        value = flat[base + lender[column]]
        got = value != _EMPTY
        filled[at[got]] = value[got]
        at, base, column = at[~got], base[~got], column[~got]
    if len(at):
        filled[at] = first.min(axis=1)[at // _BINS]
    return out


def band_keys(signature: np.ndarray) -> np.ndarray:
    """A 64-bit key for each row and band."""
    keys = np.repeat(np.arange(1, BANDS + 1, dtype=np.uint64)[None], len(signature), axis=0)
    for i in range(ROWS):
        keys = mix(keys * np.uint64(31) ^ signature[:, i::ROWS].astype(np.uint64))
    return keys


def shingle_sets(texts: list[str]) -> list[np.ndarray]:
    """The sorted distinct shingle hashes of each text."""
    pieces, owner = slide(texts, WIDTH - 1)
    parts: list[list[np.ndarray]] = [[] for _ in texts]
    for a, b in chunks(pieces):
        found = char_shingles(pieces[a:b], WIDTH)
        cuts = np.searchsorted(found.owner, np.arange(b - a + 1))
        for i, (x, y) in enumerate(zip(cuts, cuts[1:], strict=False)):
            parts[owner[a + i]].append(distinct(found.hashes[x:y]))
    return [p[0] if len(p) == 1 else distinct(np.concatenate(p)) for p in parts]


def jaccard(a: np.ndarray, b: np.ndarray) -> float:
    """Of two sorted sets of shingle hashes."""
    few, many = (a, b) if len(a) < len(b) else (b, a)
    if not len(few):
        return 0.0 if len(many) else 1.0
    at = many.searchsorted(few)
    at[at == len(many)] = 0
    shared = np.count_nonzero(many[at] == few)
    return shared / (len(a) + len(b) - shared)


def shingle_numbers(texts: list[str]) -> tuple[list[np.ndarray], int]:
    """The distinct shingles of each text as numbers from 0, equal shingles of all texts the same one, and how many there are."""
    if max(map(len, texts)) > CHUNK_CHARS:
        sets = shingle_sets(texts)
        hashes, owners = np.concatenate(sets), np.repeat(np.arange(len(sets)), [len(x) for x in sets])
    else:
        found = [(a, char_shingles(texts[a:b], WIDTH)) for a, b in chunks(texts)]
        hashes, owners = np.concatenate([x.hashes for _, x in found]), np.concatenate([x.owner + a for a, x in found])
    at = sorted_places(hashes)
    new = np.ones(len(at), bool)
    ordered = hashes[at]
    np.not_equal(ordered[1:], ordered[:-1], out=new[1:])
    numbers = np.empty(len(at), np.int64)
    numbers[at] = np.cumsum(new) - 1
    by = owners[at]
    keep = np.ones(len(at), bool)
    keep[at[1:][~new[1:] & (by[1:] == by[:-1])]] = False
    numbers, cuts = numbers[keep], np.searchsorted(owners[keep], np.arange(len(texts) + 1))
    return [numbers[x:y] for x, y in zip(cuts, cuts[1:], strict=False)], int(new.sum())


def _key(line: Column) -> Column:
    """64-bit hash of a line: short to move; two lines that share it are both candidates, no more."""
    return F.xxhash64(line).alias("key")


def _rest(line: Column) -> Column:
    """A second hash under another seed: with the key it stands for the line itself."""
    return F.xxhash64(F.lit(1), line).alias("rest")


def _each_line(docs: DataFrame, **carried: Column) -> DataFrame:
    """``line_no, line`` of every line with a word, beside the carried columns; split in the JVM.

    What is carried is computed before the split, once for a text and not for each of its lines.
    """
    texts = docs.select(*(c.alias(n) for n, c in carried.items()), F.coalesce(F.col("text"), F.lit("")).alias("text"))
    return texts.select(*carried, F.posexplode(F.split("text", "\n", -1)).alias("line_no", "line")).where(F.col("line").rlike(_WORD))


def _band(buckets: int) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """Band keys of lines, once for equal lines that a task has met lately, as packed rows of a bucket."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: set[int] = set()
        held: list[np.ndarray] = []
        for batch in batches:
            keys, at = np.unique(batch.column(0).to_numpy(), return_index=True)
            at = at[[k not in seen for k in keys.tolist()]]
            hashes, texts = batch.column(0).to_numpy()[at], batch.column(1).take(pa.array(at)).to_pylist()
            if len(seen) > _SEEN_KEYS:
                seen.clear()
            seen.update(hashes.tolist())
            for a, b in chunks(texts):
                bands = band_keys(signatures(texts[a:b])).ravel()
                held.append(np.column_stack([bands, np.repeat(hashes[a:b].view(np.uint64), BANDS)]))
                if sum(map(len, held)) >= _SENT_ROWS:
                    yield _packed(np.concatenate(held), buckets)
                    held = []
        if held:
            yield _packed(np.concatenate(held), buckets)

    return run


def _packed(rows: np.ndarray, buckets: int) -> pa.RecordBatch:
    """``bucket, rows``: pairs of band and key by the bucket of the band, at most ``_PACK_ROWS`` in a row."""
    bucket = (rows[:, 0] % np.uint64(buckets)).astype(np.min_scalar_type(buckets - 1))
    order = np.argsort(bucket, kind="stable")
    bucket, rows = bucket[order], rows[order]
    start = np.flatnonzero(np.concatenate([[True], bucket[1:] != bucket[:-1]]))
    inside = np.arange(len(rows)) - np.repeat(start, np.diff(start, append=len(rows)))
    cut = np.flatnonzero(inside % _PACK_ROWS == 0)
    ends = np.append(cut, len(rows)).astype(np.int32) * np.int32(16)
    packs = pa.Array.from_buffers(pa.binary(), len(cut), [None, pa.py_buffer(ends), pa.py_buffer(rows)])
    return pa.RecordBatch.from_arrays([pa.array(bucket[cut].astype(np.int64)), packs], names=["bucket", "rows"])


def _unpacked(packs: pa.ChunkedArray) -> np.ndarray:
    """The pairs of packed rows."""
    found = [np.zeros(0, "<u8")]
    for part in packs.chunks:
        _, offsets, data = part.buffers()
        ends = np.frombuffer(offsets, np.int32)[part.offset : part.offset + len(part) + 1]
        found.append(np.frombuffer(data, "<u8", (ends[-1] - ends[0]) // 8, ends[0]))
    return np.concatenate(found).reshape(-1, 2)


def _runs(batches: Iterator[pa.RecordBatch], limit: int | None = None) -> Iterator[tuple[pa.Table, np.ndarray]]:
    """Rows sorted by their first column, as tables of whole runs with the start of each and the end.

    A run above ``limit`` rows comes in several tables.
    """
    held: list[pa.RecordBatch] = []
    for batch in batches:
        if not batch.num_rows:
            continue
        keys = batch.column(0)
        if held and keys[-1] == held[0].column(0)[-1] and keys[0] == keys[-1]:
            held.append(batch)
            if limit and sum(h.num_rows for h in held) >= limit:
                yield _starts(held)
                held = []
            continue
        cut = keys.index(keys[-1]).as_py()
        if held or cut:
            yield _starts([*held, batch.slice(0, cut)])
        held = [batch.slice(cut)]
    if held:
        yield _starts(held)


def _starts(parts: list[pa.RecordBatch]) -> tuple[pa.Table, np.ndarray]:
    table = pa.Table.from_batches(parts).combine_chunks()
    keys = table.column(0).to_numpy()
    change = np.ones(len(keys) + 1, bool)
    change[1:-1] = keys[1:] != keys[:-1]
    return table, np.flatnonzero(change)


def _groups(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Packed rows sorted by bucket in; the distinct lines of each band key that has two or more out.

    The group is named by a hash of its members, so that the bands that two lines share name one
    group.  Where a bucket has more rows than a task holds, a band with a large part of them comes
    in pieces from then on and is named by its key; the rows of the others wait for the bucket's end.
    """
    none = np.zeros((0, 2), np.uint64)
    held, of, heavy, bound = none, None, none[:, 0], _RUN_ROWS
    limit = max(1, _RUN_ROWS // _PACK_ROWS)
    for table, starts in _runs(batches, limit):
        if len(held) and table.column("bucket")[0] != of:
            yield _named(held, heavy)
            held, bound = none, _RUN_ROWS
        held, of = np.concatenate([held, _unpacked(table.column("rows"))]), table.column("bucket")[0]
        if table.num_rows < limit or len(starts) > 2:
            yield _named(held, heavy)
            held, bound = none, _RUN_ROWS
        elif len(held) >= bound:
            held = np.column_stack(distinct_pairs(held[:, 0], held[:, 1])[:2])
            bands, size = np.unique(held[:, 0], return_counts=True)
            heavy = np.union1d(heavy, bands[size >= max(2, _RUN_ROWS // 64)])
            apart = np.isin(held[:, 0], heavy)
            yield _named(held[apart], heavy)
            held = held[~apart]
            bound = max(bound, 2 * len(held))
    yield _named(held, heavy)


def _named(rows: np.ndarray, heavy: np.ndarray) -> pa.RecordBatch:
    """``group, key`` of the bands with two or more lines, and of all rows of heavy bands."""
    repeated = with_like_prefix(rows[:, 0])
    if len(heavy):
        repeated |= np.isin(rows[:, 0], heavy)
    bands, keys, _ = distinct_pairs(rows[repeated, 0], rows[repeated, 1])
    if not len(bands):
        return pa.RecordBatch.from_arrays([pa.array([], pa.int64())] * 2, names=["group", "key"])
    starts = np.flatnonzero(np.concatenate([[True], bands[1:] != bands[:-1]]))
    size = np.diff(starts, append=len(bands))
    pieces = np.isin(bands[starts], heavy)
    names = np.where(pieces, bands[starts], mix(np.add.reduceat(mix(keys), starts) + size.astype(np.uint64)))
    many = np.repeat((size > 1) | pieces, size)
    found = distinct_pairs(np.repeat(names, size)[many].view(np.int64), keys[many].view(np.int64))[:2]
    return pa.RecordBatch.from_arrays([pa.array(x) for x in found], names=["group", "key"])


def _tiles(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[pa.Table, np.ndarray]]:
    """Whole tiles, as many at once as have the characters of one chunk, or one tile."""
    for table, starts in _runs(batches):
        size = np.cumsum(pa.compute.binary_length(table.column("text")).to_numpy())
        at = 0
        while at < len(starts) - 1:
            done = size[starts[at] - 1] if starts[at] else 0
            to = max(at + 1, int(np.searchsorted(size[starts[1:] - 1], done + _TILE_CHARS, side="right")))
            yield table.slice(starts[at], starts[to] - starts[at]), starts[at : to + 1] - starts[at]
            at = to


def _verify(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows sorted by tile in (tile, id, known, text); links between lines that are alike out.

    In a tile a line is compared with one line of every class found so far and, where that fails,
    with the class's other lines, so no link is lost and a class of copies costs a comparison each.
    Lines with the same ``known`` are one class from the start.
    """
    for table, starts in _tiles(batches):
        ids, known, texts = (table.column(n).to_pylist() for n in ("id", "known", "text"))
        left, right, (sets, count) = [], [], shingle_numbers(texts)
        size, marked = [len(x) for x in sets], np.zeros(count, bool)

        def alike(a: int, b: int, size=size, sets=sets, marked=marked) -> bool:
            """Whether two lines are alike; the shingles of ``b`` are marked."""
            if size[a] < JACCARD * size[b] or size[b] < JACCARD * size[a]:
                return False
            shared = np.count_nonzero(marked[sets[a]])
            return shared / (size[a] + size[b] - shared) >= JACCARD

        for a, b in zip(starts, starts[1:], strict=False):
            classes: list[list[int]] = []
            home: dict[int, list[int]] = {}
            for i in range(a, b):
                joined = home.get(known[i])
                if earlier := list(classes):
                    marked[sets[i]] = True
                for members in earlier:
                    if members is joined:
                        continue
                    near = next((m for m in members if alike(m, i)), None)
                    if near is None:
                        continue
                    left.append(ids[near])
                    right.append(ids[i])
                    if joined is None:
                        joined = members
                    else:
                        joined += members
                        classes.remove(members)
                        home |= {k: joined for k, v in home.items() if v is members}
                if joined is None:
                    joined = []
                    classes.append(joined)
                joined.append(i)
                if earlier:
                    marked[sets[i]] = False
                if known[i] is not None:
                    home[known[i]] = joined
        yield pa.RecordBatch.from_arrays([pa.array(left, pa.int64()), pa.array(right, pa.int64())], names=["a", "b"])


def _texts_of(docs: DataFrame, keys: DataFrame) -> tuple[DataFrame, int]:
    """``id, key, rest, text`` for the distinct lines with a wanted key and a few more, and about how many.

    A bitmap of bounded size spares the other lines the shuffle.
    """
    count = keys.count()
    bits = int(np.clip(int(16 * count).bit_length(), *_MAP_BITS))
    mask = (1 << bits) - 1
    at = F.col("key").bitwiseAND(F.lit(mask)) + 1
    parts = keys.groupBy(F.bitmap_bucket_number(at).alias("k")).agg(F.bitmap_construct_agg(F.bitmap_bit_position(at)).alias("map")).collect()
    wanted = np.zeros((1 << bits) // 8, np.uint8)
    for part in parts:
        wanted[(part["k"] - 1) * 4096 : part["k"] * 4096] = np.frombuffer(part["map"], np.uint8)
    shared = docs.sparkSession.sparkContext.broadcast(wanted)

    def pick(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = shared.value
        for batch in batches:
            place = batch.column(0).to_numpy() & mask
            hit = known[place >> 3] >> (place & 7).astype(np.uint8) & 1
            yield batch.filter(pa.array(hit.astype(bool)))

    lines = _each_line(docs).select(_key(F.col("line")), _rest(F.col("line")), F.col("line").alias("text"))
    few = lines.mapInArrow(pick, "key long, rest long, text string").dropDuplicates(["key", "rest"])
    return written(few.withColumn("id", F.monotonically_increasing_id()), "line-texts", rows=count), count


def _links(dealt: DataFrame, texts: DataFrame, rows: int) -> DataFrame:
    """Verified links of lines dealt to tiles (``id, tile, known``)."""
    full = dealt.join(texts.select("id", "text"), "id").select("tile", "id", "known", "text")
    found = full.repartition("tile").sortWithinPartitions("tile").mapInArrow(_verify, "a long, b long")
    return written(found, "line-links", rows=rows)


def _tile(block: Column) -> Column:
    return F.xxhash64("group", block)


def _alike(docs: DataFrame, count: int) -> tuple[DataFrame, DataFrame]:
    """Verified links ``a, b`` between distinct lines, of ``count`` in all, and the lines that the ids stand for.

    A group that one task can compare is one tile.  A larger one is cut into blocks that compare
    their own lines and a few heads of the group; then only the lines that are still outside the
    group's main class are compared with all its blocks.  So a group of a million copies costs a few
    comparisons a line, and no two lines of a group are left unjoined that are alike.
    """
    buckets = int(np.clip(count * BANDS // _BUCKET_ROWS, *_BUCKETS))
    bands = _each_line(docs).select(_key(F.col("line")), "line").mapInArrow(_band(buckets), "bucket long, rows binary")
    met = bands.repartition("bucket").sortWithinPartitions("bucket").mapInArrow(_groups, "group long, key long")
    groups = written(met.dropDuplicates(["group", "key"]), "line-groups")
    rows = groups.count()
    texts, lines = _texts_of(docs, groups.select("key").distinct())
    members = written(groups.join(texts.select("key", "id", F.length("text").alias("size")), "key").drop("key"), "line-members", rows=rows)
    need = F.greatest(F.ceil(F.count("*") / BLOCK_LINES), F.ceil(F.sum("size") / BLOCK_CHARS), F.lit(1)).cast("int")
    blocks = members.groupBy("group").agg(need.alias("blocks"))
    nothing = F.lit(None).cast("long").alias("known")
    dealt = members.join(blocks, "group").withColumn("block", F.pmod(F.xxhash64("id"), F.col("blocks")).cast("int"))
    own = dealt.select("id", _tile(F.col("block")).alias("tile"), nothing)
    large = dealt.where("blocks > 1")
    if blocks.where("blocks > 1").isEmpty():
        return _links(own, texts, rows), texts

    everywhere = F.explode(F.transform(F.sequence(F.lit(0), F.col("blocks") - 1), _tile)).alias("tile")
    heads = large.withColumn("_n", F.row_number().over(Window.partitionBy("group").orderBy("id"))).where(F.col("_n") <= HEADS)
    first = _links(own.union(heads.select("id", everywhere, nothing)).distinct(), texts, rows)
    classes = components(first, rows=lines)
    placed = large.join(classes, F.col("id") == F.col("node"), "left").withColumn("known", F.coalesce("component", "id"))
    sizes = placed.groupBy("group", "known").agg(F.count("*").alias("n"))
    main = sizes.groupBy("group").agg(F.max_by("known", F.struct("n", "known")).alias("main"), F.count("*").alias("classes")).where("classes > 1")
    again = written(placed.join(main, "group").select("group", "blocks", "block", "id", "known", "main"), "line-again", rows=rows)
    outside = again.where("known <> main").select("id", everywhere, "known")
    second = _links(again.select("id", _tile(F.col("block")).alias("tile"), "known").union(outside).distinct(), texts, rows)
    return first.union(second), texts


def line_classes(docs: DataFrame) -> DataFrame:
    """Return ``doc_id, version, line_no, class_doc, class_line, kept`` for every line that holds a word.

    Lines are alike if at least 0.8 of their distinct 9-character shingles (case aside) are shared;
    classes are what chains of such links join, equal lines always.  A class keeps its first line, by
    document id, then text version (a hash of the text, which tells rows with one id apart), then
    line number; repeated rows of a document keep and lose the same lines.  Lines without a word,
    null and empty texts give no row, an empty table an empty result; other columns are not read.  A
    very long line is hashed in pieces; what a task holds of it is its shingle set.
    """
    place, before = F.struct("doc_id", "version", "line_no"), tables()
    listed = _each_line(docs, doc_id=F.col("doc_id").cast("long"), version=F.xxhash64("text"))
    lines = written(listed.select("doc_id", "version", "line_no", _key(F.col("line")), _rest(F.col("line"))), "lines")
    links, texts = _alike(docs, lines.count())
    classes = components(links, rows=links.count()).join(texts.select("id", "key", "rest"), F.col("node") == F.col("id")).select("key", "rest", "component")
    firsts = lines.groupBy("key", "rest").agg(F.min(place).alias("first"), F.count("*").alias("n"))
    named = written(firsts.join(classes, ["key", "rest"], "left"), "first-lines")
    linked, alone = named.where("component IS NOT NULL"), named.where("component IS NULL").select("key", "rest", F.col("first").alias("head"), "n")
    heads = linked.groupBy("component").agg(F.min("first").alias("head"))
    keeper = written(linked.join(heads, "component").select("key", "rest", "head", "n").union(alone), "line-heads")
    drop_since(before, lines, keeper)
    return join_counted(lines, keeper, ["key", "rest"], "n").select(
        "doc_id", "version", "line_no", F.col("head.doc_id").alias("class_doc"), F.col("head.line_no").alias("class_line"), (F.col("head") == place).alias("kept")
    )


def drop_repeated_lines(docs: DataFrame) -> DataFrame:
    """``docs`` with every line removed that another line stands for; rows and columns stay, a null text stays null.

    Columns of any name pass through; a text of many lines takes time in proportion to its length.
    """
    judged = line_classes(docs).where("NOT kept")
    lost = judged.groupBy(F.col("doc_id").alias("_doc"), F.col("version").alias("_version")).agg(F.collect_set("line_no").alias("_lost"))
    boxed = docs.select(F.struct("*").alias("_row"), F.col("doc_id").cast("long").alias("_id"), F.xxhash64("text").alias("_hash"))
    joined = boxed.join(lost, F.col("_id").eqNullSafe(F.col("_doc")) & (F.col("_hash") == F.col("_version")), "left")
    text = F.col("_row").getField("text")

    def without(parts: Column) -> Column:
        kept = F.array_except(F.sequence(F.lit(0), F.size(parts) - 1), F.col("_lost"))
        return F.array_join(F.transform(kept, lambda i: F.get(parts, i)), "\n")

    # The one-element array binds the split lines, which would else be split again for each line.
    left = F.element_at(F.transform(F.array(F.split(text, "\n", -1)), without), 1)
    cleaned = F.when(F.col("_lost").isNull(), text).otherwise(left)
    return joined.select(*(cleaned.alias(c) if c == "text" else F.col("_row").getField(c).alias(c) for c in docs.columns))
