"""Token counts and token ids through a memo of pre-tokens."""

from __future__ import annotations

import functools
import itertools
import json
import operator
import os
import re
import unicodedata
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401  binds pa.compute
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from spanjoin.plans.durable import written

VOCABULARY = "word_bpe_49k.json"
#: Characters of a text that are cut into pre-tokens at once; cuts fall on white space.
SEGMENT_CHARS = 1 << 20
#: Entries of a worker's memo before it starts anew.
MEMO_ENTRIES = 600_000
#: Chunks of documents whose vocabularies meet.
GROUP_CHUNKS = 256
#: Pre-tokens that the library gets in one line.
_LINE_WORDS = 1000
#: Marks that begin no contraction.
_MARKS = ".,;:!?"
#: Separators that str.split() takes for white space and the vocabulary does not.
_SEPARATORS = re.compile("[\x1c-\x1f]")


def vocabulary_path(name: str) -> str:
    """An absolute path as it is, or the place of a public vocabulary file on this machine."""
    if os.path.isabs(name):
        return name
    from spanjoin import _tokenizer_assets

    return _tokenizer_assets.path(name)


def segments(text: str, limit: int = SEGMENT_CHARS) -> Iterator[str]:
    """Slices of at most ``limit`` characters, cut before a space or line break; without any, longer ones."""
    at = 0
    while len(text) - at > limit:
        cut = max(text.rfind(" ", at + 1, at + limit), text.rfind("\n", at + 1, at + limit))
        if cut < 0:
            later = [x for x in (text.find(" ", at + limit), text.find("\n", at + limit)) if x >= 0]
            if not later:
                break
            cut = min(later)
        yield text[at:cut]
        at = cut
    yield text[at:] if at else text


class WordPieces:
    """The pre-tokens of a text as the vocabulary file cuts them, and the pieces of each.

    A piece sequence depends on its pre-token alone, so the library sees each pre-token once for as
    long as the memo holds it.  Strings of special tokens stand for themselves, as by the library's
    default.
    """

    def __init__(self, vocabulary: str = VOCABULARY):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        import regex
        from tokenizers import Tokenizer, pre_tokenizers

        path = vocabulary_path(vocabulary)
        self.library = Tokenizer.from_file(path)
        with open(path, encoding="utf-8") as file:
            rules = json.load(file)["pre_tokenizer"]["pretokenizers"][0]["pattern"]["Regex"]
        self._cut = regex.compile(rules.replace(r"\s", r"\p{White_Space}")).findall
        self.special = {t.content: i for i, t in self.library.get_added_tokens_decoder().items()}
        self._special = regex.compile("(" + "|".join(map(regex.escape, sorted(self.special, key=len, reverse=True))) + ")")
        self._marks = tuple(self.special)
        self.id_type = np.dtype("<u2" if self.library.get_vocab_size() <= 1 << 16 else "<u4")
        # The model alone, for pre-tokens that are normal and cut already.
        self._model = Tokenizer.from_file(path)
        self._model.normalizer = None
        self._model.pre_tokenizer = pre_tokenizers.Sequence([pre_tokenizers.WhitespaceSplit(), pre_tokenizers.ByteLevel(add_prefix_space=False, use_regex=False)])
        suffix = self.library.model.end_of_word_suffix
        self._ends = np.zeros(self.library.get_vocab_size(), bool)
        self._ends[[i for t, i in self.library.get_vocab().items() if suffix and t.endswith(suffix)]] = True
        self._fresh = {m: np.array([i], self.id_type).tobytes() for m, i in self.special.items()}
        self.memo: dict[str, bytes] = dict(self._fresh)

    def _normal(self, text: str) -> str:
        # A capital sigma is lowered on its own by the library; str.lower() would look at its neighbours.
        return unicodedata.normalize("NFC", text).replace("Σ", "σ").lower()

    def _parts(self, text: str) -> Iterator[tuple[str, bool]]:
        """Segments of a text, and whether each is the string of a special token."""
        for part in segments(text):
            if any(m in part for m in self._marks):
                yield from ((p, p in self.special) for p in self._special.split(part))
            else:
                yield part, False

    def pretokens(self, text: str) -> Iterator[list[str]]:
        """Pre-tokens segment by segment; a special token's string is one of them."""
        for part, special in self._parts(text):
            yield [part] if special else self._cut(self._normal(part))

    def _stretches(self, text: str) -> Iterator[list[str]]:
        """Stretches between white space, which no pre-token crosses."""
        for part, special in self._parts(text):
            plain = self._normal(part) if not special else part
            yield [part] if special else self._cut(plain) if _SEPARATORS.search(plain) else plain.split()

    def _cut_stretch(self, stretch: str) -> list[str]:
        """Pre-tokens of a stretch; letters and then marks are two, for which the pattern need not run."""
        core = stretch.rstrip(_MARKS)
        return [core, stretch[len(core) :]] if core.isalpha() and len(core) < len(stretch) else self._cut(stretch)

    def pieces_of(self, words: list[str]) -> list[bytes]:
        """The packed ids of each of the given pre-tokens; the library sees many in one line, which costs less."""
        out: list[bytes] = []
        width = self.id_type.itemsize
        for at in range(0, len(words), _LINE_WORDS):
            line = words[at : at + _LINE_WORDS]
            ids = np.array(self._model.encode_batch_fast([" ".join(line)], add_special_tokens=False)[0].ids, self.id_type)
            ends = (width * (np.flatnonzero(self._ends[ids]) + 1)).tolist()
            if len(ends) == len(line) and not any(map(self.special.__contains__, line)):
                data = ids.tobytes()
                out += [data[a:b] for a, b in zip([0, *ends], ends, strict=False)]
            else:  # special tokens, and vocabularies that do not mark the last piece of a word
                alone = self.library.encode_batch(line, add_special_tokens=False)
                out += [np.array(e.ids, self.id_type).tobytes() for e in alone]
        return out

    def learn(self, words) -> None:
        new = [*words]
        self.memo.update(zip(new, self.pieces_of(new), strict=True))

    def ids(self, texts: list[str]) -> list[bytes]:
        """Ids of whole texts as packed little-endian integers of ``id_type``.

        Most stretches between white space are pre-tokens that the memo knows; the pattern that cuts
        pre-tokens runs over the others only, once for each in a call.
        """
        if len(self.memo) > MEMO_ENTRIES:
            self.memo = dict(self._fresh)
        known = self.memo
        cut = [[*itertools.chain.from_iterable(self._stretches(t))] for t in texts]
        found = [[*map(known.get, stretches)] for stretches in cut]
        gaps = [[*itertools.compress(range(len(ids)), map(operator.not_, ids))] for ids in found]
        new = {stretches[i] for stretches, places in zip(cut, gaps, strict=True) for i in places}
        mixed = {x: self._cut_stretch(x) for x in new if not x.isalpha()}
        self.learn(new.difference(mixed).union(*mixed.values()) - known.keys())
        compound = {x: b"".join([known[w] for w in words]) for x, words in mixed.items() if len(words) != 1}
        for stretches, ids, places in zip(cut, found, gaps, strict=True):
            for i in places:
                ids[i] = compound.get(stretches[i]) or known[stretches[i]]
        return [b"".join(ids) for ids in found]


    def batch_ids(self, texts: list[str], end: int) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all texts in one array, each text's followed by ``end``, and how many each has.

        Stretches between white space are numbered in one pass outside the interpreter, so a batch
        asks the memo once for each different stretch; the ids are then gathered by number.
        """
        if len(self.memo) > MEMO_ENTRIES:
            self.memo = dict(self._fresh)
        odd = [len(t) > SEGMENT_CHARS or any(m in t for m in self._marks) or _SEPARATORS.search(t) is not None for t in texts]
        lists = pa.compute.utf8_split_whitespace(pa.array(["" if o else self._normal(t).strip() for t, o in zip(texts, odd, strict=True)], pa.large_string()))
        coded = lists.flatten().dictionary_encode()
        stretches, known = coded.dictionary.to_numpy(zero_copy_only=False).tolist(), self.memo
        parts = [*map(known.get, stretches)]
        gaps = [i for i, x in enumerate(parts) if x is None]
        new = [x for i in gaps if (x := stretches[i])]
        mixed = {x: self._cut_stretch(x) for x in new if not x.isalpha()}
        self.learn({*new}.difference(mixed).union(*mixed.values()) - known.keys())
        known.update((x, b"".join([known[w] for w in words])) for x, words in mixed.items() if len(words) != 1)
        for i in gaps:
            parts[i] = known[stretches[i]] if stretches[i] else b""
        # The end id is a stretch of its own after each text; a text that is cut otherwise is one too.
        ends = np.full(len(texts), len(parts), np.int64)
        parts.append(np.array([end], self.id_type).tobytes())
        for i in np.flatnonzero(odd):
            ends[i] = len(parts)
            parts.append(self.ids([texts[i]])[0] + parts[len(stretches)])
        size = np.fromiter(map(len, parts), np.int64, len(parts)) // self.id_type.itemsize
        first = np.cumsum(size) - size
        after = np.cumsum(pa.compute.list_value_length(lists).to_numpy().astype(np.int64))
        number = np.insert(coded.indices.to_numpy().astype(np.int64), after, ends)
        many = size[number]
        total = np.cumsum(many)
        place = np.repeat(first[number] - total + many, many) + np.arange(int(total[-1]) if len(total) else 0)
        return np.frombuffer(b"".join(parts), self.id_type)[place], np.diff(total[after + np.arange(len(texts))], prepend=0)


@functools.lru_cache(maxsize=1)
def word_pieces(vocabulary: str) -> WordPieces:
    """One for each worker process: its memo serves the tasks that follow."""
    return WordPieces(vocabulary)


def _pack(numbers: np.ndarray) -> bytes:
    """32-bit numbers, byte planes apart, compressed: small numbers cost little more than their low byte."""
    return pa.compress(np.ascontiguousarray(numbers.astype("<u4")).view(np.uint8).reshape(-1, 4).T.tobytes(), codec="zstd", asbytes=True)


def _unpack(data: bytes, count: int) -> np.ndarray:
    planes = pa.decompress(data, decompressed_size=4 * count, codec="zstd", asbytes=True)
    return np.frombuffer(planes, np.uint8).reshape(4, -1).T.copy().view("<u4").ravel()


_CHUNK = "chunk long, doc_ids array<long>, n_bytes array<long>, sizes array<int>, terms long, frequencies binary, vocabulary array<binary>"


def _frequency_chunks(vocabulary: str, chunk_bytes: int, buckets: int):
    """Kernel: documents in, a row for each chunk of documents out, with its vocabulary and term frequencies."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pieces, serial = word_pieces(vocabulary), itertools.count(TaskContext.get().partitionId() << 33)
        numbers: dict[str, int] = {}
        ids, sizes, held, rows = [], [], [], 0

        def number(word: str) -> int:
            return numbers.setdefault(word, len(numbers))

        def chunk() -> pa.RecordBatch:
            words = list(numbers)
            homes = np.fromiter((hash_bucket(w, buckets) for w in words), np.int64, len(words))
            order = np.argsort(homes, kind="stable")
            cuts = np.searchsorted(homes[order], np.arange(buckets + 1))
            place = np.empty(len(words), np.int64)
            place[order] = np.arange(len(words))
            slices = ["\n".join(words[i] for i in order[a:b]).encode("utf-8", "surrogatepass") for a, b in itertools.pairwise(cuts)]
            terms, counts = [np.concatenate(x) if x else np.zeros(0, np.int64) for x in zip(*held, strict=True)] if held else (np.zeros(0, np.int64),) * 2
            where = np.repeat(np.arange(len(held)), [len(t) for t, _ in held]) if held else np.zeros(0, np.int64)
            moved = place[terms]
            by = np.lexsort((moved, where))
            moved, counts = moved[by], counts[by]
            steps = np.diff(moved, prepend=0)
            steps[np.flatnonzero(np.diff(where, prepend=-1))] = moved[np.flatnonzero(np.diff(where, prepend=-1))]
            row = {
                "chunk": [next(serial)], "doc_ids": [ids.copy()], "n_bytes": [sizes.copy()], "sizes": [[len(t) for t, _ in held]], "terms": [len(moved)],
                "frequencies": [_pack(np.concatenate([steps, counts]))], "vocabulary": [slices],
            }
            return pa.RecordBatch.from_arrays([pa.array(row[n], t) for n, t in _CHUNK_TYPES], names=[n for n, _ in _CHUNK_TYPES])

        for batch in batches:
            for doc_id, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                text = text or ""
                found = [np.fromiter(map(number, words), np.int64, len(words)) for words in pieces.pretokens(text)]
                held.append(np.unique(np.concatenate(found), return_counts=True))
                ids.append(doc_id)
                sizes.append(len(text.encode("utf-8", "surrogatepass")))
                rows += sizes[-1]
                if rows >= chunk_bytes or len(ids) >= 20_000:
                    yield chunk()
                    numbers.clear()
                    ids, sizes, held, rows = [], [], [], 0
        if ids:
            yield chunk()

    return kernel


_CHUNK_TYPES = [("chunk", pa.int64()), ("doc_ids", pa.list_(pa.int64())), ("n_bytes", pa.list_(pa.int64())), ("sizes", pa.list_(pa.int32())), ("terms", pa.int64()), ("frequencies", pa.binary()), ("vocabulary", pa.list_(pa.binary()))]


def hash_bucket(word: str, buckets: int) -> int:
    """Bucket of a pre-token, the same on every machine."""
    import zlib

    return zlib.crc32(word.encode("utf-8", "surrogatepass")) % buckets


def _count_slices(vocabulary: str):
    """Kernel: vocabulary slices in, the piece count of each of their pre-tokens out."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pieces, known = word_pieces(vocabulary), {}
        for batch in batches:
            counts = []
            for data in batch.column(2).to_pylist():
                words = data.decode("utf-8", "surrogatepass").split("\n") if data else []
                if len(known) > MEMO_ENTRIES:
                    known.clear()
                new = [w for w in words if w not in known]
                known.update(zip(new, (len(i) // pieces.id_type.itemsize for i in pieces.pieces_of(new)), strict=True))
                counts.append(np.fromiter(map(known.__getitem__, words), "<u4", len(words)))
            packed = pa.array([_pack(c) for c in counts], pa.binary())
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), packed, pa.array([len(c) for c in counts], pa.int32())], names=["chunk", "bucket", "counts", "words"])

    return kernel


def _document_sums(left: pa.Table, right: pa.Table) -> pa.Table:
    """Cogroup of a chunk: its frequencies and the piece counts of its vocabulary give its documents' sums."""
    order = np.argsort(right["bucket"].to_numpy()) if right.num_rows and right.num_columns else np.zeros(0, np.int64)
    data, sizes = (right[n].to_pylist() if right.num_rows and right.num_columns else [] for n in ("counts", "words"))
    count = np.concatenate([_unpack(data[i], sizes[i]) for i in order]) if len(order) else np.zeros(0, np.uint32)
    out = []
    for row in left.to_pylist():
        numbers = _unpack(row["frequencies"], 2 * row["terms"])
        steps, often = numbers[: row["terms"]].astype(np.int64), numbers[row["terms"] :].astype(np.int64)
        where = np.repeat(np.arange(len(row["sizes"])), row["sizes"])
        walk = np.cumsum(steps)
        starts = (np.cumsum(row["sizes"]) - np.array(row["sizes"])).astype(np.int64)
        before = np.concatenate([[0], walk])[starts]
        weight = count[walk - before[where]].astype(np.int64) * often if len(walk) else np.zeros(0, np.int64)
        sums = np.zeros(len(row["sizes"]), np.int64)
        np.add.at(sums, where, weight)
        out.append(pa.table({"doc_id": pa.array(row["doc_ids"], pa.int64()), "n_bytes": pa.array(row["n_bytes"], pa.int64()), "n_tokens": pa.array(sums)}))
    return pa.concat_tables(out) if out else pa.table({"doc_id": pa.array([], pa.int64()), "n_bytes": pa.array([], pa.int64()), "n_tokens": pa.array([], pa.int64())})


def count_tokens(docs: DataFrame, vocabulary: str = VOCABULARY, limit: int = 2048, chunk_bytes: int = 12 << 20, buckets: int = 32) -> DataFrame:
    """Return ``doc_id, n_bytes, n_tokens, over_limit`` for every row; no id leaves the library.

    Documents become chunks: per-document frequencies of pre-tokens over a vocabulary that the chunk
    numbers itself.  Vocabulary slices meet by a hash of the pre-token, where each distinct one is
    counted once; beyond ``GROUP_CHUNKS`` chunks they meet by a group of chunks as well, so that there are
    more tasks the larger the corpus, and each counts once for some gigabytes.  The counts go back to their chunk and are summed by frequency.  What moves between
    tasks are compressed vocabularies and frequencies, less than the texts.

    A null or empty text has 0 bytes and 0 tokens; repeated rows give a row each; an empty table gives
    an empty result; other columns, whatever their names, are not read.  A chunk ends after ``chunk_bytes`` of text, so memory is bounded by that and by the
    longest text.
    """
    kernel = _frequency_chunks(vocabulary, chunk_bytes, buckets)
    chunks = written(docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(kernel, _CHUNK), "frequencies")
    groups = max(1, -(-chunks.count() // GROUP_CHUNKS))
    slices = chunks.select("chunk", F.posexplode("vocabulary").alias("bucket", "slice"), F.pmod(F.xxhash64("chunk"), F.lit(groups)).alias("group")).where(F.length("slice") > 0)
    counted = slices.repartition("bucket", "group").mapInArrow(_count_slices(vocabulary), "chunk long, bucket int, counts binary, words int")
    sums = (
        chunks.drop("vocabulary").groupBy("chunk").cogroup(counted.groupBy("chunk"))
        .applyInArrow(_document_sums, "doc_id long, n_bytes long, n_tokens long")
    )
    return sums.withColumn("over_limit", F.col("n_tokens") > limit)
