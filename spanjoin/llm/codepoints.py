"""Vectorised hashing of characters, words and shingles over batches of texts."""

from __future__ import annotations

import functools
from collections.abc import Iterator, Sequence
from dataclasses import dataclass

import numpy as np

_MULTIPLIER = 0x9E3779B97F4A7C15
_INVERSE = pow(_MULTIPLIER, -1, 1 << 64)
_TABLE = 0x20000  # characters above count as letters without case
_STEPS = [np.uint64(x) for x in (0xBF58476D1CE4E5B9, 0x94D049BB133111EB)]
#: Characters of text that one call works on; longer texts are cut into pieces that overlap.
CHUNK_CHARS = 400_000
#: Characters after which a run of letters and digits is cut into words.
WORD_CHARS = 100_000


def mix(x: np.ndarray) -> np.ndarray:
    """Scramble 64-bit numbers, one to one."""
    x = x ^ (x >> np.uint64(30))
    x *= _STEPS[0]
    x ^= x >> np.uint64(27)
    x *= _STEPS[1]
    x ^= x >> np.uint64(31)
    return x


def distinct(x: np.ndarray) -> np.ndarray:
    """The different numbers of an array, in order."""
    x = np.sort(x)
    first = np.ones(len(x), bool)
    np.not_equal(x[1:], x[:-1], out=first[1:])
    return x[first]


def distinct_pairs(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The different pairs of two arrays, in order, and how often each occurs."""
    order = np.lexsort((b, a))
    a, b = a[order], b[order]
    first = np.ones(len(a), bool)
    first[1:] = (a[1:] != a[:-1]) | (b[1:] != b[:-1])
    return a[first], b[first], np.diff(np.append(np.flatnonzero(first), len(a)))


def _by_prefix(x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Places of 64-bit numbers in the order of their leading bits, then as they stand, and whether each has the bits of the one before.

    The place stands in the bits that are left, so one sort of plain numbers does.
    """
    bits = np.uint64(max(1, int(len(x)).bit_length()))
    keys = x >> bits
    keys <<= bits
    keys |= np.arange(len(x), dtype=np.uint64)
    keys.sort()
    places = (keys & ((np.uint64(1) << bits) - np.uint64(1))).view(np.int64)
    keys >>= bits
    return places, keys[1:] == keys[:-1]


def sorted_places(x: np.ndarray) -> np.ndarray:
    """Stable argsort of 64-bit numbers whose leading bits nearly always differ where they differ."""
    places, like = _by_prefix(x)
    ordered = x[places]
    return np.argsort(x, kind="stable") if (like & (ordered[1:] != ordered[:-1])).any() else places


def with_like_prefix(x: np.ndarray) -> np.ndarray:
    """Which numbers have the leading bits of another one: all that occur twice, hardly any else."""
    places, like = _by_prefix(x)
    out = np.zeros(len(x), bool)
    out[places[1:][like]] = True
    out[places[:-1][like]] = True
    return out


@functools.lru_cache(maxsize=2)
def _powers(bits: int) -> tuple[np.ndarray, np.ndarray]:
    up, down = (np.cumprod(np.concatenate([np.ones(1, np.uint64), np.full((1 << bits) - 1, m, np.uint64)])) for m in (np.uint64(_MULTIPLIER), np.uint64(_INVERSE)))
    return up, down


@functools.cache
def _classes() -> tuple[np.ndarray, np.ndarray]:
    """Per character: its lower case (where that is one character), and whether it is part of a word."""
    chars = [chr(i) for i in range(_TABLE)]
    lower = np.array([ord(x) if len(x := c.lower()) == 1 else ord(c) for c in chars], np.uint32)
    return lower, np.array([c.isalnum() for c in chars])


class RangeHash:
    """Hashes of any ranges of an array of numbers, each in constant time."""

    def __init__(self, numbers: np.ndarray):
        up, self._down = _powers(max(16, int(len(numbers)).bit_length()))
        self._sums = np.zeros(len(numbers) + 1, np.uint64)
        terms = numbers.astype(np.uint64)
        terms += np.uint64(1)
        terms *= up[: len(numbers)]
        np.cumsum(terms, out=self._sums[1:])

    def windows(self, width: int) -> np.ndarray:
        """Hashes of all ranges of ``width`` numbers, in order."""
        count = max(0, len(self._sums) - width)
        found = self._sums[width:] - self._sums[:count]
        found *= self._down[:count]
        return mix(found)

    def of(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        return mix((self._sums[end] - self._sums[start]) * self._down[start])


def lowered(texts: Sequence[str]) -> tuple[np.ndarray, np.ndarray]:
    """Lower-cased code points of all texts with a break after each, and where each text begins."""
    codes = np.frombuffer("\n".join([*texts, ""]).encode("utf-32-le", "surrogatepass"), "<u4")
    begin = np.concatenate([[0], np.cumsum(np.fromiter((len(t) + 1 for t in texts), np.int64, len(texts)))])
    lower, _ = _classes()
    if not len(codes) or codes.max() < _TABLE:
        return lower[codes], begin
    small = codes < _TABLE
    return np.where(small, lower[np.where(small, codes, 0)], codes), begin


@dataclass
class Shingles:
    """Hashes of word shingles and the text of each."""

    hashes: np.ndarray
    owner: np.ndarray


def _words(codes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Start and end of each run of letters and digits; a run is cut after every ``WORD_CHARS``."""
    _, letter = _classes()
    inside = np.where(codes < _TABLE, letter[np.minimum(codes, _TABLE - 1)], True)
    edge = np.diff(inside.astype(np.int8), prepend=0, append=0)
    start, end = np.flatnonzero(edge == 1), np.flatnonzero(edge == -1)
    if len(start) and (end - start).max() > WORD_CHARS:
        parts = -(-(end - start) // WORD_CHARS)
        step = np.arange(parts.sum()) - np.repeat(np.cumsum(parts) - parts, parts)
        start = np.repeat(start, parts) + step * WORD_CHARS
        end = np.minimum(start + WORD_CHARS, np.repeat(end, parts))
    return start, end


def _long_words(text: str) -> np.ndarray:
    """Hashes of the words of a text of any length, a piece at a time; a word that a piece cuts goes on in the next."""
    found, rest = [np.zeros(0, np.uint64)], ""
    for at in range(0, len(text), CHUNK_CHARS):
        part = rest + text[at : at + CHUNK_CHARS]
        codes = lowered([part])[0][:-1]
        start, end = _words(codes)
        cut = len(end) and end[-1] == len(codes) and at + CHUNK_CHARS < len(text)
        rest = part[start[-1] :] if cut else ""
        found.append(RangeHash(codes).of(start, end)[: -1 if cut else None])
    return np.concatenate(found)


def word_shingles(texts: Sequence[str], width: int) -> Shingles:
    """Shingles of ``width`` words in the order of the texts; words are runs of letters and digits, case aside."""
    if max(map(len, texts), default=0) > CHUNK_CHARS:
        listed = [_long_words(t) for t in texts]
        words, owner = np.concatenate(listed), np.repeat(np.arange(len(texts)), [len(x) for x in listed])
    else:
        codes, begin = lowered(texts)
        start, end = _words(codes)
        words, owner = RangeHash(codes).of(start, end), np.searchsorted(begin, start, side="right") - 1
    count = max(0, len(words) - width + 1)
    hashes = np.zeros(count, np.uint64)
    for i in range(width):
        hashes = mix(hashes ^ words[i : i + count])
    whole = owner[:count] == owner[width - 1 :]
    return Shingles(hashes[whole], owner[:count][whole])


def char_shingles(texts: Sequence[str], width: int, ordered: bool = True) -> Shingles:
    """Shingles of ``width`` characters, case aside; a shorter text is one shingle.  If ``ordered``, in the order of the texts."""
    codes, begin = lowered(texts)
    ranges, size = RangeHash(codes), np.diff(begin)
    owner = np.repeat(np.arange(len(texts), dtype=np.int32), size)
    whole = owner[:-width] == owner[width:] if len(owner) > width else np.zeros(0, bool)  # the break after a text is its own
    hashes, owners = ranges.windows(width)[: len(whole)][whole], owner[: len(whole)][whole]
    short = np.flatnonzero(size <= width)
    if not len(short):
        return Shingles(hashes, owners)
    hashes = np.concatenate([hashes, ranges.of(begin[:-1][short], begin[1:][short] - 1)])
    owners = np.concatenate([owners, short.astype(np.int32)])
    if not ordered:
        return Shingles(hashes, owners)
    order = np.argsort(owners, kind="stable")
    return Shingles(hashes[order], owners[order])


def slide(texts: Sequence[str], overlap: int, limit: int = CHUNK_CHARS) -> tuple[list[str], np.ndarray]:
    """Texts in pieces of at most ``limit`` characters, each beginning with the last ``overlap`` of the one before, and the text of each."""
    if max(map(len, texts), default=0) <= limit:
        return list(texts), np.arange(len(texts))
    pieces, owner = [], []
    for i, text in enumerate(texts):
        starts = range(0, max(1, len(text) - overlap), limit - overlap)
        pieces += [text[a : a + limit] for a in starts]
        owner += [i] * len(starts)
    return pieces, np.array(owner, np.int64)


def chunks(texts: Sequence[str], limit: int = CHUNK_CHARS) -> Iterator[tuple[int, int]]:
    """Index ranges of ``texts`` with at most ``limit`` characters, or one text each."""
    at, held = 0, 0
    for i, text in enumerate(texts):
        if held and held + len(text) > limit:
            yield at, i
            at, held = i, 0
        held += len(text) + 1
    if at < len(texts):
        yield at, len(texts)
