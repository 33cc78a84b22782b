"""URL rules as one bit-parallel automaton of glob patterns."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
_PARTS = r"(?s)^.*?://([^/?#]*)([^?#]*)"
_WORD = 64


@dataclass(frozen=True)
class Rule:
    """An action for a host, its subdomains, and the paths that start with ``path``."""

    action: str
    host: str
    path: str

    @property
    def text(self) -> str:
        return self.host + self.path

    @property
    def glob(self) -> str:
        """Over ``.host/path``: ``*`` stays inside the host, ``**`` takes any tail."""
        return "*." + "".join("\\" + c if c in "*?\\" else c for c in self.text) + "**"


#: Rules of the production query: (action, host, path).
PRODUCTION_RULES = (
    Rule("allow", "org", "/"),
    Rule("block", "example.org", "/es/"),
    Rule("block", "example.org", "/en/1"),
    Rule("allow", "com", "/fr/"),
    Rule("block", "com", "/de/"),
)


class GlobAutomaton:
    """All patterns at once over many strings: one bit for each pattern position, packed in 64-bit words.

    ``*`` takes any run without ``/``, ``**`` any run, ``?`` one character but ``/``; a backslash
    makes the next character literal.  A star is a self loop of the position before it, so no empty
    moves remain and a step is shift, mask by character, and keep the loops.  A pattern must match
    the whole string.
    """

    def __init__(self, globs: list[str]):
        parsed = [self._parse(g) for g in globs]
        literal = {ord(s) for symbols, _ in parsed for s in symbols if len(s) == 1} | {ord("/")}
        self.alphabet = np.array(sorted(literal), np.uint32)
        kinds, bits = len(self.alphabet) + 1, sum(len(s) + 1 for s, _ in parsed)
        self.words = max(1, -(-bits // _WORD))
        step, loop = np.zeros((kinds, bits), bool), np.zeros((kinds, bits), bool)
        first, last = np.zeros(bits, bool), []
        slash, at = int(np.searchsorted(self.alphabet, ord("/"))) + 1, 0
        for symbols, loops in parsed:
            first[at] = True
            for i, kind in enumerate([None, *symbols]):
                if kind == "any":
                    step[:, at + i] = True
                    step[slash, at + i] = False
                elif kind is not None:
                    step[int(np.searchsorted(self.alphabet, ord(kind))) + 1, at + i] = True
                if loops[i]:
                    loop[:, at + i] = True
                    loop[slash, at + i] = loops[i] == "**"
            at += len(symbols) + 1
            last.append(at - 1)
        self.step, self.loop, self.first, self.last = self._pack(step), self._pack(loop), self._pack(first[None])[0], np.array(last, np.int64)

    @staticmethod
    def _parse(glob: str) -> tuple[list[str], list[str]]:
        symbols, loops, i = [], [""], 0
        while i < len(glob):
            if glob[i] == "*":
                width = 2 if glob[i : i + 2] == "**" else 1
                loops[-1] = max(loops[-1], "*" * width)
                i += width
                continue
            if glob[i] == "\\":
                i += 1
                symbols.append(glob[i])
            else:
                symbols.append("any" if glob[i] == "?" else glob[i])
            loops.append("")
            i += 1
        return symbols, loops

    def _pack(self, bits: np.ndarray) -> np.ndarray:
        wide = np.zeros((bits.shape[0], self.words * _WORD), bool)
        wide[:, : bits.shape[1]] = bits
        return np.packbits(wide, axis=1, bitorder="little").view("<u8")

    def match(self, texts: list[str]) -> np.ndarray:
        """A boolean for each text and pattern."""
        size = np.array([len(x) for x in texts], np.int64)
        order = np.argsort(-size, kind="stable")
        codes = np.frombuffer("".join(texts).encode("utf-32-le", "surrogatepass"), "<u4")
        found = np.searchsorted(self.alphabet, codes).clip(max=len(self.alphabet) - 1)
        kind = np.where(self.alphabet[found] == codes, found + 1, 0)
        start = (np.cumsum(size) - size)[order]
        state = np.repeat(self.first[None], len(texts), axis=0)
        active = np.searchsorted(-size[order], -np.arange(1, size.max(initial=0) + 1), side="right")
        for at, n in enumerate(active):
            now, c = state[:n], kind[start[:n] + at]
            moved = now << np.uint64(1)
            moved[:, 1:] |= now[:, :-1] >> np.uint64(_WORD - 1)
            state[:n] = (moved & self.step[c]) | (now & self.loop[c])
        hit = (state[:, self.last // _WORD] >> (self.last % _WORD).astype(np.uint64)) & np.uint64(1)
        out = np.empty(hit.shape, bool)
        out[order] = hit.astype(bool)
        return out


def canonical_parts(url):
    """Host (A-Z lower-cased) and path of a url column; both empty for null or without ``://``."""
    found = F.coalesce(url, F.lit(""))
    host = F.translate(F.regexp_extract(found, _PARTS, 1), _UPPER, _LOWER)
    return host, F.regexp_extract(found, _PARTS, 2)


def judge_urls(pages: DataFrame, rules=PRODUCTION_RULES, id_col: str = "page_id", url_col: str = "url", default: str = "allow") -> DataFrame:
    """Return ``page_id, host, path, rule, verdict`` for every row.

    The longest fitting rule decides (of equally long ones the first given); urls that fit none get
    ``default`` and a null rule, as do null urls and such without ``://``.  Row-local: no shuffle,
    memory bounded by an Arrow batch and the longest url; repeated rows are judged each; an empty table
    gives an empty result; other columns, whatever their names, are not read.
    """
    rules = sorted(rules, key=lambda r: -len(r.text))
    machine = GlobAutomaton([r.glob for r in rules])
    names = pa.array([*(r.text for r in rules), None], pa.string())
    actions = pa.array([*(r.action for r in rules), default], pa.string())

    def judged(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            hosts, paths = batch.column(1).to_pylist(), batch.column(2).to_pylist()
            hit = machine.match(["." + h + p for h, p in zip(hosts, paths, strict=True)])
            pick = pa.array(np.where(hit.any(axis=1), hit.argmax(axis=1), len(rules)) if len(rules) else np.zeros(len(hosts), np.int64))
            yield pa.RecordBatch.from_arrays([*batch.columns[:3], names.take(pick), actions.take(pick)], names=["id", "host", "path", "rule", "verdict"])

    host, path = canonical_parts(F.col(url_col))
    kind = pages.schema[id_col].dataType.simpleString()
    parts = pages.select(F.col(id_col).alias("id"), host.alias("host"), path.alias("path"))
    return parts.mapInArrow(judged, f"id {kind}, host string, path string, rule string, verdict string").withColumnRenamed("id", id_col)
