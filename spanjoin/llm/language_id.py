"""Language of a text by a convolutional network over its bytes, trained and run in numpy."""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

WINDOW = 256
WIDTHS = (2, 3, 4)
FILTERS = 12
EMBEDDING = 8
#: Bounds of the training sample: documents of all languages and of each, windows of each document.  Every language has its part.
MAX_SAMPLE, MAX_DOCUMENTS, MAX_WINDOWS = 80_000, 1000, 4
UNKNOWN = "und"
_SPLIT = 4
_BATCH = 256
_LATIN = re.compile(r"[A-Za-z]").search


def windows(text: str) -> np.ndarray:
    """The UTF-8 bytes of a whole text in rows of ``WINDOW``; the last row ends with the text, a short text is padded."""
    data = np.frombuffer(text.encode("utf-8", "surrogatepass"), np.uint8)
    if len(data) <= WINDOW:
        return np.pad(data, (0, WINDOW - len(data)))[None]
    full = data[: len(data) // WINDOW * WINDOW].reshape(-1, WINDOW)
    return full if len(data) % WINDOW == 0 else np.concatenate([full, data[None, -WINDOW:]])


@dataclass
class ByteNet:
    """Byte embedding, filters of several widths, maximum over the window, rectifier, softmax."""

    languages: list[str]
    embedding: np.ndarray
    filters: list[np.ndarray]  # for each width: width x EMBEDDING x FILTERS
    bias: np.ndarray
    dense: np.ndarray
    offset: np.ndarray

    def tables(self) -> ByteNet:
        """The same network with its convolutions summed up for each pair of bytes, so a width costs two look-ups at most."""
        one = [[self.embedding @ part for part in f] for f in self.filters]
        pair = lambda a, b: (a[:, None, :] + b[None, :, :]).reshape(1 << 16, FILTERS)
        self._first = np.concatenate([pair(o[0], o[1]) for o in one], axis=1).astype(np.float32)
        self._third, self._last = one[1][2].astype(np.float32), pair(one[2][2], one[2][3]).astype(np.float32)
        return self

    def probabilities(self, rows: np.ndarray) -> np.ndarray:
        """Softmax output for each window."""
        out = []
        for at in range(0, len(rows), _BATCH):
            part = rows[at : at + _BATCH]
            pairs = (part[:, :-1].astype(np.uint16) << 8) | part[:, 1:]
            sums = np.take(self._first, pairs.ravel(), axis=0).reshape(len(part), WINDOW - 1, -1)
            sums[:, : WINDOW - 2, FILTERS : 2 * FILTERS] += np.take(self._third, part[:, 2:].ravel(), axis=0).reshape(len(part), WINDOW - 2, -1)
            sums[:, : WINDOW - 3, 2 * FILTERS :] += np.take(self._last, pairs[:, 2:].ravel(), axis=0).reshape(len(part), WINDOW - 3, -1)
            pooled = np.concatenate([sums[:, : WINDOW - w + 1, i * FILTERS : (i + 1) * FILTERS].max(axis=1) for i, w in enumerate(WIDTHS)], axis=1)
            out.append(_softmax(np.maximum(pooled + self.bias, 0) @ self.dense + self.offset))
        return np.concatenate(out) if out else np.zeros((0, len(self.languages)))

    def predict(self, texts: list[str | None]) -> tuple[list[str], np.ndarray]:
        """Language of each text and the mean probability of it over all windows; ``und`` without a letter."""
        usable = [bool(self.languages) and t is not None and bool(_LATIN(t) or any(map(str.isalpha, t))) for t in texts]
        rows = [windows(t) for t, ok in zip(texts, usable, strict=True) if ok]
        found, score = [UNKNOWN] * len(texts), np.zeros(len(texts))
        if rows:
            size = np.array([len(r) for r in rows])
            mean = np.add.reduceat(self.probabilities(np.concatenate(rows)), np.cumsum(size) - size, axis=0) / size[:, None]
            for i, p in zip(np.flatnonzero(usable), mean, strict=True):
                found[i], score[i] = self.languages[int(p.argmax())], min(1.0, float(p.max()))
        return found, score


def _softmax(x: np.ndarray) -> np.ndarray:
    e = np.exp(x - x.max(axis=1, keepdims=True))
    return e / e.sum(axis=1, keepdims=True)


def fit(rows: np.ndarray, label: np.ndarray, languages: list[str], steps: int = 700, batch: int = 64, seed: int = 11) -> ByteNet:
    """Train by Adam on cross entropy; only the places that won the maximum carry a gradient back."""
    rng = np.random.default_rng(seed)
    kinds = len(languages)
    draw = lambda *shape: rng.normal(0, 0.3, shape).astype(np.float32)
    net = [draw(256, EMBEDDING), *(draw(w, EMBEDDING, FILTERS) for w in WIDTHS), np.zeros(FILTERS * len(WIDTHS), np.float32), draw(FILTERS * len(WIDTHS), kinds), np.zeros(kinds, np.float32)]
    moments = [[np.zeros_like(p), np.zeros_like(p)] for p in net]
    for step in range(1, steps + 1) if len(rows) and kinds else ():
        pick = rng.integers(0, len(rows), batch)
        data, target = rows[pick], label[pick]
        shown, pooled, where = net[0][data], [], []
        for w, f in zip(WIDTHS, net[1:4], strict=True):
            sums = sum(shown[:, o : WINDOW - w + 1 + o] @ f[o] for o in range(w))
            where.append(sums.argmax(axis=1))
            pooled.append(sums.max(axis=1))
        hidden = np.concatenate(pooled, axis=1) + net[4]
        active = np.maximum(hidden, 0)
        slope = _softmax(active @ net[5] + net[6])
        slope[np.arange(batch), target] -= 1
        slope /= batch
        back = (slope @ net[5].T) * (hidden > 0)
        grads = [np.zeros_like(net[0]), None, None, None, back.sum(axis=0), active.T @ slope, slope.sum(axis=0)]
        for i, (w, f) in enumerate(zip(WIDTHS, net[1:4], strict=True)):
            part, grads[1 + i] = back[:, i * FILTERS : (i + 1) * FILTERS], np.zeros_like(f)
            for o in range(w):
                byte = np.take_along_axis(data, where[i] + o, axis=1)
                grads[1 + i][o] = np.einsum("bfe,bf->ef", net[0][byte], part)
                np.add.at(grads[0], byte, part[:, :, None] * f[o].T[None])
        for p, g, m in zip(net, grads, moments, strict=True):
            m[0] = 0.9 * m[0] + 0.1 * g
            m[1] = 0.999 * m[1] + 0.001 * g * g
            p -= (0.01 * (m[0] / (1 - 0.9**step)) / (np.sqrt(m[1] / (1 - 0.999**step)) + 1e-8)).astype(np.float32)
    return ByteNet(languages, net[0], net[1:4], net[4], net[5], net[6])


def held_out(doc_id: Column) -> Column:
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % _SPLIT == 2, F.lit(False))


def _training_windows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        rows, lang = [], []
        for name, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            found = windows(text)
            for row in found[np.linspace(0, len(found) - 1, min(MAX_WINDOWS, len(found))).astype(int)]:
                rows.append(row.tobytes())
                lang.append(name)
        yield pa.RecordBatch.from_arrays([pa.array(lang, pa.string()), pa.array(rows, pa.binary())], names=["lang", "bytes"])


def train(docs: DataFrame) -> ByteNet:
    """Fit on a bounded, balanced sample: for each language the documents with the smallest hashes of their id, outside the held-out quarter.

    All languages are learned.  Each gives at most ``MAX_DOCUMENTS`` documents and, where there are
    many languages, its equal part of ``MAX_SAMPLE``, one at least.
    """
    usable = docs.where(F.col("lang").isNotNull() & F.col("text").isNotNull() & ~held_out(F.col("doc_id")))
    languages = sorted(r["lang"] for r in usable.select("lang").distinct().collect())
    most = max(1, min(MAX_DOCUMENTS, MAX_SAMPLE // max(1, len(languages))))
    order = Window.partitionBy("lang").orderBy(F.xxhash64("doc_id"), "doc_id")
    chosen = usable.select("doc_id", "lang").distinct().withColumn("_k", F.row_number().over(order)).where(F.col("_k") <= most)
    sample = usable.select("doc_id", "lang", "text").join(F.broadcast(chosen.select("doc_id", "lang")), ["doc_id", "lang"]).select("lang", "text")
    table = sample.mapInArrow(_training_windows, "lang string, bytes binary").toArrow()
    raw, names = table["bytes"].to_pylist(), table["lang"].to_pylist()
    keep = sorted(range(len(raw)), key=lambda i: (names[i], raw[i]))  # the order of arrival must not matter
    rows = np.frombuffer(b"".join(raw[i] for i in keep), np.uint8).reshape(-1, WINDOW)
    place = {x: i for i, x in enumerate(languages)}
    return fit(rows, np.array([place[names[i]] for i in keep], np.int64), languages)


def identify(docs: DataFrame) -> DataFrame:
    """Return ``doc_id, held_out, lang_pred, score`` for every row, from all windows of the whole text.

    A null text, one without a letter, and any text where no language could be learned are ``und``
    with score 0; a very long text is taken 256 bytes at a time; repeated rows get equal results; an
    empty table gives an empty result; other columns, whatever their names, are not read.
    """
    model = train(docs).tables()

    def predicted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for at in range(0, whole.num_rows, 200):
                batch = whole.slice(at, 200)
                found, score = model.predict(batch.column(1).to_pylist())
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(found, pa.string()), pa.array(score)], names=["doc_id", "lang_pred", "score"])

    kind = docs.schema["doc_id"].dataType.simpleString()
    out = docs.select("doc_id", "text").mapInArrow(predicted, f"doc_id {kind}, lang_pred string, score double")
    return out.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "lang_pred", "score")
