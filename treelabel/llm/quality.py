"""Compression classifier for quality.

Two zstandard dictionaries are built, from good and from bad labelled texts. A text is compressed with
each; the difference of the two sizes over the larger one says which kind it resembles. The same difference is taken for each
piece of `PIECE` bytes, as a text may be bad in places only: its least, largest and mean value count too, and both whole sizes over
the text's own, which tell mere repetition from likeness. A logistic curve of second order, fitted on labelled texts
that built no dictionary, turns these into a probability.

Fitting uses a bounded sample of labelled rows (`documents`, `characters`); scoring covers every whole text.
Null and empty texts are scored like any other (their sizes are those of nothing). With labels of one kind only,
or none, every score is that kind's share, or 0.5. Rows that repeat an id are scored each by its own text, and a null id counts as held
out. Only texts go to Python; other columns of the documents, whatever their names, are not read.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .fitting import fit_logistic, held_out, labelled_sample, logistic

DICTIONARY_BYTES, CHUNK, CHUNKS, LEVEL, PIECE = 112_640, 1000, 8000, 3, 300


def _dictionary(texts: list[str]) -> bytes:
    """Trained from chunks that lie evenly over the texts, some CHUNKS at most; from their plain bytes where there are too few to train on."""
    step = max(1, sum(-(-len(t) // CHUNK) for t in texts) // CHUNKS)
    chunks = [t[i : i + CHUNK].encode() for k, (t, i) in enumerate((t, i) for t in texts for i in range(0, len(t), CHUNK)) if k % step == 0]
    try:
        return zstandard.train_dictionary(DICTIONARY_BYTES, chunks).as_bytes()
    except zstandard.ZstdError:
        return b"".join(chunks)[:DICTIONARY_BYTES]


class _Sizes:
    """Normalised compressed sizes of a text."""

    def __init__(self, good: bytes, bad: bytes):
        # With a fixed level, a dictionary's tables are built once and not for each text.
        dictionaries = [zstandard.ZstdCompressionDict(d) for d in (good, bad)]
        for d in dictionaries:
            d.precompute_compress(level=LEVEL)
        self.good, self.bad = (zstandard.ZstdCompressor(level=LEVEL, dict_data=d).compress for d in dictionaries)

    def difference(self, data: bytes) -> tuple[float, int, int]:
        """The normalised difference, and the two sizes."""
        good, bad = len(self.good(data)), len(self.bad(data))
        return (bad - good) / max(good, bad), good, bad

    def __call__(self, text: str | None) -> list[float]:
        data = (text or "").encode("utf-8", "replace")
        whole, good, bad = self.difference(data)
        least = largest = total = whole
        pieces = 1
        if len(data) > PIECE:
            least, largest, total, pieces = 1.0, -1.0, 0.0, -(-len(data) // PIECE)
            for at in range(0, len(data), PIECE):
                value = self.difference(data[at : at + PIECE])[0]
                least, largest, total = min(least, value), max(largest, value), total + value
        own = len(data) + 16
        return [whole, good / own, bad / own, least, largest, total / pieces]


@dataclass
class QualityModel:
    """What scoring needs; the prior alone if there was nothing to fit."""

    prior: float
    good: bytes = b""
    bad: bytes = b""
    mean: np.ndarray | None = None
    scale: np.ndarray | None = None
    weights: np.ndarray | None = None

    def _curve(self, sizes: np.ndarray) -> np.ndarray:
        z = np.clip((sizes - self.mean) / self.scale, -4, 4)
        n = z.shape[1]
        return np.c_[z, np.stack([z[:, i] * z[:, j] for i in range(n) for j in range(i, n)], 1)]

    def score(self, texts: list[str | None], sizes: _Sizes | None = None) -> np.ndarray:
        if self.weights is None or not texts:
            return np.full(len(texts), self.prior)
        sizes = sizes or _Sizes(self.good, self.bad)
        return logistic(self._curve(np.array([sizes(t) for t in texts])), self.weights)


def fit_quality(sample: list[tuple[str, int]]) -> QualityModel:
    """Dictionaries from every other text of each kind, the curve from the rest."""
    kinds = {k: [t for t, y in sample if y == k] for k in (0, 1)}
    if min(map(len, kinds.values())) < 4:
        return QualityModel(prior=len(kinds[1]) / len(sample) if sample else 0.5)
    model = QualityModel(len(kinds[1]) / len(sample), _dictionary(kinds[1][::2]), _dictionary(kinds[0][::2]))
    sizes = _Sizes(model.good, model.bad)
    rest = [(t, k) for k in (0, 1) for t in kinds[k][1::2]]
    x, y = np.array([sizes(t) for t, _ in rest]), np.array([k for _, k in rest], dtype=float)
    model.mean, model.scale = x.mean(0), np.maximum(x.std(0), 1e-9)
    model.weights = fit_logistic(model._curve(x), y)
    return model


def quality_score(docs: DataFrame, labels: DataFrame, documents: int = 3000, characters: int = 8_000_000, modulus: int = 5, remainder: int = 0) -> Column:
    """The score as a column over `text`, by a model fitted on the labelled documents."""
    model = fit_quality(labelled_sample(docs, labels, "quality", held_out(modulus, remainder), documents, characters))

    def score(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        sizes = _Sizes(model.good, model.bad) if model.weights is not None else None
        for texts in batches:
            yield pa.array(model.score(texts.to_pylist(), sizes), pa.float64())

    return F.arrow_udf(score, "double")(F.col("text").cast("string"))


def score_quality(docs: DataFrame, labels: DataFrame, documents: int = 3000, characters: int = 8_000_000, modulus: int = 5, remainder: int = 0, threshold: float = 0.3) -> DataFrame:
    """doc_id, held_out, score and predicted of each document."""
    scored = docs.select("doc_id", quality_score(docs, labels, documents, characters, modulus, remainder).alias("score"))
    return scored.select("doc_id", held_out(modulus, remainder).alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))
