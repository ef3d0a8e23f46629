"""Toxicity by noisy-channel deobfuscation.

1. A character language model: trigram counts of the letters of every text, counted in the executors and summed
   by Spark; 27 classes (a word's edge and 26 letters, accents folded), so the table's size is fixed.
2. Restoring: a token that looks disguised (digits or signs among letters, a letter three or more times,
   letters or signs set apart by white space or punctuation) becomes a lattice: each sign may stand for some letters, a
   run for one or two of them, a separator for nothing or a word's edge. Viterbi decoding under the
   language model picks the likeliest letters. A token is decoded without the signs at its edges and, if some of these may be
   letters, with them ('*' at an edge is emphasis). Tokens and runs may be of any length: a run counts as three, and decoding takes time in
   proportion to what is left.
3. Scoring: words and word beginnings that labelled texts tie to toxic ones (a likelihood-ratio test with the bar
   raised by the number of candidates) are the features of a ridge logistic regression.

Fitting uses a bounded sample of labelled rows (`documents`, `characters`); the language model and the scoring
cover every whole text. Null and empty texts get the curve's score for no evidence. Without both kinds of
labels every score is the toxic share, or 0.5. Rows that repeat an id, or have none, are scored each by its own text (a null id counts as held
out); other columns of the documents, whatever their names, are not read.
"""

from __future__ import annotations

import math
import re
import unicodedata
import zlib
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field
from itertools import groupby

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .fitting import fit_logistic, held_out, labelled_sample

CLASSES, REMEMBERED, HASH_BITS = 27, 50_000, 21
TWICE, FOUR_TIMES = 0x155555, 0x0AAAAA  # what a slot is crossed with for a feature that comes so often
# Which letters a sign may stand for.
SIGNS = {
    "0": "o",
    "1": "il",
    "2": "z",
    "3": "e",
    "4": "a",
    "5": "s",
    "6": "g",
    "7": "t",
    "8": "b",
    "9": "g",
    "@": "a",
    "$": "s",
    "!": "il",
    "|": "il",
    "+": "t",
    "(": "c",
    "€": "e",
    "¡": "i",
    "£": "l",
}
_SIGN = "".join(re.escape(c) for c in SIGNS if not c.isalnum())
_ONE = rf"(?:[^\W_]|[{_SIGN}])"
_BETWEEN = re.compile(r"[\s.,;:/\\~\-_*]+")
_SPACED = re.compile(rf"(?<!{_ONE}){_ONE}(?:{_BETWEEN.pattern}+{_ONE}(?!{_ONE})){{2,}}")
_LETTERS, _MARKS, _STARRED = re.compile(r"[^\W\d_]"), re.compile(r"[0-9@$!|+(€¡£]"), re.compile(r"[0-9@$!|+(€¡£*]")
_THRICE = re.compile(r"([^\W\d_])\1\1")
_PLAIN = ".,;:?\"'"  # signs that stand for no letter, around an ordinary word
_EDGE = re.compile(r"^[^\w@$€£¡(|+]+|[^\w]+$")
_OUTSIDE = re.compile(rf"^[^\w{_SIGN}]+|[^\w{_SIGN}]+$")
_BARE = re.compile(r"^[^\w]+|[^\w]+$")
_RUN = re.compile(r"(.)\1{3,}")


def _disguised(token: str) -> bool:
    """Whether a digit or sign that may be a letter comes after a letter or before one, or a letter three times on end."""
    if token.isalpha():
        return _THRICE.search(token) is not None
    letter, mark = _LETTERS.search(token), _MARKS.search(token)
    if letter and _STARRED.search(token, letter.end()) or mark and _LETTERS.search(token, mark.end()):
        return True
    return _THRICE.search(token) is not None


def _letter(char: str) -> int:
    base = unicodedata.normalize("NFD", char.lower())[:1]
    return ord(base) - 96 if "a" <= base <= "z" else 0


_CLASS = np.array([_letter(chr(c)) for c in range(0x250)] + [0], dtype=np.int64)


class _Folds(dict):
    """Code points -> letters without accents, found as they come."""

    def __missing__(self, code: int) -> str:
        k = _letter(chr(code))
        self[code] = chr(96 + k) if k else chr(code)
        return self[code]


_FOLDS = _Folds()


def _folded(word: str) -> str:
    return word if word.isascii() else word.translate(_FOLDS)


def letter_counts(docs: DataFrame, text: str = "text") -> np.ndarray:
    """Trigram counts over all texts, [before last, last, letter]."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(CLASSES**3, dtype=np.int64)

        def add(texts: list[str]) -> None:
            codes = np.frombuffer(("\n\n" + "\n\n".join(texts) + "\n\n").encode("utf-32-le", "replace"), dtype="<u4")
            k = _CLASS[np.minimum(codes, len(_CLASS) - 1)]
            np.add(total, np.bincount((k[:-2] * CLASSES + k[1:-1]) * CLASSES + k[2:], minlength=CLASSES**3), out=total)

        for batch in batches:
            held, size = [], 0
            for value in batch.column(0):
                if t := value.as_py():
                    held.append(t)
                    size += len(t)
                if size > 500_000:
                    add(held)
                    held, size = [], 0
            if held:
                add(held)
        at = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(at, pa.int32()), pa.array(total[at], pa.int64())], names=["at", "n"])

    counts = np.zeros(CLASSES**3)
    for row in docs.select(text).mapInArrow(count, "at int, n long").groupBy("at").agg(F.sum("n").alias("n")).collect():
        counts[row["at"]] = row["n"]  # at most CLASSES**3 rows
    return counts.reshape(CLASSES, CLASSES, CLASSES)


def language_model(counts: np.ndarray) -> np.ndarray:
    """Logarithms of letter probabilities after two letters, mixed from orders three, two and one."""
    share = lambda c: (c + 0.01) / (c + 0.01).sum(-1, keepdims=True)
    return np.log(0.75 * share(counts) + 0.2 * share(counts.sum(0))[None] + 0.05 * share(counts.sum((0, 1)))[None, None])


class Restorer:
    """Viterbi decoding of a token's character lattice."""

    def __init__(self, model: np.ndarray):
        self.model = model.tolist()

    def _choices(self, sign: str, n: int) -> list[tuple[float, tuple[int, ...]]]:
        """Letters that a run of n equal signs may stand for, with the channel's log probability."""
        if k := _letter(sign):
            return [(-0.05, (k, k)), (-3.0, (k,))] if n == 2 else [(-0.7, (k,)), (-0.9, (k, k))] if n > 2 else [(0.0, (k,))]
        if sign in " .-_" or (sign == "*" and n > 2):
            return [(-0.1, ()), (-1.5, (0,))]
        if sign == "*":
            return [(-2.5, (k,) * n) for k in range(1, CLASSES)]
        letters = [ord(c) - 96 for c in SIGNS.get(sign, "")]
        return [(-0.4 - 0.7 * (len(letters) - 1), (k,) * m) for k in letters for m in ((n,) if n < 3 else (1, 2))] or [(-1.0, (0,))]

    def __call__(self, token: str) -> str:
        """The likeliest letters, words separated by spaces."""
        best: dict[tuple[int, int], tuple[float, tuple]] = {(0, 0): (0.0, ())}
        for sign, run in groupby(token.lower()):
            choices = self._choices(sign, sum(1 for _ in run))
            after: dict[tuple[int, int], tuple[float, tuple]] = {}
            for (a, b), (score, path) in best.items():
                for cost, letters in choices:
                    x, y, total, trail = a, b, score + cost, path
                    for k in letters:
                        total += self.model[x][y][k]
                        x, y, trail = y, k, (trail, k)
                    if (x, y) not in after or after[x, y][0] < total:
                        after[x, y] = (total, trail)
            best = after
        _, path = max(((s + self.model[a][b][0], p) for (a, b), (s, p) in best.items()), key=lambda z: z[0])
        letters: list[str] = []
        while path:
            path, k = path
            letters.append(chr(96 + k) if k else " ")
        return "".join(reversed(letters))


def _features(word: str) -> list[str]:
    word = _folded(word)
    return [word, *(f"{word[:n]}~" for n in range(4, 9) if len(word) > n)]


class Evidence:
    """Features of a text: words and word beginnings, and that they come twice or four times. With `wanted` only these are looked for.

    Ordinary words are looked up at once; what other tokens are found to hold is remembered by token.
    """

    def __init__(self, model: np.ndarray, wanted: dict[str, int] | None = None, memory: int = REMEMBERED):
        self.restore, self.known, self.memory = Restorer(model), {}, memory
        self.stems = None if wanted is None else {f.partition("#")[0] for f in wanted}
        self.heads = None if wanted is None else {f.rstrip("~")[:4] for f in self.stems}

    def _of_words(self, words: list[str]) -> tuple[str, ...]:
        if self.heads is None:
            return tuple(f for w in words if len(w) > 1 for f in _features(w))
        likely = (w for w in words if len(w) > 1 and _folded(w[:4]) in self.heads)
        return tuple(f for w in likely for f in _features(w) if f in self.stems)

    def _decoded(self, core: str) -> list[str] | None:
        """Words of a token that looks disguised."""
        return self.restore(_RUN.sub(r"\1\1\1", core)).split() if _disguised(core) else None

    def of_token(self, token: str) -> tuple[str, ...]:
        word = token.strip(_PLAIN)
        if word.isalpha() and not _THRICE.search(word := word.lower()):
            if self.heads is not None and (word[:4] if word.isascii() else _folded(word[:4])) not in self.heads:
                return ()
            return self._of_words([word])
        if (found := self.known.get(token)) is None:
            lower = token.lower()
            core = _EDGE.sub("", lower)
            words = self._decoded(core)
            if words is None:
                words = [core, *(w for w in re.split(r"[^\w]+", core) if w != core)]
            found = self._of_words(words)
            for other in {_BARE.sub("", lower), _OUTSIDE.sub("", lower)} - {core}:
                more = self._decoded(other) or ([other] if other.isalpha() else [])
                found += tuple(f for f in dict.fromkeys(self._of_words(more)) if f not in found)
            if len(self.known) >= self.memory:
                self.known.clear()
            self.known[token] = found
        return found

    def spaced(self, text: str) -> Iterator[tuple[str, ...]]:
        """Features of words whose letters are set apart."""
        for m in _SPACED.finditer(text):
            yield self._of_words(self.restore(_BETWEEN.sub(" ", m.group(0))).split())

    def of_text(self, text: str | None) -> set[str]:
        if not text:
            return set()
        counts: Counter = Counter()
        for token, n in Counter(text.split()).items():
            for f in self.of_token(token):
                counts[f] += n
        for found in self.spaced(text):
            counts.update(found)
        return {*counts, *(f"{f}#{k}" for f, n in counts.items() for k in (2, 4) if n >= k)}


@dataclass
class ToxicityModel:
    prior: float
    letters: np.ndarray
    column: dict[str, int] = field(default_factory=dict)
    curve: np.ndarray | None = None

    def evidence(self) -> Evidence:
        return Evidence(self.letters, self.column)

    def row(self, found: set[str]) -> np.ndarray:
        x = np.zeros(len(self.column))
        x[[self.column[f] for f in found if f in self.column]] = 1
        return x

    def score(self, text: str | None, evidence: Evidence) -> float:
        if self.curve is None:
            return self.prior
        margin = self.curve[0] + sum(self.curve[1 + self.column[f]] for f in evidence.of_text(text) if f in self.column)
        return float(1 / (1 + np.exp(-np.clip(margin, -30, 30))))


def fit_toxicity(sample: list[tuple[str, int]], letters: np.ndarray, least: int = 3, features: int = 500) -> ToxicityModel:
    """Of the features that pass the test, the strongest `features` enter a ridge logistic regression."""
    toxic = sum(y for _, y in sample)
    model = ToxicityModel(toxic / len(sample) if sample else 0.5, letters)
    if not 0 < toxic < len(sample):
        return model
    everything = Evidence(letters, memory=10_000)
    rate = toxic / len(sample)

    def gain(n, m):
        """Twice the log likelihood ratio of n toxic and m other texts, 0 where few or no more toxic than usual."""
        n, m = np.asarray(n, dtype=float), np.asarray(m, dtype=float)
        p = np.clip(n / np.maximum(n + m, 1), 1e-12, 1 - 1e-12)
        value = 2 * (n * np.log(p / rate) + m * np.log((1 - p) / (1 - rate)))
        return np.where((n >= least) & (p > rate), value, 0)

    # First by hashed features in fixed arrays, so that no table of all features is held; then the likely ones by name.
    mask = (1 << HASH_BITS) - 1
    slot = lambda f: zlib.crc32(f.encode()) & mask
    hashed, seen = np.zeros((2, mask + 1), dtype=np.int32), {}

    def slots(token: str) -> np.ndarray:
        if (found := seen.get(token)) is None:
            if len(seen) >= REMEMBERED:
                seen.clear()
            found = seen[token] = np.array([slot(f) for f in everything.of_token(token)], dtype=np.int64)
        return found

    for text, y in sample:
        tokens = Counter(text.split())
        parts = [slots(t) for t in tokens] + [np.array([slot(f) for f in found], dtype=np.int64) for found in everything.spaced(text)]
        if parts:
            times = np.repeat([*tokens.values(), *[1] * (len(parts) - len(tokens))], [len(p) for p in parts])
            at, where = np.unique(np.concatenate(parts), return_inverse=True)
            n = np.bincount(where, weights=times, minlength=len(at))
            hashed[y, np.unique(np.concatenate([at, at[n >= 2] ^ TWICE, at[n >= 4] ^ FOUR_TIMES]))] += 1
    bar = 2 * math.log(max(2, int(((hashed.sum(0) >= least) & (hashed[1] > 0)).sum())))
    likely = gain(hashed[1], hashed[0]) >= bar / 2
    every = np.arange(mask + 1)
    useful = likely | likely[every ^ TWICE] | likely[every ^ FOUR_TIMES]
    named = (Counter(), Counter())
    for text, y in sample:
        counts: Counter = Counter()
        for token, n in Counter(text.split()).items():
            if useful[slots(token)].any():
                for f in everything.of_token(token):
                    counts[f] += n
        for found in everything.spaced(text):
            counts.update(found)
        for f, n in counts.items():
            k = slot(f)
            named[y].update(g for g, sure in ((f, likely[k]), (f"{f}#2", n >= 2 and likely[k ^ TWICE]), (f"{f}#4", n >= 4 and likely[k ^ FOUR_TIMES])) if sure)
    names = sorted(named[1])
    gains = [(-g, f) for f, g in zip(names, gain([named[1][f] for f in names], [named[0][f] for f in names]).tolist(), strict=True) if g >= bar]
    model.column = {f: k for k, (_, f) in enumerate(sorted(gains)[:features])}
    own = model.evidence()
    x = np.array([model.row(own.of_text(t)) for t, _ in sample])
    model.curve = fit_logistic(x, np.array([y for _, y in sample], dtype=float), ridge=2e-4)
    return model


def score_toxicity(docs: DataFrame, labels: DataFrame, documents: int = 3000, characters: int = 10_000_000, modulus: int = 4, remainder: int = 2, threshold: float = 0.3) -> DataFrame:
    """doc_id, held_out, score and predicted of each document."""
    held = held_out(modulus, remainder)
    model = fit_toxicity(labelled_sample(docs, labels, "toxic", held, documents, characters), language_model(letter_counts(docs)))

    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        evidence = model.evidence()
        for batch in batches:
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array([model.score(t.as_py(), evidence) for t in batch.column(1)], pa.float64())],
                names=["doc_id", "score"],
            )

    rows = docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(score, "doc_id long, score double")
    return rows.select("doc_id", held.alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))
