"""Bounded labelled samples, and logistic regression by Newton steps."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import crc32_of_id, written


def held_out(modulus: int, remainder: int, id_col: str = "doc_id") -> Column:
    """Rows kept from fitting: crc32 of the id as text has that remainder. A null id is held out too."""
    return F.coalesce(F.pmod(crc32_of_id(id_col), F.lit(modulus)) == remainder, F.lit(True))


def labelled_sample(docs: DataFrame, labels: DataFrame, target: str, held: Column, documents: int, characters: int) -> list[tuple[str, int]]:
    """Texts and labels of rows that may be learned from, in an order hashed from their ids.

    Bounds: at most `documents` rows, and of these, in order, each whose text still fits into `characters` in all; texts that
    don't fit are passed over, so that one long text doesn't shut out those after it. Where none fits, the shortest is taken.
    Rows without a label of 0 or 1 don't count; a null text is the empty text. Rows that repeat an id all count.
    """
    chosen = labels.where(~held & F.col(target).isin(0, 1)).select("doc_id", F.col(target).cast("int").alias("label"))
    order = F.xxhash64(F.col("doc_id").cast("string"))
    chosen = chosen.orderBy(order, "doc_id", "label").limit(documents)
    both = docs.select("doc_id", F.coalesce(F.col("text"), F.lit("")).alias("text")).join(F.broadcast(chosen), "doc_id")
    both = both.withColumns({"at": order, "size": F.length("text"), "content": F.xxhash64("text"), "tl_row": F.monotonically_increasing_id()})
    rows = written(both, "sample")
    found = sorted(tuple(r) for r in rows.select("at", "doc_id", "label", "content", "size", "tl_row").collect())
    total, kept = 0, []
    for *_, size, number in found:
        if total + size <= characters:
            total += size
            kept.append((number,))
    if not found:
        return []
    kept = kept or [(min(found, key=lambda r: r[4])[5],)]
    inside = docs.sparkSession.createDataFrame(kept, "tl_row long")
    sample = rows.join(F.broadcast(inside), "tl_row", "left_semi")
    return [(r.text, r.label) for r in sample.orderBy("at", "doc_id", "label", "text").select("text", "label").collect()]


def fit_logistic(x: np.ndarray, y: np.ndarray, ridge: float = 1e-3, steps: int = 60) -> np.ndarray:
    """Weights, the constant first, of ridge logistic regression."""
    x = np.c_[np.ones(len(x)), x]
    w = np.zeros(x.shape[1])
    shrink = ridge * max(1, len(y)) * np.r_[0, np.ones(len(w) - 1)]
    for _ in range(steps):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        step = np.linalg.solve((x * (p * (1 - p))[:, None]).T @ x + np.diag(shrink) + 1e-6 * np.eye(len(w)), x.T @ (p - y) + shrink * w)
        w = w - step
        if np.abs(step).max() < 1e-8:
            break
    return w


def logistic(x: np.ndarray, w: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(x @ w[1:] + w[0], -30, 30)))
