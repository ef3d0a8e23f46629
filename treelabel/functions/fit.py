"""Choosing a code by statistics: an order-preserving prefix code for the ordinals that a tree has.

Ranges of ordinals are the leaves of a binary tree whose left-to-right order is theirs; a leaf's width is fixed by its range's
size. The cheapest such tree for the observed counts is found by dynamic programming over the ranges.
"""

from __future__ import annotations

from functools import lru_cache

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .codes import CodeTable, Row
from .label import component_bits

#: Widths that ranges may step through: small steps for small trees, larger ones for escapes.
FAMILIES = {"small steps": (1, 2, 3, 4, 6, 8, 10, 12, 16, 20, 48), "large steps": (3, 4, 6, 8, 12, 16, 32, 48)}


def _ranges(widths: tuple[int, ...]) -> list[tuple[int, int]]:
    """(low, width) in ascending order: the widths upwards from 0 and downwards from -1, ends even."""
    up, down, at, below = [], [], 0, 0
    for w in widths:
        up.append((at, w))
        at += 1 << w
        below -= 1 << w
        down.append((below, w))
    return down[::-1] + up


def range_counts(nodes: DataFrame, widths: tuple[int, ...]) -> dict[int, int]:
    """How many components of all labels lie in each range, by the range's least ordinal: one row a range reaches the driver."""
    lows = [low for low, _ in _ranges(widths)]
    at = F.greatest(*[F.when(F.col("o") >= low, low) for low in lows])
    rows = nodes.select(F.explode("ords").alias("o")).groupBy(at.alias("low")).agg(F.count("*").alias("n")).collect()
    return {r.low: r.n for r in rows if r.low is not None}


def mean_bits(nodes: DataFrame, codes: dict[str, CodeTable]) -> dict[str, float | None]:
    """Mean bits of a component over all labels, by code; None for a code that can't write one of them."""
    o = F.col("o")
    bits = [F.avg(F.when(o.between(c.low, c.high), component_bits(o, c))).alias(k) for k, c in codes.items()]
    fits = [F.min(o.between(c.low, c.high)).alias(f"{k}?") for k, c in codes.items()]
    row = nodes.select(F.explode("ords").alias("o")).agg(*bits, *fits).first()
    return {k: row[k] if row[f"{k}?"] else None for k in codes}


def fit_code(histogram: dict[int, int], widths: tuple[int, ...], smoothing: float = 1e-3) -> CodeTable:
    """The code of least expected length over the given widths; ordinals never seen get a little weight."""
    ranges = _ranges(widths)
    total = sum(histogram.values()) or 1
    weight = [sum(n for o, n in histogram.items() if low <= o < low + (1 << w)) / total + smoothing for low, w in ranges]
    prefix_sum = [0.0]
    for w in weight:
        prefix_sum.append(prefix_sum[-1] + w)

    @lru_cache(maxsize=None)
    def best(i: int, j: int) -> tuple[float, int]:
        if j - i == 1:
            return 0.0, i
        cost, cut = min((best(i, k)[0] + best(k, j)[0], k) for k in range(i + 1, j))
        return cost + prefix_sum[j] - prefix_sum[i], cut

    prefixes: dict[int, str] = {}

    def name(i: int, j: int, prefix: str) -> None:
        if j - i == 1:
            prefixes[i] = prefix
            return
        cut = best(i, j)[1]
        name(i, cut, prefix + "0")
        name(cut, j, prefix + "1")

    name(0, len(ranges), "")
    # Every prefix must hold a bit that is on, so that padding can be told from components.
    rows = [Row(p if "1" in p else p + "1", w, low) for (low, w), p in ((r, prefixes[i]) for i, r in enumerate(ranges))]
    return CodeTable("fitted", tuple(rows))


def expected_bits(histogram: dict[int, int], code: CodeTable) -> float:
    """Mean bits of a component under the observed counts."""
    total = sum(histogram.values()) or 1
    return sum(n * code.row_of(o).bits for o, n in histogram.items()) / total
