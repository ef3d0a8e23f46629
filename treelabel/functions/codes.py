"""Code tables: which bit strings stand for which ordinals.

A component of a label is a prefix, which tells a width, and that many bits, which tell where in the
prefix's range the ordinal lies. Prefixes are free of one another and ascend with their ranges, so that
bit strings sort as ordinals do.
"""

from __future__ import annotations

import bisect
from dataclasses import dataclass


class OrdinalOutOfRange(ValueError):
    """An ordinal that the code table cannot write."""


@dataclass(frozen=True)
class Row:
    prefix: str
    width: int
    low: int

    @property
    def high(self) -> int:
        return self.low + (1 << self.width) - 1

    @property
    def bits(self) -> int:
        return len(self.prefix) + self.width


@dataclass(frozen=True)
class CodeReport:
    prefix_free: bool
    ordered: bool
    contiguous: bool
    kraft: float
    odd_ends_in_one: bool

    @property
    def valid(self) -> bool:
        return self.prefix_free and self.ordered and self.contiguous and self.kraft <= 1


@dataclass(frozen=True)
class CodeTable:
    name: str
    rows: tuple[Row, ...]

    @staticmethod
    def from_widths(name: str, rows: list[tuple[str, int]], anchor: tuple[str, int]) -> CodeTable:
        """Rows (prefix, width) in ascending order; the row of the anchor's prefix starts at its ordinal, the others join on."""
        at = [p for p, _ in rows].index(anchor[0])
        lows = {at: anchor[1]}
        for i in range(at + 1, len(rows)):
            lows[i] = lows[i - 1] + (1 << rows[i - 1][1])
        for i in range(at - 1, -1, -1):
            lows[i] = lows[i + 1] - (1 << rows[i][1])
        return CodeTable(name, tuple(Row(p, w, lows[i]) for i, (p, w) in enumerate(rows)))

    @property
    def low(self) -> int:
        return self.rows[0].low

    @property
    def high(self) -> int:
        return self.rows[-1].high

    def validate(self) -> CodeReport:
        p = [r.prefix for r in self.rows]
        pairs = list(zip(self.rows, self.rows[1:], strict=False))
        return CodeReport(
            prefix_free=not any(a != b and b.startswith(a) for a in p for b in p) and len(set(p)) == len(p),
            ordered=p == sorted(p),
            contiguous=all(a.high + 1 == b.low for a, b in pairs),
            kraft=sum(2.0 ** -len(x) for x in p),
            # The last bit of an odd ordinal is on if ranges start even, or hold the ordinal 1 alone in a prefix ending in 1.
            odd_ends_in_one=all(r.low % 2 == 0 if r.width else r.prefix.endswith("1") or r.low % 2 == 0 for r in self.rows),
        )

    def row_of(self, ordinal: int) -> Row:
        i = bisect.bisect_right([r.low for r in self.rows], ordinal) - 1
        if i < 0 or ordinal > self.rows[i].high:
            raise OrdinalOutOfRange(f"{ordinal} is outside {self.low}..{self.high} of {self.name}")
        return self.rows[i]

    def component(self, ordinal: int) -> str:
        """The bit string of one ordinal."""
        r = self.row_of(ordinal)
        return r.prefix + (format(ordinal - r.low, f"0{r.width}b") if r.width else "")

    def bits(self, ordinals: list[int]) -> str:
        return "".join(map(self.component, ordinals))

    def to_bytes(self, ordinals: list[int]) -> bytes:
        """The label, padded with zero bits to whole bytes."""
        bits = self.bits(ordinals)
        n = -(-len(bits) // 8)
        return int(bits.ljust(8 * n, "0"), 2).to_bytes(n, "big") if n else b""

    def from_bytes(self, label: bytes) -> list[int]:
        """Parses a label from the left until no bit that is on remains."""
        bits = "".join(format(b, "08b") for b in label)
        out, at, end = [], 0, bits.rfind("1") + 1
        by_prefix = {r.prefix: r for r in self.rows}
        while at < end:
            n = next((n for n in range(1, 65) if bits[at : at + n] in by_prefix), None)
            if n is None:
                raise ValueError(f"no prefix of {self.name} at bit {at} of {label.hex()}")
            r = by_prefix[bits[at : at + n]]
            value = bits[at + n : at + n + r.width].ljust(r.width, "0")
            out.append(r.low + (int(value, 2) if r.width else 0))
            at += r.bits
        return out


# Prefixes and widths of the two codes, in ascending order.
WIDE_STEP = CodeTable.from_widths(
    "wide-step",
    [("0000001", 48), ("0000010", 32), ("0000011", 16), ("000010", 12), ("000011", 8), ("00010", 6), ("00011", 4), ("001", 3),
     ("01", 3), ("100", 4), ("101", 6), ("1100", 8), ("1101", 12), ("11100", 16), ("11101", 32), ("11110", 48)],
    anchor=("01", 0),
)
FINE_STEP = CodeTable.from_widths(
    "fine-step",
    [("000000001", 20), ("00000001", 16), ("0000001", 12), ("000001", 8), ("00001", 4), ("0001", 2), ("001", 1),
     ("01", 0), ("10", 1), ("110", 2), ("1110", 4), ("11110", 8), ("111110", 12), ("1111110", 16), ("11111110", 20)],
    anchor=("01", 1),
)
CODES = {c.name: c for c in (WIDE_STEP, FINE_STEP)}
