"""Label algebra as columns.

The working form of a label is its ordinals, an array of longs; its stored form is the code's bit string, zero-padded
to bytes. Both sort in document order. Odd components count as levels, even ones only order (carets).
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column
from pyspark.sql import functions as F

from .codes import WIDE_STEP, CodeTable, OrdinalOutOfRange


def let(value: Column, body) -> Column:
    """body(value), with the value computed once for each row even if lambdas use it."""
    return F.get(F.transform(F.array(value), body), F.lit(0))


def _by_row(ordinal: Column, code: CodeTable, of) -> Column:
    """of(row) for the code table's row that holds the ordinal; an error outside the table."""
    error = F.raise_error(F.concat(F.lit(f"ordinal outside {code.name}: "), ordinal.cast("string")))
    out = None
    for r in code.rows:
        inside = ordinal.between(r.low, r.high)
        out = F.when(inside, of(r)) if out is None else out.when(inside, of(r))
    return out.otherwise(error)


def component_bits(ordinal: Column, code: CodeTable = WIDE_STEP) -> Column:
    """How many bits an ordinal takes."""
    return _by_row(ordinal, code, lambda r: F.lit(r.bits)).cast("int")


def encode_component(ordinal: Column, code: CodeTable = WIDE_STEP) -> Column:
    """An ordinal's bit string as text."""
    return _by_row(ordinal, code, lambda r: F.concat(F.lit(r.prefix), F.lpad(F.bin(ordinal - r.low), r.width, "0")) if r.width else F.lit(r.prefix))


def encode_expression(ords: Column, code: CodeTable = WIDE_STEP) -> Column:
    """The stored label, by built-in functions alone."""
    bits = F.array_join(F.transform(ords, lambda o: encode_component(o, code)), "")
    byte = lambda b, i: F.lpad(F.conv(F.rpad(F.substr(b, i * 8 + 1, F.lit(8)), 8, "0"), 2, 16), 2, "0")
    hexed = let(
        bits,
        lambda b: F.when(F.length(b) == 0, F.lit("")).otherwise(
            F.array_join(F.transform(F.sequence(F.lit(0), F.floor((F.length(b) - 1) / 8).cast("int")), lambda i: byte(b, i)), ""),
        ),
    )
    return F.unhex(hexed)


def encode_batch(values: np.ndarray, lengths: np.ndarray, code: CodeTable) -> tuple[np.ndarray, np.ndarray]:
    """Labels of many ordinal lists at once: all their bytes, and each one's length."""
    lows = np.array([r.low for r in code.rows])
    if len(values) and (values.min() < code.low or values.max() > code.high):
        raise OrdinalOutOfRange(f"ordinals {values.min()}..{values.max()} leave {code.name}")
    row = np.searchsorted(lows, values, side="right") - 1
    width = np.array([r.width for r in code.rows])[row]
    size = np.array([r.bits for r in code.rows])[row]
    prefix = np.array([int(r.prefix, 2) for r in code.rows], dtype=np.int64)[row]
    word = (prefix << width) | (values - lows[row])
    owner = np.repeat(np.arange(len(lengths)), lengths)
    bits = np.bincount(owner, weights=size, minlength=len(lengths)).astype(np.int64)
    octets = (bits + 7) // 8
    start = np.concatenate([[0], np.cumsum(octets)[:-1]]) * 8
    before = np.cumsum(size) - size
    first = np.concatenate([[0], np.cumsum(bits)[:-1]])
    at = np.repeat(start[owner] + before - first[owner], size)
    inner = np.arange(size.sum()) - np.repeat(before, size)
    flat = np.zeros(int(octets.sum()) * 8, dtype=np.uint8)
    flat[at + inner] = (np.repeat(word, size) >> (np.repeat(size, size) - 1 - inner)) & 1
    return np.packbits(flat), octets


def encode(ords: Column, code: CodeTable = WIDE_STEP) -> Column:
    """The stored label (null for null), whole Arrow batches at a time."""

    def batch(lists: pa.Array) -> pa.Array:
        lists = lists.cast(pa.list_(pa.int64()))
        lengths = np.nan_to_num(lists.value_lengths().to_numpy(zero_copy_only=False).astype(float)).astype(np.int64)
        data, octets = encode_batch(lists.flatten().to_numpy(zero_copy_only=False), lengths, code)
        offsets = np.concatenate([[0], np.cumsum(octets)]).astype(np.int32)
        valid = None if not lists.null_count else pa.array(~np.array(lists.is_null())).cast(pa.bool_())
        mask = None if valid is None else pa.py_buffer(np.packbits(np.array(valid), bitorder="little").tobytes())
        return pa.Array.from_buffers(pa.binary(), len(lists), [mask, pa.py_buffer(offsets.tobytes()), pa.py_buffer(data.tobytes())])

    return F.arrow_udf(batch, "binary")(ords)


def decode_batch(labels: list[bytes | None], code: CodeTable) -> list[list[int] | None]:
    """Ordinals of many labels, a component of all of them at a time."""
    n = len(labels)
    sizes = np.array([len(x or b"") for x in labels], dtype=np.int64)
    width = int(sizes.max(initial=0)) + 16
    grid = np.zeros((n, width), dtype=np.uint8)
    flat = np.frombuffer(b"".join(x or b"" for x in labels), dtype=np.uint8)
    rows = np.repeat(np.arange(n), sizes)
    grid[rows, np.arange(len(flat)) - np.repeat(np.cumsum(sizes) - sizes, sizes)] = flat
    bits = np.unpackbits(grid, axis=1)
    end = np.where(bits.any(axis=1), bits.shape[1] - np.argmax(bits[:, ::-1], axis=1), 0)
    longest = max(len(r.prefix) for r in code.rows)
    table = np.full(1 << longest, -1)
    for k, r in enumerate(code.rows):
        base = int(r.prefix, 2) << (longest - len(r.prefix))
        table[base : base + (1 << (longest - len(r.prefix)))] = k
    prefixes, widths, lows = (np.array([f(r) for r in code.rows]) for f in (lambda r: len(r.prefix), lambda r: r.width, lambda r: r.low))
    out: list[list[int]] = [[] for _ in range(n)]
    at = np.zeros(n, dtype=np.int64)
    weights = 1 << np.arange(longest - 1, -1, -1)
    while len(live := np.flatnonzero(at < end)):
        head = bits[live[:, None], at[live][:, None] + np.arange(longest)] @ weights
        row = table[head]
        if (row < 0).any():
            raise ValueError(f"a label of {code.name} holds an unknown prefix")
        start, w = at[live] + prefixes[row], widths[row]
        value = np.zeros(len(live), dtype=np.int64)
        for i in range(int(w.max(initial=0))):
            more = i < w
            value[more] = (value[more] << 1) | bits[live[more], start[more] + i]
        for k, v in zip(live.tolist(), (lows[row] + value).tolist(), strict=True):
            out[k].append(v)
        at[live] = start + w
    return [None if x is None else o for x, o in zip(labels, out, strict=True)]


def decode(label: Column, code: CodeTable = WIDE_STEP) -> Column:
    """Ordinals of a stored label, parsed from the left."""

    def batch(labels: pa.Array) -> pa.Array:
        step = 4096
        found = [x for at in range(0, len(labels), step) for x in decode_batch(labels.slice(at, step).to_pylist(), code)]
        return pa.array(found, pa.list_(pa.int64()))

    return F.arrow_udf(batch, "array<bigint>")(label)


def recode(label: Column, source: CodeTable, target: CodeTable) -> Column:
    return encode(decode(label, source), target)


def to_dotted(ords: Column) -> Column:
    return F.array_join(ords, ".")


def from_dotted(text: Column) -> Column:
    return F.when(text == "", F.array().cast("array<bigint>")).otherwise(F.transform(F.split(text, r"\."), lambda x: x.cast("bigint")))


def bit_length_of(ords: Column, code: CodeTable = WIDE_STEP) -> Column:
    return F.aggregate(ords, F.lit(0), lambda n, o: n + component_bits(o, code))


def byte_length_of(ords: Column, code: CodeTable = WIDE_STEP) -> Column:
    return F.ceil(bit_length_of(ords, code) / 8).cast("bigint")


def bits_from_bytes(label: Column) -> Column:
    """Bit length by the last bit that is on; right for codes whose labels end in one (odd_ends_in_one)."""
    last = F.conv(F.hex(F.substr(label, F.octet_length(label), F.lit(1))), 16, 10).cast("int")
    zeros = F.bit_count(last.bitwiseAND(-last) - 1)
    return F.when(F.octet_length(label) == 0, 0).otherwise(F.octet_length(label) * 8 - zeros).cast("int")


def _odd(o: Column) -> Column:
    return o % 2 != 0


def level(ords: Column) -> Column:
    return F.size(F.filter(ords, _odd))


def caret_count(ords: Column) -> Column:
    return F.size(F.filter(ords, lambda o: ~_odd(o)))


def caret_run(ords: Column) -> Column:
    """The longest run of carets."""
    start = F.struct(F.lit(0).alias("now"), F.lit(0).alias("most"))

    def step(s: Column, o: Column) -> Column:
        now = F.when(_odd(o), 0).otherwise(s["now"] + 1)
        return F.struct(now.alias("now"), F.greatest(s["most"], now).alias("most"))

    return F.aggregate(ords, start, step, lambda s: s["most"])


def is_valid(ords: Column) -> Column:
    """A node's label is not empty and ends in an odd ordinal."""
    return (F.size(ords) > 0) & _odd(F.element_at(ords, -1))


def parent(ords: Column) -> Column:
    """Without the last ordinal and the carets before it."""
    plain = (F.size(ords) == 1) | _odd(F.get(ords, F.size(ords) - 2))  # no caret before the last: no search for where to cut
    keep = F.aggregate(F.sequence(F.lit(1), F.size(ords)), F.lit(0), lambda n, i: F.when((i < F.size(ords)) & _odd(F.element_at(ords, i)), i).otherwise(n))
    return F.when(plain, F.slice(ords, 1, F.size(ords) - 1)).when(F.size(ords) > 0, let(keep, lambda k: F.slice(ords, 1, k)))


def subtree_bound(ords: Column) -> Column:
    """The least label-like value above all descendants."""
    return F.concat(F.slice(ords, 1, F.size(ords) - 1), F.array(F.element_at(ords, -1) + 1))


def ancestors(ords: Column, or_self: bool = False) -> Column:
    """Ordinals of all ancestors, from the topmost down."""
    ends = F.filter(
        F.sequence(F.lit(1), F.greatest(F.size(ords), F.lit(1))),
        lambda i: (i <= F.size(ords)) & _odd(F.get(ords, i - 1)) & (F.lit(or_self) | (i < F.size(ords))),
    )
    return F.transform(ends, lambda i: F.slice(ords, 1, i))


def ancestor_at(ords: Column, at: Column | int) -> Column:
    """The ancestor, or the node itself, at a level; null if the node is above it."""
    return F.get(ancestors(ords, or_self=True), (at if isinstance(at, Column) else F.lit(at)) - 1)


def lca(x: Column, y: Column) -> Column:
    """The lowest node that is x and y or an ancestor of both."""
    shared = F.aggregate(
        F.sequence(F.lit(1), F.least(F.size(x), F.size(y))),
        F.lit(0),
        lambda n, i: F.when((n == i - 1) & (F.get(x, i - 1) == F.get(y, i - 1)), i).otherwise(n),
    )
    prefix = F.when(F.least(F.size(x), F.size(y)) > 0, shared).otherwise(0)
    trimmed = lambda n: F.aggregate(F.sequence(F.lit(0), n), F.lit(0), lambda k, i: F.when((i > 0) & _odd(F.get(x, i - 1)), i).otherwise(k))
    return let(prefix, lambda n: F.slice(x, 1, trimmed(n)))


def is_ancestor(x: Column, y: Column, x_bound: Column) -> Column:
    """Whether x is an ancestor of y, on stored labels or on ordinals; x_bound is x's subtree bound in the same form."""
    return (x < y) & (y < x_bound)


def distance(x: Column, y: Column) -> Column:
    """Levels from ancestor x down to y."""
    return level(F.slice(y, F.size(x) + 1, F.size(y)))


def is_child(x: Column, y: Column) -> Column:
    return parent(y) == x


def is_sibling(x: Column, y: Column) -> Column:
    return (parent(x) == parent(y)) & (x != y)
