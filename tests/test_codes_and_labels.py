"""Code tables, label algebra and insertion rules, against plain Python models."""

import random

import pytest
from pyspark.sql import functions as F

from treelabel.functions import label as lb
from treelabel.functions.codes import CODES, FINE_STEP, WIDE_STEP, OrdinalOutOfRange
from treelabel.functions.fit import FAMILIES, expected_bits, fit_code
from treelabel.functions.label import decode_batch, encode_batch
from treelabel.operators.edit import between, gap

GOLDEN = [
    ([1, 5, 3, -9, 11], "4B563F86", "73439C60"), ([1], "48", "40"), ([1, 1], "4A40", "50"), ([1, 3, 5, 1], "4ADA90", "6E50"),
    ([3, 5, 6, 1], "5B5C90", "B9D2"), ([3, 5, 6, 2, -1], "5B5CA3C0", "B9D420"), ([1, -1], "49E0", "48"), ([1, 0], "4A00", "4C"), ([1, 6], "4B80", "74"),
]


def level(o):
    return sum(1 for x in o if x % 2)


def bound(o):
    return [*o[:-1], o[-1] + 1]


def test_tables_are_valid():
    assert all(c.validate().valid for c in CODES.values())
    assert WIDE_STEP.validate().odd_ends_in_one and not FINE_STEP.validate().odd_ends_in_one
    assert (WIDE_STEP.low, FINE_STEP.low, FINE_STEP.high) == (-281479271747928, -1118485, 1118487)


@pytest.mark.parametrize(("ords", "wide", "fine"), GOLDEN)
def test_golden_labels(ords, wide, fine):
    assert WIDE_STEP.to_bytes(ords).hex().upper() == wide and FINE_STEP.to_bytes(ords).hex().upper() == fine
    assert WIDE_STEP.from_bytes(bytes.fromhex(wide)) == ords and FINE_STEP.from_bytes(bytes.fromhex(fine)) == ords


def test_range_edges_round_trip_and_outside_raises():
    for code in CODES.values():
        edges = sorted({x for r in code.rows for x in (r.low, r.high)})
        assert all(code.from_bytes(code.to_bytes([1, o, 1])) == [1, o, 1] for o in edges)
        for o in (code.low - 1, code.high + 1):
            with pytest.raises(OrdinalOutOfRange):
                code.to_bytes([o])


def _random_labels(n, seed=1):
    r = random.Random(seed)
    pick = lambda: r.choice([r.randint(-40, 40), r.randint(-5000, 5000), r.choice([1, 3, 5])])
    out = {tuple([*(pick() for _ in range(r.randint(0, 5))), pick() | 1]) for _ in range(n)}
    return [list(o) for o in out]


def test_byte_order_is_document_order():
    for code in CODES.values():
        labels = _random_labels(3000) + [bound(o) for o in _random_labels(500, 2)]
        keyed = sorted((o for o in labels), key=code.to_bytes)
        assert [list(x) for x in sorted(map(tuple, labels))] == keyed


def test_wide_labels_end_in_a_bit_and_fine_ones_need_not():
    assert all(WIDE_STEP.bits(o).endswith("1") for o in _random_labels(2000))
    assert FINE_STEP.bits([1, -9]).endswith("0")


def test_batch_codec_equals_plain_one():
    import numpy as np

    labels = _random_labels(2000) + [[]]
    for code in CODES.values():
        data, octets = encode_batch(np.array([x for o in labels for x in o]), np.array([len(o) for o in labels]), code)
        raw, at = data.tobytes(), 0
        for o, n in zip(labels, octets, strict=True):
            assert raw[at : at + n] == code.to_bytes(o)
            at += n
        assert decode_batch([code.to_bytes(o) for o in labels] + [None], code) == labels + [None]


def test_algebra_in_spark(spark):
    labels = _random_labels(300) + [[1], [3, 5, 6, 2, 1]]
    df = spark.createDataFrame([(o,) for o in labels], "o array<bigint>")
    o = F.col("o")
    rows = df.select(
        "o", lb.encode(o, FINE_STEP).alias("e"), lb.encode_expression(o, WIDE_STEP).alias("x"), lb.decode(lb.encode(o)).alias("d"), lb.level(o).alias("lv"), lb.parent(o).alias("p"), lb.subtree_bound(o).alias("b"),
        lb.ancestors(o).alias("a"), lb.bits_from_bytes(lb.encode(o)).alias("bits"), lb.bit_length_of(o).alias("n"), lb.from_dotted(lb.to_dotted(o)).alias("t"), lb.caret_count(o).alias("c"), lb.is_valid(o).alias("v"), lb.caret_run(o).alias("r"),
    ).collect()
    for r in rows:
        o = list(r.o)
        up = o[:-1]
        while up and up[-1] % 2 == 0:
            up = up[:-1]
        ancestors = [o[: i + 1] for i in range(len(o) - 1) if o[i] % 2]
        assert bytes(r.e) == FINE_STEP.to_bytes(o) and bytes(r.x) == WIDE_STEP.to_bytes(o) and list(r.d) == o == list(r.t)
        assert (r.lv, list(r.p), list(r.b), [list(a) for a in r.a], r.v) == (level(o), up, bound(o), ancestors, True)
        assert r.bits == r.n == len(WIDE_STEP.bits(o)) and r.c == sum(x % 2 == 0 for x in o)
    one = spark.range(1)
    lit = lambda v: F.array(*[F.lit(x).cast("bigint") for x in v])
    got = one.select(
        lb.lca(lit([3, 5, 6, 1]), lit([3, 5, 6, 3, 1])).alias("l"),
        lb.distance(lit([3]), lit([3, 5, 6, 2, 1])).alias("d"),
        lb.is_sibling(lit([3, 5, 5]), lit([3, 5, 6, 1])).alias("s"),
        lb.is_child(lit([3, 5]), lit([3, 5, 6, 2, 1])).alias("c"),
        lb.ancestor_at(lit([3, 5, 6, 2, 1]), 2).alias("k"),
    ).first()
    assert (list(got.l), got.d, got.s, got.c, list(got.k)) == ([3, 5], 2, True, True, [3, 5])


@pytest.mark.parametrize(("up", "left", "right", "k", "want"), [
    ([3, 5], [5], [7], 3, [[6, 1], [6, 3], [6, 5]]), ([3, 5], [6, 1], [6, 2, 1], 1, [[6, 2, -1]]), ([1], None, [1], 1, [[-1]]), ([1], [7], None, 1, [[9]]), ([1], None, [6, 1], 1, [[5]]),
    ([1], [6, 1], [7], 2, [[6, 3], [6, 5]]), ([1], [5], [6, 1], 2, [[6, -3], [6, -1]]), ([1], [6, 1], [8, 1], 1, [[6, 3]]), ([1], [5], [9], 1, [[6, 1]]), ([1], None, None, 2, [[1], [3]]),
])
def test_insertion_vectors(up, left, right, k, want):
    cut = lambda x: None if x is None else [*up, *x]
    assert gap(up, cut(left), cut(right), k) == [[*up, *w] for w in want]


def test_reuse_of_gaps():
    assert between([5], [9], reuse_gaps=True) == [[7]] and between([6, 1], [8, 1], reuse_gaps=True) == [[7]]


@pytest.mark.parametrize("code", CODES.values(), ids=lambda c: c.name)
def test_random_edit_scripts_keep_every_invariant(code):
    r = random.Random(3)
    for _ in range(40):
        kids = [[1]]
        for _ in range(60):
            if len(kids) > 2 and r.random() < 0.2:
                kids.pop(r.randrange(len(kids)))
                continue
            at, k = r.randint(0, len(kids)), r.randint(1, 3)
            old = [list(x) for x in kids]
            new = gap([1], [1, *kids[at - 1]] if at else None, [1, *kids[at]] if at < len(kids) else None, k, code, r.random() < 0.3)
            kids[at:at] = [x[1:] for x in new]
            full = [[1, *x] for x in kids]
            assert full == sorted(full) and all(level(x) == 2 and x[-1] % 2 for x in full) and all(x in kids for x in old)
            stored = [code.to_bytes(x) for x in full]
            assert stored == sorted(stored) and len(set(stored)) == len(stored)
            assert all(code.to_bytes(x) < code.to_bytes([*x, 1]) < code.to_bytes(bound(x)) for x in full)
            assert all(bound(a) <= b for a, b in zip(full, full[1:], strict=False))


def test_ends_never_close():
    o = [1, FINE_STEP.high - 2 if FINE_STEP.high % 2 else FINE_STEP.high - 1]
    right = gap([1], o, None, 3, FINE_STEP)
    assert o < right[0] < right[1] < right[2] and all(FINE_STEP.to_bytes(x) for x in right)
    low = gap([1], None, [1, FINE_STEP.low + 2], 3, FINE_STEP)
    assert low[0] < low[1] < low[2] < [1, FINE_STEP.low + 2]


def test_fitted_codes():
    small = {1: 50, 3: 50}
    code = fit_code(small, FAMILIES["small steps"])
    report = code.validate()
    assert report.prefix_free and report.ordered and report.contiguous and report.kraft <= 1
    assert expected_bits(small, code) < expected_bits(small, WIDE_STEP)
    wide = {o: 1 for o in range(1, 100, 2)}
    assert expected_bits(wide, WIDE_STEP) < expected_bits(wide, FINE_STEP) and expected_bits(wide, fit_code(wide, FAMILIES["large steps"])) <= expected_bits(wide, WIDE_STEP)
    labels = [[1, -7, 22, 5], [1, 3], [3]]
    assert all(code.from_bytes(code.to_bytes(o)) == o for o in labels)
