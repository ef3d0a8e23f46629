"""Places, ranks and ends in many buckets against plain Python."""

import random

import pytest
from pyspark.sql import functions as F

from treelabel.baselines import schemes
from treelabel.functions.codes import CODES
from treelabel.functions.fit import FAMILIES, _ranges, fit_code, mean_bits, range_counts
from treelabel.operators import edit, flat, joins, numbering
from treelabel.operators.numbering import Numbering
from treelabel.shared import discard, written
from treelabel.streaming.edits import place_batch


@pytest.fixture
def many_buckets(monkeypatch):
    """Borders are cut even for few rows."""
    monkeypatch.setattr(numbering, "SMALL", 0)
    for function in (numbering.sampled, Numbering.__init__):
        monkeypatch.setattr(function, "__defaults__", tuple(0 if d == 20_000 else d for d in function.__defaults__))


def test_places_among_siblings_of_a_hot_parent(spark, many_buckets):
    r = random.Random(2)
    rows = [(None if i % 50 == 0 else 7 if i % 3 else r.randrange(40), r.choice(["a", "b", "é", ""]), i) for i in range(3000)]
    df = spark.createDataFrame(rows, "up int, name string, id int")
    numbered = Numbering(df, ["up"], ["name", "id"], buckets=16)
    assert numbered.n > 8
    want, by_up = {}, {}
    for up, name, i in sorted(rows, key=lambda x: (x[1].encode(), x[2])):
        by_up[up] = by_up.get(up, 0) + 1
        want[i] = by_up[up]
    assert {x.id: x.tl_place for x in numbered.placed().collect()} == want
    parents = spark.createDataFrame([(k, f"p{k}") for k in range(45)], "k int, p string")
    joined = {x.id: (x.tl_place, x.p) for x in numbered.joined(parents, ["k"]).collect()}
    assert joined == {i: (want[i], f"p{up}") for up, _, i in rows if up is not None}


def _tree(seed=4, n=400):
    r = random.Random(seed)
    nodes = [[1]]
    while len(nodes) < n:
        up = r.choice(nodes[-60:] + nodes[:3])
        new = [*up, r.choice([1, 3, 5, 7, -1, 9]) if r.random() < 0.8 else 2, *([] if r.random() < 0.8 else [3])]
        new = new if new[-1] % 2 else [*new, 1]
        if new not in nodes:
            nodes.append(new)
    return nodes


def _below(x, y):
    return x < y < [*x[:-1], x[-1] + 1]


def test_ranks_and_ends(spark, many_buckets):
    rows = [(d, o) for d in (0, 1) for o in _tree(d)]
    df = spark.createDataFrame(rows, "doc_id bigint, ords array<bigint>")
    ordered = sorted(rows)
    got = {(x.doc_id, tuple(x.ords)): (x.pre, x.ed) for x in flat.with_ends(df).collect()}
    assert got == {(d, tuple(o)): (i + 1, i + 1 + sum(e == d and _below(o, p) for e, p in rows)) for i, (d, o) in enumerate(ordered)}
    ranked = {(x.doc_id, tuple(x.ords)): x["rank"] for x in flat.global_rank(df, ["doc_id", "ords"]).collect()}
    assert ranked == {k: v[0] for k, v in got.items()}


def test_plans_agree_with_brute_force_on_nested_ranges(spark, many_buckets):
    nodes = _tree(9)
    r = random.Random(1)
    a, d = [(k, o) for k in (0, 3) for o in r.sample(nodes, 90)], [(k, o) for k in (0, 1, 3) for o in r.sample(nodes, 200)]
    A, D = (joins.stored(spark.createDataFrame(x, "doc_id bigint, ords array<bigint>").withColumn("level", F.lit(1))) for x in (a, d))
    want = sorted((k, tuple(x), tuple(y)) for k, x in a for e, y in d if k == e and _below(x, y))
    name = lambda rows: {(x.doc_id, bytes(x.label)): tuple(x.ords) for x in rows.collect()}
    an, dn = name(A), name(D)
    for plan in ("explore", "merge", "climb", "docjoin", "naive", "auto"):
        pairs = [(x.doc_id, an[x.doc_id, bytes(x.a_label)], dn[x.doc_id, bytes(x.d_label)]) for x in joins.contain(A, D, "pairs", plan).collect()]
        assert sorted(pairs) == want, plan
        counts = {(x.doc_id, tuple(x.ords)): x.n for x in joins.contain(A, D, "count", plan).collect()}
        assert counts == {(k, tuple(x)): sum(p[:2] == (k, tuple(x)) for p in want) for k, x in a}, plan
        for mode, some in (("desc", True), ("anti", False)):
            got = sorted((x.doc_id, tuple(x.ords)) for x in joins.contain(A, D, mode, plan).collect())
            assert got == sorted((k, tuple(y)) for k, y in d if some == any(p[0] == k and p[2] == tuple(y) for p in want)), (plan, mode)
        assert {(x.doc_id, tuple(x.ords)) for x in joins.contain(A, D, "anc", plan).collect()} == {p[:2] for p in want}, plan
    assert joins.contain(A.limit(0), D, "pairs", "explore").count() == 0 and joins.contain(A.limit(0), D, "anti", "explore").count() == len(d)


@pytest.mark.parametrize("code", CODES.values(), ids=lambda c: c.name)
def test_gaps_as_expressions_equal_the_plain_rules(spark, code):
    r = random.Random(5)
    rows = []
    ends = [[1], [code.high - 2 if code.high % 2 else code.high - 1], [code.low + 2 if code.low % 2 else code.low + 1]]
    for s in range(30):
        kids = [ends[s % 3]]
        for _ in range(30):
            at, k = r.choice([0, len(kids), r.randint(0, len(kids))]), r.randint(1, 4)
            left, right = [1, *kids[at - 1]] if at else None, [1, *kids[at]] if at < len(kids) else None
            new = edit.gap([1], left, right, k, code)
            rows.append(([1], left, right, k))
            kids[at:at] = [x[1:] for x in new]
            assert all(code.from_bytes(code.to_bytes([1, *x])) == [1, *x] for x in kids[at : at + k])  # the code can write them
    rows.append(([1], None, None, 3))
    df = spark.createDataFrame(rows, "up array<bigint>, l array<bigint>, r array<bigint>, k int")
    for reuse in (False, True):
        found = df.select("*", edit.gap_ordinals(F.col("up"), F.col("l"), F.col("r"), F.col("k"), code, reuse).alias("new")).collect()
        assert all(x.new == edit.gap(list(x.up), x.l and list(x.l), x.r and list(x.r), x.k, code, reuse) for x in found)


def test_a_hot_gap_is_numbered_in_many_buckets(spark, many_buckets):
    rows = [(i, 0, [1], [1, 1], [1, 3]) for i in range(500)] + [(1000 + i, 0, [1], [1, 3], None) for i in range(40)] + [(2000 + i, 0, [1], None, [1, 1]) for i in range(40)]
    edits = spark.createDataFrame(rows, "edit_id bigint, doc_id bigint, up array<bigint>, left array<bigint>, right array<bigint>")
    got = {x.edit_id: list(x.ords) for x in edit.apply_edits(edits).collect()}
    want = dict(zip(range(500), edit.gap([1], [1, 1], [1, 3], 500), strict=True)) | dict(
        zip(range(1000, 1040), edit.gap([1], [1, 3], None, 40), strict=True),
    ) | dict(
        zip(range(2000, 2040), edit.gap([1], None, [1, 1], 40), strict=True),
    )
    assert got == want


def test_nested_moves_take_the_deepest_root(spark):
    nodes = spark.createDataFrame([(0, o) for o in ([1], [1, 1], [1, 1, 1], [1, 1, 1, 1], [1, 3])], "doc_id bigint, ords array<bigint>")
    moves = spark.createDataFrame([(0, [1, 1], [1, 5]), (0, [1, 1, 1], [1, 3, 1])], "doc_id bigint, old array<bigint>, new array<bigint>")
    for most in (10, 0):
        assert sorted(list(x.ords) for x in edit.move_subtree(nodes, moves, most).collect()) == [[1], [1, 3], [1, 3, 1], [1, 3, 1, 1], [1, 5]]


def test_dense_insert_of_a_last_child_moves_its_ancestors_ends(spark):
    nodes = [[1], [1, 1], [1, 1, 1], [1, 1, 3], [1, 3]]
    ranked = schemes.dense_label(spark.createDataFrame([(0, o) for o in nodes], "doc_id bigint, ords array<bigint>"))
    got = {tuple(x.ords): (x.new_pre, x.new_ed) for x in schemes.dense_insert(ranked, [1, 1], 5).collect()}
    assert got == {(1,): (1, 6), (1, 1): (2, 5), (1, 1, 1): (3, 3), (1, 1, 3): (4, 4), (1, 3): (6, 6)}
    between = {tuple(x.ords): (x.new_pre, x.new_ed) for x in schemes.dense_insert(ranked, [1, 1], 4).collect()}
    assert between == {(1,): (1, 6), (1, 1): (2, 5), (1, 1, 1): (3, 3), (1, 1, 3): (5, 5), (1, 3): (6, 6)}


def test_insertion_costs_against_brute_force(spark):
    nodes = sorted(o for o in _tree(3, 150) if all(x % 2 for x in o))
    nodes = [o for o in nodes if all(o[:k] in nodes for k in range(1, len(o)))]
    rank = {tuple(o): i + 1 for i, o in enumerate(nodes)}
    end = {tuple(o): rank[tuple(o)] + sum(_below(o, p) for p in nodes) for o in nodes}
    cases, want = [], {}
    for i, up in enumerate(nodes):
        kids = [o for o in nodes if o[:-1] == up]
        for j, left in enumerate([None, *kids]):
            key = i * 100 + j
            cases.append((key, 0, up, left))
            right = [o for o in kids if left is None or o > left]
            shifted = sum(1 + sum(_below(o, p) for p in nodes) for o in right)
            at = (end[tuple(left)] if left else rank[tuple(up)]) + 1
            later = sum(v >= at for v in rank.values())
            ups = [o for o in nodes if o == up or _below(o, up)]
            ends = sum(v >= at for o, v in rank.items()) + len(ups)
            want[key] = {
                "caret": (0, 0),
                "dewey": (shifted, 0),
                "dense": (later, ends),
                "local": (len(right), 0),
                "flat with ED": (0, 0 if right else sum(end[tuple(o)] == end[tuple(up)] for o in ups)),
            }
    tree = spark.createDataFrame([(0, o, len(o)) for o in nodes], "doc_id bigint, ords array<bigint>, level int")
    inserts = spark.createDataFrame(cases, "edit_id bigint, doc_id bigint, up array<bigint>, left array<bigint>")
    got: dict = {}
    for x in schemes.insertion_costs(tree, inserts).collect():
        got.setdefault(x.edit_id, {})[x.scheme] = (x.keys_changed, x.ids_changed)
    assert got == want


def test_batches_of_one_users_events_in_many_buckets(spark, many_buckets):
    r = random.Random(8)
    rows = [(1 if i % 3 else i % 7, i, r.randrange(400)) for i in range(600)]
    df = spark.createDataFrame(rows, "user_id bigint, event_id bigint, s int").selectExpr("user_id", "event_id", "timestamp_seconds(s) AS ts")
    labels = None
    for k in range(3):
        batch = df.where(F.col("event_id") % 3 <= k)  # ids already placed come again
        new = written(place_batch(labels, batch), "labels")
        labels = new if labels is None else labels.unionByName(new)
    got: dict = {}
    for x in labels.collect():
        got.setdefault(x.user_id, []).append((list(x.ords), x.event_id))
    want: dict = {}
    for user, event, s in rows:
        want.setdefault(user, []).append((s, event))
    assert {u: [e for _, e in sorted(v)] for u, v in got.items()} == {u: [e for _, e in sorted(v)] for u, v in want.items()}
    assert all(len({tuple(o) for o, _ in v}) == len(v) for v in got.values())


def test_fitted_code_is_the_cheapest_of_all_trees(spark):
    widths = (1, 2, 3)
    histogram = {1: 50, 3: 20, 9: 5, -1: 7, 5: 3}
    ranges = _ranges(widths)
    weight = [sum(n for o, n in histogram.items() if low <= o < low + (1 << w)) + 1e-3 * sum(histogram.values()) for low, w in ranges]

    def cheapest(i, j):
        return 0 if j - i == 1 else sum(weight[i:j]) + min(cheapest(i, k) + cheapest(k, j) for k in range(i + 1, j))

    code = fit_code(histogram, widths)
    cost = sum(w * len(r.prefix) for w, r in zip(weight, code.rows, strict=True))
    spare = sum(w for w, r in zip(weight, code.rows, strict=True) if r.prefix.rstrip("1").strip("0") == "")
    assert cheapest(0, len(ranges)) - 1e-9 <= cost <= cheapest(0, len(ranges)) + spare + 1e-9
    wide = spark.createDataFrame([([1, 3, 2**40 + 1],), ([1],)], "ords array<bigint>")
    assert sum(range_counts(wide, FAMILIES["small steps"]).values()) == 4  # no component is left out, however large
    assert mean_bits(wide, {"fine": CODES["fine-step"], "wide": CODES["wide-step"]})["fine"] is None


def test_stored_rows_go_when_discarded(spark):
    import os

    rows = written(spark.range(5), "gone")
    path = rows.inputFiles()[0].removeprefix("file://").rpartition("/")[0]
    assert os.path.isdir(path)
    discard(rows, None, spark.range(1))
    assert not os.path.exists(path)


def test_local_labels_read_rows_stored_once(spark):
    from conftest import DATA

    from treelabel.workloads.edits import local_labels

    assert not [f for f in local_labels(spark, DATA).inputFiles() if "lineitem" in f]


def test_parent_with_and_without_carets(spark):
    from pyspark.sql import functions as F

    from treelabel.functions.label import parent

    def want(ords):
        k = len(ords) - 1
        while k > 0 and ords[k - 1] % 2 == 0:
            k -= 1
        return ords[:k]

    lists = [[1], [1, 3], [1, 2, 1], [2, 1], [1, 3, 2, -4, 5], [1, 2, 3, 5], [-1, -3], [1, 0, 7]]
    found = spark.createDataFrame([(x,) for x in [*lists, [], None]], "ords array<bigint>").select("ords", parent(F.col("ords")).alias("up")).collect()
    assert [(r.ords, r.up) for r in found] == [(x, want(x)) for x in lists] + [([], None), (None, None)]


def test_flat_joins_of_many_small_subtrees_test_few_pairs(spark):
    import time

    one = lambda c: F.array(F.col(c).cast("bigint"))
    rows = spark.range(400_000).select(F.lit(0).alias("doc_id"), (2 * F.col("id") + 1).alias("at"), F.lit(2).alias("n"))
    nodes = rows.select("doc_id", one("at").alias("flat"), F.array(F.when(F.col("at") % 20 == 1, F.col("at") + 18).otherwise(F.col("at"))).alias("ed"))
    began = time.monotonic()
    assert flat.flat_descendants_ed(nodes, nodes).count() == 40_000 * 9
    assert time.monotonic() - began < 60  # 20 billion tests, where each node meets all roots of a long stretch


def test_flat_joins_of_few_and_many_lengths_of_paths(spark):
    paths = [[1] * n for n in range(1, 61)] + [[1, 1, 3, 5], [1, 1, 3], [1, 2, 3], [1, 2, 3, 1]]
    nodes = spark.createDataFrame([(0, p, [i]) for i, p in enumerate(paths)], "doc_id bigint, ords array<bigint>, flat array<bigint>")
    above = lambda p: [k for k in range(1, len(p)) if p[k - 1] % 2]
    for lengths in (range(1, 61), (1, 3)):
        roots = nodes.where(F.size("ords").isin(list(lengths)))
        got = sorted((tuple(r.a_flat), tuple(r.d_flat)) for r in flat.flat_descendants_path(nodes, roots).collect())
        want = sorted(((paths.index(p[:k]),), (i,)) for i, p in enumerate(paths) for k in above(p) if k in lengths and p[:k] in paths)
        assert want and got == want


def test_docjoin_merges_large_documents(spark):
    rows = [(doc, [1, 2 * i + 1, *([1] if leaf else [])]) for doc, n in ((1, 5), (2, 60), (3, 1)) for i in range(n) for leaf in (0, 1)]
    nodes = joins.stored(spark.createDataFrame(rows, "doc_id bigint, ords array<bigint>"))
    a, d = nodes.where("size(ords) = 2 and doc_id < 3"), nodes.where("size(ords) = 3 or doc_id = 3")
    for mode in ("pairs", "desc", "anc", "anti", "count"):
        key = lambda df: sorted(tuple(str(x) for x in r) for r in df.select(*sorted(df.columns)).collect())
        want = key(joins.contain_naive(a, d, mode))
        for most in (0, 100, 10**6):
            assert want and key(joins.contain_docjoin(a, d, mode, most=most)) == want, (mode, most)


def test_docjoin_of_one_large_document_has_no_join_on_the_document_alone(spark):
    ids = spark.range(20_000)
    ords = lambda *more: F.array(F.lit(1).cast("bigint"), 2 * F.col("id") + 1, *more).alias("ords")
    a = joins.stored(ids.select(F.lit(0).cast("bigint").alias("doc_id"), ords()))
    d = joins.stored(ids.select(F.lit(0).cast("bigint").alias("doc_id"), ords(F.lit(1).cast("bigint"))))
    found = joins.contain(a, d, "desc", "docjoin")
    text = found._jdf.queryExecution().executedPlan().toString()
    assert "Window" in text and found.count() == 20_000
