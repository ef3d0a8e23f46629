"""Brute-force versions of what has no SQL, limits that must not be there, and odd rows in every stage."""

import itertools
import random
from collections import Counter

import corpus_pipeline as cp
import numpy as np
import pytest
from pyspark.sql import functions as F

from conftest import DATA
from treelabel.llm import pii
from treelabel.llm import toxicity as tx
from treelabel.llm.common import shared_dir
from treelabel.llm.decontaminate import contaminated
from treelabel.llm.lines import drop_boilerplate
from treelabel.llm.packing import OpenBins, pack
from treelabel.llm.quality import _dictionary, _Sizes
from treelabel.llm.vectors import nearest
from treelabel.llm.warc import read_archives, read_records, write_archives

DOCS = "doc_id bigint, text string"


# 1 ------------------------------------------------------------------------------------------------------------------

def test_windows_against_brute_force(spark):
    r = random.Random(6)
    words = [f"{a}{b}" for a in ("ba", "ki", "lo", "mu", "te") for b in ("ra", "sen", "dor")]
    some = lambda n: [r.choice(words) for _ in range(n)]
    items = {i: some(r.randint(23, 45)) for i in range(12)}
    docs = {}
    for d in range(150):
        own = some(r.randint(0, 40))
        for i in r.sample(sorted(items), r.choice([0, 1, 1, 2])):
            at = r.randrange(len(items[i]))
            part = list(items[i][at : at + r.randint(5, 45)]) if r.random() < 0.5 else list(items[i])
            if r.random() < 0.5:
                part[r.randrange(len(part))] = "zzz"
            own += part + some(r.randint(0, 9))
        docs[d] = own
    cut = lambda w: [tuple(w[k : k + 8]) for k in range(len(w) - 7)]
    want = {}
    for (d, w), (i, q) in itertools.product(docs.items(), items.items()):
        there, own = set(cut(w)), cut(q)
        n = sum(x in there for x in own)
        if n >= 0.5 * len(own):
            want[d, i] = (n, len(own))
    rows = contaminated(
        spark.createDataFrame([(d, " ".join(w)) for d, w in docs.items()], DOCS),
        spark.createDataFrame([(i, " ".join(q)) for i, q in items.items()], "item_id bigint, text string"),
    )
    got = {(x.doc_id, x.item_id): (x.n_matched, x.n_windows) for x in rows.collect()}
    assert want and got == want


def test_items_without_windows_are_found_word_for_word(spark):
    items = [(1, "What is the capital of France?"), (2, "Yes"), (3, "1 2 3 4 5 6 7 8 9 10"), (4, None), (5, ""), (6, "?!")]
    docs = [
        (1, "Well: what is  the capital of FRANCE? Paris."),
        (2, "what is the capital of spain"),
        (None, "yes"),
        (3, "Yes."),
        (4, "yes sir"),
        (5, None),
        (6, "x 1 2 3 4 5 6 7 8 9 10 y"),
        (7, "1 2 3 4 5 6 7 8 9 11"),
        (1, "another text"),
    ]
    got = contaminated(
        spark.createDataFrame(docs, DOCS).withColumn("row", F.lit("clash")).withColumn("window", F.lit(1)),
        spark.createDataFrame(items, "item_id bigint, text string"),
    )
    assert sorted((str(x.doc_id), x.item_id) for x in got.collect()) == [("1", 1), ("3", 2), ("6", 3), ("None", 2)]


# 2 ------------------------------------------------------------------------------------------------------------------

def test_pages_without_ids_keep_their_own_lines(spark):
    rows = [(None, f"menu\nown {i}", "h") for i in range(30)]
    df = spark.createDataFrame(rows, "doc_id bigint, text string, source string")
    assert sorted(x.text for x in drop_boilerplate(df, F.col("source")).collect()) == sorted(f"own {i}" for i in range(30))


# 4 ------------------------------------------------------------------------------------------------------------------

@pytest.fixture(scope="module")
def letters(spark):
    return tx.language_model(tx.letter_counts(spark.read.parquet("/root/testdata/sf0.01/documents.parquet")))


def test_viterbi_finds_the_best_of_all_readings(letters):
    restore, r = tx.Restorer(letters), random.Random(3)

    def score(choices):
        x = y = 0
        total = 0.0
        for cost, path in choices:
            total += cost
            for k in path:
                total += letters[x][y][k]
                x, y = y, k
        return total + letters[x][y][0]

    for _ in range(120):
        token = "".join(r.choice("aeidrst013457@$!(|**--  x") * r.choice([1, 1, 1, 2, 3]) for _ in range(r.randint(1, 6)))
        runs = [restore._choices(sign, sum(1 for _ in run)) for sign, run in itertools.groupby(token)]
        if np.prod([len(c) for c in runs], dtype=float) > 50_000:
            continue
        readings: dict = {}
        for choices in itertools.product(*runs):
            text = "".join(chr(96 + k) if k else " " for _, path in choices for k in path)
            readings[text] = max(readings.get(text, -1e9), score(choices))
        assert readings[restore(token)] == pytest.approx(max(readings.values())), token


def test_runs_and_tokens_of_any_length_are_restored(letters):
    found = tx.Evidence(letters).of_text
    for n in (20, 40, 4000):
        assert "stupid" in found(f"you st{'u' * n}pid thing")
    assert "idiot" in found("1d1ot" + "-" * 300) and "losers" in found("x" * 60 + " l0s3rs")
    assert any(f.startswith("worthle") for f in found("what-a-w0rthle55-thing-that-is-longer-than-forty-characters"))
    long = "a" + "bc" * 200_000  # linear time, no pattern that backtracks
    assert found(long) and found(long + "1")


def test_ordinary_words_take_the_same_path_with_and_without_a_model(letters):
    everything = tx.Evidence(letters)
    texts = ["Idiots, and pathétique fools; trash!", "st*pid 1diot (loser) \"moron\"", "ab abc abcd abcde", "ÉÈ éé ñandú"]
    wanted = sorted({f for t in texts for f in everything.of_text(t) if "#" not in f})[::2]
    some = tx.Evidence(letters, {f: i for i, f in enumerate(wanted)})
    for t in texts:
        assert some.of_text(t) == {f for f in everything.of_text(t) if f.partition("#")[0] in wanted}


# 5 ------------------------------------------------------------------------------------------------------------------

def test_the_size_difference_alone_tells_kinds_apart(spark):
    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.1/{t}.parquet") for t in ("documents", "labels"))
    rows = sorted(docs.join(labels, "doc_id").where("quality in (0, 1)").select("doc_id", "text", "quality").collect())
    fit, rest = rows[::2], rows[1::2]
    sizes = _Sizes(*(_dictionary([x.text or "" for x in fit if x.quality == k]) for k in (1, 0)))
    scored = [(sizes.difference((x.text or "").encode())[0], x.quality) for x in rest]
    good, bad = ([s for s, y in scored if y == k] for k in (1, 0))
    assert np.mean([g > b for g in good for b in bad]) > 0.85


# 6 ------------------------------------------------------------------------------------------------------------------

def test_bins_against_a_list_of_bins():
    r = random.Random(4)
    for capacity, limit in ((10, 3), (50, 8)):
        bins, open_, made = OpenBins(capacity, limit), {}, 0
        for _ in range(600):
            size = r.randint(1, capacity)
            fitting = sorted(free for free in open_.values() if free >= size)
            number, at = bins.place(size)
            if fitting:
                assert open_[number] == fitting[0]  # the tightest
            else:
                assert number == made and at == 0
                made += 1
                if len(open_) >= limit:
                    fullest = min(open_.values())
                    gone = [b for b, free in open_.items() if free == fullest]
                    closed = next(b for b in gone if b not in {x for held in bins.free.values() for x in held})
                    del open_[closed]
                open_[number] = capacity
            assert at == capacity - open_[number]
            open_[number] -= size
            if not open_[number]:
                del open_[number]
            assert Counter(open_.values()) == Counter({free: len(held) for free, held in bins.free.items() if held})


def test_repeated_pieces_are_spread_over_tasks(spark):
    rows = spark.range(2000).select(
        F.lit(None).cast("long").alias("doc_id"),
        F.lit(0).alias("piece"),
        F.lit(0).cast("long").alias("start"),
        F.lit(100).cast("long").alias("length"),
        F.lit(5).cast("long").alias("ids_crc32"),
    )
    placed = pack(rows, sequences_a_task=10).select("sequence_id", "length").collect()
    tasks = Counter(x.sequence_id >> 40 for x in placed)
    assert len(placed) == 2000 and len(tasks) > 5 and max(tasks.values()) < 800


# 7 ------------------------------------------------------------------------------------------------------------------

def _recall(spark, folder):
    df = spark.read.parquet(f"/root/testdata/{folder}/embeddings.parquet").select("vec_id", "embedding")
    found: dict = {}
    for x in nearest(df, F.col("vec_id") % 100 == 0).collect():
        found.setdefault(x.query_id, set()).add(x.vec_id)
    rows = df.collect()
    ids, x = np.array([v.vec_id for v in rows]), np.array([v.embedding for v in rows], dtype=np.float64)
    hit = 0
    for q, got in found.items():
        d = ((x - x[ids == q][0]) ** 2).sum(1)
        d[ids == q] = np.inf
        hit += len(got & set(ids[np.lexsort((ids, d))[:10]].tolist()))
    return hit / (10 * len(found))


@pytest.mark.parametrize("folder", ["sf0.01", "sf0.1"])
def test_recall_with_the_shipped_parameters(spark, folder):
    assert _recall(spark, folder) >= 0.93


def test_rows_that_share_an_id_are_queries_and_candidates_of_their_own(spark):
    rows = [(0, [1.0, 0.0]), (0, [0.0, 1.0]), (1, [1.0, 0.1]), (2, [0.1, 1.0]), (0, [1.0, 0.0])]
    df = spark.createDataFrame(rows, "vec_id bigint, embedding array<double>")
    got = sorted((x["rank"], x.vec_id, round(x.score, 9)) for x in nearest(df, F.col("vec_id") == 0, k=2, probed=1.0).collect())
    # each of the two equal rows finds the other, then 1; the third finds 2, then 1
    far = round(float(np.hypot(1, 0.9)), 9)
    assert got == sorted([(1, 0, 0.0), (2, 1, 0.1), (1, 0, 0.0), (2, 1, 0.1), (1, 2, 0.1), (2, 1, far)])
    third = 1 / 3
    fine = spark.createDataFrame([(0, [third, 1.0]), (1, [third, 2.0])], "vec_id bigint, embedding array<double>")
    assert nearest(fine, F.col("vec_id") == 0).first().score == 1.0


# 8 ------------------------------------------------------------------------------------------------------------------

def test_added_spans_on_examples_of_another_seed(spark):
    chooser = pii.fit_chooser(spark)
    made = pii.examples(77)
    rows = spark.createDataFrame([(i, t, k, y) for i, (t, k, y) in enumerate(made)], "i int, text string, kind string, label int")
    empty = F.array().cast("array<struct<kind:string,start:int,end:int>>")
    found = rows.select("i", "kind", "label", F.exists(chooser.chosen(F.col("text"), empty), lambda x: x["kind"] == F.col("kind")).alias("hit")).collect()
    hits = [x for x in found if x.hit]
    assert len(hits) > 50 and np.mean([x.label for x in hits]) > 0.93
    assert np.mean([x.hit for x in found if x.label]) > 0.5


# 9 ------------------------------------------------------------------------------------------------------------------

def test_copies_of_one_payload_are_dealt_out_and_revisits_name_their_origin(spark):
    rows = [(i, f"http://x/{i}", "same page") for i in range(400)] + [(1000 + i, f"http://y/{i}", None) for i in range(300)]
    df = spark.createDataFrame(rows, "page_id bigint, url string, html string").withColumn("sha1", F.lit("clash"))
    out = shared_dir(spark, "warc")
    names = write_archives(df, out)
    got = read_archives(spark, out, names).collect()
    assert Counter(x.record_type for x in got) == {"revisit": 698, "response": 2} and {x.refers_to for x in got} == {None, 0, 1000}
    with open(f"{out}/{names[0]}", "rb") as f:
        import zlib

        text, data = b"", f.read()
        while data:
            member = zlib.decompressobj(31)
            text, data = text + member.decompress(data), member.unused_data
    assert b"WARC-Refers-To-Target-URI: http://" in text
    assert read_records(spark, out, names).count() == 700


# stages ---------------------------------------------------------------------------------------------------------------

@pytest.fixture(scope="module")
def odd(spark):
    """Real documents, and among them null ids and texts, repeated rows, empty and very long texts; columns that clash with inner names."""
    docs = spark.read.parquet(f"{DATA}/documents.parquet")
    first = docs.orderBy("doc_id").first()
    rows = [
        (None, None, "en", "s", 0),
        (None, "", "en", None, 0),
        (None, first.text, "en", "s", 0),
        (10**6, None, None, "s", None),
        (10**6, None, None, "s", None),
        (10**6 + 1, "", "en", "s", 0),
        (10**6 + 2, "word " * 60_000, "en", "s", 300_000),
    ]
    more = spark.createDataFrame(rows, docs.schema)
    clash = ["score", "predicted", "held_out", "n_lines", "row", "key", "component", "kept", "piece", "length", "window", "at", "size", "d", "r", "tl_id", "n"]
    df = docs.unionByName(more).unionByName(docs.where(F.col("doc_id") == first.doc_id))
    return df.withColumns({c: F.lit(f"own {c}") for c in clash})


@pytest.mark.parametrize(("name", "stage"), cp.STAGES)
def test_stages_take_odd_rows_and_empty_tables(spark, odd, name, stage):
    out = stage(spark, odd, DATA)
    rows = out.collect()
    assert stage(spark, odd.limit(0), DATA).count() == 0
    if name == "packing":
        lengths = Counter(x.doc_id for x in rows if x.piece == 0)
        want = Counter(x.doc_id for x in odd.select("doc_id").collect())
        assert lengths == want
        return
    assert out.columns == odd.columns
    assert all(x[c] == f"own {c}" for x in rows for c in odd.columns[5:])
    ids = Counter(x.doc_id for x in rows)
    every = Counter(x.doc_id for x in odd.select("doc_id").collect())
    assert all(ids[k] <= every[k] for k in ids)
    if name == "near":
        texts = {x.doc_id: x.text for x in odd.collect()}
        assert ids[None] == every[None] and ids[10**6] == 2 and ids[10**6 + 1] == 1  # null ids, and texts without words, are no one's copies
        assert texts[10**6 + 2] is not None and ids[10**6 + 2] == 1
    if name == "lines":
        assert ids == every and sorted(repr(x.text) for x in rows if x.doc_id == 10**6) == ["None", "None"]
        assert all(x.n_chars == (None if x.text is None else len(x.text)) for x in rows)
    if name == "benchmark":
        assert ids[10**6] == 2 and ids[10**6 + 1] == 1 and ids[10**6 + 2] == 1


def test_quality_stage_follows_the_score(spark, odd):
    from treelabel.llm.quality import score_quality

    labels = spark.read.parquet(f"{DATA}/labels.parquet")
    scored = Counter((x.doc_id,) for x in score_quality(odd.select("doc_id", "text"), labels).where("predicted = 1").select("doc_id").collect())
    assert Counter((x.doc_id,) for x in cp.quality(spark, odd, DATA).select("doc_id").collect()) == scored


def test_lines_stage_against_brute_force(spark, odd):
    seen, size = {}, Counter()
    rows = odd.select("doc_id", "source", "text").collect()
    for _, host, text in rows:
        size[host] += 1
        for line in {x.strip(" ") for x in (text or "").split("\n")} - {""}:
            seen[host, line] = seen.get((host, line), 0) + 1
    gone = {k for k, n in seen.items() if n >= 3 and n > 0.05 * size[k[0]]}
    want = Counter((d, None if t is None else "\n".join(x for x in t.split("\n") if (h, x.strip(" ")) not in gone)) for d, h, t in rows)
    assert Counter((x.doc_id, x.text) for x in cp.lines(spark, odd, DATA).select("doc_id", "text").collect()) == want


def test_packing_stage_against_the_library(spark, odd):
    import zlib

    from treelabel.llm.queries import vocabulary
    from treelabel.llm.tokenize import Encoder

    model = Encoder(vocabulary("word_bpe_49k.json")).model
    want = Counter()
    for x in odd.select("doc_id", "text").collect():
        ids = np.array([*model.encode(x.text or "", add_special_tokens=False).ids, 0], dtype="<u4")
        want.update((x.doc_id, k, at, len(ids[at : at + 2048]), zlib.crc32(ids[at : at + 2048].tobytes())) for k, at in enumerate(range(0, len(ids), 2048)))
    rows = cp.packing(spark, odd, DATA).collect()
    assert Counter((x.doc_id, x.piece, x.start, x.length, x.ids_crc32) for x in rows) == want
    places: dict = {}
    for x in rows:
        places.setdefault(x.sequence_id, []).append((x.offset, x.length))
    assert all(sum(n for _, n in v[:k]) == at for v in map(sorted, places.values()) for k, (at, _) in enumerate(v)) and all(sum(n for _, n in v) <= 2048 for v in places.values())
