"""The ten operators on small fixtures: brute-force versions, exact round trips, edge cases."""

import base64
import hashlib
import re
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from treelabel.llm import near as nr
from treelabel.llm import token_files as tf
from treelabel.llm.common import shared_dir
from treelabel.llm.decontaminate import contaminated
from treelabel.llm.fitting import labelled_sample
from treelabel.llm.lines import drop_boilerplate
from treelabel.llm.packing import OpenBins, pack_documents
from treelabel.llm.pii import base_spans, find_personal
from treelabel.llm.quality import fit_quality, score_quality
from treelabel.llm.queries import vocabulary
from treelabel.llm.token_files import read_token_files, write_token_files
from treelabel.llm.tokenize import Encoder
from treelabel.llm.toxicity import Evidence, Restorer, language_model, letter_counts, score_toxicity
from treelabel.llm.vectors import nearest
from treelabel.llm.warc import chunked, read_archives, read_records, reassemble, unchunked, write_archives

DOCS = "doc_id bigint, text string"
LONG = "word " * 30_000
ODD = [
    None,
    "",
    " ",
    "a",
    " a",
    "a\n\nb",
    "a  b",
    "x\t y",
    "it's 'll",
    "<|endoftext|> x",
    "A\x1cB c\x85d",
    "\x00 z",
    "日本 語 ñandú",
    "a \nb",
    "a\n b",
    "\na",
    "a\n",
    "12 34,5\n6",
    LONG,
]


def docs_of(spark, texts, extra=""):
    return spark.createDataFrame([(i, t) for i, t in enumerate(texts)], DOCS)


# 1 ------------------------------------------------------------------------------------------------------------------

QUESTION = "Tom buys 3 kg of apples and Ann buys 5 kg of pears so how many kg do Tom and Ann carry home in all?"


def test_templates_catch_other_numbers_and_names_but_not_inconsistent_ones(spark):
    items = spark.createDataFrame([(7, QUESTION), (8, None), (9, "too short for a window"), (7, QUESTION)], "item_id bigint, text string")
    other = QUESTION.replace("Tom", "Bob").replace("Ann", "Eve").replace("3", "17").replace("5", "9")
    mixed = "well, Bob buys 7 kg of apples and Eve buys 9 kg of pears so how many kg do Zoe and Kim carry home in all?"
    texts = [f"so: {QUESTION}", f"well, {other}", mixed, None, "", f"{LONG} {QUESTION.upper().replace('TOM', 'Tom').lower()}"]
    got = {(r.doc_id, r.item_id): r.changed for r in contaminated(docs_of(spark, texts), items).collect()}
    assert got[0, 7] is False and got[1, 7] is True and (2, 7) not in got and set(got) <= {(0, 7), (1, 7), (5, 7)}
    nameless = spark.createDataFrame([(None, QUESTION), (None, "clean words only here and nothing else at all")], DOCS)
    assert [r.doc_id for r in contaminated(nameless, items).collect()] == [None]
    assert contaminated(docs_of(spark, []), items).count() == 0 and contaminated(docs_of(spark, texts), items.limit(0)).count() == 0
    assert {r.doc_id for r in contaminated(docs_of(spark, texts), items, most_broadcast=0).collect()} == {d for d, _ in got}


def test_slots_are_judged_by_place_and_short_items_by_short_windows(spark):
    chance = "Look, there are 3 boxes on the old table and 3 friends open them all before the long winter evening ends at last."
    words = "the river ran past mills where 1250 workers lived and Mara wrote letters about it until the town counted 1250 workers again when Mara left for good with every letter she kept"
    short = "why did seven old sailors paint one small harbour green before dawn"
    items = spark.createDataFrame([(1, chance), (2, words), (3, short)], "item_id bigint, text string")
    again = chance.replace("3 boxes", "4 boxes").replace("3 friends", "7 friends")
    altered = words.replace("counted 1250", "counted 1380")
    texts = [
        again,
        altered,
        short.replace("small", "big"),
        short.replace("paint one small", "sell two dark").replace("sailors", "men"),
        f"{short[:20]} {LONG} {short[40:]}",
    ]
    texts += [words.replace("1250", "1380", 1).replace("Mara", "Nora", 1).replace("1250", "1777").replace("Mara left", "Zoe left")]
    got = {(r.doc_id, r.item_id): r.changed for r in contaminated(docs_of(spark, texts), items).collect()}
    assert got == {(0, 1): True, (1, 2): False, (2, 3): False}


# 2 ------------------------------------------------------------------------------------------------------------------

def test_lines_against_brute_force(spark):
    rows = [(
        i,
        f"menu\nbody {i}\n\n {'x' if i % 2 else 'menu'}",
        "h" if i < 8 else None,
        "keep",
    ) for i in range(10)] + [(10, None, "h", "k"), (11, "", "h", "k"), (0, "menu\nagain", "h", "k")]
    df = spark.createDataFrame(rows, "doc_id bigint, text string, source string, n_dropped string")
    got = {(r.doc_id, r.text) for r in drop_boilerplate(df, F.col("source"), ratio=0.4).collect()}
    seen: dict = {}
    size: dict = {}
    for _, t, h, _ in rows:
        size[h] = size.get(h, 0) + 1
        for x in {y.strip(" ") for y in (t or "").split("\n")} - {""}:
            seen[h, x] = seen.get((h, x), 0) + 1
    want = {(
        d,
        None if t is None else "\n".join(x for x in t.split("\n") if not (seen.get((h, x.strip(" ")), 0) >= 3 and seen[h, x.strip(" ")] > 0.4 * size[h])),
    ) for d, t, h, _ in rows}
    assert got == want and drop_boilerplate(df.limit(0), F.col("source")).count() == 0


# 3, 6 ---------------------------------------------------------------------------------------------------------------

@pytest.mark.parametrize("name", ["byte_bpe_50k.json", "word_bpe_49k.json"])
def test_encoder_is_exact(name):
    e = Encoder(vocabulary(name))
    texts = [t or "" for t in ODD] + ["That*** is,*** so$$$ fine!! 3.5 l’été\nnew line's end"]
    assert list(e(texts)) == e.whole(texts) == list(e(texts))


def test_token_files_round_trip(spark):
    texts = ODD + ["again", "again"]
    df = spark.createDataFrame([(len(texts) - i, t) for i, t in enumerate(texts)] + [(None, "no id"), (3, "repeat")], DOCS)
    out = shared_dir(spark, "tokens")
    index = write_token_files(df, out, vocabulary("byte_bpe_50k.json"))
    rows = sorted(read_token_files(spark, out, with_ids=True).collect(), key=lambda r: r.start)
    e = Encoder(vocabulary("byte_bpe_50k.json"))
    want = sorted(((d is not None, d or 0), t or "") for d, t in df.collect())
    assert [(r.doc_id is not None, r.doc_id or 0) for r in rows] == [k for k, _ in want]
    at = 0
    for r in rows:
        ids = np.frombuffer(r.ids, "<u4")
        assert (r.start, r.n_tokens, r.ids_crc32) == (at, len(ids), zlib.crc32(bytes(r.ids))) and ids[-1] == 0
        at += len(ids)
    assert at == index["ids"] and sorted(np.frombuffer(r.ids, "<u4")[:-1].tolist() for r in rows) == sorted(e.model.encode(t, add_special_tokens=False).ids for _, t in want)
    from pyarrow import fs

    local = fs.LocalFileSystem()
    stem = index["parts"][0]["stem"]
    near, far = (tf._Array(local, f"{out}/{stem}.ids", index["dtype"]) for _ in range(2))
    far.mapped, far.file = None, local.open_input_file(f"{out}/{stem}.ids")  # as for a remote file
    assert len(near) == len(far) and all((near[a:b] == far[a:b]).all() for a, b in ((0, 1), (3, 9), (0, len(near))))
    empty = shared_dir(spark, "tokens")
    write_token_files(df.limit(0), empty, vocabulary("byte_bpe_50k.json"))
    assert read_token_files(spark, empty).count() == 0


def test_open_bins_take_the_tightest_and_close_the_fullest():
    b = OpenBins(10, 2)
    assert [b.place(x) for x in (6, 7, 3, 5)] == [(0, 0), (1, 0), (1, 7), (2, 0)]
    assert b.place(4) == (0, 6) and b.place(9) == (3, 0) and b.place(9) == (4, 0) and b.place(5) == (2, 5)
    with pytest.raises(ValueError):
        b.place(11)


def test_packing_is_gapless_and_whole(spark):
    df = docs_of(spark, ODD + [f"word {i} " * (i % 50) for i in range(300)])
    rows = pack_documents(df, vocabulary("word_bpe_49k.json")).collect()
    e = Encoder(vocabulary("word_bpe_49k.json"))
    for d, t in df.collect():
        own = sorted((r for r in rows if r.doc_id == d), key=lambda r: r.piece)
        ids = np.array(e.model.encode(t or "", add_special_tokens=False).ids + [0], dtype="<u4")
        assert [r.piece for r in own] == list(range(len(own))) and sum(r.length for r in own) == len(ids)
        for r in own:
            assert r.start == r.piece * 2048 and r.ids_crc32 == zlib.crc32(ids[r.start : r.start + r.length].tobytes())
            assert r.length == 2048 or r.piece == own[-1].piece
    by: dict = {}
    for r in rows:
        by.setdefault(r.sequence_id, []).append((r.offset, r.length))
    for parts in by.values():
        at = 0
        for offset, length in sorted(parts):
            assert offset == at
            at += length
        assert at <= 2048
    assert len(by) <= 1.1 * sum(r.length for r in rows) / 2048 + 1
    assert pack_documents(df.limit(0), vocabulary("word_bpe_49k.json")).count() == 0


# 4, 5 ---------------------------------------------------------------------------------------------------------------

def _auc(scores, labels):
    good = [s for s, y in zip(scores, labels, strict=True) if y]
    bad = [s for s, y in zip(scores, labels, strict=True) if not y]
    return sum((g > b) + 0.5 * (g == b) for g in good for b in bad) / (len(good) * len(bad))


@pytest.mark.parametrize(("score", "target", "least"), [(score_toxicity, "toxic", 0.9), (score_quality, "quality", 0.95)])
def test_held_out_accuracy(spark, score, target, least):
    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.1/{t}.parquet") for t in ("documents", "labels"))
    docs = docs.join(labels.select("doc_id"), "doc_id", "left_semi")
    rows = score(docs, labels).join(labels, "doc_id").where("held_out").collect()
    assert len(rows) > 500 and _auc([r.score for r in rows], [r[target] for r in rows]) > least
    assert all(0 <= r.score <= 1 and r.predicted == (r.score >= 0.3) for r in rows)


@pytest.mark.parametrize("score", [score_toxicity, score_quality])
def test_scores_of_odd_inputs(spark, score):
    df = spark.createDataFrame([(i, t) for i, t in enumerate(ODD)] + [(None, "x"), (1, "twice")], DOCS)
    none = spark.createDataFrame([], "doc_id bigint, quality int, toxic int")
    one = spark.createDataFrame([(i, 1, 1) for i in range(19)], "doc_id bigint, quality int, toxic int")
    for labels in (none, one):
        rows = score(df, labels).collect()
        assert len(rows) == df.count() and all(0 <= r.score <= 1 for r in rows)
    assert score(df.limit(0), one).count() == 0
    keyed = {r.doc_id: r.held_out for r in score(df, none).collect() if r.doc_id is not None}
    modulus, rest = (4, 2) if score is score_toxicity else (5, 0)
    assert all(h == (zlib.crc32(str(d).encode()) % modulus == rest) for d, h in keyed.items())


def test_disguised_words_are_restored(spark):
    counts = letter_counts(spark.read.parquet("/root/testdata/sf0.01/documents.parquet"))
    text = spark.createDataFrame([("aab b",)], "text string")
    small = letter_counts(text)
    assert small[0, 0, 1] == 1 and small[0, 1, 1] == 1 and small[1, 1, 2] == 1 and small[2, 0, 2] == 1
    restore = Restorer(language_model(counts))
    for shown, meant in {
        "1d10t": "idiot",
        "l0s3r": "loser",
        "stuuuupid": "stupid",
        "$tup1d": "stupid",
        "p a t h e t i c": "pathetic",
        "t.r.a.s.h": "trash",
        "worthle55": "worthless",
    }.items():
        assert restore(shown) == meant


def test_disguises_at_edges_between_separators_and_in_long_runs(spark):
    found = Evidence(language_model(letter_counts(spark.read.parquet("/root/testdata/sf0.01/documents.parquet")))).of_text
    shown = {
        "dumba$$": "dumbass",
        "a$$": "ass",
        "!diot": "idiot",
        "(m0r0n)": "moron",
        "i d ! o t": "idiot",
        "m 0 r @ n": "moran",
        "i  d\ni,o/t": "idiot",
        "id" + 45 * "i" + "ot": "idiot",
        "(idiot)": "idiot",
        "idiot!": "idiot",
    }
    assert {s: w in found(f"so {s} then") for s, w in shown.items()} == dict.fromkeys(shown, True)
    assert "idiot#2" not in found("so idiot! then")


def test_a_long_text_does_not_end_the_sample(spark):
    ids = [r.i for r in spark.range(20).select(F.col("id").alias("i")).orderBy(F.xxhash64(F.col("id").cast("string"))).collect()]
    docs = spark.createDataFrame([(i, "x" * 5000 if i == ids[1] else f"text {i}") for i in ids], DOCS)
    labels = docs.select("doc_id", (F.col("doc_id") % 2).cast("int").alias("quality"))
    sample = lambda n: labelled_sample(docs, labels, "quality", F.lit(False), 100, n)
    assert [t for t, _ in sample(1000)] == [f"text {i}" for i in ids if i != ids[1]]
    assert len(sample(10_000)) == 20 and len(sample(14)) == 2 and len(sample(1)) == 1 and len(sample(1)[0][0]) == 6


def test_compression_tells_kinds_apart():
    good = [f"the {w} of the {w} was and the house of {w} again number {i}" * 3 for i in range(40) for w in ("sea",)]
    bad = [f"BUY!!! N0W $$$ {i} CLICK### HERE*** {i}" * 4 for i in range(40)]
    model = fit_quality([(t, 1) for t in good] + [(t, 0) for t in bad])
    s = model.score([good[0], bad[0], None, ""])
    assert s[0] > 0.8 > 0.2 > s[1] and all(0 <= x <= 1 for x in s)


# 7 ------------------------------------------------------------------------------------------------------------------

def test_nearest_with_ties_copies_and_bad_vectors(spark):
    rng = np.random.default_rng(5)
    rows = [(i, rng.normal(size=16).astype("f4").tolist()) for i in range(600)]
    rows += [(600 + i, rows[0][1]) for i in range(60)] + [
        (900, None),
        (901, [0.0] * 16),
        (902, [float("nan")] * 16),
        (903, [1.0, None] * 8),
        (904, [1.0] * 3),
        (905, [float("inf")] * 16),
    ]
    df = spark.createDataFrame(rows, "vec_id bigint, embedding array<float>")
    got: dict = {}
    for r in nearest(df, F.col("vec_id") % 100 == 0, probed=1.0).collect():
        got.setdefault(r.query_id, []).append((r.rank, r.vec_id, r.score))
    fine = {i: np.array(v, dtype=np.float64) for i, v in rows[:660]}
    assert set(got) == {i for i in fine if i % 100 == 0}
    hit = 0
    for q, found in got.items():
        want = sorted((float(np.sqrt(((v - fine[q]) ** 2).sum())), i) for i, v in fine.items() if i != q)[:10]
        found = sorted(found)
        assert [r for r, _, _ in found] == list(range(1, 11)) and all(abs(s - np.sqrt(((fine[i] - fine[q]) ** 2).sum())) < 1e-12 for _, i, s in found)
        hit += len({i for _, i in want} & {i for _, i, _ in found})
    assert hit >= 0.97 * 10 * len(got) and [i for _, i, _ in sorted(got[0])] == list(range(600, 610)) and [i for _, i, _ in sorted(got[600])] == [0, *range(601, 610)]
    few = nearest(df.where("vec_id < 4"), F.col("vec_id") == 0).collect()
    assert sorted(r.rank for r in few) == [1, 2, 3] and nearest(df.limit(0), F.lit(True)).count() == 0


# 8 ------------------------------------------------------------------------------------------------------------------

PLAIN = {
    "email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+",
    "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)",
    "card": r"[0-9]([\x20-]?[0-9])+",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}


def _luhn(d):
    return sum(sum(divmod(int(c) * 2, 10)) if i % 2 else int(c) for i, c in enumerate(reversed(d))) % 10 == 0


def _plain_spans(text):
    out = []
    for kind, pattern in PLAIN.items():
        for m in re.finditer(pattern, text):
            d = re.sub("[^0-9]", "", m[0])
            if {
                "email": True,
                "ip": kind == "ip" and all(int(x) <= 255 for x in m[0].split(".")),
                "card": 13 <= len(d) <= 19 and _luhn(d),
                "phone": 9 <= len(d) <= 15,
            }[kind]:
                out.append(f"{kind}:{m.start()}:{m.end()}")
    return out


def test_base_spans_equal_plain_patterns(spark):
    import random

    r = random.Random(8)
    pieces = [
        "a.b@c.d",
        "@",
        "a@b",
        ".e",
        "é",
        " ",
        "1.2.3.4",
        "255.255.0.01",
        "256.1.1.1",
        ".5",
        "4111 1111 1111 1111",
        "4111-1111-1111-1111",
        "4785380592391139",
        "+1 (743) 555-3824",
        "+",
        "(",
        "12",
        "\n",
        "x_y%z@q-r.s",
        "00000000000000000",
        "日",
    ]
    texts = ["".join(r.choice(pieces) for _ in range(r.randint(0, 14))) for _ in range(400)] + [
        None,
        "",
        "9" * 20_000,
        "a" * 20_000 + "@",
        "1.2.3.4.5.6.7.8",
        "a@b.c@d.e f@g.h_i@j.k",
    ]
    rows = {x.doc_id: x for x in find_personal(docs_of(spark, texts)).collect()}
    for i, t in enumerate(texts):
        want = _plain_spans(t or "")
        assert rows[i].base_sha256 == hashlib.sha256(",".join(want).encode()).hexdigest(), (t, want)
        assert [rows[i][f"n_{k}"] for k in PLAIN] == [sum(w.startswith(k) for w in want) for k in PLAIN]
        assert set(want) <= set(rows[i].spans.split(",")) | {""}
    assert find_personal(docs_of(spark, [])).count() == 0 and base_spans is not None


def test_trees_add_written_out_data_and_leave_lookalikes(spark):
    texts = [
        "write to ana.lu [at] mosen [dot] org please",
        "call 743-555-3824 today",
        "order 743-555-3824 is late",
        "he was at home.com yesterday",
        "the gateway 10[.]0[.]0[.]7 is down",
    ]
    added = [r.n_added for r in find_personal(docs_of(spark, texts)).orderBy("doc_id").collect()]
    assert added == [1, 1, 0, 0, 1]


# 9 ------------------------------------------------------------------------------------------------------------------

def test_archives_round_trip_with_segments_and_revisits(spark):
    pages = [
        (5, "u", "same"),
        (2, "u", "same"),
        (9, None, "é" * 40_000),
        (1, "u v\nw", None),
        (7, "u", ""),
        (3, "u", "x" * 100_000),
        (None, "u", "same"),
        (4, "u", "x" * 100_000),
        (4, "u", "x" * 100_000),
    ]
    df = spark.createDataFrame(pages, "page_id bigint, url string, html string")
    out = shared_dir(spark, "warc")
    names = write_archives(df, out, segment=30_000)
    records = read_records(spark, out, names)
    assert records.where("record_type = 'continuation'").count() > 0
    rows = read_archives(spark, out, names, with_payload=True).collect()
    first: dict = {}
    for i, _, h in pages:
        if i is not None:
            first[h or ""] = min(first.get(h or "", i), i)
    want = sorted((
        repr(i),
        len((h or "").encode()),
        base64.b32encode(hashlib.sha1((h or "").encode()).digest()).decode(),
        "response" if first[h or ""] == i or i is None else "revisit",
        repr(None if first[h or ""] == i or i is None else first[h or ""]),
    ) for i, _, h in pages)
    assert sorted((repr(r.page_id), r.payload_bytes, r.payload_digest, r.record_type, repr(r.refers_to)) for r in rows) == want
    assert {r.page_id: bytes(r.payload) for r in rows if r.record_type == "response"}[9] == ("é" * 40_000).encode()
    with pytest.raises(Exception, match="incomplete segments"):
        reassemble(records.where("segment is null or segment <> 2")).collect()
    assert read_archives(spark, shared_dir(spark, "warc"), write_archives(df.limit(0), shared_dir(spark, "warc"))).count() == 0


def test_chunked_framing():
    for body in (b"", b"a", b"x" * 20_000):
        assert unchunked(chunked(body, 777)) == body
    assert unchunked(b"4;ext=1\r\nwiki\r\n0\r\nTrailer: x\r\n\r\n") == b"wiki"
    with pytest.raises(ValueError):
        unchunked(b"4\r\nwikiX\r\n0\r\n\r\n")


# 10 -----------------------------------------------------------------------------------------------------------------

def _brute_components(texts, percent):
    sets = {i: nr.shingles(t) for i, t in texts}
    up = {i: i for i in sets}

    def top(x):
        while up[x] != x:
            x = up[x]
        return x

    ids = sorted(sets)
    for n, i in enumerate(ids):
        for j in ids[:n]:
            both = len(np.intersect1d(sets[i], sets[j]))
            if both and 100 * both >= percent * (len(sets[i]) + len(sets[j]) - both):
                a, b = top(i), top(j)
                up[max(a, b)] = min(a, b)
    return {i: top(i) for i in ids}


def test_near_duplicates_equal_brute_force(spark):
    import random

    r = random.Random(2)
    texts = []
    for base in range(12):
        words = [r.choice("alpha beta gamma delta omega sigma kappa").upper() + str(r.randint(0, 60)) for _ in range(r.choice([4, 30, 80, 200]))]
        for _ in range(r.randint(1, 25)):
            own = list(words)
            for _ in range(r.choice([0, 0, 1, 1, 2, 3])):
                own[r.randrange(len(own))] = f"new{r.randint(0, 999)}"
            texts.append(" ".join(own) if r.random() < 0.7 else "  ".join(own).lower() + "\n")
    texts += ["", None, "one", "ONE ", "one two", LONG, LONG]
    rows = list(enumerate(texts))
    r.shuffle(rows)
    df = spark.createDataFrame(rows + [(None, "no id"), (3, texts[3])], DOCS)
    for percent in (85, 80):
        got = nr.near_duplicates(df, percent).collect()
        want = _brute_components(rows, percent)
        assert all(g.component_id == want[g.doc_id] and g.kept == (g.doc_id == want[g.doc_id]) and g.n_shingles == len(nr.shingles(texts[g.doc_id])) for g in got if g.doc_id is not None)
        assert len(got) == len(rows) + 2
        stars = {g.doc_id: g.component_id for g in nr.near_duplicates(df, percent, rounds=1, local=0).collect() if g.doc_id is not None}
        assert stars == want  # as many links as there are, found without any one task
    assert nr.near_duplicates(df.limit(0)).count() == 0


def test_shingles_equal_word_tuples():
    for t in ("a b c d e f a b c d e", "A\tb\x0bc d", "é É x y z w", "", None):
        w = (t or "").translate(str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"))
        w = re.findall("[^\x20\x09-\x0d]+", w)
        assert len(nr.shingles(t)) == (len({tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))}) if w else 0)


def test_components_and_blocks(spark, monkeypatch):
    edges = spark.createDataFrame([(i, i + 1) for i in range(1, 30)] + [(50, 40), (45, 50), (7, 7)], "a bigint, b bigint")
    got = {r.doc_id: r.component for r in nr.connected(edges).collect()}
    assert got == {i: 1 for i in range(1, 31)} | {40: 40, 45: 40, 50: 40}
    assert {r.doc_id: r.component for r in nr.connected(edges, local=0).collect()} == got
    assert nr.connected(edges.limit(0)).count() == 0
    assert all(nr.chunks_for(p) > 2 for p in (0.8, 0.85, 0.9))
