"""Each stage of the pipeline against a brute-force version on the smallest tables, and the whole of it."""

import corpus_pipeline as cp
import pytest
from conftest import DATA
from pyspark.sql import functions as F

from treelabel.llm import near as nr
from treelabel.llm.queries import ORACLE_SQL, QUERIES


@pytest.fixture(scope="module")
def docs(spark):
    return spark.read.parquet(f"{DATA}/documents.parquet")


def test_stages_keep_columns_and_order():
    assert [n for n, _ in cp.STAGES] == ["quality", "lines", "near", "benchmark", "packing"]


def test_quality_keeps_good_documents(spark, docs):
    kept = cp.quality(spark, docs, DATA)
    labels = spark.read.parquet(f"{DATA}/labels.parquet")
    rows = labels.join(kept.select("doc_id", F.lit(True).alias("kept")), "doc_id", "left").where("quality = 1").collect()
    assert kept.columns == docs.columns and sum(bool(r.kept) for r in rows) >= 0.9 * len(rows)


def test_near_keeps_one_of_each_group(spark, docs):
    kept = {r.doc_id for r in cp.near(spark, docs, DATA).select("doc_id").collect()}
    rows = [(r.doc_id, r.text) for r in docs.collect()]
    sets = {i: set(nr.shingles(t).tolist()) for i, t in rows}
    up = {i: i for i in sets}

    def top(x):
        while up[x] != x:
            x = up[x]
        return x

    for i in sets:
        for j in sets:
            if i < j and sets[i] and len(sets[i] & sets[j]) >= 0.8 * len(sets[i] | sets[j]):
                a, b = top(i), top(j)
                up[max(a, b)] = min(a, b)
    assert kept == {i for i in sets if top(i) == i}


def test_benchmark_drops_what_holds_an_item(spark, docs):
    kept = {r.doc_id for r in cp.benchmark(spark, docs, DATA).select("doc_id").collect()}
    items = [" ".join(r.text.split()) for r in spark.read.parquet(f"{DATA}/benchmark.parquet").collect()]
    holding = {r.doc_id for r in docs.collect() if any(x in " ".join((r.text or "").split()) for x in items)}
    assert holding and not holding & kept and len(kept) >= docs.count() - len(holding) - 2


def test_lines_update_lengths(spark, docs):
    rows = cp.lines(spark, docs, DATA).collect()
    assert all(r.n_chars == len(r.text) for r in rows) and len(rows) == docs.count()


def test_whole_pipeline(spark):
    rows = cp.run(spark, DATA).collect()
    assert rows and all(0 < r.length <= 2048 and r.offset + r.length <= 2048 for r in rows)


def test_registry():
    assert sorted({int(n[2:].split("_")[0]) for n in QUERIES}) == list(range(1, 11)) and set(ORACLE_SQL) <= set(QUERIES)


@pytest.mark.parametrize("name", sorted(ORACLE_SQL))
def test_equals_sql(spark, duck, name):
    got = QUERIES[name](spark, DATA)
    want = duck.sql(ORACLE_SQL[name])
    columns = sorted(got.columns)
    assert columns == sorted(want.columns)
    key = lambda rows, names: sorted(repr([r[names.index(c)] for c in columns]) for r in rows)
    assert key(got.collect(), got.columns) == key(want.fetchall(), want.columns)
