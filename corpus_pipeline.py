"""From raw documents to packed training sequences: five stages, each written as Parquet and read again.

1. quality      documents that the compression classifier rejects go;
2. lines        boilerplate lines of each source go, n_chars follows;
3. near         of each group of near duplicates (five-word shingles, similarity 0.8) the smallest id stays;
4. benchmark    documents that hold a benchmark item, also with other numbers or names, go;
5. packing      pieces of documents with their sequences and places.

Every stage works on all documents that the one before it kept. Null texts count as empty, rows with
a null id are never duplicates, and an empty table passes through as one.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from treelabel.llm.common import table, written
from treelabel.llm.decontaminate import contaminated
from treelabel.llm.lines import drop_boilerplate
from treelabel.llm.near import near_duplicates
from treelabel.llm.packing import pack_documents
from treelabel.llm.quality import quality_score
from treelabel.llm.queries import vocabulary

THRESHOLD = 0.3  # of the quality score


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return docs.where(quality_score(docs, table(spark, sf_dir, "labels")) >= THRESHOLD)


def lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    clean = drop_boilerplate(docs, F.col("source"), counts=False)
    return clean.select(*[F.length("text").cast("long").alias(c) if c == "n_chars" else F.col(c) for c in docs.columns])


def near(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    copies = near_duplicates(docs, percent=80).where("not kept").select("doc_id").distinct()
    return docs.join(copies, "doc_id", "left_anti").select(*docs.columns)


def benchmark(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    found = contaminated(docs, table(spark, sf_dir, "benchmark")).select(F.col("doc_id").alias("tl_id"), F.col("row").alias("tl_row")).distinct()
    same = docs["doc_id"].eqNullSafe(found["tl_id"]) & (F.xxhash64(F.coalesce(docs["text"], F.lit(""))) == found["tl_row"])
    return docs.join(found, same, "left_anti")


def packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return pack_documents(docs, vocabulary("word_bpe_49k.json"))


STAGES = [("quality", quality), ("lines", lines), ("near", near), ("benchmark", benchmark), ("packing", packing)]

#: Compression, signatures and tokenizers can't be said in SQL; tests compare each stage with a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = written(stage(spark, docs, sf_dir), f"stage-{name}")
    return docs
