"""One query for each operator, over its whole table, and DuckDB SQL where that can say the same."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import shared_dir, table
from .decontaminate import contaminated
from .lines import drop_boilerplate
from .near import near_duplicates
from .packing import pack_documents
from .pii import find_personal
from .quality import score_quality
from .token_files import read_token_files, write_token_files
from .toxicity import score_toxicity
from .vectors import nearest
from .warc import read_archives, write_archives


def vocabulary(name: str) -> str:
    from treelabel import _tokenizer_assets

    return str(_tokenizer_assets.path(name))


def op1_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, items = table(spark, sf_dir, "documents", "doc_id", "text"), table(spark, sf_dir, "benchmark", "item_id", "text")
    return contaminated(docs, items).drop("row")


def op2_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents", "doc_id", "source", "text")
    return drop_boilerplate(docs, F.col("source")).select("doc_id", "text", "n_lines", "n_dropped")


def op3_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = shared_dir(spark, "tokens")
    write_token_files(table(spark, sf_dir, "documents"), out, vocabulary("byte_bpe_50k.json"))
    return read_token_files(spark, out)


def op4_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return score_toxicity(table(spark, sf_dir, "documents", "doc_id", "text"), table(spark, sf_dir, "labels"))


def op5_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return score_quality(table(spark, sf_dir, "documents", "doc_id", "text"), table(spark, sf_dir, "labels"))


def op6_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack_documents(table(spark, sf_dir, "documents", "doc_id", "text"), vocabulary("word_bpe_49k.json"))


def op7_nearest(spark: SparkSession, sf_dir: str) -> DataFrame:
    return nearest(table(spark, sf_dir, "embeddings", "vec_id", "embedding"), F.col("vec_id") % 100 == 0)


def op8_personal(spark: SparkSession, sf_dir: str) -> DataFrame:
    return find_personal(table(spark, sf_dir, "documents", "doc_id", "text"))


def op9_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = shared_dir(spark, "warc")
    return read_archives(spark, out, write_archives(table(spark, sf_dir, "pages", "page_id", "url", "html"), out))


def op10_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "documents", "doc_id", "text"), percent=85)


QUERIES = {f.__name__: f for f in (
    op1_decontaminate,
    op2_line_dedup,
    op3_token_files,
    op4_toxicity,
    op5_quality,
    op6_packing,
    op7_nearest,
    op8_personal,
    op9_warc,
    op10_near_duplicates,
)}

LINE_SQL = """
WITH pages AS (SELECT doc_id, source, text, string_split(text, chr(10)) AS lines FROM documents),
each AS (SELECT doc_id, source, unnest(list_distinct(list_transform(lines, lambda x: trim(x, ' ')))) AS line FROM pages),
sizes AS (SELECT source, count(*) AS host_pages FROM pages GROUP BY source),
found AS (SELECT e.source, e.line, count(*) AS n FROM each e WHERE e.line <> '' GROUP BY e.source, e.line),
boiler AS (SELECT f.source, list(f.line) AS gone FROM found f JOIN sizes s ON f.source IS NOT DISTINCT FROM s.source
           WHERE f.n >= 3 AND f.n > 0.05 * s.host_pages GROUP BY f.source),
kept AS (SELECT p.doc_id, p.text, p.lines, list_filter(p.lines, lambda x: NOT list_contains(coalesce(b.gone, []), trim(x, ' '))) AS left_lines
         FROM pages p LEFT JOIN boiler b ON p.source IS NOT DISTINCT FROM b.source)
SELECT doc_id, CASE WHEN text IS NOT NULL THEN array_to_string(left_lines, chr(10)) END AS text, coalesce(len(lines), 0) AS n_lines, coalesce(len(lines) - len(left_lines), 0) AS n_dropped FROM kept
"""

NEAR_SQL = r"""
WITH RECURSIVE words AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
sets AS (
  SELECT doc_id, CASE WHEN len(w) = 0 THEN [] WHEN len(w) < 5 THEN [array_to_string(w, ' ')]
    ELSE list_distinct(list_transform(range(1, len(w) - 3), lambda i: array_to_string(list_slice(w, i, i + 4), ' '))) END AS s FROM words),
items AS (SELECT doc_id, len(s) AS n, hash(unnest(s)) AS h FROM sets),
pairs AS (SELECT a.doc_id AS a, b.doc_id AS b, any_value(a.n) AS na, any_value(b.n) AS nb, count(*) AS shared
  FROM items a JOIN items b ON a.h = b.h AND a.doc_id > b.doc_id GROUP BY a.doc_id, b.doc_id),
links AS (SELECT a, b FROM pairs WHERE 100 * shared >= 85 * (na + nb - shared)),
ways AS (SELECT a, b FROM links UNION SELECT b, a FROM links),
reach AS (SELECT doc_id AS x, doc_id AS y FROM sets UNION SELECT r.x, w.b FROM reach r JOIN ways w ON r.y = w.a),
least AS (SELECT x, min(y) AS component_id FROM reach GROUP BY x)
SELECT s.doc_id, len(s.s) AS n_shingles, l.component_id, s.doc_id = l.component_id AS kept FROM sets s JOIN least l ON l.x = s.doc_id
"""

_BASE32 = "array_to_string(list_transform(range(0, 8), lambda g: array_to_string(list_transform(range(0, 4), lambda k: substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', (((('0x' || substr(s, g * 5 + 1, 5))::INT >> ((3 - k) * 5)) & 31) + 1)::INT, 1)), '')), '')"

WARC_SQL = f"""
WITH p AS (SELECT page_id, octet_length(encode(coalesce(html, ''))) AS payload_bytes, sha1(coalesce(html, '')) AS s FROM pages),
q AS (SELECT page_id, payload_bytes, {_BASE32} AS payload_digest, min(page_id) OVER (PARTITION BY s) AS first FROM p)
SELECT page_id, payload_bytes, payload_digest, CASE WHEN page_id = first THEN 'response' ELSE 'revisit' END AS record_type, CASE WHEN page_id <> first THEN first END AS refers_to FROM q
"""

ORACLE_SQL = {"op9_warc": WARC_SQL, "op2_line_dedup": LINE_SQL, "op10_near_duplicates": NEAR_SQL}
