"""Node tables and their indexes on disk."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.label import ancestors


def write_clustered(nodes: DataFrame, path: str, files: int | None = None, mode: str = "overwrite") -> None:
    """The primary index: Parquet in label order, files that don't overlap, so that a label range reads few of them."""
    columns = ["doc_id", "label"]
    placed = nodes.repartitionByRange(files, *columns) if files else nodes.repartitionByRange(*columns)
    placed.sortWithinPartitions(*columns).write.mode(mode).parquet(path)


def write_tag_index(nodes: DataFrame, path: str) -> None:
    """(tag, doc_id, label): a folder for each tag, each in label order. Large tags are split by label range."""
    rows = nodes.select("tag", "doc_id", "label", "bound", "ords", "level", "node_type", "value")
    rows.repartitionByRange("tag", "doc_id", "label").sortWithinPartitions("tag", "doc_id", "label").write.mode("overwrite").partitionBy("tag").parquet(path)


def write_value_index(nodes: DataFrame, path: str) -> None:
    """(value, doc_id, label) in order of value, with Bloom filters on it."""
    rows = nodes.where("value is not null").select("value", "tag", "doc_id", "label")
    rows.repartitionByRange("value", "doc_id", "label").sortWithinPartitions("value", "doc_id", "label").write.mode("overwrite").option("parquet.bloom.filter.enabled#value", "true").parquet(path)


def write_level_index(nodes: DataFrame, path: str) -> None:
    rows = nodes.select("level", "doc_id", "label", "tag")
    rows.repartitionByRange("level", "doc_id", "label").sortWithinPartitions("level", "doc_id", "label").write.mode("overwrite").partitionBy("level").parquet(path)


def append_edits(added: DataFrame, path: str) -> None:
    """New rows as further files; old files stay as they are."""
    write_clustered(added, path, mode="append")


def compact(spark, path: str, target: str) -> None:
    """A clustered copy in which appended rows stand between their neighbours."""
    write_clustered(spark.read.parquet(path), target)


def descendants(nodes: DataFrame, label: bytes, bound: bytes, doc_id: int = 0) -> DataFrame:
    """A subtree without its root: two comparisons that reach the file scan."""
    return nodes.where((F.col("doc_id") == doc_id) & (F.col("label") > F.lit(bytearray(label))) & (F.col("label") < F.lit(bytearray(bound))))


def clustering(stored: DataFrame, roots: DataFrame) -> DataFrame:
    """For each root, of any number (doc_id, ords, label): in how many files its subtree lies, and its size.

    Every row names its ancestors and itself; these are counted by file, and equality finds the roots among them.
    """
    rows = stored.select("doc_id", F.col("_metadata.file_path").alias("file"), F.explode(ancestors(F.col("ords"), True)).alias("path"))
    sizes = rows.groupBy("doc_id", "path", "file").agg(F.count("*").alias("n"))
    r = roots.select(F.col("doc_id").alias("r_doc"), F.col("ords").alias("r_path"), F.col("label").alias("root"))
    joined = sizes.join(r, (F.col("doc_id") == F.col("r_doc")) & (F.col("path") == F.col("r_path")))
    return joined.groupBy("r_doc", "root").agg(F.countDistinct("file").alias("files"), F.sum("n").alias("nodes"))
