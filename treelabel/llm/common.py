"""Reading tables, and what several operators share."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..shared import discard, shared_dir, written  # noqa: F401  (for the operators)


def table(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def filesystem(path: str):
    """A pyarrow file system and the path in it; a path without scheme is local."""
    from pyarrow import fs

    if ":/" in path:
        return fs.FileSystem.from_uri(path)
    return fs.LocalFileSystem(), path


def crc32_of_id(column: str) -> Column:
    """crc32 of an id written as decimal text."""
    return F.crc32(F.col(column).cast("string").cast("binary"))


def let(value: Column, body) -> Column:
    """body(value), with the value computed once for each row even if the body uses it inside lambdas."""
    return F.get(F.transform(F.array(value), body), F.lit(0))
