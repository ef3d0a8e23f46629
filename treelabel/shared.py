"""The folder that the driver and all executors share, and what is stored in it while a session lasts."""

from __future__ import annotations

import atexit
import os
import tempfile
import uuid
from weakref import WeakKeyDictionary

from pyspark.sql import DataFrame, SparkSession

_MADE: dict[str, SparkSession] = {}
_STORED: WeakKeyDictionary = WeakKeyDictionary()


def shared_dir(spark: SparkSession, tag: str) -> str:
    """A new path in the folder named by spark.checkpoint.dir; what is written there goes when the program ends.

    Where the setting is missing, a local session gets a temporary folder; a cluster session is refused,
    as its executors would each write to their own disk.
    """
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not base:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        base = os.path.join(tempfile.gettempdir(), "treelabel-shared")
    path = f"{base.rstrip('/')}/{tag}-{uuid.uuid4().hex}"
    _MADE[path] = spark
    return path


def written(df: DataFrame, tag: str = "rows") -> DataFrame:
    """The rows of df, stored once as Parquet in the shared folder and read back: lineage ends here, and later steps see the same rows."""
    path = shared_dir(df.sparkSession, tag)
    df.write.parquet(path)
    back = df.sparkSession.read.schema(df.schema).parquet(path)
    _STORED[back] = path
    return back


def discard(*spent: DataFrame | str | None) -> None:
    """Deletes what `written` stored (or a path of shared_dir) once nothing that is still to run reads it. Others are left alone."""
    for item in spent:
        path = item if isinstance(item, str) else _STORED.get(item) if item is not None else None
        spark = _MADE.pop(path, None) if path else None
        jvm = spark.sparkContext._jvm if spark else None
        if jvm is None:
            continue
        session = spark.sparkContext._jsc  # gone once the session is stopped
        where = jvm.org.apache.hadoop.fs.Path(path)
        where.getFileSystem(session.hadoopConfiguration() if session else jvm.org.apache.hadoop.conf.Configuration()).delete(where, True)


@atexit.register
def _discard_all() -> None:
    try:
        discard(*list(_MADE))
    except Exception:  # noqa: BLE001  (the session may have gone with its gateway)
        pass
