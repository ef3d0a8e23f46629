"""Random binary search trees: rows inserted one after another into a tree without rebalancing."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def _paths(keys: np.ndarray) -> list[list[int]]:
    """Ordinals (1 left, 3 right) from the root of keys inserted in the given order."""
    n = len(keys)
    if not n:
        return []
    order = np.argsort(keys, kind="stable")
    place = np.empty(n, dtype=np.int64)
    place[order] = np.arange(n)
    before, after = np.arange(-1, n - 1), np.arange(1, n + 1)  # neighbours among the keys still in the list
    up: list[tuple[int, int]] = [(-1, 0)] * n
    for t in range(n - 1, -1, -1):  # take keys out from the last inserted on: what is left are the earlier ones
        p = place[t]
        low, high = before[p], after[p]
        left, right = (order[low] if low >= 0 else -1), (order[high] if high < n else -1)
        if left >= 0 or right >= 0:
            up[t] = (int(left), 3) if left > right else (int(right), 1)
        if low >= 0:
            after[low] = high
        if high < n:
            before[high] = low
    out: list[list[int]] = []
    for t in range(n):
        parent, own = up[t]
        out.append([1] if parent < 0 else [*out[parent], own])
    return out


def random_tree(rows: DataFrame, key: str, order: list[str], most: int = 200_000, store=None) -> DataFrame:
    """rows with `ords`, their place in the tree of `key` values inserted by `order`. Keys are unique.

    While a part of the keys holds more than `most` rows, its first inserted key becomes a node and splits the rest: a grouping and
    a join for each such level, and the depth of the large parts is logarithmic. Smaller parts are finished by one task each.
    """
    store = store or (lambda df: df.checkpoint())
    now = rows.withColumn("tl_path", F.array(F.lit(1).cast("bigint")))
    done = None
    while True:
        sizes = now.groupBy("tl_path").agg(F.count("*").alias("tl_n"), F.min_by(key, F.struct(*order)).alias("tl_root")).where(F.col("tl_n") > most)
        big = store(now.join(sizes, "tl_path"))
        if big.isEmpty():
            break
        small = now.join(sizes.select("tl_path"), "tl_path", "left_anti")
        nodes = big.where(F.col(key) == F.col("tl_root")).drop("tl_n", "tl_root").withColumnRenamed("tl_path", "ords")
        done = nodes if done is None else done.unionByName(nodes)
        rest = big.where(F.col(key) != F.col("tl_root"))
        side = F.when(F.col(key) < F.col("tl_root"), 1).otherwise(3).cast("bigint")
        now = store(small.unionByName(rest.withColumn("tl_path", F.concat("tl_path", F.array(side))).drop("tl_n", "tl_root")))

    def finish(group: pa.Table) -> pa.Table:
        top = group.column("tl_path")[0].as_py()
        group = group.sort_by([(c, "ascending") for c in order])
        keys = np.array(group.column(key))
        return group.drop(["tl_path"]).append_column("ords", pa.array([top[:-1] + top[-1:] + p[1:] for p in _paths(keys)], pa.list_(pa.int64())))

    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in rows.schema)
    out = now.groupBy("tl_path").applyInArrow(finish, f"{fields}, ords array<bigint>")
    return out if done is None else out.unionByName(done.select(*out.columns))
