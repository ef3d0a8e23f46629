"""Approximate nearest neighbours: an inverted file whose lists are scanned dimension by dimension.

Vectors are turned by a random orthogonal matrix, after which the first t dimensions of a difference tell its
whole length as a random sample would. A list's vectors are kept in column blocks. For a query, a candidate's
partial distance over the blocks seen so far is tested against the best k so far: it is abandoned once
the hypothesis that its whole distance is still small enough is refused. Survivors get the distance on the
original vectors in double precision, summed in one fixed order, so that equal vectors tie exactly.

Centroids and rotation are fitted on a bounded sample (`sample` vectors); every vector is indexed. The sizes of
lists, one number each, reach the driver; lists and the queries that probe them are split to at most `block` rows
or so a task.

Equal vectors are one entry, which keeps its k + 1 smallest ids: as ties go to the smaller id, no other of its ids
can be among anyone's k nearest. Equal query vectors are searched once, and each of their rows leaves out itself alone: another row with the same
id or the same vector is a candidate like any other. Vectors keep the type they have, float or double.

Vectors that are null, zero, or hold null or non-finite components take no part, nor do those of another length
than most of the sample. Rows with a null id take no part. With fewer than k other vectors all are returned.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import written

TARGET = 0.97  # share of neighbours to be found in the probed lists
STEP, DOUBT, REFRESH = 16, 2.1, 256  # columns of a block, factor of the test, candidates between two looks at the best k


def _usable(column: str) -> Column:
    v = F.col(column)
    fine = F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < F.lit(float("inf"))))
    return v.isNotNull() & (F.size(v) > 0) & F.coalesce(fine, F.lit(False)) & F.coalesce(F.exists(v, lambda x: x != 0), F.lit(False))


def _matrix(column) -> np.ndarray:
    values = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    return values.flatten().to_numpy(zero_copy_only=False).astype(np.float64).reshape(len(values), -1) if len(values) else np.empty((0, 0))


def _nearest_centroids(x: np.ndarray, centroids: np.ndarray, n: int) -> np.ndarray:
    d = (centroids**2).sum(1)[None, :] - 2 * x @ centroids.T
    return np.argsort(d, axis=1, kind="stable")[:, :n]


def fit_centroids(sample: np.ndarray, lists: int, seed: int = 11, steps: int = 8) -> np.ndarray:
    """Lloyd's algorithm; an empty list keeps its centroid."""
    centroids = sample[np.random.default_rng(seed).choice(len(sample), size=min(lists, len(sample)), replace=False)]
    for _ in range(steps):
        own = _nearest_centroids(sample, centroids, 1)[:, 0]
        sums = np.zeros_like(centroids)
        np.add.at(sums, own, sample)
        n = np.bincount(own, minlength=len(centroids))
        centroids = np.where(n[:, None] > 0, sums / np.maximum(n, 1)[:, None], centroids)
    return centroids


def share_to_probe(sample: np.ndarray, centroids: np.ndarray, k: int, target: float = TARGET, queries: int = 200) -> float:
    """The share of lists, nearest centroids first, that hold `target` of the exact k nearest in the sample of some of its vectors."""
    own = _nearest_centroids(sample, centroids, 1)[:, 0]
    places = []
    for at in np.linspace(0, len(sample) - 1, min(queries, len(sample)), dtype=int):
        near = np.argsort(((sample - sample[at]) ** 2).sum(axis=1), kind="stable")
        order = _nearest_centroids(sample[at][None, :], centroids, len(centroids))[0]
        rank = np.empty(len(order), dtype=int)
        rank[order] = np.arange(len(order))
        places.append(rank[own[near[near != at][:k]]])
    found = np.sort(np.concatenate(places)) if places else np.empty(0, int)
    return float(found[min(len(found) - 1, math.ceil(target * len(found)))] + 1) / len(centroids) if len(found) else 1.0


def rotation(dimension: int, seed: int = 7) -> np.ndarray:
    q, r = np.linalg.qr(np.random.default_rng(seed).normal(size=(dimension, dimension)))
    return q * np.sign(np.diag(r))


def scan(columns: list[np.ndarray], query: np.ndarray, original: np.ndarray, exact: np.ndarray, k: int, doubt: float = DOUBT) -> tuple[np.ndarray, np.ndarray, int]:
    """The k nearest rows of one list: their numbers, their exact distances, and how many values were read.

    columns: blocks of rotated columns, each (STEP, n); exact: the vectors themselves, as `query` is for `original`.
    """
    n, d = exact.shape
    best = np.full(k, np.inf)
    rows, distances, read = [], [], 0
    for at in range(0, n, REFRESH):
        alive = np.arange(at, min(at + REFRESH, n))
        partial, seen = np.zeros(len(alive)), 0
        bound = best[-1] ** 2
        for block, part in zip(columns, np.split(original, range(STEP, d, STEP)), strict=True):
            partial = partial + ((block[:, alive] - part[:, None]) ** 2).sum(axis=0)
            read, seen = read + len(part) * len(alive), seen + len(part)
            if seen < d and np.isfinite(bound):
                keep = partial <= bound * seen / d * (1 + doubt / math.sqrt(seen)) ** 2
                alive, partial = alive[keep], partial[keep]
                if not len(alive):
                    break
        if len(alive):
            found = np.sqrt(((exact[alive] - query) ** 2).sum(axis=1))
            near = found <= best[-1]
            rows.append(alive[near])
            distances.append(found[near])
            best = np.sort(np.concatenate([best, found]))[:k]
    if not rows:
        return np.empty(0, int), np.empty(0), read
    rows, distances = np.concatenate(rows), np.concatenate(distances)
    keep = distances <= best[-1]
    return rows[keep], distances[keep], read


def _sizes(df: DataFrame, block: int) -> dict[int, int]:
    """list -> into how many splits it goes; one row for each list reaches the driver."""
    return {r["list"]: max(1, math.ceil(r["count"] / block)) for r in df.groupBy("list").count().collect()}


def _splits(sizes: dict[int, int]) -> Column:
    pairs = [F.lit(x) for kv in sizes.items() for x in kv]
    return F.coalesce(F.create_map(*pairs)[F.col("list")], F.lit(1)) if pairs else F.lit(1)


def nearest(vectors: DataFrame, queries: Column, k: int = 10, sample: int = 20_000, most_lists: int = 1024, probed: float | None = None, block: int = 4096) -> DataFrame:
    """query_id, rank, vec_id and score for each row of vectors (vec_id, embedding) that `queries` picks, against all others.

    The number of lists is the root of the number of vectors, `most_lists` at most; `probed` is the share of them searched. Where it isn't
    given, it is measured: the share in which TARGET of the sample's exact neighbours are found.
    """
    kind = "array<float>" if dict(vectors.dtypes)["embedding"] == "array<float>" else "array<double>"
    rows = vectors.select(F.col("vec_id").cast("long"), F.col("embedding").cast(kind).alias("embedding")).where(F.col("vec_id").isNotNull() & _usable("embedding"))
    spark = rows.sparkSession
    taken = [r.embedding for r in rows.orderBy(F.xxhash64("vec_id"), "vec_id").limit(sample).collect()]
    schema = "query_id long, rank int, vec_id long, score double"
    if not taken:
        return spark.createDataFrame([], schema)
    lengths = [len(v) for v in taken]
    d = max(set(lengths), key=lambda n: (lengths.count(n), n))
    rows = rows.where(F.size("embedding") == d)

    # Equal vectors: k + 1 smallest ids, first within a split of the ids, then over all.
    few = Window.partitionBy("embedding", "salt").orderBy("vec_id")
    over = Window.partitionBy("embedding").orderBy("vec_id")
    ids = rows.withColumn("salt", F.pmod(F.xxhash64("vec_id"), F.lit(64))).withColumn("at", F.row_number().over(few)).where(F.col("at") <= k + 1)
    ids = ids.withColumn("at", F.row_number().over(over)).where(F.col("at") <= k + 1)
    entries = written(ids.groupBy("embedding").agg(F.sort_array(F.collect_list("vec_id")).alias("ids")), "entries")
    asked = rows.where(queries)
    wanted = written(asked.select("embedding").distinct().withColumn("query", F.monotonically_increasing_id()), "wanted")

    n = entries.count()
    x = np.array([v for v in taken if len(v) == d], dtype=np.float64)
    centroids = fit_centroids(x, min(most_lists, max(1, round(math.sqrt(n)))))
    turn, probes = rotation(d), max(1, math.ceil((probed or share_to_probe(x, centroids, k)) * len(centroids)))

    def assign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            own = _nearest_centroids(_matrix(batch.column(0)), centroids, 1)[:, 0] if batch.num_rows else []
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(own, pa.int32())], names=["embedding", "ids", "list"])

    def probe(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            own = _nearest_centroids(_matrix(batch.column(0)), centroids, probes) if batch.num_rows else np.empty((0, probes))
            at = np.repeat(np.arange(batch.num_rows), own.shape[1])
            yield pa.RecordBatch.from_arrays(
                [*batch.take(pa.array(at, pa.int64())).columns, pa.array(own.reshape(-1), pa.int32())],
                names=["embedding", "query", "list"],
            )

    listed = written(entries.mapInArrow(assign, f"embedding {kind}, ids array<long>, list int"), "lists")
    probing = written(wanted.mapInArrow(probe, f"embedding {kind}, query long, list int"), "probing")
    by_list, by_query = _splits(_sizes(listed, block)), _splits(_sizes(probing, block))
    spread = lambda own, other, key: {
        "mine": F.pmod(F.xxhash64(key), own), "theirs": F.explode(F.sequence(F.lit(0), other - 1)),
    }
    left, right = spread(by_list, by_query, F.element_at("ids", 1)), spread(by_query, by_list, F.col("query"))
    left = listed.withColumns(left).select("list", F.col("mine").cast("int").alias("v"), F.col("theirs").cast("int").alias("q"), "embedding", "ids")
    right = probing.withColumns(right).select("list", F.col("theirs").cast("int").alias("v"), F.col("mine").cast("int").alias("q"), "embedding", "query")

    def search(stored: pa.Table, asking: pa.Table) -> pa.Table:
        out = ([], [], [])
        if stored.num_rows and asking.num_rows:
            exact, original = _matrix(stored.column("embedding")), _matrix(asking.column("embedding"))
            columns = [np.ascontiguousarray(c) for c in np.split((exact @ turn).T, range(STEP, d, STEP))]
            held = stored.column("ids").to_pylist()
            for name, query, turned in zip(asking.column("query").to_pylist(), original, original @ turn, strict=True):
                found, distances, _ = scan(columns, query, turned, exact, k + 1)
                best = sorted((s, i) for r, s in zip(found.tolist(), distances.tolist(), strict=True) for i in held[r])[: k + 1]
                for s, i in best:
                    for column, value in zip(out, (name, i, s), strict=True):
                        column.append(value)
        return pa.table({"query": pa.array(out[0], pa.int64()), "vec_id": pa.array(out[1], pa.int64()), "score": pa.array(out[2], pa.float64())})

    found = left.groupBy("list", "v", "q").cogroup(right.groupBy("list", "v", "q")).applyInArrow(search, "query long, vec_id long, score double")
    best = found.withColumn("at", F.row_number().over(Window.partitionBy("query").orderBy("score", "vec_id"))).where(F.col("at") <= k + 1)
    best = best.groupBy("query").agg(F.sort_array(F.collect_list(F.struct("score", "vec_id"))).alias("best"))
    names = asked.select("vec_id", "embedding").join(wanted, "embedding").select(F.col("vec_id").alias("query_id"), "query").join(best, "query")
    own = F.array_position("best", F.struct(F.lit(0.0).alias("score"), F.col("query_id").alias("vec_id")))  # the row itself: its id at no distance
    others = F.slice(F.filter("best", lambda x, i: i != own - 1), 1, k)
    return names.select("query_id", F.posexplode(others).alias("rank", "hit")).select(
        "query_id",
        (F.col("rank") + 1).cast("int").alias("rank"),
        "hit.vec_id",
        "hit.score",
    )
