"""Containment joins: ancestors A against descendants D, by several plans with the same answer.

Both sides have doc_id, ords, label (stored form); A also bound (the stored subtree bound). Results, by mode:

* pairs  A's and D's labels: doc_id, a_label, d_label
* desc   D's rows that have an ancestor in A
* anc    A's rows that have a descendant in D
* anti   D's rows that have no ancestor in A
* count  A's rows with n, their descendants in D (0 too)

Spark has no range join, so each plan gives it an equality: the document (docjoin), the ancestor's path (climb), a
range bucket (merge); or few enough ranges to test every row against (explore, behind a check of their number).
Node sets have no repeated (doc_id, label); repeats on D's side are kept as they are.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.codes import WIDE_STEP, CodeTable
from ..functions.label import ancestors, encode, parent, subtree_bound
from .flat import with_ends
from .numbering import below, sampled

MOST_RANGES = 200_000  # ranges that explore may send to every task (some 40 bytes each)
MOST_TESTS = 10_000_000  # range tests that docjoin may make in one document
PLANS = ("explore", "merge", "climb", "docjoin", "naive")
Watch = Callable[[DataFrame], DataFrame]  # sees the rows that a plan examines, e.g. by observe()


def unwatched(rows: DataFrame) -> DataFrame:
    return rows


def stored(nodes: DataFrame, code: CodeTable = WIDE_STEP) -> DataFrame:
    """Nodes with their stored label and subtree bound."""
    return nodes.withColumns({"label": encode(F.col("ords"), code), "bound": encode(subtree_bound(F.col("ords")), code)})


def _inside(a: str = "a", d: str = "d") -> Column:
    return (F.col(f"{a}.label") < F.col(f"{d}.label")) & (F.col(f"{d}.label") < F.col(f"{a}.bound"))


def _shape(pairs: DataFrame, ancestors_: DataFrame, descendants: DataFrame, mode: str) -> DataFrame:
    """The mode's result from pairs (doc_id, a_label, d_label)."""
    if mode == "pairs":
        return pairs
    side, column = (descendants, "d_label") if mode in ("desc", "anti") else (ancestors_, "a_label")
    keys = pairs.select("doc_id", F.col(column).alias("label"))
    if mode == "count":
        return ancestors_.join(
            keys.groupBy("doc_id", "label").agg(F.count("*").alias("n")),
            ["doc_id", "label"],
            "left",
        ).withColumn("n", F.coalesce("n", F.lit(0).cast("bigint"))).select(*ancestors_.columns, "n")
    return side.join(keys, ["doc_id", "label"], "left_anti" if mode == "anti" else "left_semi").select(*side.columns)


def _pairs(joined: DataFrame) -> DataFrame:
    return joined.select(F.col("d.doc_id").alias("doc_id"), F.col("a.label").alias("a_label"), F.col("d.label").alias("d_label"))


def contain_naive(A: DataFrame, D: DataFrame, mode: str = "pairs", watch: Watch = unwatched) -> DataFrame:
    """Every pair of a document is tested: the oracle for small inputs."""
    every = watch(A.alias("a").join(D.alias("d"), F.col("a.doc_id") == F.col("d.doc_id")))
    return _shape(_pairs(every.where(_inside())), A, D, mode)


def contain_docjoin(A: DataFrame, D: DataFrame, mode: str = "pairs", watch: Watch = unwatched, most: int = MOST_TESTS) -> DataFrame:
    """Equality on the document, range test on what it lets through: for many small documents.

    Documents that would need more than `most` tests, counted first, go through the merge plan.
    """
    count = lambda df, name: df.groupBy("doc_id").agg(F.count("*").alias(name))
    large = count(A, "n_a").join(count(D, "n_d"), "doc_id").where(F.col("n_a").cast("double") * F.col("n_d") > most).select("doc_id")
    if large.isEmpty():
        return _docjoin(A, D, mode, watch)
    part = lambda how: (A.join(large, "doc_id", how).select(*A.columns), D.join(large, "doc_id", how).select(*D.columns))
    (few_a, few_d), (many_a, many_d) = part("left_anti"), part("left_semi")
    merged = contain_merge(many_a, many_d, mode, watch)
    return merged if few_a.isEmpty() and few_d.isEmpty() else _docjoin(few_a, few_d, mode, watch).unionByName(merged)


def _docjoin(A: DataFrame, D: DataFrame, mode: str, watch: Watch) -> DataFrame:
    a, d = watch(A).alias("a"), watch(D).alias("d")
    if mode in ("desc", "anti"):
        return d.join(a, (F.col("a.doc_id") == F.col("d.doc_id")) & _inside(), "left_semi" if mode == "desc" else "left_anti").select("d.*")
    return _shape(_pairs(a.hint("merge").join(d, (F.col("a.doc_id") == F.col("d.doc_id")) & _inside())), A, D, mode)


def contain_climb(A: DataFrame, D: DataFrame, mode: str = "pairs", watch: Watch = unwatched) -> DataFrame:
    """Every descendant names its ancestors; equality finds those in A: for few or shallow descendants."""
    climbed = watch(D.select("doc_id", F.col("label").alias("d_label"), F.explode(ancestors(F.col("ords"))).alias("path")))
    keys = A.select(F.col("doc_id").alias("a_doc"), F.col("ords").alias("a_path"), F.col("label").alias("a_label"))
    joined = climbed.join(keys, (F.col("doc_id") == F.col("a_doc")) & (F.col("path") == F.col("a_path")))
    return _shape(joined.select("doc_id", "a_label", "d_label"), A, D, mode)


class Ranges:
    """Subtree ranges in document order, each with the one that holds it, looked up for whole columns of labels.

    A document's number and a label make one key of fixed width. Zero padding keeps labels in order, as a label's components are not all zero bits.
    """

    def __init__(self, rows: list[tuple[int, bytes, bytes]]):
        self.rows = sorted(rows)
        self.width = max((len(x) for r in self.rows for x in r[1:]), default=1)
        self.start = self._keys([r[0] for r in self.rows], [r[1] for r in self.rows])
        self.end = self._keys([r[0] for r in self.rows], [r[2] for r in self.rows])
        self.labels = pa.array([r[1] for r in self.rows], pa.binary())
        self.outer, open_ = np.full(len(self.rows), -1), []
        for i in range(len(self.rows)):
            while open_ and self.end[open_[-1]] <= self.start[i]:
                open_.pop()
            self.outer[i] = open_[-1] if open_ else -1
            open_.append(i)

    def _keys(self, docs: list[int], labels: list[bytes]) -> np.ndarray:
        shifted = np.array([(d + (1 << 63)) for d in docs], dtype=np.uint64).astype(">u8")
        prefix = shifted.view("S8") if len(docs) else np.empty(0, "S8")
        out = np.zeros((len(docs), 8 + self.width + 1), dtype=np.uint8)
        out[:, :8] = np.frombuffer(shifted.tobytes(), dtype=np.uint8).reshape(len(prefix), 8)
        # One byte past the widest range's label marks labels that go on beyond it, and a closing byte keeps NumPy from cutting zeros off.
        text = np.array([x[: self.width] for x in labels], dtype=f"S{self.width}")
        out[:, 8 : 8 + self.width] = np.frombuffer(text.tobytes(), dtype=np.uint8).reshape(len(labels), self.width)
        out[:, -1] = [len(x) > self.width for x in labels]
        return out.reshape(-1).view(f"V{out.shape[1]}").view(f"S{out.shape[1]}") if len(docs) else np.empty(0, f"S{out.shape[1]}")

    def innermost(self, docs: list[int], labels: list[bytes]) -> np.ndarray:
        """For each label the innermost range that it lies in, or -1."""
        key = self._keys(docs, labels)
        at = np.searchsorted(self.start, key, side="left") - 1
        while (past := (at >= 0) & (key >= self.end[at])).any():
            at = np.where(past, self.outer[at], at)
        return at

    def all_of(self, docs: list[int], labels: list[bytes]) -> pa.Array:
        """For each label the labels of all ranges that it lies in."""
        at, rows, found = self.innermost(docs, labels), [], []
        while (inside := np.flatnonzero(at >= 0)).size:
            rows.append(inside)
            found.append(at[inside])
            at = np.where(at >= 0, self.outer[at], -1)
        rows, found = (np.concatenate(x) if x else np.empty(0, int) for x in (rows, found))
        order = np.argsort(rows, kind="stable")
        offsets = np.concatenate([[0], np.cumsum(np.bincount(rows, minlength=len(docs)))])
        return pa.ListArray.from_arrays(pa.array(offsets, pa.int32()), self.labels.take(pa.array(found[order])))


def contain_explore(A: DataFrame, D: DataFrame, mode: str = "desc", watch: Watch = unwatched, most: int = MOST_RANGES) -> DataFrame:
    """Few ranges go to every task, which looks each row of D up among them: for few ancestors with small subtrees.

    The rows' overall range is a plain comparison that reaches the file scan. Beyond `most` ranges, counted first, the merge plan runs instead.
    """
    if A.limit(most + 1).count() > most:
        return contain_merge(A, D, mode, watch)
    taken = [(r.doc_id, bytes(r.label), bytes(r.bound)) for r in A.select("doc_id", "label", "bound").distinct().collect()]
    ranges = Ranges(taken)
    inside = lambda docs, labels: pa.array(ranges.innermost(docs.to_pylist(), labels.to_pylist()) >= 0, pa.bool_())
    if mode == "anti":
        return watch(D).where(~F.arrow_udf(inside, "boolean")("doc_id", "label")) if taken else D
    if not taken:
        return _shape(_pairs(A.alias("a").join(D.alias("d"), F.lit(False))), A, D, mode)
    low, high = min(r[1] for r in taken), max(r[2] for r in taken)
    near = watch(D.where((F.col("label") > F.lit(bytearray(low))) & (F.col("label") < F.lit(bytearray(high)))))
    if mode == "desc":
        return near.where(F.arrow_udf(inside, "boolean")("doc_id", "label"))
    holding = F.arrow_udf(lambda docs, labels: ranges.all_of(docs.to_pylist(), labels.to_pylist()), "array<binary>")("doc_id", "label")
    pairs = near.select("doc_id", F.col("label").alias("d_label"), F.explode(holding).alias("a_label"))
    return _shape(pairs.select("doc_id", "a_label", "d_label"), A, D, mode)


class Borders:
    """Label space cut into buckets at borders from a bounded sample of both sides."""

    def __init__(self, A: DataFrame, D: DataFrame, buckets: int):
        both = A.select("doc_id", "label", "ords").union(D.select("doc_id", "label", "ords"))
        self.rows = sampled(both, [F.col("doc_id"), F.col("label"), F.col("ords")], buckets)
        keys = [F.struct(F.lit(doc).cast("bigint").alias("doc_id"), F.lit(bytearray(label)).alias("label")) for doc, label, _ in self.rows]
        self.keys = F.array(*keys) if keys else None

    def bucketed(self, df: DataFrame) -> DataFrame:
        """Rows with `bucket`, the number of borders at or below them."""
        own = F.struct(F.col("doc_id").cast("bigint").alias("doc_id"), F.col("label").alias("label"))
        return df.withColumn("bucket", below(self.keys, len(self.rows), own))

    def carried(self, A: DataFrame) -> DataFrame:
        """Copies of A's rows for every later bucket whose first label they contain or equal: a border's ancestors at most."""
        rows = [(i + 1, doc, list(ords)) for i, (doc, _, ords) in enumerate(self.rows)]
        spans = A.sparkSession.createDataFrame(rows, "bucket int, c_doc bigint, c_ords array<bigint>").select(
            "bucket",
            "c_doc",
            F.explode(ancestors(F.col("c_ords"))).alias("path"),
        )
        return A.join(F.broadcast(spans), (A["doc_id"] == spans["c_doc"]) & (A["ords"] == spans["path"])).select(*A.columns, "bucket")


def contain_merge(A: DataFrame, D: DataFrame, mode: str = "pairs", watch: Watch = unwatched, buckets: int | None = None) -> DataFrame:
    """Both sides in label order, merged within range buckets: for large inputs.

    A bucket gets, besides its own rows, those of A that reach into it, which are ancestors of its first label and so few.
    desc and anti keep a running maximum of A's bounds; count takes the difference of two running counts of D; pairs and anc
    join on the bucket with the range as the rest of the condition.
    """
    borders = Borders(A, D, buckets or int(A.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    a = borders.bucketed(watch(A)).unionByName(borders.carried(A))
    d = borders.bucketed(watch(D))
    if mode in ("desc", "anti"):
        marks = a.select("bucket", "doc_id", "label", "bound", F.lit(1).alias("side"))
        every = d.select(
            "*",
            F.lit(None).cast("binary").alias("tl_bound"),
            F.lit(0).alias("side"),
        ).unionByName(marks.withColumnRenamed("bound", "tl_bound"), allowMissingColumns=True)
        before = Window.partitionBy("bucket", "doc_id").orderBy("label", "side").rowsBetween(Window.unboundedPreceding, Window.currentRow)
        seen = every.withColumn("tl_reach", F.max("tl_bound").over(before)).where("side = 0")
        inside = F.coalesce(F.col("tl_reach") > F.col("label"), F.lit(False))
        return seen.where(inside if mode == "desc" else ~inside).select(*D.columns)
    if mode == "count":
        return _merge_count(A, d, borders)
    joined = a.alias("a").hint("merge").join(d.alias("d"), (F.col("a.bucket") == F.col("d.bucket")) & (F.col("a.doc_id") == F.col("d.doc_id")) & _inside())
    return _shape(_pairs(joined), A, D, mode)


def _merge_count(A: DataFrame, d: DataFrame, borders: Borders) -> DataFrame:
    """Descendants of each row of A as D's running count at its bound less that at its label."""
    start = borders.bucketed(A.select("doc_id", "label", F.col("label").alias("key"), F.lit(1).alias("side")))
    end = borders.bucketed(A.select("doc_id", F.col("bound").alias("label"), F.col("label").alias("key"), F.lit(-1).alias("side")))
    rows = d.select("bucket", "doc_id", "label", F.lit(None).cast("binary").alias("key"), F.lit(0).alias("side"), F.lit(1).alias("one"))
    every = rows.unionByName(start.withColumn("one", F.lit(0))).unionByName(end.withColumn("one", F.lit(0)))
    running = F.sum("one").over(Window.partitionBy("bucket").orderBy("doc_id", "label", "side").rowsBetween(Window.unboundedPreceding, Window.currentRow))
    totals = d.groupBy("bucket").agg(F.count("*").alias("n"))  # a row for each bucket
    all_buckets = A.sparkSession.range(len(borders.rows) + 1).select(F.col("id").cast("int").alias("bucket")).join(totals, "bucket", "left")
    base = all_buckets.select("bucket", F.coalesce(F.sum("n").over(Window.orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("base"))
    counted = every.withColumn("run", running).where("side <> 0").join(F.broadcast(base), "bucket").withColumn("at", F.col("run") + F.col("base"))
    counts = counted.groupBy("doc_id", F.col("key").alias("label")).agg(
        (F.sum(F.when(F.col("side") == -1, F.col("at")).otherwise(-F.col("at")))).cast("bigint").alias("n"),
    )
    return A.join(counts, ["doc_id", "label"]).select(*A.columns, "n")


def choose_plan(n_a: int, n_d: int, subtree: float, level: float, documents: int = 1, broadcastable: int = 100_000) -> str:
    """A plan from statistics: sizes of both sides, mean subtree size of A's nodes, mean level of D's nodes, documents."""
    if n_a <= broadcastable and n_a * subtree <= n_d:
        return "explore"
    if n_d * level <= n_a + n_d or n_d * 10 <= n_a:
        return "climb"
    if documents > 1000 and (n_a + n_d) / documents < 10_000:
        return "docjoin"
    return "merge"


def plan_cost(n_a: int, n_d: int, subtree: float, level: float) -> dict[str, float]:
    """Rows that each plan examines or shuffles."""
    return {"explore": n_a + n_a * subtree, "merge": float(n_a + n_d), "climb": n_d * level, "naive": float(n_a) * n_d}


def tag_statistics(nodes: DataFrame, store=None) -> DataFrame:
    """Of each tag: nodes, documents, mean level, and the mean number of nodes below one."""
    sized = with_ends(nodes.select("doc_id", "ords", "tag", "level"), store=store)
    return sized.groupBy("tag").agg(
        F.count("*").alias("nodes"),
        F.countDistinct("doc_id").alias("documents"),
        F.round(F.avg("level"), 6).alias("mean_level"),
        F.round(F.avg(F.col("ed") - F.col("pre")), 6).alias("mean_subtree"),
    )


def measured(A: DataFrame, D: DataFrame, statistics: DataFrame | None = None, a_tag: str | None = None) -> dict:
    """What choose_plan needs. Sizes, D's mean level and A's documents are counted; A's mean subtree comes from the statistics of its tag or,
    without these, is D's share for each row of A, which it can't exceed if A's nodes don't nest."""
    a = A.agg(F.count("*").alias("n"), F.approx_count_distinct("doc_id").alias("documents")).first()
    d = D.agg(F.count("*").alias("n"), F.avg("level").alias("level")).first()
    row = statistics.where(F.col("tag") == a_tag).first() if statistics is not None else None
    return {"n_a": a.n, "n_d": d.n, "subtree": row.mean_subtree if row else d.n / max(1, a.n), "level": d.level or 0.0, "documents": a.documents}


def contain(A: DataFrame, D: DataFrame, mode: str = "pairs", plan: str = "auto", stats: dict | None = None, watch: Watch = unwatched) -> DataFrame:
    """The containment join by the named plan; auto chooses by `stats` (see choose_plan) or, without these, by what `measured` counts."""
    if plan == "auto":
        plan = choose_plan(**(stats or measured(A, D)))
    return {"explore": contain_explore, "merge": contain_merge, "climb": contain_climb, "docjoin": contain_docjoin, "naive": contain_naive}[plan](A, D, mode, watch)


def explain_containment(n_a: int, n_d: int, subtree: float, level: float, documents: int = 1) -> str:
    costs = ", ".join(f"{k} {v:.4g}" for k, v in plan_cost(n_a, n_d, subtree, level).items())
    return f"plan {choose_plan(n_a, n_d, subtree, level, documents)} for |A|={n_a}, |D|={n_d}, subtree {subtree:g}, level {level:g}; rows touched: {costs}"


def child_join(A: DataFrame, D: DataFrame) -> DataFrame:
    """D's rows whose parent is in A: equality on the parent's path."""
    keys = A.select(F.col("doc_id").alias("a_doc"), F.col("ords").alias("a_path"))
    return D.join(keys, (D["doc_id"] == keys["a_doc"]) & (parent(D["ords"]) == keys["a_path"]), "left_semi")
