"""Places among siblings, 1, 2, 3 ..., without any one task that sees all children of a wide parent.

Rows are cut into buckets at borders in order of (key, order): a bounded sample gives the borders, a binary search over them
each row's bucket, which so depends on the row alone and is the same whenever it is computed. A row's place is its number
within its bucket and parent, plus what the buckets before hold of that parent. Only a parent that a border's key names can reach
over a border, so the sums before are at most two rows a border. The same buckets serve the join with the parents: a parent's row is
copied to the buckets its children may lie in, and the children, already there, are not shuffled again.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.label import let

SAMPLE_A_BUCKET, SMALL = 40, 20_000


def below(borders: Column | None, n: int, key: Column, or_at: bool = True) -> Column:
    """How many of n ascending borders are below the key (or at it): a binary search by built-in functions."""
    if not n:
        return F.lit(0)
    under = lambda x, own: x <= own if or_at else x < own
    steps = [1 << i for i in reversed(range(n.bit_length()))]
    step = lambda own: lambda at, width: at + F.when(under(F.get(borders, at + width - 1), own), width).otherwise(0)
    return let(key, lambda own: F.aggregate(F.array(*[F.lit(s) for s in steps]), F.lit(0), step(own)))  # the key is made once, not at each step


def sampled(rows: DataFrame, keys: list[Column], buckets: int, small: int = SMALL) -> list:
    """At most buckets - 1 borders, rows of `keys` in order, from a sample of some SAMPLE_A_BUCKET distinct keys a bucket, picked by hash."""
    n = rows.count()
    if buckets < 2 or n <= small:
        return []
    share = max(1, n // (buckets * SAMPLE_A_BUCKET))
    picked = rows.where(F.pmod(F.xxhash64(*keys), F.lit(share)) == 0) if share > 1 else rows
    found = picked.select(F.struct(*keys).alias("k")).distinct().orderBy("k").collect()
    step = max(1, len(found) // buckets)
    return [r.k for r in found[step::step]][: buckets - 1]


class Numbering:
    """Children's places among those that share `key`, in `order`; rows with a null key are siblings, and ties stand in any order.

    With `weight`, a place is the running sum of that column instead. The children are read three times (sample, sums, places):
    what is dear to compute should be stored first.
    """

    def __init__(self, children: DataFrame, key: list[str], order: list[str], weight: str | None = None, buckets: int | None = None, small: int = SMALL):
        self.key, self.order, self.weight = key, order, weight
        spark = children.sparkSession
        keys = [F.col(c) for c in (*key, *order)]
        buckets = buckets or int(spark.conf.get("spark.sql.shuffle.partitions"))
        found = sampled(children, keys, buckets, small)
        self.n = len(found)
        kinds = dict(children.select(*key, *order).dtypes)
        literal = lambda row, names: F.struct(*[F.lit(row[i]).cast(kinds[c]).alias(c) for i, c in enumerate(names)])
        self.borders = F.array(*[literal(r, [*key, *order]) for r in found]) if found else None
        self.ups = F.array(*[literal(r, key) for r in found]) if found and key else None
        self.children = children.withColumn("tl_bucket", below(self.borders, self.n, F.struct(*keys)))

    def placed(self) -> DataFrame:
        """The children with tl_place."""
        return self._placed().drop("tl_bucket")

    def _placed(self) -> DataFrame:
        spec = Window.partitionBy("tl_bucket", *self.key).orderBy(*self.order)
        inside = F.sum(self.weight).over(spec.rowsBetween(Window.unboundedPreceding, Window.currentRow)) if self.weight else F.row_number().over(spec)
        rows = self.children.withColumn("tl_place", inside.cast("bigint"))
        if not self.n:
            return rows
        counts = self.straddling().groupBy("tl_bucket", *self.key).agg(
            (F.sum(self.weight) if self.weight else F.count("*")).alias("tl_n"),
        )  # a row for each border and parent it names
        before = Window.partitionBy(*self.key).orderBy("tl_bucket").rowsBetween(Window.unboundedPreceding, -1)
        names = [f"tl_key{i}" for i in range(len(self.key))]
        base = counts.withColumn("tl_base", F.sum("tl_n").over(before)).where("tl_base > 0")
        base = F.broadcast(base.select(F.col("tl_bucket").alias("tl_at"), *[F.col(c).alias(k) for c, k in zip(self.key, names, strict=True)], "tl_base"))
        same = F.col("tl_bucket") == F.col("tl_at")
        for c, k in zip(self.key, names, strict=True):
            same &= F.col(c).eqNullSafe(F.col(k))
        return rows.join(base, same, "left").withColumn("tl_place", F.col("tl_place") + F.coalesce("tl_base", F.lit(0))).drop("tl_at", "tl_base", *names)

    def straddling(self) -> DataFrame:
        """Children, with tl_bucket, of the parents that a border may cut."""
        if not self.key or not self.n:
            return self.children
        lower, upper = self._reach(F.struct(*[F.col(c) for c in self.key]))
        return self.children.where(lower < upper)

    def _reach(self, key: Column) -> tuple[Column, Column]:
        """The first and last bucket that children of a key may lie in."""
        return below(self.ups, self.n, key, or_at=False), below(self.ups, self.n, key)

    def joined(self, parents: DataFrame, parent_key: list[str]) -> DataFrame:
        """The children with tl_place and their parents' columns; `parent_key` names the parents' columns in the order of `key`."""
        rows = self._placed()
        at = F.col("tl_bucket") == F.col("tl_up")
        if self.n:
            kinds = dict(self.children.dtypes)
            own = F.struct(*[F.col(p).cast(kinds[c]).alias(c) for p, c in zip(parent_key, self.key, strict=True)])
            parents = parents.withColumn("tl_up", F.explode(F.sequence(*self._reach(own))))
        else:
            parents = parents.withColumn("tl_up", F.lit(0))
        for c, p in zip(self.key, parent_key, strict=True):
            at &= F.col(c) == F.col(p)
        return rows.join(parents, at).drop("tl_bucket", "tl_up")
