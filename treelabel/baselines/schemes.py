"""The older schemes that labels are compared with, and what an insertion costs them.

* dewey   paths of dense positions: right siblings and all below them get new keys
* dense   preorder ranks with end-descendant ids: all later nodes get new keys, and many nodes new ends
* local   a position among siblings and the parent's key: right siblings get new positions
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.label import ancestors, parent
from ..operators.flat import with_ends
from ..operators.numbering import Numbering


def dewey_label(nodes: DataFrame) -> DataFrame:
    """Nodes with `dewey`, dense positions 1, 2, 3 ... along the path (of freshly loaded labels)."""
    return nodes.withColumn("dewey", F.transform("ords", lambda o: ((o + 1) / 2).cast("bigint")))


def dewey_insert(nodes: DataFrame, parent_dewey: list[int], position: int, k: int = 1) -> DataFrame:
    """Nodes with their dewey keys after k new children of one parent at a position: right siblings and their subtrees shift."""
    n = len(parent_dewey)
    prefix = F.array(*[F.lit(x).cast("bigint") for x in parent_dewey])
    shifts = (F.size("dewey") > n) & (F.slice("dewey", 1, n) == prefix) & (F.get("dewey", F.lit(n)) >= position)
    return nodes.withColumn("new_dewey", F.when(shifts, F.transform("dewey", lambda x, i: F.when(i == n, x + k).otherwise(x))).otherwise(F.col("dewey")))


def dense_label(nodes: DataFrame, store=None) -> DataFrame:
    """Nodes with preorder rank `pre` and the largest rank `ed` in their subtree."""
    return with_ends(nodes, store=store)


def dense_insert(nodes: DataFrame, up: list[int], rank: int, k: int = 1) -> DataFrame:
    """Ranks and ends of one document's nodes after k leaves come in at a rank, below the node with the ordinals `up`.

    An end at or past the rank moves along; one right before it moves too if it is that of the parent or of an ancestor, whose
    subtree the new nodes then close.
    """
    path = F.array(*[F.lit(o).cast("bigint") for o in up])
    holds = F.slice(path, 1, F.size("ords")) == F.col("ords")
    ends = (F.col("ed") >= rank) | ((F.col("ed") == rank - 1) & holds)
    moved = lambda when, c: F.when(when, F.col(c) + k).otherwise(F.col(c))
    return nodes.withColumns({"new_pre": moved(F.col("pre") >= rank, "pre"), "new_ed": moved(ends, "ed")})


def local_label(nodes: DataFrame, store=None) -> DataFrame:
    """Nodes with the parent's path and a dense position among its children.

    The rows are read four times; `store` keeps them, where they are dear to compute.
    """
    up = nodes.withColumn("up", parent(F.col("ords")))
    up = store(up) if store else up
    return Numbering(up, ["doc_id", "up"], ["ords"]).placed().withColumnRenamed("tl_place", "position")


def local_insert(nodes: DataFrame, position: int, k: int = 1) -> DataFrame:
    """Positions of one parent's children after k new ones at a position."""
    return nodes.withColumn("new_position", F.when(F.col("position") >= position, F.col("position") + k).otherwise(F.col("position")))


def insertion_costs(nodes: DataFrame, inserts: DataFrame, store=None) -> DataFrame:
    """For each insertion and scheme, the old keys that change, and other stored ids that change.

    inserts: edit_id, doc_id, up (the parent's ordinals), left (the left sibling's; null: as first child). Each insertion is
    judged alone. Keys: dewey counts right siblings' subtrees, dense all nodes from the new rank on, local the right siblings.
    Other ids: the ends of renumbered nodes and of the parent and its ancestors (dense); those of the parent and
    the ancestors that share its end if the new node comes last (flat with ED).

    All ranks come from one pass; an insertion then looks up its left sibling, its parent and the parent's ancestors in one join.
    """
    store = store or (lambda rows: rows.checkpoint())
    nodes = store(nodes.select("doc_id", "ords", "level"))
    ranked = store(dense_label(nodes, lambda rows: rows))
    last = ranked.groupBy("doc_id").agg(F.max("pre").alias("last"))
    wanted = F.concat(
        F.transform(ancestors(F.col("up"), or_self=True), lambda x: F.struct(x.alias("path"), (x == F.col("up")).alias("is_up"), F.lit(False).alias("is_left"))),
        F.when(
            F.col("left").isNotNull(),
            F.array(F.struct(F.col("left").alias("path"), F.lit(False).alias("is_up"), F.lit(True).alias("is_left"))),
        ).otherwise(F.array()),
    )
    asked = inserts.select("edit_id", "doc_id", "up", "left", F.explode(wanted).alias("w"))
    found = asked.select("*", F.col("w.path").alias("ords")).join(ranked, ["doc_id", "ords"])
    up, left = F.col("w.is_up"), F.col("w.is_left")
    above = F.collect_list(F.when(~left, F.col("ed")))
    rows = found.groupBy("edit_id", "doc_id").agg(
        F.max(F.when(up, F.col("pre"))).alias("p_pre"),
        F.max(F.when(up, F.col("ed"))).alias("p_ed"),
        F.max(F.when(up, F.col("level"))).alias("p_level"),
        F.max(F.when(left, F.col("ed"))).alias("left_ed"),
        above.alias("above"),
    )
    after = F.coalesce("left_ed", "p_pre")  # the last old node before the new one
    rows = rows.withColumns({"rank": after + 1, "below": F.col("p_ed") - after}).join(last, "doc_id")
    kids = nodes.select(F.col("doc_id").alias("k_doc"), parent(F.col("ords")).alias("k_up"), F.col("ords").alias("k_ords"))
    right = inserts.join(
        kids,
        (F.col("doc_id") == F.col("k_doc")) & (F.col("up") == F.col("k_up")) & (F.col("left").isNull() | (F.col("k_ords") > F.col("left"))),
        "left",
    )
    rows = rows.join(right.groupBy("edit_id").agg(F.count("k_ords").alias("siblings")), "edit_id")
    ends = F.when(F.col("below") == 0, F.size(F.filter("above", lambda e: e == F.col("p_ed")))).otherwise(0)
    later, zero = F.col("last") - F.col("rank") + 1, F.lit(0)
    one = lambda scheme, keys, ids: F.struct(
        F.lit(scheme).alias("scheme"),
        keys.cast("bigint").alias("keys_changed"),
        ids.cast("bigint").alias("ids_changed"),
    )
    costs = F.array(
        one("caret", zero, zero),
        one("dewey", F.col("below"), zero),
        one("dense", later, later + F.col("p_level")),
        one("local", F.col("siblings"), zero),
        one("flat with ED", zero, ends),
    )
    return rows.select("edit_id", F.explode(costs).alias("c")).select("edit_id", "c.*")


def index_entries(costs: DataFrame, secondary: int = 3) -> DataFrame:
    """Index entries touched: every changed key in the primary and all secondary indexes."""
    return costs.withColumn("entries", F.col("keys_changed") * (1 + secondary))
