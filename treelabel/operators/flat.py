"""Flat labels: one ordinal per node in document order, with no path inside.

They stay short in very deep trees. Ancestry is kept beside them: a path-label column with an index on it, or the id of the
last descendant (ED), so that a node's descendants are those with x < y <= ed(x).
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.codes import WIDE_STEP, CodeTable
from ..functions.label import ancestors, parent, subtree_bound
from .edit import gap_ordinals
from .numbering import Numbering

MOST_LENGTHS = 50  # lengths of roots' paths that are looked at one by one; beyond, every ancestor is looked up


def global_rank(df: DataFrame, order: list[str], name: str = "rank", store=None) -> DataFrame:
    """Adds the row's place, from 1, in a total order, in which rows are cut into buckets; only their sizes meet in one task.

    `store` keeps the rows, which are read three times; it defaults to checkpoint().
    """
    store = store or (lambda rows: rows.checkpoint())
    return Numbering(store(df), [], order).placed().withColumnRenamed("tl_place", name)


def with_ends(nodes: DataFrame, rank: str = "pre", end: str = "ed", store=None) -> DataFrame:
    """Adds each node's place in document order over all documents and that of its last descendant (its own for a leaf).

    A node enters the order twice, at its label and at its subtree's bound; the nodes counted up to the bound end its subtree.
    """
    store = store or (lambda rows: rows.checkpoint())
    own = F.struct(F.col("ords").alias("key"), F.lit(1).alias("own"))
    past = F.struct(subtree_bound(F.col("ords")).alias("key"), F.lit(0).alias("own"))
    marks = store(nodes).withColumn("tl", F.explode(F.array(own, past)))
    only = [F.when(F.col("tl.own") == 1, F.col(c)).alias(c) for c in nodes.columns if c not in ("doc_id", "ords")]
    marks = marks.select("doc_id", "ords", *only, F.col("tl.key").alias("tl_key"), F.col("tl.own").cast("bigint").alias("tl_own"))
    placed = Numbering(marks, [], ["doc_id", "tl_key", "tl_own"], weight="tl_own").placed()
    both = placed.withColumn("tl_end", F.lead("tl_place").over(Window.partitionBy("doc_id", "ords").orderBy(F.desc("tl_own")))).where("tl_own = 1")
    return both.select(*nodes.columns, F.col("tl_place").alias(rank), F.col("tl_end").alias(end))


def flat_label(nodes: DataFrame, store=None) -> DataFrame:
    """Nodes with `flat`, the single odd ordinal of their place in document order, over all documents."""
    ranked = global_rank(nodes, ["doc_id", "ords"], "tl_rank", store)
    return ranked.withColumn("flat", F.array((2 * F.col("tl_rank") - 1).cast("bigint"))).drop("tl_rank")


def with_ed(nodes: DataFrame, store=None) -> DataFrame:
    """Nodes with `flat` and `ed`, the largest flat label in the node's subtree (its own for a leaf)."""
    odd = lambda c: F.array((2 * F.col(c) - 1).cast("bigint"))
    return with_ends(nodes, "tl_pre", "tl_ed", store).withColumns({"flat": odd("tl_pre"), "ed": odd("tl_ed")}).drop("tl_pre", "tl_ed")


def flat_descendants_ed(nodes: DataFrame, roots: DataFrame, width: int = 64) -> DataFrame:
    """Pairs (root, node) by end-descendant ids: nodes and roots have doc_id, flat and ed.

    The order is cut into stretches of `width` ordinals. A node lies in one; a root is copied to each that its subtree
    reaches, so that the equality is on the stretch and the range is tested within it. Stretches are short, as each node is tested
    against every root of its stretch that doesn't hold it: fewer than width / 2 of them. A root's copies are one for each
    width / 2 pairs that it gives, and two at most beyond these. So all work grows with nodes, roots and pairs.
    """
    stretch = lambda c: F.floor(F.element_at(c, 1) / width)
    a = roots.select("doc_id", F.col("flat").alias("a_flat"), F.col("ed").alias("a_ed"), F.explode(F.sequence(stretch("flat"), stretch("ed"))).alias("tl_at"))
    d = nodes.select("doc_id", F.col("flat").alias("d_flat"), stretch("flat").alias("tl_at"))
    return d.join(a, ["doc_id", "tl_at"]).where((F.col("a_flat") < F.col("d_flat")) & (F.col("d_flat") <= F.col("a_ed"))).select("doc_id", "d_flat", "a_flat", "a_ed")


def flat_descendants_path(nodes: DataFrame, roots: DataFrame) -> DataFrame:
    """Pairs (root, node) by the path-label column: the index on it gives flat labels, by which rows are then found.

    Only ancestors' paths as long as some root's are looked up.
    """
    found = roots.select(F.size("ords").alias("n")).distinct().orderBy("n").limit(MOST_LENGTHS + 1).collect()
    paths = ancestors(F.col("ords"))
    if len(found) <= MOST_LENGTHS:
        paths = F.filter(paths, lambda path: F.size(path).isin([r.n for r in found]))
    ups = nodes.select("doc_id", F.col("flat").alias("d_flat"), F.explode(paths).alias("path"))
    a = roots.select("doc_id", F.col("ords").alias("path"), F.col("flat").alias("a_flat"))
    return ups.join(a, ["doc_id", "path"]).select("doc_id", "a_flat", "d_flat")


def flat_insert(gaps: DataFrame, k: int = 1, code: CodeTable = WIDE_STEP) -> DataFrame:
    """k nodes in document order between neighbouring flat labels (doc_id, left, right)."""
    none = F.array().cast("array<bigint>")
    found = gaps.select("doc_id", F.posexplode(gap_ordinals(none, F.col("left"), F.col("right"), F.lit(k), code)).alias("seq", "flat"))
    return found.select("doc_id", F.col("seq").cast("bigint").alias("seq"), "flat")


def ed_updates(nodes: DataFrame, parents: DataFrame) -> DataFrame:
    """Old nodes whose ED a new last child changes: each parent, and those ancestors whose ED is the parent's.

    nodes and parents have doc_id, ords and ed. A new child at any other place changes none.
    """
    ups = parents.select("doc_id", F.col("ed").alias("p_ed"), F.explode(ancestors(F.col("ords"), or_self=True)).alias("path"))
    return nodes.join(ups, (nodes["doc_id"] == ups["doc_id"]) & (nodes["ords"] == ups["path"]) & (nodes["ed"] == ups["p_ed"]), "left_semi")


def flat_table(nodes: DataFrame, store=None) -> DataFrame:
    """Flat nodes as a table: as a flat label holds no level and no parent, these are columns: level, and the parent's path."""
    return with_ed(nodes, store).withColumn("up", parent(F.col("ords")))


def flat_column(flat: Column) -> Column:
    return F.array_join(flat, ".")
