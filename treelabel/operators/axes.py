"""The axes of hierarchy and precedence, from context nodes to node sets.

context and nodes have doc_id, ords, node_type and level, for the axes of BY_LABEL also label and bound. Results are distinct rows of nodes. Siblings and children
leave attributes out. following and preceding of a set need only its smallest bound and its largest label in each
document, so both are one comparison after a grouping.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.label import ancestors, parent
from .joins import contain

AXES = (
    "self",
    "child",
    "parent",
    "ancestor",
    "ancestor-or-self",
    "descendant",
    "descendant-or-self",
    "following",
    "preceding",
    "following-sibling",
    "preceding-sibling",
    "attribute",
)
BY_LABEL = ("descendant", "descendant-or-self", "following", "preceding")  # axes that compare stored labels; paths serve the others


def _up(context: DataFrame, nodes: DataFrame, or_self: bool) -> DataFrame:
    paths = context.select(F.col("doc_id").alias("c_doc"), F.explode(ancestors(F.col("ords"), or_self)).alias("c_path")).distinct()
    return nodes.join(paths, (nodes["doc_id"] == paths["c_doc"]) & (nodes["ords"] == paths["c_path"]), "left_semi")


def _siblings(context: DataFrame, nodes: DataFrame, following: bool) -> DataFrame:
    limit = (F.min if following else F.max)("ords").alias("c_edge")
    edges = context.where("node_type <> 2").groupBy(F.col("doc_id").alias("c_doc"), parent(F.col("ords")).alias("c_up")).agg(limit)
    beyond = (nodes["ords"] > edges["c_edge"]) if following else (nodes["ords"] < edges["c_edge"])
    return nodes.where("node_type <> 2").join(edges, (nodes["doc_id"] == edges["c_doc"]) & (parent(nodes["ords"]) == edges["c_up"]) & beyond, "left_semi")


def axis(context: DataFrame, nodes: DataFrame, name: str, plan: str = "climb") -> DataFrame:
    """Nodes on the named axis of the context; `plan` is for descendants."""
    own = context.select("doc_id", "ords").distinct()
    if name == "self":
        return nodes.join(own, ["doc_id", "ords"], "left_semi")
    if name in ("child", "attribute"):
        keys = own.select(F.col("doc_id").alias("c_doc"), F.col("ords").alias("c_path"))
        kind = nodes.where("node_type = 2" if name == "attribute" else "node_type <> 2")
        levels = context.select((F.col("level") + 1).alias("c_level")).distinct()
        kind = kind.join(F.broadcast(levels), kind["level"] == levels["c_level"], "left_semi")  # before anything is moved
        return kind.join(keys, (kind["doc_id"] == keys["c_doc"]) & (parent(kind["ords"]) == keys["c_path"]), "left_semi")
    if name == "parent":
        ups = context.select(F.col("doc_id").alias("c_doc"), parent(F.col("ords")).alias("c_path")).distinct()
        return nodes.join(ups, (nodes["doc_id"] == ups["c_doc"]) & (nodes["ords"] == ups["c_path"]), "left_semi")
    if name in ("ancestor", "ancestor-or-self"):
        return _up(context, nodes, name.endswith("self"))
    if name in ("descendant", "descendant-or-self"):
        kept = nodes.where("node_type <> 2")
        below = contain(context, kept, "desc", plan)
        return below.unionByName(nodes.join(own, ["doc_id", "ords"], "left_semi")).distinct() if name.endswith("self") else below
    if name == "following":
        edges = context.groupBy(F.col("doc_id").alias("c_doc")).agg(F.min("bound").alias("c_edge"))
        kept = nodes.where("node_type <> 2")
        return kept.join(edges, (kept["doc_id"] == edges["c_doc"]) & (kept["label"] >= edges["c_edge"]), "left_semi")
    if name == "preceding":
        edges = context.groupBy(F.col("doc_id").alias("c_doc")).agg(F.max("label").alias("c_edge"))
        last = context.join(edges, (context["doc_id"] == edges["c_doc"]) & (context["label"] == edges["c_edge"]), "left_semi")
        kept = nodes.where("node_type <> 2")
        before = kept.join(edges, (kept["doc_id"] == edges["c_doc"]) & (kept["label"] < edges["c_edge"]), "left_semi")
        ups = last.select(F.col("doc_id").alias("u_doc"), F.explode(ancestors(F.col("ords"))).alias("u_path")).distinct()
        return before.join(ups, (before["doc_id"] == ups["u_doc"]) & (before["ords"] == ups["u_path"]), "left_anti")
    if name in ("following-sibling", "preceding-sibling"):
        return _siblings(context, nodes, name.startswith("following"))
    raise ValueError(f"no axis {name}")
