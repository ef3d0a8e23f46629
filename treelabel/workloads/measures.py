"""Lengths, depths, fan-outs and the other measures."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.codes import CODES, FINE_STEP, WIDE_STEP, CodeTable
from ..functions.label import bit_length_of, byte_length_of, caret_count, caret_run, component_bits


def length_stats(nodes: DataFrame, by: list[str] | None = None) -> DataFrame:
    """For each code the number of nodes, and their label lengths: largest and mean bytes, mean bits. One pass serves all codes."""
    by, codes = by or [], list(CODES.items())
    rows = nodes.select(*by, *[bit_length_of(F.col("ords"), c).alias(f"b{i}") for i, (_, c) in enumerate(codes)])
    octets = lambda i: F.ceil(F.col(f"b{i}") / 8).cast("bigint")
    each = [x for i in range(len(codes)) for x in (
        F.max(octets(i)).alias(f"max{i}"),
        F.round(F.avg(octets(i)), 6).alias(f"bytes{i}"),
        F.round(F.avg(f"b{i}"), 6).alias(f"bits{i}"),
    )]
    one = rows.groupBy(*by).agg(F.count("*").alias("nodes"), *each)
    stacked = F.stack(F.lit(len(codes)), *[x for i, (name, _) in enumerate(codes) for x in (F.lit(name), F.col(f"max{i}"), F.col(f"bytes{i}"), F.col(f"bits{i}"))])
    return one.select(*by, "nodes", stacked.alias("code", "max_bytes", "avg_bytes", "avg_bits")).select("code", *by, "nodes", "max_bytes", "avg_bytes", "avg_bits")


def component_bits_by_fanout(children: DataFrame, key: str, fanouts: list[int]) -> DataFrame:
    """Bits of the ordinals of each parent's first f children, for parents with that many: mean and largest, for each code.

    children have their place among those that share the key.
    """
    names = list(CODES)
    here = F.max("place").over(Window.partitionBy(key))  # over as many rows as the largest fan-out
    firsts = children.where(F.col("place") <= max(fanouts)).select("place", here.alias("n"))
    held = F.filter(F.array(*[F.lit(f).cast("bigint") for f in fanouts]), lambda f: (f <= F.col("n")) & (F.col("place") <= f))
    rows = firsts.select(F.explode(held).alias("fanout"), (2 * F.col("place") - 1).alias("o"))
    bits = [component_bits(F.col("o"), CODES[name]) for name in names]
    each = [x for i, b in enumerate(bits) for x in (F.round(F.avg(b), 6).alias(f"mean{i}"), F.max(b).cast("bigint").alias(f"max{i}"))]
    stacked = F.stack(F.lit(len(names)), *[x for i, name in enumerate(names) for x in (F.lit(name), F.col(f"mean{i}"), F.col(f"max{i}"))])
    one = rows.groupBy("fanout").agg(*each)
    return one.select("fanout", stacked.alias("code", "mean_bits", "max_bits")).select("code", "fanout", "mean_bits", "max_bits")


def capacity(bits: DataFrame, octets: int = 20) -> DataFrame:
    """Levels that a label of so many bytes holds, and how many nodes a tree of that depth has: a random binary
    tree by the inverse of its depth bound, a full tree by its fan-out. bits are those of component_bits_by_fanout."""
    tree = F.when(F.col("fanout") == 2, "random binary").otherwise(F.concat(F.lit("fan-out "), F.col("fanout")))
    rows = bits.where(F.col("code") == FINE_STEP.name).select(tree.alias("tree"), "fanout", F.col("max_bits").alias("bits"))
    levels = F.floor(F.lit(8 * octets) / F.col("bits")).cast("bigint")
    nodes = F.when(F.col("tree") == "random binary", F.pow(F.lit(2.0), (levels - 1) / F.lit(1.4))).otherwise(F.pow(F.col("fanout").cast("double"), levels))
    return rows.select("tree", "fanout", "bits", levels.alias("levels"), F.round(F.log10(nodes), 6).alias("log10_nodes"))


def depth_profile(nodes: DataFrame) -> DataFrame:
    """Deepest level of each document, and how many documents are that deep."""
    deepest = nodes.groupBy("doc_id").agg(F.max("level").cast("bigint").alias("depth"))
    return deepest.groupBy("depth").agg(F.count("*").alias("documents"))


def depth_shares(nodes: DataFrame) -> DataFrame:
    """Documents less than 8 levels deep, from 8 to 30, and deeper."""
    deepest = nodes.groupBy("doc_id").agg(F.max("level").alias("depth"))
    part = F.when(F.col("depth") < 8, "below 8").when(F.col("depth") <= 30, "8 to 30").otherwise("above 30")
    return deepest.groupBy(part.alias("depth")).agg(F.count("*").alias("documents"))


def fanout_profile(nodes: DataFrame) -> DataFrame:
    """How many elements have how many element children."""
    from ..functions.label import parent

    children = nodes.where("node_type = 1 and level > 1").groupBy("doc_id", parent(F.col("ords")).alias("up")).agg(F.count("*").alias("fanout"))
    return children.groupBy("fanout").agg(F.count("*").alias("elements"))


def power_law(profile: DataFrame) -> DataFrame:
    """Slope of log(elements) over log(fanout): how fast wide elements become rare."""
    return profile.agg(F.round(F.regr_slope(F.log("elements"), F.log("fanout")), 6).alias("slope"), F.count("*").alias("points"))


def caret_profile(nodes: DataFrame) -> DataFrame:
    """How many nodes have how many carets, and the longest run of them."""
    return nodes.select(
        caret_count(F.col("ords")).cast("bigint").alias("carets"),
        caret_run(F.col("ords")).cast("bigint").alias("run"),
    ).groupBy("carets", "run").agg(F.count("*").alias("nodes"))


def index_bytes(nodes: DataFrame, code: CodeTable = WIDE_STEP) -> DataFrame:
    """Key bytes of the primary, tag, value and level index, and the bytes of the rows themselves."""
    n = byte_length_of(F.col("ords"), code)
    value = F.coalesce(F.octet_length("value"), F.lit(0)).cast("bigint")
    rows = nodes.select(n.alias("n"), value.alias("v"), F.col("value").isNotNull().alias("has"))
    one = rows.agg(
        F.sum("n").alias("primary"),
        F.sum(F.col("n") + 4).alias("tag"),
        F.sum(F.when(F.col("has"), F.col("n") + F.col("v")).otherwise(0)).alias("value"),
        F.sum(F.col("n") + 4).alias("level"),
        F.sum(F.col("n") + F.col("v") + 12).alias("rows"),
    )
    return one.select(F.stack(F.lit(5), *[x for k in ("primary", "tag", "value", "level", "rows") for x in (F.lit(k), F.col(k))]).alias("part", "bytes"))


def workload_description(docs: DataFrame) -> DataFrame:
    size = F.length("text").cast("bigint")
    return docs.agg(F.count("*").alias("documents"), F.min(size).alias("min_chars"), F.round(F.avg(size), 6).alias("avg_chars"), F.max(size).alias("max_chars"))


def plain_bytes(nodes: DataFrame) -> DataFrame:
    """Mean label bytes if stored as dotted text, in fixed components of 4 and 8 bytes, and in either code."""
    ords = F.col("ords")
    return nodes.agg(
        F.round(F.avg(F.octet_length(F.array_join(ords, "."))), 6).alias("dotted"), F.round(F.avg(F.size(ords) * 4), 6).alias("fixed_4"), F.round(F.avg(F.size(ords) * 8), 6).alias("fixed_8"),
        F.round(F.avg(byte_length_of(ords, WIDE_STEP)), 6).alias("wide_step"), F.round(F.avg(byte_length_of(ords, FINE_STEP)), 6).alias("fine_step"),
    )
