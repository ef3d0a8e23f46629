"""Shredders: tables, text, arrays and JSON as node rows.

A node row has doc_id, ords, tag, node_type (1 element, 2 attribute, 4 text, 5 comment, 6 processing instruction,
7 document type), value and level. Siblings get the odd ordinals 1, 3, 5 ... in order, attributes first.
"""

from __future__ import annotations

import json
from collections.abc import Iterator
from functools import reduce

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.label import level
from ..operators.numbering import Numbering
from ..shared import written

ELEMENT, ATTRIBUTE, TEXT, COMMENT, INSTRUCTION, DOCTYPE = 1, 2, 4, 5, 6, 7
LEVELS_A_PLAN = 50
COLUMNS = ("doc_id", "ords", "tag", "node_type", "value", "level")


def load_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def ordinal(place: Column, skip: Column | int = 0) -> Column:
    """2i - 1 for the i-th sibling, after `skip` ordinals taken by attributes."""
    return (F.lit(2) * (place + skip) - 1).cast("bigint")


def under(children: DataFrame, key: list[str], order: list[str], parents: DataFrame, taken: Column | int = 0) -> DataFrame:
    """Children with `ords`, below their parents (the columns of `key`, and ords). Children without a parent go."""
    up = parents.select(*[F.col(c).alias(f"up_{i}") for i, c in enumerate(c for c in parents.columns if c != "ords")], F.col("ords").alias("up_ords"))
    joined = Numbering(children, key, order).joined(up, [f"up_{i}" for i in range(len(key))])
    ords = F.concat("up_ords", F.array(ordinal(F.col("tl_place"), taken)))
    return joined.withColumn("ords", ords).select(*[c for c in children.columns if c != "ords"], "ords")


def node(ords: Column, tag: str | Column, kind: int | Column = ELEMENT, value: Column | None = None, doc: Column | None = None) -> list[Column]:
    doc = F.lit(0).cast("bigint") if doc is None else doc
    tag = F.lit(tag) if isinstance(tag, str) else tag
    value = F.lit(None).cast("string") if value is None else value.cast("string")
    return [
        doc.alias("doc_id"),
        ords.alias("ords"),
        tag.alias("tag"),
        (F.lit(kind) if isinstance(kind, int) else kind).alias("node_type"),
        value.alias("value"),
        level(ords).alias("level"),
    ]


def _money(c: str) -> Column:
    """As printf writes it with two places, rounded by whole cents, halves away from zero: null stays null, and what is below zero keeps its sign, also as -0.00."""
    x = F.col(c).cast("double")
    rounded = F.signum(x) * F.abs(F.round(x * 100) / 100)
    text = F.format_string("%.2f", F.when(F.abs(x) < 2**52, rounded).otherwise(x))  # no cents in doubles from there on
    return F.when(F.isnan(x), "nan").when(x == float("inf"), "inf").when(x == float("-inf"), "-inf").when(x.isNotNull(), text)


# Attributes of the star tree's tags, in order, and how they are written.
STAR_ATTRIBUTES = {
    "customer": [("name", lambda: F.col("c_name")), ("acctbal", lambda: _money("c_acctbal")), ("mktsegment", lambda: F.col("c_mktsegment"))],
    "order": [
        ("status", lambda: F.col("o_orderstatus")),
        ("totalprice", lambda: _money("o_totalprice")),
        ("orderdate", lambda: F.date_format("o_orderdate", "yyyy-MM-dd")),
        ("priority", lambda: F.col("o_orderpriority")),
    ],
    "lineitem": [
        ("quantity", lambda: _money("l_quantity")),
        ("extendedprice", lambda: _money("l_extendedprice")),
        ("shipdate", lambda: F.date_format("l_shipdate", "yyyy-MM-dd")),
    ],
}
STAR_COLUMNS = {
    "customer": ("c_name", "c_acctbal", "c_mktsegment"),
    "order": ("o_orderstatus", "o_totalprice", "o_orderdate", "o_orderpriority"),
    "lineitem": ("l_quantity", "l_extendedprice", "l_shipdate"),
}


# The star's levels from the top, with their table, key, parent's key and sibling order.
STAR_LEVELS = {
    "region": ("region", "r_regionkey", None, ["r_regionkey"]),
    "nation": ("nation", "n_nationkey", "n_regionkey", ["n_nationkey"]),
    "customer": ("customer", "c_custkey", "c_nationkey", ["c_custkey"]),
    "order": ("orders", "o_orderkey", "o_custkey", ["o_orderkey"]),
    "lineitem": ("lineitem", "l_orderkey", "l_orderkey", ["l_linenumber", "l_partkey", "l_suppkey"]),
}


def star_levels(spark: SparkSession, sf_dir: str, attributes: bool = False, suppliers: bool = False, keep: tuple[str, ...] = (), down_to: str = "lineitem", values: bool = True) -> dict[str, DataFrame]:
    """The relational hierarchy down to a tag: a frame for each tag with its key, parent's key, `ords`, the columns named in `keep` and,
    on request, those that attributes show (`values`; without, only their places are kept free).

    A level that has another below it is stored once and the next one built from it, so that each join runs once however
    many levels are read.
    """
    load = lambda name: load_table(spark, sf_dir, name)
    one = F.array(F.lit(1).cast("bigint"))
    out = {"root": spark.range(1).select(one.alias("ords"))}
    above, above_key, above_tag = None, None, ""
    for tag, (name, key, parent_key, order) in STAR_LEVELS.items():
        rows = load(name)
        shown = [c for c in rows.columns if attributes and values and c in STAR_COLUMNS.get(tag, ())]
        wanted = list(dict.fromkeys([key, *([parent_key] if parent_key else []), *shown, *(c for c in keep if c in rows.columns)]))
        sources = rows.select(*dict.fromkeys([*wanted, *order]))
        if above is None:
            out[tag] = Numbering(sources, [], order).placed().withColumn("ords", F.concat(one, F.array(ordinal(F.col("tl_place")))))
        else:
            out[tag] = under(sources, [parent_key], order, above.select(above_key, "ords"), len(STAR_ATTRIBUTES.get(above_tag, ())) if attributes else 0)
        out[tag] = out[tag].select(*wanted, "ords")
        if suppliers and tag == "customer":
            taken = out[tag].groupBy(F.col("c_nationkey").alias("k")).agg(F.count("*").alias("taken"))
            rows = load("supplier").join(taken, F.col("s_nationkey") == F.col("k"), "left").withColumn("taken", F.coalesce("taken", F.lit(0)))
            out["supplier"] = under(rows.drop("k"), ["s_nationkey"], ["s_suppkey"], above.select(above_key, "ords"), F.col("taken")).drop("taken")
        if tag == down_to:
            break
        if tag != "lineitem":
            out[tag] = written(out[tag], f"star-{tag}")
        above, above_key, above_tag = out[tag], key, tag
    return out


def star(spark: SparkSession, sf_dir: str, attributes: bool = False, suppliers: bool = False, levels: dict[str, DataFrame] | None = None, values: bool = True) -> DataFrame:
    """Node rows of root, region, nation, customer, order and lineitem; on request attributes (without `values`, these are null), and suppliers after customers.

    An element and its attributes come from one reading of its level. `levels` are those of star_levels, where the caller has them.
    """
    levels = levels or star_levels(spark, sf_dir, attributes, suppliers, keep=("s_name",), values=values)
    parts = []
    for tag, rows in levels.items():
        shown = STAR_ATTRIBUTES.get(tag, []) if attributes else []
        own = F.struct(
            F.lit(None).cast("bigint").alias("own"),
            F.lit(tag).alias("name"),
            (F.col("s_name") if tag == "supplier" else F.lit(None).cast("string")).alias("value"),
        )
        each = [F.struct(F.lit(2 * i + 1).cast("bigint").alias("own"), F.lit(name).alias("name"), (value() if values else F.lit(None).cast("string")).alias("value")) for i, (name, value) in enumerate(shown)]
        if not each:
            parts.append(rows.select(*node(F.col("ords"), tag, value=own["value"])))
            continue
        all_ = rows.select("ords", F.explode(F.array(own, *each)).alias("a"))
        kind = F.when(F.col("a.own").isNull(), ELEMENT).otherwise(ATTRIBUTE)
        ords = F.when(F.col("a.own").isNull(), F.col("ords")).otherwise(F.concat("ords", F.array("a.own")))
        parts.append(all_.select(*node(ords, F.col("a.name"), kind, F.col("a.value"))))
    return reduce(DataFrame.unionByName, parts)


def text_tree(docs: DataFrame, attributes: tuple[str, ...] = ("lang", "source"), doc: str = "doc_id", text: str = "text") -> DataFrame:
    """document, its attributes, its lines and their words: computed inside each row, without a shuffle."""
    one = F.array(F.lit(1).cast("bigint"))
    rows = docs.select(F.col(doc).cast("bigint").alias("doc_id"), *attributes, F.posexplode_outer(F.split(text, "\n", -1)).alias("i", "line"))
    odd = lambda n, skip=0: (F.lit(2) * (n + skip) + 1).cast("bigint")
    top = docs.select(*node(one, "document", doc=F.col(doc).cast("bigint")))
    out = top
    for k, name in enumerate(attributes):
        out = out.unionByName(docs.select(*node(F.concat(one, F.array(F.lit(2 * k + 1).cast("bigint"))), name, ATTRIBUTE, F.col(name), F.col(doc).cast("bigint"))))
    lines = rows.where("i is not null").withColumn("ords", F.concat(one, F.array(odd(F.col("i"), len(attributes)))))
    out = out.unionByName(lines.select(*node(F.col("ords"), "line", doc=F.col("doc_id"))))
    words = lines.select("doc_id", "ords", F.posexplode(F.split("line", " ", -1)).alias("j", "word"))
    return out.unionByName(words.select(*node(F.concat("ords", F.array(odd(F.col("j")))), "word", value=F.col("word"), doc=F.col("doc_id"))))


def talk_tree(turns: DataFrame) -> DataFrame:
    """conversation, turns in order with their role, lines and words."""
    one = F.array(F.lit(1).cast("bigint"))
    rows = Numbering(turns, ["conv_id"], ["turn"]).placed().withColumn(
        "ords",
        F.concat(one, F.array(ordinal(F.col("tl_place")))),
    ).withColumn("doc_id", F.col("conv_id").cast("bigint"))
    odd = lambda n, skip=0: (F.lit(2) * (n + skip) + 1).cast("bigint")
    out = rows.select("doc_id").distinct().select(*node(one, "conversation", doc=F.col("doc_id")))
    out = out.unionByName(rows.select(*node(F.col("ords"), "turn", doc=F.col("doc_id"))))
    out = out.unionByName(rows.select(*node(F.concat("ords", F.array(F.lit(1).cast("bigint"))), "role", ATTRIBUTE, F.col("role"), F.col("doc_id"))))
    lines = rows.select(
        "doc_id",
        "ords",
        F.posexplode(F.split("text", "\n", -1)).alias("i", "line"),
    ).withColumn("ords", F.concat("ords", F.array(odd(F.col("i"), 1))))
    out = out.unionByName(lines.select(*node(F.col("ords"), "line", doc=F.col("doc_id"))))
    words = lines.select("doc_id", "ords", F.posexplode(F.split("line", " ", -1)).alias("j", "word"))
    return out.unionByName(words.select(*node(F.concat("ords", F.array(odd(F.col("j")))), "word", value=F.col("word"), doc=F.col("doc_id"))))


def clicks_tree(events: DataFrame) -> DataFrame:
    """user, event types, events by time, and what their JSON holds under k."""
    one = F.array(F.lit(1).cast("bigint"))
    types = written(
        Numbering(
            events.select("user_id", "event_type").distinct(),
            ["user_id"],
            ["event_type"],
        ).placed().withColumn("own", ordinal(F.col("tl_place"))).drop("tl_place"),
        "types",
    )
    above = types.select("user_id", "event_type", F.concat(one, F.array("own")).alias("ords"))
    rows = under(events.select("user_id", "event_type", "ts", "event_id", "props"), ["user_id", "event_type"], ["ts", "event_id"], above)
    rows = rows.select(F.col("user_id").cast("bigint").alias("doc_id"), "event_id", "ords", F.get_json_object("props", "$.k").alias("k"))
    out = events.select("user_id").distinct().select(*node(one, "user", doc=F.col("user_id").cast("bigint")))
    out = out.unionByName(types.select(*node(F.concat(one, F.array("own")), "type", value=F.col("event_type"), doc=F.col("user_id").cast("bigint"))))
    out = out.unionByName(rows.select(*node(F.col("ords"), "event", value=F.col("event_id"), doc=F.col("doc_id"))))
    return out.unionByName(
        rows.where("k is not null").select(*node(F.concat("ords", F.array(F.lit(1).cast("bigint"))), "k", ATTRIBUTE, F.col("k"), F.col("doc_id"))),
    )


def catalog_tree(parts: DataFrame) -> DataFrame:
    """root, brands, types and parts with their size: wide levels."""
    one = F.array(F.lit(1).cast("bigint"))
    brands = written(
        Numbering(parts.select("p_brand").distinct(), [], ["p_brand"]).placed().select("p_brand", F.concat(one, F.array(ordinal(F.col("tl_place")))).alias("ords")),
        "brands",
    )
    types = written(under(parts.select("p_brand", "p_type").distinct(), ["p_brand"], ["p_type"], brands), "types")
    rows = under(parts.select("p_brand", "p_type", "p_partkey", "p_name", "p_size"), ["p_brand", "p_type"], ["p_partkey"], types)
    out = parts.sparkSession.range(1).select(*node(one, "root"))
    out = out.unionByName(brands.select(*node(F.col("ords"), "brand", value=F.col("p_brand"))))
    out = out.unionByName(types.select(*node(F.col("ords"), "type", value=F.col("p_type"))))
    size = F.concat("ords", F.array(F.lit(1).cast("bigint")))
    both = F.array(
        F.struct(F.col("ords").alias("ords"), F.lit("part").alias("tag"), F.lit(ELEMENT).alias("kind"), F.col("p_name").alias("value")),
        F.struct(size.alias("ords"), F.lit("size").alias("tag"), F.lit(ATTRIBUTE).alias("kind"), F.col("p_size").cast("string").alias("value")),
    )
    return out.unionByName(rows.select(F.explode(both).alias("a")).select(*node(F.col("a.ords"), F.col("a.tag"), F.col("a.kind"), F.col("a.value"))))


def array_tree(rows: DataFrame, doc: str, array: str, top: str = "vector", item: str = "element", attribute: str | None = None) -> DataFrame:
    """An element for each place of an array."""
    one = F.array(F.lit(1).cast("bigint"))
    key = F.col(doc).cast("bigint")
    out = rows.select(*node(one, top, doc=key))
    skip = 0
    if attribute:
        skip = 1
        out = out.unionByName(rows.select(*node(F.concat(one, F.array(F.lit(1).cast("bigint"))), attribute, ATTRIBUTE, F.col(attribute), key)))
    each = rows.select(key.alias("doc_id"), F.posexplode(array).alias("i", "v"))
    own = (F.lit(2) * (F.col("i") + skip) + 1).cast("bigint")
    return out.unionByName(each.select(*node(F.concat(one, F.array(own)), item, value=F.col("v").cast("string"), doc=F.col("doc_id"))))


def json_rows(text: str | None, top: str) -> list[tuple]:
    """(ords, tag, value) of one JSON document: a member is an element of its name, an item of an array an `item`, a scalar their value.

    Members keep the text's order. Null or broken JSON gives the top alone.
    """
    try:
        root = json.loads(text) if text is not None else None
    except ValueError:
        root = None
    out, todo = [], [([1], top, root)]
    while todo:
        ords, tag, value = todo.pop()
        inner = list(value.items()) if isinstance(value, dict) else [("item", v) for v in value] if isinstance(value, list) else []
        scalar = None if inner or value is None or value in ({}, []) else value if isinstance(value, str) else json.dumps(value)
        out.append((ords, tag, scalar))
        todo += [([*ords, 2 * i + 1], k, v) for i, (k, v) in enumerate(inner)]
    return out


def json_tree(rows: DataFrame, doc: str, column: str, top: str = "object") -> DataFrame:
    """Elements of the JSON in a string column, nested as deep as it goes; each document is parsed where its row is."""

    def parse(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = [(d, *r) for d, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True) for r in json_rows(text, top)]
            columns = list(zip(*found, strict=True)) or [[], [], [], []]
            kinds = (pa.int64(), pa.list_(pa.int64()), pa.string(), pa.string())
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, kinds, strict=True)], names=["doc_id", "ords", "tag", "value"])

    parsed = rows.select(F.col(doc).cast("bigint"), F.col(column).cast("string")).mapInArrow(parse, "doc_id bigint, ords array<bigint>, tag string, value string")
    return parsed.select(*node(F.col("ords"), F.col("tag"), value=F.col("value"), doc=F.col("doc_id")))


def adjacency_tree(rows: DataFrame, key: str, parent: str, order: list[str], tag: Column, value: Column | None = None, doc: Column | None = None, most_levels: int | None = None, cut=None) -> DataFrame:
    """A tree given as child and parent keys, of any depth: one join for each level.

    Children of one parent are numbered once; `cut` stores a level (lineage ends there) and defaults to checkpoint().
    Roots have a null parent and get 1, 3, 5 ... A cycle never gets a label, as it hangs on no root. Nodes below `most_levels`, where that
    is given, are an error. Levels are stored together by LEVELS_A_PLAN, so that the plan stays small.
    """
    cut = cut or (lambda df: df.checkpoint())
    numbered = Numbering(rows, [parent], order).placed().withColumn("tl_own", ordinal(F.col("tl_place"))).drop("tl_place")
    numbered = cut(numbered)
    level_rows = numbered.where(F.col(parent).isNull()).withColumn("ords", F.array("tl_own"))
    union = lambda parts: reduce(DataFrame.unionByName, parts)
    blocks, parts, depth = [], [], 0
    while True:
        level_rows = cut(level_rows)
        if level_rows.isEmpty():
            break
        if depth == most_levels:
            raise ValueError(f"the tree has more than {most_levels} levels")
        parts.append(level_rows.select(*node(F.col("ords"), tag, value=value, doc=doc)))
        if len(parts) == LEVELS_A_PLAN:
            blocks, parts = [*blocks, cut(union(parts))], []
        up = level_rows.select(F.col(key).alias("tl_up"), F.col("ords").alias("tl_ords"))
        level_rows = numbered.join(up, F.col(parent) == F.col("tl_up")).withColumn("ords", F.concat("tl_ords", F.array("tl_own"))).drop("tl_up", "tl_ords")
        depth += 1
    return union(blocks + parts) if depth else numbered.limit(0).select(*node(F.array("tl_own"), tag, value=value, doc=doc))


def tag_dictionary(nodes: DataFrame) -> DataFrame:
    """(tag_id, tag), numbered by first label in document order."""
    first = nodes.where("tag is not null").groupBy("tag").agg(F.min(F.struct("doc_id", "ords")).alias("at"))
    return first.select(F.row_number().over(Window.orderBy("at", "tag")).cast("int").alias("tag_id"), "tag")


def encode_tags(nodes: DataFrame, tags: DataFrame) -> DataFrame:
    """Tags replaced by their ids."""
    return nodes.join(tags, "tag", "left").drop("tag").withColumnRenamed("tag_id", "tag")
