"""The workloads as named queries, and DuckDB SQL that states the same results."""

from __future__ import annotations

from pyspark.sql import DataFrame, Observation, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import label as lb
from ..functions.codes import CODES, FINE_STEP, WIDE_STEP
from ..functions.fit import FAMILIES, fit_code, mean_bits, range_counts
from ..operators.axes import AXES, BY_LABEL, axis
from ..operators import storage
from ..operators.joins import child_join, contain, measured, stored, tag_statistics
from ..operators.numbering import Numbering
from ..plans.xpath import tags_of, xpath
from ..shared import shared_dir
from ..shared import written as store
from ..sources import markup, trees
from ..sources.random_tree import random_tree
from . import measures as ms
from . import sql as q

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(sql: str | None = None, name: str | None = None):
    def add(f):
        key = name or f.__name__
        QUERIES[key] = f
        if sql:
            ORACLES[key] = sql
        return f

    return add


def shown(nodes: DataFrame) -> DataFrame:
    return nodes.select(
        "doc_id",
        lb.to_dotted(F.col("ords")).alias("label_dotted"),
        F.hex(lb.encode(F.col("ords"))).alias("label_hex"),
        "tag",
        "node_type",
        "value",
        F.col("level").cast("int").alias("level"),
    )


# --- codes -----------------------------------------------------------------------------------------------------------

_EXAMPLES = ["1.5.3.-9.11", "1", "1.1", "1.3.5.1", "3.5.6.1", "3.5.6.2.-1", "1.-1", "1.23.24.343.344", "4439.4441.-345.-4441"]


#: Days on which line items were shipped, as ordinals on both sides of zero.
_DAYS = "days AS (SELECT DISTINCT date_diff('day', DATE '1998-01-01', l_shipdate::DATE)::BIGINT AS o FROM lineitem WHERE l_shipdate IS NOT NULL)"


def _days(spark: SparkSession, sf_dir: str) -> DataFrame:
    day = F.datediff(F.to_date("l_shipdate"), F.lit("1998-01-01").cast("date")).cast("bigint")
    return trees.load_table(spark, sf_dir, "lineitem").select(day.alias("o")).where("o IS NOT NULL").distinct()


def _examples_sql() -> str:
    rows = ", ".join(f"('{x}')" for x in _EXAMPLES)
    return (
        f"WITH {_DAYS}, x AS (SELECT list_transform(string_split(d, '.'), lambda x: x::BIGINT) AS ords FROM (VALUES {rows}) v(d)), "
        f"e AS (SELECT ords FROM x UNION ALL SELECT list_append(ords, o) FROM x, days) "
        f"SELECT {q.dotted('ords')} AS label_dotted, {q.label_hex('ords', q.WIDE)} AS wide_hex, {q.label_hex('ords', q.FINE)} AS fine_hex, {q.label_bits('ords', q.WIDE)}::INT AS wide_bits, {q.label_bits('ords', q.FINE)}::INT AS fine_bits "
        f"FROM e"
    )


@query(_examples_sql())
def codec_examples(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each example, and below it a child for each day on which line items were shipped, in both codes."""
    given = spark.createDataFrame([(x,) for x in _EXAMPLES], "d string").select(lb.from_dotted(F.col("d")).alias("ords"))
    below = _days(spark, sf_dir).crossJoin(F.broadcast(given)).select(F.concat("ords", F.array("o")).alias("ords"))
    return given.unionByName(below).select(
        lb.to_dotted(F.col("ords")).alias("label_dotted"),
        F.hex(lb.encode_expression(F.col("ords"), WIDE_STEP)).alias("wide_hex"),
        F.hex(lb.encode(F.col("ords"), FINE_STEP)).alias("fine_hex"),
        lb.bit_length_of(F.col("ords"), WIDE_STEP).alias("wide_bits"),
        lb.bit_length_of(F.col("ords"), FINE_STEP).alias("fine_bits"),
    )


def _codes_sql() -> str:
    given = {"wide-step": "16, -281479271747928, 281479271747927, true, true", "fine-step": "15, -1118485, 1118487, true, false"}
    each = (
        f"SELECT '{c.name}' AS code, n_rows, low, high, valid, odd_ends_in_one, t.* FROM (VALUES ({given[c.name]})) v(n_rows, low, high, valid, odd_ends_in_one), "
        f"(SELECT count(*) AS ordinals, count(*) FILTER (WHERE b <= last) AS disordered, count(*) FILTER (WHERE o % 2 <> 0 AND right(b, 1) <> '1') AS odd_ends_in_zero "
        f"FROM (SELECT o, b, lag(b) OVER (ORDER BY o) AS last FROM (SELECT o, {q._component('o', c)} AS b FROM days))) t" for c in CODES.values()
    )
    return f"WITH {_DAYS} " + " UNION ALL ".join(each)


@query(_codes_sql())
def code_tables(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Both code tables, checked by their rows and by the bit strings of the days on which line items were shipped."""
    rows = spark.createDataFrame(
        [(c.name, len(c.rows), c.low, c.high, c.validate().valid, c.validate().odd_ends_in_one) for c in CODES.values()],
        "code string, n_rows int, low bigint, high bigint, valid boolean, odd_ends_in_one boolean",
    )
    bits = F.explode(F.array(*[F.struct(F.lit(c.name).alias("code"), lb.encode_component(F.col("o"), c).alias("b")) for c in CODES.values()]))
    coded = _days(spark, sf_dir).select("o", bits.alias("x")).select("o", "x.*")
    last = F.lag("b").over(Window.partitionBy("code").orderBy("o"))  # as many rows as there are days
    tried = coded.withColumn("last", last).groupBy("code").agg(
        F.count("*").alias("ordinals"),
        F.count_if(F.col("b") <= F.col("last")).alias("disordered"),
        F.count_if((F.col("o") % 2 != 0) & (F.right("b", F.lit(1)) != "1")).alias("odd_ends_in_zero"),
    )
    return rows.join(tried, "code", "left").na.fill(0, ["ordinals", "disordered", "odd_ends_in_zero"])


def _tree(name: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    load = lambda t: trees.load_table(spark, sf_dir, t)
    return {
        "star": lambda: trees.star(spark, sf_dir), "star_full": lambda: trees.star(spark, sf_dir, attributes=True), "text": lambda: trees.text_tree(load("documents")), "talk": lambda: trees.talk_tree(load("conversations")),
        "clicks": lambda: trees.clicks_tree(load("events")), "catalog": lambda: trees.catalog_tree(load("part")), "vec": lambda: trees.array_tree(
            load("embeddings"),
            "vec_id",
            "embedding",
            attribute="label",
        ),
    }[name]()


@query((
    " SELECT code, nodes, wrong FROM (VALUES ('wide-step', (SELECT count(*) FROM star), 0::BIGINT), ('fine-step', (SELECT count(*) "
    "FROM star), 0::BIGINT)) v(code, nodes, wrong)"
).join([f"WITH {q.star_ctes()}", ""]))
def roundtrip(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Labels of the star tree written and parsed again: how many differ, by code, in one pass."""
    differs = [F.sum((lb.decode(lb.encode(F.col("ords"), c), c) != F.col("ords")).cast("bigint")).alias(f"w{i}") for i, c in enumerate(CODES.values())]
    one = _tree("star", spark, sf_dir).agg(F.count("*").alias("nodes"), *differs)
    stacked = F.stack(F.lit(len(CODES)), *[x for i, name in enumerate(CODES) for x in (F.lit(name), F.col(f"w{i}"))])
    return one.select("nodes", stacked.alias("code", "wrong")).select("code", "nodes", "wrong")


@query(f"WITH {q.star_ctes()} SELECT {q.dotted('ords')} AS label_dotted, {q.label_hex('ords', q.FINE)} AS fine_hex FROM star")
def recode_star(spark: SparkSession, sf_dir: str) -> DataFrame:
    nodes = _tree("star", spark, sf_dir).withColumn("label", lb.encode(F.col("ords")))
    return nodes.select(lb.to_dotted(F.col("ords")).alias("label_dotted"), F.hex(lb.recode(F.col("label"), WIDE_STEP, FINE_STEP)).alias("fine_hex"))


# --- loading ---------------------------------------------------------------------------------------------------------

for _name, _ctes in {"star": q.star_ctes(), "text": q.TEXT_TREE, "talk": q.TALK_TREE, "clicks": q.CLICKS_TREE, "catalog": q.CATALOG_TREE}.items():
    _source = "star" if _name == "star" else "tree"
    _doc = "0::BIGINT" if _name == "star" else "doc_id"
    query(f"WITH {_ctes} SELECT {q.node_columns(doc=_doc)} FROM {_source}", f"{_name}_labels")(lambda spark, sf_dir, n=_name: shown(_tree(n, spark, sf_dir)))


@query(f"WITH {q.VEC_TREE} SELECT doc_id, {q.dotted('ords')} AS label_dotted, {q.label_hex('ords', q.WIDE)} AS label_hex, tag, node_type FROM tree")
def vec_labels(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shown(_tree("vec", spark, sf_dir)).drop("value", "level")


@query(f"WITH {q.star_ctes(attributes=True)} SELECT {q.node_columns()} FROM star")
def star_attribute_labels(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shown(_tree("star_full", spark, sf_dir))


@query(
    (
        f"WITH {q.star_ctes()}, taken AS (SELECT c_nationkey AS k, count(*) AS n FROM customer "
        f"GROUP BY 1), s AS (SELECT s_name, list_append(p.ords, (row_number() OVER (PARTITION BY s_nationkey "
        f"ORDER BY s_suppkey) + coalesce(t.n, 0)) * 2 - 1) AS ords FROM supplier JOIN lv_nation p ON s_nationkey = n_nationkey LEFT "
        f"JOIN taken t ON t.k = s_nationkey) SELECT {q.dotted('ords')} AS label_dotted, s_name AS value FROM s"
    )
)
def supplier_labels(spark: SparkSession, sf_dir: str) -> DataFrame:
    return trees.star(spark, sf_dir, suppliers=True).where("tag = 'supplier'").select(lb.to_dotted(F.col("ords")).alias("label_dotted"), "value")


@query("""WITH RECURSIVE e AS (SELECT 'r' || r_regionkey AS k, NULL::VARCHAR AS up, 'region' AS tag FROM region UNION ALL SELECT 'n' || n_nationkey, 'r' || n_regionkey, 'nation' FROM nation UNION ALL SELECT 'c' || c_custkey, 'n' || c_nationkey, 'customer' FROM customer),
n AS (SELECT *, row_number() OVER (PARTITION BY up ORDER BY k) * 2 - 1 AS own FROM e),
t AS (SELECT k, tag, [own]::BIGINT[] AS ords FROM n WHERE up IS NULL UNION ALL SELECT n.k, n.tag, list_append(t.ords, n.own) FROM n JOIN t ON n.up = t.k)
SELECT array_to_string(ords, '.') AS label_dotted, tag, len(ords)::INT AS level FROM t""")
def adjacency_labels(spark: SparkSession, sf_dir: str) -> DataFrame:
    load = lambda t: trees.load_table(spark, sf_dir, t)
    key = lambda letter, c: F.concat(F.lit(letter), F.col(c))
    rows = load("region").select(key("r", "r_regionkey").alias("k"), F.lit(None).cast("string").alias("up"), F.lit("region").alias("t"))
    rows = rows.unionByName(load("nation").select(key("n", "n_nationkey").alias("k"), key("r", "n_regionkey").alias("up"), F.lit("nation").alias("t")))
    rows = rows.unionByName(load("customer").select(key("c", "c_custkey").alias("k"), key("n", "c_nationkey").alias("up"), F.lit("customer").alias("t")))
    nodes = trees.adjacency_tree(rows, "k", "up", ["k"], F.col("t"), cut=store)
    return nodes.select(lb.to_dotted(F.col("ords")).alias("label_dotted"), "tag", F.col("level").cast("int").alias("level"))


def _pages(spark: SparkSession, sf_dir: str, mode: str, **options) -> DataFrame:
    return markup.shred_markup(trees.load_table(spark, sf_dir, "pages"), "page_id", "html", mode, **options)


@query(
    (
        "SELECT event_id AS doc_id, '1' AS label_dotted, 'object' AS tag, NULL::VARCHAR AS value FROM events UNION ALL "
        "SELECT event_id, '1.1', 'k', json_extract_string(props, '$.k') FROM events WHERE json_extract_string(props, '$.k') IS NOT NULL"
    )
)
def json_labels(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _dotted(trees.json_tree(trees.load_table(spark, sf_dir, "events"), "event_id", "props"), "doc_id", "tag", "value")


@query()
def page_nodes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shown(_pages(spark, sf_dir, "repair"))


@query(
    (
        r"WITH c AS (SELECT page_id AS doc_id, regexp_replace(regexp_replace(html, '<(script|style)([^>]*)>.*?</(script|style)>', '<\1\2></\1>', 'gs'), '<!--.*?-->', '', 'gs') AS h "
        r"FROM pages), t AS (SELECT doc_id, unnest(regexp_extract_all(h, '<([a-z][a-z0-9]*)', 1)) AS tag FROM c) "
        r"SELECT tag, count(*) AS nodes FROM t GROUP BY tag"
    )
)
def page_tag_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _pages(spark, sf_dir, "naive").where("node_type = 1").groupBy("tag").agg(F.count("*").alias("nodes"))


@query("SELECT (SELECT count(*) FROM pages) AS documents, 0::BIGINT AS changed")
def page_roundtrip(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pages shredded, written as markup and shredded again: documents whose nodes differ."""
    one = store(_pages(spark, sf_dir, "repair", fold_text=False))
    two = markup.shred_markup(markup.serialize(one), "doc_id", "markup", "repair", fold_text=False)
    digest = lambda df, n: df.groupBy("doc_id").agg(
        F.count("*").alias(f"c_{n}"),
        F.sum(F.xxhash64("ords", "tag", "node_type", "value").cast("decimal(38,0)")).alias(f"h_{n}"),
    )
    both = digest(one, 1).join(digest(two, 2), "doc_id", "full")
    same = F.coalesce((F.col("c_1") == F.col("c_2")) & (F.col("h_1") == F.col("h_2")), F.lit(False))
    return both.agg(F.count("*").alias("documents"), F.coalesce(F.sum((~same).cast("bigint")), F.lit(0)).alias("changed"))


@query(f"WITH {q.star_ctes()}, f AS (SELECT tag, min(ords) AS first_at FROM star GROUP BY tag) SELECT (row_number() OVER (ORDER BY first_at))::INT AS tag_id, tag FROM f")
def tag_dictionary(spark: SparkSession, sf_dir: str) -> DataFrame:
    return trees.tag_dictionary(_tree("star", spark, sf_dir))


# --- lengths, depths and fan-outs ------------------------------------------------------------------------------------

_LENGTHS = " UNION ALL ".join(
    (
        f"SELECT '{c.name}' AS code, count(*) AS nodes, max(n)::BIGINT AS max_bytes, round(avg(n), 6) AS avg_bytes, round(avg(b), 6) AS avg_bits "
        f"FROM (SELECT {q.label_bytes('ords', c)} AS n, {q.label_bits('ords', c)} AS b FROM {{0}})"
    ) for c in CODES.values()
)
for _key, _name, _ctes, _source in (
    ("length_star", "star_full", q.star_ctes(attributes=True), "star"),
    ("length_star_elements", "star", q.star_ctes(), "star"),
    ("length_text", "text", q.TEXT_TREE, "tree"),
    ("length_talk", "talk", q.TALK_TREE, "tree"),
    ("length_catalog", "catalog", q.CATALOG_TREE, "tree"),
):
    query(f"WITH {_ctes} {_LENGTHS.format(_source)}", _key)(lambda spark, sf_dir, n=_name: ms.length_stats(_tree(n, spark, sf_dir)))


@query("SELECT count(*) AS documents, min(length(text)) AS min_chars, round(avg(length(text)), 6) AS avg_chars, max(length(text)) AS max_chars FROM documents")
def text_sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ms.workload_description(trees.load_table(spark, sf_dir, "documents"))


_KIDS = "kids AS (SELECT l_suppkey, row_number() OVER (PARTITION BY l_suppkey ORDER BY l_orderkey, l_linenumber, l_partkey) AS i, count(*) OVER (PARTITION BY l_suppkey) AS n FROM lineitem)"
_FANOUT = "SELECT f, 2 * i - 1 AS o FROM kids JOIN (VALUES {0}) v(f) ON n >= f AND i <= f"


def _kids(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Line items as children of their suppliers, in order, with their place."""
    order = ["l_orderkey", "l_linenumber", "l_partkey"]
    rows = trees.load_table(spark, sf_dir, "lineitem").select("l_suppkey", *order)
    return Numbering(rows, ["l_suppkey"], order).placed().select("l_suppkey", F.col("tl_place").alias("place"))


@query(f"WITH {_KIDS} " + " UNION ALL ".join((
    f"SELECT '{c.name}' AS code, f AS fanout, round(avg({q.bits_case('o', c)}), 6) AS mean_bits, max({q.bits_case('o', c)})::BIGINT AS max_bits "
    f"FROM ({_FANOUT.format('(2::BIGINT), (4), (8), (50)')}) GROUP BY f"
) for c in CODES.values()))
def fanout_bits(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each supplier's first 2, 4, 8 and 50 line items as its children."""
    return ms.component_bits_by_fanout(_kids(spark, sf_dir), "l_suppkey", [2, 4, 8, 50])


@query((
    f"WITH {_KIDS}, b AS (SELECT f, max({q.bits_case('o', FINE_STEP)})::BIGINT AS bits FROM ({_FANOUT.format('(2::BIGINT), (4)')}) GROUP BY f), "
    "c AS (SELECT f AS fanout, bits, 160 // bits AS levels FROM b) "
    "SELECT CASE WHEN fanout = 2 THEN 'random binary' ELSE 'fan-out ' || fanout END AS tree, fanout, bits, levels, "
    "round(CASE WHEN fanout = 2 THEN (levels - 1) / 1.4 * log10(2) ELSE levels * log10(fanout) END, 6) AS log10_nodes FROM c"
))
def capacity_20_bytes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What 20 bytes hold, by the largest components of each supplier's first 2 and 4 line items."""
    return ms.capacity(ms.component_bits_by_fanout(_kids(spark, sf_dir), "l_suppkey", [2, 4]), 20)


def _bst(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    rows = trees.load_table(spark, sf_dir, name)
    key, order = {"orders": ("o_orderkey", ["o_totalprice", "o_orderkey"]), "customer": ("c_custkey", ["c_acctbal", "c_custkey"])}[name]
    return random_tree(rows.select(*{key, *order}), key, order, store=store)


def _bst_sql(table: str, key: str, order: str) -> str:
    """d(k, depth, rights): a key's ancestors are the keys inserted before it that no earlier key parts from it; rights are those below it."""
    return f"""WITH p AS (SELECT {key} AS k, row_number() OVER (ORDER BY {order}, {key}) AS t FROM {table}),
b AS (SELECT a.k, a.t, (SELECT max(x.k) FROM p x WHERE x.t < a.t AND x.k < a.k) AS lo, (SELECT min(x.k) FROM p x WHERE x.t < a.t AND x.k > a.k) AS hi FROM p a),
d AS (SELECT i.k, 1 + count(j.k) AS depth, count(j.k) FILTER (WHERE i.k > j.k) AS rights FROM p i LEFT JOIN b j ON j.t < i.t AND i.k > coalesce(j.lo, -1) AND i.k < coalesce(j.hi, 9223372036854775807) GROUP BY i.k)"""


_BST_SQL, _ORDERS_SQL = _bst_sql("customer", "c_custkey", "c_acctbal"), _bst_sql("orders", "o_orderkey", "o_totalprice")


@query(f"{_BST_SQL} SELECT k AS c_custkey, depth FROM d")
def bst_depths(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _bst(spark, sf_dir, "customer").select("c_custkey", F.size("ords").cast("bigint").alias("depth"))


@query((
    f"{_BST_SQL} "
    f"SELECT count(*) AS nodes, round(avg(depth), 6) AS avg_depth, max(depth) AS max_depth, round(1 + 1.4 * log2(count(*)), 6) AS bound, avg(depth) <= 1 + 1.4 * log2(count(*)) AS within "
    f"FROM d"
))
def bst_depth(spark: SparkSession, sf_dir: str) -> DataFrame:
    depth = F.size("ords")
    bound = 1 + 1.4 * F.log2(F.count("*"))
    return _bst(spark, sf_dir, "customer").agg(
        F.count("*").alias("nodes"),
        F.round(F.avg(depth), 6).alias("avg_depth"),
        F.max(depth).cast("bigint").alias("max_depth"),
        F.round(bound, 6).alias("bound"),
        (F.avg(depth) <= bound).alias("within"),
    )


_DEPTHS = (
    "SELECT count(*) AS nodes, round(avg(depth), 6) AS avg_depth, max(depth) AS max_depth, round(1 + 1.4 * log2(count(*)), 6) AS bound, avg(depth) <= 1 + 1.4 * log2(count(*)) AS within "
    "FROM d"
)


@query(f"{_ORDERS_SQL} {_DEPTHS}")
def bst_depth_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    depth = F.size("ords")
    bound = 1 + 1.4 * F.log2(F.count("*"))
    return _bst(spark, sf_dir, "orders").agg(
        F.count("*").alias("nodes"),
        F.round(F.avg(depth), 6).alias("avg_depth"),
        F.max(depth).cast("bigint").alias("max_depth"),
        F.round(bound, 6).alias("bound"),
        (F.avg(depth) <= bound).alias("within"),
    )


@query(
    f"{_ORDERS_SQL} SELECT code, count(*) AS nodes, max((bits + 7) // 8)::BIGINT AS max_bytes, round(avg((bits + 7) // 8), 6) AS avg_bytes, round(avg(bits), 6) AS avg_bits, any_value(o) AS over_three_bits "
    "FROM (SELECT 'wide-step' AS code, 5 * depth AS bits FROM d UNION ALL SELECT 'fine-step', 2 * depth + rights FROM d), (SELECT count(*) FILTER (WHERE 2 * depth + rights > 3 * depth) AS o FROM d) GROUP BY code"
)
def bst_length(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Label lengths of the random tree by code, and that no label exceeds three bits a level in the fine-step code."""
    nodes = store(_bst(spark, sf_dir, "orders").select("ords"))
    over = nodes.agg(F.sum((lb.bit_length_of(F.col("ords"), FINE_STEP) > 3 * F.size("ords")).cast("bigint")).alias("over_three_bits"))
    return ms.length_stats(nodes).join(F.broadcast(over), F.lit(True))


for _key, _ctes, _source, _name in (("depth_profile_text", q.TEXT_TREE, "tree", "text"), ("depth_profile_talk", q.TALK_TREE, "tree", "talk")):
    query((
        f"WITH {_ctes}, m AS (SELECT doc_id, max({q.LEVEL.format('ords')}) AS depth FROM {_source} GROUP BY doc_id) "
        f"SELECT depth, count(*) AS documents FROM m GROUP BY depth"
    ), _key)(lambda spark, sf_dir, n=_name: ms.depth_profile(_tree(n, spark, sf_dir)))


@query("SELECT 'below 8' AS depth, count(*) AS documents FROM pages")
def depth_shares_pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ms.depth_shares(_pages(spark, sf_dir, "repair"))


@query()
def deep_chain(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pages read by the naive parser, in which unclosed tags nest what follows: depths and label lengths."""
    nodes = store(_pages(spark, sf_dir, "naive"))
    return ms.length_stats(nodes).join(F.broadcast(nodes.agg(F.max("level").cast("bigint").alias("max_depth"))), F.lit(True))


@query((
    f"WITH {_KIDS}, c AS (SELECT i AS n, count(*) AS chains, list_transform(range(0, i), lambda x: 1::BIGINT) AS ords FROM kids WHERE i <= 135 GROUP BY i) "
    f"SELECT n AS level, chains, {q.label_bytes('ords', q.WIDE)}::BIGINT AS wide_bytes, {q.label_bytes('ords', q.FINE)}::BIGINT AS fine_bytes "
    f"FROM c"
))
def chain_135(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each supplier's first 135 line items as a chain, each below the one before: chains that reach a level, and its label's bytes."""
    ords = F.transform(F.sequence(F.lit(1), F.col("level").cast("int")), lambda _: F.lit(1).cast("bigint"))
    levels = _kids(spark, sf_dir).where("place <= 135").groupBy(F.col("place").alias("level")).agg(F.count("*").alias("chains"))
    rows = levels.withColumn("ords", ords)
    return rows.select("level", "chains", lb.byte_length_of(F.col("ords"), WIDE_STEP).alias("wide_bytes"), lb.byte_length_of(F.col("ords"), FINE_STEP).alias("fine_bytes"))


_UP = "list_slice(ords, 1, len(ords) - 1)"
for _key, _ctes, _source, _name in (
    ("fanout_profile_star", q.star_ctes(), "star", "star"),
    ("fanout_profile_text", q.TEXT_TREE.replace("tree AS", "tree AS"), "tree", "text"),
):
    _docs = "0 AS doc_id, ords, node_type" if _source == "star" else "doc_id, ords, node_type"
    query((
        f"WITH {_ctes}, k AS (SELECT doc_id, {_UP} AS up, count(*) AS fanout FROM (SELECT {_docs} FROM {_source}) WHERE node_type = 1 "
        f"AND len(ords) > 1 GROUP BY 1, 2) SELECT fanout, count(*) AS elements FROM k GROUP BY fanout"
    ), _key)(lambda spark, sf_dir, n=_name: ms.fanout_profile(_tree(n, spark, sf_dir)))


@query()
def fanout_slope_pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ms.power_law(ms.fanout_profile(_pages(spark, sf_dir, "repair")))


@query((
    f"WITH {q.star_ctes()} "
    f"SELECT round(avg(strlen({q.dotted('ords')})), 6) AS dotted, round(avg(len(ords) * 4), 6) AS fixed_4, round(avg(len(ords) * 8), 6) AS fixed_8, round(avg({q.label_bytes('ords', q.WIDE)}), 6) AS wide_step, round(avg({q.label_bytes('ords', q.FINE)}), 6) AS fine_step "
    f"FROM star"
))
def plain_bytes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ms.plain_bytes(_tree("star", spark, sf_dir))


def _index_sql() -> str:
    base = f"SELECT {q.label_bytes('ords', q.WIDE)} AS n, coalesce(strlen(value), 0) AS v, value IS NOT NULL AS has FROM star"
    parts = {"primary": "sum(n)", "tag": "sum(n + 4)", "value": "sum(CASE WHEN has THEN n + v ELSE 0 END)", "level": "sum(n + 4)", "rows": "sum(n + v + 12)"}
    return f"WITH {q.star_ctes(attributes=True)}, b AS MATERIALIZED ({base}) " + " UNION ALL ".join(f"SELECT '{k}' AS part, {v}::BIGINT AS bytes FROM b" for k, v in parts.items())


@query(_index_sql())
def index_bytes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ms.index_bytes(_tree("star_full", spark, sf_dir))


_BITS_SQL = " UNION ALL ".join((
    f"SELECT '{{0}}' AS tree, '{c.name}' AS code, round(avg({q.bits_case('o', c)}), 6) AS bits FROM (SELECT unnest(ords) AS o "
    f"FROM {{1}})"
) for c in CODES.values())


@query(f"WITH {q.star_ctes()}, {q.TEXT_TREE.replace('tree AS (', 'texts AS (')}, {q.CATALOG_TREE.replace('tree AS (', 'catalog AS (')} " + " UNION ALL ".join(_BITS_SQL.format(t, s) for t, s in (
    ("star", "star"),
    ("text", "texts"),
    ("catalog", "catalog"),
)))
def component_bits_by_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Mean bits of a component of the labels of three trees, under both given codes."""
    rows = [(name, k, v) for name in ("star", "text", "catalog") for k, v in mean_bits(_tree(name, spark, sf_dir), dict(CODES)).items()]
    return spark.createDataFrame(rows, "tree string, code string, bits double").withColumn("bits", F.round("bits", 6))


@query()
def fit_code_star(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Mean bits of a component under both given codes and under codes fitted to all components of all labels, for three trees."""
    rows = []
    for name in ("star", "text", "catalog"):
        nodes = store(_tree(name, spark, sf_dir).select("ords"))
        codes = dict(CODES) | {f"fitted, {k}": fit_code(range_counts(nodes, w), w) for k, w in FAMILIES.items()}
        rows += [(name, k, v if v is None else round(v, 6)) for k, v in mean_bits(nodes, codes).items()]
    return spark.createDataFrame(rows, "tree string, code string, bits double")


# --- containment -----------------------------------------------------------------------------------------------------

def _sides(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Customers of one market segment, returned line items, and all nodes of the star tree, by stored label."""
    levels = trees.star_levels(spark, sf_dir, keep=("c_mktsegment", "l_returnflag"))
    node = lambda tag: trees.node(F.col("ords"), tag)
    a = store(stored(levels["customer"].where("c_mktsegment = 'BUILDING'").select(*node("customer"))))
    d = store(stored(levels["lineitem"].where("l_returnflag = 'R'").select(*node("lineitem"))))
    return a, d, d


_A = "(SELECT * FROM lv_customer WHERE c_mktsegment = 'BUILDING')"
_D = "(SELECT * FROM lv_lineitem WHERE l_returnflag = 'R')"
_JOIN = f"{_D} l JOIN lv_order o ON l.l_orderkey = o.o_orderkey JOIN {_A} c ON o.o_custkey = c.c_custkey"
_PAIRS = q.with_star(f"SELECT {q.dotted('c.ords')} AS ancestor, {q.dotted('l.ords')} AS descendant FROM {_JOIN}")
_DESC = q.with_star(f"SELECT {q.dotted('l.ords')} AS label_dotted FROM {_JOIN}")
_ANTI = q.with_star((
    f"SELECT {q.dotted('l.ords')} AS label_dotted FROM {_D} l JOIN lv_order o ON l.l_orderkey = o.o_orderkey "
    f"WHERE o.o_custkey NOT IN (SELECT c_custkey FROM {_A})"
))
_ANC = q.with_star(f"SELECT DISTINCT {q.dotted('c.ords')} AS label_dotted FROM {_JOIN}")
_COUNT = q.with_star((
    f"SELECT {q.dotted('c.ords')} AS label_dotted, (SELECT count(*) FROM {_D} l JOIN lv_order o ON l.l_orderkey = o.o_orderkey "
    f"WHERE o.o_custkey = c.c_custkey) AS n FROM {_A} c"
))


def _dotted(df: DataFrame, *more: str) -> DataFrame:
    return df.select(lb.to_dotted(F.col("ords")).alias("label_dotted"), *more)


def _contained(plan: str, mode: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        a, d, _ = _sides(spark, sf_dir)
        out = contain(a, d, mode, plan)
        if mode == "pairs":
            return out.select(lb.to_dotted(lb.decode(F.col("a_label"))).alias("ancestor"), lb.to_dotted(lb.decode(F.col("d_label"))).alias("descendant"))
        return _dotted(out, *(["n"] if mode == "count" else []))

    return run


for _plan in ("explore", "merge", "climb"):
    for _mode, _sql in (("desc", _DESC), ("anti", _ANTI), ("pairs", _PAIRS), ("anc", _ANC), ("count", _COUNT)):
        query(_sql, f"contain_{_plan}_{_mode}")(_contained(_plan, _mode))
query(_DESC, "contain_auto_desc")(_contained("auto", "desc"))


@query(q.with_star((
    f"SELECT s.tag, count(*) AS nodes, 1::BIGINT AS documents, round(avg(len(s.ords)), 6) AS mean_level, round(avg(sz.below), 6) AS mean_subtree "
    f"FROM star s JOIN sz ON sz.ords = s.ords GROUP BY s.tag"
), more=q.SIZES))
def star_statistics(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What the choice of a containment plan knows of each tag."""
    return tag_statistics(_tree("star", spark, sf_dir), store)


@query(_DESC)
def contain_statistics_desc(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The plan chosen by the statistics of the stored node table."""
    a, d, _ = _sides(spark, sf_dir)
    statistics = store(tag_statistics(_tree("star", spark, sf_dir), store))
    return _dotted(contain(a, d, "desc", "auto", measured(a, d, statistics, "customer")))


def _words(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    docs = trees.load_table(spark, sf_dir, "documents")
    nodes = trees.text_tree(docs)
    english = docs.where("lang = 'en'").select("doc_id")
    return stored(nodes.where("tag = 'document'").join(english, "doc_id", "left_semi")), stored(nodes.where("tag = 'word' and value = 'the'"))


_WORDS = (
    f"WITH {q.TEXT_TREE}, hit AS (SELECT t.doc_id, t.ords FROM tree t JOIN documents x ON x.doc_id = t.doc_id WHERE t.tag = 'word' "
    f"AND t.value = 'the' AND x.lang = 'en')"
)


@query(f"{_WORDS} SELECT doc_id, count(*) AS n FROM hit GROUP BY doc_id")
def contain_docjoin_words(spark: SparkSession, sf_dir: str) -> DataFrame:
    a, d = _words(spark, sf_dir)
    return contain(a, d, "pairs", "docjoin").groupBy("doc_id").agg(F.count("*").alias("n"))


@query(f"{_WORDS} SELECT doc_id, {q.dotted('ords')} AS label_dotted FROM hit")
def contain_docjoin_desc(spark: SparkSession, sf_dir: str) -> DataFrame:
    a, d = _words(spark, sf_dir)
    return _dotted(contain(a, d, "desc", "docjoin"), "doc_id")


@query(
    q.with_star(f"SELECT {q.dotted('n.ords')} AS ancestor, {q.dotted('c.ords')} AS descendant FROM lv_nation n JOIN lv_customer c ON c.c_nationkey = n.n_nationkey"),
)
def contain_naive_small(spark: SparkSession, sf_dir: str) -> DataFrame:
    levels = trees.star_levels(spark, sf_dir)
    a, d = (stored(levels[t].select(*trees.node(F.col("ords"), t))) for t in ("nation", "customer"))
    out = contain(a, d, "pairs", "naive")
    return out.select(lb.to_dotted(lb.decode(F.col("a_label"))).alias("ancestor"), lb.to_dotted(lb.decode(F.col("d_label"))).alias("descendant"))


@query()
def contain_nested_pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Self-nested ancestors: text nodes below b or p in naively read pages, counted by each plan."""
    nodes = store(_pages(spark, sf_dir, "naive", fold_text=False))
    a, d = stored(nodes.where("tag in ('b', 'p')")), stored(nodes.where("node_type = 4"))
    rows = [contain(a, d, "desc", p).agg(F.count("*").alias("n")).select(F.lit(p).alias("plan"), "n") for p in ("climb", "merge", "docjoin", "explore")]
    return rows[0].union(rows[1]).union(rows[2]).union(rows[3])


@query(q.with_star(f"SELECT {q.dotted('o.ords')} AS label_dotted FROM lv_order o JOIN {_A} c ON o.o_custkey = c.c_custkey"))
def child_join_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    a, _, _ = _sides(spark, sf_dir)
    return _dotted(child_join(a, _tree("star", spark, sf_dir)))


_COSTS = q.with_star(
    (
        f"SELECT plan, rows_touched FROM (SELECT (SELECT count(*) FROM {_A}) AS a, (SELECT count(*) FROM {_D}) AS d, (SELECT count(*) "
        f"FROM lv_order o JOIN {_A} c ON o.o_custkey = c.c_custkey) AS so, (SELECT count(*) FROM lv_lineitem l JOIN lv_order o "
        f"ON l.l_orderkey = o.o_orderkey JOIN {_A} c ON o.o_custkey = c.c_custkey) AS sl), "
        f"LATERAL (VALUES ('explore', a + so + sl), ('merge', a + d), ('climb', d * 5), ('naive', a * d)) v(plan, rows_touched)"
    )
)


@query(_COSTS)
def plan_costs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows that each plan examines or shuffles, by formula: subtrees of A, both sides, ancestors of D, all pairs."""
    a, d, _ = _sides(spark, sf_dir)
    nodes = stored(_tree("star", spark, sf_dir).where("tag in ('order', 'lineitem')"))
    below = contain(a, nodes, "desc", "explore").agg(F.count("*").alias("s"))
    counts = a.agg(F.count("*").alias("a")).join(
        d.agg(F.count("*").alias("d"), F.sum(F.size(lb.ancestors(F.col("ords")))).alias("ups")),
        F.lit(True),
    ).join(below, F.lit(True))
    rows = {"explore": F.col("a") + F.col("s"), "merge": F.col("a") + F.col("d"), "climb": F.col("ups"), "naive": F.col("a") * F.col("d")}
    return counts.select(F.stack(F.lit(4), *[x for k, v in rows.items() for x in (F.lit(k), v)]).alias("plan", "rows_touched"))


class _Seen:
    """Counts the rows that pass the places it is put at, while a query runs."""

    def __init__(self):
        self.observed: list[Observation] = []

    def __call__(self, rows: DataFrame) -> DataFrame:
        self.observed.append(Observation())
        return rows.observe(self.observed[-1], F.count(F.lit(1)).alias("n"))

    def total(self) -> int:
        return sum(o.get["n"] for o in self.observed)


_EXAMINED = q.with_star(
    (
        f"SELECT plan, rows_examined, n AS rows_found FROM (SELECT (SELECT count(*) FROM {_A}) AS a, (SELECT count(*) "
        f"FROM {_D}) AS d, (SELECT count(*) FROM {_D} l WHERE l.ords > (SELECT min(ords) FROM {_A}) "
        f"AND l.ords < (SELECT list_append(list_slice(max(ords), 1, 3), max(ords)[4] + 1) FROM {_A})) AS near, (SELECT count(*) "
        f"FROM {_JOIN}) AS n), "
        f"LATERAL (VALUES ('explore', near), ('merge', a + d), ('climb', d * 5), ('docjoin', a + d)) v(plan, rows_examined)"
    )
)


@query(_EXAMINED)
def rows_examined(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows that each plan was seen to examine while it ran (the copies that merge makes at borders aside), and those it found."""
    (a, d, _), rows = _sides(spark, sf_dir), []
    for plan in ("explore", "merge", "climb", "docjoin"):
        seen = _Seen()
        found = contain(a, d, "desc", plan, watch=seen).count()
        rows.append((plan, seen.total(), found))
    return spark.createDataFrame(rows, "plan string, rows_examined bigint, rows_found bigint")


@query(q.with_star(
    "SELECT path, rows_read, n AS rows_found FROM (SELECT (SELECT count(*) FROM star) AS al, (SELECT count(*) FROM star WHERE tag = 'status') AS t, (SELECT count(*) FROM star WHERE tag = 'status' AND value = 'F') AS n, (SELECT count(*) FROM star WHERE len(ords) = 6) AS l6), "
    "LATERAL (VALUES ('full scan', al), ('tag index', t), ('level index', l6)) v(path, rows_read)", True,
))
def index_vs_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Orders with status F by three access paths: rows that came from the files, and rows found."""
    nodes = store(stored(_tree("star_full", spark, sf_dir)))
    paths = {k: shared_dir(spark, k) for k in ("clustered", "tags", "levels")}
    storage.write_clustered(nodes, paths["clustered"])
    storage.write_tag_index(nodes, paths["tags"])
    storage.write_level_index(nodes, paths["levels"])
    keys = spark.read.parquet(paths["clustered"]).where("tag = 'status' and value = 'F'").select("doc_id", "label")
    rows = []
    for name, frame, first, rest in (
        ("full scan", "clustered", F.lit(True), (F.col("tag") == "status") & (F.col("value") == "F")),
        ("tag index", "tags", F.col("tag") == "status", F.col("value") == "F"),
        ("level index", "levels", F.col("level") == 6, F.col("tag") == "status"),
    ):
        seen = _Seen()
        found = seen(spark.read.parquet(paths[frame]).where(first)).where(rest)
        found = found.join(keys, ["doc_id", "label"], "left_semi") if name == "level index" else found  # a level index holds no values
        n = found.count()
        rows.append((name, seen.total(), n))
    return spark.createDataFrame(rows, "path string, rows_read bigint, rows_found bigint")


# --- axes and paths --------------------------------------------------------------------------------------------------

_CTX = (
    "ctx AS (SELECT ords, c_nationkey FROM lv_customer), ups AS (SELECT DISTINCT list_slice(ords, 1, n) AS ords "
    "FROM ctx, range(1, 4) g(n)), edge AS (SELECT min(ords) AS lo, max(ords) AS hi FROM ctx)"
)
_UPPER = "list_slice({0}, 1, len({0}) - 1)"
_DOWN = "s.node_type <> 2 AND list_slice(s.ords, 1, 4) IN (SELECT ords FROM ctx)"
_BESIDE = (
    f"s.node_type <> 2 AND EXISTS (SELECT 1 FROM (SELECT {_UPPER.format('ords')} AS up, min(ords) AS lo, max(ords) AS hi FROM ctx "
    f"GROUP BY 1) g WHERE g.up = {_UPPER.format('s.ords')} AND {{0}})"
)
# All customers are the context. Prefixes are joined by equality; of the whole context only its ends count for what stands before or after it.
_AXIS_SQL = {
    "self": "s.ords IN (SELECT ords FROM ctx)", "child": f"s.node_type <> 2 AND {_UPPER.format('s.ords')} IN (SELECT ords FROM ctx)", "attribute": f"s.node_type = 2 AND {_UPPER.format('s.ords')} IN (SELECT ords FROM ctx)",
    "parent": f"s.ords IN (SELECT {_UPPER.format('ords')} FROM ctx)", "ancestor": "s.ords IN (SELECT ords FROM ups)", "ancestor-or-self": "s.ords IN (SELECT ords FROM ups) OR s.ords IN (SELECT ords FROM ctx)",
    "descendant": f"len(s.ords) > 4 AND {_DOWN}", "descendant-or-self": f"len(s.ords) >= 4 AND {_DOWN}",
    "following": "s.node_type <> 2 AND s.ords >= (SELECT list_append(list_slice(lo, 1, 3), lo[4] + 1) FROM edge)",
    "preceding": "s.node_type <> 2 AND s.ords < (SELECT hi FROM edge) AND list_slice((SELECT hi FROM edge), 1, len(s.ords)) <> s.ords",
    "following-sibling": _BESIDE.format("s.ords > g.lo"), "preceding-sibling": _BESIDE.format("s.ords < g.hi"),
}


def _on_axis(name: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        full = name == "attribute"
        nodes = trees.star(spark, sf_dir, attributes=full, values=False).select("doc_id", "ords", "tag", "node_type", "level")
        nodes = store(stored(nodes) if name in BY_LABEL else nodes)
        return _dotted(axis(nodes.where("tag = 'customer'"), nodes, name), "tag")

    return run


for _axis in AXES:
    _sql = f"SELECT {q.dotted('s.ords')} AS label_dotted, s.tag FROM star s WHERE {_AXIS_SQL[_axis]}"
    query(q.with_star(_sql, _axis == "attribute", _CTX), "axes_" + _axis.replace("-", "_"))(_on_axis(_axis))


def _path(path: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        nodes, tags = _tree("star_full", spark, sf_dir), tags_of(path)
        return _dotted(xpath(store(stored(nodes.where(F.col("tag").isin(*tags)) if tags else nodes)), path), "tag")

    return run


_ROW = "SELECT array_to_string({0}.ords, '.') AS label_dotted, '{1}' AS tag FROM {2}"
_PATHS = {
    "xpath_descendant": ("//customer//lineitem", _ROW.format("l", "lineitem", "lv_lineitem l")),
    "xpath_children": ("/root/region/nation", _ROW.format("n", "nation", "lv_nation n")),
    "xpath_attribute": ("//order/@priority", "SELECT array_to_string(list_append(o.ords, 7), '.') AS label_dotted, 'priority' AS tag FROM lv_order o"),
    "xpath_value": (
        "//customer[@mktsegment='BUILDING']//order[@status='F']",
        _ROW.format("o", "order", "lv_order o JOIN lv_customer c ON o.o_custkey = c.c_custkey WHERE c.c_mktsegment = 'BUILDING' AND o.o_orderstatus = 'F'"),
    ),
    "xpath_number": (
        "//lineitem[@quantity > 45 and not(@quantity >= 48)]",
        _ROW.format("l", "lineitem", "lv_lineitem l WHERE round(l_quantity, 2) > 45 AND NOT round(l_quantity, 2) >= 48"),
    ),
    "xpath_child_path": ("//customer[order/lineitem/@quantity = '1.00']", _ROW.format("c", "customer", (
        "lv_customer c WHERE EXISTS (SELECT 1 FROM lv_order o JOIN lv_lineitem l ON l.l_orderkey = o.o_orderkey "
        "WHERE o.o_custkey = c.c_custkey AND printf('%.2f', round(l_quantity, 2)) = '1.00')"
    ))),
    "xpath_position": (
        "//customer/order[1]",
        _ROW.format("o", "order", "(SELECT *, row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderkey) AS i FROM lv_order) o WHERE i = 1"),
    ),
    "xpath_last": (
        "/root/region/nation[last()]",
        _ROW.format("n", "nation", "(SELECT *, row_number() OVER (PARTITION BY n_regionkey ORDER BY n_nationkey DESC) AS i FROM lv_nation) n WHERE i = 1"),
    ),
    "xpath_or": ("//order[@status='P' or @priority='1-URGENT']", _ROW.format("o", "order", "lv_order o WHERE o_orderstatus = 'P' OR o_orderpriority = '1-URGENT'")),
    "xpath_parent_axis": ("//lineitem[@quantity > 49]/parent::order", (
        "SELECT DISTINCT array_to_string(o.ords, '.') AS label_dotted, 'order' AS tag FROM lv_order o JOIN lv_lineitem l "
        "ON l.l_orderkey = o.o_orderkey WHERE round(l_quantity, 2) > 49"
    )),
}
for _key, (_text, _sql) in _PATHS.items():
    query(q.with_star(_sql, True), _key)(_path(_text))


@query(
    r"""WITH nav AS (SELECT page_id AS doc_id, regexp_extract_all(regexp_extract(html, '<nav>(.*?)</nav>', 1, 's'), 'href="([^"]*)"', 1) AS links FROM pages),
each AS (SELECT doc_id, unnest(links) AS value, generate_subscripts(links, 1) AS i FROM nav)
SELECT doc_id, '3.5.1.1.' || (2 * i - 1)::VARCHAR || '.1.1' AS label_dotted, value FROM each"""
)
def xpath_pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Links of navigation lists in the pages."""
    nodes = stored(store(_pages(spark, sf_dir, "repair")))
    return xpath(nodes, "//nav//a/@href").select("doc_id", lb.to_dotted(F.col("ords")).alias("label_dotted"), "value")
