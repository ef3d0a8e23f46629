"""Subtrees, edits, flat labels, baselines, streams and the operators around them, as named queries."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..baselines import schemes
from ..functions import label as lb
from ..operators import edit, flat, storage
from ..operators.joins import contain, stored
from ..sources import trees
from ..functions.codes import CODES
from ..shared import shared_dir
from ..shared import written as store
from ..streaming.edits import event_stream, late_labels
from . import measures as ms
from . import sql as q
from .queries import _dotted, _tree, query


# --- subtrees and storage --------------------------------------------------------------------------------------------

@query(q.with_star((
    f"SELECT {q.dotted('n.ords')} AS label_dotted, count(*) AS n FROM lv_nation n JOIN lv_customer c ON c.c_nationkey = n.n_nationkey "
    f"JOIN (SELECT c_custkey AS k FROM lv_customer UNION ALL SELECT o_custkey FROM lv_order UNION ALL SELECT o_custkey "
    f"FROM lv_lineitem l JOIN lv_order o ON l.l_orderkey = o.o_orderkey) x ON x.k = c.c_custkey GROUP BY 1"
)))
def subtree_count(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Descendants of every nation, as a difference of two running counts."""
    nodes = store(stored(_tree("star", spark, sf_dir).select("doc_id", "ords", "tag")))
    return _dotted(contain(nodes.where("tag = 'nation'"), nodes.drop("tag"), "count", "merge"), "n")


@query(q.with_star(f"SELECT {q.dotted('s.ords')} AS label_dotted, s.tag FROM star s WHERE len(s.ords) > 3 AND list_slice(s.ords, 1, 3) = [1, 3, 3]"))
def subtree_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One nation's subtree from a clustered node table: two comparisons that reach the scan."""
    path = shared_dir(spark, "clustered")
    storage.write_clustered(stored(_tree("star", spark, sf_dir)), path)
    code = lb.WIDE_STEP
    return _dotted(storage.descendants(spark.read.parquet(path), code.to_bytes([1, 3, 3]), code.to_bytes([1, 3, 4])), "tag")


@query(q.with_star((
    f"SELECT {q.label_hex('s.ords', q.WIDE)} AS root, sz.below + 1 AS nodes, true AS together FROM star s JOIN sz ON sz.ords = s.ords "
    f"WHERE s.tag IN ('nation', 'customer')"
), more=q.SIZES))
def clustering(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Of 16 clustered files, whether each nation's and customer's subtree lies in no more than its size needs, and one more at either end."""
    path = shared_dir(spark, "clustered")
    nodes = store(stored(_tree("star", spark, sf_dir)))
    storage.write_clustered(nodes, path, 16)
    found = storage.clustering(spark.read.parquet(path), nodes.where("tag in ('nation', 'customer')"))
    size = F.lit(nodes.count() / 16 / 2)  # range partitions come from a sample: half an even share at least
    return found.select(F.hex("root").alias("root"), "nodes", (F.col("files") <= F.col("nodes") / size + 2).alias("together"))


@query(f"WITH {q.star_ctes(attributes=True)} SELECT tag, count(*) AS nodes FROM star WHERE tag IN ('customer', 'order', 'status') GROUP BY tag")
def tag_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = shared_dir(spark, "tags")
    storage.write_tag_index(stored(_tree("star_full", spark, sf_dir)), path)
    return spark.read.parquet(path).where(F.col("tag").isin("customer", "order", "status")).groupBy(F.col("tag").cast("string").alias("tag")).agg(F.count("*").alias("nodes"))


@query(f"WITH {q.star_ctes(attributes=True)} SELECT {q.label_hex('ords', q.WIDE)} AS label_hex FROM star WHERE value = '1-URGENT'")
def value_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = shared_dir(spark, "values")
    storage.write_value_index(stored(_tree("star_full", spark, sf_dir)), path)
    return spark.read.parquet(path).where("value = '1-URGENT'").select(F.hex("label").alias("label_hex"))


@query(f"WITH {q.star_ctes()} SELECT {q.LEVEL.format('ords')}::INT AS level, count(*) AS nodes FROM star GROUP BY 1")
def level_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = shared_dir(spark, "levels")
    storage.write_level_index(stored(_tree("star", spark, sf_dir)), path)
    return spark.read.parquet(path).groupBy(F.col("level").cast("int").alias("level")).agg(F.count("*").alias("nodes"))


# --- insertion -------------------------------------------------------------------------------------------------------

def _parents(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    levels = trees.star_levels(spark, sf_dir)
    return levels["customer"].select(*trees.node(F.col("ords"), "customer")), trees.star(spark, sf_dir, levels=levels)


_KIDS = "kids AS (SELECT c.ords AS up, max(o.own) AS hi, min(o.own) AS lo FROM lv_customer c LEFT JOIN lv_order o ON o.o_custkey = c.c_custkey GROUP BY c.ords)"


def _ends(at: str, k: int):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        parents, nodes = _parents(spark, sf_dir)
        return _dotted(edit.insert_ends(nodes, parents, at, k), "seq")

    return run


query(
    q.with_star(f"SELECT {q.dotted('list_append(up, coalesce(hi + 2, 1))')} AS label_dotted, 0::BIGINT AS seq FROM kids", more=_KIDS),
    "insert_last",
)(_ends("last", 1))
query(
    q.with_star(f"SELECT {q.dotted('list_append(up, coalesce(lo - 2, 1))')} AS label_dotted, 0::BIGINT AS seq FROM kids", more=_KIDS),
    "insert_first",
)(_ends("first", 1))
query(q.with_star((
    "SELECT array_to_string(list_append(up, CASE WHEN lo IS NULL THEN s * 2 + 1 "
    "ELSE lo - 6 + 2 * s END), '.') AS label_dotted, s::BIGINT AS seq FROM kids, range(0, 3) r(s)"
), more=_KIDS), "insert_first_3")(_ends("first", 3))


def _gaps(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Between the first and second order of every customer that has two."""
    orders = trees.star_levels(spark, sf_dir, down_to="order")["order"].select(F.lit(0).cast("bigint").alias("doc_id"), lb.parent(F.col("ords")).alias("up"), "ords")
    ranked = orders.withColumn("i", F.row_number().over(Window.partitionBy("up").orderBy("ords"))).where("i <= 2")
    return ranked.groupBy("doc_id", "up").agg(F.min("ords").alias("left"), F.max("ords").alias("right"), F.count("*").alias("n")).where("n = 2").drop("n")


_TWO = "two AS (SELECT c.ords AS up FROM lv_customer c JOIN lv_order o ON o.o_custkey = c.c_custkey GROUP BY c.ords HAVING count(*) >= 2)"


@query(q.with_star("SELECT array_to_string(list_concat(up, [2, 1]), '.') AS label_dotted, 0::BIGINT AS seq FROM two", more=_TWO))
def insert_between(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _dotted(edit.insert_between(_gaps(spark, sf_dir)), "seq")


@query(q.with_star("SELECT array_to_string(list_concat(up, [2, s * 2 + 1]), '.') AS label_dotted, s::BIGINT AS seq FROM two, range(0, 3) r(s)", more=_TWO))
def insert_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _dotted(edit.insert_between(_gaps(spark, sf_dir), 3), "seq")


@query(q.with_star((
    "SELECT array_to_string(list_concat(up, x), '.') AS label_dotted, len(up)::INT + len(x)::INT - 1 AS level "
    "FROM two, (VALUES ([2, 1]), ([2, 1, 1]), ([2, 1, 3])) v(x)"
), more=_TWO))
def insert_subtree(spark: SparkSession, sf_dir: str) -> DataFrame:
    roots = edit.insert_between(_gaps(spark, sf_dir))
    new = edit.insert_subtree(roots, [[1], [3]])
    return new.select(lb.to_dotted(F.col("ords")).alias("label_dotted"), lb.level(F.col("ords")).alias("level"))


@query(q.with_star((
    "SELECT array_to_string(list_concat(up, flatten(list_transform(range(0, r), lambda i: [2, 1]))), '.') AS label_dotted, r AS round, r AS carets "
    "FROM two, range(1, 6) g(r)"
), more=_TWO))
def nested_carets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Five rounds of a subtree inserted between two children of the subtree inserted before: a caret more each round."""
    gaps, out = _gaps(spark, sf_dir), None
    for r in range(1, 6):
        roots = store(edit.insert_between(gaps))
        part = roots.select(
            lb.to_dotted(F.col("ords")).alias("label_dotted"),
            F.lit(r).cast("bigint").alias("round"),
            lb.caret_count(F.col("ords")).cast("bigint").alias("carets"),
        )
        out = part if out is None else out.unionByName(part)
        child = lambda n: F.concat("ords", F.array(F.lit(n).cast("bigint")))
        gaps = roots.select("doc_id", F.col("ords").alias("up"), child(1).alias("left"), child(3).alias("right"))
    return out


_GROWN = (
    "list_concat(up, CASE WHEN script = 'same side' THEN [2, 2 * r - 1]::BIGINT[] "
    "ELSE list_append(list_transform(range(0, (r + 1) // 2), lambda i: 2::BIGINT), CASE WHEN r % 2 = 1 THEN 1 ELSE 3 END) END)"
)


@query(q.with_star(
    f"SELECT script, r AS round, code, count(*) AS nodes, max(b)::BIGINT AS max_bytes, round(avg(b), 6) AS avg_bytes FROM (SELECT script, r, code, CASE WHEN code = 'wide-step' THEN w ELSE f END AS b FROM "
    f"(SELECT script, r, {q.label_bytes('o', q.WIDE)} AS w, {q.label_bytes('o', q.FINE)} AS f FROM (SELECT script, r, {_GROWN} AS o FROM two, (VALUES ('same side'), ('alternate sides')) v(script), range(1, 9) g(r))), (VALUES ('wide-step'), ('fine-step')) c(code)) GROUP BY ALL",
    more=_TWO,
))
def zigzag_growth(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Label bytes as eight rounds of inserts go into every customer's first gap: always on the same side of the newest node, and on alternate sides."""
    first, out = store(_gaps(spark, sf_dir)), None
    for script in ("same side", "alternate sides"):
        gaps = first
        for r in range(1, 9):
            new = store(gaps.select("*", edit.nth_in_gap(F.col("up"), F.col("left"), F.col("right"), F.lit(0), F.lit(1)).alias("ords")))
            part = new.select(F.lit(script).alias("script"), F.lit(r).cast("bigint").alias("round"), "ords")
            out = part if out is None else out.unionByName(part)
            side = "left" if script == "same side" or r % 2 else "right"
            gaps = new.withColumn(side, F.col("ords")).drop("ords")
    return ms.length_stats(out, ["script", "round"]).drop("avg_bits")


@query(q.with_star((
    "SELECT edit_id, array_to_string(list_concat(up, [2, i * 2 - 1]), '.') AS label_dotted "
    "FROM (SELECT e AS edit_id, up, row_number() OVER (PARTITION BY up ORDER BY e) AS i "
    "FROM (SELECT up, row_number() OVER (ORDER BY up) * 10 + s AS e FROM two, range(0, 4) g(s) QUALIFY true))"
), more=_TWO).replace("row_number() OVER (ORDER BY up) * 10 + s", "dense_rank() OVER (ORDER BY up) * 10 + s").replace(" QUALIFY true", ""))
def edit_batch(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Four edits to each gap in one batch: numbered by edit id, one caret for each gap."""
    gaps = _gaps(spark, sf_dir)
    ranked = flat.global_rank(gaps, ["up"], "r", store)
    edits = ranked.select(
        "doc_id",
        "up",
        "left",
        "right",
        F.explode(F.sequence(F.lit(0), F.lit(3))).alias("s"),
        "r",
    ).withColumn("edit_id", F.col("r") * 10 + F.col("s"))
    return _dotted(edit.apply_edits(store(edits)), "edit_id")


@query(q.with_star((
    f"SELECT {q.dotted('s.ords')} AS label_dotted, s.tag FROM star s WHERE NOT EXISTS (SELECT 1 FROM lv_customer c "
    f"WHERE c.c_nationkey = 5 AND s.ords >= c.ords AND s.ords < list_append(list_slice(c.ords, 1, 3), c.own + 1))"
)))
def delete_subtree(spark: SparkSession, sf_dir: str) -> DataFrame:
    levels = trees.star_levels(spark, sf_dir)
    nodes = stored(trees.star(spark, sf_dir, levels=levels))
    roots = stored(levels["customer"].where("c_nationkey = 5").select(*trees.node(F.col("ords"), "customer")))
    return _dotted(edit.delete_subtree(nodes, roots), "tag")


@query(q.with_star(
    (
        "SELECT array_to_string(CASE WHEN m.old IS NULL THEN s.ords "
        "ELSE list_concat(m.new, list_slice(s.ords, 5, len(s.ords))) END, '.') AS label_dotted, s.tag FROM star s LEFT JOIN m "
        "ON list_slice(s.ords, 1, 4) = m.old"
    ),
    more=(
        "m AS (SELECT list_append(n.ords, 1) AS old, list_append(t.ords, t.hi + 2) AS new "
        "FROM lv_nation n, (SELECT n2.ords, max(c.own) AS hi FROM lv_nation n2 JOIN lv_customer c ON c.c_nationkey = n2.n_nationkey "
        "WHERE n2.n_nationkey = 7 GROUP BY n2.ords) t WHERE n.n_nationkey = 5)"
    ),
))
def move_subtree(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The first customer of one nation, with all below it, becomes the last of another."""
    levels = trees.star_levels(spark, sf_dir)
    nodes = trees.star(spark, sf_dir, levels=levels)
    target = levels["nation"].where("n_nationkey = 7").select(F.lit(0).cast("bigint").alias("doc_id"), "ords")
    new = edit.insert_ends(nodes, target, "last").select("doc_id", F.col("ords").alias("new"))
    old = levels["nation"].where("n_nationkey = 5").select(F.concat("ords", F.array(F.lit(1).cast("bigint"))).alias("old"), F.lit(0).cast("bigint").alias("doc_id"))
    return _dotted(edit.move_subtree(nodes, old.join(new, "doc_id")), "tag")


# --- late events -----------------------------------------------------------------------------------------------------

@query("SELECT user_id, event_id, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS place FROM events")
def late_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events arrive in an order hashed from their ids and are inserted among their user's by time: places by label."""
    events = trees.load_table(spark, sf_dir, "events")
    labels = late_labels(events, F.xxhash64("event_id"), batches=4, store=store)
    place = F.row_number().over(Window.partitionBy("user_id").orderBy("ords"))
    return labels.select("user_id", "event_id", place.cast("bigint").alias("place"))


@query("SELECT user_id, event_id, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS place FROM events")
def stream_late_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same as a stream: four files of events, dealt by a hash of their ids, are four micro-batches that each append labels."""
    source, table = shared_dir(spark, "arrivals"), shared_dir(spark, "labels")
    events = trees.load_table(spark, sf_dir, "events").select("user_id", "event_id", "ts").withColumn("batch", F.pmod(F.xxhash64("event_id"), F.lit(4)))
    for k in range(4):
        events.where(F.col("batch") == k).drop("batch").coalesce(1).write.mode("append").parquet(source)
    arriving = spark.readStream.schema(events.drop("batch").schema).option("maxFilesPerTrigger", 1).parquet(source)
    event_stream(arriving, table, shared_dir(spark, "offsets")).awaitTermination()
    labels = spark.read.parquet(table)
    place = F.row_number().over(Window.partitionBy("user_id").orderBy("ords"))
    return labels.select("user_id", "event_id", place.cast("bigint").alias("place"))


@query()
def late_event_carets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Carets of the labels that late events got."""
    return ms.caret_profile(late_labels(trees.load_table(spark, sf_dir, "events"), F.xxhash64("event_id"), batches=4, store=store))


# --- flat labels -----------------------------------------------------------------------------------------------------

_PRE = "pre AS (SELECT ords, tag, row_number() OVER (ORDER BY ords) AS r FROM star)"
_ED = (
    f"{_PRE}, ed AS (SELECT a.ords, a.tag, a.r, a.r + (SELECT count(*) FROM pre b WHERE b.ords > a.ords AND b.ords < {{0}}) AS e "
    f"FROM pre a)"
).format("list_append(list_slice(a.ords, 1, len(a.ords) - 1), a.ords[len(a.ords)] + 1)")


@query(q.with_star(f"SELECT {q.dotted('ords')} AS label_dotted, (r * 2 - 1)::BIGINT AS flat, {q.label_hex('[r * 2 - 1]', q.WIDE)} AS flat_hex FROM pre", more=_PRE))
def flat_labels(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = flat.flat_label(_tree("star", spark, sf_dir), store)
    return _dotted(rows, F.element_at("flat", 1).alias("flat"), F.hex(lb.encode(F.col("flat"))).alias("flat_hex"))


@query(q.with_star((
    f"SELECT {q.dotted('p.ords')} AS label_dotted, (p.r * 2 - 1)::BIGINT AS flat, ((p.r + s.below) * 2 - 1)::BIGINT AS ed FROM pre p "
    f"JOIN sz s ON s.ords = p.ords"
), more=f"{_PRE}, {q.SIZES}"))
def flat_ed(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _dotted(flat.with_ed(_tree("star", spark, sf_dir), store), F.element_at("flat", 1).alias("flat"), F.element_at("ed", 1).alias("ed"))


_BELOW_SQL = "(SELECT sum(below)::BIGINT FROM sz JOIN pre p ON p.ords = sz.ords WHERE p.tag IN ('nation', 'order'))"


@query(q.with_star(f"SELECT method, pairs FROM (VALUES ('ed', {_BELOW_SQL}), ('path', {_BELOW_SQL})) v(method, pairs)", more=f"{_PRE}, {q.SIZES}"))
def flat_descendants(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All nodes below nations and below orders, by end-descendant ids and by the path column."""
    rows = store(flat.with_ed(_tree("star", spark, sf_dir), store))
    roots = rows.where("tag in ('nation', 'order')")
    by_ed = flat.flat_descendants_ed(rows, roots).agg(F.count("*").alias("pairs")).select(F.lit("ed").alias("method"), "pairs")
    by_path = flat.flat_descendants_path(rows, roots).agg(F.count("*").alias("pairs")).select(F.lit("path").alias("method"), "pairs")
    return by_ed.union(by_path)


_FLAT_COST = f"""{q.SIZES}, chain AS (SELECT list_transform(range(0, n), lambda i: 1::BIGINT) AS ords, 135 - n AS below FROM range(1, 136) r(n)),
trees AS (SELECT 'star' AS tree, ords, below FROM sz UNION ALL SELECT 'chain of 135', ords, below FROM chain),
ranked AS (SELECT *, row_number() OVER (PARTITION BY tree ORDER BY ords) AS r FROM trees),
sized AS (SELECT tree, len(ords) - 1 AS up, {q.label_bytes('ords', q.WIDE)} AS p, {q.label_bytes('[r * 2 - 1]', q.WIDE)} AS f, {q.label_bytes('[(r + below) * 2 - 1]', q.WIDE)} AS e FROM ranked)"""


@query(q.with_star((
    "SELECT tree, count(*) AS nodes, sum(p)::BIGINT AS path_bytes, sum(f)::BIGINT AS flat_bytes, sum(f + p)::BIGINT AS flat_with_path_bytes, sum(f + e)::BIGINT AS flat_with_ed_bytes, sum(up)::BIGINT AS accesses "
    "FROM sized GROUP BY tree"
), more=_FLAT_COST))
def flat_costs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What flat labels save and cost, on the star and on a chain of 135 levels: bytes of path labels alone, of flat ones alone, with the
    path column and with ED, and the extra accesses to the node table by which the path column finds all nodes' ancestors."""
    one = F.lit(1).cast("bigint")
    chain = spark.range(1, 136).select(
        F.lit(0).cast("bigint").alias("doc_id"),
        F.transform(F.sequence(F.lit(1), F.col("id").cast("int")), lambda _: one).alias("ords"),
    )
    out = None
    for name, nodes in (("star", _tree("star", spark, sf_dir).select("doc_id", "ords")), ("chain of 135", chain)):
        rows = store(flat.with_ed(nodes, store))
        size = lambda c: lb.byte_length_of(F.col(c), CODES["wide-step"])
        both = flat.flat_descendants_path(rows, rows).count()  # every pair found is one row fetched by its flat label
        part = rows.agg(
            F.count("*").alias("nodes"),
            F.sum(size("ords")).alias("path_bytes"),
            F.sum(size("flat")).alias("flat_bytes"),
            F.sum(size("flat") + size("ords")).alias("flat_with_path_bytes"),
            F.sum(size("flat") + size("ed")).alias("flat_with_ed_bytes"),
        )
        part = part.select(F.lit(name).alias("tree"), "*", F.lit(both).cast("bigint").alias("accesses"))
        out = part if out is None else out.unionByName(part)
    return out


@query(
    q.with_star("SELECT (p.r * 2)::VARCHAR || '.' || (s * 2 + 1)::VARCHAR AS flat, s::BIGINT AS seq FROM pre p, range(0, 3) g(s) WHERE p.tag = 'nation'", more=_PRE),
)
def flat_insert(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Three nodes right after each nation in document order."""
    rows = flat.flat_label(_tree("star", spark, sf_dir), store).where("tag = 'nation'")
    right = F.array(F.element_at("flat", 1) + 2)
    out = flat.flat_insert(rows.select("doc_id", F.col("flat").alias("left"), right.alias("right")), 3)
    return out.select(flat.flat_column(F.col("flat")).alias("flat"), "seq")


_LAST = """busy AS (SELECT c_custkey, c_nationkey, own, EXISTS (SELECT 1 FROM lv_order o WHERE o.o_custkey = c.c_custkey) AS has FROM lv_customer c),
by_nation AS (SELECT c_nationkey AS nk, max_by(has, own) AS has FROM busy GROUP BY 1),
by_region AS (SELECT n_regionkey AS rk, max_by(coalesce(b.has, false), n.own) AS has FROM lv_nation n LEFT JOIN by_nation b ON b.nk = n.n_nationkey GROUP BY 1),
by_root AS (SELECT max_by(coalesce(b.has, false), r.own) AS has FROM lv_region r LEFT JOIN by_region b ON b.rk = r.r_regionkey)"""


@query(
    q.with_star(
        " UNION ALL ".join(f"SELECT '{t}' AS tag, count(*) AS changed FROM {s}{w} HAVING count(*) > 0" for t, s, w in (
            ("order", "lv_order", ""),
            ("customer", "busy", " WHERE has"),
            ("nation", "by_nation", " WHERE has"),
            ("region", "by_region", " WHERE has"),
            ("root", "by_root", " WHERE has"),
        )),
        more=_LAST,
    ),
)
def flat_ed_updates(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A new last line item in every order: whose end-descendant id changes, by tag."""
    rows = store(flat.with_ed(_tree("star", spark, sf_dir), store))
    return flat.ed_updates(rows, rows.where("tag = 'order'")).groupBy("tag").agg(F.count("*").alias("changed"))


# --- baselines -------------------------------------------------------------------------------------------------------

def _inserts(levels: dict[str, DataFrame]) -> DataFrame:
    """A new first order for every customer."""
    return levels["customer"].select(
        F.col("c_custkey").alias("edit_id"),
        F.lit(0).cast("bigint").alias("doc_id"),
        F.col("ords").alias("up"),
        F.lit(None).cast("array<bigint>").alias("left"),
    )


def _costs(spark: SparkSession, sf_dir: str) -> DataFrame:
    levels = trees.star_levels(spark, sf_dir)
    return schemes.insertion_costs(trees.star(spark, sf_dir, levels=levels), _inserts(levels), store)


_COSTS = f"""{_PRE}, {q.SIZES}, tot AS (SELECT count(*) AS total FROM star),
n_orders AS (SELECT o_custkey AS k, count(*) AS n FROM orders GROUP BY 1),
last_c AS (SELECT c_nationkey, max(own) AS hi FROM lv_customer GROUP BY 1), last_n AS (SELECT n_regionkey, max(own) AS hi FROM lv_nation GROUP BY 1), last_r AS (SELECT max(own) AS hi FROM lv_region),
chains AS (SELECT n.n_nationkey, lc.hi, CASE WHEN n.own = ln.hi THEN 1 + CASE WHEN r.own = lr.hi THEN 1 ELSE 0 END ELSE 0 END AS above FROM lv_nation n JOIN last_c lc ON lc.c_nationkey = n.n_nationkey JOIN last_n ln USING (n_regionkey) JOIN lv_region r ON r.r_regionkey = n.n_regionkey, last_r lr),
e AS (SELECT c.c_custkey AS edit_id, coalesce(o.n, 0) AS orders, s.below, p.r, t.total, 1 + CASE WHEN c.own = x.hi THEN 1 + x.above ELSE 0 END AS chain FROM lv_customer c LEFT JOIN n_orders o ON o.k = c.c_custkey JOIN sz s ON s.ords = c.ords JOIN pre p ON p.ords = c.ords JOIN chains x ON x.n_nationkey = c.c_nationkey, tot t),
costs AS (SELECT edit_id, x.scheme, x.keys_changed::BIGINT AS keys_changed, x.ids_changed::BIGINT AS ids_changed FROM e, LATERAL (VALUES ('caret', 0, 0), ('dewey', below, 0), ('dense', total - r, total - r + 4), ('local', orders, 0), ('flat with ED', 0, CASE WHEN orders = 0 THEN chain ELSE 0 END)) x(scheme, keys_changed, ids_changed))"""


@query(q.with_star("SELECT edit_id, scheme, keys_changed, ids_changed FROM costs", more=_COSTS))
def relabel_cost(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What a new first order of each customer would cost under each scheme."""
    return _costs(spark, sf_dir)


@query(q.with_star("SELECT scheme, sum(keys_changed * 4)::BIGINT AS entries, sum(ids_changed)::BIGINT AS ids_changed FROM costs GROUP BY scheme", more=_COSTS))
def index_entries(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Index entries touched by the same insertions, summed by scheme."""
    return schemes.index_entries(_costs(spark, sf_dir)).groupBy("scheme").agg(F.sum("entries").alias("entries"), F.sum("ids_changed").alias("ids_changed"))


@query(q.with_star("SELECT array_to_string(list_transform(ords, lambda o: (o + 1) // 2), '.') AS dewey, tag FROM star"))
def dewey_labels(spark: SparkSession, sf_dir: str) -> DataFrame:
    return schemes.dewey_label(_tree("star", spark, sf_dir)).select(F.array_join("dewey", ".").alias("dewey"), "tag")


@query(q.with_star((
    "SELECT count(*) AS nodes, sum(CASE WHEN d[1:2] = [1, 2] AND len(d) > 2 AND d[3] >= 2 THEN 1 ELSE 0 END)::BIGINT AS changed "
    "FROM (SELECT list_transform(ords, lambda o: (o + 1) // 2) AS d FROM star)"
)))
def dewey_insert(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A new second nation in one region."""
    rows = schemes.dewey_insert(schemes.dewey_label(_tree("star", spark, sf_dir)), [1, 2], 2)
    return rows.agg(F.count("*").alias("nodes"), F.sum((F.col("dewey") != F.col("new_dewey")).cast("bigint")).alias("changed"))


@query(
    q.with_star(
        "SELECT array_to_string(p.ords, '.') AS label_dotted, p.r AS pre, p.r + s.below AS ed FROM pre p JOIN sz s ON s.ords = p.ords",
        more=f"{_PRE}, {q.SIZES}",
    ),
)
def dense_labels(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _dotted(schemes.dense_label(_tree("star", spark, sf_dir), store), "pre", "ed")


_INSERTED = (
    f"{_PRE}, {q.SIZES}, ranked AS (SELECT p.ords, p.r AS pre, p.r + s.below AS ed FROM pre p JOIN sz s "
    f"ON s.ords = p.ords), place AS (SELECT ed + 1 AS rank FROM ranked WHERE ords = [1, 1, 3]::BIGINT[])"
)


@query(q.with_star((
    "SELECT array_to_string(ords, '.') AS label_dotted, pre + CASE WHEN pre >= rank THEN 1 ELSE 0 END AS new_pre, ed + CASE "
    "WHEN ed >= rank OR (ed = rank - 1 AND ords IN ([1]::BIGINT[], [1, 1]::BIGINT[], [1, 1, 3]::BIGINT[])) THEN 1 ELSE 0 END AS new_ed "
    "FROM ranked, place"
), more=_INSERTED))
def dense_insert(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ranks and ends of all nodes after one nation got a new last customer."""
    ranked = store(schemes.dense_label(_tree("star", spark, sf_dir), store))
    up = [1, 1, 3]
    rank = ranked.where(F.col("ords") == F.array(*[F.lit(o).cast("bigint") for o in up])).first().ed + 1
    return _dotted(schemes.dense_insert(ranked, up, rank), "new_pre", "new_ed")


@query(q.with_star((
    "SELECT array_to_string(ords, '.') AS label_dotted, CASE "
    "WHEN len(ords) > 1 THEN array_to_string(list_slice(ords, 1, len(ords) - 1), '.') "
    "ELSE '' END AS up, (ords[len(ords)] + 1) // 2 AS position FROM star"
)))
def local_labels(spark: SparkSession, sf_dir: str) -> DataFrame:
    nodes = _tree("star", spark, sf_dir).select("doc_id", "ords")
    return _dotted(schemes.local_label(nodes, store), lb.to_dotted(F.col("up")).alias("up"), "position")


@query(
    q.with_star("SELECT sum(n)::BIGINT AS children, sum(greatest(n - 9, 0))::BIGINT AS changed FROM (SELECT count(*) AS n FROM lv_customer GROUP BY c_nationkey)"),
)
def local_insert(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A new tenth customer in every nation."""
    rows = schemes.local_label(_tree("star", spark, sf_dir).where("tag = 'customer'"))
    return schemes.local_insert(rows, 10).agg(F.count("*").alias("children"), F.sum((F.col("position") != F.col("new_position")).cast("bigint")).alias("changed"))


# --- operators around ------------------------------------------------------------------------------------------------

@query(q.with_star((
    f"SELECT {q.dotted('n.ords')} AS label_dotted, round(sum(l_extendedprice), 2) AS revenue, count(*) AS items FROM lv_lineitem l "
    f"JOIN lv_order o ON l.l_orderkey = o.o_orderkey JOIN lv_customer c ON o.o_custkey = c.c_custkey JOIN lv_nation n "
    f"ON c.c_nationkey = n.n_nationkey GROUP BY 1"
)))
def rollup_by_ancestor(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sums over each nation's subtree, grouped by the ancestor at level 3: no join is needed, the label holds the path."""
    items = trees.star_levels(spark, sf_dir, keep=("l_extendedprice",))["lineitem"].withColumn("top", lb.ancestor_at(F.col("ords"), 3))
    return items.groupBy("top").agg(
        F.round(F.sum("l_extendedprice"), 2).alias("revenue"),
        F.count("*").alias("items"),
    ).select(lb.to_dotted(F.col("top")).alias("label_dotted"), "revenue", "items")


@query(q.with_star((
    f"SELECT {q.dotted('p.a')} AS a, {q.dotted('p.b')} AS b, array_to_string(list_slice(p.a, 1, len(list_filter(range(1, 6), lambda i: list_slice(p.a, 1, i) = list_slice(p.b, 1, i)))), '.') AS lca "
    f"FROM (SELECT x.ords AS a, y.ords AS b FROM lv_order x JOIN lv_order y ON y.o_orderkey = x.o_orderkey + 7) p"
)))
def common_ancestors(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The lowest node above each order and the one seven keys on."""
    orders = store(trees.star_levels(spark, sf_dir, down_to="order")["order"].select("o_orderkey", "ords"))
    x = orders.select((F.col("o_orderkey") + 7).alias("k"), F.col("ords").alias("x"))
    both = x.join(orders.select(F.col("o_orderkey").alias("k"), F.col("ords").alias("y")), "k")
    return both.select(lb.to_dotted(F.col("x")).alias("a"), lb.to_dotted(F.col("y")).alias("b"), lb.to_dotted(lb.lca(F.col("x"), F.col("y"))).alias("lca"))


@query(q.with_star((
    "SELECT c_mktsegment AS segment, array_to_string(list_slice(lo, 1, (SELECT max(i) FROM range(0, 5) r(i) "
    "WHERE list_slice(lo, 1, i) = list_slice(hi, 1, i))), '.') AS lca FROM (SELECT c_mktsegment, min(ords) AS lo, max(ords) AS hi "
    "FROM lv_customer GROUP BY 1)"
)))
def group_common_ancestor(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The common ancestor of a group is that of its smallest and largest label."""
    rows = trees.star_levels(spark, sf_dir, keep=("c_mktsegment",), down_to="customer")["customer"].groupBy(F.col("c_mktsegment").alias("segment")).agg(F.min("ords").alias("lo"), F.max("ords").alias("hi"))
    return rows.select("segment", lb.to_dotted(lb.lca(F.col("lo"), F.col("hi"))).alias("lca"))


@query(q.with_star((
    "SELECT array_to_string(ords, '.') AS label_dotted, n FROM (SELECT c.ords, count(*) AS n FROM lv_customer c JOIN lv_order o "
    "ON o.o_custkey = c.c_custkey GROUP BY 1 ORDER BY n DESC, c.ords LIMIT 10)"
)))
def widest_customers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The ten customers with most orders, in order: a top-k report."""
    orders = trees.star_levels(spark, sf_dir, down_to="order")["order"].groupBy(lb.parent(F.col("ords")).alias("ords")).agg(F.count("*").alias("n"))
    return _dotted(orders.orderBy(F.desc("n"), "ords").limit(10), "n")


@query(q.with_star((
    "SELECT array_to_string(l.ords, '.') AS label_dotted, array_to_string(lag(o.ords) OVER (PARTITION BY o.o_custkey "
    "ORDER BY o.ords), '.') AS before, row_number() OVER (PARTITION BY o.o_custkey ORDER BY o.ords) AS place FROM lv_order o "
    "JOIN lv_order l ON l.o_orderkey = o.o_orderkey"
)))
def sibling_windows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every order with the sibling before it and its place among them."""
    w = Window.partitionBy(lb.parent(F.col("ords"))).orderBy("ords")
    rows = trees.star_levels(spark, sf_dir, down_to="order")["order"].withColumns({"before": F.lag("ords").over(w), "place": F.row_number().over(w).cast("bigint")})
    return _dotted(rows, lb.to_dotted(F.col("before")).alias("before"), "place")


@query(q.with_star((
    "SELECT array_to_string(l.ords, '.') AS label_dotted, array_to_string(o.ords, '.') AS nearest FROM lv_lineitem l JOIN lv_order o "
    "ON l.l_orderkey = o.o_orderkey"
)))
def nearest_preceding(spark: SparkSession, sf_dir: str) -> DataFrame:
    """As-of in document order: for every line item the last order before it, within its customer's rows."""
    rows = _tree("star", spark, sf_dir).where("tag in ('order', 'lineitem')").withColumn("top", lb.ancestor_at(F.col("ords"), 4))
    before = Window.partitionBy("top").orderBy("ords").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    found = rows.withColumn("nearest", F.last(F.when(F.col("tag") == "order", F.col("ords")), ignorenulls=True).over(before)).where("tag = 'lineitem'")
    return _dotted(found, lb.to_dotted(F.col("nearest")).alias("nearest"))


@query(q.with_star((
    "SELECT level, tag, grouping(level)::INT AS all_levels, grouping(tag)::INT AS all_tags, count(*) AS nodes "
    "FROM (SELECT len(ords)::INT AS level, tag FROM star) GROUP BY CUBE (level, tag)"
)))
def level_cube(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = _tree("star", spark, sf_dir).cube("level", "tag").agg(
        F.grouping("level").cast("int").alias("all_levels"),
        F.grouping("tag").cast("int").alias("all_tags"),
        F.count("*").alias("nodes"),
    )
    return rows.select(F.col("level").cast("int").alias("level"), "tag", "all_levels", "all_tags", "nodes")


@query(q.with_star((
    "SELECT array_to_string(ords, '.') AS label_dotted FROM ((SELECT ords FROM lv_customer WHERE c_acctbal > 0 INTERSECT SELECT ords "
    "FROM lv_customer WHERE c_mktsegment = 'BUILDING') EXCEPT SELECT ords FROM lv_customer WHERE c_nationkey = 1)"
)))
def node_sets(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = trees.star_levels(spark, sf_dir, keep=("c_acctbal", "c_mktsegment"), down_to="customer")["customer"]
    pick = lambda condition: rows.where(condition).select("ords")
    return _dotted(pick("c_acctbal > 0").intersect(pick("c_mktsegment = 'BUILDING'")).exceptAll(pick("c_nationkey = 1")))


@query("SELECT event_type, time_bucket(INTERVAL '1 hour', ts) AS hour, count(*) AS events, round(sum(value), 6) AS total FROM events GROUP BY 1, 2")
def event_hours(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = trees.load_table(spark, sf_dir, "events").groupBy("event_type", F.window("ts", "1 hour").alias("w")).agg(
        F.count("*").alias("events"),
        F.round(F.sum("value"), 6).alias("total"),
    )
    return rows.select("event_type", F.col("w.start").alias("hour"), "events", "total")


@query(q.with_star((
    "SELECT level, tag, count(*) AS nodes, grouping(tag)::INT AS all_tags FROM (SELECT len(ords)::INT AS level, tag FROM star) "
    "GROUP BY ROLLUP (level, tag)"
)))
def level_rollup(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = _tree("star", spark, sf_dir).rollup("level", "tag").agg(F.count("*").alias("nodes"), F.grouping("tag").cast("int").alias("all_tags"))
    return rows.select(F.col("level").cast("int").alias("level"), "tag", "nodes", "all_tags")


@query(q.with_star((
    f"SELECT tag, quantile_cont(b, 0.5) AS median_bits, quantile_cont(b, 0.9) AS high_bits "
    f"FROM (SELECT tag, {q.label_bits('ords', q.WIDE)} AS b FROM star) GROUP BY tag"
)))
def length_percentiles(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Exact percentiles of label lengths by tag, from counts of each length: few rows reach the second step, however many nodes."""
    lengths = _tree("star", spark, sf_dir).groupBy("tag", lb.bit_length_of(F.col("ords")).alias("b")).agg(F.count("*").alias("n"))
    return lengths.groupBy("tag").agg(F.percentile("b", 0.5, F.col("n")).alias("median_bits"), F.percentile("b", 0.9, F.col("n")).alias("high_bits"))


@query("SELECT event_type, count(DISTINCT user_id) AS users FROM events GROUP BY event_type")
def salted_distinct(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Distinct users by event type, in two steps: distinct within a salt of the user, then summed, so that no type's users meet in one task."""
    rows = trees.load_table(spark, sf_dir, "events").select("event_type", "user_id", F.pmod(F.xxhash64("user_id"), F.lit(64)).alias("salt"))
    return rows.groupBy("event_type", "salt").agg(F.countDistinct("user_id").alias("n")).groupBy("event_type").agg(F.sum("n").alias("users"))


@query((
    "SELECT user_id, event_id, ntile(4) OVER (PARTITION BY user_id "
    "ORDER BY ts, event_id)::INT AS quarter, count(*) OVER (PARTITION BY user_id "
    "ORDER BY epoch_us(ts) RANGE BETWEEN 3600000000 PRECEDING AND CURRENT ROW) AS last_hour FROM events"
))
def event_quarters(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each event's quarter among its user's, and how many of them the hour up to it had."""
    at = F.unix_micros(F.col("ts").cast("timestamp"))
    user = Window.partitionBy("user_id")
    hour = user.orderBy("at").rangeBetween(-3_600_000_000, Window.currentRow)
    rows = trees.load_table(spark, sf_dir, "events").withColumn("at", at)
    return rows.select("user_id", "event_id", F.ntile(4).over(user.orderBy("at", "event_id")).alias("quarter"), F.count("*").over(hour).alias("last_hour"))


@query(q.with_star((
    f"SELECT {q.dotted('c.ords')} AS customer, {q.dotted('o.ords')} AS first_order FROM lv_customer c LEFT "
    f"JOIN (SELECT o_custkey, min(ords) AS ords FROM lv_order GROUP BY 1) o ON o.o_custkey = c.c_custkey"
)))
def first_children(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each customer with its first order, or none: an outer join on the parent's path."""
    levels = trees.star_levels(spark, sf_dir, down_to="order")
    firsts = levels["order"].groupBy(lb.parent(F.col("ords")).alias("up")).agg(F.min("ords").alias("first"))
    joined = levels["customer"].join(firsts.hint("shuffle_hash"), F.col("ords") == F.col("up"), "left")
    return joined.select(lb.to_dotted(F.col("ords")).alias("customer"), lb.to_dotted(F.col("first")).alias("first_order"))


@query((
    "SELECT page_id, upper(substr(split_part(url, '/', 3), 1, 8)) AS host, length(url) AS url_chars, regexp_extract(url, '[^/]*$') AS leaf, translate(lower(split_part(url, '/', 3)), '.', '_') AS key "
    "FROM pages"
))
def page_hosts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The string functions that markup values need."""
    host = F.split_part("url", F.lit("/"), F.lit(3))
    return trees.load_table(spark, sf_dir, "pages").select(
        "page_id",
        F.upper(F.substring(host, 1, 8)).alias("host"),
        F.length("url").cast("bigint").alias("url_chars"),
        F.regexp_extract("url", "[^/]*$", 0).alias("leaf"),
        F.translate(F.lower(host), ".", "_").alias("key"),
    )


@query("SELECT event_id, json_extract_string(props, '$.k') AS k FROM events")
def builtin_xpath(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Spark's own xpath over a value written as markup, next to the label plans: for one small document in a column."""
    rows = trees.load_table(spark, sf_dir, "events").select("event_id", F.get_json_object("props", "$.k").alias("k"))
    markup = F.concat(F.lit("<e><k>"), F.coalesce("k", F.lit("")), F.lit("</k></e>"))
    return rows.select("event_id", F.when(F.col("k").isNotNull(), F.xpath_string(markup, F.lit("e/k/text()"))).alias("k"))


@query(q.with_star("SELECT array_to_string(c.ords, '.') AS label_dotted, to_json({level: 4, path: c.ords})::VARCHAR AS node FROM lv_customer c"))
def json_export(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Nodes written as JSON lines and read back."""
    path = shared_dir(spark, "json")
    rows = trees.star_levels(spark, sf_dir, down_to="customer")["customer"].select(
        lb.to_dotted(F.col("ords")).alias("label_dotted"),
        F.struct(F.lit(4).alias("level"), F.col("ords").alias("path")).alias("node"),
    )
    rows.write.json(path)
    back = spark.read.schema(rows.schema).json(path)
    return back.select("label_dotted", F.to_json("node").alias("node"))


@query("SELECT c_custkey AS id, c_name AS name, c_mktsegment AS segment FROM customer")
def xml_export(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customers written by Spark's own XML sink, an element a row, and read back by its source."""
    path = shared_dir(spark, "xml")
    rows = trees.load_table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("id"), F.col("c_name").alias("name"), F.col("c_mktsegment").alias("segment"))
    rows.write.format("xml").option("rootTag", "customers").option("rowTag", "customer").save(path)
    return spark.read.format("xml").option("rowTag", "customer").schema(rows.schema).load(path)


@query(q.with_star(f"SELECT {q.dotted('ords')} AS label_dotted, {q.label_bits('ords', q.WIDE)}::INT AS bits, len(ords)::INT - 1 AS below_root, true AS valid, len(ords) = 3 AS is_nation FROM star"))
def label_algebra(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Of every label: its bit length told by its last byte, how far it lies below the root, whether it is well formed, and whether a region is its parent."""
    ords, root = F.col("ords"), F.array(F.lit(1).cast("bigint"))
    region = lb.is_child(lb.ancestor_at(ords, 2), ords)
    return _dotted(
        _tree("star", spark, sf_dir),
        lb.bits_from_bytes(lb.encode(ords)).alias("bits"),
        lb.distance(root, ords).alias("below_root"),
        lb.is_valid(ords).alias("valid"),
        F.coalesce(region, F.lit(False)).alias("is_nation"),
    )


@query(
    q.with_star(
        "SELECT d.tag_id, count(*) AS nodes FROM star s JOIN (SELECT (row_number() OVER (ORDER BY min(ords)))::INT AS tag_id, tag FROM star GROUP BY tag) d ON d.tag = s.tag "
        "GROUP BY d.tag_id"
    )
)
def encoded_tags(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Nodes by the number that stands for their tag in the stored form."""
    nodes = store(_tree("star", spark, sf_dir))
    return trees.encode_tags(nodes, trees.tag_dictionary(nodes)).groupBy(F.col("tag").alias("tag_id")).agg(F.count("*").alias("nodes"))


@query(
    q.with_star(
        f"SELECT {q.dotted('p.ords')} AS label_dotted, (p.r * 2 - 1)::BIGINT AS flat, len(p.ords)::INT AS level, {q.dotted('list_slice(p.ords, 1, len(p.ords) - 1)')} AS up FROM pre p",
        more=_PRE,
    )
)
def flat_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The flat node table: level and parent are columns, as the label holds neither."""
    rows = flat.flat_table(_tree("star", spark, sf_dir), store)
    return _dotted(rows, F.element_at("flat", 1).alias("flat"), F.col("level").cast("int").alias("level"), lb.to_dotted(F.col("up")).alias("up"))
