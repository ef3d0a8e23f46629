"""DuckDB SQL for the workloads' results: an independent statement of each, built from text fragments."""

from __future__ import annotations

from ..functions.codes import FINE_STEP, WIDE_STEP, CodeTable


def bits_case(o: str, code: CodeTable) -> str:
    """Number of bits of ordinal o."""
    return "CASE " + " ".join(f"WHEN {o} BETWEEN {r.low} AND {r.high} THEN {r.bits}" for r in code.rows) + " END"


def _component(o: str, code: CodeTable) -> str:
    tail = lambda r: f"|| lpad(bin(({o}) - ({r.low})), {r.width}, '0')" if r.width else ""
    return "CASE " + " ".join(f"WHEN {o} BETWEEN {r.low} AND {r.high} THEN '{r.prefix}' {tail(r)}" for r in code.rows) + " END"


_NIBBLES = "[" + ", ".join(f"'{i:04b}'" for i in range(16)) + "]"


def label_hex(ords: str, code: CodeTable) -> str:
    """The stored label of a list of ordinals in upper-case hex."""
    bits = f"array_to_string(list_transform({ords}, lambda o: {_component('o', code)}), '')"
    digits = "list_transform(range(0, len(padded) // 4), lambda i: substr('0123456789ABCDEF', list_position({n}, substr(padded, i * 4 + 1, 4)), 1))".format(n=_NIBBLES)
    return f"(SELECT array_to_string({digits}, '') FROM (SELECT rpad(b, ((length(b) + 7) // 8 * 8)::INT, '0') AS padded FROM (SELECT {bits} AS b)))"


def label_bits(ords: str, code: CodeTable) -> str:
    return f"list_sum(list_transform({ords}, lambda o: {bits_case('o', code)}))"


def label_bytes(ords: str, code: CodeTable) -> str:
    return f"(({label_bits(ords, code)} + 7) // 8)"


def dotted(ords: str) -> str:
    return f"array_to_string({ords}, '.')"


WIDE, FINE = WIDE_STEP, FINE_STEP


def _numbered(table: str, key: str, order: str, skip: int = 0) -> str:
    return f"SELECT *, (row_number() OVER (PARTITION BY {key} ORDER BY {order}) + {skip}) * 2 - 1 AS own FROM {table}"


def star_ctes(attributes: bool = False) -> str:
    """CTEs lv_region ... lv_lineitem with `ords`, and star(ords, tag, node_type, value)."""
    skip = (3, 4) if attributes else (0, 0)
    text = f"""
lv_region AS (SELECT *, [1, own]::BIGINT[] AS ords FROM (SELECT *, row_number() OVER (ORDER BY r_regionkey) * 2 - 1 AS own FROM region)),
lv_nation AS (SELECT c.*, list_append(p.ords, c.own) AS ords FROM ({_numbered('nation', 'n_regionkey', 'n_nationkey')}) c JOIN lv_region p ON c.n_regionkey = p.r_regionkey),
lv_customer AS (SELECT c.*, list_append(p.ords, c.own) AS ords FROM ({_numbered('customer', 'c_nationkey', 'c_custkey')}) c JOIN lv_nation p ON c.c_nationkey = p.n_nationkey),
lv_order AS (SELECT c.*, list_append(p.ords, c.own) AS ords FROM ({_numbered('orders', 'o_custkey', 'o_orderkey', skip[0])}) c JOIN lv_customer p ON c.o_custkey = p.c_custkey),
lv_lineitem AS (SELECT c.*, list_append(p.ords, c.own) AS ords FROM ({_numbered(
    'lineitem',
    'l_orderkey',
    'l_linenumber, l_partkey, l_suppkey',
    skip[1],
)}) c JOIN lv_order p ON c.l_orderkey = p.o_orderkey),
"""
    parts = ["SELECT [1]::BIGINT[] AS ords, 'root' AS tag, 1 AS node_type, NULL::VARCHAR AS value"]
    parts += [f"SELECT ords, '{t}', 1, NULL FROM lv_{t}" for t in ("region", "nation", "customer", "order", "lineitem")]
    if attributes:
        money = lambda c: f"printf('%.2f', round({c}, 2))"
        day = lambda c: f"strftime({c}, '%Y-%m-%d')"
        for tag, columns in {
            "customer": [("name", "c_name"), ("acctbal", money("c_acctbal")), ("mktsegment", "c_mktsegment")],
            "order": [("status", "o_orderstatus"), ("totalprice", money("o_totalprice")), ("orderdate", day("o_orderdate")), ("priority", "o_orderpriority")],
            "lineitem": [("quantity", money("l_quantity")), ("extendedprice", money("l_extendedprice")), ("shipdate", day("l_shipdate"))],
        }.items():
            parts += [f"SELECT list_append(ords, {2 * i + 1}), '{name}', 2, {value} FROM lv_{tag}" for i, (name, value) in enumerate(columns)]
    return text + "star AS (" + " UNION ALL ".join(parts) + ")"


def with_star(select: str, attributes: bool = False, more: str = "") -> str:
    return f"WITH {star_ctes(attributes)}{', ' + more if more else ''} {select}"


#: sz(ords, below): how many nodes each node of the star has below it.
SIZES = """per_order AS (SELECT l_orderkey AS k, count(*) AS n FROM lineitem GROUP BY 1),
per_customer AS (SELECT o_custkey AS k, count(*) + coalesce(sum(n), 0) AS n FROM orders LEFT JOIN per_order ON k = o_orderkey GROUP BY 1),
per_nation AS (SELECT c_nationkey AS k, count(*) + coalesce(sum(n), 0) AS n FROM customer LEFT JOIN per_customer ON k = c_custkey GROUP BY 1),
per_region AS (SELECT n_regionkey AS k, count(*) + coalesce(sum(n), 0) AS n FROM nation LEFT JOIN per_nation ON k = n_nationkey GROUP BY 1),
sz AS (SELECT ords, 0::BIGINT AS below FROM lv_lineitem UNION ALL SELECT ords, coalesce(n, 0)::BIGINT FROM lv_order LEFT JOIN per_order ON k = o_orderkey
 UNION ALL SELECT ords, coalesce(n, 0)::BIGINT FROM lv_customer LEFT JOIN per_customer ON k = c_custkey UNION ALL SELECT ords, coalesce(n, 0)::BIGINT FROM lv_nation LEFT JOIN per_nation ON k = n_nationkey
 UNION ALL SELECT ords, coalesce(n, 0)::BIGINT FROM lv_region LEFT JOIN per_region ON k = r_regionkey UNION ALL SELECT [1], (SELECT count(*) + coalesce(sum(n), 0) FROM region LEFT JOIN per_region ON k = r_regionkey)::BIGINT)"""

LEVEL = "len(list_filter({0}, lambda o: o % 2 <> 0))"


def node_columns(ords: str = "ords", doc: str = "0::BIGINT") -> str:
    return f"{doc} AS doc_id, {dotted(ords)} AS label_dotted, {label_hex(ords, WIDE)} AS label_hex, tag, node_type, value, {LEVEL.format(ords)}::INT AS level"


TEXT_TREE = """
d AS (SELECT doc_id, lang, source, string_split(text, chr(10)) AS ls FROM documents),
ln AS (SELECT doc_id, unnest(ls) AS line, generate_subscripts(ls, 1) AS i FROM d),
w AS (SELECT doc_id, i, unnest(string_split(line, ' ')) AS word, generate_subscripts(string_split(line, ' '), 1) AS j FROM ln),
tree AS (SELECT doc_id, [1]::BIGINT[] AS ords, 'document' AS tag, 1 AS node_type, NULL::VARCHAR AS value FROM d
 UNION ALL SELECT doc_id, [1, 1], 'lang', 2, lang FROM d UNION ALL SELECT doc_id, [1, 3], 'source', 2, source FROM d
 UNION ALL SELECT doc_id, [1, (i + 2) * 2 - 1], 'line', 1, NULL FROM ln
 UNION ALL SELECT doc_id, [1, (i + 2) * 2 - 1, j * 2 - 1], 'word', 1, word FROM w)"""

TALK_TREE = """
t AS (SELECT conv_id AS doc_id, role, text, row_number() OVER (PARTITION BY conv_id ORDER BY turn) * 2 - 1 AS own FROM conversations),
ln AS (SELECT doc_id, own, unnest(string_split(text, chr(10))) AS line, generate_subscripts(string_split(text, chr(10)), 1) AS i FROM t),
w AS (SELECT doc_id, own, i, unnest(string_split(line, ' ')) AS word, generate_subscripts(string_split(line, ' '), 1) AS j FROM ln),
tree AS (SELECT DISTINCT doc_id, [1]::BIGINT[] AS ords, 'conversation' AS tag, 1 AS node_type, NULL::VARCHAR AS value FROM t
 UNION ALL SELECT doc_id, [1, own], 'turn', 1, NULL FROM t UNION ALL SELECT doc_id, [1, own, 1], 'role', 2, role FROM t
 UNION ALL SELECT doc_id, [1, own, (i + 1) * 2 - 1], 'line', 1, NULL FROM ln
 UNION ALL SELECT doc_id, [1, own, (i + 1) * 2 - 1, j * 2 - 1], 'word', 1, word FROM w)"""

CLICKS_TREE = """
ty AS (SELECT user_id, event_type, row_number() OVER (PARTITION BY user_id ORDER BY event_type) * 2 - 1 AS own FROM (SELECT DISTINCT user_id, event_type FROM events)),
ev AS (SELECT e.user_id AS doc_id, e.event_id, [1, ty.own, e.at]::BIGINT[] AS ords, json_extract_string(e.props, '$.k') AS k
  FROM (SELECT *, row_number() OVER (PARTITION BY user_id, event_type ORDER BY ts, event_id) * 2 - 1 AS at FROM events) e JOIN ty USING (user_id, event_type)),
tree AS (SELECT DISTINCT user_id AS doc_id, [1]::BIGINT[] AS ords, 'user' AS tag, 1 AS node_type, NULL::VARCHAR AS value FROM events
 UNION ALL SELECT user_id, [1, own], 'type', 1, event_type FROM ty UNION ALL SELECT doc_id, ords, 'event', 1, event_id::VARCHAR FROM ev
 UNION ALL SELECT doc_id, list_append(ords, 1), 'k', 2, k FROM ev WHERE k IS NOT NULL)"""

CATALOG_TREE = """
b AS (SELECT p_brand, row_number() OVER (ORDER BY p_brand) * 2 - 1 AS b FROM (SELECT DISTINCT p_brand FROM part)),
ty AS (SELECT p_brand, p_type, row_number() OVER (PARTITION BY p_brand ORDER BY p_type) * 2 - 1 AS t FROM (SELECT DISTINCT p_brand, p_type FROM part)),
pt AS (SELECT p.*, [1, b.b, ty.t, row_number() OVER (PARTITION BY p.p_brand, p.p_type ORDER BY p_partkey) * 2 - 1]::BIGINT[] AS ords FROM part p JOIN b USING (p_brand) JOIN ty USING (p_brand, p_type)),
tree AS (SELECT 0::BIGINT AS doc_id, [1]::BIGINT[] AS ords, 'root' AS tag, 1 AS node_type, NULL::VARCHAR AS value
 UNION ALL SELECT 0, [1, b], 'brand', 1, p_brand FROM b UNION ALL SELECT 0, [1, b.b, t], 'type', 1, p_type FROM ty JOIN b USING (p_brand)
 UNION ALL SELECT 0, ords, 'part', 1, p_name FROM pt UNION ALL SELECT 0, list_append(ords, 1), 'size', 2, p_size::VARCHAR FROM pt)"""

VEC_TREE = """
v AS (SELECT vec_id AS doc_id, label, unnest(embedding) AS x, generate_subscripts(embedding, 1) AS i FROM embeddings),
tree AS (SELECT vec_id AS doc_id, [1]::BIGINT[] AS ords, 'vector' AS tag, 1 AS node_type FROM embeddings
 UNION ALL SELECT vec_id, [1, 1], 'label', 2 FROM embeddings UNION ALL SELECT doc_id, [1, i * 2 + 1], 'element', 1 FROM v)"""
