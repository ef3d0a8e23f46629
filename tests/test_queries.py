"""Every query with SQL against DuckDB on the smallest tables; the others for their invariants."""

import pytest
from conftest import DATA, rows_of

import treelabel.workloads.edits  # noqa: F401
from treelabel.workloads.queries import ORACLES, QUERIES


@pytest.mark.parametrize("name", sorted(ORACLES))
def test_equals_sql(spark, duck, name):
    got, want = rows_of(QUERIES[name](spark, DATA)), rows_of(_Relation(duck, ORACLES[name]))
    assert got[0] == want[0]
    assert got[1] == want[1]


class _Relation:
    def __init__(self, duck, sql):
        result = duck.sql(sql)
        self.columns, self.rows = result.columns, result.fetchall()

    def fetchall(self):
        return self.rows


def test_plans_agree_on_nested_ancestors(spark):
    counts = {r.plan: r.n for r in QUERIES["contain_nested_pages"](spark, DATA).collect()}
    assert len(counts) == 4 and len(set(counts.values())) == 1 and min(counts.values()) > 0


def test_depth_bound_and_bits(spark):
    assert QUERIES["bst_depth_orders"](spark, DATA).first().within
    assert all(r.over_three_bits == 0 for r in QUERIES["bst_length"](spark, DATA).collect())


def test_growth_of_labels(spark):
    rows = sorted(QUERIES["zigzag_growth"](spark, DATA).where("code = 'wide-step'").collect(), key=lambda r: r["round"])
    same = [r.max_bytes for r in rows if r.script == "same side"]
    other = [r.max_bytes for r in rows if r.script != "same side"]
    assert max(same) - min(same) <= 1 and other == sorted(other) and other[-1] > same[-1]


def test_old_labels_never_change_in_caret_scheme(spark):
    rows = {r.scheme: r for r in QUERIES["index_entries"](spark, DATA).collect()}
    assert rows["caret"].entries == 0 == rows["caret"].ids_changed and rows["dense"].entries > rows["dewey"].entries >= rows["local"].entries


def test_axes_partition_the_tree(spark):
    names = ("self", "ancestor", "descendant", "following", "preceding")
    from pyspark.sql import functions as F

    from treelabel.operators.axes import axis
    from treelabel.operators.joins import stored
    from treelabel.sources.trees import star

    nodes = stored(star(spark, DATA)).cache()
    one = nodes.where("tag = 'nation'").orderBy("ords").limit(1)
    counts = [axis(one, nodes, n).count() for n in names]
    assert sum(counts) == nodes.count() and nodes.select(F.countDistinct("ords")).first()[0] == nodes.count()
    nodes.unpersist()


def _plan(df) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def test_plans_have_no_nested_loops_and_push_ranges(spark, tmp_path):
    from pyspark.sql import functions as F

    from treelabel.operators import storage
    from treelabel.operators.joins import contain, stored
    from treelabel.sources.trees import star

    path = str(tmp_path / "nodes")
    storage.write_clustered(stored(star(spark, DATA)), path, 4)
    nodes = spark.read.parquet(path)
    a, d = nodes.where("tag = 'customer'"), nodes.where("tag = 'lineitem'")
    for plan in ("merge", "climb", "docjoin"):
        for mode in ("pairs", "desc"):
            text = _plan(contain(a, d, mode, plan))
            assert "CartesianProduct" not in text and "BroadcastNestedLoopJoin" not in text, (plan, mode)
    # Metadata is cut at spark.sql.maxMetadataStringLength, so each comparison is looked at alone.
    above = _plan(nodes.where(F.col("label") > F.lit(bytearray(b"\x4a"))))
    below = _plan(nodes.where(F.col("label") < F.lit(bytearray(b"\x4b"))))
    assert "GreaterThan(label" in above and "LessThan(label" in below
    assert storage.descendants(nodes, b"\x4a", b"\x4b").count() < nodes.count()


def test_choice_of_plan():
    from treelabel.operators.joins import choose_plan, explain_containment

    assert choose_plan(10, 100_000, 50, 6) == "explore" and choose_plan(10**7, 100, 50, 6) == "climb" and choose_plan(10**7, 10**8, 50, 6) == "merge"
    assert choose_plan(10**6, 10**7, 50, 3, documents=10**6) == "docjoin" and "plan merge" in explain_containment(10**7, 10**8, 50, 6)


def test_clustering_measures_every_root(spark, tmp_path):
    from pyspark.sql import functions as F

    from treelabel.operators import storage
    from treelabel.operators.joins import stored

    rows = spark.range(10_050).select(F.lit(0).cast("bigint").alias("doc_id"), F.array(F.lit(1).cast("bigint"), 2 * F.col("id") + 1).alias("ords"))
    nodes = stored(rows.union(rows.selectExpr("doc_id", "array(1L, ords[1], 1L)")))
    storage.write_clustered(nodes, str(tmp_path / "nodes"), 4)
    found = storage.clustering(spark.read.parquet(str(tmp_path / "nodes")), nodes.where(F.size("ords") == 2))
    assert found.agg(F.count("*"), F.min("nodes"), F.max("nodes"), F.max("files")).first()[:3] == (10_050, 2, 2)


@pytest.fixture(scope="module")
def star_nodes(spark):
    """(tag, node type) by ordinals, without and with attributes."""
    from treelabel.sources.trees import star

    return [{tuple(r.ords): (r.tag, r.node_type) for r in star(spark, DATA, full).collect()} for full in (False, True)]


@pytest.mark.parametrize(
    "name",
    "self child parent ancestor ancestor-or-self descendant descendant-or-self following preceding following-sibling preceding-sibling attribute".split(),
)
def test_axes_of_all_customers_against_brute_force(spark, star_nodes, name):
    nodes = star_nodes[name == "attribute"]
    context = {o for o, (tag, _) in nodes.items() if tag == "customer"}
    above = {o[:k] for o in context for k in range(1, len(o))}
    first, last = min(context), max(context)
    below = lambda s: any(s[:k] in context for k in range(1, len(s)))
    up = {}
    for o in context:
        up.setdefault(o[:-1], []).append(o)
    on = {
        "self": lambda s: s in context, "child": lambda s: s[:-1] in context, "attribute": lambda s: s[:-1] in context and nodes[s][1] == 2,
        "parent": lambda s: s in {o[:-1] for o in context}, "ancestor": lambda s: s in above, "ancestor-or-self": lambda s: s in above or s in context,
        "descendant": below, "descendant-or-self": lambda s: below(s) or s in context,
        "following": lambda s: s > first and s[: len(first)] != first, "preceding": lambda s: s < last and last[: len(s)] != s,
        "following-sibling": lambda s: s[:-1] in up and s > min(up[s[:-1]]), "preceding-sibling": lambda s: s[:-1] in up and s < max(up[s[:-1]]),
    }[name]
    want = sorted((".".join(map(str, o)), tag) for o, (tag, _) in nodes.items() if on(o))
    got = QUERIES["axes_" + name.replace("-", "_")](spark, DATA)
    assert want and sorted((r.label_dotted, r.tag) for r in got.collect()) == want


def test_common_ancestors_of_all_orders(spark):
    from treelabel.sources.trees import star_levels

    at = {r.o_orderkey: r.ords for r in star_levels(spark, DATA)["order"].select("o_orderkey", "ords").collect()}
    dotted = lambda o: ".".join(map(str, o))
    lca = lambda a, b: a[: next((k for k, (x, y) in enumerate(zip(a, b, strict=False)) if x != y), len(a))]
    want = sorted((dotted(o), dotted(at[k + 7]), dotted(lca(o, at[k + 7]))) for k, o in at.items() if k + 7 in at)
    assert want and sorted((r.a, r.b, r.lca) for r in QUERIES["common_ancestors"](spark, DATA).collect()) == want


def test_scans_grow_with_predicates_one_by_one(spark):
    from treelabel.operators.joins import stored
    from treelabel.plans.xpath import tags_of, xpath
    from treelabel.shared import written
    from treelabel.sources.trees import star

    nodes = written(stored(star(spark, DATA, True).where("tag in ('order', 'status', 'priority')")))
    scans = [_plan(xpath(nodes, "//order" + "[@status = 'F' or @priority = '1-URGENT']" * n)).count("FileScan") for n in range(5)]
    steps = {b - a for a, b in zip(scans, scans[1:], strict=False)}
    assert len(steps) == 1 and steps.pop() <= 4
    assert tags_of("//a[b/@c = 'x' and not(@d)]/e[1]") == {"a", "b", "c", "d", "e"}
    assert tags_of("//a/*") is tags_of("//a[text()]") is tags_of("//a/following::b") is tags_of("//a//b[1]") is None


def test_axes_by_path_store_no_labels_and_no_values(spark, monkeypatch):
    from treelabel.operators.axes import BY_LABEL
    from treelabel.workloads import queries

    kept = {}
    monkeypatch.setattr(queries, "store", lambda df: kept.setdefault("rows", df))
    for name in ("attribute", "child", "following"):
        kept.clear()
        QUERIES["axes_" + name](spark, DATA)
        assert ("label" in kept["rows"].columns) == (name in BY_LABEL) and "value" not in kept["rows"].columns


@pytest.mark.parametrize("name", "capacity_20_bytes chain_135 code_tables codec_examples fanout_bits".split())
def test_codes_and_capacities_read_a_given_table(spark, name):
    assert [f for f in QUERIES[name](spark, DATA).inputFiles() if f.endswith("/lineitem.parquet")]


@pytest.mark.parametrize("name", ["index_bytes", "star_attribute_labels"])
def test_money_is_written_as_sql_writes_it(spark, tmp_path, name):
    import duckdb

    odd = "([-0.0, -0.001, -0.005, 0.005, 1.005, 9.995, -9.995, 99.995, NULL, 'nan', 'inf', '-inf', 1e15]::DOUBLE[])"
    con = duckdb.connect()
    keys = {"region": "r_regionkey", "nation": "n_nationkey", "customer": "c_custkey", "orders": "o_orderkey", "lineitem": "l_partkey"}
    money = {"customer": ["c_acctbal"], "orders": ["o_totalprice"], "lineitem": ["l_quantity", "l_extendedprice"]}
    for table, key in keys.items():
        values = ", ".join(f"CASE WHEN {key} % 3 = 0 THEN {odd}[({key} % 13 + 1)::INT] ELSE {c} END AS {c}" for c in money.get(table, ()))
        con.execute(f"COPY (SELECT * {f'REPLACE ({values})' if values else ''} FROM '{DATA}/{table}.parquet') TO '{tmp_path}/{table}.parquet'")
        con.execute(f"CREATE VIEW {table} AS SELECT * FROM '{tmp_path}/{table}.parquet'")
    assert con.execute("SELECT count(*) FROM customer WHERE printf('%.2f', c_acctbal) = '-0.00'").fetchall()[0][0]
    got, want = rows_of(QUERIES[name](spark, str(tmp_path))), rows_of(_Relation(con, ORACLES[name]))
    assert got == want
