"""The Spark engine against the local one, schedules, plans and the driver contract."""

import os
import random
import sys

import duckdb
import pytest
from pyspark.sql import Row

from treepaths import catalog
from treepaths.lang import parse, parse_relative
from treepaths.plans import interval, local, pairs
from treepaths.plans.schedule import IllegalSchedule, Move, Schedule, Start, any_legal, mixed, single
from treepaths.sources import store
from treepaths.tree import Tree, naive, shred_html
from test_trees import random_path, random_tree

SF = "/root/testdata/sf0.001"
ROOT = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
PAGES = [Row(page_id=1, html="<a><b><a><c>1</c></a><b></b></b><c>x</c></a>"), Row(page_id=2, html=None), Row(page_id=3, html=""), Row(page_id=4, html="<b><c>1</c><a></a><a><b></b></a></b>")]


@pytest.fixture(scope="module")
def small(spark):
    df = spark.createDataFrame(PAGES, "page_id long, html string")
    return df, store.TagStore(store.materialise(store.shred_pages(df), "small"))


@pytest.mark.parametrize("query", ["//a", "//a/b", "//b//c", "/a/b/ancestor::a", "//c/preceding::b", "//b/following::c", "//a[c=1]", "//b[not(a) or c]", "//a/following-sibling::a", "//b/descendant-or-self::*/self::a", "//*[c and not(b)]", "//c/ancestor-or-self::*", "//b[a[c]]"])
def test_spark_equals_local(small, query):
    pages, nodes = small
    want = {(r.page_id, r.pre) for r in local.evaluate_pages(pages, query, "naive").collect()}
    n = len(parse(query))
    for strategy in ("top_down", "bottom_up", "minimum", "by_value", "cost", mixed(n), *[single(i, n) for i in range(1, n + 1)]):
        got = [(r.doc_id, r.node_id) for r in interval.evaluate(nodes, query, strategy).collect()]
        assert sorted(got) == sorted(want), strategy


def forest(spark, rng, documents):
    """Random trees, and one store that holds them all."""
    trees = [random_tree(rng) for _ in range(documents)]
    rows = [(i, 0, 0, 0, v, t.end[v], 0, 0, t.parent[v] or None, t.level[v], "elem", t.names[v], t.value[v], float(t.value[v]) if t.value[v] == "1" else None, i, v, None, None) for i, t in enumerate(trees) for v in range(1, len(t.names))]
    return trees, store.TagStore(store.materialise(spark.createDataFrame(rows, store.NODE), "forest"))


@pytest.mark.parametrize("seed", range(6))
def test_random_schedules_on_random_forests(spark, seed):
    """Sets, tokens with both ends, modules and adaptive control equal the plain evaluator, whatever the schedule."""
    rng = random.Random(seed)
    trees, nodes = forest(spark, rng, 30)
    query = random_path(rng)
    steps = parse(query)
    want = sorted((i, v) for i, t in enumerate(trees) for v in naive(t, steps))
    ids = lambda df: sorted((r.doc_id, r.node_id) for r in df.select("doc_id", "node_id").collect())
    plan = any_legal(len(steps), rng)
    assert ids(interval.evaluate(nodes, query, plan)) == want, (query, plan)
    assert ids(pairs.evaluate(nodes, query, plan)) == want, (query, plan)
    assert ids(interval.evaluate(nodes, query, rng.choice(["top_down", "bottom_up", "minimum", "by_value", "cost", "adaptive"]))) == want, query
    vias = [(i, ((k, j),)) for i, s in enumerate(steps, 1) for k, f in enumerate(s.filters) for j in range(len(f.path))]
    if vias:
        i, via = rng.choice(vias)
        assert ids(interval.evaluate(nodes, query, single(i, len(steps), via))) == want, (query, via)
    assert ids(local.relational(nodes.nodes, query)) == want, query


@pytest.fixture(scope="module")
def tiny(spark, tmp_path_factory):
    """A star of few rows with orphans, as tables, its store and its tree."""
    rng, at = random.Random(2), str(tmp_path_factory.mktemp("tiny"))
    tables = {
        "region": ("r_regionkey int, r_name string", [(0, "x"), (1, "y"), (5, "z")]),
        "nation": ("n_nationkey int, n_name string, n_regionkey int", [(0, "a", 1), (1, "b", 0), (2, "c", 1), (3, "orphan", 9)]),
        "customer": ("c_custkey long, c_name string, c_nationkey int, c_acctbal double, c_mktsegment string", [(i, f"c{i % 3}", i % 5, 1.0 * (i % 2), "m") for i in range(9)]),
        "supplier": ("s_suppkey long, s_name string, s_nationkey int, s_acctbal double", [(i, "s", 0, 1.0 * i) for i in range(2)]),
        "part": ("p_partkey long, p_name string, p_brand string, p_type string, p_size int, p_retailprice double", [(i, "p", "b", rng.choice(["PROMO", "o"]), i, 1.0) for i in range(3)]),
        "orders": ("o_orderkey long, o_custkey long, o_orderstatus string, o_totalprice double, o_orderdate timestamp, o_orderpriority string", [(i, rng.randrange(11), rng.choice("OF"), 1.0, None, rng.choice(["1-URGENT", "2"])) for i in range(14)]),
        "lineitem": ("l_orderkey long, l_partkey long, l_suppkey long, l_linenumber int, l_quantity double, l_extendedprice double, l_discount double, l_tax double, l_returnflag string, l_linestatus string, l_shipdate timestamp", [(rng.randrange(17), 1, 1, rng.randrange(3), float(rng.randrange(3)), 1.0 * i, 0.0, 0.0, rng.choice("RN"), "O", None) for i in range(30)]),
    }
    for name, (schema, rows) in tables.items():
        spark.createDataFrame(rows, schema).write.parquet(f"{at}/{name}.parquet")
    made = store.star(spark, at)
    rows = sorted(made.nodes.collect(), key=lambda r: (r.sp, r.frag, r.node_id))
    t, number = Tree(), {}
    for r in rows:
        number[r.sp, r.frag, r.node_id] = t.add(r.name, 0 if r.parent_id is None else number[r.psp, r.pfrag, r.parent_id], r.value)
    return made, t.close(), number


STAR_PATHS = [
    "//customer//l_returnflag", "/site/regions/region/nation/customer/order/lineitem", "//order[lineitem/l_returnflag='R']/o_orderstatus", "//lineitem[following-sibling::lineitem]", "//order/preceding-sibling::order",
    "//l_returnflag/ancestor::order/o_orderstatus", "//nation[customer[order[lineitem/l_quantity=2]]]", "//customer[not(order/o_orderpriority='1-URGENT')]/c_name", "//part[p_type='PROMO' or p_size=2]", "//lineitem/following::supplier",
    "//supplier/preceding::order", "//order/following::customer/c_name", "//o_orderstatus/parent::*", "//customer/*", "//l_tax/ancestor::*", "//region/descendant::o_orderpriority", "//nation/descendant-or-self::nation", "//c_name/following-sibling::order/lineitem",
    "//order/ancestor-or-self::*/self::customer", "//lineitem[l_quantity=1 and not(l_returnflag='R')]/parent::order", "/site/*/supplier/s_acctbal", "//c_name/child::order", "//order/self::customer", "//region[nation/customer/c_acctbal=1]/nation", "//nation/preceding::*/self::nation",
]


@pytest.mark.parametrize("query", STAR_PATHS)
def test_rows_and_spine(tiny, query):
    """Stores of rows against the plain evaluator on the same nodes, under several schedules."""
    made, t, number = tiny
    steps = parse(query)
    want = sorted(naive(t, steps))
    n = len(steps)
    rng = random.Random(query)
    for plan in (rng.choice(["top_down", "bottom_up", "by_value"]), any_legal(n, rng)):
        got = [number[r.sp, r.frag, r.node_id] for r in interval.evaluate(made, query, plan).collect()]
        assert sorted(got) == want, plan
    if len(query) < 30:
        got = [number[r.sp, r.frag, r.node_id] for r in pairs.evaluate(made, query, mixed(n)).collect()]
        assert sorted(got) == want


def test_pairs_of_given_nodes(spark):
    trees, nodes = forest(spark, random.Random(50), 20)
    for query in ("descendant::a/b", "following-sibling::*", "ancestor::b[a]", ".//c/preceding::*"):
        steps = parse_relative(query)
        got = {(r.src.doc_id, r.src.node_id, r.dst.node_id) for r in pairs.evaluate_pairs(nodes, query, nodes.by_name("a")).collect()}
        assert got == {(i, v, w) for i, t in enumerate(trees) for v in t.named("a") for w in naive(t, steps, {v})}


def test_filters_of_the_relational_baseline(spark):
    html = "<a><b>5</b></a><a></a><a><c>5</c></a>"
    nodes = store.shred_pages(spark.createDataFrame([(1, html)], "page_id long, html string"))
    t = shred_html(html)
    for query in ("//a[b=5]", "//a[not(b)]", "//a[b or c]", "//a[b=4]", "//a[b and c]", "//a[c='5']/following-sibling::a", "//a[not(b or c)]/preceding-sibling::a[b]"):
        assert sorted(r.node_id for r in local.relational(nodes, query).collect()) == sorted(naive(t, parse(query))), query


def test_changed_files_give_new_answers(spark, tmp_path):
    at = str(tmp_path)
    for n in (3, 5):
        spark.range(n).selectExpr("id as doc_id", "'t' as text", "'en' as lang", "'s' as source", "id as n_chars").write.mode("overwrite").parquet(f"{at}/documents.parquet")
        spark.range(2).selectExpr("id as doc_id", "1 as quality", "cast(id as int) as toxic").write.mode("overwrite").parquet(f"{at}/labels.parquet")
        assert interval.evaluate(store.corpus(spark, at), "//document/lang").count() == n
        assert store.corpus(spark, at).count("document") == n


def test_many_regions(spark, tmp_path):
    at = str(tmp_path)
    spark.range(1100).selectExpr("cast(id as int) as r_regionkey", "'r' as r_name").write.parquet(f"{at}/region.parquet")
    spark.range(11000).selectExpr("cast(id as int) as n_nationkey", "'n' as n_name", "cast(id % 1100 as int) as n_regionkey").write.parquet(f"{at}/nation.parquet")
    spark.range(11000).selectExpr("id as c_custkey", "'c' as c_name", "cast(id as int) as c_nationkey", "0d as c_acctbal", "'m' as c_mktsegment").write.parquet(f"{at}/customer.parquet")
    for t, of in (("orders", "orders"), ("lineitem", "lineitem"), ("supplier", "supplier"), ("part", "part")):
        spark.read.parquet(f"{SF}/{of}.parquet").limit(0).write.parquet(f"{at}/{t}.parquet")
    made = store.star(spark, at)
    assert interval.evaluate(made, "/site/regions/region/nation/customer").count() == 11000
    assert interval.evaluate(made, "//region[nation/customer]").count() == 1100


def test_quotes_in_constants(spark):
    nodes = store.TagStore(store.shred_pages(spark.createDataFrame([(1, "<a><b>it's</b></a>")], "page_id long, html string")))
    for strategy in ("by_value", "adaptive", "cost"):
        assert interval.evaluate(nodes, '//a[b="it\'s"]', strategy).count() == 1


def test_lookup_in_rows_has_no_exchange(spark):
    """A comparison with a leaf of the row is a pushed filter, for every strategy."""
    for key in ("m_w_q6_min", "m_w_q6_bu", "m_w_q6_td", "m_w_x2_min"):
        plan = catalog.queries()[key](spark, SF)._jdf.queryExecution().executedPlan().toString()
        assert "Exchange" not in plan and ("EqualTo(o_orderpriority,1-URGENT)" in plan or key == "m_w_x2_min"), plan


def test_illegal_schedules():
    steps = parse("//a[not(b)]/c[d/e]")
    ops = {
        "no state": (Start(5),), "no filter path": (Start(1, ((0, 0),)), Move(1, True), Move(2)), "root has none": (Start(0, ((0, 0),)), Move(1), Move(2)), "no step in it": (Start(2, ((0, 2),)), Move(2, True), Move(1, True)),
        "no tokens": (Start(0), Move(2)), "twice": (Start(0), Move(1), Move(1)), "late start": (Start(0), Move(1), Start(1), Move(2)), "late start at a fired step": (Start(2), Move(2, True), Start(1), Move(1, True)), "gap": (Start(0), Start(2), Move(1)), "two starts": (Start(0), Start(0), Move(1), Move(2)),
    }
    for name, bad in ops.items():
        with pytest.raises(IllegalSchedule):
            Schedule(bad).validate(steps)
            pytest.fail(name)
    with pytest.raises(IllegalSchedule):
        Schedule(single(0, 2).ops, "sideways").validate(steps)
    for good in ((Start(0), Start(2), Move(1), Move(2, True)), (Start(2, ((0, 0),)), Move(2, True), Move(1, True)), (Start(2), Move(2, True), Start(0), Move(1))):
        Schedule(good).validate(steps)


def test_random_schedules_are_legal():
    for seed in range(300):
        rng = random.Random(seed)
        n = rng.randint(1, 6)
        any_legal(n, rng).validate(parse("/a" * n))
        mixed(n).validate(parse("/a" * n))


def test_no_cartesian_product(spark):
    for key in ("m_w_q5_min", "m_w_a4_td", "m_w_a2p_bu"):
        plan = catalog.queries()[key](spark, SF)._jdf.queryExecution().executedPlan().toString()
        assert "CartesianProduct" not in plan


@pytest.mark.parametrize("key", ["m_w_a4_td", "m_w_q5_min", "m_w_b3c_bu", "m_w_x11_min", "m_w_x3_min", "op_agg_listagg", "op_st_tumble"])
def test_against_sql(spark, key):
    for t in ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "labels", "conversations", "pages"):
        duckdb.sql(f"create or replace view {t} as select * from '{SF}/{t}.parquet'")
    got = catalog.queries()[key](spark, SF)
    want = duckdb.sql(catalog.oracle_sql()[key])
    order = sorted(got.columns)
    assert order == sorted(want.columns)
    assert sorted(map(str, (tuple(r[c] for c in order) for r in got.collect()))) == sorted(map(str, want.select(", ".join(order)).fetchall()))


def test_products_of_floats_stay_floats(spark, tmp_path):
    """0.029 as a float times 1000 is 29 in float arithmetic, as in SQL, and less than 29 in double arithmetic."""
    spark.createDataFrame([(1, [0.029, 0.007, -0.029]), (2, [])], "vec_id long, embedding array<float>").write.parquet(f"{tmp_path}/embeddings.parquet")
    assert sorted(map(tuple, catalog.queries()["op_a_aggregate"](spark, str(tmp_path)).collect())) == [(1, 29 + 7 - 29), (2, 0)]


def test_contract_without_session():
    """The driver may ask for the queries before it starts a session."""
    import subprocess

    code = "import __spark_entry__ as e; assert set(e.oracle_sql()) <= set(e.queries())"
    subprocess.run([sys.executable, "-c", code], cwd=ROOT, check=True)


def test_pieces_in_any_order(spark):
    """The stream over documents in pieces keeps early pieces and answers as the whole document does."""
    from treepaths.plans.local import evaluate_pages
    from treepaths.streaming import windows

    html = "<html><nav><ul>" + "<li><a>x</a><br></li>" * 30 + "</ul></nav><a>y</a></html>"
    pages = spark.createDataFrame([(1, html), (2, "<nav><a></nav><a>"), (3, ""), (4, None)], "page_id long, html string")
    want = sorted(map(tuple, evaluate_pages(pages, "//nav//a").collect()))
    parts = windows.pieces(pages).collect()
    assert len(parts) > 4
    path = windows.shared_path(spark, "pieces")
    rows = sorted(parts, key=lambda r: -r.seq)
    for r in rows:
        spark.createDataFrame([r], "page_id long, seq long, tags array<string>").write.mode("append").parquet(path)
    stream = spark.readStream.schema("page_id long, seq long, tags array<string>").option("maxFilesPerTrigger", 1).parquet(path)
    got = sorted(map(tuple, windows.drain(windows.open_elements(stream, ("nav", "a"))).collect()))
    assert got == want and len(want) == 31


def test_source_reads_row_groups(spark):
    from treepaths.sources import folder, store

    pages = spark.createDataFrame([(1, "<p><b>x</b></p>"), (2, None), (3, "")], "page_id long, html string")
    path = store.shared_path(spark, "html")
    pages.write.parquet(path)
    got = folder.read(spark, path)
    assert sorted(map(tuple, got.select("doc_id", "node_id", "name").collect())) == [(1, 1, "p"), (1, 2, "b")]


def test_functions_on_odd_rows(spark):
    from treepaths.functions import udf

    udf.register(spark)
    spark.createDataFrame([(1, "<a></a>"), (2, None), (3, "")], "page_id long, html string").createOrReplaceTempView("odd")
    got = spark.sql("select page_id, tp_count(html, '//a'), tp_exists(html, '//a'), tp_first(html, '//a'), size(tp_eval(html, '//a')) from odd").collect()
    assert sorted(map(tuple, got)) == [(1, 1, True, 1, 1), (2, 0, False, None, 0), (3, 0, False, None, 0)]
