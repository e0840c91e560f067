"""Rows of the export with short cells give the answers of its nodes, and little of them is written to disk."""

import os
import random

import numpy as np
import pytest

from pathforest import api, more_workloads
from pathforest.index.events import tag_events
from pathforest.index.positions import number_events
from pathforest.index.rows import RowForm
from pathforest.match import automaton, focused, per_query
from pathforest.operators.prefix_sums import shared_dir
from pathforest.query.paths import parse_paths
from pathforest.query.prefix import build_prefix_tree
from pathforest.trees import families

PATHS = parse_paths(
    {
        "a": '//lineitem/l_returnflag/"R"', "b": '//orders//"F"', "c": "/db/region/nation/n_name", "d": "//nation//lineitem", "e": '/db//o_orderstatus/"F"', "f": "//customer/lineitem",
        "g": '//customer//l_linestatus//"O"', "h": '//"1.50"', "i": "/region", "j": "//db//db", "k": "//region/r_name", "l": '//l_shipdate/"2020-01-02"', "m": "//l_tax", "n": '//"none"',
    }
)


@pytest.fixture(scope="module")
def odd(spark, tmp_path_factory):
    """Null, repeated and dangling keys, null values, repeated rows; one order has most of the line items."""
    path, rng = tmp_path_factory.mktemp("odd"), random.Random(7)
    some = lambda *x: rng.choice([None, *x])
    tables = {
        "region": ([(0, "ASIA"), (1, None), (1, "F"), (None, "R")], "r_regionkey int, r_name string"),
        "nation": ([(i, some("F", "X"), rng.randrange(2)) for i in range(6)] + [(None, "O", 0)], "n_nationkey int, n_name string, n_regionkey int"),
        "customer": ([(some(1, 2, 3, 4), some("c"), rng.randrange(7), some(1.5), some("F", "BUILDING")) for _ in range(12)], "c_custkey long, c_name string, c_nationkey int, c_acctbal double, c_mktsegment string"),
        "orders": ([(some(1, 2, 3, 9), some(1, 2, 3, 5), some("F", "O"), some(1.5, 2.0), None, some("R")) for _ in range(20)], "o_orderkey long, o_custkey long, o_orderstatus string, o_totalprice double, o_orderdate timestamp, o_orderpriority string"),
        "lineitem": (
            [(some(1, 1, 1, 1, 2, 9), 1, None, some(1, 2), some(1.5), 2.0, some(0.1), some(1.5), some("R", "F"), some("O", "F"), None) for _ in range(60)] + [(1, 1, 1, 1, 1.5, 1.5, 1.5, 1.5, "R", "O", None)] * 3,
            "l_orderkey long, l_partkey long, l_suppkey long, l_linenumber int, l_quantity double, l_extendedprice double, l_discount double, l_tax double, l_returnflag string, l_linestatus string, l_shipdate timestamp",
        ),
    }
    for name, (rows, kinds) in tables.items():
        spark.createDataFrame(rows, kinds).write.parquet(f"{path}/{name}.parquet")
    return str(path)


def as_dict(df):
    return {r.query_id: r.n for r in df.collect()}


@pytest.mark.parametrize("method", METHODS := ["focused", "automaton"])
@pytest.mark.parametrize("extra", [0, 100])
def test_rows_count_like_nodes(spark, odd, method, extra):
    wanted = as_dict(api.match_index(families.relational_tree(spark, odd, columns=True), PATHS, method, "counts"))
    assert len(wanted) >= 9
    values = [*build_prefix_tree(PATHS).labels("v"), *(f"x{i}" for i in range(extra))]
    form = families.relational_form(spark, odd, values)
    assert form.width == (2 if extra else 1)
    rows = families.relational_run(spark, odd, form)
    for size in (1, 7, api.ROWS):
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "3")
        assert as_dict(api.match_rows(rows, form, PATHS, method, size)) == wanted
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")


@pytest.mark.parametrize("method", METHODS)
@pytest.mark.parametrize("regions", [True, False])
def test_customers_of_a_nation_without_region_are_in_none(spark, odd, tmp_path, method, regions):
    one = lambda name, rows: spark.createDataFrame(rows, spark.read.parquet(f"{odd}/{name}.parquet").schema).write.parquet(f"{tmp_path}/{name}.parquet")
    one("region", [(0, "A"), (5, "B")] if regions else [])
    one("nation", [(1, "in", 0), (2, "none", None), (3, "gone", 4), (4, "late", 9)])
    one("customer", [(k, "c", k, 1.0, "F") for k in (1, 2, 3, 4)])
    one("orders", [(k, k, "F", 1.0, None, "x") for k in (1, 2, 3, 4)])
    one("lineitem", [(k, 1, 1, i, 1.0, 1.0, 1.0, 1.0, "R", "F", None) for k in (1, 2, 3, 4) for i in range(3)])
    paths = ["//customer//lineitem", "//nation//lineitem", "/db//orders", "//region//lineitem/l_returnflag", "/db/customer", "//region/nation/customer/orders", "//lineitem", '//orders//"F"']
    wanted = {"//customer//lineitem": 12, "//nation//lineitem": 3, "/db//orders": 4, "//region//lineitem/l_returnflag": 3, "//region/nation/customer/orders": 1, "//lineitem": 12, '//orders//"F"': 16}
    form = families.relational_form(spark, str(tmp_path), ["F"])
    rows = families.relational_run(spark, str(tmp_path), form)
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "2")
    for size in (1, 5, 1000):
        found = as_dict(api.match_rows(rows, form, parse_paths(paths), method, size))
        assert found == (wanted if regions else {k: n for k, n in wanted.items() if "region" not in k and "nation" not in k})
    spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")


@pytest.mark.parametrize("method", METHODS)
def test_rows_of_empty_tables_and_what_they_reject(spark, odd, tmp_path, method):
    for name in families.CHAIN:
        spark.read.parquet(f"{odd}/{name}.parquet").limit(0).write.parquet(f"{tmp_path}/{name}.parquet")
    form = families.relational_form(spark, str(tmp_path))
    rows = families.relational_run(spark, str(tmp_path), form)
    assert as_dict(api.match_rows(rows, form, parse_paths(["/db", "//region"]), method)) == {"/db": 1}
    with pytest.raises(ValueError, match="does not hold"):
        api.match_rows(rows, form, PATHS, method)
    with pytest.raises(ValueError, match="method"):
        api.match_rows(rows, form, parse_paths(["/db"]), "per_query")


def test_spelled_nodes_are_the_nodes_of_the_tree(spark, sf_dir):
    form = families.relational_form(spark, sf_dir, ["R", "F"])
    rows = families.relational_run(spark, sf_dir, form).coalesce(1)
    wanted = {("e", "lineitem"), ("e", "db"), ("e", "o_orderdate"), ("e", "customer"), ("v", "R"), ("v", "F")}
    import pyarrow as pa

    table = pa.Table.from_pandas(rows.toPandas())
    (cut,) = api._cuts(iter(table.to_batches()), form, table.num_rows)
    tree = families.relational_tree(spark, sf_dir, columns=True).where("label IN ('lineitem', 'db', 'o_orderdate', 'customer') AND kind = 'e' OR kind = 'v' AND label IN ('R', 'F')")
    nodes = {}
    for x in tree.select("kind", "label", "l", "r", "d").collect():
        nodes.setdefault((x.kind, x.label), []).append((x.l, x.r, x.d))
    _, streams = cut.streams(wanted)
    spelled = {k: list(zip(*(c.tolist() for c in s), strict=True)) for k, s in streams.items()}
    # line items of one order and number may lie in another order, and so may what is below them
    assert {k: len(v) for k, v in spelled.items()} == {k: len(v) for k, v in nodes.items()}
    for key in (("e", "db"), ("e", "o_orderdate"), ("e", "customer")):
        assert spelled[key] == sorted(nodes[key])


@pytest.mark.parametrize("seed", range(8))
def test_counts_by_arrays_and_by_settings_are_those_of_the_stacks(seed):
    rng = random.Random(seed)
    body = "".join(rng.choice(["<a>", "<b>", "<c>", "</a>", "</b>", "x", "</c>"]) for _ in range(400))
    step = lambda: rng.choice(["/", "//", "//"]) + rng.choice("abc")
    paths = parse_paths({f"q{i}": "".join(step() for _ in range(rng.randint(1, 5))) + rng.choice(["", '/"x"', '//"x"']) for i in range(60)})
    tree, events = build_prefix_tree(paths), list(tag_events(f"<c>{body}", fmt="xml"))
    nodes = sorted(number_events(events))
    streams = api.as_arrays(api.streams_of(events))
    for low in (0, len(events) // 2):
        wanted = per_query.run_document(build_prefix_tree(paths, share=False), streams, "counts", low=low).counts
        assert focused.Focused(tree).counts(streams, low) == wanted
        machine = automaton.Navigation(automaton.compile_automaton(tree))
        for skip in (sum(n[0] < low for n in nodes),) * 2:
            machine.read(np.array([n[2] for n in nodes]), np.array([machine.code_of.get((n[4], n[3]), 0) for n in nodes]), skip)
        assert {q: n for q, n in machine.counts().items()} == {q: 2 * n for q, n in wanted.items()}


def test_counts_beyond_64_bits_are_left_to_the_stacks():
    tree = build_prefix_tree(parse_paths({"q": "//a" * 30}))
    events = [("S", "a")] * 200 + [("E", "a")] * 200
    streams = api.as_arrays(api.streams_of(events))
    assert focused.Focused(tree).counts(streams) is None
    ((_, sink),) = focused.Focused(tree).answers(focused.Line([0], [0], [0]), streams, "counts")
    machine = automaton.Navigation(automaton.compile_automaton(tree))
    machine.read(np.arange(1, 201), np.ones(200, int))
    assert machine.counts() == sink.counts and sink.counts["q"] > 1 << 63


def test_a_form_of_columns_and_cells_that_differ_is_an_error(spark):
    form = RowForm((("db", ("x",)),))
    rows = spark.createDataFrame([(1, 0, "10")], "d int, lost int, cells string")
    with pytest.raises(Exception, match="as many cells"):
        api.match_rows(rows, form, parse_paths(["/db"])).collect()


@pytest.mark.parametrize("query", ["many_queries_rel", "rel_value_predicate_automaton"])
def test_the_export_passes_little_disk(spark, query):
    folder = "/root/testdata/sf0.01"
    manager = spark.sparkContext._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager()

    def on_disk():
        shared = shared_dir(spark).removeprefix("file:")
        held = {f"{d}/{x}": os.path.getsize(f"{d}/{x}") for d, _, names in os.walk(shared) for x in names}
        files = manager.getAllFiles()
        return held | {files.apply(i).getPath(): files.apply(i).length() for i in range(files.size())}

    before = on_disk()
    found = more_workloads.QUERIES[query](spark, folder)
    assert found.count()
    written = sum(n for f, n in on_disk().items() if f not in before)
    assert written < 4 * sum(os.path.getsize(f"{folder}/{t}.parquet") for t in families.CHAIN)
