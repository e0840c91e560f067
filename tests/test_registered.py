"""Every registered query of the engine against its SQL, and what SQL cannot say against plain Python."""

import duckdb
import pandas as pd
import pytest
from pyspark.sql import functions as F

from pathforest import experiments, more_workloads, operator_workloads, workloads
from pathforest.functions import columns, udfs
from pathforest.index.positions import shred
from pathforest.operators import answers, structure
from pathforest.query.paths import parse_paths
from pathforest.query.prefix import build_prefix_tree
from pathforest.sources import files
from pathforest.streaming import standing

SQL = workloads.ORACLE_SQL | operator_workloads.ORACLE_SQL | more_workloads.ORACLE_SQL
QUERIES = workloads.QUERIES | operator_workloads.QUERIES | more_workloads.QUERIES
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="module")
def database(sf_dir):
    held = duckdb.connect()
    for t in TABLES:
        held.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf_dir}/{t}.parquet'")
    return held


def ordered(rows, names):
    place = sorted(range(len(names)), key=lambda i: names[i])
    return sorted(str([row[i] for i in place]) for row in rows)


@pytest.mark.parametrize("name", sorted(SQL))
def test_query_equals_its_sql(spark, database, sf_dir, name):
    found = QUERIES[name](spark, sf_dir)
    wanted = database.execute(SQL[name])
    names = [c[0] for c in wanted.description]
    assert sorted(found.columns) == sorted(names)
    assert ordered([tuple(r) for r in found.collect()], found.columns) == ordered(wanted.fetchall(), names)


def test_approximate_counts_are_near(spark, sf_dir):
    exact = {r.query_id: r.n for r in operator_workloads.distinct_nodes_pages(spark, sf_dir).collect()}
    rough = {r.query_id: r.n for r in operator_workloads.distinct_nodes_pages_approx(spark, sf_dir).collect()}
    assert exact.keys() == rough.keys() and all(abs(rough[q] - n) <= 0.2 * n + 2 for q, n in exact.items())


def test_experiments_reproduce_the_trend(spark, sf_dir):
    found = experiments.QUERIES["sweep_random"](spark, sf_dir).collect()
    sizes = sorted({r.tags for r in found})
    rows = {(r.tags, r.queries): r for r in found}
    large = sizes[-1]
    assert rows[large, 1].ratio > 3 > 1 > rows[large, 25_000].ratio  # few queries favour the index, many navigation
    assert rows[large, 1].ratio > rows[large, 500].ratio > rows[large, 25_000].ratio
    assert all(r.ratio_with_index <= r.ratio and r.read <= r.elements * 25_000 for r in found)
    assert rows[large, 1].per_query_ratio < 5 and rows[large, 1000].per_query_ratio > rows[large, 1].per_query_ratio
    work = {(r.method, r.queries): r for r in experiments.work_sweep_pages(spark, sf_dir).collect()}
    assert work["focused", 1].read <= work["per_query", 1].read <= work["automaton", 1].read
    assert len({work[m, 100].matches for m in ("focused", "per_query", "automaton")}) == 1


def test_interval_join_counts_each_pair_once(spark):
    a = spark.createDataFrame([(1, 0, 95), (2, 30, 20), (3, None, 5), (4, -25, -11)], "a bigint, a0 bigint, a1 bigint")
    b = spark.createDataFrame([(1, 5, 60), (2, 95, 99), (3, 96, 200), (4, -15, -2)], "b bigint, b0 bigint, b1 bigint")
    found = structure.interval_join(a, b, ("a0", "a1"), ("b0", "b1"), 10).select("a", "b").collect()
    assert sorted(map(tuple, found)) == [(1, 1), (1, 2), (4, 4)]
    with pytest.raises(ValueError):
        structure.interval_join(a, a, ("a0", "a1"), ("a0", "a1"), 10)


def test_column_functions_at_their_edges(spark):
    row = spark.createDataFrame([("<a x=\"1\" y='2' x=\"3\">", "", None)], "tag string, empty string, nothing string")
    got = row.select(
        columns.attrs_map("tag").alias("m"), columns.attrs_map("empty").alias("e"), columns.attrs_map("nothing").alias("n"), columns.json_nodes("tag").alias("j"),
        columns.path_has(F.array(F.lit("a"), F.lit("b")), ["b", "a"]).alias("wrong"), columns.path_has(F.array(F.lit("a"), F.lit("c"), F.lit("b")), ["a", "b"]).alias("right"),
        columns.path_suffix(F.array(F.lit("a")), 3).alias("s"), columns.decode_entities(F.lit("&amp;lt;&gt;")).alias("d"), columns.tokenise_tags(F.lit("<!-- <x> --><a/><b></b>")).alias("t"),
    ).first()
    assert got.m == {"x": "1", "y": "2"} and got.e == {} and got.n is None
    assert (got.wrong, got.right, got.s, got.d, got.t) == (False, True, ["a"], "&lt;>", ["a", "b", "/b"])


def test_recursion_degree_by_both_forms(spark):
    rows = spark.createDataFrame([(1, "p"), (1, "b"), (1, "p"), (2, "b"), (3, None)], "g int, label string")
    by_udf = {r.g: r.k for r in rows.groupBy("g").agg(udfs.recursion_degree("label").alias("k")).collect()}
    assert by_udf == {1: 2, 2: 1, 3: 0}
    arrays = rows.groupBy("g").agg(udfs.path_recursion(F.collect_list("label")).alias("k"))
    assert {r.g: r.k for r in arrays.collect()} == by_udf


def test_readers_give_bodies(spark, tmp_path):
    (tmp_path / "x.html").write_text("<a>\n<b/></a>")
    assert [r.body for r in files.read_bodies(spark, str(tmp_path / "x.html")).collect()] == ["<a>\n<b/></a>"]
    (tmp_path / "x.json").write_text('{"id": 7, "body": "<a/>"}\n')
    assert [tuple(r) for r in files.read_bodies(spark, str(tmp_path / "x.json"), "json", id_col="id").collect()] == [(7, "<a/>")]
    (tmp_path / "x.xml").write_text("<r><o><k>1</k></o><o><k>2</k></o></r>")
    assert sorted(r.k for r in files.read_xml(spark, str(tmp_path / "x.xml"), "o").collect()) == [1, 2]
    with pytest.raises(ValueError):
        files.read_bodies(spark, str(tmp_path), "avro")


def test_markup_keeps_values(spark):
    nodes = shred(spark.createDataFrame([(1, "<a>x &lt; y<b/>&amp;</a>")], "doc_id bigint, body string"), fmt="xml")
    assert files.to_markup(nodes).first().body == "<a>x &lt; y<b></b>&amp;</a>"


def test_tags_out_of_order_and_twice_give_each_match_once(spark, tmp_path):
    events = [("S", "A"), ("S", "B"), ("S", "B"), ("V", "x"), ("E", "B"), ("E", "B"), ("E", "A")]
    numbered = [(1, i, k, x) for i, (k, x) in enumerate(events, 1)]
    batches = [numbered[3:5] + numbered[:1], numbered[1:3] + numbered[:2], numbered[5:] + numbered[2:4], numbered[:3]]
    for i, rows in enumerate(batches):
        pd.DataFrame(rows, columns=["doc_id", "seq", "ev", "label"]).to_parquet(tmp_path / f"{i}.parquet")
    stream = spark.readStream.schema("doc_id bigint, seq bigint, ev string, label string").option("maxFilesPerTrigger", 1).parquet(str(tmp_path))
    found = standing.match_stream(stream, parse_paths({"bb": "//B/B", "ax": '/A//"x"', "ab": "//A//B"}))
    run = found.writeStream.format("memory").queryName("pathforest_tags").trigger(availableNow=True).start()
    run.awaitTermination(60)
    got = sorted((r.query_id, list(r.starts)) for r in spark.table("pathforest_tags").collect())
    assert got == [("ab", [1, 2]), ("ab", [1, 3]), ("ax", [1, 4]), ("bb", [2, 3])]


def test_refreshed_queries_serve_each_batch(spark, tmp_path):
    spark.createDataFrame([(1, "<a><b/></a>")], "doc_id bigint, body string").write.parquet(str(tmp_path / "in"))
    from pathforest.query.paths import queries_to_df

    stream = spark.readStream.schema("doc_id bigint, body string").parquet(str(tmp_path / "in"))
    table = lambda: queries_to_df(spark, parse_paths({"q": "//a/b", "z": "//c"}))
    out = str(tmp_path / "out")
    writer = standing.refresh_queries(stream, table, lambda df, n: df.write.mode("overwrite").parquet(f"{out}/{n}"), fmt="xml")
    writer.trigger(availableNow=True).start().awaitTermination(60)
    assert [tuple(r) for r in spark.read.parquet(f"{out}/0").collect()] == [("q", 1)]


def test_wrong_arguments_are_named(spark):
    rows = spark.createDataFrame([("a", 1)], "x string, y int")
    with pytest.raises(ValueError):
        answers.match_cube(rows, ["x"], "square")
    assert structure.with_trie_labels(rows.select(F.lit("e").alias("kind"), F.col("x").alias("label")), build_prefix_tree(parse_paths(["//a//a"]))).count() == 2
