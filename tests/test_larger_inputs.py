"""What failed on larger or odder tables than the smallest."""

from math import comb

import pytest

from pyspark.sql import functions as F

from pathforest import api, experiments, more_workloads, operator_workloads
from pathforest.index.events import tag_events
from pathforest.index.positions import shred
from pathforest.match import automaton, focused, per_query, stacks
from pathforest.query.paths import parse_paths
from pathforest.query.prefix import build_prefix_tree
from pathforest.trees import families


def page_rows(spark, path, *bodies):
    spark.createDataFrame([(i, "u", b) for i, b in enumerate(bodies)], "page_id bigint, url string, html string").write.parquet(f"{path}/pages.parquet")
    return str(path)


def test_titles_decode_only_the_escapes(spark, tmp_path):
    titles = ["a &quot;b&quot; &amp", "x &amp;lt; y", " \n&lt;z&gt; ", "  ", "&amp;amp;&nbsp;"]
    found = more_workloads.pages_values(spark, page_rows(spark, tmp_path, *[f"<html><head><title>{t}</title></head><p>no &amp title</p></html>" for t in titles])).collect()
    assert sorted((r.doc_id, r.title) for r in found) == [(0, "a &quot;b&quot; &amp"), (1, "x &lt; y"), (2, "\n<z>"), (4, "&amp;&nbsp;")]


@pytest.mark.parametrize("method", api.METHODS)
def test_last_nodes_are_those_of_the_matches(spark, sf_dir, method):
    paths = parse_paths({"a": "//p//p", "b": "//p/b", "c": "/html//p//b//b"})
    docs = more_workloads._pages(spark, sf_dir)
    wanted = {(r.query_id, r.doc_id, r.n) for r in api.match_documents(docs, paths, method, values="none").selectExpr("query_id", "doc_id", "element_at(nodes, -1) AS n").collect()}
    found = [(r.query_id, r.doc_id, *r.nodes) for r in api.match_documents(docs, paths, method, "last_nodes", values="none").collect()]
    assert len(found) == len(set(found)) and set(found) == wanted
    cut = [(r.query_id, r.doc_id, *r.nodes) for r in api.match_index(shred(docs, values="none"), paths, method, "last_nodes", fragment=16).collect()]
    assert len(cut) == len(found) and set(cut) == wanted


def test_distinct_nodes_of_a_deep_page_need_not_its_answers(spark, tmp_path):
    deep = page_rows(spark, tmp_path, "<p>" * 600)  # 5.3 thousand million answers of four nested paragraphs
    exact = {r.query_id: r.n for r in operator_workloads.distinct_nodes_pages(spark, deep).collect()}
    assert exact == {"P06": 599, "P07": 598, "P17": 597}
    assert all(abs(r.n - 598) < 60 for r in operator_workloads.distinct_nodes_pages_approx(spark, deep).collect())


@pytest.mark.parametrize("size", [16, 100])
def test_a_sweep_in_fragments_has_the_answers_of_the_whole(spark, sf_dir, size):
    document = next(iter(experiments.random_documents(spark, sf_dir)))
    whole, cut = (experiments.sweep(spark, "random", [document], (1, 20, 200), size=k).collect() for k in (1 << 17, size))
    facts = lambda rows: [(r.tags, r.queries, r.matches, r.elements) for r in rows]
    assert len(whole) == 3 and whole[-1].matches > 0 and facts(whole) == facts(cut)


def test_documents_of_experiments_do_not_depend_on_the_size_of_the_input(spark, sf_dir, monkeypatch):
    monkeypatch.setattr(experiments, "DOCUMENT_TAGS", 5, raising=False)
    found = dict(experiments.relational_documents(spark, sf_dir))
    assert list(found) == ["customer", "nation", "region", "db", "nation with columns"]
    columned = families.relational_tree(spark, sf_dir, columns=True)
    top = columned.where("label = 'nation' AND kind = 'e'").orderBy(F.desc(F.col("r") - F.col("l")), "l").first()
    wanted = columned.where(F.col("l").between(top.l, top.r) & (F.col("kind") == "e")).select(F.col("l") - top.l + 1, F.col("r") - top.l + 1, "label")
    assert sorted(map(tuple, found["nation with columns"].collect())) == sorted(map(tuple, wanted.collect()))


def test_the_author_graph_comes_in_chunks_and_whole(spark, sf_dir):
    pairs = sorted(map(tuple, spark.read.parquet(f"{sf_dir}/lineitem.parquet").select("l_suppkey", "l_orderkey").distinct().collect()))
    papers, authors = {}, {}
    for a, p in pairs:
        papers.setdefault(a, []).append(p)
        authors.setdefault(p, []).append(a)
    for chunk in (100, 10**6):
        (by_author, by_paper), start = families.author_graph(spark, sf_dir, chunk)
        assert start == min(papers, key=lambda a: (-len(papers[a]), a))
        assert {a: by_author[a] for a in papers} == papers and {p: by_paper[p] for p in authors} == authors and by_author.get(-5) == ()
        events = list(families.unfold_document((by_author, by_paper), start, 1000))
        assert events == list(families.unfold_document((papers, authors), start, 1000)) and len(events) == 2000


@pytest.mark.parametrize("method", api.METHODS)
def test_many_matches_leave_in_pieces(spark, method, monkeypatch):
    paths = parse_paths({"a": "//p//p//p", "b": "//p/p//b", "c": "//p//p/p/b", "d": "/p//b", "e": "//b", "f": "//p//p/p/b"})
    body = "<p><b></b><p>" * 6 + "<b>" + "</p>" * 3 + "<p><p><b>"
    tree = build_prefix_tree(paths)
    wanted = sorted(automaton.run_document(automaton.compile_automaton(tree), list(tag_events(body, values="none")), "matches").rows)
    monkeypatch.setattr(stacks, "HELD", 3)
    monkeypatch.setattr(stacks, "PIECE", 7)
    machine = {"automaton": lambda e: automaton.run_document(automaton.compile_automaton(tree), e, "deferred"), "focused": lambda e: focused.run_document(tree, api.streams_of(e), "deferred")}
    machine["per_query"] = lambda e: per_query.run_document(build_prefix_tree(paths, share=False), api.streams_of(e), "deferred")
    sink = machine[method](list(tag_events(body, values="none")))
    pieces = [(q, p) for x in sink.deferred for p in x.pieces() for q in x.names]
    late = [(q, tuple(map(tuple, m))) for q, p in pieces for m in p.tolist()]
    assert late and len(sink.rows) <= 3 and all(len(p) <= 7 for _, p in pieces) and sorted(sink.rows + late) == wanted


def test_matches_of_a_deep_page_are_written_whole(spark, tmp_path):
    deep = page_rows(spark, tmp_path, "<p>" * 70, "<b><b></b></b>")
    found = {r.query_id: r.n for r in operator_workloads.written_matches_pages(spark, deep).collect()}
    assert found == {"P06": comb(70, 2), "P07": comb(70, 3), "P17": comb(70, 4), "P09": 1}
    assert spark.conf.get("spark.sql.maxConcurrentOutputFileWriters") == "0"
