"""Parts of the matchers and the index by themselves: reduction, forests of documents, checks, stored index, unfolding."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from pathforest import api, measures, strategy
from pathforest.index.positions import check_positions, number_events, shred
from pathforest.index.tags import TagIndex, build_tag_index
from pathforest.match import focused
from pathforest.match.stacks import Work
from pathforest.operators import structure
from pathforest.query.paths import parse_paths
from pathforest.query.prefix import ROOT, build_prefix_tree
from pathforest.trees import families
from tests.test_kernels import brute, random_document


def streams_by_step(tree, streams):
    return {n: list(zip(*(c.tolist() for c in streams[s.kind, s.label]), strict=True)) if (s.kind, s.label) in streams else [] for n, s in enumerate(tree.step) if s}


def takes_part(tree, elements, node, element):
    """By definition: there are a chain of ancestors for the steps above, and of descendants down to an accepting step."""
    inside = lambda a, b: a[0] < b[0] and b[1] < a[1]
    up = tree.parent[node] == ROOT or any(inside(e, element) and takes_part_above(tree, elements, tree.parent[node], e) for e in elements[tree.parent[node]])
    return up and leads_down(tree, elements, node, element)


def takes_part_above(tree, elements, node, element):
    inside = lambda a, b: a[0] < b[0] and b[1] < a[1]
    return tree.parent[node] == ROOT or any(inside(e, element) and takes_part_above(tree, elements, tree.parent[node], e) for e in elements[tree.parent[node]])


def leads_down(tree, elements, node, element):
    inside = lambda a, b: a[0] < b[0] and b[1] < a[1]
    return bool(tree.accepts[node]) or any(inside(element, e) and leads_down(tree, elements, c, e) for c in tree.children[node] for e in elements[c])


@pytest.mark.parametrize("seed", range(40))
def test_what_is_left_takes_part_in_an_answer(seed):
    rng = random.Random(seed)
    events = random_document(rng, rng.choice((5, 20, 60)), "abc")
    paths = {f"q{i}": "".join("//" + rng.choice("abcrz") for _ in range(rng.randint(1, 4))) for i in range(rng.randint(1, 6))}
    tree = build_prefix_tree(parse_paths(paths))
    streams = api.as_arrays(api.streams_of(events, set(tree.keys())))
    left = focused.Focused(tree).reduce(streams, Work())
    elements = streams_by_step(tree, streams)
    for node in range(1, len(tree)):
        want = [i for i, e in enumerate(elements[node]) if takes_part(tree, elements, node, e)]
        assert sorted(left.get(node, np.zeros(0, int)).tolist()) == want, (paths, events)


@pytest.mark.parametrize("seed", range(20))
def test_documents_on_one_line_match_as_alone(seed):
    rng = random.Random(seed)
    queries = parse_paths({f"q{i}": "".join(rng.choice(("/", "//")) + rng.choice("abr") for _ in range(rng.randint(1, 4))) for i in range(5)})
    ready = focused.Focused(build_prefix_tree(queries))
    documents = [random_document(rng, rng.choice((0, 3, 25)), "ab") for _ in range(8)] + [[]]
    for mode in ("matches", "counts", "matched_queries", "first_match"):
        streams, bases, base = {}, [], 0
        for events in documents:
            bases.append(base)
            api.streams_of(events, None, streams, base)
            base += len(events) + 1
        together = dict(ready.answers(focused.Line(list(range(len(documents))), bases, bases), api.as_arrays(streams), mode))
        for place, events in enumerate(documents):
            alone = focused.run_document(ready, api.streams_of(events), mode)
            assert sorted(together[place].rows) == sorted(alone.rows) and together[place].counts == alone.counts
            assert together[place].work.read == alone.work.read and together[place].work.skipped == alone.work.skipped
            if mode == "matches":
                assert sorted(alone.rows) == brute(queries, events)


def test_many_small_documents_in_one_task(spark, monkeypatch):
    monkeypatch.setattr(api, "LINE", 40)
    rng = random.Random(5)
    bodies = ["".join(rng.choice(("<a><b/></a>", "<b><a/></b>", "<a>")) for _ in range(rng.randint(0, 4))) for _ in range(60)]
    docs = spark.createDataFrame(list(enumerate(bodies)), "doc_id bigint, body string")
    queries = parse_paths({"x": "//a//b", "y": "//a/a", "z": "/b/a"})
    want = sorted(map(str, api.match_documents(docs, queries, "automaton", fmt="xml").collect()))
    nodes = shred(docs, fmt="xml")
    assert sorted(map(str, api.match_documents(docs, queries, "focused", fmt="xml").collect())) == want
    for method in api.METHODS:
        assert sorted(map(str, api.match_index(nodes, queries, method).collect())) == want
    spelled = spark.createDataFrame([(1, ["Sa", "Sb", "Vx", "E", "E"]), (2, []), (3, None)], "doc_id bigint, body array<string>")
    assert [(r.query_id, r.doc_id) for r in api.match_documents(spelled, queries, "focused").collect()] == [("x", 1)]


@pytest.mark.parametrize("size", [3, 1 << 17])
def test_each_breach_is_found(spark, size):
    sound = [(1, 1, 12, 1, "r", "e", None), (1, 2, 7, 2, "a", "e", 1), (1, 3, 4, 3, "b", "e", 2), (1, 5, 5, 3, "text", "v", 2), (1, 8, 11, 2, "a", "e", 1), (1, 9, 10, 3, "b", "e", 8)]
    names = "doc_id bigint, l bigint, r bigint, d int, label string, kind string, parent_l bigint"

    def rules(rows):
        return {r.rule for r in check_positions(spark.createDataFrame(rows, names), size).collect()}

    change = lambda i, **new: [tuple({**dict(zip(("doc", "l", "r", "d", "label", "kind", "parent"), row, strict=True)), **new}.values()) if k == i else row for k, row in enumerate(sound)]
    assert rules(sound) == set()
    assert "shape" in rules(change(2, r=2)) and "shape" in rules(change(3, r=6))
    assert "overlap" in rules(change(1, r=9)) and "overlap" in rules([(1, 1, 4, 1, "r", "e", None), (1, 3, 8, 1, "r", "e", None)])
    assert "nesting" in rules(change(2, d=4)) and "nesting" in rules(change(2, parent=99))
    assert "root" in rules([*sound, (1, 20, 21, 1, "s", "e", None)]) and "root" in rules(change(0, d=2))
    assert "number" in rules([*sound, (1, 9, 10, 3, "c", "e", 8)])


def test_an_index_knows_its_buckets_and_labels(spark, tmp_path):
    docs = spark.createDataFrame([(i, "<a><b/><c><b/></c></a>") for i in range(5)], "doc_id bigint, body string")
    nodes, queries = shred(docs, fmt="xml"), parse_paths({"x": "//a//b", "y": "//c/b"})
    build_tag_index(nodes, f"{tmp_path}/all", buckets=8)
    build_tag_index(nodes, f"{tmp_path}/some", buckets=3, labels=["a", "b"])
    assert TagIndex(spark, f"{tmp_path}/all").match(queries).count() == 15 and TagIndex(spark, f"{tmp_path}/all", 8).buckets == 8
    with pytest.raises(ValueError):
        TagIndex(spark, f"{tmp_path}/all", 64)
    assert {r.label for r in TagIndex(spark, f"{tmp_path}/some").directory().collect()} == {"a", "b"}
    seconds = measures.time_index(lambda path: build_tag_index(nodes, path), [f"{tmp_path}/t{k}" for k in range(2)])
    assert seconds > 0 and measures.time_method(lambda: TagIndex(spark, f"{tmp_path}/all").match(queries), 1) > 0


def test_order_by_runs(spark):
    docs = spark.createDataFrame([(1, "<a>" + "<b/>" * 9 + "<c><b/><b/></c></a>"), (2, "<a/>")], "doc_id bigint, body string")
    nodes = shred(docs, fmt="xml")
    ordered = [sorted(map(str, structure.with_order(nodes, size).select("doc_id", "l", "preorder", "sibling").collect())) for size in (4, 1 << 17)]
    assert ordered[0] == ordered[1]
    assert [r.sibling for r in structure.with_order(nodes, 4).where("doc_id = 1 AND label = 'b'").orderBy("l").collect()] == [*range(1, 10), 1, 2]


def test_sequential_unfolding():
    papers = {1: [10, 11], 2: [10, 12], 3: [12], 4: [13]}
    authors = {10: [1, 2], 11: [1], 12: [2, 3], 13: [4]}

    def plain(a, seen, above, depth):
        """The same by recursion."""
        out = ["name"]
        for p in papers[a]:
            inner = ["title", "year"]
            for b in authors[p]:
                if b != a:
                    fresh = b not in seen and above < depth
                    seen.add(b)
                    inner.append(("author", plain(b, seen, above + 1, depth) if fresh else ["name"]))
            out.append(("paper", inner))
        return out

    def events(tag, inside):
        yield "S", tag
        for x in inside:
            yield from events(*x) if isinstance(x, tuple) else events(x, [])
        yield "E", tag

    for depth in (1, 2, 100):
        assert list(families.unfold_document((papers, authors), 1, 10**6, depth)) == list(events("author", plain(1, {1}, 1, depth)))
    for cap in range(1, 25):
        found = list(families.unfold_document((papers, authors), 1, cap))
        opened = sum(k == "S" for k, _ in found)
        assert opened <= cap and opened == sum(k == "E" for k, _ in found) and len(list(number_events(found))) == opened
    assert list(families.unfold_document((papers, authors), None, 5)) == []


def test_strategy_and_crossing():
    assert strategy.choose_strategy(1, 10**6, True) == "focused" and strategy.choose_strategy(25_000, 100, True) == "automaton"
    assert measures.crossover([(10, 2.0), (1000, 0.5), (100, 1.1)]) == 1000 and measures.crossover([]) is None
    assert strategy.calibrate([(1, 1.0, 0.1), (10, 1.0, 2.0)]) == 10 and measures.speed_ratio(3.0, 1.0, 0.5) == 2.0


def test_relational_columns_fill_their_numbers(spark, sf_dir):
    nodes = families.relational_tree(spark, sf_dir, columns=True)
    used = nodes.select(F.explode(F.when(F.col("l") == F.col("r"), F.array("l")).otherwise(F.array("l", "r"))).alias("n"))
    row = used.agg(F.count("*").alias("n"), F.countDistinct("n").alias("k"), F.max("n").alias("last")).first()
    assert row.n == row.k == row.last
