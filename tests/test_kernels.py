"""Kernels against worked examples and brute force on random trees."""

import random

import pytest

from pathforest.index.events import tag_events
from pathforest.index.positions import number_events
from pathforest.match import automaton, focused, per_query
from pathforest.query.paths import UnsupportedPath, parse_path, parse_paths
from pathforest.query.prefix import build_prefix_tree, sharing_stats

SHARED = {"Q1": "//A//B/C/D", "Q2": "//B/D", "Q3": "//A//C//D", "Q4": "//A//B/E"}
CHAIN = "<A><C><A><C><B><D></D></B></C></A></C></A>"
INDEXED = "<A><A><B><C/><E/></B><C><D/></C></A><B><D/></B></A>"


def events_of(text, **options):
    return list(tag_events(text, fmt="xml", **options))


def streams_of(events):
    out = {}
    for l, r, d, label, kind, _, _ in sorted(number_events(events)):  # noqa: E741
        for column, v in zip(out.setdefault((kind, label), ([], [], [])), (l, r, d), strict=True):
            column.append(v)
    return out


def all_methods(queries, events, mode="matches"):
    tree, chains = build_prefix_tree(queries), build_prefix_tree(queries, share=False)
    streams = streams_of(events)
    return {
        "automaton": automaton.run_document(automaton.compile_automaton(tree), events, mode),
        "focused": focused.run_document(tree, streams, mode),
        "focused unshared": focused.run_document(chains, streams, mode),
        "per query": per_query.run_document(chains, streams, mode),
    }


def brute(queries, events):
    nodes = list(number_events(events))
    out = []
    for q in queries:
        partial = [()]
        for step in q.steps:
            following = []
            for p in partial:
                for l, r, d, label, kind, _, _ in nodes:  # noqa: E741
                    if (kind, label) != (step.kind, step.label):
                        continue
                    above = p[-1] if p else (0, 10**9, 0)
                    if above[0] < l and r < above[1] and (step.axis == "//" or above[2] + 1 == d):
                        following.append((*p, (l, r, d)))
            partial = following
        out += [(q.query_id, p) for p in partial]
    return sorted(out)


def test_prefix_tree_of_the_shared_example():
    tree = build_prefix_tree(parse_paths(SHARED))
    assert len(tree) - 1 == 9 and sharing_stats(tree)["steps"] == 12
    assert len(build_prefix_tree(parse_paths(SHARED), share=False)) - 1 == 12


def test_chain_matches_and_trace():
    events = events_of(CHAIN)
    a1, c1, a2, c2, b1, d1 = sorted((l, r, d) for l, r, d, *_ in number_events(events))
    want = sorted([("Q2", (b1, d1)), ("Q3", (a1, c1, d1)), ("Q3", (a1, c2, d1)), ("Q3", (a2, c2, d1))])
    for name, sink in all_methods(parse_paths(SHARED), events).items():
        assert sorted(sink.rows) == want, name
    trace = automaton.trace_automaton(automaton.compile_automaton(build_prefix_tree(parse_paths(SHARED))), events)
    assert [len(states) for _, states, _ in trace] == [2, 3, 3, 3, 5, 5]


def test_index_example_in_both_numberings():
    event = {n[:3] for n in number_events(events_of(INDEXED))}
    assert event == {(1, 18, 1), (2, 13, 2), (3, 8, 3), (4, 5, 4), (6, 7, 4), (9, 12, 3), (10, 11, 4), (14, 17, 2), (15, 16, 3)}
    collapsed = list(number_events(events_of(INDEXED), collapse_leaves=True))
    assert all((l == r) == (label in "DE" or (label == "C" and d == 4)) for l, r, d, label, *_ in collapsed)
    for name, sink in all_methods(parse_paths(SHARED), events_of(INDEXED)).items():
        assert sorted(sink.rows) == brute(parse_paths(SHARED), events_of(INDEXED)), name
        assert {q: sum(x == q for x, _ in sink.rows) for q in SHARED} == {"Q1": 0, "Q2": 1, "Q3": 2, "Q4": 2}


def test_parsing_of_paths():
    assert str(parse_path("//book[.//title='XML']")) == '//book//title/"XML"'
    assert str(parse_path('/a//b/"x / y"')) == '/a//b/"x / y"'
    for bad in ("//a/*", "a/b", "//a[b][c]", "//a/parent::b", "", '//"v"/a', "//a[1]"):
        with pytest.raises(UnsupportedPath):
            parse_path(bad)


def random_document(rng, size, labels):
    out, open_ = [("S", "r")], ["r"]
    for _ in range(size):
        if len(open_) > 1 and rng.random() < 0.45:
            out.append(("E", open_.pop()))
        elif rng.random() < 0.15:
            out.append(("V", rng.choice("xy")))
        else:
            open_.append(rng.choice(labels))
            out.append(("S", open_[-1]))
    while open_:
        out.append(("E", open_.pop()))
    return out


@pytest.mark.parametrize("seed", range(60))
def test_all_methods_equal_brute_force(seed):
    rng = random.Random(seed)
    labels = "ab" if seed % 2 else "abc"
    events = random_document(rng, rng.choice((3, 12, 30, 45)), labels)
    paths = {}
    for i in range(rng.randint(1, 9)):
        text = "".join(rng.choice(("/", "//")) + rng.choice(labels + "rz") for _ in range(rng.randint(1, 4)))
        paths[f"q{i}"] = text + (rng.choice(("/", "//")) + '"x"' if rng.random() < 0.2 else "")
    queries = parse_paths(paths)
    want = brute(queries, events)
    counted = {q: sum(x == q for x, _ in want) for q, _ in want}
    for name, sink in all_methods(queries, events).items():
        assert sorted(sink.rows) == want, (name, paths, events)
    for name, sink in all_methods(queries, events, "counts").items():
        assert sink.counts == counted, (name, paths, events)
    for name, sink in all_methods(queries, events, "matched_queries").items():
        assert set(sink.counts) == set(counted), name


def test_focused_reads_a_part():
    events = [("S", "r")] + [x for _ in range(500) for x in (("S", "a"), ("E", "a"))] + [("S", "b"), ("S", "a"), ("E", "a"), ("E", "b"), ("E", "r")]
    sinks = all_methods(parse_paths(["//b/a"]), events)
    assert len(sinks["focused"].rows) == 1
    assert sinks["focused"].work.read < 5 < 500 < sinks["automaton"].work.read
