"""Documents cut into fragments give the answers of whole documents."""

import pytest
from pyspark.sql import functions as F

from pathforest import api
from pathforest.index.positions import shred
from pathforest.match import native
from pathforest.query.paths import parse_paths

BODIES = [
    (1, "<A><A><B><C/><E/></B><C><D/></C></A><B><D/></B></A>"),
    (2, "<A>" + "<B>" * 30 + "x" + "</B>" * 30 + "<C/>" * 20 + "</A>"),
    (3, ""),
    (4, None),
]
PATHS = parse_paths({"a": "//A//B", "b": "//B/B//B", "c": "/A/C", "d": '//B/"x"', "e": "//A//C/D"})


@pytest.fixture(scope="module")
def nodes(spark):
    return shred(spark.createDataFrame(BODIES, "doc_id bigint, body string"), fmt="xml").cache()


def rows(df):
    return sorted(map(str, df.collect()))


@pytest.mark.parametrize("method", ["focused", "automaton", "per_query"])
def test_fragments_match_like_whole_documents(nodes, method):
    whole = rows(api.match_index(nodes, PATHS, method))
    assert whole and rows(api.match_index(nodes, PATHS, method, fragment=7)) == whole
    for output in ("counts", "matched_queries"):
        assert rows(api.match_index(nodes, PATHS, method, output, fragment=7)) == rows(api.match_index(nodes, PATHS, method, output))
    assert api.match_index(nodes, PATHS, method, "first_match", fragment=5).count() == len(rows(api.match_index(nodes, PATHS, method, "matched_queries")))
    assert api.match_index(nodes, PATHS, method, "work", fragment=5).count() == 2


def test_semijoins_and_paths_by_fragment(nodes):
    is_b = F.col("label") == "B"
    for f in (native.has_ancestor, native.has_descendant):
        assert rows(f(nodes, is_b, "x", 5)) == rows(f(nodes, is_b, "x"))
    paths = lambda size: rows(native.with_ancestors(nodes, size))
    assert paths(5) == paths(10**6)
