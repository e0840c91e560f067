"""Registered queries: methods, variants and workloads over the given tables, with their DuckDB SQL."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from pathforest import api, measures
from pathforest.index.events import tag_events
from pathforest.index.positions import check_positions, shred, tag_stats
from pathforest.index.tags import TagIndex, build_tag_index, shred_grouped
from pathforest.match import automaton, native
from pathforest.operators import fragments
from pathforest.operators.prefix_sums import shared_dir
from pathforest.query.generate import random_queries
from pathforest.query.paths import CHILD, PathQuery, parse_path, parse_paths, queries_to_df
from pathforest.query.prefix import build_prefix_tree, prefix_tree_df
from pathforest.trees import families

PAGE_PATHS = {
    "P01": "/html/head/title", "P02": "//ul/li/a", "P03": "//nav//a", "P04": "//article/p", "P05": "//article//p", "P06": "//p//p",
    "P07": "//p//p//p", "P08": "//p/b/p", "P09": "//b//b", "P10": "//b/br", "P11": "//p//b//br", "P12": "/body", "P13": "//div/p",
    "P14": "//table//td", "P15": "//article//b//p", "P16": "//html//body/article/h1",
}
RECURSIVE_PATHS = {"P06": "//p//p", "P07": "//p//p//p", "P09": "//b//b", "P17": "//p//p//p//p", "P18": "//b//b//b"}
SHARED_PATHS = {"Q1": "//A//B/C/D", "Q2": "//B/D", "Q3": "//A//C//D", "Q4": "//A//B/E"}
REL_PATHS = {
    "T01": "/db/region/nation/customer/orders/lineitem", "T02": "//customer//lineitem", "T06": "//lineitem//orders",
    "T09": "//nation/customer", "T10": "/db//orders", "T11": "//region//customer/orders",
}
READ = {"values": "none"}

# ---------------------------------------------------------------- SQL

#: Pages parsed in SQL by the same recovery rules: a list is the stack, one row a tag.
PAGE_NODES = r"""
tok AS (
  SELECT page_id AS doc_id, regexp_extract_all(regexp_replace(regexp_replace(html, '(?s)<!--.*?-->', '', 'g'),
    '(?s)<(script|style)([^>]*)>.*?</(?:script|style)>', '<\1\2></\1>', 'g'), '<(/?[A-Za-z][A-Za-z0-9:._-]*)[^>]*>', 1) AS t FROM pages
), walk AS (
  SELECT doc_id, t, 0 AS i, CAST(0 AS BIGINT) AS c, CAST([] AS VARCHAR[]) AS st, CAST([] AS BIGINT[]) AS sl, CAST(NULL AS VARCHAR) AS o_tag,
    CAST(NULL AS BIGINT) AS o_l, CAST(NULL AS INTEGER) AS o_d, CAST(NULL AS BIGINT) AS o_p, CAST([] AS STRUCT(l BIGINT, r BIGINT)[]) AS cl FROM tok
  UNION ALL
  SELECT doc_id, t, i + 1, c + CASE kind WHEN 's' THEN 1 WHEN 'v' THEN 2 ELSE k END,
    CASE kind WHEN 's' THEN list_append(st, name) WHEN 'v' THEN st ELSE st[1:len(st) - k] END,
    CASE kind WHEN 's' THEN list_append(sl, c + 1) WHEN 'v' THEN sl ELSE sl[1:len(sl) - k] END,
    CASE WHEN kind IN ('s', 'v') THEN name END, CASE WHEN kind IN ('s', 'v') THEN c + 1 END,
    CASE WHEN kind IN ('s', 'v') THEN CAST(len(st) + 1 AS INTEGER) END, CASE WHEN kind IN ('s', 'v') THEN sl[len(sl)] END,
    CASE kind WHEN 's' THEN [] WHEN 'v' THEN [{'l': c + 1, 'r': c + 2}]
      ELSE list_transform(range(k), lambda j: {'l': sl[len(sl) - j], 'r': c + 1 + j}) END
  FROM (
    SELECT *, CASE WHEN i = len(t) THEN len(st) WHEN kind = 'e' AND list_contains(st, name) THEN list_position(list_reverse(st), name) ELSE 0 END AS k
    FROM (
      SELECT *, ltrim(lower(t[i + 1]), '/') AS name, CASE WHEN i = len(t) OR starts_with(t[i + 1], '/') THEN 'e'
        WHEN lower(t[i + 1]) IN ('area','base','br','col','embed','hr','img','input','link','meta','param','source','track','wbr') THEN 'v' ELSE 's' END AS kind
      FROM walk WHERE i <= len(t)
    )
  )
), closed AS (
  SELECT doc_id, c.l AS l, c.r AS r FROM (SELECT doc_id, unnest(cl) AS c FROM walk)
), nodes AS (
  SELECT w.doc_id, w.o_l AS l, c.r, w.o_d AS d, w.o_tag AS label, w.o_p AS parent_l
  FROM walk w JOIN closed c ON c.doc_id = w.doc_id AND c.l = w.o_l WHERE w.o_l IS NOT NULL
)
"""


def _text(i: int) -> str:
    return f"n{i}.l || ':' || n{i}.r || ',' || n{i}.d"


def path_sql(query: PathQuery, nodes: str = "nodes") -> str:
    """Structural joins of one path, one row a match in flat form."""
    tables, where = [], []
    for i, s in enumerate(query.steps):
        tables.append(f"{nodes} n{i}")
        where.append(f"n{i}.label = '{s.label}'")
        if i:
            where.append(f"n{i}.doc_id = n{i - 1}.doc_id AND n{i - 1}.l < n{i}.l AND n{i}.r < n{i - 1}.r")
        if s.axis == CHILD:
            where.append(f"n{i}.d = {'1' if not i else f'n{i - 1}.d + 1'}")
    match = " || '|' || ".join(_text(i) for i in range(len(query.steps)))
    return f"SELECT '{query.query_id}' AS query_id, n0.doc_id AS doc_id, {match} AS match FROM {', '.join(tables)} WHERE {' AND '.join(where)}"


def _answers(paths: dict[str, str]) -> str:
    return " UNION ALL ".join(path_sql(q) for q in parse_paths(paths))


def pages_sql(select: str, paths: dict[str, str] | None = None) -> str:
    answers = f", answers AS ({_answers(paths)})" if paths else ""
    return f"WITH RECURSIVE {PAGE_NODES}{answers} {select}"


#: Relational tree in SQL: preorder ranks over the same keys; subtree sizes by grouped counts.
REL_NODES = """
rel AS (
  SELECT CAST(NULL AS BIGINT) AS k1, CAST(NULL AS BIGINT) AS k2, CAST(NULL AS BIGINT) AS k3, CAST(NULL AS BIGINT) AS k4, 1 AS d, 'db' AS label, '' AS k5
  UNION ALL SELECT r_regionkey, NULL, NULL, NULL, 2, 'region', '' FROM region
  UNION ALL SELECT n_regionkey, n_nationkey, NULL, NULL, 3, 'nation', '' FROM nation
  UNION ALL SELECT n_regionkey, n_nationkey, c_custkey, NULL, 4, 'customer', '' FROM customer JOIN nation ON c_nationkey = n_nationkey
  UNION ALL SELECT n_regionkey, n_nationkey, c_custkey, o_orderkey, 5, 'orders', ''
    FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey
  UNION ALL SELECT n_regionkey, n_nationkey, c_custkey, o_orderkey, 6, 'lineitem', CAST(l_linenumber AS VARCHAR)
    FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey
), ranked AS (
  SELECT *, row_number() OVER (ORDER BY k1 NULLS FIRST, k2 NULLS FIRST, k3 NULLS FIRST, k4 NULLS FIRST, d, k5) AS e,
    CASE d WHEN 1 THEN count(*) OVER () WHEN 2 THEN count(*) OVER (PARTITION BY k1) WHEN 3 THEN count(*) OVER (PARTITION BY k1, k2)
      WHEN 4 THEN count(*) OVER (PARTITION BY k1, k2, k3) WHEN 5 THEN count(*) OVER (PARTITION BY k1, k2, k3, k4) ELSE 1 END AS s
  FROM rel
), nodes AS (
  SELECT CAST(0 AS BIGINT) AS doc_id, 2 * e - d AS l, 2 * e - d + 2 * s - 1 AS r, d, label FROM ranked
)
"""

RANDOM_NODES = """
heap AS (
  SELECT o_orderkey + 1 AS i, o_custkey AS key, CAST(floor(log2(o_orderkey + 1)) AS INTEGER) + 1 AS d FROM orders WHERE o_orderkey + 1 < 1024
)
"""


# ---------------------------------------------------------------- pages


def _pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    return families.pages_bodies(spark, sf_dir)


def _page_nodes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return families.pages_tree(spark, sf_dir, **READ)


def pages_positions(spark, sf_dir):
    return _page_nodes(spark, sf_dir).select("doc_id", "l", "r", "d", "label")


def pages_parents(spark, sf_dir):
    return _page_nodes(spark, sf_dir).select("doc_id", "l", "parent_l")


def pages_tag_stats(spark, sf_dir):
    return tag_stats(_page_nodes(spark, sf_dir)).select("label", "n", "docs", "min_d", "max_d")


def pages_tag_index(spark, sf_dir):
    """Stream lengths and a checksum of starts of the grouped in-memory index."""
    grouped = shred_grouped(_pages(spark, sf_dir), **READ)
    total = lambda c: F.aggregate(c, F.lit(0).cast("long"), lambda a, x: a + x)
    return grouped.select("doc_id", "label", F.size("l").cast("long").alias("n"), total(F.col("l")).alias("sum_l"), total(F.col("r")).alias("sum_r"))


def pages_check(spark, sf_dir):
    """Rows that break a rule of positions: none."""
    return check_positions(_page_nodes(spark, sf_dir))


def _on_pages(method: str, paths=None, output: str = "matches", **more):
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        found = api.match_documents(_pages(spark, sf_dir), parse_paths(paths or PAGE_PATHS), method, output, **READ, **more)
        return api.render(found) if output == "matches" else found

    return query


def _by_nodes(matcher):
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        return api.render(matcher(_page_nodes(spark, sf_dir), parse_paths(PAGE_PATHS)))

    return query


def naive_pages(spark, sf_dir):
    nodes = _page_nodes(spark, sf_dir)
    return api.render(api.union_answers(*[native.match_naive(nodes, q) for q in parse_paths(PAGE_PATHS)]))


def ancestor_join_pages(spark, sf_dir):
    nodes = _page_nodes(spark, sf_dir)
    paths = native.with_ancestors(nodes)
    return api.render(api.union_answers(*[native.match_ancestor_join(nodes, q, paths) for q in parse_paths(PAGE_PATHS)]))


_built: dict[tuple[str, str], str] = {}


def _is_there(spark: SparkSession, path: str) -> bool:
    target = spark._jvm.org.apache.hadoop.fs.Path(path)
    return target.getFileSystem(spark._jsparkSession.sessionState().newHadoopConf()).exists(target)


def stored_index(spark: SparkSession, sf_dir: str) -> TagIndex:
    """The pages' tag index, written once an application and table folder, over the tags that the page paths mention."""
    key = (spark.sparkContext.applicationId, sf_dir)
    if key not in _built or not _is_there(spark, _built[key]):
        path = f"{shared_dir(spark)}/pages-index-{uuid.uuid4().hex}"
        build_tag_index(_page_nodes(spark, sf_dir), path, labels=build_prefix_tree(parse_paths(PAGE_PATHS)).labels())
        _built[key] = path
    return TagIndex(spark, _built[key])


def focused_pages_materialized(spark, sf_dir):
    """Answers from an index that is there: the first run writes it, each run reads the streams of its tags."""
    return api.render(stored_index(spark, sf_dir).match(parse_paths(PAGE_PATHS)))


def automaton_pages_from_nodes(spark, sf_dir):
    return api.render(api.match_index(_page_nodes(spark, sf_dir), parse_paths(PAGE_PATHS), "automaton"))


def focused_pages_grouped(spark, sf_dir):
    return api.render(api.match_streams(shred_grouped(_pages(spark, sf_dir), **READ), parse_paths(PAGE_PATHS)))


def first_match_pages(spark, sf_dir):
    """How many (query, page) pairs have an answer, by the first-match mode."""
    found = api.match_documents(_pages(spark, sf_dir), parse_paths(PAGE_PATHS), "automaton", "first_match", **READ)
    return found.groupBy("query_id").agg(F.count("*").alias("n"))


def project_anchor_pages(spark, sf_dir):
    found = api.match_documents(_pages(spark, sf_dir), parse_paths({"P11": PAGE_PATHS["P11"]}), "focused", **READ)
    return api.project_step(found, 0)


def compose_pages(spark, sf_dir):
    """Pairs of a list item's link and the list's navigation, on the shared list."""
    found = api.match_documents(_pages(spark, sf_dir), parse_paths({"A": "//nav//ul", "B": "//ul/li/a"}), "focused", **READ)
    pairs = api.compose(found.where("query_id = 'A'"), -1, found.where("query_id = 'B'"), 0)
    return pairs.groupBy("doc_id", "l").agg(F.count("*").alias("n"))


def diff_methods_pages(spark, sf_dir):
    """Answers of the automaton and the focused matcher differ nowhere."""
    queries = parse_paths(PAGE_PATHS)
    a, b = (api.match_documents(_pages(spark, sf_dir), queries, m, **READ) for m in ("automaton", "focused"))
    return api.diff_matches(a, b).select("query_id", "doc_id", "match", "side")


def participants_pages(spark, sf_dir):
    """Elements that take part in //article//b//p."""
    alive = native.participants(_page_nodes(spark, sf_dir), parse_paths({"P15": PAGE_PATHS["P15"]}))
    return alive.select("doc_id", "l", "label")


def anc_semijoin(spark, sf_dir):
    found = native.has_ancestor(_page_nodes(spark, sf_dir), F.col("label") == "p").where("label = 'p' AND has_ancestor")
    return found.select("doc_id", "l", "r")


def desc_semijoin(spark, sf_dir):
    found = native.has_descendant(_page_nodes(spark, sf_dir), F.col("label") == "p").where("label = 'p' AND has_descendant")
    return found.select("doc_id", "l", "r")


def desc_antijoin(spark, sf_dir):
    return native.no_descendant(_page_nodes(spark, sf_dir), F.col("label") == "p").where("label = 'p'").select("doc_id", "l", "r")


def nearest_ancestor_pages(spark, sf_dir):
    """For every link, the list item it stands in."""
    # an ancestor has a copy in each fragment that it reaches
    cut = fragments.fragments(_page_nodes(spark, sf_dir))
    w = Window.partitionBy("doc_id", "frag").orderBy("l").rangeBetween(Window.unboundedPreceding, -1)
    last = F.last(F.when(F.col("label") == "li", F.struct("l", "r")), ignorenulls=True).over(w)
    found = cut.withColumn("li", last).where(F.col("label") == "a").where(fragments.at_home())
    return found.select("doc_id", "l", F.when(F.col("li.r") > F.col("r"), F.col("li.l")).alias("li_l"))


def match_gaps_pages(spark, sf_dir):
    """Distance of each match of //ul/li/a to the one before in its page."""
    found = api.match_documents(_pages(spark, sf_dir), parse_paths({"P02": PAGE_PATHS["P02"]}), "focused", **READ)
    at = found.select("doc_id", F.element_at("nodes", -1)["l"].alias("l"))
    return at.select("doc_id", "l", (F.col("l") - F.lag("l").over(Window.partitionBy("doc_id").orderBy("l"))).alias("gap"))


def top_docs_pages(spark, sf_dir):
    """The three pages with most matches of each recursive path."""
    found = api.match_documents(_pages(spark, sf_dir), parse_paths(RECURSIVE_PATHS), "automaton", "counts", **READ)
    w = Window.partitionBy("query_id").orderBy(F.desc("n"), "doc_id")
    return found.withColumn("place", F.row_number().over(w)).where("place <= 3").select("query_id", "doc_id", "n", "place")


def label_pivot_pages(spark, sf_dir):
    nodes = _page_nodes(spark, sf_dir)
    return nodes.groupBy("doc_id").pivot("label", ["p", "b", "a", "li"]).agg(F.count(F.lit(1))).select("doc_id", *[F.coalesce(c, F.lit(0)).alias(f"n_{c}") for c in ("p", "b", "a", "li")])


def work_counters_pages(spark, sf_dir):
    return measures.work_table(_pages(spark, sf_dir), parse_paths(PAGE_PATHS), **READ)


# ---------------------------------------------------------------- other families


def rel_positions(spark, sf_dir):
    return families.relational_tree(spark, sf_dir).select("l", "r", "d", "label")


def rel_tag_stats(spark, sf_dir):
    return families.relational_tree(spark, sf_dir).groupBy("label").agg(F.count("*").alias("n"), F.max("d").alias("d"))


def rel_counts(spark, sf_dir):
    """Answers of the relational paths by the ancestor fold in the DataFrame engine."""
    nodes = families.relational_tree(spark, sf_dir)
    found = api.match_index(nodes, parse_paths(REL_PATHS), "focused", "counts")
    return found.select("query_id", "n")


def rel_counts_automaton(spark, sf_dir):
    found = api.match_index(families.relational_tree(spark, sf_dir), parse_paths(REL_PATHS), "automaton", "counts")
    return found.select("query_id", "n")


def rel_counts_per_query(spark, sf_dir):
    found = api.match_index(families.relational_tree(spark, sf_dir), parse_paths(REL_PATHS), "per_query", "counts")
    return found.select("query_id", "n")


def orders_without_lineitem(spark, sf_dir):
    """Structural anti-join: orders that contain no line item."""
    nodes = families.relational_tree(spark, sf_dir)
    return native.no_descendant(nodes, F.col("label") == "lineitem", fragments.SIZE).where("label = 'orders'").agg(F.count("*").alias("n"))


def random_positions(spark, sf_dir):
    return families.random_tree(spark, sf_dir, 10).select("i", "l", "r", "d", "label")


def random_counts(method: str):
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        queries = random_queries([f"i{k}" for k in range(25)], n=200, max_len=4, p_desc=0.8)
        return api.match_index(families.random_tree(spark, sf_dir, 10), queries, method, "counts").select("query_id", "n")

    return query


def random_positions_all(spark, sf_dir):
    return families.whole_random_tree(spark, sf_dir).select("i", "l", "r", "d", "label")


def random_counts_all(method: str):
    """Paths of 2-10 steps over inner and leaf labels, drawn from root paths, on the tree of all orders."""

    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        nodes = families.whole_random_tree(spark, sf_dir)
        paths = families.heap_root_paths(nodes)
        if not paths:
            return spark.createDataFrame([], "query_id string, n bigint")
        queries = random_queries(n=200, p_desc=0.8, mode="sampled", root_paths=paths)
        return api.match_index(nodes, queries, method, "counts").select("query_id", "n")

    return query


def unfold_nodes(spark, sf_dir):
    """Elements of the author-paper unfolding of every author, by start and depth, to the coauthors."""
    return families.unfold_tree(spark, sf_dir, 3).groupBy("start", "depth").agg(F.count("*").alias("n"))


def conversation_paths(spark, sf_dir):
    """Turns of each role by value predicates over conversation trees."""
    paths = parse_paths({"user": '//turn/role/"user"', "assistant": '//turn/role/"assistant"', "system": '//turn/role/"system"'})
    found = api.match_documents(families.conversation_bodies(spark, sf_dir), paths, "automaton", "counts", fmt="xml")
    return found.groupBy("query_id").agg(F.sum("n").alias("n"), F.count("*").alias("docs"))


def event_paths(spark, sf_dir):
    """Small documents against standing queries: events of each type, by the which-queries mode."""
    events = families.load(spark, sf_dir, "events")
    types = ["click", "view", "purchase", "signup", "error"]
    paths = [parse_path(f'/event/type/"{t}"', t) for t in types] + [parse_path("/event/props/k", "k")]
    found = api.match_documents(families.event_tokens(events), paths, "automaton", "matched_queries")
    return found.groupBy("query_id").agg(F.count("*").alias("n"))


# ---------------------------------------------------------------- worked examples


def prefix_tree_example(spark, sf_dir):
    tree = prefix_tree_df(queries_to_df(spark, parse_paths(SHARED_PATHS)))
    return tree.select("prefix", "parent", "depth", F.array_join("accepts", ",").alias("accepts"))


def trace_example(spark, sf_dir):
    """Numbers of active states after each opening tag of the chain example."""
    events = list(tag_events("<A><C><A><C><B><D></D></B></C></A></C></A>", fmt="xml"))
    rows = automaton.trace_automaton(automaton.compile_automaton(build_prefix_tree(parse_paths(SHARED_PATHS))), events)
    return spark.createDataFrame([(i, label, len(states), len(found)) for i, (label, states, found) in enumerate(rows)], "place int, label string, active int, matches int")


def index_example(spark, sf_dir):
    docs = spark.createDataFrame([(1, "<A><A><B><C/><E/></B><C><D/></C></A><B><D/></B></A>")], "doc_id bigint, body string")
    return shred(docs, fmt="xml").select("label", "l", "r", "d")


QUERIES = {
    "pages_positions": pages_positions,
    "pages_parents": pages_parents,
    "pages_tag_stats": pages_tag_stats,
    "pages_tag_index": pages_tag_index,
    "pages_check": pages_check,
    "automaton_pages": _on_pages("automaton"),
    "automaton_pages_unshared": _on_pages("automaton", share=False),
    "automaton_pages_from_nodes": automaton_pages_from_nodes,
    "focused_pages": _on_pages("focused"),
    "focused_pages_materialized": focused_pages_materialized,
    "focused_pages_grouped": focused_pages_grouped,
    "per_query_pages": _on_pages("per_query"),
    "pathfold_pages": _by_nodes(native.match_pathfold),
    "semijoin_pages": _by_nodes(native.match_semijoin),
    "ancestor_join_pages": ancestor_join_pages,
    "naive_pages": naive_pages,
    "counts_pages_recursive": _on_pages("automaton", RECURSIVE_PATHS, "counts"),
    "counts_pages_recursive_focused": _on_pages("focused", RECURSIVE_PATHS, "counts"),
    "matched_queries_pages": _on_pages("automaton", None, "matched_queries"),
    "first_match_pages": first_match_pages,
    "project_anchor_pages": project_anchor_pages,
    "compose_pages": compose_pages,
    "diff_methods_pages": diff_methods_pages,
    "participants_pages": participants_pages,
    "anc_semijoin": anc_semijoin,
    "desc_semijoin": desc_semijoin,
    "desc_antijoin": desc_antijoin,
    "nearest_ancestor_pages": nearest_ancestor_pages,
    "match_gaps_pages": match_gaps_pages,
    "top_docs_pages": top_docs_pages,
    "label_pivot_pages": label_pivot_pages,
    "work_counters_pages": work_counters_pages,
    "rel_positions": rel_positions,
    "rel_tag_stats": rel_tag_stats,
    "focused_rel": rel_counts,
    "automaton_rel": rel_counts_automaton,
    "per_query_rel": rel_counts_per_query,
    "orders_without_lineitem": orders_without_lineitem,
    "random_positions": random_positions,
    "focused_random": random_counts("focused"),
    "automaton_random": random_counts("automaton"),
    "per_query_random": random_counts("per_query"),
    "random_positions_all": random_positions_all,
    "focused_random_all": random_counts_all("focused"),
    "automaton_random_all": random_counts_all("automaton"),
    "per_query_random_all": random_counts_all("per_query"),
    "unfold_nodes": unfold_nodes,
    "conversation_paths": conversation_paths,
    "event_paths": event_paths,
    "prefix_tree_example": prefix_tree_example,
    "trace_example": trace_example,
    "index_example": index_example,
}

_ALL = pages_sql("SELECT query_id, doc_id, match FROM answers", PAGE_PATHS)
_RECURSIVE = pages_sql("SELECT query_id, doc_id, count(*) AS n FROM answers GROUP BY ALL", RECURSIVE_PATHS)
_REL_COUNTS = (
    f"WITH {REL_NODES} SELECT 'T01' AS query_id, count(*) AS n FROM nodes WHERE label = 'lineitem' HAVING count(*) > 0 UNION ALL SELECT 'T02', count(*) FROM nodes WHERE label = 'lineitem' "
    "UNION ALL SELECT 'T09', count(*) FROM nodes WHERE label = 'customer' UNION ALL SELECT 'T10', count(*) FROM nodes WHERE label = 'orders' "
    "UNION ALL SELECT 'T11', count(*) FROM nodes WHERE label = 'orders'"
)


def _random_sql() -> str:
    """Ancestors of heap node i are i shifted right; one row an ancestor pair, joined along each path."""
    queries = random_queries([f"i{k}" for k in range(25)], n=200, max_len=4, p_desc=0.8)
    parts = []
    for q in queries:
        tables = [f"h n{k}" for k in range(len(q.steps))]
        where = []
        for k, s in enumerate(q.steps):
            where.append(f"n{k}.label = '{s.label}'")
            if k:
                where.append(f"n{k - 1}.d < n{k}.d AND (n{k}.i >> (n{k}.d - n{k - 1}.d)) = n{k - 1}.i")
            if s.axis == CHILD:
                where.append(f"n{k}.d = {'1' if not k else f'n{k - 1}.d + 1'}")
        parts.append(f"SELECT '{q.query_id}' AS query_id, count(*) AS n FROM {', '.join(tables)} WHERE {' AND '.join(where)}")
    label = "CASE WHEN d = 10 THEN 't' || (key % 250) ELSE 'i' || (key % 25) END"
    return f"WITH {RANDOM_NODES}, h AS (SELECT i, d, {label} AS label FROM heap) SELECT * FROM ({' UNION ALL '.join(parts)}) WHERE n > 0"


_EXAMPLE = "SELECT * FROM (VALUES {}) AS t({})"
ORACLE_SQL = {
    "pages_positions": pages_sql("SELECT doc_id, l, r, d, label FROM nodes"),
    "pages_parents": pages_sql("SELECT doc_id, l, parent_l FROM nodes"),
    "pages_tag_stats": pages_sql("SELECT label, count(*) AS n, count(DISTINCT doc_id) AS docs, min(d) AS min_d, max(d) AS max_d FROM nodes GROUP BY label"),
    "pages_tag_index": pages_sql("SELECT doc_id, label, count(*) AS n, CAST(sum(l) AS BIGINT) AS sum_l, CAST(sum(r) AS BIGINT) AS sum_r FROM nodes GROUP BY ALL"),
    "pages_check": pages_sql(
        "SELECT a.doc_id, a.l, 'overlap' AS rule FROM nodes a JOIN nodes b ON a.doc_id = b.doc_id AND a.l < b.l AND b.l <= a.r AND a.r < b.r UNION ALL SELECT doc_id, l, 'shape' FROM nodes WHERE l > r "
        "UNION ALL SELECT doc_id, l, 'number' FROM nodes GROUP BY ALL HAVING count(*) > 1 UNION ALL SELECT n.doc_id, n.l, 'nesting' FROM nodes n LEFT JOIN nodes p ON p.doc_id = n.doc_id AND p.l = n.parent_l "
        "WHERE n.parent_l IS NOT NULL AND (p.l IS NULL OR p.r < n.r OR p.d + 1 <> n.d) UNION ALL SELECT doc_id, min(l), 'root' FROM nodes WHERE parent_l IS NULL GROUP BY 1 HAVING count(*) > 1"
    ),
    **{
        n: _ALL
        for n in (
            "automaton_pages automaton_pages_unshared automaton_pages_from_nodes focused_pages focused_pages_materialized focused_pages_grouped "
            "per_query_pages pathfold_pages semijoin_pages ancestor_join_pages naive_pages"
        ).split()
    },
    "counts_pages_recursive": _RECURSIVE,
    "counts_pages_recursive_focused": _RECURSIVE,
    "matched_queries_pages": pages_sql("SELECT DISTINCT query_id, doc_id FROM answers", PAGE_PATHS),
    "first_match_pages": pages_sql("SELECT query_id, count(DISTINCT doc_id) AS n FROM answers GROUP BY query_id", PAGE_PATHS),
    "project_anchor_pages": pages_sql(
        "SELECT DISTINCT 'P11' AS query_id, p.doc_id, p.l, p.r, p.d FROM nodes p, nodes b, nodes x WHERE p.label = 'p' AND b.label = 'b' AND x.label = 'br' "
        "AND b.doc_id = p.doc_id AND x.doc_id = p.doc_id AND p.l < b.l AND b.r < p.r AND b.l < x.l AND x.r < b.r"
    ),
    "compose_pages": pages_sql(
        "SELECT u.doc_id, u.l, count(*) AS n FROM nodes v, nodes u, nodes i, nodes a WHERE v.label = 'nav' AND u.label = 'ul' AND i.label = 'li' AND a.label = 'a' "
        "AND u.doc_id = v.doc_id AND v.l < u.l AND u.r < v.r AND i.doc_id = u.doc_id AND i.parent_l = u.l AND a.doc_id = i.doc_id AND a.parent_l = i.l GROUP BY ALL"
    ),
    "diff_methods_pages": "SELECT CAST(NULL AS VARCHAR) AS query_id, CAST(NULL AS BIGINT) AS doc_id, CAST(NULL AS VARCHAR) AS match, CAST(NULL AS VARCHAR) AS side WHERE false",
    "participants_pages": pages_sql(
        "SELECT DISTINCT doc_id, l, label FROM (SELECT unnest([{'doc_id': a.doc_id, 'l': a.l, 'label': a.label}, {'doc_id': b.doc_id, 'l': b.l, 'label': b.label}, "
        "{'doc_id': p.doc_id, 'l': p.l, 'label': p.label}], recursive := true) FROM nodes a, nodes b, nodes p WHERE a.label = 'article' AND b.label = 'b' AND p.label = 'p' "
        "AND b.doc_id = a.doc_id AND p.doc_id = a.doc_id AND a.l < b.l AND b.r < a.r AND b.l < p.l AND p.r < b.r)"
    ),
    "anc_semijoin": pages_sql("SELECT doc_id, l, r FROM nodes n WHERE label = 'p' AND EXISTS (SELECT 1 FROM nodes a WHERE a.label = 'p' AND a.doc_id = n.doc_id AND a.l < n.l AND n.r < a.r)"),
    "desc_semijoin": pages_sql("SELECT doc_id, l, r FROM nodes n WHERE label = 'p' AND EXISTS (SELECT 1 FROM nodes a WHERE a.label = 'p' AND a.doc_id = n.doc_id AND n.l < a.l AND a.r < n.r)"),
    "desc_antijoin": pages_sql("SELECT doc_id, l, r FROM nodes n WHERE label = 'p' AND NOT EXISTS (SELECT 1 FROM nodes a WHERE a.label = 'p' AND a.doc_id = n.doc_id AND n.l < a.l AND a.r < n.r)"),
    "nearest_ancestor_pages": pages_sql("SELECT n.doc_id, n.l, max(a.l) AS li_l FROM nodes n LEFT JOIN nodes a ON a.label = 'li' AND a.doc_id = n.doc_id AND a.l < n.l AND n.r < a.r WHERE n.label = 'a' GROUP BY ALL"),
    "match_gaps_pages": pages_sql(
        "SELECT a.doc_id, a.l, a.l - lag(a.l) OVER (PARTITION BY a.doc_id ORDER BY a.l) AS gap FROM nodes a JOIN nodes i ON i.doc_id = a.doc_id AND i.l = a.parent_l "
        "JOIN nodes u ON u.doc_id = i.doc_id AND u.l = i.parent_l WHERE a.label = 'a' AND i.label = 'li' AND u.label = 'ul'"
    ),
    "top_docs_pages": pages_sql(
        "SELECT query_id, doc_id, n, CAST(place AS INTEGER) AS place FROM (SELECT query_id, doc_id, count(*) AS n, row_number() OVER (PARTITION BY query_id ORDER BY count(*) DESC, doc_id) AS place "
        "FROM answers GROUP BY query_id, doc_id) WHERE place <= 3",
        RECURSIVE_PATHS,
    ),
    "label_pivot_pages": pages_sql("SELECT doc_id, " + ", ".join(f"count(*) FILTER (label = '{c}') AS n_{c}" for c in ("p", "b", "a", "li")) + " FROM nodes GROUP BY doc_id"),
    "rel_positions": f"WITH {REL_NODES} SELECT l, r, d, label FROM nodes",
    "rel_tag_stats": f"WITH {REL_NODES} SELECT label, count(*) AS n, max(d) AS d FROM nodes GROUP BY label",
    "focused_rel": _REL_COUNTS,
    "automaton_rel": _REL_COUNTS,
    "per_query_rel": _REL_COUNTS,
    "orders_without_lineitem": "SELECT count(*) AS n FROM orders WHERE o_orderkey NOT IN (SELECT l_orderkey FROM lineitem)",
    "focused_random": _random_sql(),
    "automaton_random": _random_sql(),
    "per_query_random": _random_sql(),
    "random_positions": f"""WITH RECURSIVE {RANDOM_NODES}, p AS (
      SELECT CAST(1 AS BIGINT) AS i, CAST(1 AS BIGINT) AS l, 1 AS d UNION ALL
      SELECT 2 * i + b, l + 1 + b * 2 * (CAST(2 ** (10 - d) AS BIGINT) - 1), d + 1 FROM p, (SELECT unnest([0, 1]) AS b) WHERE d < 10)
      SELECT p.i, p.l, p.l + 2 * (CAST(2 ** (11 - p.d) AS BIGINT) - 1) - 1 AS r, p.d, CASE WHEN p.d = 10 THEN 't' || (key % 250) ELSE 'i' || (key % 25) END AS label
      FROM p JOIN heap ON heap.i = p.i""",
    "unfold_nodes": """WITH e AS (SELECT DISTINCT l_suppkey AS a, l_orderkey AS p FROM lineitem), s AS (SELECT DISTINCT a FROM e)
      SELECT a AS start, 1 AS depth, count(*) AS n FROM s GROUP BY a UNION ALL SELECT a, 2, count(*) FROM e GROUP BY a
      UNION ALL SELECT x.a, 3, count(*) FROM e x JOIN e y ON x.p = y.p AND x.a <> y.a GROUP BY x.a""",
    "conversation_paths": "SELECT role AS query_id, count(*) AS n, count(DISTINCT conv_id) AS docs FROM conversations WHERE role IN ('user', 'assistant', 'system') GROUP BY role",
    "event_paths": "SELECT event_type AS query_id, count(*) AS n FROM events WHERE event_type IN ('click', 'view', 'purchase', 'signup', 'error') GROUP BY 1 UNION ALL SELECT 'k', count(*) FROM events WHERE json_extract(props, '$.k') IS NOT NULL HAVING count(*) > 0",
    "prefix_tree_example": _EXAMPLE.format(
        "('//A','',1,''),('//B','',1,''),('//A//B','//A',2,''),('//A//C','//A',2,''),('//B/D','//B',2,'Q2'),('//A//B/C','//A//B',3,''),('//A//B/E','//A//B',3,'Q4'),('//A//C//D','//A//C',3,'Q3'),('//A//B/C/D','//A//B/C',4,'Q1')",
        "prefix, parent, depth, accepts",
    ),
    "trace_example": _EXAMPLE.format("(0,'A',2,0),(1,'C',3,0),(2,'A',3,0),(3,'C',3,0),(4,'B',5,0),(5,'D',5,4)", "place, label, active, matches"),
    "index_example": "SELECT label, CAST(l AS BIGINT) AS l, CAST(r AS BIGINT) AS r, d FROM (VALUES ('A',1,18,1),('A',2,13,2),('B',3,8,3),('C',4,5,4),('E',6,7,4),('C',9,12,3),('D',10,11,4),('B',14,17,2),('D',15,16,3)) AS t(label, l, r, d)",
}
