"""Registered queries for the operators around the matchers, their functions, sources and streams, with DuckDB SQL."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pathforest import api, experiments
from pathforest.functions import columns, udfs
from pathforest.index.tags import TagIndex, build_tag_index
from pathforest.operators import answers, structure
from pathforest.operators.prefix_sums import shared_dir
from pathforest.query.paths import parse_path, parse_paths
from pathforest.query.prefix import build_prefix_tree
from pathforest.sources import files, pathnodes
from pathforest.streaming import standing
from pathforest.trees import families
from pathforest.workloads import PAGE_PATHS, READ, RECURSIVE_PATHS, pages_sql

EVENT_TYPES = ("click", "view", "purchase", "signup", "error")
EVENT_PATHS = {t: f'/event/type/"{t}"' for t in EVENT_TYPES}


def _pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    return families.pages_bodies(spark, sf_dir)


def _nodes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return families.pages_tree(spark, sf_dir, **READ)


def _matches(spark: SparkSession, sf_dir: str, paths: dict[str, str], output: str = "matches") -> DataFrame:
    return api.match_documents(_pages(spark, sf_dir), parse_paths(paths), "focused", output, **READ)


# ---------------------------------------------------------------- structure


def focused_pages_fragments(spark, sf_dir):
    """All page paths over fragments of 64 numbers, so most pages are cut."""
    return api.render(api.match_index(_nodes(spark, sf_dir), parse_paths(PAGE_PATHS), "focused", fragment=64))


def select_nodes_pages(spark, sf_dir):
    return structure.select_nodes(_nodes(spark, sf_dir), labels=["p", "b"], depth=(5, 9)).select("doc_id", "l", "label", "d")


def value_nodes_pages(spark, sf_dir):
    """Links whose text is "the", by value equality."""
    return structure.value_nodes(families.pages_tree(spark, sf_dir), "a", "the").select("doc_id").groupBy("doc_id").agg(F.count("*").alias("n"))


def child_join_pages(spark, sf_dir):
    nodes = _nodes(spark, sf_dir)
    return structure.child_join(nodes.where("label = 'li'"), nodes.where("label = 'a'")).select("doc_id", "parent_l", "child_l")


def child_outer_join_pages(spark, sf_dir):
    """Paragraphs with their bold children, or without any."""
    nodes = _nodes(spark, sf_dir)
    return structure.child_join(nodes.where("label = 'p'"), nodes.where("label = 'b'"), "left").select("doc_id", "parent_l", "child_l")


def ancestor_join_pages_pairs(spark, sf_dir):
    return structure.ancestor_join(_nodes(spark, sf_dir), F.col("label") == "p", F.col("label") == "b")


def nearest_paragraph_pages(spark, sf_dir):
    """The innermost paragraph around each bold element, where paragraphs nest."""
    return structure.nearest_ancestor(_nodes(spark, sf_dir), "p").where("label = 'b'").select("doc_id", "l", "nearest_l")


def label_paths_pages(spark, sf_dir):
    return structure.with_label_path(_nodes(spark, sf_dir)).groupBy("label_path").agg(F.count("*").alias("n"))


def ordered_pages(spark, sf_dir):
    return structure.with_order(_nodes(spark, sf_dir)).select("doc_id", "l", "preorder", "sibling")


def document_order_pages(spark, sf_dir):
    return structure.in_document_order(_nodes(spark, sf_dir)).select("doc_id", "l", "label")


def trie_labels_pages(spark, sf_dir):
    found = structure.with_trie_labels(_nodes(spark, sf_dir), build_prefix_tree(parse_paths(RECURSIVE_PATHS)))
    return found.groupBy("label", "trie_node").agg(F.count("*").alias("n"))


def interval_join_events(spark, sf_dir):
    """Pairs of error and purchase events of one user whose ten-minute intervals overlap."""
    seconds = F.unix_seconds(F.col("ts").cast("timestamp"))

    def side(kind: str, tag: str) -> DataFrame:
        rows = families.load(spark, sf_dir, "events").where(F.col("event_type") == kind)
        return rows.select("user_id", F.col("event_id").alias(f"{tag}_id"), seconds.alias(f"{tag}_from"), (seconds + 600).alias(f"{tag}_to"))

    pairs = structure.interval_join(side("error", "e"), side("purchase", "p"), ("e_from", "e_to"), ("p_from", "p_to"), 600, ["user_id"])
    return pairs.select("user_id", "e_id", "p_id")


# ---------------------------------------------------------------- answers


def count_matches_pages(spark, sf_dir):
    return answers.count_matches(_matches(spark, sf_dir, PAGE_PATHS))


def distinct_nodes_pages(spark, sf_dir):
    """A page of deep recursion has far more answers than nodes that end one, so only these leave the matcher."""
    return answers.distinct_nodes(_matches(spark, sf_dir, RECURSIVE_PATHS, "last_nodes"))


def distinct_nodes_pages_approx(spark, sf_dir):
    return answers.distinct_nodes(_matches(spark, sf_dir, RECURSIVE_PATHS, "last_nodes"), approx=True)


def rollup_orders(spark, sf_dir):
    """Orders by region, nation and status, rolled up."""
    return answers.match_cube(_orders(spark, sf_dir), ["region", "nation", "status"], "rollup")


def cube_orders(spark, sf_dir):
    return answers.match_cube(_orders(spark, sf_dir), ["region", "status"], "cube")


def grouping_sets_orders(spark, sf_dir):
    return answers.match_cube(_orders(spark, sf_dir), ["region", "nation", "status"], "sets", [["region"], ["nation", "status"], []])


def _orders(spark, sf_dir):
    t = {n: families.load(spark, sf_dir, n) for n in ("orders", "customer", "nation", "region")}
    joined = t["orders"].join(t["customer"], F.col("o_custkey") == F.col("c_custkey")).join(t["nation"], F.col("c_nationkey") == F.col("n_nationkey"))
    joined = joined.join(t["region"], F.col("n_regionkey") == F.col("r_regionkey"))
    return joined.select(F.col("r_name").alias("region"), F.col("n_name").alias("nation"), F.col("o_orderstatus").alias("status"))


def positions_array_pages(spark, sf_dir):
    held = answers.collect_positions(_nodes(spark, sf_dir))
    text = F.array_join(F.transform("positions", lambda p: F.concat(p["l"].cast("string"), F.lit(":"), p["r"].cast("string"))), "|")
    return held.select("doc_id", "label", text.alias("positions"))


def top_queries_pages(spark, sf_dir):
    return answers.top_queries(_matches(spark, sf_dir, PAGE_PATHS), 5)


def common_matches_pages(spark, sf_dir):
    """Answers that the automaton and the baseline share: all of them."""
    a, b = (api.match_documents(_pages(spark, sf_dir), parse_paths(PAGE_PATHS), m, **READ) for m in ("automaton", "per_query"))
    return answers.common_matches(a, b)


def wide_pages(spark, sf_dir):
    """One column a step for //ul/li/a."""
    q = parse_path(PAGE_PATHS["P02"], "P02")
    found = api.wide(_matches(spark, sf_dir, {"P02": PAGE_PATHS["P02"]}), q)
    return found.select("doc_id", *[F.col(f"s{k}_{s.label}.l").alias(f"{s.label}_l") for k, s in enumerate(q.steps)])


# ---------------------------------------------------------------- functions


def tokens_pages(spark, sf_dir):
    return _pages(spark, sf_dir).select("doc_id", F.size(columns.tokenise_tags("body")).cast("long").alias("n"))


def attributes_pages(spark, sf_dir):
    """Targets of links, from the attributes of start tags."""
    tags = _pages(spark, sf_dir).select("doc_id", F.explode(F.regexp_extract_all("body", F.lit("(<a [^>]*>)"), F.lit(1))).alias("tag"))
    return tags.select("doc_id", F.try_element_at(columns.attrs_map("tag"), F.lit("href")).alias("href"))


def json_props_events(spark, sf_dir):
    """Members of event properties."""
    rows = families.load(spark, sf_dir, "events").select("event_id", F.explode(columns.json_nodes("props")).alias("m"))
    return rows.select("event_id", "m.key", "m.value")


def path_fold_pages(spark, sf_dir):
    """Elements whose label path holds article, b and p in this order; and the last two labels of it."""
    labels = F.split(F.substr(F.col("label_path"), F.lit(2)), "/")
    rows = structure.with_label_path(_nodes(spark, sf_dir)).where(columns.path_has(labels, ["article", "b", "p"]))
    return rows.select("doc_id", "l", F.array_join(columns.path_suffix(labels, 2), "/").alias("ending"))


def heap_orders(spark, sf_dir):
    """Parents of heap-numbered orders."""
    return families.load(spark, sf_dir, "orders").select((F.col("o_orderkey") + 1).alias("i")).where("i > 1").select("i", columns.heap_parent("i").alias("parent"))


def spans_pages(spark, sf_dir):
    return _nodes(spark, sf_dir).groupBy("label").agg(F.sum(columns.span()).alias("numbers"))


def xpath_conversations(spark, sf_dir):
    """Turns of each conversation, by the built-in XPath engine over well-formed bodies."""
    turns = families.load(spark, sf_dir, "conversations").select(F.col("conv_id").alias("doc_id"), F.concat(F.lit("<t><r>"), files.escape(F.coalesce("role", F.lit(""))), F.lit("</r></t>")).alias("x"))
    bodies = turns.groupBy("doc_id").agg(F.concat(F.lit("<c>"), F.array_join(F.collect_list("x"), ""), F.lit("</c>")).alias("body"))
    return bodies.select("doc_id", columns.xpath_count("body", "//t/r").cast("long").alias("n"))


def udtf_shred_pages(spark, sf_dir):
    udfs.register(spark)
    _pages(spark, sf_dir).createOrReplaceTempView("pathforest_bodies")
    return spark.sql("SELECT b.doc_id, n.l, n.r, n.d, n.label FROM pathforest_bodies b, LATERAL shred(b.body) n WHERE n.kind = 'e'").select(
        "doc_id", "label", "d"
    ).groupBy("label").agg(F.count("*").alias("n"), F.max("d").alias("d"))


def udtf_path_match_pages(spark, sf_dir):
    udfs.register(spark)
    _nodes(spark, sf_dir).select("doc_id", "l", "r", "label", "kind").createOrReplaceTempView("pathforest_nodes")
    return spark.sql("SELECT doc_id, match FROM path_match('//p//b//br', TABLE(pathforest_nodes) PARTITION BY doc_id ORDER BY l)")


def path_count_pages(spark, sf_dir):
    return _pages(spark, sf_dir).select("doc_id", udfs.path_count("//p//p")("body").alias("n"))


def recursion_degree_pages(spark, sf_dir):
    """Most repeats of one label on a root path, for each label that ends one."""
    labels = F.split(F.substr(F.col("label_path"), F.lit(2)), "/")
    return structure.with_label_path(_nodes(spark, sf_dir)).select("label", udfs.path_recursion(labels).alias("k")).groupBy("label").agg(F.max("k").cast("long").alias("degree"))


# ---------------------------------------------------------------- sources and sinks


def round_trip_pages(spark, sf_dir):
    """Positions after the nodes were written as markup and read strictly."""
    again = families.shred(files.to_markup(_nodes(spark, sf_dir)), fmt="xml", values="none", recovery="strict")
    return again.select("doc_id", "l", "r", "d", "label")


def xml_of_nations(spark, sf_dir):
    """Rows as markup, then a value path over them."""
    bodies = files.rows_to_xml(families.load(spark, sf_dir, "nation"), "nation", "n_nationkey")
    found = api.match_documents(bodies, parse_paths({"asia": '/nation/n_regionkey/"2"'}), "automaton", "matched_queries", fmt="xml")
    return found.select(F.col("doc_id").alias("n_nationkey"))


def written_matches_pages(spark, sf_dir):
    """Answers after a round trip through partitioned files."""
    path = f"{shared_dir(spark)}/matches-{uuid.uuid4().hex}"
    files.write_matches(_matches(spark, sf_dir, RECURSIVE_PATHS), path)
    return spark.read.parquet(path).groupBy("query_id").agg(F.count("*").alias("n"))


def _index(spark, sf_dir) -> str:
    path = f"{shared_dir(spark)}/index-{uuid.uuid4().hex}"
    build_tag_index(_nodes(spark, sf_dir), path, buckets=8)
    return path


def tag_index_pages(spark, sf_dir):
    """A written index serves two batches of queries; only their tags are read."""
    index = TagIndex(spark, _index(spark, sf_dir), buckets=8)
    paths = [{k: v for k, v in PAGE_PATHS.items() if (int(k[1:]) % 2 == 0) == even} for even in (True, False)]
    return api.render(api.union_answers(*[index.match(parse_paths(p)) for p in paths]))


def tag_directory_pages(spark, sf_dir):
    return TagIndex(spark, _index(spark, sf_dir), buckets=8).directory().select("label", "n", "min_l", "max_l")


def pathnodes_pages(spark, sf_dir):
    """The index by the data source; the label filter is pushed down."""
    pathnodes.register(spark)
    rows = spark.read.format("pathnodes").load(_index(spark, sf_dir).removeprefix("file:"))
    return rows.where(F.col("label").isin("p", "br")).groupBy("label").agg(F.count("*").alias("n"), F.sum("l").alias("sum_l"))


# ---------------------------------------------------------------- streams


def _event_stream(spark, sf_dir) -> DataFrame:
    schema = families.load(spark, sf_dir, "events").schema
    return spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").option("recursiveFileLookup", "false").parquet(sf_dir)


def _drained(stream: DataFrame, mode: str = "append") -> DataFrame:
    """All of a bounded stream: run until nothing is left, into files of the shared folder."""
    spark = stream.sparkSession
    at = f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"
    run = stream.writeStream.outputMode(mode).format("parquet").option("checkpointLocation", f"{at}/state").trigger(availableNow=True).start(f"{at}/rows")
    run.awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{at}/rows")


def stream_event_matches(spark, sf_dir):
    """Standing queries over a stream of small documents."""
    found = standing.stream_match(families.event_bodies(_event_stream(spark, sf_dir)), parse_paths(EVENT_PATHS), fmt="xml")
    return _drained(found).groupBy("query_id").agg(F.count("*").alias("n"))


def stream_tag_matches(spark, sf_dir):
    """Standing queries over a stream of single tags, with the automaton's stack as state."""
    tags = standing.tag_stream(families.event_bodies(_event_stream(spark, sf_dir)), fmt="xml")
    found = standing.match_stream(tags, parse_paths(EVENT_PATHS))
    return _drained(found).groupBy("query_id").agg(F.count("*").alias("n"))


def stream_windowed_counts(spark, sf_dir):
    """Hourly counts by type on a stream; windows that the watermark has passed."""
    timed = standing.with_lateness(_event_stream(spark, sf_dir), "1 hour")
    return _window_text(_drained(standing.windowed_counts(timed, "1 hour", by=["event_type"])))


def stream_dedupe(spark, sf_dir):
    """A stream that delivers every document twice, with repeats removed."""
    twice = _event_stream(spark, sf_dir).withColumn("copy", F.explode(F.array(F.lit(0), F.lit(1))))
    return _drained(standing.dedupe_documents(twice, ["event_id"], "1 day").select("event_id"))


def windowed_counts_events(spark, sf_dir):
    return _window_text(standing.windowed_counts(families.load(spark, sf_dir, "events"), "6 hours", by=["event_type"]))


def sliding_counts_events(spark, sf_dir):
    return _window_text(standing.windowed_counts(families.load(spark, sf_dir, "events"), "2 hours", "1 hour", by=["event_type"]))


def _window_text(rows: DataFrame) -> DataFrame:
    return rows.select(F.unix_seconds("window_start").alias("window_start"), "event_type", "n")


def session_paths(spark, sf_dir):
    """Sessions of users by a gap of an hour, and how many hold a purchase."""
    bodies = standing.session_bodies(families.load(spark, sf_dir, "events"), "1 hour")
    bodies = bodies.select(F.xxhash64("user_id", "session_start").alias("doc_id"), "body")
    found = api.match_documents(bodies, parse_paths({"purchase": '/session/event/type/"purchase"', "event": "/session/event"}), "automaton", "counts", fmt="xml")
    return found.groupBy("query_id").agg(F.count("*").alias("sessions"), F.sum("n").alias("n"))


QUERIES = {
    f.__name__: f
    for f in (
        focused_pages_fragments, select_nodes_pages, value_nodes_pages, child_join_pages, child_outer_join_pages, ancestor_join_pages_pairs,
        nearest_paragraph_pages, label_paths_pages, ordered_pages, document_order_pages, trie_labels_pages, interval_join_events,
        count_matches_pages, distinct_nodes_pages, distinct_nodes_pages_approx, rollup_orders, cube_orders, grouping_sets_orders, positions_array_pages,
        top_queries_pages, common_matches_pages, wide_pages, tokens_pages, attributes_pages, json_props_events, path_fold_pages, heap_orders,
        spans_pages, xpath_conversations, udtf_shred_pages, udtf_path_match_pages, path_count_pages, recursion_degree_pages,
        round_trip_pages, xml_of_nations, written_matches_pages, tag_index_pages, tag_directory_pages, pathnodes_pages,
        stream_event_matches, stream_tag_matches, stream_windowed_counts, stream_dedupe, windowed_counts_events, sliding_counts_events, session_paths,
    )
} | experiments.QUERIES

_ALL = pages_sql("SELECT query_id, doc_id, match FROM answers", PAGE_PATHS)
_EVENTS = f"SELECT event_type AS query_id, count(*) AS n FROM events WHERE event_type IN {EVENT_TYPES} GROUP BY 1"
_ORDERS = "(SELECT r_name AS region, n_name AS nation, o_orderstatus AS status FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey)"
_INSIDE = "b.doc_id = a.doc_id AND a.l < b.l AND b.r < a.r"
_CLEAN = r"regexp_replace(html, '(?s)<!--.*?-->|<![^>]*>|<\?.*?\?>', '', 'g')"

_TRIE = ", ".join(f"({n}, '{x.label}')" for n, x in enumerate(build_prefix_tree(parse_paths(RECURSIVE_PATHS)).step) if x)
ORACLE_SQL = {
    "trie_labels_pages": pages_sql(f"SELECT label, trie_node, count(*) AS n FROM nodes JOIN (VALUES {_TRIE}) AS t(trie_node, label) USING (label) GROUP BY ALL"),
    "focused_pages_fragments": _ALL,
    "tag_index_pages": _ALL,
    "common_matches_pages": _ALL,
    "select_nodes_pages": pages_sql("SELECT doc_id, l, label, d FROM nodes WHERE label IN ('p', 'b') AND d BETWEEN 5 AND 9"),
    "value_nodes_pages": "SELECT page_id AS doc_id, count(*) AS n FROM (SELECT page_id, unnest(regexp_extract_all(html, '<a [^>]*>([^<]*)</a>', 1)) AS t FROM pages) WHERE trim(t) = 'the' GROUP BY page_id",
    "child_join_pages": pages_sql("SELECT a.doc_id, a.l AS parent_l, b.l AS child_l FROM nodes a JOIN nodes b ON b.doc_id = a.doc_id AND b.parent_l = a.l WHERE a.label = 'li' AND b.label = 'a'"),
    "child_outer_join_pages": pages_sql("SELECT a.doc_id, a.l AS parent_l, b.l AS child_l FROM nodes a LEFT JOIN nodes b ON b.doc_id = a.doc_id AND b.parent_l = a.l AND b.label = 'b' WHERE a.label = 'p'"),
    "ancestor_join_pages_pairs": pages_sql(f"SELECT a.doc_id, a.l AS above_l, b.l AS below_l FROM nodes a JOIN nodes b ON {_INSIDE} WHERE a.label = 'p' AND b.label = 'b'"),
    "nearest_paragraph_pages": pages_sql(f"SELECT b.doc_id, b.l, max(a.l) AS nearest_l FROM nodes b LEFT JOIN nodes a ON a.label = 'p' AND {_INSIDE} WHERE b.label = 'b' GROUP BY ALL"),
    "label_paths_pages": pages_sql(
        f"SELECT label_path, count(*) AS n FROM (SELECT '/' || string_agg(a.label, '/' ORDER BY a.l) AS label_path FROM nodes b JOIN nodes a ON a.doc_id = b.doc_id AND a.l <= b.l AND b.r <= a.r GROUP BY b.doc_id, b.l) GROUP BY 1"
    ),
    "ordered_pages": pages_sql("SELECT doc_id, l, CAST(row_number() OVER (PARTITION BY doc_id ORDER BY l) AS INTEGER) AS preorder, CAST(row_number() OVER (PARTITION BY doc_id, parent_l ORDER BY l) AS INTEGER) AS sibling FROM nodes"),
    "document_order_pages": pages_sql("SELECT doc_id, l, label FROM nodes ORDER BY doc_id, l"),
    "interval_join_events": "WITH s AS (SELECT *, CAST(floor(epoch(ts)) AS BIGINT) AS t FROM events) SELECT e.user_id, e.event_id AS e_id, p.event_id AS p_id FROM s e JOIN s p ON e.user_id = p.user_id AND e.event_type = 'error' AND p.event_type = 'purchase' AND e.t <= p.t + 600 AND p.t <= e.t + 600",
    "count_matches_pages": pages_sql("SELECT query_id, count(*) AS n FROM answers GROUP BY 1", PAGE_PATHS),
    "written_matches_pages": pages_sql("SELECT query_id, count(*) AS n FROM answers GROUP BY 1", RECURSIVE_PATHS),
    "distinct_nodes_pages": pages_sql("SELECT query_id, count(DISTINCT (doc_id, split_part(match, '|', -1))) AS n FROM answers GROUP BY 1", RECURSIVE_PATHS),
    "rollup_orders": f"SELECT region, nation, status, CAST(grouping_id(region, nation, status) AS BIGINT) AS level, count(*) AS n FROM {_ORDERS} GROUP BY ROLLUP (region, nation, status)",
    "cube_orders": f"SELECT region, status, CAST(grouping_id(region, status) AS BIGINT) AS level, count(*) AS n FROM {_ORDERS} GROUP BY CUBE (region, status)",
    "grouping_sets_orders": f"SELECT region, nation, status, CAST(grouping_id(region, nation, status) AS BIGINT) AS level, count(*) AS n FROM {_ORDERS} GROUP BY GROUPING SETS ((region), (nation, status), ())",
    "positions_array_pages": pages_sql("SELECT doc_id, label, string_agg(l || ':' || r, '|' ORDER BY l) AS positions FROM nodes GROUP BY ALL"),
    "top_queries_pages": pages_sql("SELECT query_id, count(*) AS n FROM answers GROUP BY 1 ORDER BY n DESC, query_id LIMIT 5", PAGE_PATHS),
    "wide_pages": pages_sql("SELECT u.doc_id, u.l AS ul_l, i.l AS li_l, a.l AS a_l FROM nodes u, nodes i, nodes a WHERE u.label = 'ul' AND i.label = 'li' AND a.label = 'a' AND i.doc_id = u.doc_id AND i.parent_l = u.l AND a.doc_id = i.doc_id AND a.parent_l = i.l"),
    "tokens_pages": f"SELECT page_id AS doc_id, len(regexp_extract_all({_CLEAN}, '<(/?[A-Za-z][A-Za-z0-9_:.-]*)[^>]*>', 1)) AS n FROM pages",
    "attributes_pages": "SELECT page_id AS doc_id, unnest(regexp_extract_all(html, '<a [^>]*href=\"([^\"]*)\"', 1)) AS href FROM pages",
    "json_props_events": "SELECT event_id, k AS key, json_extract_string(props, '$.' || k) AS value FROM (SELECT event_id, props, unnest(json_keys(props)) AS k FROM events)",
    "path_fold_pages": pages_sql(
        "SELECT doc_id, l, list_aggregate(p[-2:], 'string_agg', '/') AS ending FROM (SELECT b.doc_id, b.l, list(a.label ORDER BY a.l) AS p FROM nodes b JOIN nodes a ON a.doc_id = b.doc_id AND a.l <= b.l AND b.r <= a.r GROUP BY b.doc_id, b.l) "
        "WHERE regexp_matches(list_aggregate(p, 'string_agg', '/'), '(^|/)article/(.*/)?b/(.*/)?p(/|$)')"
    ),
    "heap_orders": "SELECT o_orderkey + 1 AS i, (o_orderkey + 1) >> 1 AS parent FROM orders WHERE o_orderkey + 1 > 1",
    "spans_pages": pages_sql("SELECT label, CAST(sum(r - l + 1) AS BIGINT) AS numbers FROM nodes GROUP BY 1"),
    "xpath_conversations": "SELECT conv_id AS doc_id, count(*) AS n FROM conversations GROUP BY 1",
    "udtf_shred_pages": pages_sql("SELECT label, count(*) AS n, max(d) AS d FROM nodes GROUP BY 1"),
    "udtf_path_match_pages": pages_sql("SELECT doc_id, match FROM answers", {"P11": PAGE_PATHS["P11"]}),
    "path_count_pages": pages_sql("SELECT p.page_id AS doc_id, count(a.doc_id) AS n FROM pages p LEFT JOIN answers a ON a.doc_id = p.page_id GROUP BY 1", {"P06": PAGE_PATHS["P06"]}),
    "round_trip_pages": pages_sql("SELECT doc_id, l, r, d, label FROM nodes"),
    "xml_of_nations": "SELECT CAST(n_nationkey AS BIGINT) AS n_nationkey FROM nation WHERE n_regionkey = 2",
    "tag_directory_pages": pages_sql("SELECT label, count(*) AS n, min(l) AS min_l, max(l) AS max_l FROM nodes GROUP BY 1"),
    "pathnodes_pages": pages_sql("SELECT label, count(*) AS n, CAST(sum(l) AS BIGINT) AS sum_l FROM nodes WHERE label IN ('p', 'br') GROUP BY 1"),
    "recursion_degree_pages": pages_sql(
        "SELECT label, max(k) AS degree FROM (SELECT b.doc_id, b.l, b.label, max(c) AS k FROM nodes b JOIN (SELECT b.doc_id, b.l, a.label AS al, count(*) AS c FROM nodes b JOIN nodes a ON a.doc_id = b.doc_id AND a.l <= b.l AND b.r <= a.r GROUP BY ALL) x "
        "ON x.doc_id = b.doc_id AND x.l = b.l GROUP BY ALL) GROUP BY label"
    ),
    "stream_event_matches": _EVENTS,
    "stream_tag_matches": _EVENTS,
    "stream_windowed_counts": "SELECT w AS window_start, event_type, count(*) AS n FROM (SELECT CAST(epoch(date_trunc('hour', ts)) AS BIGINT) AS w, event_type FROM events) "
    "WHERE w + 3600 <= (SELECT epoch(max(ts)) - 3600 FROM events) GROUP BY ALL",
    "stream_dedupe": "SELECT event_id FROM events",
    "windowed_counts_events": "SELECT CAST(epoch(time_bucket(INTERVAL 6 HOURS, ts, TIMESTAMP '1970-01-01')) AS BIGINT) AS window_start, event_type, count(*) AS n FROM events GROUP BY ALL",
    "sliding_counts_events": "SELECT CAST(epoch(date_trunc('hour', ts)) AS BIGINT) - 3600 * k AS window_start, event_type, count(*) AS n FROM events, (SELECT unnest([0, 1]) AS k) GROUP BY ALL",
    "session_paths": "WITH e AS (SELECT *, coalesce(ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) > INTERVAL 1 HOUR, true) AS fresh FROM events), "
    "s AS (SELECT *, sum(CAST(fresh AS INTEGER)) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS session FROM e) "
    "SELECT 'event' AS query_id, count(DISTINCT (user_id, session)) AS sessions, count(*) AS n FROM s UNION ALL SELECT 'purchase', count(DISTINCT (user_id, session)), count(*) FROM s WHERE event_type = 'purchase' HAVING count(*) > 0",
}
