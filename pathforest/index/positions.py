"""Positions ``(l, r, d)`` of nodes: start and end numbers and depth, from one pass with a stack."""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from pathforest import schema
from pathforest.index.events import END, START, TEXT, Event, tag_events

#: Rows that leave a kernel in one Arrow batch.
BATCH = 8192


def number_events(events: Iterable[Event], collapse_leaves: bool = False) -> Iterator[tuple]:
    """``(l, r, d, label, kind, parent_l, ord)`` as nodes close, so descendants come first.

    Every start and end tag takes the next number, a value takes one for both ends; with
    ``collapse_leaves`` a childless element takes one too. Memory follows the height.
    """
    counter = 0
    stack: list[list] = []
    for kind, label in events:
        parent = stack[-1] if stack else None
        if kind == START:
            counter += 1
            place = parent[2] if parent else 0
            if parent:
                parent[2] += 1
            stack.append([counter, label, 0, place])
        elif kind == TEXT:
            counter += 1
            place = parent[2]
            parent[2] += 1
            yield counter, counter, len(stack) + 1, label, "v", parent[0], place
        elif kind == END:
            begin, name, children, place = stack.pop()
            if children or not collapse_leaves:
                counter += 1
            above = stack[-1][0] if stack else None
            yield begin, counter, len(stack) + 1, name, "e", above, place


def _shred_batches(batches: Iterator[pa.RecordBatch], options: dict, collapse: bool, wanted: set | None) -> Iterator[pa.RecordBatch]:
    names = [f.split(" ")[0] for f in schema.NODES.split(", ")]
    types = [pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.string(), pa.string(), pa.int64(), pa.int32()]
    rows: list[tuple] = []

    def flush() -> pa.RecordBatch:
        columns = list(zip(*rows, strict=True)) if rows else [[] for _ in types]
        rows.clear()
        return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, types, strict=True)], names=names)

    for batch in batches:
        for doc, body in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            for node in number_events(tag_events(body, **options), collapse):
                if wanted is None or (node[4], node[3]) in wanted:
                    rows.append((doc, *node))
            if len(rows) >= BATCH:
                yield flush()
    if rows:
        yield flush()


def shred(
    df: DataFrame,
    id_col: str = "doc_id",
    body_col: str = "body",
    fmt: str = "html",
    values: str = "string",
    attrs: str = "drop",
    recovery: str = "nearest",
    collapse_leaves: bool = False,
    only: list[tuple[str, str]] | None = None,
    entities: str = "all",
) -> DataFrame:
    """Positioned nodes of every document; narrow, a document never leaves its row's task.

    ``only`` lists the (kind, label) pairs to keep, for selective indexes.
    """
    options = {"fmt": fmt, "values": values, "attrs": attrs, "recovery": recovery, "entities": entities}
    wanted = set(only) if only is not None else None
    source = df.select(F.col(id_col).cast("long").alias("doc_id"), F.col(body_col).alias("body"))
    return source.mapInArrow(lambda b: _shred_batches(b, options, collapse_leaves, wanted), schema.NODES)


def shred_native(df: DataFrame, id_col: str = "doc_id", body_col: str = "body") -> DataFrame:
    """Positions of elements of well-nested texts without values, by windows only.

    Tags are exploded in order, depth is a running sum of +1 and -1, and inside a
    (document, depth) group starts and ends alternate, so an end is the next row.
    """
    tag = r"<(/?[A-Za-z][\w:.\-]*)[^>]*?(/?)>"
    source = df.select(F.col(id_col).cast("long").alias("doc_id"), F.col(body_col).alias("body"))
    doubled = F.regexp_replace("body", r"<([A-Za-z][\w:.\-]*)([^>]*)/>", "<$1$2></$1>")
    tags = source.select("doc_id", F.posexplode(F.regexp_extract_all(doubled, F.lit(tag), F.lit(1))).alias("at", "tag"))
    ends = F.startswith("tag", F.lit("/"))
    w = Window.partitionBy("doc_id").orderBy("at")
    open_ = F.sum(F.when(ends, -1).otherwise(1)).over(w.rowsBetween(Window.unboundedPreceding, 0))
    placed = tags.withColumn("d", F.when(ends, open_ + 1).otherwise(open_).cast("int")).withColumn("l", (F.col("at") + 1).cast("long"))
    pairs = placed.withColumn("r", F.lead("l").over(Window.partitionBy("doc_id", "d").orderBy("at")))
    return pairs.where(~ends).select("doc_id", "l", "r", "d", F.col("tag").alias("label"))


def is_ancestor(a: str, b: str) -> Column:
    """Whether the node aliased ``a`` contains the node aliased ``b``; the same test whatever lies between."""
    return (F.col(f"{a}.doc_id") == F.col(f"{b}.doc_id")) & (F.col(f"{a}.l") < F.col(f"{b}.l")) & (F.col(f"{b}.r") < F.col(f"{a}.r"))


def is_parent(a: str, b: str) -> Column:
    return is_ancestor(a, b) & (F.col(f"{a}.d") + 1 == F.col(f"{b}.d"))


def is_descendant(a: str, b: str) -> Column:
    return is_ancestor(b, a)


def is_child(a: str, b: str) -> Column:
    return is_parent(b, a)


def check_positions(nodes: DataFrame, size: int | None = None) -> DataFrame:
    """``doc_id, l, rule`` for each breach of a rule of positions; empty for a sound index of whole documents.

    ``shape``: ``l < r`` for elements (``l = r`` is a leaf of collapsed numbers) and ``l = r`` for values. ``number``: no
    start is another node's start. ``overlap``: a node ends before every interval that is open where it starts.
    ``nesting``: the parent exists, contains the node and has one level less. ``root``: a document has one root, at
    depth 1. A node without a parent number is a root. Documents are cut into fragments, so none has to fit a task.
    """
    from pathforest.operators.fragments import SIZE, fragments

    size = size or SIZE
    shape = nodes.where((F.col("l") > F.col("r")) | (F.col("kind") == "v") & (F.col("l") != F.col("r")))
    twice = nodes.groupBy("doc_id", "l").agg(F.count("*").alias("n")).where("n > 1")
    # starts and ends of nested intervals pair up like brackets: on each level an end follows its own start.
    # Of two that cross, both reach the fragment where the first ends, and there the pairing breaks
    cut = fragments(nodes.where("l < r").select("doc_id", "l", "r"), size)
    ends_here = F.expr(f"r div {size} = frag")
    marks = F.filter(F.array(F.struct(F.col("l").alias("at"), F.lit(1).alias("way")), F.when(ends_here, F.struct(F.col("r").alias("at"), F.lit(-1).alias("way")))), lambda x: x.isNotNull())
    events = cut.select("doc_id", "frag", "l", F.inline(marks))
    in_order = Window.partitionBy("doc_id", "frag").orderBy("at", F.desc("way"), "l").rowsBetween(Window.unboundedPreceding, 0)
    levelled = events.withColumn("level", F.sum("way").over(in_order) + F.when(F.col("way") < 0, 1).otherwise(0))
    on_level = Window.partitionBy("doc_id", "frag", "level").orderBy("at", F.desc("way"), "l")
    overlap = levelled.withColumn("opened", F.lag("l").over(on_level)).where("way < 0 AND NOT opened <=> l")
    parents = nodes.select("doc_id", F.col("l").alias("parent_l"), F.col("r").alias("__r"), F.col("d").alias("__d"))
    joined = nodes.where("parent_l IS NOT NULL").join(parents, ["doc_id", "parent_l"], "left")
    nested = joined.where("__r IS NULL OR __r < r OR parent_l >= l OR __d + 1 != d")
    tops = nodes.where("parent_l IS NULL")
    several = tops.groupBy("doc_id").agg(F.min("l").alias("l"), F.count("*").alias("n")).where("n > 1")
    out = lambda df, rule: df.select("doc_id", "l", F.lit(rule).alias("rule"))
    found = out(shape, "shape").unionByName(out(twice, "number")).unionByName(out(overlap, "overlap")).unionByName(out(nested, "nesting"))
    return found.unionByName(out(tops.where("d != 1"), "root")).unionByName(out(several, "root"))


def tag_stats(nodes: DataFrame) -> DataFrame:
    """``label, kind, n, docs, min_d, max_d`` of every label."""
    return nodes.groupBy("label", "kind").agg(
        F.count("*").alias("n"), F.countDistinct("doc_id").alias("docs"), F.min("d").alias("min_d"), F.max("d").alias("max_d")
    )
