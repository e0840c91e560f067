"""Selection, order and structural joins over positioned nodes."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from pathforest.match.native import with_ancestors
from pathforest.operators.fragments import SIZE
from pathforest.query.paths import VALUE
from pathforest.query.prefix import PrefixTree

#: Rows of a query table that a broadcast may hold; larger ones are joined by a shuffle.
BROADCAST_ROWS = 100_000


def select_nodes(
    nodes: DataFrame,
    labels: list[str] | None = None,
    kinds: list[str] | None = None,
    depth: tuple[int | None, int | None] = (None, None),
    span: tuple[int | None, int | None] = (None, None),
) -> DataFrame:
    """Nodes by label, kind, depth and start, each bound inclusive; plain filters, so they reach the scan."""
    for column, wanted in (("label", labels), ("kind", kinds)):
        if wanted is not None:
            nodes = nodes.where(F.col(column).isin(wanted))
    for column, (low, high) in (("d", depth), ("l", span)):
        if low is not None:
            nodes = nodes.where(F.col(column) >= low)
        if high is not None:
            nodes = nodes.where(F.col(column) <= high)
    return nodes


def value_nodes(nodes: DataFrame, tag: str, value: str) -> DataFrame:
    """Elements ``tag`` with a child value equal to ``value``."""
    values = nodes.where((F.col("kind") == VALUE) & (F.col("label") == value)).select("doc_id", F.col("parent_l").alias("l"))
    return nodes.where((F.col("kind") != VALUE) & (F.col("label") == tag)).join(values, ["doc_id", "l"], "left_semi")


def child_join(parents: DataFrame, children: DataFrame, how: str = "inner") -> DataFrame:
    """``doc_id, parent_l, parent_label, child_l, child_label``: an equi-join, as a child carries its parent's start.

    ``how='left'`` keeps parents without a child.
    """
    a = parents.select("doc_id", F.col("l").alias("parent_l"), F.col("label").alias("parent_label"))
    b = children.where("parent_l IS NOT NULL").select("doc_id", "parent_l", F.col("l").alias("child_l"), F.col("label").alias("child_label"))
    return a.join(b, ["doc_id", "parent_l"], how)


def ancestor_join(nodes: DataFrame, is_above: Column, is_below: Column) -> DataFrame:
    """``doc_id, above_l, below_l``: all ancestor-descendant pairs, by exploding ancestors rather than a range test.

    ``is_above`` and ``is_below`` are conditions on ``label``, ``kind``, ``l``, ``r`` and ``d``.
    """
    path = with_ancestors(nodes)
    up = path.where(is_below).select("doc_id", F.col("l").alias("below_l"), F.explode(F.slice("path", F.lit(1), F.size("path") - 1)).alias("a"))
    return up.select("doc_id", "below_l", "a.*").where(is_above).select("doc_id", F.col("l").alias("above_l"), "below_l")


def nearest_ancestor(nodes: DataFrame, label: str, kind: str = "e") -> DataFrame:
    """Each node with ``nearest_l``, the start of the innermost element ``label`` around it, or null."""
    around = F.filter(F.slice("path", F.lit(1), F.size("path") - 1), lambda a: (a["label"] == label) & (a["kind"] == kind))
    return with_ancestors(nodes).select("doc_id", "l", "r", "d", "label", "kind", F.try_element_at(around, F.lit(-1))["l"].alias("nearest_l"))


def with_label_path(nodes: DataFrame) -> DataFrame:
    """Each node with ``label_path``: labels from the root, joined by slashes."""
    text = F.concat(F.lit("/"), F.array_join(F.transform("path", lambda n: n["label"]), "/"))
    return with_ancestors(nodes).select("doc_id", "l", "r", "d", "label", "kind", text.alias("label_path"))


def _place(nodes: DataFrame, keys: list[str], as_col: str, size: int) -> DataFrame:
    """Rank by start among the rows of equal keys: inside each run of ``size`` numbers, and by the counts of the runs before.

    So no document, and no element of very many children, has to fit one window; the counts have a row a run.
    """
    placed = nodes.withColumn("__run", F.expr(f"l div {size}"))
    counts = placed.groupBy(*keys, "__run").agg(F.count("*").alias("__n"))
    before = Window.partitionBy(*keys).orderBy("__run").rowsBetween(Window.unboundedPreceding, -1)
    counts = counts.select(*[F.col(k).alias(f"__k{i}") for i, k in enumerate(keys)], F.col("__run").alias("__r"), F.coalesce(F.sum("__n").over(before), F.lit(0)).alias("__before"))
    same = F.col("__run") == F.col("__r")
    for i, k in enumerate(keys):
        same = same & F.col(k).eqNullSafe(F.col(f"__k{i}"))  # a root has no parent
    own = F.row_number().over(Window.partitionBy(*keys, "__run").orderBy("l"))
    ranked = placed.withColumn("__own", own).join(counts, same)
    return ranked.withColumn(as_col, (F.col("__before") + F.col("__own")).cast("int")).select(*nodes.columns, as_col)


def with_order(nodes: DataFrame, fragment: int = SIZE) -> DataFrame:
    """Each node with ``preorder`` in its document and ``sibling`` among its parent's children, both from 1."""
    return _place(_place(nodes, ["doc_id"], "preorder", fragment), ["doc_id", "parent_l"], "sibling", fragment)


def in_document_order(nodes: DataFrame) -> DataFrame:
    return nodes.orderBy("doc_id", "l")


def with_trie_labels(nodes: DataFrame, tree: PrefixTree) -> DataFrame:
    """Each node with every prefix-tree node of its kind and label; nodes that no query mentions go."""
    spark = nodes.sparkSession
    rows = [(n, s.kind, s.label) for n, s in enumerate(tree.step) if s]
    table = spark.createDataFrame(rows, "trie_node int, kind string, label string")
    return nodes.join(F.broadcast(table) if len(rows) <= BROADCAST_ROWS else table, ["kind", "label"])


def interval_join(a: DataFrame, b: DataFrame, a_bounds: tuple[str, str], b_bounds: tuple[str, str], bin_size: int, on: list[str] | None = None) -> DataFrame:
    """Pairs of rows whose closed integer intervals overlap, by bins of ``bin_size`` as an equi-join.

    A pair that shares several bins comes once: in the bin where the later of the two begins.
    Columns are those of ``a`` and ``b``, whose names must differ but for ``on``. Intervals that are
    null or end before they begin meet nothing.
    """
    on = on or []
    clash = (set(a.columns) & set(b.columns)) - set(on)
    if clash:
        raise ValueError(f"columns of both sides: {sorted(clash)}")

    def binned(df: DataFrame, low: str, high: str) -> DataFrame:
        bins = F.sequence(F.expr(f"cast(floor(`{low}` / {bin_size}) AS bigint)"), F.expr(f"cast(floor(`{high}` / {bin_size}) AS bigint)"))
        return df.where(F.col(low) <= F.col(high)).withColumn("__bin", F.explode(bins))

    both = binned(a, *a_bounds).join(binned(b, *b_bounds), [*on, "__bin"])
    begin = F.greatest(a_bounds[0], b_bounds[0])
    meet = (F.col(a_bounds[0]) <= F.col(b_bounds[1])) & (F.col(b_bounds[0]) <= F.col(a_bounds[1]))
    return both.where(meet & (F.floor(begin / bin_size) == F.col("__bin"))).drop("__bin")
