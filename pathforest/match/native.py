"""Matchers in the DataFrame engine alone: structural joins, root-path folds and window semi-joins."""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from pathforest.operators.fragments import SIZE, at_home, fragments
from pathforest.operators.prefix_sums import written
from pathforest.query.paths import CHILD, PathQuery
from pathforest.query.prefix import ROOT, build_prefix_tree

#: Numbers in a fragment whose nodes one row holds; each of them is compared with the others.
PATH_FRAGMENT = 4096


def _position(prefix: str = "") -> Column:
    c = lambda n: F.col(f"{prefix}{n}")
    return F.struct(c("l").cast("long").alias("l"), c("r").cast("long").alias("r"), c("d").cast("int").alias("d"))


def match_naive(nodes: DataFrame, query: PathQuery) -> DataFrame:
    """One join a step on the document and the interval test; the test oracle."""
    out = None
    for step in query.steps:
        mine = nodes.where((F.col("kind") == step.kind) & (F.col("label") == step.label)).select("doc_id", "l", "r", "d")
        if out is None:
            mine = mine.where("d = 1") if step.axis == CHILD else mine
            out = mine.select("doc_id", F.array(_position()).alias("nodes"), "l", "r", "d")
            continue
        a, b = out.alias("a"), mine.alias("b")
        inside = (F.col("a.doc_id") == F.col("b.doc_id")) & (F.col("a.l") < F.col("b.l")) & (F.col("b.r") < F.col("a.r"))
        if step.axis == CHILD:
            inside &= F.col("a.d") + 1 == F.col("b.d")
        out = a.join(b, inside).select("b.doc_id", F.concat("a.nodes", F.array(_position("b."))).alias("nodes"), "b.l", "b.r", "b.d")
    return out.select(F.lit(query.query_id).alias("query_id"), "doc_id", "nodes")


def with_ancestors(nodes: DataFrame, fragment: int = PATH_FRAGMENT) -> DataFrame:
    """Each node with ``path``: its ancestors from the root and itself, as label, kind and position.

    A fragment's nodes are gathered once, in start order, with the ancestors of its cut; a node's
    path is those that contain it. One shuffle, whatever the depth; a row holds one fragment.
    """
    item = F.struct(F.col("l").cast("long").alias("l"), F.col("r").cast("long").alias("r"), F.col("d").cast("int").alias("d"), "label", "kind")
    docs = fragments(nodes, fragment).groupBy("doc_id", "frag").agg(F.sort_array(F.collect_list(item)).alias("__all"))
    each = docs.select("doc_id", "frag", "__all", F.explode("__all").alias("n")).where(F.expr(f"n.l div {fragment} = frag"))
    path = F.filter("__all", lambda x: (x["l"] <= F.col("n.l")) & (x["r"] >= F.col("n.r")))
    return each.select("doc_id", "n.l", "n.r", "n.d", "n.label", "n.kind", path.alias("path"))


def fold_path(path: Column, query: PathQuery) -> Column:
    """Matches of one query that end in the last node of a root path, by folds over the array."""
    last = F.size(path) - 1
    found = None
    for k, step in enumerate(query.steps):
        places = _matching(path, step.label, step.kind)
        if k == len(query.steps) - 1:
            places = F.filter(places, _equals(last))
        if k == 0:
            places = F.filter(places, _equals(F.lit(0))) if step.axis == CHILD else places
            found = F.transform(places, lambda i: F.array(i))
        else:
            found = F.flatten(F.transform(found, _extend(places, step.axis == CHILD)))
    return F.transform(found, _positions(path))


def _matching(path: Column, label: str, kind: str) -> Column:
    indexed = F.transform(path, lambda n, i: F.when((n["label"] == label) & (n["kind"] == kind), i))
    return F.filter(indexed, lambda i: i.isNotNull())


def _equals(value: Column):
    return lambda i: i == value


def _extend(places: Column, child: bool):
    def one(match: Column) -> Column:
        above = F.element_at(match, -1)
        return F.transform(F.filter(places, lambda i: (i == above + 1) if child else (i > above)), lambda i: F.concat(match, F.array(i)))

    return one


def _positions(path: Column):
    return lambda match: F.transform(match, lambda i: F.struct(path[i]["l"].alias("l"), path[i]["r"].alias("r"), path[i]["d"].alias("d")))


def match_pathfold(nodes: DataFrame, queries: Iterable[PathQuery], paths: DataFrame | None = None) -> DataFrame:
    """All answers without Python: a linear path's match lies on one root-to-leaf path.

    One pass over the paths, whatever the number of queries; a node folds the queries that end in its tag.
    """
    queries = list(queries)
    carried = paths if paths is not None else with_ancestors(nodes)
    ends = lambda q: (F.col("label") == q.steps[-1].label) & (F.col("kind") == q.steps[-1].kind)
    none = F.array().cast("array<struct<query_id:string,nodes:array<struct<l:bigint,r:bigint,d:int>>>>")
    found = [F.when(ends(q), F.transform(fold_path(F.col("path"), q), _named(q.query_id))).otherwise(none) for q in queries]
    mine = carried.where(_either([ends(q) for q in queries])) if queries else carried.limit(0)
    rows = mine.select("doc_id", F.inline(F.flatten(F.array(*found)) if found else none))
    return rows.select("query_id", "doc_id", "nodes")


def _named(query_id: str):
    return lambda match: F.struct(F.lit(query_id).alias("query_id"), match.alias("nodes"))


def match_ancestor_join(nodes: DataFrame, query: PathQuery, paths: DataFrame | None = None) -> DataFrame:
    """Structural joins as equi-joins: each node's ancestors are exploded and joined on their start."""
    carried = paths if paths is not None else with_ancestors(nodes)
    out = None
    for step in query.steps:
        mine = carried.where((F.col("kind") == step.kind) & (F.col("label") == step.label))
        if out is None:
            mine = mine.where("d = 1") if step.axis == CHILD else mine
            out = mine.select("doc_id", "l", F.array(_position()).alias("nodes"))
            continue
        reach = F.slice("path", F.size("path") - 1, 1) if step.axis == CHILD else F.slice("path", F.lit(1), F.size("path") - 1)
        up = mine.where("d > 1").select("doc_id", F.col("l").alias("own_l"), _position().alias("own"), F.explode(reach).alias("up"))
        up = up.select("doc_id", F.col("up.l").alias("l"), "own_l", "own")
        out = up.join(out, ["doc_id", "l"]).select("doc_id", F.col("own_l").alias("l"), F.concat("nodes", F.array("own")).alias("nodes"))
    return out.select(F.lit(query.query_id).alias("query_id"), "doc_id", "nodes")


def has_ancestor(nodes: DataFrame, is_member: Column, as_col: str = "has_ancestor", fragment: int | None = SIZE) -> DataFrame:
    """Mark nodes that lie inside a member: the running greatest end of earlier members passes their own.

    A document is dealt to windows of ``fragment`` numbers; without, one window holds it.
    """
    if fragment:
        w = Window.partitionBy("doc_id", "frag").orderBy("l").rangeBetween(Window.unboundedPreceding, -1)
        inside = F.coalesce(F.max(F.when(is_member, F.col("r"))).over(w) > F.col("r"), F.lit(False))
        return fragments(nodes, fragment).withColumn(as_col, inside).where(at_home(fragment)).drop("frag")
    w = Window.partitionBy("doc_id").orderBy("l").rangeBetween(Window.unboundedPreceding, -1)
    return nodes.withColumn(as_col, F.coalesce(F.max(F.when(is_member, F.col("r"))).over(w) > F.col("r"), F.lit(False)))


def has_descendant(nodes: DataFrame, is_member: Column, as_col: str = "has_descendant", fragment: int | None = SIZE) -> DataFrame:
    """Mark nodes that contain a member: the next member starts before they end.

    The order is turned round, so the frame grows from its start and each row costs the same.
    A node looks in each fragment of so many numbers that it reaches, and its copies are put together; without
    ``fragment``, one window holds a document.
    """
    if fragment:
        w = Window.partitionBy("doc_id", "frag").orderBy(F.desc("l")).rangeBetween(Window.unboundedPreceding, -1)
        around = F.coalesce(F.min(F.when(is_member, F.col("l"))).over(w) < F.col("r"), F.lit(False))
        marked = fragments(nodes, fragment).withColumn(as_col, around)
        one = marked.groupBy("doc_id", "l").agg(F.any_value(F.struct(*nodes.columns)).alias("__n"), F.bool_or(as_col).alias(as_col))
        return one.select("__n.*", as_col)
    w = Window.partitionBy("doc_id").orderBy(F.desc("l")).rangeBetween(Window.unboundedPreceding, -1)
    return nodes.withColumn(as_col, F.coalesce(F.min(F.when(is_member, F.col("l"))).over(w) < F.col("r"), F.lit(False)))


def no_descendant(nodes: DataFrame, is_member: Column, fragment: int | None = SIZE) -> DataFrame:
    return has_descendant(nodes, is_member, "__d", fragment).where(~F.col("__d")).drop("__d")


def participants(nodes: DataFrame, queries: Iterable[PathQuery], fragment: int = SIZE) -> DataFrame:
    """Set-at-a-time reduction: nodes that take part in an answer if every edge were a descendant edge.

    Goes down the trie, then up. A level of the trie is one window whatever the number of its nodes: ``alive`` lists the
    trie nodes that a node may stand for, and a window keeps, for each trie node, the greatest end or the least start
    of its members. Documents are dealt to fragments, with the ancestors of each cut, and what a node's copies find
    is put together between the passes. ``kept`` lists the trie nodes a node survives for.
    """
    tree = build_prefix_tree(list(queries))
    levels: dict[int, list[int]] = {}
    for n in range(1, len(tree)):
        levels.setdefault(len(tree.chain(n)), []).append(n)
    own = lambda n: (F.col("label") == tree.step[n].label) & (F.col("kind") == tree.step[n].kind)
    none = F.array().cast("array<int>")
    cut = fragments(nodes, fragment)
    # down: every ancestor of a row is in its fragment, so no copy has to ask another one
    before = Window.partitionBy("doc_id", "frag").orderBy("l").rangeBetween(Window.unboundedPreceding, -1)
    marked = cut.withColumn("__alive", F.array_compact(F.array(*[F.when(own(n), F.lit(n)) for n in levels.get(1, [])])).cast("array<int>") if levels else none)
    for depth in sorted(levels)[1:]:
        above = sorted({tree.parent[n] for n in levels[depth]})
        ends = [F.max(F.when(F.array_contains("__alive", p), F.col("r"))).over(before).alias(f"__e{p}") for p in above]
        marked = marked.select("*", *ends)
        found = [F.when(own(n) & (F.col(f"__e{tree.parent[n]}") > F.col("r")), F.lit(n)) for n in levels[depth]]
        marked = marked.withColumn("__alive", F.concat("__alive", F.array_compact(F.array(*found)))).drop(*[f"__e{p}" for p in above])
    # up: a copy sees the members in its own fragment; a node keeps what any of its copies sees
    after = Window.partitionBy("doc_id", "frag").orderBy(F.desc("l")).rangeBetween(Window.unboundedPreceding, -1)
    marked = marked.where(F.size("__alive") > 0)
    for depth in sorted(levels, reverse=True)[1:]:
        inner = [n for n in levels[depth] if tree.children[n]]
        below = sorted({c for n in inner for c in tree.children[n]})
        if not below:
            continue
        starts = [F.min(F.when(F.array_contains("__alive", c) & at_home(fragment), F.col("l"))).over(after).alias(f"__s{c}") for c in below]
        marked = marked.select("*", *starts)
        useless = [F.when(~F.coalesce(_either([F.col(f"__s{c}") < F.col("r") for c in tree.children[n]]), F.lit(False)), F.lit(n)) for n in inner if not tree.accepts[n]]
        seen = F.array_except("__alive", F.array_compact(F.array(*useless))) if useless else F.col("__alive")
        marked = marked.withColumn("__alive", seen).drop(*[f"__s{c}" for c in below])
        # copies of one node agree on what is alive: what one of them sees counts for all
        copies = Window.partitionBy("doc_id", "l")
        marked = marked.withColumn("__alive", F.array_distinct(F.flatten(F.collect_set("__alive").over(copies))))
    rows = marked.where(at_home(fragment) & (F.size("__alive") > 0))
    return rows.select(*nodes.columns, F.array_sort("__alive").alias("kept"))


def _either(conditions: list[Column]) -> Column:
    out = F.coalesce(conditions[0], F.lit(False))
    for c in conditions[1:]:
        out = out | F.coalesce(c, F.lit(False))
    return out


def match_semijoin(nodes: DataFrame, queries: Iterable[PathQuery]) -> DataFrame:
    """Answers of a query set: one reduction by :func:`participants`, then partial answers grown level by level over the trie.

    Survivors of a level are joined with their ancestors, which their root paths name, so a join is on the document and
    a start. A prefix that several queries share is answered once.
    """
    queries = list(queries)
    tree = build_prefix_tree(queries)
    spark = nodes.sparkSession
    alive = written(participants(nodes, queries), "alive")
    carried = with_ancestors(alive.drop("kept")).join(alive.select("doc_id", "l", "kept"), ["doc_id", "l"])
    steps = spark.createDataFrame([(n, tree.parent[n], tree.is_child(n)) for n in range(1, len(tree))], "node int, above int, child boolean")
    placed = carried.select("doc_id", "l", "d", "path", _position().alias("own"), F.explode("kept").alias("node")).join(F.broadcast(steps), "node")
    placed = written(placed, "alive-paths")
    first = placed.where((F.col("above") == ROOT) & (~F.col("child") | (F.col("d") == 1))).select("doc_id", "l", "d", "node", F.array("own").alias("nodes"))
    answers, level = first, first
    for _ in range(max((len(q.steps) for q in queries), default=1) - 1):
        up = placed.where(F.col("above") != ROOT).select("doc_id", "node", "above", "child", "own", F.col("l").alias("own_l"), F.col("d").alias("own_d"), F.explode(F.slice("path", F.lit(1), F.size("path") - 1)).alias("up"))
        up = up.where(~F.col("child") | (F.col("up.d") == F.col("own_d") - 1)).select("doc_id", "node", F.col("above").alias("__n"), F.col("up.l").alias("__l"), "own", "own_l", "own_d")
        grown = up.join(level.select("doc_id", F.col("node").alias("__n"), F.col("l").alias("__l"), "nodes"), ["doc_id", "__n", "__l"])
        level = written(grown.select("doc_id", F.col("own_l").alias("l"), F.col("own_d").alias("d"), "node", F.concat("nodes", F.array("own")).alias("nodes")), "answers")
        answers = answers.unionByName(level)
    accepting = spark.createDataFrame([(n, q) for n in range(1, len(tree)) for q in tree.accepts[n]], "node int, query_id string")
    return answers.join(F.broadcast(accepting), "node").select("query_id", "doc_id", "nodes")
