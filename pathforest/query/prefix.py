"""Prefix trees: the shared form of a query set that every matcher runs on."""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterable
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathforest.query.paths import CHILD, ELEMENT, PathQuery, Step

ROOT = 0


@dataclass
class PrefixTree:
    """Node 0 is the root; node i has a parent, an edge step, and the queries that end there."""

    parent: list[int] = field(default_factory=lambda: [-1])
    step: list[Step | None] = field(default_factory=lambda: [None])
    accepts: list[list[str]] = field(default_factory=lambda: [[]])
    children: list[list[int]] = field(default_factory=lambda: [[]])
    query_steps: int = 0
    query_count: int = 0

    def __len__(self) -> int:
        return len(self.parent)

    def add(self, parent: int, step: Step) -> int:
        node = len(self.parent)
        self.parent.append(parent)
        self.step.append(step)
        self.accepts.append([])
        self.children.append([])
        self.children[parent].append(node)
        return node

    def chain(self, node: int) -> list[int]:
        """Nodes from the first step to ``node``."""
        out = []
        while node != ROOT:
            out.append(node)
            node = self.parent[node]
        return out[::-1]

    def labels(self, kind: str = ELEMENT) -> list[str]:
        return sorted({s.label for s in self.step if s and s.kind == kind})

    def keys(self) -> list[tuple[str, str]]:
        """Every (kind, label) that the queries mention."""
        return sorted({(s.kind, s.label) for s in self.step if s})

    def is_child(self, node: int) -> bool:
        return self.step[node].axis == CHILD


def build_prefix_tree(queries: Iterable[PathQuery], share: bool = True) -> PrefixTree:
    """Merge common prefixes, where an edge is its axis, kind and label; ``share=False`` keeps a chain a query."""
    tree = PrefixTree()
    known: dict[tuple[int, Step], int] = {}
    for q in queries:
        node = ROOT
        tree.query_steps += len(q.steps)
        for step in q.steps:
            following = known.get((node, step)) if share else None
            if following is None:
                following = tree.add(node, step)
                known[node, step] = following
            node = following
        tree.accepts[node].append(q.query_id)
    tree.query_count = len({name for names in tree.accepts for name in names})
    return tree


def sharing_stats(tree: PrefixTree) -> dict:
    """How much the prefixes saved: steps of all queries by nodes of the tree, and fan-outs."""
    nodes = len(tree) - 1
    return {"steps": tree.query_steps, "nodes": nodes, "sharing": tree.query_steps / max(1, nodes), "fan_out": dict(Counter(len(c) for c in tree.children))}


def prefix_tree_df(queries: DataFrame) -> DataFrame:
    """The prefix tree as a table, by the DataFrame engine: ``prefix, parent, axis, kind, label, depth, accepts``.

    A node is named by the text of its prefix, so no global numbering is needed.
    """
    text = lambda s: F.concat(s["axis"], F.when(s["kind"] == "v", F.concat(F.lit('"'), s["label"], F.lit('"'))).otherwise(s["label"]))
    each = queries.select("query_id", F.size("steps").alias("n"), F.posexplode("steps").alias("at", "step"), F.col("steps"))
    prefix = F.array_join(F.transform(F.slice("steps", F.lit(1), F.col("at") + 1), text), "")
    parent = F.when(F.col("at") > 0, F.array_join(F.transform(F.slice("steps", F.lit(1), F.col("at")), text), "")).otherwise(F.lit(""))
    rows = each.select(prefix.alias("prefix"), parent.alias("parent"), "step.*", (F.col("at") + 1).alias("depth"), F.when(F.col("at") + 1 == F.col("n"), F.col("query_id")).alias("accept"))
    return rows.groupBy("prefix", "parent", "axis", "kind", "label", "depth").agg(F.sort_array(F.collect_set("accept")).alias("accepts"))
