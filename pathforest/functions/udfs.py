"""Functions that need the kernels: table functions for SQL, counts on bodies, recursion degree.

:func:`register` gives them names in a session: ``shred(body)``, ``path_match(path, TABLE(nodes)
PARTITION BY doc_id ORDER BY l)``, ``path_count(body, path)`` and ``recursion_degree(label)``.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import LongType

from pathforest.index.events import tag_events
from pathforest.index.positions import number_events
from pathforest.match import automaton
from pathforest.query.paths import parse_path
from pathforest.query.prefix import build_prefix_tree


@F.udtf(returnType="l bigint, r bigint, d int, label string, kind string, parent_l bigint, ord int")
class Shred:
    """Positioned nodes of one body."""

    def eval(self, body: str) -> Iterator[tuple]:
        yield from number_events(tag_events(body))


@F.arrow_udtf(returnType="doc_id bigint, match string")
class PathMatch:
    """Matches of one path over nodes that come by document in start order, in Arrow batches; all nodes are needed."""

    def __init__(self):
        self._run, self._ends = None, []

    def eval(self, path: pa.Array, nodes: pa.RecordBatch) -> Iterator[pa.Table]:
        if self._run is None:
            tree = build_prefix_tree([parse_path(path[0].as_py())])
            self._run = automaton.Run(automaton.compile_automaton(tree), "matches")
        run, ends = self._run, self._ends
        for l, r, label, kind in zip(*(nodes.column(c).to_pylist() for c in ("l", "r", "label", "kind")), strict=True):  # noqa: E741
            while ends and ends[-1] < l:
                ends.pop()
                run.close()
            run.open(kind, label, l, r)
            ends.append(r)
        found = run.sink.rows
        matches = ["|".join(f"{a}:{b},{c}" for a, b, c in match) for _, match in found]
        found.clear()
        doc = nodes.column("doc_id")[0].as_py() if nodes.num_rows else None
        yield pa.table({"doc_id": pa.array([doc] * len(matches), pa.int64()), "match": pa.array(matches, pa.string())})


def path_count(path: str, **reading):
    """A function of a body column: its number of matches of ``path``."""
    machine = automaton.compile_automaton(build_prefix_tree([parse_path(path)]))

    @F.pandas_udf(LongType())
    def count(bodies: pd.Series) -> pd.Series:
        return bodies.map(lambda b: sum(automaton.run_document(machine, list(tag_events(b, **reading)), "counts").counts.values()))

    return count


@F.pandas_udf(LongType())
def _path_count(bodies: pd.Series, paths: pd.Series) -> pd.Series:
    machines = {p: automaton.compile_automaton(build_prefix_tree([parse_path(p)])) for p in paths.unique()}
    found = [sum(automaton.run_document(machines[p], list(tag_events(b)), "counts").counts.values()) for b, p in zip(bodies, paths, strict=True)]
    return pd.Series(found, dtype="int64")


@F.pandas_udf(LongType())
def recursion_degree(labels: pd.Series) -> int:
    """Most repeats of one label in a group, such as the labels of a root path; zero for an empty one."""
    return int(labels.value_counts().max()) if labels.notna().any() else 0


def path_recursion(path: Column) -> Column:
    """The same for an array of labels, without Python."""
    each = F.transform(F.array_distinct(path), lambda x: F.size(F.filter(path, lambda y: y == x)))
    return F.coalesce(F.array_max(each), F.lit(0))


def register(spark: SparkSession) -> None:
    spark.udtf.register("shred", Shred)
    spark.udtf.register("path_match", PathMatch)
    spark.udf.register("path_count", _path_count)
    spark.udf.register("recursion_degree", recursion_degree)
