"""Aggregation, ranking and comparison of answers and nodes."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def _node(step: int) -> Column:
    return F.element_at("nodes", step + 1 if step >= 0 else step)


def count_matches(matches: DataFrame, by: list[str] | None = None) -> DataFrame:
    """Answers by ``by``, from ``query_id`` and ``doc_id``."""
    return matches.groupBy(*(by or ["query_id"])).agg(F.count("*").alias("n"))


def distinct_nodes(matches: DataFrame, step: int = -1, approx: bool = False) -> DataFrame:
    """Distinct nodes that a step takes for each query; ``approx`` keeps a sketch instead of the nodes."""
    key = F.struct("doc_id", _node(step)["l"])
    return matches.groupBy("query_id").agg((F.approx_count_distinct(F.xxhash64(key)) if approx else F.count_distinct(key)).alias("n"))


def match_cube(rows: DataFrame, dims: list[str], kind: str = "rollup", sets: list[list[str]] | None = None) -> DataFrame:
    """Counts over ``rollup``, ``cube`` or ``sets`` of the dimensions, with ``level`` telling the set."""
    if kind == "sets":
        grouped = rows.groupingSets([[F.col(c) for c in s] for s in sets or []], *[F.col(c) for c in dims])
    elif kind in ("rollup", "cube"):
        grouped = getattr(rows, kind)(*dims)
    else:
        raise ValueError("kind is rollup, cube or sets")
    return grouped.agg(F.grouping_id().alias("level"), F.count("*").alias("n"))


def collect_positions(nodes: DataFrame) -> DataFrame:
    """One row a document and label with its positions in order."""
    place = F.struct(F.col("l").cast("long").alias("l"), F.col("r").cast("long").alias("r"), F.col("d").cast("int").alias("d"))
    return nodes.groupBy("doc_id", "label", "kind").agg(F.sort_array(F.collect_list(place)).alias("positions"))


def label_pivot(nodes: DataFrame, labels: list[str]) -> DataFrame:
    """One row a document with the count of each label; documents with none of them have zeros."""
    return nodes.groupBy("doc_id").agg(*[F.count_if(F.col("label") == c).alias(f"n_{c}") for c in labels])


def match_gaps(matches: DataFrame, step: int = -1) -> DataFrame:
    """Each match's ``l`` at a step and ``gap``, its distance from the match before in the document."""
    at = matches.select("query_id", "doc_id", _node(step)["l"].alias("l"))
    return at.withColumn("gap", F.col("l") - F.lag("l").over(Window.partitionBy("query_id", "doc_id").orderBy("l")))


def top_queries(matches: DataFrame, k: int) -> DataFrame:
    """The ``k`` queries with most answers, ties to the smaller id."""
    return count_matches(matches).orderBy(F.desc("n"), "query_id").limit(k)


def top_docs(counts: DataFrame, k: int) -> DataFrame:
    """For each query its ``k`` documents with most answers, from ``query_id, doc_id, n``."""
    w = Window.partitionBy("query_id").orderBy(F.desc("n"), "doc_id")
    return counts.withColumn("place", F.row_number().over(w)).where(F.col("place") <= k)


def common_matches(a: DataFrame, b: DataFrame) -> DataFrame:
    """Answers of both sides, with multiplicity."""
    from pathforest.api import render

    return render(a).intersectAll(render(b))
