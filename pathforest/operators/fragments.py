"""Fragments of documents, so that no document has to fit a task.

A fragment is a run of consecutive numbers. A node is at home where it starts, and has a
copy in every later fragment that its interval reaches, so all ancestors of a node meet it
at its home. Only ancestors of a cut are copied: at most the height for each fragment.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Numbers (start tags, end tags and values) in a fragment.
SIZE = 1 << 17


def fragments(nodes: DataFrame, size: int = SIZE) -> DataFrame:
    """``nodes`` with ``frag``: one row at home and one for each further fragment reached."""
    if size < 1:
        raise ValueError("a fragment has at least one number")
    return nodes.withColumn("frag", F.explode(F.sequence(F.expr(f"l div {size}"), F.expr(f"r div {size}"))))


def at_home(size: int = SIZE) -> Column:
    """Whether a row of :func:`fragments` is the node itself and not a copy."""
    return F.expr(f"l div {size} = frag")
