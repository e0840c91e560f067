"""Connected components of a link table by alternating star contractions.

Each round hangs the larger neighbours of every node on the least of its neighbourhood
(large star), then all of its smaller ones (small star), until the links are stars
whose centres are the least ids. A round is an aggregate and an equi-join on the node;
the join is salted, so that a node of very many links does not bring all of them into one
task, and aggregates are partial before their shuffle. Every round is written to the shared folder.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from pathforest.llm.scratch import discard, materialise, measured

#: Parts that the links of a node are dealt into.
SALTS = 8
#: Contraction halves paths each round; this many rounds cover any table that fits a cluster.
ROUNDS = 60


def _state() -> dict[str, Column]:
    """What tells one round from the next, computed as it is written."""
    return {"links": F.count("*"), "sum": F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))}


def _with_least(links: DataFrame, least: DataFrame) -> DataFrame:
    """``links`` joined with ``u, m`` on ``u``, each node's links in ``SALTS`` parts."""
    dealt = links.withColumn("salt", F.expr(f"pmod(xxhash64(v), {SALTS}L)"))
    spread = least.withColumn("salt", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(SALTS - 1).cast("long"))))
    return dealt.join(spread.hint("merge"), ["u", "salt"])


def _large_star(links: DataFrame) -> DataFrame:
    both = links.unionByName(links.select(F.col("v").alias("u"), F.col("u").alias("v")))
    least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
    return _with_least(both.where("v > u"), least).select(F.col("v").alias("u"), F.col("m").alias("v")).where("u != v").distinct()


def _small_star(links: DataFrame) -> DataFrame:
    least = links.groupBy("u").agg(F.min("v").alias("m"))
    moved = _with_least(links, least).select(F.col("v").alias("u"), F.col("m").alias("v")).where("u != v")
    return moved.unionByName(least.select("u", F.col("m").alias("v"))).distinct()


def components(links: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """``id, component`` for every id in a link; the component is its least id.

    Links may repeat, be in either direction or join an id with itself; null ends are
    left out. No links give no rows.
    """
    ends = links.select(F.col(a).cast("long").alias("a"), F.col(b).cast("long").alias("b")).dropna()
    started = ends.where("a != b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct()
    current = materialise(started, "links", **_state())
    own = ends.where("a = b").select(F.col("a").alias("id"))
    for _ in range(ROUNDS):
        if not measured(current, "links"):
            break
        before, current = current, materialise(_small_star(_large_star(current)), "links", **_state())
        discard(before)
        if all(measured(before, n) == measured(current, n) for n in ("links", "sum")):
            break
    else:
        raise RuntimeError("the contraction has not settled")
    centres = current.select(F.col("v").alias("id"), F.col("v").alias("component"))
    leaves = current.select(F.col("u").alias("id"), F.col("v").alias("component"))
    alone = own.select("id", F.col("id").alias("component"))
    return leaves.unionByName(centres).unionByName(alone).groupBy("id").agg(F.min("component").alias("component"))
