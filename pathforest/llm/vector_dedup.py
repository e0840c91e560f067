"""Near-duplicate vectors: spherical k-means cells, blocked cosine products, one kept per group.

Equal vectors are collapsed first and count by weight. Cells come from k-means on a
bounded sample; every vector is then placed in its nearest. A link may cross a cell border, but
only near it: on the way from x in cell a to y in cell b the plane half-way between the two
centres is crossed, so one of both lies within half of that way of the plane. A vector therefore
also visits each cell whose plane is near enough, in either direction, and a pair that meets in
two cells counts in the first.

How far the way leads along one direction depends on the dimension: at most ``2 sin(angle / 2)``
(``reach="exact"``: no link is lost), but of the order of ``sin(angle) / sqrt(d - 1)`` for all but
few pairs. The default takes ``SPREADS`` times the latter, which visits a few cells instead of
most; a link further than that from both sides of a border is lost.

Each cell's homes and visitors are dealt into blocks; a task multiplies one pair of blocks and
returns link counts and a spanning forest of its links, never the pairs themselves.
"""

from __future__ import annotations

import hashlib
import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathforest.llm.components import components
from pathforest.llm.scratch import discard, materialise
from pathforest.llm.vectors import from_binary, is_valid, to_matrix, valid_vectors

#: Vectors that k-means is fitted on at most, its rounds, and the most cells that such a sample carries.
SAMPLE, ROUNDS, MAX_CELLS = 16384, 12, 4096
#: Distinct vectors for each cell, rows of a block, and the usual reach in spreads of one direction.
PER_CELL, BLOCK, SPREADS = 256, 1024, 2.5
SEED = 11


def spherical_kmeans(x: np.ndarray, cells: int, rounds: int = ROUNDS, seed: int = SEED) -> np.ndarray:
    """Unit centres; empty cells are dropped."""
    rng = np.random.default_rng(seed)
    cells = min(cells, len(x))
    centres = x[np.sort(rng.choice(len(x), cells, replace=False))]
    for _ in range(rounds):
        at = np.argmax(x @ centres.T, axis=1)
        sums = np.zeros_like(centres)
        np.add.at(sums, at, x)
        norms = np.linalg.norm(sums, axis=1)
        centres = sums[norms > 1e-9] / norms[norms > 1e-9, None]
    return centres


def _keyed(vectors: DataFrame) -> DataFrame:
    """``id, key, unit``: a digest of the vector and its unit vector as float64 bytes."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            x = to_matrix(batch.column(1))
            # scaled first, so that squares of very small or large components stay in range
            scaled = x / np.abs(x).max(axis=1, keepdims=True) if len(x) else x
            unit = scaled / np.linalg.norm(scaled, axis=1, keepdims=True) if len(x) else x
            rows = [v.tobytes() for v in unit]
            keys = [hashlib.blake2b(v.tobytes(), digest_size=16).digest() for v in x + 0.0]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(keys, pa.binary()), pa.array(rows, pa.binary())], names=["id", "key", "unit"])

    return vectors.mapInArrow(run, "id bigint, key binary, unit binary")


def border_reach(threshold: float, d: int, reach: float | str = SPREADS) -> float:
    """How near to a border a vector has to lie to visit the cell behind it."""
    angle = math.acos(threshold)
    widest = math.sin(angle / 2)
    if reach == "exact":
        return widest + 1e-9
    return min(widest, float(reach) * math.sin(angle) / math.sqrt(max(1, d - 1)) / 2) + 1e-9


def border_depth(x: np.ndarray, home: np.ndarray, centres: np.ndarray, other: np.ndarray | None = None) -> np.ndarray:
    """Distance of each row to the plane between its home and the other cells (all, or one for each row)."""
    if other is not None:
        away = centres[home] - centres[other]
        return np.einsum("ij,ij->i", x, away) / np.maximum(np.linalg.norm(away, axis=1), 1e-12)
    near = x @ centres.T
    gaps = np.sqrt(np.maximum(2 - 2 * (centres[home] @ centres.T), 1e-24))
    return (near[np.arange(len(x)), home][:, None] - near) / gaps


def _placed(distinct: DataFrame, centres: np.ndarray, reach: float) -> DataFrame:
    """``cell, home, rep, weight, unit``: each vector in its home and in the cells that it visits."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows = max(16, (1 << 22) // len(centres))
        for batch in batches:
            for begin in range(0, batch.num_rows, rows):
                part = batch.slice(begin, rows)
                x = from_binary(part.column(2))
                home = np.argmax(x @ centres.T, axis=1)
                visits = border_depth(x, home, centres) <= reach
                visits[np.arange(len(x)), home] = True
                row, cell = np.nonzero(visits)
                take = pa.array(row)
                yield pa.RecordBatch.from_arrays(
                    [pa.array(cell.astype(np.int32)), pa.array(home[row].astype(np.int32)), *[part.column(k).take(take) for k in range(3)]],
                    names=["cell", "home", "rep", "weight", "unit"],
                )

    return distinct.select("rep", "weight", "unit").mapInArrow(run, "cell int, home int, rep bigint, weight bigint, unit binary")


def _dealt(placed: DataFrame, block: int) -> DataFrame:
    """Rows for each pair of blocks: ``cell, i, j, right`` and the vector. Blocks are dealt by a hash of the id."""
    visitor = F.col("cell") != F.col("home")
    sizes = placed.groupBy("cell").agg(
        F.ceil(F.count_if(~visitor) / block).cast("int").alias("homes"),
        F.ceil(F.count_if(visitor) / block).cast("int").alias("guests"),
    )
    # one row per cell, of which there are MAX_CELLS at most
    rows = placed.join(F.broadcast(sizes), "cell").withColumn("visitor", visitor)
    of = rows.withColumn("own", F.expr("pmod(xxhash64(rep), if(visitor, guests, homes))").cast("int"))
    # pair (i, j): homes i with homes j <= i, or with guests j counted on from -1 downwards
    left = of.where("NOT visitor").select(
        "*", F.explode(F.expr("concat(sequence(0, own), if(guests > 0, sequence(-guests, -1), array()))")).alias("j")
    )
    right = of.where("NOT visitor AND own < homes - 1").select("*", F.explode(F.expr("sequence(own + 1, homes - 1)")).alias("i"))
    guest = of.where("visitor AND homes > 0").select("*", F.explode(F.expr("sequence(0, homes - 1)")).alias("i"))
    kept = ["cell", "i", "j", "right", "home", "rep", "weight", "unit"]
    return (
        left.withColumn("i", F.col("own")).withColumn("right", F.lit(False)).select(kept)
        .unionByName(right.withColumn("j", F.col("own")).withColumn("right", F.lit(True)).select(kept))
        .unionByName(guest.withColumn("j", -F.col("own") - 1).withColumn("right", F.lit(True)).select(kept))
    )


def _forest(a: np.ndarray, b: np.ndarray, n: int) -> np.ndarray:
    """Least reachable node of each of ``n`` nodes along the links ``a-b``."""
    label = np.arange(n)
    while True:
        low = np.minimum(label[a], label[b])
        following = label.copy()
        np.minimum.at(following, a, low)
        np.minimum.at(following, b, low)
        following = following[following]
        if np.array_equal(following, label):
            return label
        label = following


def link_block(left: tuple, right: tuple | None, threshold: float, borders: tuple | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Of two blocks (or one with itself): ids and weights linked to each, and a spanning forest.

    A block is ``(ids, weights, unit vectors)`` with distinct vectors. ``borders`` is given where the right one
    visits: ``(cell, homes of the right rows, centres, reach)``; pairs that meet in an earlier cell do not count here.
    """
    ids, weights, x = left
    if right is None:
        near = x @ x.T >= threshold
        np.fill_diagonal(near, False)
        a, b = np.nonzero(np.triu(near))
        every, heavy = ids, weights
    else:
        a, b = np.nonzero(x @ right[2].T >= threshold)
        if borders and len(a):
            cell, homes, centres, reach = borders
            again = homes[b] < cell
            if again.any():
                at = np.flatnonzero(again)
                depth = border_depth(x[a[at]], np.full(len(at), cell), centres, homes[b[at]])
                fresh = np.ones(len(a), bool)
                fresh[at] = depth > reach
                a, b = a[fresh], b[fresh]
        b = b + len(ids)
        every, heavy = np.concatenate((ids, right[0])), np.concatenate((weights, right[1]))
    counts = np.bincount(a, heavy[b], len(every)) + np.bincount(b, heavy[a], len(every))
    order = np.argsort(every, kind="stable")
    place = np.empty(len(every), np.int64)
    place[order] = np.arange(len(every))
    label = _forest(place[a], place[b], len(every)) if len(a) else np.arange(len(every))
    moved = np.flatnonzero(label != np.arange(len(every)))
    linked = counts > 0
    return every[linked], counts[linked], every[order][moved], every[order][label[moved]]


def near_duplicates(
    vectors: DataFrame,
    threshold: float = 0.95,
    id_col: str = "vec_id",
    vector_col: str = "embedding",
    per_cell: int = PER_CELL,
    block: int = BLOCK,
    reach: float | str = SPREADS,
) -> DataFrame:
    """``id_col, n_links, component_id, kept``: one row for each row of ``vectors``.

    Vectors that are null or zero or hold null or non-finite components link with nothing.
    Repeated ids are vectors like any other, in their rows' groups; a null id has no component. An
    empty table gives no rows; other columns are not read. Thresholds are positive. Valid vectors of
    unequal lengths are an error. ``reach`` is a number of spreads, or ``"exact"`` to lose no link.
    """
    if not 0 < threshold <= 1:
        raise ValueError("the threshold lies in (0, 1]")
    members = materialise(_keyed(valid_vectors(vectors, id_col, vector_col)), "vector-keys")
    alike = members.groupBy("key").agg(F.min("id").alias("least"), F.count("*").alias("weight"), F.max("unit").alias("unit"))
    distinct = materialise(alike.withColumn("rep", F.monotonically_increasing_id()), "vector-distinct")
    n = distinct.count()
    everyone = vectors.select(F.col(id_col).cast("long").alias("id"))
    if not n:
        alone = everyone.withColumn("n_links", F.lit(0).cast("long")).withColumn("component_id", F.col("id"))
        return alone.select(F.col("id").alias(id_col), "n_links", "component_id", F.lit(True).alias("kept"))
    cells = max(2, min(MAX_CELLS, n // per_cell))
    sample = from_binary(distinct.orderBy(F.xxhash64("rep"), "key").limit(SAMPLE).select("unit").toArrow()["unit"])
    centres = spherical_kmeans(sample, cells)
    near_border = border_reach(threshold, centres.shape[1], reach)

    def run(group: pa.Table) -> pa.Table:
        side = group["right"].to_numpy()
        halves = [group.filter(pa.array(side == k)) for k in (False, True)]
        blocks = [(h["rep"].to_numpy(), h["weight"].to_numpy().astype(np.float64), from_binary(h["unit"])) for h in halves]
        same = group["i"][0].as_py() == group["j"][0].as_py()
        empty = not len(blocks[0][0]) or not (same or len(blocks[1][0]))
        visiting = group["j"][0].as_py() < 0
        borders = (group["cell"][0].as_py(), group["home"].to_numpy()[side], centres, near_border) if visiting else None
        ids, counts, a, b = link_block(blocks[0], None if same else blocks[1], threshold, borders) if not empty else ([], [], [], [])
        return pa.table(
            {
                "a": pa.array(np.concatenate((ids, a)), pa.int64()),
                "b": pa.array([None] * len(ids) + list(b), pa.int64()),
                "links": pa.array(np.concatenate((counts, np.zeros(len(a)))).astype(np.int64), pa.int64()),
            }
        )

    placed = materialise(_placed(distinct, centres, near_border), "vector-cells")
    found = _dealt(placed, block).groupBy("cell", "i", "j").applyInArrow(run, "a bigint, b bigint, links bigint")
    found = materialise(found, "vector-links")
    counts = found.where("b IS NULL").groupBy(F.col("a").alias("rep")).agg(F.sum("links").alias("links"))
    groups = materialise(components(found.where("b IS NOT NULL").select("a", "b")).withColumnRenamed("id", "rep"), "vector-groups")
    named = distinct.select("rep", "least").join(groups, "rep").groupBy("component").agg(F.min("least").alias("component_id"))
    per_key = (
        distinct.select("key", "rep", "least", "weight")
        .join(counts, "rep", "left")
        .join(groups.join(named, "component").select("rep", "component_id"), "rep", "left")
        .select("key", (F.coalesce("links", F.lit(0)) + F.col("weight") - 1).alias("n_links"), F.coalesce("component_id", "least").alias("component_id"))
    )
    per_id = members.select("id", "key").join(per_key, "key").select("id", "n_links", "component_id")
    rest = vectors.select(F.col(id_col).cast("long").alias("id"), F.col(vector_col).alias("vector"))
    out = rest.where(~is_valid(F.col("vector")) | F.col("id").isNull()).select("id", F.lit(0).cast("long").alias("n_links"), F.col("id").alias("component_id"))
    every = per_id.unionByName(out)
    answer = every.select(F.col("id").alias(id_col), "n_links", "component_id", F.coalesce(F.col("id") == F.col("component_id"), F.lit(True)).alias("kept"))
    answer = materialise(answer, "vector-answer")
    discard(members, distinct, placed, found, groups)
    return answer
