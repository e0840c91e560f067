"""Nearest neighbours by inner product over randomly rotated one-bit codes.

A vector, less the centre of its cell, is turned at random into ``code_bits`` dimensions and each
coordinate kept as its sign; the signs are packed into 64-bit words. Beside them stand the scalars that
correct the estimate: the length of the difference, its product with the sign vector at length one
(``aligned``), the centre's product with the sign vector and with the vector itself. A query is
turned once and cut into bit planes, so its product with a code is a sum of population counts of
planes and words. Divided by ``aligned`` it estimates the inner product; the error has a spread of
``sqrt(1 / aligned**2 - 1) / sqrt(code_bits - 1)`` times the two lengths from the centre, and a factor
``width`` sets the chance of a miss.

Equal vectors are one vector with its least ids, so copies cost nothing. The codes are read twice:

1. Blocks of codes meet blocks of queries. Each query keeps the few with the best estimates, and exact products
   of these give a floor, which the k-th best cannot lie below.
2. The blocks meet again; candidates whose upper bound reaches the floor are ranked by exact products.

Only codes travel to the queries; vectors of survivors are fetched by a join.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from pathforest.llm.scratch import discard, materialise
from pathforest.llm.vectors import from_binary, to_matrix, valid_vectors

#: Vectors that centres are fitted on at most, centres, the seed, the width of error bounds in spreads, bit planes of a query.
SAMPLE, CENTRES, SEED, WIDTH, PLANES = 4096, 16, 5, 1.5, 4
#: Least bits of a code, codes and queries of a pair of blocks, candidates with the best estimates for the floor, as a multiple of k.
LEAST_BITS, CODES, QUERIES, FLOOR_OF = 256, 32768, 512, 2
#: Query vectors up to this many bytes travel with the tasks that rank survivors, more are joined by shuffle.
BROADCAST_BYTES = 64 << 20

_CODE = "row bigint, cell int, bits binary, length double, aligned double, turned double, own double"


def code_length(d: int) -> int:
    """Bits of a code: the dimension or ``LEAST_BITS``, in whole words."""
    return -(-max(d, LEAST_BITS) // 64) * 64


def rotation(d: int, bits: int, seed: int = SEED) -> np.ndarray:
    """``d`` orthonormal rows of ``bits`` coordinates."""
    q, r = np.linalg.qr(np.random.default_rng(seed).standard_normal((bits, d)))
    return (q * np.sign(np.diag(r))).T


def fit_centres(x: np.ndarray, centres: int = CENTRES, rounds: int = 8, seed: int = SEED) -> np.ndarray:
    """Means of k-means cells; the plain mean where there are few vectors."""
    count = min(centres, max(1, len(x) // 64))
    means = x[np.sort(np.random.default_rng(seed).choice(len(x), count, replace=False))]
    for _ in range(rounds if count > 1 else 0):
        at = nearest(x, means)
        sums, sizes = np.zeros_like(means), np.bincount(at, minlength=len(means))
        np.add.at(sums, at, x)
        means = sums[sizes > 0] / sizes[sizes > 0, None]
    return means if count > 1 else x.mean(axis=0, keepdims=True)


def nearest(x: np.ndarray, centres: np.ndarray) -> np.ndarray:
    return np.argmin((centres**2).sum(axis=1)[None] - 2 * (x @ centres.T), axis=1)


class Coder:
    """Centres and rotation; turns vectors into codes and queries into planes."""

    def __init__(self, centres: np.ndarray, seed: int = SEED):
        self.centres, self.bits = centres, code_length(centres.shape[1])
        self.turn = rotation(centres.shape[1], self.bits, seed)
        self.turned_centres = centres @ self.turn

    def encode(self, x: np.ndarray) -> dict[str, np.ndarray]:
        """``cell, words, length, aligned, turned, own`` of each row."""
        cell = nearest(x, self.centres)
        moved = x - self.centres[cell]
        length = np.linalg.norm(moved, axis=1)
        unit = np.divide(moved, length[:, None], out=np.zeros_like(moved), where=length[:, None] > 0) @ self.turn
        up = unit > 0
        signs = np.where(up, 1.0, -1.0) / np.sqrt(self.bits)
        return {
            "cell": cell.astype(np.int32),
            "words": np.packbits(up, axis=1, bitorder="little").view("<u8"),
            "length": length,
            "aligned": np.einsum("ij,ij->i", unit, signs),
            "turned": np.einsum("ij,ij->i", self.turned_centres[cell], signs),
            "own": np.einsum("ij,ij->i", moved, self.centres[cell]),
        }

    def planes(self, turned: np.ndarray) -> tuple[np.ndarray, float, float]:
        """Words of each bit plane of a turned query, its least coordinate and the size of a step."""
        low, step = float(turned.min()), float(np.ptp(turned)) / ((1 << PLANES) - 1) or 1.0
        whole = np.rint((turned - low) / step).astype(np.uint8)
        cut = (whole[None] >> np.arange(PLANES, dtype=np.uint8)[:, None]) & 1
        return np.packbits(cut, axis=1, bitorder="little").view("<u8"), low, step

    def estimates(self, codes: dict[str, np.ndarray], queries: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """For each query: estimated inner products with all codes, and the spread of their errors."""
        columns = np.ascontiguousarray(codes["words"].T)
        n, root = columns.shape[1], np.sqrt(self.bits)
        kind = np.uint16 if self.bits << PLANES <= 1 << 16 else np.uint32
        ones = np.zeros(n, kind)
        for column in columns:
            ones += np.bitwise_count(column)
        known = codes["length"] > 0
        scale = np.divide(codes["length"], codes["aligned"], out=np.zeros(n), where=known)
        part = np.divide(1.0, codes["aligned"], out=np.ones(n), where=known)
        spread = codes["length"] * np.sqrt(np.maximum(part * part - 1, 0)) / np.sqrt(self.bits - 1)
        fixed, per_one, scale, spread = (v.astype(np.float32) for v in (codes["own"] - scale * codes["turned"], scale * ones, scale, spread))
        cell, length = codes["cell"], codes["length"].astype(np.float32)
        for q, turned in zip(queries, queries @ self.turn, strict=True):
            planes, low, step = self.planes(turned)
            total = np.zeros(n, kind)
            for weight, plane in enumerate(planes):
                for column, word in zip(columns, plane, strict=True):
                    total += np.bitwise_count(column & word).astype(kind) << weight
            near, away = (self.centres @ q).astype(np.float32), np.linalg.norm(q - self.centres, axis=1).astype(np.float32)
            value = scale * (total * np.float32(2 * step / root) - np.float32(turned.sum() / root)) + per_one * np.float32(2 * low / root) + fixed + near[cell]
            # rounding to planes moves each counted coordinate by up to half a step, at random
            yield value, np.hypot(spread * away[cell], length * np.float32(0.41 * step))


def build_index(vectors: DataFrame, id_col: str = "vec_id", vector_col: str = "embedding", k: int = 20, sample: int = SAMPLE) -> tuple[DataFrame, DataFrame, Coder | None]:
    """Codes of the distinct valid vectors with their vector and least id, their ``k + 1`` least ids, and the coder.

    The centres are those of at most ``sample`` vectors, chosen by a hash; every vector is coded.
    """
    valid = valid_vectors(vectors, id_col, vector_col)

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = [v.tobytes() for v in to_matrix(batch.column(1)) + 0.0]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(rows, pa.binary())], names=["id", "vector"])

    packed = materialise(valid.mapInArrow(pack, "id bigint, vector binary"), "onebit-vectors")
    distinct = materialise(packed.groupBy("vector").agg(F.min("id").alias("least")).withColumn("row", F.monotonically_increasing_id()), "onebit-distinct")
    first = from_binary(distinct.orderBy(F.xxhash64("vector"), "vector").limit(sample).select("vector").toArrow()["vector"])
    # equal scores go to the smaller id, so no more than k others and the asking one matter
    by_id = Window.partitionBy("vector").orderBy("id")
    few = packed.withColumn("place", F.row_number().over(by_id)).where(F.col("place") <= k + 1).groupBy("vector").agg(F.sort_array(F.collect_list("id")).alias("ids"))
    if not len(first):
        return distinct, few, None
    coder = Coder(fit_centres(first))

    def code(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for begin in range(0, batch.num_rows, 2048):
                part = batch.slice(begin, 2048)
                c = coder.encode(from_binary(part.column(2)))
                yield pa.RecordBatch.from_arrays(
                    [part.column(0), pa.array(c["cell"]), pa.array([w.tobytes() for w in c["words"]], pa.binary()), *[pa.array(c[n]) for n in ("length", "aligned", "turned", "own")],
                     part.column(1), part.column(2)],
                    names=["row", "cell", "bits", "length", "aligned", "turned", "own", "least", "vector"],
                )

    index = distinct.select("row", "least", "vector").mapInArrow(code, _CODE + ", least bigint, vector binary")
    index = materialise(index, "onebit-index")
    few = materialise(few.join(index.select("row", "vector"), "vector").select("row", "ids"), "onebit-ids")
    discard(distinct)
    return index, few, coder


def _codes(table: pa.Table) -> dict[str, np.ndarray]:
    found = {n: table[n].to_numpy() for n in ("cell", "length", "aligned", "turned", "own")}
    return found | {"words": from_binary(table["bits"], "<u8")}


def _meet(index: DataFrame, asked: DataFrame, blocks: int, asks: int, choose, coder: Coder, limit: str, lists: bool = False) -> DataFrame:
    """The codes that ``choose(values, spreads, floor)`` takes for each query; each block of codes meets each of queries.

    ``query, row, value``, or as lists ``row, queries`` of at most a block of queries.
    """
    dealt = index.select(*[c.split()[0] for c in _CODE.split(", ")]).withColumn("block", F.expr(f"pmod(xxhash64(row), {blocks})"))
    dealt = dealt.withColumn("ask", F.explode(F.expr(f"sequence(0, {asks - 1})")))
    posed = asked.select("query", "vector", F.expr(limit).alias("floor")).withColumn("turn", F.expr(f"cast(pmod(xxhash64(query), {asks}) as int)"))
    posed = posed.withColumn("target", F.explode(F.expr(f"sequence(0L, {blocks - 1}L)")))

    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        queries, rows, values = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)], [np.zeros(0)]
        if left.num_rows and right.num_rows:
            own = left["row"].to_numpy()
            floors, names = right["floor"].to_numpy(zero_copy_only=False), right["query"].to_numpy()
            for name, floor, (value, spread) in zip(names, floors, coder.estimates(_codes(left), from_binary(right["vector"])), strict=True):
                at = choose(value, spread, floor)
                queries.append(np.full(len(at), name))
                rows.append(own[at])
                values.append(value[at])
        query, row = np.concatenate(queries), np.concatenate(rows)
        if not lists:
            return pa.table({"query": query, "row": row, "value": np.concatenate(values)})
        order = np.argsort(row, kind="stable")
        query, row = query[order], row[order]
        start = np.flatnonzero(np.concatenate(([True], row[1:] != row[:-1]))) if len(row) else np.zeros(0, np.int64)
        ends = pa.array(np.append(start, len(row)).astype(np.int32))
        return pa.table({"row": row[start], "queries": pa.ListArray.from_arrays(ends, pa.array(query))})

    shape = "row bigint, queries array<bigint>" if lists else "query bigint, row bigint, value double"
    return dealt.groupBy("block", "ask").cogroup(posed.groupBy("target", "turn")).applyInArrow(run, shape)


def _scored(lists: DataFrame, index: DataFrame, asked: DataFrame, small: bool) -> DataFrame:
    """``query, row, least, score`` by exact products of the original vectors; ``lists`` has ``row, queries``.

    Few queries travel with the task, so a candidate's vector is read once for all of its list; many are joined.
    """
    near = lists.join(index.select("row", "least", F.col("vector").alias("x")), "row").select("queries", "row", "least", "x")
    shape = "query bigint, row bigint, least bigint, score double"
    if not small:
        wanted = asked.select("query", F.col("vector").alias("q"))
        pairs = near.withColumn("query", F.explode("queries")).join(wanted.hint("merge"), "query").select("query", "row", "least", "x", "q")

        def of_pairs(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                score = np.einsum("ij,ij->i", from_binary(batch.column(3)), from_binary(batch.column(4))) if batch.num_rows else np.zeros(0)
                yield pa.RecordBatch.from_arrays([*batch.columns[:3], pa.array(score)], names=["query", "row", "least", "score"])

        return pairs.mapInArrow(of_pairs, shape)
    table = asked.select("query", "vector").toArrow()  # at most BROADCAST_BYTES
    order = np.argsort(table["query"].to_numpy())
    names, every = table["query"].to_numpy()[order], from_binary(table["vector"])[order]

    def of_lists(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not batch.num_rows:
                continue
            query = batch.column(0).flatten().to_numpy()
            sizes = np.diff(batch.column(0).offsets.to_numpy())
            x, score = from_binary(batch.column(3)), np.empty(len(query))
            at, owner = np.searchsorted(names, query), np.repeat(np.arange(len(x)), sizes)
            for begin in range(0, len(query), 65536):
                part = slice(begin, begin + 65536)
                score[part] = np.einsum("ij,ij->i", every[at[part]], x[owner[part]])
            yield pa.RecordBatch.from_arrays(
                [pa.array(query), *[pa.array(np.repeat(batch.column(k).to_numpy(), sizes)) for k in (1, 2)], pa.array(score)], names=["query", "row", "least", "score"]
            )

    return near.mapInArrow(of_lists, shape)


def _top(df: DataFrame, k: int, *order: Column) -> DataFrame:
    """``k`` rows a query; each task keeps its own ``k`` before the shuffle."""
    return df.withColumn("place", F.row_number().over(Window.partitionBy("query").orderBy(*order))).where(F.col("place") <= k)


def survivors(index: DataFrame, asked: DataFrame, coder: Coder, k: int, width: float = WIDTH, codes: int = CODES, queries: int = QUERIES) -> tuple[DataFrame, bool]:
    """``row, queries``: the candidates that the codes leave for ``k`` exact neighbours, and whether the queries are few."""
    n, m = index.count(), asked.count()
    blocks, asks = max(1, -(-n // codes)), max(1, -(-m // queries))
    small = m * (coder.centres.shape[1] * 8 + 64) <= BROADCAST_BYTES
    best = FLOOR_OF * k

    def likeliest(value: np.ndarray, spread: np.ndarray, floor: float) -> np.ndarray:
        return np.argpartition(value, -best)[-best:] if len(value) > best else np.arange(len(value))

    def reaching(value: np.ndarray, spread: np.ndarray, floor: float) -> np.ndarray:
        return np.flatnonzero(value + width * spread >= floor)

    first = _top(_meet(index, asked, blocks, asks, likeliest, coder, "0D"), best, F.desc("value"), F.asc("row"))
    first = first.select("row", F.array("query").alias("queries"))
    exact = _top(_scored(first, index, asked, small), k, F.desc("score"), F.asc("least"))
    floors = exact.groupBy("query").agg(F.when(F.count("*") >= k, F.min("score")).otherwise(F.lit(float("-inf"))).alias("least_score"))
    floors = materialise(asked.join(floors, "query", "left"), "onebit-floors")
    return materialise(_meet(index, floors, blocks, asks, reaching, coder, "coalesce(least_score, double('-infinity'))", lists=True), "onebit-survivors"), small


def search(
    vectors: DataFrame,
    is_query: Column,
    k: int = 20,
    id_col: str = "vec_id",
    vector_col: str = "embedding",
    width: float = WIDTH,
    codes: int = CODES,
    queries: int = QUERIES,
) -> DataFrame:
    """``query_id, rank, vec_id, score``: each query's ``k`` nearest rows by inner product.

    Queries are the rows of ``vectors`` where ``is_query`` holds (a column of the id,
    ``id``); candidates are all rows of another id. Ties go to the smaller id. Rows whose
    vector is null or zero or holds null or non-finite components take no part, nor do null
    ids. Of rows that repeat a query's id, the least vector asks; all of them are candidates
    of other queries. Fewer than ``k`` candidates give all of them, an empty table nothing. Valid vectors
    of unequal lengths are an error. Other columns are not read.
    """
    if k < 1:
        raise ValueError("k is at least 1")
    index, few, coder = build_index(vectors, id_col, vector_col, k)
    if coder is None:
        return index.select(F.col("least").alias("query_id"), F.lit(0).alias("rank"), F.col("least").alias("vec_id"), F.lit(0.0).alias("score")).limit(0)
    posed = valid_vectors(vectors, id_col, vector_col).where(is_query)

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = [v.tobytes() for v in to_matrix(batch.column(1)) + 0.0]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(rows, pa.binary())], names=["query_id", "vector"])

    asking = posed.mapInArrow(pack, "query_id bigint, vector binary").groupBy("query_id").agg(F.min("vector").alias("vector"))
    asking = materialise(asking.join(index.select(F.col("row").alias("query"), "vector"), "vector"), "onebit-queries")
    asked = asking.select("query", "vector").distinct()
    # the asking vector itself may be a candidate that no other row has, so one more is kept
    left, small = survivors(index, asked, coder, k + 1, width, codes, queries)
    best = _top(_scored(left, index, asked, small), k + 1, F.desc("score"), F.asc("least"))
    named = best.select("query", "row", "score").join(few, "row").select("query", "score", F.explode("ids").alias("vec_id"))
    # among equal vectors one may be the asking row, so k + 1 again
    tops = _top(named, 2 * (k + 1), F.desc("score"), F.asc("vec_id")).groupBy("query").agg(
        F.sort_array(F.collect_list(F.struct((-F.col("score")).alias("minus"), F.col("vec_id")))).alias("top")
    )
    hits = asking.select("query", "query_id").join(tops, "query").select("query_id", F.filter("top", lambda hit: hit["vec_id"] != F.col("query_id")).alias("top"))
    ranked = hits.select("query_id", F.posexplode(F.slice("top", 1, k)).alias("at", "hit"))
    return ranked.select("query_id", (F.col("at") + 1).cast("int").alias("rank"), F.col("hit.vec_id").alias("vec_id"), (-F.col("hit.minus")).alias("score"))
