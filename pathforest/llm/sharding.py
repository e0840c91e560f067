"""Contiguous shards of nearly equal byte size, from two passes of prefix sums.

Rows are put in one total order (id, checksum, size) by a range partitioning.
Pass one takes the bytes and rows of every partition; a running sum over those
few totals gives each partition its global offset. Pass two adds a running sum
inside the partition. A row's shard follows from the place of its middle byte, so
every shard lies within one document of ``total / shards``. Only ids, sizes and
checksums are shuffled, never texts.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from pathforest.llm.scratch import materialise, shuffle_partitions

#: Bytes that a row costs beside its text.
ROW_OVERHEAD = 16


def shard_by_bytes(
    docs: DataFrame,
    shards: int,
    id_col: str = "doc_id",
    text_col: str = "text",
    overhead: int = ROW_OVERHEAD,
    carry: tuple[str, ...] = (),
) -> DataFrame:
    """Assign every row to one of ``shards`` contiguous shards.

    Returns ``id_col, size, text_crc32, law, shard, slot`` and the ``carry`` columns.

    * null text: no bytes, checksum of the empty string, size ``overhead``;
    * null ids: sorted first, otherwise like any id;
    * repeated rows: each gets its own slot; which of equal rows gets which is open;
    * one hot id: the range bounds also cut on checksum, size and row number, so its
      rows spread over partitions and, if large enough, over shards;
    * empty table: no rows; other columns, whatever their names, are not read.

    Only the carried columns travel; names that clash with result columns must not
    be carried.
    """
    if shards < 1:
        raise ValueError("shards must be positive")
    taken = {id_col, "size", "text_crc32", "law", "shard", "slot"} & set(carry)
    if taken:
        raise ValueError(f"carried columns clash with results: {sorted(taken)}")
    spark = docs.sparkSession
    text = F.coalesce(F.col(text_col), F.lit(""))
    rows = docs.select(
        F.col(id_col).alias("__id"),
        (F.octet_length(text).cast("long") + F.lit(overhead)).alias("__size"),
        F.crc32(text.cast("binary")).alias("__crc"),
        *[F.col(c) for c in carry],
    )
    thin = materialise(rows.withColumn("__row", F.monotonically_increasing_id()), "shard-rows")
    order = ["__id", "__crc", "__size", "__row"]
    placed = materialise(
        thin.repartitionByRange(shuffle_partitions(spark), *order).withColumn("__part", F.spark_partition_id()),
        "shard-placed",
    )

    totals = placed.groupBy("__part").agg(F.sum("__size").alias("bytes"), F.count("*").alias("rows"))
    before = Window.orderBy("__part").rowsBetween(Window.unboundedPreceding, -1)
    offsets = totals.select(
        "__part",
        F.coalesce(F.sum("bytes").over(before), F.lit(0)).alias("bytes_before"),
        F.coalesce(F.sum("rows").over(before), F.lit(0)).alias("rows_before"),
        F.sum("bytes").over(Window.partitionBy()).alias("all_bytes"),
    )
    inside = Window.partitionBy("__part").orderBy(*order)
    upto = inside.rowsBetween(Window.unboundedPreceding, Window.currentRow)
    # one row per range partition: the size is fixed by the partition count, not by the data
    located = (
        placed.withColumn("__end", F.sum("__size").over(upto))
        .withColumn("__nth", F.row_number().over(inside))
        .join(F.broadcast(offsets), "__part")
        .withColumn("__start", F.col("bytes_before") + F.col("__end") - F.col("__size"))
        .withColumn("__index", F.col("rows_before") + F.col("__nth") - 1)
        .withColumn(
            "shard",
            F.least(
                F.lit(shards - 1).cast("long"),
                F.expr(f"((2 * __start + __size) * {shards}) div (2 * all_bytes)"),
            ).cast("int"),
        )
    )
    located = materialise(located.select("__id", "__size", "__crc", "shard", "__index", *carry), "shard-located")
    firsts = located.groupBy("shard").agg(F.min("__index").alias("__first"))  # one row per shard
    return located.join(F.broadcast(firsts), "shard").select(
        F.col("__id").alias(id_col),
        F.col("__size").alias("size"),
        F.col("__crc").alias("text_crc32"),
        F.lit("bytes").alias("law"),
        "shard",
        (F.col("__index") - F.col("__first")).alias("slot"),
        *carry,
    )


def write_shards(docs: DataFrame, path: str, shards: int, id_col: str = "doc_id", text_col: str = "text") -> None:
    """Write the texts as one folder per shard, rows in slot order within each file."""
    placed = shard_by_bytes(docs, shards, id_col, text_col, carry=(text_col,))
    files = shuffle_partitions(docs.sparkSession)
    (
        placed.repartitionByRange(max(files, shards), "shard", "slot")
        .sortWithinPartitions("shard", "slot")
        .write.partitionBy("shard")
        .parquet(path)
    )
