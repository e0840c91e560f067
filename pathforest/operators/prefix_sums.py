"""Global ranks over a total order without one global window: per-partition totals, then local ranks."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F


def shared_dir(spark: SparkSession) -> str:
    """The cluster's checkpoint folder; our own only in local mode, an error on a cluster without one."""
    folder = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not folder:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="pathforest-"))
        folder = spark.sparkContext.getCheckpointDir()
    return folder.rstrip("/")


def written(df: DataFrame, name: str) -> DataFrame:
    """``df`` as a table in the shared folder, so partition numbers stay as they were."""
    path = f"{shared_dir(df.sparkSession)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def global_rank(df: DataFrame, order: list[str], as_col: str = "rank") -> DataFrame:
    """Rank from 1 over ``order``; ties are broken by chance, so ``order`` should be unique.

    Pass one ranges the rows and counts each partition; pass two adds the counts before.
    The only table that is broadcast has one row a partition.
    """
    n = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    placed = written(df.repartitionByRange(n, *order).withColumn("__part", F.spark_partition_id()), "ranked")
    before = Window.orderBy("__part").rowsBetween(Window.unboundedPreceding, -1)
    offsets = placed.groupBy("__part").agg(F.count("*").alias("__n")).select("__part", F.coalesce(F.sum("__n").over(before), F.lit(0)).alias("__before"))
    inside = Window.partitionBy("__part").orderBy(*order)
    return placed.join(F.broadcast(offsets), "__part").withColumn(as_col, F.col("__before") + F.row_number().over(inside)).drop("__part", "__before")


def preorder_spans(df: DataFrame, order: list[str], depth: str, levels: int, weight: str | None = None) -> DataFrame:
    """Rows in preorder with ``e, e_end`` and, of a weight, ``w, w_end``: rank and sum of weights before the row, and where its subtree ends.

    A subtree ends at the next row that is no deeper. Inside a range partition that is one running look ahead for each
    of ``levels`` depths; beyond it, the first such row of a later partition, of which each partition has one for a depth.
    """
    n = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    own = F.col(weight) if weight else F.lit(0)
    placed = written(df.withColumn("__w", own.cast("long")).repartitionByRange(n, *order).withColumn("__part", F.spark_partition_id()), "preorder")
    inside = Window.partitionBy("__part").orderBy(*order)
    local = placed.withColumn("__e", F.row_number().over(inside)).withColumn("__b", F.sum("__w").over(inside.rowsBetween(Window.unboundedPreceding, 0)) - F.col("__w"))
    here = F.struct(F.col("__e").alias("e"), F.col("__b").alias("w"))
    ahead = Window.partitionBy("__part").orderBy(F.desc("__e")).rowsBetween(Window.unboundedPreceding, -1)
    shallow = lambda d: F.when(F.col(depth) <= d, here)
    following = F.coalesce(*[F.when(F.col(depth) == d, F.last(shallow(d), ignorenulls=True).over(ahead)) for d in range(1, levels + 1)])
    local = local.withColumn("__next", following)

    # one row a partition: what is before it, and the first row of each depth after it
    firsts = [F.min(shallow(d)).alias(f"f{d}") for d in range(1, levels + 1)]
    ranks = placed.withColumn("__e", F.row_number().over(inside)).withColumn("__b", F.sum("__w").over(inside.rowsBetween(Window.unboundedPreceding, 0)) - F.col("__w"))
    totals = ranks.groupBy("__part").agg(F.count("*").alias("n"), F.sum("__w").alias("s"), *firsts)
    before = Window.orderBy("__part").rowsBetween(Window.unboundedPreceding, -1)
    totals = totals.withColumn("__n0", F.coalesce(F.sum("n").over(before), F.lit(0))).withColumn("__s0", F.coalesce(F.sum("s").over(before), F.lit(0)))
    after = Window.orderBy(F.desc("__part")).rowsBetween(Window.unboundedPreceding, -1)
    moved = lambda d: F.when(F.col(f"f{d}").isNotNull(), F.struct((F.col(f"f{d}.e") + F.col("__n0")).alias("e"), (F.col(f"f{d}.w") + F.col("__s0")).alias("w")))
    later = F.array(*[F.last(moved(d), ignorenulls=True).over(after) for d in range(1, levels + 1)])
    whole = Window.partitionBy()
    end = F.struct((F.sum("n").over(whole) + 1).alias("e"), F.sum("s").over(whole).alias("w"))
    totals = totals.select("__part", "__n0", "__s0", later.alias("__later"), end.alias("__end"))

    joined = local.join(F.broadcast(totals), "__part")
    mine = F.when(F.col("__next").isNotNull(), F.struct((F.col("__next.e") + F.col("__n0")).alias("e"), (F.col("__next.w") + F.col("__s0")).alias("w")))
    stop = F.coalesce(mine, F.get("__later", F.col(depth) - 1), F.col("__end"))
    out = joined.withColumn("e", F.col("__e") + F.col("__n0")).withColumn("w", F.col("__b") + F.col("__s0"))
    return out.withColumn("e_end", stop["e"]).withColumn("w_end", stop["w"]).drop("__w", "__part", "__e", "__b", "__next", "__n0", "__s0", "__later", "__end")
