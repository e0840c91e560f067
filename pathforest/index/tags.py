"""The tag index: positions clustered by tag, so a query reads only the streams of its tags."""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pathforest import schema
from pathforest.index.events import tag_events
from pathforest.query.paths import PathQuery
from pathforest.query.prefix import build_prefix_tree


def bucket_of(spark: SparkSession, labels: Iterable[str], buckets: int) -> list[int]:
    """Buckets of labels; labels come from queries, so this is a small driver-side lookup."""
    labels = sorted(set(labels))
    if not labels:
        return []
    row = spark.range(1).select(*[F.expr(f"pmod(xxhash64({_literal(x)}), {buckets})").alias(f"c{i}") for i, x in enumerate(labels)]).first()
    return sorted(set(row))


def _literal(text: str) -> str:
    return "'" + text.replace("\\", "\\\\").replace("'", "\\'") + "'"


def build_tag_index(nodes: DataFrame, path: str, buckets: int = 64, partitions: int | None = None, labels: Iterable[str] | None = None) -> None:
    """Write nodes ordered by tag, document and start, foldered by a hash of the tag; of ``labels`` only, where given.

    Ranges are cut on (bucket, label, document), so a frequent tag spreads over many files
    and each file still holds one run of a stream. The number of folders is written beside the index.
    """
    n = partitions or int(nodes.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    rows = (nodes if labels is None else nodes.where(F.col("label").isin(sorted(set(labels))))).withColumn("lb", F.expr(f"cast(pmod(xxhash64(label), {buckets}) as int)"))
    (
        rows.repartitionByRange(n, "lb", "label", "doc_id", "l")
        .sortWithinPartitions("lb", "label", "doc_id", "l")
        .write.partitionBy("lb")
        .parquet(path)
    )
    nodes.sparkSession.createDataFrame([(buckets,)], "buckets int").coalesce(1).write.parquet(_about(path))


def _about(path: str) -> str:
    return f"{path.rstrip('/')}/_about"


class TagIndex:
    """A written index; :meth:`streams` prunes folders by bucket and row groups by label.

    The number of folders is read back from the index; another one given is an error.
    """

    def __init__(self, spark: SparkSession, path: str, buckets: int | None = None):
        self.spark, self.path = spark, path
        self.buckets = spark.read.schema("buckets int").parquet(_about(path)).first()[0]
        if buckets not in (None, self.buckets):
            raise ValueError(f"the index has {self.buckets} buckets, not {buckets}")

    def streams(self, keys: Iterable[tuple[str, str]] | None = None) -> DataFrame:
        rows = self.spark.read.parquet(self.path)
        if keys is None:
            return rows.drop("lb")
        labels = sorted({label for _, label in keys})
        return rows.where(F.col("lb").isin(bucket_of(self.spark, labels, self.buckets)) & F.col("label").isin(labels)).drop("lb")

    def match(self, queries: Iterable[PathQuery], output: str = "matches", method: str = "focused") -> DataFrame:
        """Answer one batch of queries; the index serves any number of batches."""
        from pathforest.api import match_index

        queries = list(queries)
        keys = None if method == "automaton" else build_prefix_tree(queries).keys()
        return match_index(self.streams(keys), queries, method, output)

    def directory(self) -> DataFrame:
        """``label, kind, n, min_l, max_l``: what the index holds of each tag."""
        return self.streams().groupBy("label", "kind").agg(F.count("*").alias("n"), F.min("l").alias("min_l"), F.max("l").alias("max_l"))


def open_tag_index(spark: SparkSession, path: str, buckets: int | None = None) -> TagIndex:
    return TagIndex(spark, path, buckets)


def shred_grouped(df: DataFrame, id_col: str = "doc_id", body_col: str = "body", only: list[tuple[str, str]] | None = None, **reading) -> DataFrame:
    """The in-memory form: one row a document and tag with its whole stream, in order without a sort."""
    from pathforest.api import READING, streams_of

    options = READING | reading
    wanted = set(only) if only is not None else None

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            for doc, body in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                found = streams_of(list(tag_events(body, **options)), wanted)
                rows += [(doc, label, kind, *lists) for (kind, label), lists in found.items()]
            types = [pa.int64(), pa.string(), pa.string(), pa.list_(pa.int64()), pa.list_(pa.int64()), pa.list_(pa.int32())]
            columns = list(zip(*rows, strict=True)) if rows else [[] for _ in types]
            yield pa.RecordBatch.from_arrays([pa.array(list(c), t) for c, t in zip(columns, types, strict=True)], names=["doc_id", "label", "kind", "l", "r", "d"])

    source = df.select(F.col(id_col).cast("long").alias("doc_id"), F.col(body_col).alias("body"))
    return source.mapInArrow(run, schema.GROUPED)
