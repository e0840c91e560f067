"""A data source over a written tag index: ``spark.read.format("pathnodes").load(folder)``.

Filters ``label = x`` and ``label IN (...)`` are pushed down: they choose bucket folders and row
groups. One input partition a file. Folders are opened by ``pyarrow.fs``, so a store that
only Spark can reach is read by :class:`pathforest.index.tags.TagIndex` instead.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import pyarrow as pa
import pyarrow.compute as pc
import pyarrow.dataset as ds
from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, Filter, In, InputPartition
from pyspark.sql.types import StructType

SCHEMA = "doc_id bigint, l bigint, r bigint, d int, label string, kind string"


class IndexFile(InputPartition):
    def __init__(self, path: str):
        self.path = path


class PathNodesReader(DataSourceReader):
    def __init__(self, folder: str):
        self.folder = folder
        self.labels: set[str] | None = None

    def pushFilters(self, filters: list[Filter]) -> Iterable[Filter]:
        for f in filters:
            wanted = {f.value} if isinstance(f, EqualTo) else set(f.value) if isinstance(f, In) else None
            if wanted is None or f.attribute != ("label",):
                yield f
            else:
                self.labels = wanted if self.labels is None else self.labels & wanted

    def partitions(self) -> list[InputPartition]:
        held = ds.dataset(self.folder, format="parquet", partitioning="hive")
        if self.labels is None:
            return [IndexFile(f.path) for f in held.get_fragments()]
        keep = pc.field("label").isin(sorted(self.labels))
        # a file stays if the ranges of labels in its footer leave a row group
        return [IndexFile(f.path) for f in held.get_fragments() if f.split_by_row_group(filter=keep, schema=held.schema)]

    def read(self, partition: IndexFile) -> Iterator[pa.RecordBatch]:
        names = [c.split(" ")[0] for c in SCHEMA.split(", ")]
        keep = pc.field("label").isin(sorted(self.labels)) if self.labels is not None else None
        yield from ds.dataset(partition.path, format="parquet").to_batches(columns=names, filter=keep)


class PathNodes(DataSource):
    @classmethod
    def name(cls) -> str:
        return "pathnodes"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema: StructType) -> DataSourceReader:
        return PathNodesReader(self.options["path"])


def register(spark: SparkSession) -> None:
    """Make the format known; its pushed filters need the session's filter pushdown for such sources."""
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    spark.dataSource.register(PathNodes)
