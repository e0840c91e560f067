"""Bodies from files, markup from nodes and rows, and answers to files."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Files that a task of a writer keeps open at once.
WRITERS = 16


def read_xml(spark: SparkSession, path: str, row_tag: str) -> DataFrame:
    """Regular XML records as typed rows by the built-in reader; for irregular trees read bodies instead."""
    return spark.read.format("xml").option("rowTag", row_tag).load(path)


def read_bodies(spark: SparkSession, path: str, fmt: str = "text", body_col: str = "body", id_col: str | None = None) -> DataFrame:
    """``doc_id, body``: whole files (``text``), or a column of ``json``, ``csv`` or ``parquet`` records.

    Without ``id_col`` the id is a 64-bit hash of file name and body, so it does not depend on how
    the input is split; equal records of one file share it.
    """
    if fmt == "text":
        rows = spark.read.text(path, wholetext=True).select(F.input_file_name().alias("__file"), F.col("value").alias("body"))
    elif fmt in ("json", "csv", "parquet"):
        reader = spark.read.option("header", "true") if fmt == "csv" else spark.read
        raw = reader.format(fmt).load(path)
        rows = raw.select(*([F.col(id_col).cast("long").alias("doc_id")] if id_col else []), F.input_file_name().alias("__file"), F.col(body_col).cast("string").alias("body"))
    else:
        raise ValueError("fmt is text, json, csv or parquet")
    return rows.select("doc_id" if id_col and fmt != "text" else F.xxhash64("__file", "body").alias("doc_id"), "body")


def write_matches(matches: DataFrame, path: str, fmt: str = "parquet", partition_by: str | None = "query_id", mode: str = "errorifexists") -> None:
    """Answers by folders of ``partition_by``; rows are not gathered by query first, so a frequent query has many files.

    A task keeps up to ``WRITERS`` files open, so that its answers need not be sorted by folder, which would spill them all.
    """
    conf, name = matches.sparkSession.conf, "spark.sql.maxConcurrentOutputFileWriters"
    before = conf.get(name)
    conf.set(name, str(WRITERS))
    try:
        writer = matches.write.mode(mode).format(fmt)
        if fmt == "parquet":  # matches that end in one node differ in few numbers, which plain pages show the compressor
            writer = writer.option("compression", "zstd").option("parquet.enable.dictionary", "false")
        (writer.partitionBy(partition_by) if partition_by else writer).save(path)
    finally:
        conf.set(name, before)


def escape(text: Column) -> Column:
    """``&``, ``<`` and ``>`` as entities."""
    for char, name in (("&", "&amp;"), ("<", "&lt;"), (">", "&gt;")):
        text = F.replace(text, F.lit(char), F.lit(name))
    return text


def to_markup(nodes: DataFrame) -> DataFrame:
    """``doc_id, body``: well-nested text of the nodes of event numbering; reading it gives the nodes again.

    A document's tags meet in one row, as its body does.
    """
    label = F.col("label")
    start = F.when(F.col("kind") == "v", escape(label)).otherwise(F.concat(F.lit("<"), label, F.lit(">")))
    opens = nodes.select("doc_id", F.col("l").alias("at"), start.alias("x"))
    closes = nodes.where("kind = 'e'").select("doc_id", F.col("r").alias("at"), F.concat(F.lit("</"), label, F.lit(">")).alias("x"))
    ordered = F.sort_array(F.collect_list(F.struct("at", "x")))
    return opens.unionByName(closes).groupBy("doc_id").agg(F.array_join(F.transform(ordered, lambda e: e["x"]), "").alias("body"))


def rows_to_xml(df: DataFrame, tag: str, id_col: str) -> DataFrame:
    """``doc_id, body``: one element a row with a child for each column; nulls have none."""
    from pathforest.functions.columns import canon

    def child(name: str, kind: str) -> Column:
        return F.coalesce(F.concat(F.lit(f"<{name}>"), escape(canon(name, kind)), F.lit(f"</{name}>")), F.lit(""))

    return df.select(F.col(id_col).cast("long").alias("doc_id"), F.concat(F.lit(f"<{tag}>"), *[child(n, k) for n, k in df.dtypes], F.lit(f"</{tag}>")).alias("body"))
