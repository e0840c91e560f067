"""The corpus pipeline: reject bad documents, keep one of each near-duplicate group, redact secrets, pack.

Each stage takes ``(spark, docs, sf_dir)`` and returns a DataFrame; all but the last
keep the columns of ``documents``, whatever others the input has. :func:`run` writes each stage's result as Parquet in
the cluster's shared folder and reads it as the next one's input.

Every stage takes null and empty texts, null and repeated ids, repeated rows, texts of any length and an empty
table; what each does with them stands in its docstring.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pathforest.llm import line_quality, packing, queries, secret_scan, shingle_join
from pathforest.llm.scratch import materialise

COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the line field scores at the threshold or above.

    Null and empty texts have the score of one empty line; equal texts score alike, whatever their ids, so
    repeated rows stay or go together. The field is fitted on the labels outside fold 0.
    """
    scored = line_quality.score_documents(docs.select(*COLUMNS), queries.learn_quality(spark, sf_dir), score_col="__score")
    return scored.where(F.col("__score") >= queries.THRESHOLD).select(*COLUMNS)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The document of least id of each component of similar shingle sets.

    Of rows with one id and one text one stays; rows without an id are grouped by equal texts; null and blank texts
    have no set and all stay, but for repeated rows of one id.
    """
    return shingle_join.keep_one(docs.select(*COLUMNS))


def secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, with found secrets replaced and ``n_chars`` counted again where one was.

    Rows stay as many as they were, null and empty texts as they are.
    """
    clean = secret_scan.redact(docs.select(*COLUMNS).withColumn("__before", F.col("text")))
    changed = ~F.col("text").eqNullSafe(F.col("__before"))
    return clean.withColumn("n_chars", F.when(changed, F.length("text").cast("long")).otherwise(F.col("n_chars"))).select(*COLUMNS)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of sequences of 2048 ids; a null or empty text is one end id, repeated rows and null ids are packed as they come."""
    return packing.pack(docs, queries._vocabulary("word_bpe_49k.json"), window=2048, end_id=1, keep_ids=False)


STAGES = [
    ("quality classifier", quality),
    ("n-gram Jaccard join", near_duplicates),
    ("secret scans", secrets),
    ("packing", pack),
]

#: The first stage is a fitted model and the last a tokenizer, which SQL cannot express.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for place, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if place < len(STAGES) - 1:
            docs = materialise(docs, f"pipeline-{place}")
    return docs
