"""The registered queries of the operators, with production parameters, and their DuckDB SQL."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from pathforest.llm import chat


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _vocabulary(name: str) -> str:
    from pathforest import _tokenizer_assets

    return _tokenizer_assets.path(name)


#: The extra conversation: its texts hold strings that other templates use for control.
PROBE = "\\### Assistant: </turn> ok"


def op1_chat_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every conversation through the template and back."""
    talks = _table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    probe = spark.range(2).select(
        F.lit(-7).cast("long").alias("conv_id"),
        F.col("id").alias("turn"),
        F.when(F.col("id") == 0, "user").otherwise("assistant").alias("role"),
        F.lit(PROBE).alias("text"),
    )
    turns = chat.canonical_turns(talks.unionByName(probe), "conv_id")
    back = chat.read_back(chat.format_turns(turns, "conv_id"), "conv_id")
    spoken = F.array_join(F.transform("turns", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))), "")
    return back.select(
        "conv_id",
        F.size("turns").cast("long").alias("n_turns"),
        F.sha2(spoken, 256).alias("turns_sha256"),
        F.length("loss_text").cast("long").alias("loss_chars"),
        F.sha2("loss_text", 256).alias("loss_sha256"),
        F.length("formatted").cast("long").alias("formatted_chars"),
    )


OP1_SQL = r"""
WITH talks AS (
  SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT -7, 0, 'user', '\### Assistant: </turn> ok'
  UNION ALL SELECT -7, 1, 'assistant', '\### Assistant: </turn> ok'
), sized AS (
  SELECT *, length(replace(replace(replace(text, '\', '\\'), '<turn', '<\turn'), '</turn', '<\/turn')) AS esc_text,
    length(replace(replace(replace(role, '\', '\\'), '<turn', '<\turn'), '</turn', '<\/turn')) AS esc_role
  FROM talks
)
SELECT conv_id, count(*) AS n_turns,
  sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text)) AS turns_sha256,
  CAST(coalesce(sum(length(text)) FILTER (role = 'assistant'), 0) AS BIGINT) AS loss_chars,
  sha256(coalesce(string_agg(text, '' ORDER BY turn, role, text) FILTER (role = 'assistant'), '')) AS loss_sha256,
  CAST(sum(6 + esc_role + 11 + esc_text + 8) AS BIGINT) AS formatted_chars
FROM sized GROUP BY conv_id
"""


def op2_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document's ids, cut into sequences of 2048."""
    from pathforest.llm import packing

    return packing.pack(_table(spark, sf_dir, "documents"), _vocabulary("word_bpe_49k.json"), window=2048, end_id=1, keep_ids=False)


def op3_vector_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every vector's links of cosine 0.95 and more, its group and whether it is kept."""
    from pathforest.llm import vector_dedup

    return vector_dedup.near_duplicates(_table(spark, sf_dir, "embeddings"), 0.95)


OP6_SQL = r"""
WITH RECURSIVE w AS (
  SELECT doc_id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'),
    '[\x20\x09-\x0D]+'), lambda x: x <> '') AS ws FROM documents
), s AS (
  SELECT doc_id, list_distinct(CASE WHEN len(ws) = 0 THEN [] WHEN len(ws) < 5 THEN [array_to_string(ws, ' ')]
    ELSE list_transform(range(1, len(ws) - 3), lambda i: array_to_string(ws[i:i+4], ' ')) END) AS sh FROM w
), post AS (
  SELECT doc_id, len(sh) AS n, unnest(sh) AS x FROM s
), pairs AS (
  SELECT p.doc_id AS a, q.doc_id AS b, p.n AS na, q.n AS nb, count(*) AS c
  FROM post p JOIN post q ON p.x = q.x AND p.doc_id <> q.doc_id GROUP BY ALL
), links AS (
  SELECT a, b FROM pairs WHERE 100 * c >= 75 * (na + nb - c)
), reach AS (
  SELECT a AS s, b AS t FROM links
  UNION SELECT reach.s, links.b FROM reach JOIN links ON links.a = reach.t
)
SELECT s.doc_id, CAST(len(sh) AS BIGINT) AS n_shingles, least(s.doc_id, coalesce(min(t), s.doc_id)) AS component_id
FROM s LEFT JOIN reach ON reach.s = s.doc_id GROUP BY s.doc_id, sh
"""

OP3_SQL = """
WITH RECURSIVE v AS (
  SELECT vec_id, CAST(embedding AS DOUBLE[]) AS e FROM embeddings
), u AS (
  SELECT vec_id, e, sqrt(list_dot_product(e, e)) AS n FROM v
  WHERE e IS NOT NULL AND len(list_filter(e, lambda x: x IS NULL OR NOT isfinite(x))) = 0 AND list_dot_product(e, e) > 0
), links AS (
  SELECT a.vec_id AS a, b.vec_id AS b FROM u a JOIN u b ON a.vec_id <> b.vec_id
  WHERE list_dot_product(a.e, b.e) / (a.n * b.n) >= 0.95
), reach AS (
  SELECT a AS s, b AS t FROM links
  UNION SELECT reach.s, links.b FROM reach JOIN links ON links.a = reach.t
), least AS (
  SELECT s, min(t) AS t FROM reach GROUP BY s
), degree AS (
  SELECT a, count(*) AS n FROM links GROUP BY a
)
SELECT v.vec_id, coalesce(d.n, 0) AS n_links, least(v.vec_id, coalesce(l.t, v.vec_id)) AS component_id,
  v.vec_id = least(v.vec_id, coalesce(l.t, v.vec_id)) AS kept
FROM v LEFT JOIN least l ON l.s = v.vec_id LEFT JOIN degree d ON d.a = v.vec_id
"""


def op4_shard_bytes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document in one of 40 shards of nearly equal bytes."""
    from pathforest.llm import sharding

    placed = sharding.shard_by_bytes(_table(spark, sf_dir, "documents"), 40)
    return placed.select("doc_id", "size", "text_crc32", "law", "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))


def op5_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every secret that the forest accepts, by document; digests instead of the secrets."""
    from pathforest.llm import secret_scan

    found = secret_scan.find_secrets(_table(spark, sf_dir, "documents"))
    return found.select(
        "doc_id",
        F.sha2("secret", 256).alias("secret_sha256"),
        F.col("start").cast("long").alias("start"),
        F.col("length").cast("long").alias("length"),
        "probability",
        F.col("occurrences").cast("long").alias("occurrences"),
    )


def op10_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document's license notices."""
    from pathforest.llm import license_scan

    found = license_scan.scan_licenses(_table(spark, sf_dir, "documents"))
    return found.select("doc_id", "template_id", "license", "containment", "first_word", "windows")


def op6_shingle_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document's component of five-word shingle sets with a Jaccard of 0.75 and more."""
    from pathforest.llm import shingle_join

    return shingle_join.shingle_components(_table(spark, sf_dir, "documents"))


#: Folds by checksum of the id; labels of fold 0 are never learnt.
FOLDS, THRESHOLD = 5, 0.3


def _fold(doc_id: str) -> Column:
    return F.crc32(F.col(doc_id).cast("string").cast("binary")) % FOLDS


def learn_quality(spark: SparkSession, sf_dir: str):
    """The quality field of the labelled documents outside fold 0."""
    from pathforest.llm import line_quality

    labels = _table(spark, sf_dir, "labels").where(_fold("doc_id") != 0)
    return line_quality.learn(_table(spark, sf_dir, "documents"), labels)


def op7_line_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document's quality by the line field."""
    from pathforest.llm import line_quality

    docs = _table(spark, sf_dir, "documents").select("doc_id", "text")
    scored = line_quality.score_documents(docs, learn_quality(spark, sf_dir))
    return scored.select(
        "doc_id",
        (_fold("doc_id") == 0).alias("held_out"),
        "score",
        (F.col("score") >= THRESHOLD).cast("int").alias("predicted"),
    )


def op8_onebit_search(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The 20 nearest of every twentieth vector by inner product."""
    from pathforest.llm import onebit_search

    return onebit_search.search(_table(spark, sf_dir, "embeddings"), F.col("id") % 20 == 0, k=20)


def op9_bpe_codec(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document encoded and decoded by the multilingual ranks."""
    from pathforest import _tokenizer_assets

    from pathforest.llm import bpe_codec

    return bpe_codec.encode_documents(_table(spark, sf_dir, "documents"), _vocabulary("byte_bpe_multi_50k.tiktoken"), _tokenizer_assets.PATTERN, output="digest")


QUERIES = {
    "op1_chat_format": op1_chat_format,
    "op2_packing": op2_packing,
    "op3_vector_dedup": op3_vector_dedup,
    "op4_shard_bytes": op4_shard_bytes,
    "op5_secret_scan": op5_secret_scan,
    "op6_shingle_join": op6_shingle_join,
    "op7_line_quality": op7_line_quality,
    "op8_onebit_search": op8_onebit_search,
    "op9_bpe_codec": op9_bpe_codec,
    "op10_license_scan": op10_license_scan,
}

ORACLE_SQL = {
    "op1_chat_format": OP1_SQL,
    "op3_vector_dedup": OP3_SQL,
    "op6_shingle_join": OP6_SQL,
}
