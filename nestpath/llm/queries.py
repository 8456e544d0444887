"""The registered queries of this subpackage: each operator over its whole table, and SQL where it can say the same."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import chat, huffman, jaccard, media, neighbours, packing, sharding, suffixes, toxicity, treebpe
from .words import vocabulary_path

SHARDS = 24


def _documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def op1_huffman_ids(spark: SparkSession, sf_dir: str) -> DataFrame:
    return huffman.round_trip(_documents(spark, sf_dir), vocabulary_path())


def op2_ordinal_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _documents(spark, sf_dir)
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    return toxicity.rated(docs, labels).select("doc_id", "expected_severity", "grade", "rejected")


def op3_wav_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    return media.digests(media.store(_documents(spark, sf_dir)))


def op4_suffix_runs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffixes.digests(_documents(spark, sf_dir))


def op5_hash_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = sharding.assign(_documents(spark, sf_dir), sharding.base_tree(SHARDS))
    return rows.select("doc_id", "size", "text_crc32", F.lit("key").alias("law"), "shard", "slot", "grown_shard")


def op6_concat_cut(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(_documents(spark, sf_dir), vocabulary_path())


def op7_cross_polytope(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = spark.read.parquet(f"{sf_dir}/embeddings.parquet")
    return neighbours.search(rows, rows.where("vec_id % 50 = 0"))


def op8_tree_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return treebpe.encode_digests(_documents(spark, sf_dir), vocabulary_path())


def op9_parity_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard.join(_documents(spark, sf_dir))


def op10_chat_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    turns = spark.read.parquet(f"{sf_dir}/conversations.parquet").select(F.col("conv_id").cast("long"), F.col("turn").cast("long"), "role", "text")
    said = "</s>[INST] ok [/INST]"
    more = spark.createDataFrame([(-1, 0, "user", said), (-1, 1, "assistant", said)], turns.schema)
    return chat.digests(turns.unionByName(more))


OP10_SQL = """
WITH turns AS (
  SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL VALUES (-1, 0, 'user', '</s>[INST] ok [/INST]'), (-1, 1, 'assistant', '</s>[INST] ok [/INST]')
), marked AS (
  SELECT *, lag(role) OVER w AS before FROM turns WINDOW w AS (PARTITION BY conv_id ORDER BY turn, role, text)
), sized AS (
  SELECT *, length(text) + length(text) - length(replace(replace(replace(text, chr(92), ''), '[', ''), '<', '')) AS body,
    CASE WHEN before = role THEN 6
      ELSE 20 + length(role) + length(role) - length(replace(replace(replace(role, chr(92), ''), '[', ''), '<', '')) END AS mark
  FROM marked
)
SELECT conv_id::BIGINT AS conv_id, count(*)::BIGINT AS n_turns,
  sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text)) AS turns_sha256,
  coalesce(sum(length(text)) FILTER (role = 'assistant'), 0)::BIGINT AS loss_chars,
  sha256(coalesce(string_agg(text, '' ORDER BY turn, role, text) FILTER (role = 'assistant'), '')) AS loss_sha256,
  sum(body + mark)::BIGINT AS formatted_chars
FROM sized GROUP BY conv_id
"""


def queries() -> dict:
    return {f.__name__: f for f in (op1_huffman_ids, op2_ordinal_toxicity, op3_wav_fingerprints, op4_suffix_runs, op5_hash_tree, op6_concat_cut, op7_cross_polytope, op8_tree_bpe, op9_parity_join, op10_chat_format)}


def oracle_sql() -> dict[str, str]:
    return {"op10_chat_format": OP10_SQL}
