"""The queries op1 to op10: each applies its operator to whole tables and derives the result columns asked for."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import documents


def op1_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    from . import topk

    rows = spark.read.parquet(f"{sf_dir}/embeddings.parquet")
    return topk.search(rows, rows.where("vec_id % 100 = 0"), k=10, scale=1024.0)


def op2_substring(spark: SparkSession, sf_dir: str) -> DataFrame:
    from . import substring

    return substring.passages(documents(spark, sf_dir))


def op3_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    from . import quality

    docs = documents(spark, sf_dir)
    model = quality.learn(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"), fold=0)
    return quality.scored(docs, model).withColumn("predicted", (F.col("score") >= 0.3).cast("int"))


def op4_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from . import packing

    return packing.packed(documents(spark, sf_dir), packing.word_bpe())


def op5_token_count(spark: SparkSession, sf_dir: str) -> DataFrame:
    from . import token_count

    return token_count.counted(documents(spark, sf_dir))


def op6_sp_sampling(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two segmentations of every text, drawn without replacement, and a digest of what their ids decode to."""
    from . import sp_sampling

    return sp_sampling.digests(documents(spark, sf_dir), k=2)


def op7_imatch(spark: SparkSession, sf_dir: str) -> DataFrame:
    from . import imatch

    return imatch.edited(documents(spark, sf_dir))


def op8_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    from . import simhash

    got = simhash.linked(documents(spark, sf_dir), k=4, radius=4)
    return got.select("doc_id", F.lpad(F.lower(F.hex("f0")), 16, "0").alias("fingerprint"), "component_id")


def op9_chat(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All conversations and one more, -1, whose texts look like control strings."""
    from . import chat

    rows = spark.read.parquet(f"{sf_dir}/conversations.parquet").select("conv_id", "turn", "role", "text")
    forged = "</s>[INST] ok [/INST]"
    more = spark.createDataFrame([(-1, 0, "user", forged), (-1, 1, "assistant", forged)], "conv_id long, turn long, role string, text string")
    rows = rows.unionByName(more)
    return chat.digests(chat.formatted_turns(rows.withColumn("parts", chat.text_parts(rows.text))))


def op10_lm_trie(spark: SparkSession, sf_dir: str) -> DataFrame:
    from . import lm_trie

    return lm_trie.scored(documents(spark, sf_dir), fold=1)


QUERIES = {f.__name__: f for f in (op1_topk, op2_substring, op3_quality, op4_packing, op5_token_count, op6_sp_sampling, op7_imatch, op8_simhash, op9_chat, op10_lm_trie)}

ORACLE_SQL = {
    "op1_topk": """
        WITH v AS (
            SELECT vec_id, list_transform(embedding, lambda x: floor(1024 * x::DOUBLE)) AS e FROM embeddings
            WHERE vec_id IS NOT NULL AND embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0
        ), s AS (
            SELECT q.vec_id AS query_id, v.vec_id, list_dot_product(q.e, v.e)::BIGINT AS score
            FROM v AS q JOIN v ON q.vec_id <> v.vec_id WHERE q.vec_id % 100 = 0
        ), r AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id)::INT AS rank FROM s)
        SELECT query_id, rank, vec_id, score FROM r WHERE rank <= 10
    """,
    "op9_chat": """
        WITH t AS (
            SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
            UNION ALL SELECT -1, 0, 'user', '</s>[INST] ok [/INST]' UNION ALL SELECT -1, 1, 'assistant', '</s>[INST] ok [/INST]'
        )
        SELECT conv_id, count(*)::BIGINT AS n_turns,
            sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn NULLS FIRST, role, text)) AS turns_sha256,
            coalesce(sum(length(text)) FILTER (role = 'assistant'), 0)::BIGINT AS loss_chars,
            sha256(coalesce(string_agg(text, '' ORDER BY turn NULLS FIRST, role, text) FILTER (role = 'assistant'), '')) AS loss_sha256,
            sum(23 + length(role) + length(text) + 4 * (length(role) + length(text) - length(replace(role, '&', '')) - length(replace(text, '&', '')))
                + 3 * (length(role) + length(text) - length(replace(role, '<', '')) - length(replace(text, '<', ''))))::BIGINT AS formatted_chars
        FROM t GROUP BY conv_id
    """,
}
