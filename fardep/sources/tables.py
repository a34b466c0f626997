"""Sources of sequences and sinks of curricula."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A table of a scale factor; later filters and projections reach its Parquet scan."""
    if name not in TABLES:
        raise ValueError(f"{name!r} is none of {TABLES}")
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_corpus(spark: SparkSession, path: str, fmt: str, schema: StructType | str | None = None, **options) -> DataFrame:
    """Documents from parquet, json, csv, orc or text files (text: a file a document, path as id). Schemas are given, never
    inferred from data."""
    if fmt == "text":
        return spark.read.text(path, wholetext=True).select(F.xxhash64(F.input_file_name()).alias("doc_id"), F.col("value").alias("text"))
    if schema is None and fmt != "parquet" and fmt != "orc":
        raise ValueError(f"{fmt} needs a schema")
    reader = spark.read.options(**options)
    return (reader.schema(schema) if schema is not None else reader).format(fmt).load(path)


def one_per_id(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, text): one row an id. Null ids fall out; of rows that repeat an id the smallest text stands (a null text is
    empty). Ids alone are counted; texts are dealt only if some id does repeat, and then those alone."""
    rows = docs.where(F.col(key).isNotNull()).select(F.col(key).alias("doc_id"), F.coalesce(F.col(text), F.lit("")).alias("text"))
    several = rows.groupBy("doc_id").agg(F.count("*").alias("n")).where("n > 1").select("doc_id")
    if several.isEmpty():
        return rows
    one = rows.join(several, "doc_id", "left_semi").groupBy("doc_id").agg(F.min("text").alias("text"))
    return rows.join(several, "doc_id", "left_anti").unionByName(one)


def pages_to_documents(pages: DataFrame) -> DataFrame:
    """(doc_id, title, host, text, links): raw html without scripts, styles, comments and tags."""
    bare = F.regexp_replace("html", r"(?is)<(script|style)[^>]*>.*?</\1>|<!--.*?-->", " ")
    text = F.trim(F.regexp_replace(F.regexp_replace(F.regexp_replace(bare, r"(?s)<[^>]*>", " "), "&nbsp;", " "), "[ \t\n\r]+", " "))
    return pages.select(
        F.col("page_id").alias("doc_id"), F.trim(F.regexp_extract("html", r"(?is)<title[^>]*>(.*?)</title>", 1)).alias("title"), F.expr("try_parse_url(url, 'HOST')").alias("host"),
        text.alias("text"), F.regexp_extract_all("html", F.lit(r"(?i)<a\s[^>]*href=[\"']([^\"']+)"), F.lit(1)).alias("links"),
    )


def conversations_to_documents(rows: DataFrame) -> DataFrame:
    """(doc_id, text, n_turns): the turns of a conversation in order, a line each."""
    turn = F.struct(F.col("turn"), F.col("role"), F.coalesce("text", F.lit("")).alias("text"))
    got = rows.groupBy(F.col("conv_id").alias("doc_id")).agg(F.sort_array(F.collect_list(turn)).alias("t"))
    return got.select("doc_id", F.array_join(F.transform("t", lambda x: F.concat(F.coalesce(x["role"], F.lit("")), F.lit(": "), x["text"])), "\n").alias("text"), F.size("t").alias("n_turns"))


def events_to_sequences(events: DataFrame) -> DataFrame:
    """(doc_id, tokens, n_tokens): each user's event types in order of time: a symbolic sequence."""
    got = events.groupBy(F.col("user_id").alias("doc_id")).agg(F.sort_array(F.collect_list(F.struct("ts", "event_id", "event_type"))).alias("e"))
    return got.select("doc_id", F.transform("e", lambda x: x["event_type"]).alias("tokens"), F.size("e").alias("n_tokens"))


def write_chunks(chunks: DataFrame, table: str, buckets: int = 64) -> None:
    """The chunk store, bucketed and sorted by id: joins by id with a table of the same buckets need no shuffle."""
    chunks.write.bucketBy(buckets, "chunk_id").sortBy("chunk_id").mode("overwrite").saveAsTable(table)


def token_shards(samples: DataFrame, vocab: DataFrame) -> DataFrame:
    """(sample_id, strategy, n_tokens, ids): token ids of each sample as little-endian unsigned 32-bit numbers, 0 for tokens
    that vocab (token, id) lacks. Joins distinct tokens; packing is a map."""
    import numpy as np
    import pyarrow as pa

    from ..operators.chunks import encode

    def run(batches):
        for b in batches:
            ids = [np.array(x, "<u4").tobytes() for x in b.column("ids").to_pylist()]
            yield pa.record_batch([b.column("sample_id"), b.column("strategy"), b.column("n_tokens"), pa.array(ids, pa.binary())], names=["sample_id", "strategy", "n_tokens", "ids"])

    coded = encode(samples.select(F.col("sample_id").alias("doc_id"), "tokens"), vocab).withColumnRenamed("doc_id", "sample_id")
    return samples.select("sample_id", "strategy", "n_tokens").join(coded, "sample_id").mapInArrow(run, "sample_id long, strategy string, n_tokens int, ids binary")


def write_manifest(samples: DataFrame, path: str, **training) -> None:
    """manifest() as one file of JSON lines, a line a strategy."""
    manifest(samples, **training).coalesce(1).write.mode("overwrite").json(path)


def read_attention(spark: SparkSession, path: str) -> DataFrame:
    """(chunk_id, i, j, m): nonzero entries of matrices saved as <chunk_id>.npy in any folder that Spark reads."""
    import io

    import numpy as np
    import pyarrow as pa

    def run(batches):
        for b in batches:
            for name, content in zip(b.column(0).to_pylist(), b.column(1), strict=True):
                m = np.load(io.BytesIO(content.as_py()))
                i, j = np.nonzero(m)
                chunk = name.rsplit("/", 1)[-1][: -len(".npy")].replace("%3A", ":")
                yield pa.record_batch([pa.array([chunk] * len(i), pa.string()), pa.array(i.astype(np.int32)), pa.array(j.astype(np.int32)), pa.array(m[i, j].astype(np.float64))], names=["chunk_id", "i", "j", "m"])

    files = spark.read.format("binaryFile").option("pathGlobFilter", "*.npy").load(path)
    return files.select("path", "content").mapInArrow(run, "chunk_id string, i int, j int, m double")


def write_curriculum(samples: DataFrame, path: str, fmt: str = "parquet", rows_per_file: int = 10_000) -> None:
    """Samples partitioned by strategy, as parquet or JSON lines; of token_shards() the same."""
    samples.write.partitionBy("strategy").option("maxRecordsPerFile", rows_per_file).mode("overwrite").format({"jsonl": "json"}.get(fmt, fmt)).save(path)


def manifest(samples: DataFrame, **training) -> DataFrame:
    """(strategy, n_samples, n_tokens, digest, training): what a training run needs to know; training settings as JSON."""
    rows = samples.groupBy("strategy").agg(F.count("*").alias("n_samples"), F.sum("n_tokens").alias("n_tokens"), F.sum(F.crc32(F.array_join("tokens", " ").cast("binary"))).alias("digest"))
    return rows.withColumn("training", F.lit(json.dumps(training, sort_keys=True)))


def latest_before(left: DataFrame, right: DataFrame, by: str, at: str, right_at: str, take: str) -> DataFrame:
    """As-of join: left with the value of `take` of the latest right row (of the same key) at or before its own time. One
    sort of both sides together; no pairs are made."""
    both = left.select("*", F.lit(1).alias("_side"), F.col(at).alias("_at"), F.lit(None).cast(right.schema[take].dataType).alias("_v")).unionByName(
        right.select(by, F.lit(0).alias("_side"), F.col(right_at).alias("_at"), F.col(take).alias("_v")), allowMissingColumns=True
    )
    w = Window.partitionBy(by).orderBy("_at", "_side").rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn("_last", F.last("_v", ignorenulls=True).over(w)).where("_side = 1").drop("_side", "_at", "_v").withColumnRenamed("_last", take)
