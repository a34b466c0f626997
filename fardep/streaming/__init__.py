"""Structured Streaming forms of the pipeline: the same functions over a stream, and batches kept as state."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.score import score_documents

DOCUMENTS = "doc_id long, text string, lang string, source string, n_chars long"


def read_documents(spark: SparkSession, path: str, schema: str = DOCUMENTS, files_per_trigger: int = 64) -> DataFrame:
    """Documents as files land in a folder."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(path)


def score_stream(docs: DataFrame, length: int, ks: tuple[int, ...], **how) -> DataFrame:
    """Chunk and score new documents: stateless, append mode; a row is the same as in a batch."""
    return score_documents(docs, length, ks, **how)


def rank_against_grid(scores: DataFrame, grid: dict) -> DataFrame:
    """Ranks of streamed scores in the frozen quantile grid of the last full batch (operators.ranks.sketch_grid)."""
    from ..operators.ranks import rank_by_grid

    return rank_by_grid(scores, grid)


def select_stream(ranks: DataFrame, cutoff: float, ks: tuple[int, ...]) -> DataFrame:
    """(chunk_id, score) of the chunks whose rank sum reaches the cutoff of the last full batch. Stateless, append mode: the
    rows of a chunk leave the scorer one after the other, so a map adds them up and holds one chunk at a time."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, total, n = None, 0, 0
        for b in batches:
            out: list[tuple] = []
            for chunk, rank in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                if chunk != now:
                    now, total, n = chunk, 0, 0
                total, n = total + rank, n + 1
                if n == len(ks) and total >= cutoff:
                    out.append((chunk, total))
            yield pa.record_batch([pa.array([c for c, _ in out], pa.string()), pa.array([t for _, t in out], pa.int64())], names=["chunk_id", "score"])

    return ranks.select("chunk_id", F.col("rnk").cast("long").alias("rnk")).mapInArrow(run, "chunk_id string, score long")


def distinct_documents(docs: DataFrame, at: str = "ts", late: str = "1 hour") -> DataFrame:
    """Of documents with equal texts the first within the watermark; the state is dropped as the watermark passes."""
    return docs.withWatermark(at, late).withColumn("text_md5", F.md5("text")).dropDuplicatesWithinWatermark(["text_md5"])


def late_rows(query) -> int:
    """Rows that a query's stateful operators dropped as later than the watermark, over its kept progress reports."""
    return sum(int(op["numRowsDroppedByWatermark"]) for p in query.recentProgress for op in p["stateOperators"])


def drift(scores: DataFrame, at: str = "ts", width: str = "1 hour", late: str = "2 hours") -> DataFrame:
    """(window, k, n, median, upper): quantiles of streamed scores by event time, to tell when the grid is out of date."""
    return (
        scores.withWatermark(at, late).groupBy(F.window(at, width), "k")
        .agg(F.count("*").alias("n"), F.percentile_approx("lds_q", 0.5).alias("median"), F.percentile_approx("lds_q", 0.9).alias("upper"))
    )


def windows(events: DataFrame, width: str = "1 hour", slide: str | None = None, late: str = "1 hour", at: str = "ts") -> DataFrame:
    """(begins, event_type, n): tumbling or sliding counts; rows later than the watermark are dropped and counted by Spark."""
    w = F.window(at, width, slide) if slide else F.window(at, width)
    return events.withWatermark(at, late).groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").alias("begins"), "event_type", "n")


def sessions(events: DataFrame, gap: str = "30 minutes", late: str = "1 hour", at: str = "ts") -> DataFrame:
    """(user_id, begins, ends, n): sessions of a user, closed by a pause."""
    got = events.withWatermark(at, late).groupBy("user_id", F.session_window(at, gap).alias("w")).agg(F.count("*").alias("n"))
    return got.select("user_id", F.col("w.start").alias("begins"), F.col("w.end").alias("ends"), "n")


def join_labels(scores: DataFrame, labels: DataFrame) -> DataFrame:
    """Streamed scores with a static table of labels."""
    return scores.join(labels.select("doc_id", "quality", "toxic"), "doc_id", "left")


def follow_ups(left: DataFrame, right: DataFrame, within: str = "10 minutes", late: str = "1 hour") -> DataFrame:
    """Stream-stream join: pairs of one user's events, the right one at most `within` after the left one."""
    a = left.select(F.col("event_id").alias("first_id"), "user_id", F.col("ts").alias("first_at")).withWatermark("first_at", late)
    b = right.select(F.col("event_id").alias("next_id"), F.col("user_id").alias("next_user"), F.col("ts").alias("next_at")).withWatermark("next_at", late)
    return a.join(b, F.expr(f"next_user = user_id and next_at > first_at and next_at <= first_at + interval {within}")).select("first_id", "next_id", "user_id")


def batch_stream(kept: DataFrame, n_docs: int = 8, buckets: int = 64) -> DataFrame:
    """kept (chunk_id) -> (batch_id, slot, chunk_id) as soon as n_docs chunks of a hash bucket are there. The state of a
    bucket is at most n_docs - 1 ids; what is left when the stream ends stays in state for the next run, or for leftovers()."""
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    def run(key, pdfs: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        done, held = state.get if state.exists else (0, [])
        held = list(held)
        for pdf in pdfs:
            held += sorted(pdf["chunk_id"].tolist())
        full = len(held) // n_docs
        rows = [(f"{key[0]}:{done + i // n_docs}", i % n_docs + 1, held[i]) for i in range(full * n_docs)]
        state.update((done + full, held[full * n_docs :]))
        yield pd.DataFrame(rows, columns=["batch_id", "slot", "chunk_id"])

    keyed = kept.select(F.pmod(F.xxhash64("chunk_id"), F.lit(buckets)).cast("int").alias("bucket"), "chunk_id")
    return keyed.groupBy("bucket").applyInPandasWithState(run, "batch_id string, slot int, chunk_id string", "done int, held array<string>", "append", GroupStateTimeout.NoTimeout)


def leftovers(spark: SparkSession, checkpoint: str) -> DataFrame:
    """(batch_id, slot, chunk_id): what batch_stream() still holds when its stream has ended, one short batch a bucket, read
    from the state of the checkpoint."""
    state = spark.read.format("statestore").load(checkpoint)
    held = state.select(F.col("key.*"), F.col("value.groupState.*")) if "groupState" in state.schema["value"].dataType.names else state.select(F.col("key.*"), F.col("value.*"))
    return held.select(F.concat_ws(":", "bucket", "done").alias("batch_id"), F.posexplode("held").alias("slot", "chunk_id")).select("batch_id", (F.col("slot") + 1).alias("slot"), "chunk_id")


def write_batches(stream: DataFrame, path: str, checkpoint: str):
    """Each micro-batch as a folder of its own, named by its number: a batch that runs again replaces what it wrote."""

    def write(rows: DataFrame, number: int) -> None:
        rows.write.mode("overwrite").parquet(f"{path}/batch={number}")

    return stream.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def run_once(stream: DataFrame, table: str, checkpoint: str, mode: str = "append"):
    """Everything that is there now, into a table in memory; for tests and small results."""
    q = stream.writeStream.format("memory").queryName(table).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    q.awaitTermination()
    return stream.sparkSession.table(table)


def write_scores(scores: DataFrame, path: str, checkpoint: str, trigger: dict | None = None):
    """Scores appended to Parquet, exactly once by the checkpoint."""
    return scores.writeStream.format("parquet").option("path", path).option("checkpointLocation", checkpoint).trigger(**(trigger or {"availableNow": True})).start()
