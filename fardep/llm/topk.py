"""Exact top-k search by inner product in three phases with one uniform threshold.

A vector's score is the sum of the partial scores of m slices of its components, so each task of vectors has m score lists
a query. Phase 1 gathers: from each list a task takes the best entries, resolves them, and reports its k best totals; the
k-th best of all reports is a cutoff that no answer lies below. Phase 2 broadcasts cutoff / m: an entry that is below it in
every list has a total below the cutoff, so the entries that reach it in some list suffice; of those, a bound made of the
parts that reach it and the threshold for those that do not drops more. Phase 3 resolves what is left exactly and keeps
what reaches the cutoff: about k rows a query leave all tasks together, and no row of one task waits for another's.

Queries go in blocks of `block` rows, so what is broadcast is bounded whatever the number of queries: two passes over the
vectors a block. Whole numbers are multiplied as doubles, exact below 2 ** 53. Sums of other numbers depend on their order
by a rounding error, which a bound covers: reports are lowered by it, so the cutoff is safe, and phase 2 lowers the cutoff
by it again. Phase 3 sums every pair in one way, so scores and ties don't depend on how vectors are dealt.

Vectors that are null, empty, of another length than the first component count found, or that hold null or non-finite
components take no part. Rows that repeat a vec_id are candidates each; as a query the smallest of their vectors counts. A
null vec_id takes no part. Ties go to the smaller vec_id. Empty tables give no rows; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import cut, lean


def matrix(column: pa.Array, width: int, scale: float | None) -> tuple[np.ndarray, np.ndarray]:
    """(row numbers that take part, their components as whole or scaled numbers)."""
    lengths = column.value_lengths().to_numpy(zero_copy_only=False)
    rows = np.flatnonzero(lengths == width)  # null lengths are nan and so not equal
    flat = column.take(pa.array(rows)).flatten()
    x = flat.to_numpy(zero_copy_only=False).astype(np.float64).reshape(len(rows), width)  # null components become nan
    ok = np.isfinite(x).all(axis=1)
    x = x[ok]
    return rows[ok], np.floor(scale * x) if scale else x


def search(
    vectors: DataFrame, queries: DataFrame, k: int = 10, key: str = "vec_id", value: str = "embedding", scale: float | None = 1024.0, slices: int = 4, block: int = 8192,
) -> DataFrame:
    """(query_id, rank, vec_id, score): for each query the k best other rows of vectors. queries has the same columns."""
    spark = vectors.sparkSession
    rows = lean(vectors).select(vectors[key].cast("long").alias("id"), vectors[value].cast("array<double>").alias("x")).where("id is not null")
    asked = queries.select(queries[key].cast("long").alias("id"), queries[value].cast("array<double>").alias("x")).where(
        "id is not null and size(x) > 0 and forall(x, c -> c is not null and not isnan(c) and abs(c) < double('infinity'))"
    ).groupBy("id").agg(F.min("x").alias("x"))
    asked = cut(asked.withColumn("width", F.size("x")))
    n, width = asked.agg(F.count("*"), F.max("width")).first()
    kinds = "query_id long, vec_id long, score long" if scale else "query_id long, vec_id long, score double"
    out = spark.createDataFrame([], kinds)
    blocks = -(-n // block)
    for b in range(blocks):
        part = asked.where((F.col("width") == width) & (F.pmod(F.xxhash64("id"), F.lit(blocks)) == b)).select("id", "x").toArrow()
        ids = part.column(0).to_numpy()
        q = np.stack(part.column(1).to_numpy()).astype(np.float64) if len(ids) else np.empty((0, width))
        q = np.floor(scale * q) if scale else q
        shared = spark.sparkContext.broadcast((ids, q))
        out = out.unionByName(_block(rows, shared, k, width, scale, min(slices, width), kinds))
    ranked = Window.partitionBy("query_id").orderBy(F.col("score").desc(), "vec_id")
    return out.withColumn("rank", F.row_number().over(ranked).cast("int")).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def _block(rows: DataFrame, shared, k: int, width: int, scale: float | None, m: int, kinds: str) -> DataFrame:
    edges = np.linspace(0, width, m + 1).astype(int)
    step = 256  # queries at a time: bounds the score lists held at once

    def vectors_of(b: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray]:
        at, x = matrix(b.column(1), width, scale)
        return b.column(0).to_numpy()[at], x

    def lists(q: np.ndarray, own: np.ndarray, ids: np.ndarray, x: np.ndarray) -> list[np.ndarray]:
        """One array (queries, vectors) of partial scores for each slice; a query's own rows are out of reach."""
        parts = [q[:, a:z] @ x[:, a:z].T for a, z in zip(edges, edges[1:], strict=False)]
        parts[0][own[:, None] == ids[None, :]] = -np.inf
        return parts

    def slack(q: np.ndarray, x: np.ndarray) -> np.ndarray:
        """(queries, vectors) bounds of how far two sums of the same products may lie apart; none for whole numbers."""
        if scale:
            return np.zeros((len(q), 1))
        return 4 * width * 2.0**-53 * np.linalg.norm(q, axis=1)[:, None] * np.linalg.norm(x, axis=1)[None, :]

    def gather(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        qid, q = shared.value
        best = np.full((len(qid), k), -np.inf)
        for b in batches:
            ids, x = vectors_of(b)
            if not len(ids):
                continue
            for a in range(0, len(qid), step):
                parts = lists(q[a : a + step], qid[a : a + step], ids, x)
                top = np.concatenate([np.argpartition(-p, min(k, len(ids)) - 1, axis=1)[:, :k] for p in parts], axis=1)
                off = slack(q[a : a + step], x)
                total = sum(np.take_along_axis(p, top, axis=1) for p in parts) - (0.0 if scale else np.take_along_axis(off, top, axis=1))
                # an entry may lead several lists: it counts once
                order = np.argsort(top, axis=1)
                again = np.diff(np.take_along_axis(top, order, axis=1), axis=1, prepend=-1) == 0
                total = np.where(again, -np.inf, np.take_along_axis(total, order, axis=1))
                both = np.concatenate([best[a : a + step], total], axis=1)
                best[a : a + step] = -np.sort(-both, axis=1)[:, :k]
        at, _ = np.nonzero(best > -np.inf)
        yield pa.record_batch([pa.array(at.astype(np.int32)), pa.array(best[best > -np.inf])], names=["q", "total"])

    ranked = Window.partitionBy("q").orderBy(F.col("total").desc())
    reports = rows.mapInArrow(gather, "q int, total double").withColumn("r", F.row_number().over(ranked)).where(F.col("r") <= k)
    cutoffs = reports.groupBy("q").agg(F.count("*").alias("n"), F.min("total").alias("cutoff")).where(F.col("n") == k).toArrow()  # at most a row a query of the block
    cutoff = np.full(len(shared.value[0]), -np.inf)
    cutoff[cutoffs.column(0).to_numpy()] = cutoffs.column(2).to_numpy()
    known = rows.sparkSession.sparkContext.broadcast(cutoff)

    def collect(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        (qid, q), least = shared.value, known.value
        for b in batches:
            ids, x = vectors_of(b)
            if not len(ids):
                continue
            for a in range(0, len(qid), step):
                parts, low = lists(q[a : a + step], qid[a : a + step], ids, x), least[a : a + step, None]
                low = low - slack(q[a : a + step], x).max(axis=1, keepdims=True)
                threshold = low / m
                reach = [p >= threshold for p in parts]
                bound = sum(np.where(r, p, threshold) for r, p in zip(reach, parts, strict=True))
                i, j = np.nonzero(np.logical_or.reduce(reach) & (bound >= low) & (parts[0] > -np.inf))
                total = np.einsum("ij,ij->i", q[a + i], x[j])  # whole rows again: exact
                keep = total >= least[a + i]
                i, j, total = i[keep], j[keep], total[keep]
                # of equal totals in this batch the smallest ids suffice: k rows a query
                order = np.lexsort((ids[j], -total, i))
                i, j, total = i[order], j[order], total[order]
                first = np.searchsorted(i, i)
                keep = np.arange(len(i)) - first < k
                score = total[keep].astype(np.int64) if scale else total[keep]
                yield pa.record_batch([pa.array(qid[a + i[keep]]), pa.array(ids[j[keep]]), pa.array(score)], names=["query_id", "vec_id", "score"])

    return rows.mapInArrow(collect, kinds)
