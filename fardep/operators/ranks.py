"""Stage 2: ranks for each distance scale, and their sum."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..sources.store import stored

TIES = ("min", "max", "avg", "dense", "ordinal")


PART, NTH = "__fd_part", "__fd_nth"


def laid_out(df: DataFrame, order: list[Column]) -> DataFrame:
    """df written in the total order of `order`, range-partitioned on all of it, so that equal leading values split as well
    as others; with the part (rising with the order) and the place in the part of each row. The number of parts follows
    the session's shuffle partitions. No task sees more than its range."""
    parted = df.repartitionByRange(*order).sortWithinPartitions(*order).withColumn(NTH, F.monotonically_increasing_id())
    return stored(parted.withColumn(PART, F.shiftright(NTH, 33)).withColumn(NTH, F.col(NTH).bitwiseAND(F.lit((1 << 33) - 1))))


def _before(laid: DataFrame, by: list[str], *sums: tuple[Column, str]) -> DataFrame:
    """For each part and group the sums over the group's rows in earlier parts, and the group's first place in the part. As
    many rows as parts and groups together, however many rows there are."""
    sizes = laid.groupBy(PART, *by).agg(F.min(NTH).alias("__fd_first"), *(F.sum(c).alias(name) for c, name in sums))
    earlier = Window.partitionBy(*(by or [F.lit(0)])).orderBy(PART).rowsBetween(Window.unboundedPreceding, -1)
    return sizes.select(PART, *by, "__fd_first", *(F.coalesce(F.sum(name).over(earlier), F.lit(0)).alias(name) for _, name in sums))


def positions(df: DataFrame, value: Column, then: list[str], descending: bool = False, by: list[str] | None = None, name: str = "position") -> DataFrame:
    """df with the row's number (from 1) in the order of value, then of the columns `then`, within each group of by. Rows are
    numbered in range partitions and the sizes of the parts before are added: only parts x groups numbers meet. Null values
    come first, or last if descending. Rows alike in value and `then` have any order among them. A column called `name` is
    replaced. An empty table gives none."""
    by = by or []
    rows = df.drop(name).withColumn("__fd_value", value)
    first = F.col("__fd_value").desc_nulls_last() if descending else F.col("__fd_value").asc_nulls_first()
    laid = laid_out(rows, [*(F.col(c) for c in by), first, *(F.col(c) for c in then)])
    offsets = _before(laid, by, (F.lit(1), "__fd_rows"))
    numbered = laid.join(F.broadcast(offsets), [PART, *by])  # parts x groups rows
    return numbered.select(*rows.drop("__fd_value").columns, (F.col(NTH) - F.col("__fd_first") + F.col("__fd_rows") + 1).cast("long").alias(name))


def running_sum(df: DataFrame, weight: str, value: Column, then: list[str], name: str) -> DataFrame:
    """df with the sum of `weight` over the rows before each row in the order of value and `then`: sums within range
    partitions, and those of the parts before."""
    rows = df.drop(name).withColumn("__fd_value", value)
    laid = laid_out(rows, [F.col("__fd_value"), *(F.col(c) for c in then)])
    offsets = _before(laid, [], (F.col(weight), "__fd_sum"))
    inside = Window.partitionBy(PART).orderBy(NTH).rowsBetween(Window.unboundedPreceding, -1)
    summed = laid.withColumn("__fd_in", F.coalesce(F.sum(weight).over(inside), F.lit(0))).join(F.broadcast(offsets), PART)
    return summed.select(*rows.drop("__fd_value").columns, (F.col("__fd_in") + F.col("__fd_sum")).alias(name))


def rank_scales(scores: DataFrame, method: str = "range", ties: str = "min", order: str = "points", value: str = "lds_q", by: str = "k", key: str = "chunk_id", normalize: bool = False) -> DataFrame:
    """scores (chunk_id, k, lds_q) -> (chunk_id, k, rnk). points: the lowest score has rank 1, so higher sums are better;
    position: the highest has rank 1. Null scores get no rank.

    window: one window a scale (a task a scale). histogram: ranks of distinct values, joined back, for heavy ties. range:
    distinct values in range partitions, so no task sees a whole scale (the form for large pools). All three are exact. Rows
    that repeat a key count each. Other columns are ignored.
    """
    rows = scores.where(F.col(value).isNotNull()).select(key, by, (F.col(value) if order == "points" else -F.col(value)).alias("_r"))
    if ties not in TIES or order not in ("points", "position"):
        raise ValueError(f"ties {ties!r}, order {order!r}")
    if ties == "ordinal":
        if method == "window":
            out = rows.withColumn("rnk", F.row_number().over(Window.partitionBy(by).orderBy("_r", key)).cast("long"))
        else:
            out = positions(rows, F.col("_r"), [key], by=[by], name="rnk")
        out = out.select(key, by, "rnk")
    elif method == "window":
        w = Window.partitionBy(by).orderBy("_r")
        same = Window.partitionBy(by, "_r")
        low = F.rank().over(w)
        rank = {"min": low, "max": low + F.count("*").over(same) - 1, "avg": low + (F.count("*").over(same) - 1) / 2, "dense": F.dense_rank().over(w)}[ties]
        out = rows.select(key, by, rank.cast("double" if ties == "avg" else "long").alias("rnk"))
    elif method in ("histogram", "range"):
        kinds = rows.groupBy(by, "_r").agg(F.count("*").alias("_m"))
        if method == "histogram":
            before = Window.partitionBy(by).orderBy("_r").rowsBetween(Window.unboundedPreceding, -1)
            kinds = kinds.withColumn("_low", F.coalesce(F.sum("_m").over(before), F.lit(0)) + 1).withColumn("_dense", F.row_number().over(Window.partitionBy(by).orderBy("_r")))
        else:
            kinds = _running(kinds, by)
        rank = {"min": F.col("_low"), "max": F.col("_low") + F.col("_m") - 1, "avg": F.col("_low") + (F.col("_m") - 1) / 2, "dense": F.col("_dense")}[ties]
        kinds = kinds.select(by, "_r", rank.cast("double" if ties == "avg" else "long").alias("rnk"))
        out = rows.join(kinds, [by, "_r"]).select(key, by, "rnk")
    else:
        raise ValueError(f"method {method!r}")
    if normalize:
        total = out.groupBy(by).agg(F.count("*").alias("_c"))
        out = out.join(F.broadcast(total), by).select(key, by, (F.col("rnk") / F.col("_c")).alias("rnk"))
    return out


def _running(kinds: DataFrame, by: str) -> DataFrame:
    """Distinct values (by, _r, _m) with the count of smaller rows plus one and the count of smaller values plus one."""
    laid = laid_out(kinds, [F.col(by), F.col("_r")])
    offsets = _before(laid, [by], (F.col("_m"), "__fd_rows"), (F.lit(1), "__fd_values"))
    inside = Window.partitionBy(PART, by).orderBy("_r").rowsBetween(Window.unboundedPreceding, -1)
    d = laid.withColumn("__fd_in", F.coalesce(F.sum("_m").over(inside), F.lit(0))).join(F.broadcast(offsets), [PART, by])
    return d.select(by, "_r", "_m", (F.col("__fd_rows") + F.col("__fd_in") + 1).alias("_low"), (F.col("__fd_values") + F.col(NTH) - F.col("__fd_first") + 1).alias("_dense"))


def sketch_grid(scores: DataFrame, cells: int = 1000, value: str = "lds_q", by: str = "k") -> dict:
    """{scale: (ascending cut points, rows)}: what a rank by sketch needs; cells + 1 numbers a scale."""
    shares = [i / cells for i in range(cells + 1)]
    rows = scores.groupBy(by).agg(F.percentile_approx(value, shares, 10 * cells).alias("cuts"), F.count(value).alias("n")).collect()
    return {r[by]: ([int(c) for c in r.cuts], int(r.n)) for r in rows if r.cuts}


def rank_by_grid(scores: DataFrame, grid: dict, value: str = "lds_q", by: str = "k", key: str = "chunk_id") -> DataFrame:
    """(chunk_id, k, rnk) by position in a grid of quantiles: one map, off by at most two cells and the sketch's error."""
    def rank(ks: pd.Series, values: pd.Series) -> pd.Series:
        out = np.full(len(ks), np.nan)
        for k, (cuts, n) in grid.items():
            mine = (ks == k).to_numpy() & values.notna().to_numpy()
            share = np.searchsorted(np.array(cuts[:-1]), values.to_numpy()[mine], side="left") / max(len(cuts) - 1, 1)
            out[mine] = np.clip(np.rint(share * (n - 1)) + 1, 1, n)
        return pd.Series(out)

    ranked = F.pandas_udf(rank, "double")
    return scores.where(F.col(value).isNotNull()).select(key, by, ranked(by, value).cast("long").alias("rnk"))


def aggregate_ranks(ranks: DataFrame, agg: str = "sum", weights: dict | None = None, key: str = "chunk_id", by: str = "k") -> DataFrame:
    """(chunk_id, score, n_scales): the consensus over scales. sum is the method's own; mean, median, min, max, weighted
    and reciprocal (sum of 1 / (60 + rank from the top)) are for comparison."""
    r = F.col("rnk")
    if agg == "weighted":
        w = F.create_map(*(F.lit(x) for kv in (weights or {}).items() for x in kv))
        score = F.sum(r * w[F.col(by)])
    elif agg == "reciprocal":
        top = ranks.groupBy(by).agg(F.max("rnk").alias("_top"))
        ranks = ranks.join(F.broadcast(top), by)
        score = F.sum(1.0 / (60 + F.col("_top") - r + 1))
    else:
        score = {"sum": F.sum, "mean": F.avg, "median": F.median, "min": F.min, "max": F.max}[agg](r)
    return ranks.groupBy(key).agg(score.alias("score"), F.count("*").alias("n_scales"))


def aggregate_scores(scores: DataFrame, agg: str = "sum", key: str = "chunk_id", by: str = "k", value: str = "lds_q") -> DataFrame:
    """(chunk_id, score, n_scales) from raw scores: their sum, or the sum of z-scores or of min-max scaled scores. What
    ranks are meant to replace."""
    v = F.col(value)
    if agg != "sum":
        if agg not in ("zscore", "minmax"):
            raise ValueError(f"agg {agg!r}")
        stats = scores.groupBy(by).agg(F.avg(v).alias("_a"), F.stddev_pop(v).alias("_s"), F.min(v).alias("_lo"), F.max(v).alias("_hi"))
        scores = scores.join(F.broadcast(stats), by)
        v = F.try_divide(v - F.col("_a"), F.col("_s")) if agg == "zscore" else F.try_divide(v - F.col("_lo"), F.col("_hi") - F.col("_lo"))
    return scores.where(F.col(value).isNotNull()).groupBy(key).agg(F.sum(v).alias("score"), F.count("*").alias("n_scales"))


def scale_agreement(ranks: DataFrame, key: str = "chunk_id", by: str = "k") -> DataFrame:
    """(k1, k2, spearman): rank correlation of every pair of scales."""
    a, b = ranks.select(key, F.col(by).alias("k1"), F.col("rnk").alias("r1")), ranks.select(key, F.col(by).alias("k2"), F.col("rnk").alias("r2"))
    return a.join(b, key).where("k1 < k2").groupBy("k1", "k2").agg(F.corr("r1", "r2").alias("spearman"))


def scale_dominance(scores: DataFrame, key: str = "chunk_id", by: str = "k", value: str = "lds_q") -> DataFrame:
    """(k, share): how much of the variance of the summed raw scores each scale accounts for, as covariance with the sum over
    the sum's variance; shares add up to one, and a share near one means that the scale decides the sum alone."""
    rows = scores.where(F.col(value).isNotNull()).select(key, by, F.col(value).cast("double").alias("v"))
    both = rows.join(rows.groupBy(key).agg(F.sum("v").alias("t")), key)
    return both.groupBy(by).agg(F.try_divide(F.covar_pop("v", "t"), F.var_pop("t")).alias("share"))


def select_top(scored: DataFrame, share: float = 0.5, method: str = "count", by: list[str] | None = None, key: str = "chunk_id") -> DataFrame:
    """The best share by score: exactly ceil(share x rows), ties by id (count), or all rows that reach the score of the last
    of them (threshold); within each group of by, if given. Null scores come last. Columns stay as they are."""
    if method not in ("count", "threshold"):
        raise ValueError(f"method {method!r}")
    by = by or []
    placed = positions(scored, F.col("score"), [key], descending=True, by=by, name="__fd_place")
    total = placed.groupBy(*by).agg(F.ceil(F.round(F.count("*") * F.lit(share), 9)).alias("__fd_most"))  # a row a group
    placed = placed.join(F.broadcast(total), by) if by else placed.crossJoin(F.broadcast(total))
    if method == "count":
        return placed.where(F.col("__fd_place") <= F.col("__fd_most")).select(*scored.columns)
    least = placed.where(F.col("__fd_place") == F.col("__fd_most")).select(*by, F.col("score").alias("__fd_least"))
    placed = placed.join(F.broadcast(least), by) if by else placed.crossJoin(F.broadcast(least))
    return placed.where(F.col("score") >= F.col("__fd_least")).select(*scored.columns)


def selection_sweep(scored: DataFrame, shares: tuple[float, ...], key: str = "chunk_id") -> DataFrame:
    """(share, n_kept, least_score, shared_with_half) for several shares from one ordering; shared_with_half is the part of
    the best half that the share keeps too."""
    placed = positions(scored.select(key, "score"), F.col("score"), [key], descending=True, name="__fd_place")
    n = placed.agg(F.count("*").alias("__fd_n"))  # one row
    asked = F.explode(F.array(*(F.lit(s) for s in shares))).alias("share")
    most = lambda share: F.ceil(F.round(F.col("__fd_n") * share, 9))
    cells = placed.crossJoin(F.broadcast(n)).select("__fd_place", "score", "__fd_n", asked).where(F.col("__fd_place") <= most(F.col("share")))
    half = F.sum(F.when(F.col("__fd_place") <= most(F.lit(0.5)), 1).otherwise(0)) / F.max(most(F.lit(0.5)))
    return cells.groupBy("share").agg(F.count("*").alias("n_kept"), F.min("score").alias("least_score"), half.alias("shared_with_half"))
