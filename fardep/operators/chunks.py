"""Stage 0: texts to tokens, tokens to contiguous chunks of one length."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.expressions import tokens

MODES = ("cover", "anchors3", "stride")


def tokenize(df: DataFrame, text: str = "text", kind: str | Callable[[str], list[str]] = "words", key: str = "doc_id") -> DataFrame:
    """(doc_id, tokens, n_tokens). A null text has no tokens. kind: a name of expressions.tokens, or a function from a text to
    its tokens, which runs in Arrow batches on the workers. A map."""
    if callable(kind):
        import pandas as pd

        made = F.pandas_udf(lambda texts: pd.Series([list(kind(t)) if t is not None else None for t in texts]), "array<string>")(F.col(text))
    else:
        made = tokens(F.col(text), kind)
    return df.select(F.col(key).alias("doc_id"), F.coalesce(made, F.array().cast("array<string>")).alias("tokens")).withColumn("n_tokens", F.size("tokens"))


def starts(n: Column, length: int, mode: str = "cover", stride: int | None = None) -> Column:
    """Array of chunk starts of a document of n >= length tokens. cover: evenly spread windows, the first at 0 and the
    last at the end, no token left out; anchors3: head, centre, tail; stride: every `stride` tokens, and the tail."""
    span = n - F.lit(length)
    if mode == "cover":
        m = F.ceil(n / F.lit(length)).cast("int")
        return F.transform(F.sequence(F.lit(0), m - 1), lambda c: F.when(m == 1, 0).otherwise(F.floor(c * span / F.greatest(m - 1, F.lit(1)))).cast("int"))
    if mode == "anchors3":
        return F.array_distinct(F.array(F.lit(0), F.floor(span / 2).cast("int"), span))
    if mode == "stride":
        return F.array_distinct(F.concat(F.sequence(F.lit(0), span, F.lit(stride or length)), F.array(span)))
    raise ValueError(f"mode {mode!r} is none of {MODES}")


def chunk_fixed(docs: DataFrame, length: int, mode: str = "cover", stride: int | None = None, short: str = "drop") -> DataFrame:
    """docs (doc_id, tokens, n_tokens) -> (chunk_id, doc_id, chunk_no, start, n_tokens, tokens). Documents shorter than a
    chunk: drop, keep as one short chunk, or pad with empty tokens. Ids come from the place in the document, so a task that
    runs again makes the same rows. A null doc_id takes no part; rows that repeat one give chunks of equal ids (see
    sources.tables.one_per_id). A map."""
    n = F.col("n_tokens")
    docs = docs.where("doc_id is not null")
    at = F.when(n >= length, starts(F.greatest(n, F.lit(length)), length, mode, stride))
    if short == "drop":
        docs = docs.where(n >= length)
    elif short in ("keep", "pad"):
        docs = docs.where(n > 0)
        at = F.coalesce(at, F.array(F.lit(0)))
    else:
        raise ValueError(f"short {short!r} is none of drop, keep, pad")
    def part(start: Column) -> Column:
        cells = F.slice("tokens", start + 1, F.lit(length))
        return F.concat(cells, F.array_repeat(F.lit(""), F.greatest(F.lit(length) - F.size(cells), F.lit(0)))) if short == "pad" else cells

    # a row of the generator holds its own tokens alone: with all of its document's, long texts would be copied once a chunk
    cut = docs.select("doc_id", F.posexplode(F.transform(at, lambda s: F.struct(s.alias("start"), part(s).alias("tokens")))).alias("chunk_no", "x"))
    return cut.select(
        F.concat_ws(":", "doc_id", "x.start").alias("chunk_id"), "doc_id", "chunk_no", "x.start", F.size("x.tokens").alias("n_tokens"), "x.tokens",
    )


def chunk_report(docs: DataFrame, length: int, stride: int | None = None) -> DataFrame:
    """(mode, n_docs, n_chunks, covered, overlap, lost): what each way to cut keeps, repeats and loses. Works on lengths."""
    out = None
    for mode in MODES:
        at = F.when(F.col("n_tokens") >= length, starts(F.greatest("n_tokens", F.lit(length)), length, mode, stride)).otherwise(F.array().cast("array<int>"))
        gaps = F.transform(F.arrays_zip(F.slice(F.col("at"), 1, F.greatest(F.size("at") - 1, F.lit(0))).alias("a"), F.slice(F.col("at"), 2, F.greatest(F.size("at") - 1, F.lit(0))).alias("b")), lambda x: F.least(x["b"] - x["a"], F.lit(length)))
        covered = F.when(F.size("at") > 0, F.aggregate(gaps, F.lit(length), lambda s, x: s + x)).otherwise(0)
        one = docs.select("n_tokens", F.array_sort(at).alias("at")).select("n_tokens", F.size("at").alias("chunks"), covered.alias("covered"))
        one = one.agg(
            F.count("*").alias("n_docs"), F.coalesce(F.sum("chunks"), F.lit(0)).alias("n_chunks"), F.coalesce(F.sum("covered"), F.lit(0)).alias("covered"),
            F.coalesce(F.sum(F.col("chunks") * length - F.col("covered")), F.lit(0)).alias("overlap"), F.coalesce(F.sum(F.col("n_tokens") - F.col("covered")), F.lit(0)).alias("lost"),
        ).select(F.lit(mode).alias("mode"), "*")
        out = one if out is None else out.unionByName(one)
    return out


def build_vocab(docs: DataFrame, min_count: int = 1, max_size: int | None = None) -> DataFrame:
    """(token, n, id): ids by falling frequency, then by token, from 1 on; 0 is left for unknown tokens. One shuffle of
    distinct tokens; ids are positions in a range-partitioned order."""
    from .ranks import positions

    counts = docs.select(F.explode("tokens").alias("token")).groupBy("token").agg(F.count("*").alias("n")).where(F.col("n") >= min_count)
    numbered = positions(counts, F.col("n"), ["token"], descending=True, name="id")
    return numbered.where(F.col("id") <= max_size) if max_size else numbered


def encode(docs: DataFrame, vocab: DataFrame) -> DataFrame:
    """(doc_id, ids): token ids in order, 0 for unknown tokens. Joins distinct tokens, so nothing has to fit in memory."""
    placed = docs.select("doc_id", F.posexplode("tokens").alias("pos", "token"))
    found = placed.join(vocab.select("token", "id"), "token", "left").select("doc_id", "pos", F.coalesce("id", F.lit(0)).cast("long").alias("id"))
    return found.groupBy("doc_id").agg(F.transform(F.array_sort(F.collect_list(F.struct("pos", "id"))), lambda x: x["id"]).alias("ids"))
