"""Column expressions that the operators share. All run inside the JVM."""

from __future__ import annotations

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F

TOKEN_KINDS = ("words", "wordpunct", "chars", "bytes")


def tokens(text: Column, kind: str = "words") -> Column:
    """Array of tokens of a text (null: null). words: lower case, between blanks, tabs and line ends; wordpunct: runs of
    letters and digits or single other signs; chars: code points; bytes: two hexadecimal digits a byte."""
    if kind == "words":
        return F.filter(F.split(F.lower(text), "[ \t\n\r]+"), lambda x: x != "")
    if kind == "wordpunct":
        return F.regexp_extract_all(F.lower(text), F.lit(r"[\p{L}\p{N}]+|[^\p{L}\p{N}\s]"), F.lit(0))
    if kind == "chars":
        return F.filter(F.split(text, ""), lambda x: x != "")
    if kind == "bytes":
        return F.regexp_extract_all(F.lower(F.hex(F.encode(text, "UTF-8"))), F.lit(".."), F.lit(0))
    raise ValueError(f"token kind {kind!r} is none of {TOKEN_KINDS}")


def fraction(key: Column) -> Column:
    """A number in [0, 1) from the first 32 bits of an md5, the same in any engine."""
    return F.conv(F.substring(F.md5(key), 1, 8), 16, 10).cast("double") / 2.0**32


def hash_order(key: Column, seed: int) -> Column:
    return F.md5(F.concat(F.lit(f"{seed}:"), key.cast("string")))


def held_out(text: Column, share: float = 0.1) -> Column:
    """By a hash of the text, so that exact copies stay on one side."""
    return fraction(F.concat(F.lit("holdout:"), text)) < share


def domain(source: Column) -> Column:
    """Two domains by the parity of the number at the end of the source."""
    return F.when(F.regexp_extract(source, "(\\d+)$", 1).try_cast("int") % 2 == 0, "A").otherwise("B")


def quantised(lds: Column) -> Column:
    """Scores as whole numbers of 1e-10: ranks then don't hang on the order of a sum, and copies tie."""
    return F.round(lds * 1e10).cast("long")


def far_pairs(length: Column | int, k: Column | int) -> Column:
    """Pairs of a causal matrix whose positions differ by more than k."""
    n, k = (x if isinstance(x, Column) else F.lit(x) for x in (length, k))
    return F.when(n - k > 1, ((n - k - 1) * (n - k) / 2).cast("long")).otherwise(F.lit(0).cast("long"))


def moments():
    """A grouped aggregate (count, mean, sum of squared deviations) in Arrow batches, for use beside the built-in ones."""
    import pandas as pd

    def run(v: pd.Series) -> list:
        v = v.dropna()
        return [float(len(v)), float(v.mean()), float(((v - v.mean()) ** 2).sum())] if len(v) else [0.0, 0.0, 0.0]

    run.__annotations__ = {"v": pd.Series, "return": list}
    return F.pandas_udf(run, "array<double>", F.PandasUDFType.GROUPED_AGG)


def register(spark: SparkSession) -> None:
    """The same functions for SQL users, as SQL expressions that Catalyst inlines."""
    spark.sql(r"CREATE OR REPLACE TEMPORARY FUNCTION fd_tokens(t STRING) RETURNS ARRAY<STRING> RETURN filter(split(lower(t), '[ \\t\\n\\r]+'), x -> x <> '')")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION fd_halves(a ARRAY<STRING>) RETURNS ARRAY<ARRAY<STRING>> RETURN array(slice(a, 1, size(a) div 2), slice(a, size(a) div 2 + 1, size(a)))")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION fd_gap(l ARRAY<STRUCT<chunk_id: STRING, slot: INT, half: INT, begin: INT, len: INT>>, s INT) RETURNS INT RETURN element_at(transform(filter(l, x -> x.slot = s AND x.half = 2), x -> x.begin), 1) - element_at(transform(filter(l, x -> x.slot = s AND x.half = 1), x -> x.begin + x.len), 1)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION fd_fraction(s STRING) RETURNS DOUBLE RETURN cast(conv(substring(md5(s), 1, 8), 16, 10) AS DOUBLE) / 4294967296.0D")
