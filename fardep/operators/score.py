"""Stage 1: the dependency score of a chunk at a distance k: mean less alpha times variance of the attention from late to
early tokens more than k apart."""

from __future__ import annotations

import functools
import re
from collections.abc import Iterator
from hashlib import md5

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.expressions import far_pairs, quantised
from .attention import Attention, LexicalAttention

STATS = "n_pairs long, attn_mean double, attn_var double"
BLANKS = re.compile("[ \t\n\r]+")
#: Bytes that are hashed at a time, and the odd number whose powers weigh them.
PIECE, BASE = 1 << 19, 0xD1342543DE82EF95
BLANK = np.isin(np.arange(256), [9, 10, 13, 32])


@functools.cache
def _powers() -> tuple[np.ndarray, np.ndarray]:
    """BASE to the power of 0, 1, 2, ... and of 0, -1, -2, ..., modulo 2^64."""
    return tuple(np.cumprod(np.concatenate([np.ones(1, np.uint64), np.full(PIECE, b, np.uint64)])) for b in (BASE, pow(BASE, -1, 1 << 64)))


def word_codes(text: bytes) -> np.ndarray:
    """A 64-bit number for each word of a text (between blanks, tabs and line ends), equal for equal words: polynomials from
    running sums over bytes, so that no word becomes an object."""
    power, inverse = _powers()
    out, at = [np.empty(0, np.uint64)], 0
    while at < len(text):
        raw = np.frombuffer(text, np.uint8, min(PIECE, len(text) - at), at)
        if at + len(raw) < len(text):  # a piece ends where a word does
            blanks = np.flatnonzero(BLANK[raw])
            if not len(blanks):  # a word that is longer than a piece
                end = next((i for i in range(at + len(raw), len(text)) if BLANK[text[i]]), len(text))
                out.append(np.array([int(md5(text[at:end]).hexdigest()[:16], 16)], np.uint64))
                at = end
                continue
            raw = raw[: int(blanks[-1]) + 1]
        blank = np.concatenate([[True], BLANK[raw], [True]])
        edge = np.flatnonzero(blank[1:] != blank[:-1])
        total = np.concatenate([np.zeros(1, np.uint64), np.cumsum((raw.astype(np.uint64) + np.uint64(1)) * power[: len(raw)], dtype=np.uint64)])
        h = (total[edge[1::2]] - total[edge[::2]]) * inverse[edge[::2]]
        out.append((h ^ (h >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9))
        at += len(raw)
    return np.concatenate(out)


def with_lds(stats: DataFrame, alpha: float | Column = 1.0, var: str = "population", missing: str = "null") -> DataFrame:
    """Adds lds and lds_q to (n_pairs, attn_mean, attn_var): no scoring again for another alpha or kind of variance.
    missing: what no far pair gives: skip drops the row, worst ranks it below all, null keeps a null score, error stops the
    query that reads it."""
    if missing not in ("null", "skip", "worst", "error"):
        raise ValueError(f"missing {missing!r}")
    v = F.col("attn_var")
    if var == "sample":
        v = v * F.try_divide(F.col("n_pairs"), F.col("n_pairs") - 1)
    elif var != "population":
        raise ValueError(f"var {var!r}")
    out = stats.withColumn("lds", F.col("attn_mean") - alpha * v)
    out = out.withColumn("lds_q", quantised(F.col("lds")))
    if missing == "skip":
        return out.where("lds is not null")
    if missing == "error":
        return out.withColumn("lds", F.when(F.col("lds").isNull(), F.raise_error(F.lit("a chunk has no pair farther apart than k"))).otherwise(F.col("lds")))
    if missing == "worst":
        return out.withColumn("lds_q", F.coalesce("lds_q", F.lit(-(2**62))))
    return out


def chunk_starts(n: int, length: int, mode: str = "cover", stride: int | None = None) -> list[int]:
    """operators.chunks.starts on the Python side."""
    span = n - length
    if span < 0:
        return []
    if mode == "cover":
        m = -(-n // length)
        return [0] if m == 1 else [c * span // (m - 1) for c in range(m)]
    if mode == "anchors3":
        return list(dict.fromkeys([0, span // 2, span]))
    return list(dict.fromkeys([*range(0, span + 1, stride or length), span]))


def _stats(far: tuple[np.ndarray, np.ndarray, np.ndarray]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    n, s1, s2 = far
    with np.errstate(invalid="ignore", divide="ignore"):
        mean = s1 / n
        return n.astype(np.int64), mean, np.maximum(s2 / n - mean * mean, 0.0)


def score_documents(docs: DataFrame, length: int, ks: tuple[int, ...], provider: Attention | None = None, mode: str = "cover", stride: int | None = None, alpha: float = 1.0, text: str = "text") -> DataFrame:
    """The form for large corpora: texts to scored chunks in one map, (chunk_id, doc_id, chunk_no, start, k, n_pairs,
    attn_mean, attn_var, lds, lds_q). Tokens are the words of functions.expressions.tokens; they never leave the worker, so
    nothing but narrow rows goes on, and nothing is shuffled. For plain lexical attention words are numbers throughout."""
    provider = provider or LexicalAttention()
    coded = type(provider) is LexicalAttention and provider.idf is None
    group = max(1, (500_000 if coded else 2_000_000) // (length * (1 if coded else len(ks))))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = ["chunk_id", "doc_id", "chunk_no", "start", "k", "n_pairs", "attn_mean", "attn_var"]
        for b in batches:
            held: list[tuple] = []

            def flush(held=held) -> pa.RecordBatch:
                n, mean, v = _stats(provider.far_codes(np.stack([h[3] for h in held]), ks) if coded else provider.far([h[3] for h in held], ks))
                m = len(ks)
                ids = np.repeat([h[0] for h in held], m)
                out = pa.record_batch([
                    pa.array([f"{h[0]}:{h[2]}" for h in held for _ in ks], pa.string()), pa.array(ids, pa.int64()), pa.array(np.repeat([h[1] for h in held], m), pa.int32()),
                    pa.array(np.repeat([h[2] for h in held], m), pa.int32()), pa.array(np.tile(ks, len(held)), pa.int32()), pa.array(n.ravel()),
                    pa.array(mean.ravel(), from_pandas=True), pa.array(v.ravel(), from_pandas=True),
                ], names=names)
                held.clear()
                return out

            for doc, t in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                if doc is None or not t:
                    continue
                words = word_codes(t) if coded else [w for w in BLANKS.split(t.decode()) if w]
                for no, at in enumerate(chunk_starts(len(words), length, mode, stride)):
                    held.append((doc, no, at, words[at : at + length]))
                    if len(held) >= group:
                        yield flush()
            if held:
                yield flush()

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.lower(text).cast("binary").alias("text"))
    stats = rows.mapInArrow(run, f"chunk_id string, doc_id long, chunk_no int, start int, k int, {STATS}")
    return with_lds(stats, alpha)


def score_chunks(chunks: DataFrame, ks: tuple[int, ...], provider: Attention | None = None, alpha: float = 1.0) -> DataFrame:
    """(chunk_id, k, n_pairs, attn_mean, attn_var[, attn_se], lds, lds_q) of chunks (chunk_id, tokens), by any provider; of one
    that samples, with the standard error of the mean. A map."""
    provider = provider or LexicalAttention()
    measured = getattr(provider, "measured", None)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            ids, tokens = b.column(0), b.column(1)
            for at in range(0, b.num_rows, 512):
                part = tokens.slice(at, 512).to_pylist()
                *far, errors = measured(part, ks) if measured else (*provider.far(part, ks), None)
                n, mean, v = _stats(tuple(far))
                yield pa.record_batch([
                    pa.array(np.repeat(np.array(ids.slice(at, 512).to_pylist(), object), len(ks)), pa.string()), pa.array(np.tile(ks, len(part)), pa.int32()), pa.array(n.ravel()),
                    pa.array(mean.ravel(), from_pandas=True), pa.array(v.ravel(), from_pandas=True), *([pa.array(errors.ravel(), from_pandas=True)] if measured else []),
                ], names=["chunk_id", "k", "n_pairs", "attn_mean", "attn_var", *(["attn_se"] if measured else [])])

    return with_lds(chunks.select("chunk_id", "tokens").mapInArrow(run, f"chunk_id string, k int, {STATS}" + (", attn_se double" if measured else "")), alpha)


def score_variants(chunks: DataFrame, ks: tuple[int, ...], providers: dict[str, Attention], alpha: float = 1.0) -> DataFrame:
    """score_chunks() by several providers in one pass over the chunks: (variant, chunk_id, k, n_pairs, ... lds_q). A map."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for at in range(0, b.num_rows, 512):
                ids, part = b.column(0).slice(at, 512), b.column(1).slice(at, 512).to_pylist()
                ids = ids.take(pa.array(np.repeat(np.arange(len(part)), len(ks))))
                for name, provider in providers.items():
                    n, mean, v = _stats(provider.far(part, ks))
                    yield pa.record_batch([
                        pa.array([name] * len(ids), pa.string()), ids, pa.array(np.tile(np.array(ks, np.int32), len(part))), pa.array(n.ravel()),
                        pa.array(mean.ravel(), from_pandas=True), pa.array(v.ravel(), from_pandas=True),
                    ], names=["variant", "chunk_id", "k", "n_pairs", "attn_mean", "attn_var"])

    return with_lds(chunks.select("chunk_id", "tokens").mapInArrow(run, f"variant string, chunk_id string, k int, {STATS}"), alpha)


def score_relational(chunks: DataFrame, ks: tuple[int, ...], beta: float = 4.0, alpha: float = 1.0, idf: DataFrame | None = None) -> DataFrame:
    """The lexical score with DataFrame operators alone: one row a token, one exchange by chunk. Occurrences up to a place,
    and those more than k before it, are counted by window frames."""
    rows = chunks.select("chunk_id", F.size("tokens").alias("n"), F.posexplode("tokens").alias("i", "token")).repartition("chunk_id")
    if idf is None:
        rows = rows.withColumn("w", F.lit(float(np.exp(beta))))
    else:
        rows = rows.join(idf.select("token", "idf"), "token", "left").withColumn("w", F.exp(beta * F.coalesce("idf", F.lit(1.0))))
    same = Window.partitionBy("chunk_id", "token").orderBy("i")
    upto = F.count("*").over(same.rangeBetween(Window.unboundedPreceding, 0))
    rows = rows.withColumn("z", (F.col("i") + 1 - upto) + upto * F.col("w"))
    for k in ks:
        rows = rows.withColumn(f"a{k}", F.count("*").over(same.rangeBetween(Window.unboundedPreceding, -(k + 1))))
    sums = []
    for k in ks:
        wide, hits = F.greatest(F.col("i") - k, F.lit(0)), F.col(f"a{k}")
        sums += [F.sum((hits * F.col("w") + wide - hits) / F.col("z")).alias(f"s{k}"), F.sum((hits * F.col("w") * F.col("w") + wide - hits) / (F.col("z") * F.col("z"))).alias(f"q{k}")]
    sums = rows.groupBy("chunk_id").agg(F.max("n").alias("n"), *sums)
    cells = F.explode(F.array(*(F.struct(F.lit(k).alias("k"), far_pairs(F.col("n"), k).alias("n_pairs"), F.col(f"s{k}").alias("s"), F.col(f"q{k}").alias("q")) for k in ks)))
    cells = sums.select("chunk_id", cells.alias("x")).select("chunk_id", "x.*")
    mean = F.try_divide("s", F.col("n_pairs").cast("double"))
    stats = cells.select("chunk_id", "k", "n_pairs", mean.alias("attn_mean"), F.greatest(F.try_divide("q", F.col("n_pairs").cast("double")) - mean * mean, F.lit(0.0)).alias("attn_var"))
    return with_lds(stats, alpha)


def matrices(chunks: DataFrame, provider: Attention | None = None, digits: int | None = None) -> DataFrame:
    """(chunk_id, i, j, m) with a row a chunk: the entries of its causal matrix as three lists of one length, rounded to
    `digits`. A map."""
    provider = provider or LexicalAttention()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            ids, tokens = b.column(0), b.column(1)
            for at in range(0, b.num_rows, 512):
                part = tokens.slice(at, 512).to_pylist()
                by_size: dict[int, list[int]] = {}
                for x, t in enumerate(part):
                    by_size.setdefault(len(t), []).append(x)
                order, sizes, lists = [], [0], ([np.empty(0, np.int32)], [np.empty(0, np.int32)], [np.empty(0)])
                for n, xs in by_size.items():
                    cells = np.tri(n, dtype=bool)
                    i, j = np.nonzero(cells)
                    order += xs
                    sizes += [len(i)] * len(xs)
                    for x, v in enumerate((np.tile(i.astype(np.int32), len(xs)), np.tile(j.astype(np.int32), len(xs)), provider.matrices([part[x] for x in xs])[:, cells].ravel())):
                        lists[x].append(v)
                i, j, m = (np.concatenate(v) for v in lists)
                edges, lists = np.cumsum(sizes).astype(np.int32), (i, j, m if digits is None else np.round(m, digits))
                yield pa.record_batch([ids.slice(at, 512).take(pa.array(order, pa.int64())), *(pa.ListArray.from_arrays(pa.array(edges), pa.array(v)) for v in lists)], names=["chunk_id", "i", "j", "m"])

    return chunks.select("chunk_id", "tokens").mapInArrow(run, "chunk_id string, i array<int>, j array<int>, m array<double>")


def precomputed_lds(attention: DataFrame, ks: tuple[int, ...], alpha: float = 1.0, direction: str = "later_to_earlier", var: str = "population", exclude_first_key: bool = False) -> DataFrame:
    """attention (chunk_id, i, j, m) -> scores. later_to_earlier: i - j > k; literal_upper: j - i > k, for matrices that
    aren't causal. exclude_first_key leaves out column 0, the sink. A row is an entry, and chunks are brought together by one
    shuffle of their sums; or i, j and m are lists and a row is a whole chunk (as matrices() gives), which is a map."""
    if direction not in ("later_to_earlier", "literal_upper"):
        raise ValueError(f"direction {direction!r}")
    if dict(attention.dtypes)["m"].startswith("array"):
        return with_lds(_listed_lds(attention, ks, direction, exclude_first_key), alpha, var)
    gap = F.col("i") - F.col("j") if direction == "later_to_earlier" else F.col("j") - F.col("i")
    taken = F.coalesce(F.col("j") > 0, F.lit(False)) if exclude_first_key else F.lit(True)
    sums = []
    for x, k in enumerate(ks):
        m, far = F.when(taken & (gap > k), F.col("m")), F.when(taken & (gap > k), 1)
        sums += [F.count(far).alias(f"n{x}"), F.avg(m).alias(f"a{x}"), F.var_pop(m).alias(f"v{x}")]
    cells = F.explode(F.array(*(F.struct(F.lit(k).alias("k"), F.col(f"n{x}").alias("n_pairs"), F.col(f"a{x}").alias("attn_mean"), F.col(f"v{x}").alias("attn_var")) for x, k in enumerate(ks))))
    return with_lds(attention.groupBy("chunk_id").agg(*sums).select("chunk_id", cells.alias("x")).select("chunk_id", "x.*"), alpha, var)


def _listed_lds(attention: DataFrame, ks: tuple[int, ...], direction: str, exclude_first_key: bool) -> DataFrame:
    """(chunk_id, k, n_pairs, attn_mean, attn_var) of rows that hold a chunk's entries as lists."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            i, j, m = (b.column(x).flatten().to_numpy(zero_copy_only=False) for x in (1, 2, 3))
            size = np.diff(b.column(1).offsets.to_numpy()).astype(np.int64)
            row = np.repeat(np.arange(b.num_rows), size)
            gap = i - j if direction == "later_to_earlier" else j - i
            n, mean, v = (np.zeros((b.num_rows, len(ks))) for _ in range(3))
            for x, k in enumerate(ks):
                far = (gap > k) & (j > 0) if exclude_first_key else gap > k
                r, value = row[far], m[far]
                n[:, x] = np.bincount(r, minlength=b.num_rows)
                with np.errstate(invalid="ignore", divide="ignore"):
                    mean[:, x] = np.bincount(r, value, b.num_rows) / n[:, x]
                    v[:, x] = np.bincount(r, (value - mean[r, x]) ** 2, b.num_rows) / n[:, x]
            ids = b.column(0).take(pa.array(np.repeat(np.arange(b.num_rows), len(ks))))
            yield pa.record_batch([ids, pa.array(np.tile(np.array(ks, np.int32), b.num_rows)), pa.array(n.astype(np.int64).ravel()), pa.array(mean.ravel(), from_pandas=True), pa.array(v.ravel(), from_pandas=True)], names=["chunk_id", "k", "n_pairs", "attn_mean", "attn_var"])

    return attention.select("chunk_id", "i", "j", "m").mapInArrow(run, f"chunk_id string, k int, {STATS}")


def distance_profile(chunks: DataFrame, provider: Attention | None = None) -> DataFrame:
    """(chunk_id, dist, n, s1, s2): entries of the matrix by distance, their sum and sum of squares."""
    provider = provider or LexicalAttention()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for at in range(0, b.num_rows, 256):
                ids, parts = b.column(0).slice(at, 256).to_pylist(), b.column(1).slice(at, 256).to_pylist()
                got = [provider.profile(t) for t in parts]
                sizes = [len(t) for t in parts]
                if sum(sizes):
                    dist = np.concatenate([np.arange(n, dtype=np.int32) for n in sizes])
                    yield pa.record_batch([pa.array(np.repeat(np.array(ids, object), sizes), pa.string()), pa.array(dist), pa.array(np.concatenate([g[0] for g in got]).astype(np.int64)), *(pa.array(np.concatenate([g[x] for g in got])) for x in (1, 2))], names=["chunk_id", "dist", "n", "s1", "s2"])

    return chunks.select("chunk_id", "tokens").mapInArrow(run, "chunk_id string, dist int, n long, s1 double, s2 double")


def lds_from_profile(profile: DataFrame, ks: tuple[int, ...], alpha: float = 1.0) -> DataFrame:
    """Scores for any ks from a profile, by sums over the distances above k."""
    far = profile.select("*", F.explode(F.array(*(F.lit(k) for k in ks))).alias("k"))
    beyond = F.col("dist") > F.col("k")
    sums = far.groupBy("chunk_id", "k").agg(*(F.sum(F.when(beyond, F.col(c)).otherwise(0)).alias(c) for c in ("n", "s1", "s2")))
    mean = F.try_divide("s1", F.col("n").cast("double"))
    return with_lds(sums.select("chunk_id", "k", F.col("n").alias("n_pairs"), mean.alias("attn_mean"), F.greatest(F.try_divide("s2", F.col("n").cast("double")) - mean * mean, F.lit(0.0)).alias("attn_var")), alpha)


def cascade(docs: DataFrame, length: int, ks: tuple[int, ...], costly: Attention, keep: float = 0.7) -> DataFrame:
    """A cheap lexical score first, the costly provider only for the best share of chunks: (chunk_id, k, ... lds_q)."""
    from .chunks import chunk_fixed, tokenize
    from .ranks import aggregate_ranks, rank_scales, select_top

    cheap = aggregate_ranks(rank_scales(score_documents(docs, length, ks)))
    best = select_top(cheap, keep).select("chunk_id")
    return score_chunks(chunk_fixed(tokenize(docs), length).join(best, "chunk_id", "left_semi"), ks, costly)


def sink_share(chunks: DataFrame, provider: Attention | None = None) -> DataFrame:
    """(chunk_id, sink_share): the mean attention that the first token receives."""
    provider = provider or LexicalAttention()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            got = [float(np.mean([provider.rows(t, a, min(len(t), a + 256))[:, 0].mean() for a in range(0, len(t), 256)])) if len(t) % 256 == 0 or len(t) < 256 else float(provider.matrix(t)[:, 0].mean()) for t in b.column(1).to_pylist()]
            yield pa.record_batch([b.column(0), pa.array(got, pa.float64())], names=["chunk_id", "sink_share"])

    return chunks.select("chunk_id", "tokens").mapInArrow(run, "chunk_id string, sink_share double")
