"""The curriculum pipeline and its controls: score, rank, select, interleave. Each stage but the last ends in a narrow table
(ids, scales and scores), so no text is scored twice. The chunks of a sample are cut from their documents in the map that
feeds the one shuffle of tokens, by sample. Documents meet the narrow rows that ask for them by doc_id: Spark broadcasts
those where they are few, and deals texts (never tokens) where they are many."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..config import CurriculumConfig
from ..functions.expressions import domain, tokens
from ..operators.attention import Attention, LexicalAttention
from ..operators.chunks import chunk_fixed, starts, tokenize
from ..operators.ranks import aggregate_ranks, rank_scales, select_top
from ..operators.score import score_documents
from ..operators.synth import gathered, random_concat, sample_batches, weave
from ..sources.store import stored
from ..sources.tables import one_per_id


def chunk_scores(docs: DataFrame, cfg: CurriculumConfig, provider: Attention | None = None) -> DataFrame:
    """(chunk_id, k, lds_q) of documents with one row an id, a table."""
    return stored(score_documents(docs, cfg.length, cfg.ks, provider or LexicalAttention(cfg.beta), cfg.mode, alpha=cfg.alpha).select("chunk_id", "k", "lds_q"))


def final_scores(docs: DataFrame, cfg: CurriculumConfig, provider: Attention | None = None, method: str = "range") -> DataFrame:
    """(chunk_id, score, n_scales): summed ranks of every chunk."""
    return aggregate_ranks(rank_scales(chunk_scores(one_per_id(docs), cfg, provider), method, cfg.ties, cfg.order))


def kept_chunks(docs: DataFrame, cfg: CurriculumConfig, provider: Attention | None = None, scored: DataFrame | None = None) -> DataFrame:
    """The best share of the chunks by final score; scored: final_scores() that are there already."""
    return _best(stored(final_scores(docs, cfg, provider)) if scored is None else scored, cfg)


def _best(scored: DataFrame, cfg: CurriculumConfig) -> DataFrame:
    if cfg.order == "position":
        scored = scored.withColumn("score", -F.col("score"))
    return select_top(scored, cfg.share)


def chunk_ids(docs: DataFrame, cfg: CurriculumConfig) -> DataFrame:
    """(chunk_id): all chunks of documents with one row an id, without their tokens."""
    n = F.size(tokens(F.col("text")))
    long = docs.select("doc_id", n.alias("n")).where(F.col("n") >= cfg.length)
    at = long.select("doc_id", F.explode(starts(F.col("n"), cfg.length, cfg.mode)).alias("start"))
    return at.select(F.concat_ws(":", "doc_id", "start").alias("chunk_id"))


def build_curriculum(docs: DataFrame, cfg: CurriculumConfig, provider: Attention | None = None, filtered: bool = True, scored: DataFrame | None = None) -> DataFrame:
    """Samples (sample_id, strategy, n_docs, n_tokens, tokens, layout). filtered=False draws from all chunks. With a ratio
    docs need the column source, which gives the domain. Null doc_ids take no part; of rows that repeat one the smallest
    text stands; empty tables give no samples; other columns are ignored."""
    one = one_per_id(docs)
    if filtered and scored is None:
        scored = stored(aggregate_ranks(rank_scales(chunk_scores(one, cfg, provider), "range", cfg.ties, cfg.order)))
    kept = stored((_best(scored, cfg) if filtered else chunk_ids(one, cfg)).select("chunk_id"))
    if cfg.ratio:
        named = docs.groupBy(F.col("doc_id").cast("string").alias("doc")).agg(domain(F.min("source")).alias("domain"))
        kept = stored(kept.withColumn("doc", F.substring_index("chunk_id", ":", 1)).join(named, "doc").select("chunk_id", "domain"))
    batches = sample_batches(kept, cfg.n_docs, cfg.seed, ratio=cfg.ratio, distinct_docs=cfg.distinct_docs, unique=True)
    return weave(gathered(batches, one, cfg.length), cfg.mix, cfg.seed, parts=cfg.parts, blank=" ")


def ablation_grid(docs: DataFrame, cfg: CurriculumConfig) -> dict[tuple[bool, str], DataFrame]:
    """All eight cells {filtered or not} x {concat, ordered, mirrored, mixed}: each factor moves alone."""
    import dataclasses

    mixes = {"concat": {"concat": 1.0}, "ordered": {"ordered": 1.0}, "mirrored": {"mirrored": 1.0}, "mixed": cfg.mix}
    scored = stored(final_scores(docs, cfg))  # scored once for all cells
    return {(f, name): build_curriculum(docs, dataclasses.replace(cfg, mix=mix), filtered=f, scored=scored) for f in (True, False) for name, mix in mixes.items()}


def controls(docs: DataFrame, cfg: CurriculumConfig) -> dict[str, DataFrame]:
    """The printed controls beside the full method: chunks as they are, random concatenation, ordered without filter,
    filtered without mirroring. Each has tokens and n_tokens."""
    import dataclasses

    chunks = chunk_fixed(tokenize(one_per_id(docs)), cfg.length, cfg.mode)
    ordered = dataclasses.replace(cfg, mix={"ordered": 1.0})
    scored = stored(final_scores(docs, cfg))
    return {
        "base": chunks.select(F.xxhash64("chunk_id").alias("sample_id"), "tokens", "n_tokens"),
        "random_concat": random_concat(chunks, cfg.length * cfg.n_docs, cfg.seed),
        "ordered_unfiltered": build_curriculum(docs, ordered, filtered=False),
        "no_mirror": build_curriculum(docs, ordered, scored=scored),
        "full": build_curriculum(docs, cfg, scored=scored),
    }
