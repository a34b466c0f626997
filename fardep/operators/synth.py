"""Stage 3: batches of kept chunks, their halves, and long samples in ordered or mirrored interleaving."""

from __future__ import annotations

import re

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.expressions import fraction, hash_order, tokens
from ..sources.store import stored
from .ranks import positions, running_sum

STRATEGIES = ("ordered", "mirrored", "concat")


def hash_positions(df: DataFrame, seed: int, key: str = "chunk_id", by: list[str] | None = None, name: str = "r") -> DataFrame:
    """Numbers from 0 in the order of md5(seed:key), then key."""
    return positions(df, hash_order(F.col(key), seed), [key], by=by, name=name).withColumn(name, F.col(name) - 1)


def sample_batches(kept: DataFrame, n_docs: int = 8, seed: int = 42, remainder: str = "drop", replacement: bool = False, epochs: int = 1, ratio: dict[str, int] | None = None, distinct_docs: bool = False, unique: bool = False) -> DataFrame:
    """kept (chunk_id[, domain]) -> (batch_id, slot, chunk_id): consecutive groups of n_docs in hash order. With replacement
    each chunk is drawn once an epoch, each epoch in its own order. ratio: chunks of a batch from each domain, by parts.
    distinct_docs: no two chunks of a document in a batch (unless it has more chunks than there are batches): chunks in the
    hash order of documents are dealt to the batches in turn; the rest that fills no batch is left out. A null chunk_id
    takes no part; one that repeats is one chunk (unique: none does, which spares a shuffle of ids). An empty pool gives no
    batches."""
    kept = kept.where("chunk_id is not null")
    kept = kept if unique else kept.dropDuplicates(["chunk_id"])
    if replacement:
        ids = kept.select("chunk_id", F.explode(F.sequence(F.lit(1), F.lit(epochs))).alias("_e")).withColumn("_draw", F.concat_ws("#", "chunk_id", "_e"))
        numbered = hash_positions(ids, seed, key="_draw")
    elif ratio:
        parts = sum(ratio.values())
        if n_docs % parts:
            raise ValueError(f"n_docs {n_docs} is no multiple of the ratio's {parts} parts")
        mine, first, at = {}, {}, 0
        for name, share in sorted(ratio.items()):
            mine[name], first[name], at = share * n_docs // parts, at, at + share * n_docs // parts
        of = lambda d: F.element_at(F.create_map(*(F.lit(x) for kv in d.items() for x in kv)), F.col("domain"))
        numbered = hash_positions(kept.where(F.col("domain").isin(*ratio)).select("chunk_id", "domain"), seed, by=["domain"])
        numbered = stored(numbered.select("chunk_id", F.floor(F.col("r") / of(mine)).alias("batch_id"), (F.col("r") % of(mine) + 1 + of(first)).cast("int").alias("slot")))
        full = numbered.groupBy("batch_id").agg(F.count("*").alias("_c"))
        return numbered.join(full.where(F.col("_c") == n_docs) if remainder == "drop" else full, "batch_id").select("batch_id", "slot", "chunk_id")
    elif distinct_docs:
        numbered = positions(kept.select("chunk_id"), hash_order(F.substring_index("chunk_id", ":", 1), seed), ["chunk_id"], name="r")
        whole = numbered.agg(F.floor(F.count("*") / n_docs).alias("_w"))  # one row
        dealt = numbered.crossJoin(F.broadcast(whole)).where(F.col("r") <= F.col("_w") * n_docs)
        return dealt.select(F.pmod(F.col("r") - 1, F.col("_w")).alias("batch_id"), (F.floor((F.col("r") - 1) / F.col("_w")) + 1).cast("int").alias("slot"), "chunk_id")
    else:
        numbered = hash_positions(kept.select("chunk_id"), seed)
    out = numbered.select(F.floor(F.col("r") / n_docs).alias("batch_id"), (F.col("r") % n_docs + 1).cast("int").alias("slot"), "chunk_id")
    if remainder == "keep":
        return out
    whole = numbered.agg(F.floor(F.count("*") / n_docs).alias("_w"))  # one row
    return out.crossJoin(F.broadcast(whole)).where(F.col("batch_id") < F.col("_w")).drop("_w")


def local_batches(chunks: DataFrame, n_docs: int = 8) -> DataFrame:
    """Batches of neighbours within a partition: no shuffle of ids or tokens. Right where files are in hash order already."""
    import pyarrow as pa
    from pyspark import TaskContext

    def run(batches):
        n = 0
        task = TaskContext.get()
        base = (task.partitionId() if task else 0) << 32
        for b in batches:
            at = range(n, n + b.num_rows)
            n += b.num_rows
            yield pa.record_batch([pa.array([base + x // n_docs for x in at], pa.int64()), pa.array([x % n_docs + 1 for x in at], pa.int32()), b.column(0)], names=["batch_id", "slot", "chunk_id"])

    return chunks.select("chunk_id").mapInArrow(run, "batch_id long, slot int, chunk_id string")


def halves(tokens: Column, larger: str = "second", parts: int = 2) -> Column:
    """Array of (part, tokens): two halves, the first the shorter unless larger='first'; or parts nearly equal parts."""
    n = F.size(tokens)
    edge = (lambda p: F.floor(n * p / parts)) if larger == "second" else (lambda p: F.ceil(n * p / parts))
    return F.array(*(F.struct(F.lit(p + 1).alias("part"), F.slice(tokens, (edge(p) + 1).cast("int"), (edge(p + 1) - edge(p)).cast("int")).alias("tokens")) for p in range(parts)))


def choose_strategy(batch_id: Column, mix: dict[str, float], seed: int = 42) -> Column:
    """A strategy by a hash of the batch, with the given weights (in the order of names)."""
    total, run, out = sum(mix.values()), 0.0, None
    u = fraction(F.concat(F.lit(f"mix:{seed}:"), batch_id.cast("string")))
    names = [n for n in sorted(mix) if mix[n] > 0]
    for name in names[:-1]:
        run += mix[name] / total
        out = F.when(u < run, name) if out is None else out.when(u < run, name)
    return F.lit(names[-1]) if out is None else out.otherwise(names[-1])


def place(strategy: Column, part: Column, slot: Column) -> Column:
    """Where a part goes. ordered: all first parts by slot, then all second parts by slot; mirrored: even parts by falling
    slot, so second halves meet the first halves in reverse order of documents (never of tokens); concat: whole documents."""
    mirrored = F.when(part % 2 == 0, -slot).otherwise(slot)
    return F.when(strategy == "concat", F.struct(slot.alias("a"), part.alias("b"))).when(strategy == "mirrored", F.struct(part.alias("a"), mirrored.alias("b"))).otherwise(F.struct(part.alias("a"), slot.alias("b")))


def interleave(batches: DataFrame, chunks: DataFrame, mix: dict[str, float] | str = "mirrored", seed: int = 42, larger: str = "second", parts: int = 2, separator: str | None = None) -> DataFrame:
    """batches (batch_id, slot, chunk_id), chunks (chunk_id, tokens) -> (sample_id, strategy, n_docs, n_tokens, tokens,
    layout). layout lists (chunk_id, slot, half, begin, len) in the sample's order. Joins on chunk_id, so all chunks are
    dealt by it: of texts, gathered() and weave() do without. Of chunks that repeat an id, the one with the smaller hash of
    its tokens counts."""
    return weave(batches.join(chunks.select("chunk_id", "tokens"), "chunk_id"), mix, seed, larger, parts, separator)


def gathered(batches: DataFrame, docs: DataFrame, length: int, kind: str = "words") -> DataFrame:
    """batches (batch_id, slot, chunk_id), docs (doc_id, text), one row an id -> batches with the chunks' tokens. The chunks
    asked for meet their document in one narrow row, so documents without any fall out before they are tokenised, and
    chunks are cut in the map that feeds the shuffle by batch: no token is dealt on the way there."""
    at = F.split("chunk_id", ":")
    asked = batches.select(at[0].cast("long").alias("doc_id"), F.struct("batch_id", "slot", "chunk_id", at[1].cast("int").alias("start")).alias("x")).groupBy("doc_id").agg(F.collect_list("x").alias("asked"))
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").join(asked, "doc_id").select(tokens(F.col("text"), kind).alias("t"), "asked")
    return rows.select("t", F.explode("asked").alias("x")).select("x.batch_id", "x.slot", "x.chunk_id", F.slice("t", F.col("x.start") + 1, F.lit(length)).alias("tokens"))


def weave(picked: DataFrame, mix: dict[str, float] | str = "mirrored", seed: int = 42, larger: str = "second", parts: int = 2, separator: str | None = None, blank: str | None = None) -> DataFrame:
    """picked (batch_id, slot, chunk_id, tokens) -> samples as by interleave(). One shuffle, by batch; a group is one sample,
    so its size is the target length. blank: a string that no token holds; pieces then go through the shuffle as one string
    each, less than half the bytes of arrays."""
    mix = {mix: 1.0} if isinstance(mix, str) else mix
    cut = picked.select("batch_id", "slot", "chunk_id", F.xxhash64("tokens").alias("hash"), F.explode(halves(F.col("tokens"), larger, parts)).alias("h"))
    strategy = choose_strategy(F.col("batch_id"), mix, seed)
    body = F.col("h.tokens") if blank is None else F.array_join("h.tokens", blank)
    cut = cut.select("batch_id", F.struct(place(strategy, F.col("h.part"), F.col("slot")).alias("at"), "hash", "chunk_id", "slot", F.col("h.part").alias("half"), F.size("h.tokens").alias("n"), body.alias("tokens")).alias("p"))
    got = cut.groupBy("batch_id").agg(F.sort_array(F.collect_list("p")).alias("ps"))
    got = got.withColumn("ps", F.filter("ps", lambda x, i: (i == 0) | (x["at"] != F.get("ps", i - 1)["at"])))  # one chunk a slot
    extra = 0 if separator is None else 1
    sizes = F.transform("ps", lambda x: x["n"] + extra)
    layout = F.transform("ps", lambda x, i: F.struct(
        x["chunk_id"].alias("chunk_id"), x["slot"].alias("slot"), x["half"].alias("half"), F.aggregate(F.slice(F.col("sizes"), F.lit(1), i), F.lit(0), lambda s, y: s + y).alias("begin"), x["n"].alias("len"),
    ))
    if blank is None:
        joined = F.flatten(F.transform("ps", (lambda x: x["tokens"]) if separator is None else (lambda x: F.concat(x["tokens"], F.array(F.lit(separator))))))
    else:
        full = F.filter(F.transform("ps", (lambda x: x["tokens"]) if separator is None else (lambda x: F.when(x["n"] == 0, separator).otherwise(F.concat(x["tokens"], F.lit(blank + separator))))), lambda x: x != "")
        joined = F.when(F.size(full) == 0, F.array().cast("array<string>")).otherwise(F.split(F.array_join(full, blank), F.lit(re.escape(blank)), -1))
    return got.withColumn("sizes", sizes).select(
        F.col("batch_id").alias("sample_id"), choose_strategy(F.col("batch_id"), mix, seed).alias("strategy"), F.size(F.array_distinct(F.transform("ps", lambda x: x["slot"]))).alias("n_docs"),
        F.aggregate("sizes", F.lit(0), lambda s, y: s + y).alias("n_tokens"), joined.alias("tokens"), layout.alias("layout"),
    )


def layout_report(samples: DataFrame) -> DataFrame:
    """(sample_id, strategy, slot, gap): tokens between a document's two halves. Reads the layout alone."""
    at = samples.select("sample_id", "strategy", F.explode("layout").alias("x")).select("sample_id", "strategy", "x.*")
    ends = at.groupBy("sample_id", "strategy", "slot").agg(F.min(F.when(F.col("half") == 1, F.col("begin") + F.col("len"))).alias("_end"), F.min(F.when(F.col("half") == 2, F.col("begin"))).alias("_begin"))
    return ends.select("sample_id", "strategy", "slot", (F.col("_begin") - F.col("_end")).alias("gap"))


def order_samples(samples: DataFrame, by: str = "hash", seed: int = 42, scores: DataFrame | None = None) -> DataFrame:
    """samples with the column emitted (from 1): the order of training: shuffled by hash, blocks of strategies, or rising or
    falling mean final score of the chunks (scores: chunk_id, score). Ids alone are put in order; samples are read twice,
    so they should be a table."""
    if by == "hash":
        placed = hash_positions(samples.select("sample_id"), seed, key="sample_id", name="emitted").withColumn("emitted", F.col("emitted") + 1)
    elif by == "strategy":
        block = F.when(F.col("strategy") == "concat", 0).when(F.col("strategy") == "mirrored", 1).otherwise(2)
        placed = positions(samples.select("sample_id", "strategy"), block, ["sample_id"], name="emitted").drop("strategy")
    else:
        chunks = samples.select("sample_id", F.explode(F.array_distinct(F.transform("layout", lambda x: x["chunk_id"]))).alias("chunk_id"))
        mean = chunks.join(scores.select("chunk_id", "score"), "chunk_id").groupBy("sample_id").agg(F.avg("score").alias("mean_score"))
        placed = positions(mean, F.col("mean_score"), ["sample_id"], descending=by == "score_falling", name="emitted")
    return samples.drop("emitted").join(placed, "sample_id")


def within_budget(samples: DataFrame, tokens: int, seed: int = 42) -> DataFrame:
    """The samples in hash order whose running token sum stays within the budget; a larger budget gives a superset. Ids and
    sizes alone are put in order; samples are read twice, so they should be a table."""
    placed = running_sum(samples.select("sample_id", "n_tokens"), "n_tokens", hash_order(F.col("sample_id"), seed), ["sample_id"], "__fd_sum_before")
    inside = placed.where(F.col("__fd_sum_before") + F.col("n_tokens") <= tokens).select("sample_id")
    return samples.join(inside, "sample_id", "left_semi")


def restore(samples: DataFrame) -> DataFrame:
    """(chunk_id, tokens) rebuilt from samples and their layouts: interleaving loses nothing."""
    parts = samples.select("tokens", F.explode("layout").alias("x")).select("x.chunk_id", F.struct("x.half", F.slice("tokens", F.col("x.begin") + 1, F.col("x.len")).alias("t")).alias("p"))
    return parts.groupBy("chunk_id").agg(F.flatten(F.transform(F.sort_array(F.collect_list("p")), lambda p: p["t"])).alias("tokens"))


def random_concat(chunks: DataFrame, target_tokens: int, seed: int = 42, pack: str = "fixed") -> DataFrame:
    """(sample_id, n_docs, n_tokens, tokens): short documents in random order joined to the target length. fixed: as many
    whole chunks as fill it; split: the stream is cut at every target_tokens; whole: greedily, a chunk that no longer fits
    begins the next sample (one that is longer than the target is a sample of its own), within runs of the random order.
    Ids and sizes alone are put in order; chunks are read twice, so they should be a table. An id that repeats is one
    chunk."""
    sizes = stored(chunks.where("chunk_id is not null").groupBy("chunk_id").agg(F.max(F.size("tokens")).alias("n")))
    if pack == "fixed":
        r = hash_positions(sizes, seed)
        most = r.agg(F.greatest(F.lit(1), F.floor(F.lit(target_tokens) / F.max("n"))).alias("per"), F.count("*").alias("all"))  # one row
        placed = r.crossJoin(F.broadcast(most)).where(F.col("r") < F.col("all") - F.col("all") % F.col("per"))
        placed = placed.select("chunk_id", F.col("r").alias("at"), F.floor(F.col("r") / F.col("per")).alias("sample_id"), F.lit(0).alias("begin"), F.col("n").alias("len"))
    elif pack == "split":
        r = running_sum(sizes.where("n > 0"), "n", hash_order(F.col("chunk_id"), seed), ["chunk_id"], "at")
        last = F.floor((F.col("at") + F.col("n") - 1) / target_tokens)
        cut = r.select("*", F.explode(F.sequence(F.floor(F.col("at") / target_tokens), last)).alias("sample_id"))
        begin = F.greatest(F.col("sample_id") * target_tokens - F.col("at"), F.lit(0))
        placed = cut.select("chunk_id", "at", "sample_id", begin.cast("int").alias("begin"), (F.least((F.col("sample_id") + 1) * target_tokens - F.col("at"), F.col("n")) - begin).cast("int").alias("len"))
    elif pack == "whole":
        placed = _greedy(hash_positions(sizes, seed), target_tokens)
    else:
        raise ValueError(f"pack {pack!r} is none of fixed, split, whole")
    texts = chunks.select("chunk_id", "tokens").join(placed, "chunk_id").select("sample_id", F.struct("at", "chunk_id", F.slice("tokens", F.col("begin") + 1, F.col("len")).alias("tokens")).alias("p"))
    got = texts.groupBy("sample_id").agg(F.sort_array(F.collect_list("p")).alias("p"))
    got = got.withColumn("p", F.filter("p", lambda x, i: (i == 0) | (x["at"] != F.get("p", i - 1)["at"])))
    joined = F.flatten(F.transform("p", lambda x: x["tokens"]))
    return got.select(F.col("sample_id").cast("long").alias("sample_id"), F.size("p").alias("n_docs"), F.size(joined).alias("n_tokens"), joined.alias("tokens"))


def _greedy(placed: DataFrame, target: int, run: int = 100_000) -> DataFrame:
    """placed (chunk_id, n, r) -> (chunk_id, at, sample_id, begin, len): next-fit in each run of `run` places, a task each."""
    import numpy as np
    import pyarrow as pa

    def fill(table: pa.Table) -> pa.Table:
        order = np.argsort(table.column("r").to_numpy())
        n, r = table.column("n").to_numpy()[order], table.column("r").to_numpy()[order]
        sample, full, out = -1, target + 1, np.empty(len(n), np.int64)
        for i, size in enumerate(n.tolist()):
            if full + size > target:
                sample, full = sample + 1, 0
            full += size
            out[i] = sample
        return pa.table({"chunk_id": table.column("chunk_id").take(pa.array(order)), "at": pa.array(r), "sample_id": pa.array(out + (int(r[0]) // run << 32)), "begin": pa.array(np.zeros(len(n), np.int32)), "len": pa.array(n.astype(np.int32))})

    keyed = placed.where("n > 0").withColumn("__fd_run", F.floor(F.col("r") / run))
    return keyed.groupBy("__fd_run").applyInArrow(fill, "chunk_id string, at long, sample_id long, begin int, len int")
