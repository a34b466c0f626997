"""Repeat-cache models (measures.CacheModel) of several curricula, fitted and evaluated together.

All curricula of one seed put chunks in one hash order, so a slice of that order holds whole samples of each: texts of chunks are
dealt once, and no sample is written. Words are 64-bit numbers. Of fitted pairs only those go on that the evaluation may ask for
(a bitmap of bounded size tells; what it lets through by chance is dropped later). Keys and counts travel as packed lists, a row for
each slice and shard, and the evaluation asks shards for its distinct words and pairs."""

from __future__ import annotations

from collections.abc import Iterator
from hashlib import md5

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..config import CurriculumConfig
from ..operators.ranks import aggregate_ranks, rank_scales
from ..operators.score import BLANK, chunk_starts, word_codes
from ..operators.synth import hash_order
from ..sources.store import stored
from ..sources.tables import one_per_id
from .pipeline import _best, chunk_ids, chunk_scores

#: Bits of the bitmap, and of one of its blocks; chunks of a slice; bytes of text of an evaluated slice.
BITS, BLOCK_BITS, SLICE_CHUNKS, SLICE_BYTES = 28, 22, 20_000, 1 << 20
WORD, PAIR, TOLD = 0, 1, 2
LINELESS = bytes.maketrans(b"\n", b" ")


def mixed(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit numbers whose bits all hang on all."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def pair_keys(before: np.ndarray, word: np.ndarray) -> np.ndarray:
    return mixed(before * np.uint64(0x9E3779B97F4A7C15) + word)


def word_edges(text: bytes) -> tuple[np.ndarray, np.ndarray]:
    """Where the words of a text begin and end."""
    inside = np.concatenate([[False], ~BLANK[np.frombuffer(text, np.uint8)], [False]])
    turns = np.flatnonzero(inside[1:] != inside[:-1])
    return turns[::2], turns[1::2]


def equal_pairs(group: np.ndarray, codes: np.ndarray, place: np.ndarray, most: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Pairs of equal codes of a group at a distance under `most`: (index of the later, distance). place rises in a group."""
    order = np.lexsort((place, codes, group))
    g, c, p = group[order], codes[order], place[order]
    live, lag = np.arange(len(order)), 0
    while True:
        lag += 1
        live = live[live + lag < len(order)]
        ahead = live + lag
        keep = (g[ahead] == g[live]) & (c[ahead] == c[live]) & (p[ahead] - p[live] < most)
        live, ahead = live[keep], ahead[keep]
        if not len(live):
            return
        yield order[ahead], p[ahead] - p[live]


def bucket_sizes(n: int, buckets: int) -> np.ndarray:
    """(n, buckets): how many earlier places of a sequence lie at distances 2^b to 2^(b+1) - 1 of each place."""
    low = 2 ** np.arange(buckets)
    return np.maximum(np.minimum(np.arange(n)[:, None], 2 * low - 1) - low + 1, 0)


def bucket_of(distance: np.ndarray) -> np.ndarray:
    return np.frexp(distance.astype(np.float64))[1] - 1


def layouts(cfg: CurriculumConfig) -> dict[str, np.ndarray]:
    """By strategy: the places of a batch's tokens, chunk after chunk, in the order in which its sample has them (synth.place)."""
    edge = [cfg.length * p // cfg.parts for p in range(cfg.parts + 1)]
    pieces = [(part, slot) for slot in range(1, cfg.n_docs + 1) for part in range(1, cfg.parts + 1)]
    at = {"concat": lambda x: (x[1], x[0]), "ordered": lambda x: x, "mirrored": lambda x: (x[0], -x[1] if x[0] % 2 == 0 else x[1])}
    cells = lambda part, slot: np.arange(edge[part - 1], edge[part]) + (slot - 1) * cfg.length
    return {name: np.concatenate([cells(*x) for x in sorted(pieces, key=key)]) for name, key in at.items()}


def strategies(ids: np.ndarray, mix: dict[str, float], seed: int) -> np.ndarray:
    """synth.choose_strategy() of batches."""
    names = [n for n in sorted(mix) if mix[n] > 0]
    if len(names) == 1:
        return np.array(names * len(ids))
    edges, run = [], 0.0
    for n in names[:-1]:
        run += mix[n] / sum(mix.values())
        edges.append(run)
    u = np.array([int(md5(f"mix:{seed}:{i}".encode()).hexdigest()[:8], 16) / 2.0**32 for i in ids.tolist()])
    return np.array(names)[np.searchsorted(edges, u, side="right")]


def planes(x: np.ndarray) -> bytes:
    """The bytes of numbers along the last axis, all lowest ones first, so that small numbers leave runs of zeros."""
    x = np.ascontiguousarray(x)
    return np.moveaxis(x.view(np.uint8).reshape(*x.shape, x.itemsize), -1, 0).tobytes()


def unplaned(raw: bytes, kind: type, *shape: int) -> np.ndarray:
    """planes() undone; one of the shape may be -1."""
    cells = np.frombuffer(raw, np.uint8).reshape(np.dtype(kind).itemsize, -1)
    return np.ascontiguousarray(cells.T).view(kind).reshape(*shape)


def packed_keys(keys: np.ndarray) -> bytes:
    return planes(np.diff(keys, prepend=np.uint64(0)))


def packed_counts(counts: np.ndarray) -> bytes:
    """(keys, columns) of whole numbers under 2^32 as steps from column to column, which are mostly alike."""
    return planes(np.diff(counts.T.astype(np.uint32), axis=0, prepend=np.uint32(0)))


def keys_of(raw: bytes) -> np.ndarray:
    return np.cumsum(unplaned(raw, np.uint64, -1), dtype=np.uint64)


def counts_of(raw: bytes, width: int) -> np.ndarray:
    """(columns, keys)."""
    return np.cumsum(unplaned(raw, np.uint32, width, -1), axis=0, dtype=np.uint32)


def _dealt(keys: np.ndarray, counts: np.ndarray | None, kind: int, shards: int) -> list[tuple[int, int, bytes, bytes]]:
    """Rising keys (and a row of counts each) as a row for each shard."""
    edges = np.searchsorted((keys >> np.uint64(32)) * np.uint64(shards) >> np.uint64(32), np.arange(shards + 1))
    return [(s, kind, packed_keys(keys[a:z]), packed_counts(counts[a:z]) if counts is not None else b"") for s, (a, z) in enumerate(zip(edges[:-1].tolist(), edges[1:].tolist(), strict=True)) if z > a]


DEALT = "shard int, kind int, keys binary, counts binary"
TYPES = {"shard": pa.int32(), "kind": pa.int32(), "slice": pa.int64(), "keys": pa.binary(), "counts": pa.binary()}


def _packed(rows: list[tuple], names: list[str]) -> dict:
    cols = list(zip(*rows, strict=True)) if rows else [()] * len(names)
    return {n: pa.array(c, TYPES[n]) for n, c in zip(names, cols, strict=True)}


def _cut(docs: DataFrame, cfg: CurriculumConfig, slices: int, extra: dict[bytes, list[tuple[int, int]]]) -> DataFrame:
    """(slice, n, at, also, size, texts): the texts of n chunks of a slice of the hash order, a line each, compressed. at: their 16
    bytes of the order's key. A chunk whose sample began in an earlier slice goes there too; also: a byte each, 0 in its own
    slice, else for which order it is there (1: of all, 2: of kept chunks). A map."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, size = {}, 0

        def flush() -> pa.RecordBatch:
            rows = []
            for slice_, (at, also, pieces) in held.items():
                text = b"\n".join(pieces)
                rows.append((slice_, len(at), b"".join(at), bytes(also), len(text), pa.compress(text, "zstd", asbytes=True)))
            held.clear()
            types = (pa.int32(), pa.int32(), pa.binary(), pa.binary(), pa.int64(), pa.binary())
            return pa.record_batch([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), types, strict=True)], names=["slice", "n", "at", "also", "size", "texts"])

        for b in batches:
            for doc, t in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                if doc is None or not t:
                    continue
                begin, end = word_edges(t)
                for a in chunk_starts(len(begin), cfg.length, cfg.mode):
                    at, piece = md5(f"{cfg.seed}:{doc}:{a}".encode()).digest(), t[begin[a] : end[a + cfg.length - 1]].translate(LINELESS)
                    for slice_, kind in ((int.from_bytes(at[:4]) * slices >> 32, 0), *extra.get(at, ())):
                        for x, value in zip(held.setdefault(slice_, ([], [], [])), (at, kind, piece), strict=True):
                            x.append(value)
                    size += len(piece)
                if size > 1 << 24:
                    yield flush()
                    size = 0
        if held:
            yield flush()

    texts = docs.select(F.col("doc_id").cast("long"), F.lower("text").cast("binary"))
    return texts.mapInArrow(run, "slice int, n int, at binary, also binary, size long, texts binary")


def _borders(ids: DataFrame, n_docs: int, seed: int, slices: int) -> tuple[list[int], list[tuple[bytes, int]]]:
    """ids (chunk_id) in hash order -> (how many lie before each slice, and in all; chunks whose sample begins in an earlier slice,
    with that slice). At most slices x n_docs rows come to the driver."""
    keyed = ids.select(hash_order(F.col("chunk_id"), seed).alias("at"))
    keyed = keyed.select("at", F.expr(f"cast(shiftright(cast(conv(substring(at, 1, 8), 16, 10) AS BIGINT) * {slices}, 32) AS INT)").alias("slice"))
    before = np.zeros(slices + 1, np.int64)
    for r in keyed.groupBy("slice").agg(F.count("*").alias("n")).collect():
        before[r["slice"] + 1] = r["n"]
    before = np.cumsum(before)
    heads = keyed.withColumn("r", F.row_number().over(Window.partitionBy("slice").orderBy("at"))).where(F.col("r") < n_docs)
    away = []
    for r in heads.collect() if n_docs > 1 else ():
        rank = int(before[r["slice"]]) + r["r"] - 1
        first = rank // n_docs * n_docs
        if first < before[r["slice"]] and first + n_docs <= before[-1]:
            away.append((bytes.fromhex(r["at"]), int(np.searchsorted(before, first, side="right")) - 1))
    return before.tolist(), away


def _evaluated(docs: DataFrame, corpus: str) -> DataFrame:
    """(slice, corpus, texts): documents (corpus, text) in rows of about SLICE_BYTES, a table."""
    from pyspark import TaskContext

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        task, made, held, size = TaskContext.get(), 0, ([], []), 0
        base = (task.partitionId() if task else 0) << 32
        pack = lambda n: pa.record_batch([pa.array([base + n], pa.int64()), pa.array([held[0]], pa.list_(pa.string())), pa.array([held[1]], pa.list_(pa.binary()))], names=["slice", "corpus", "texts"])
        for b in batches:
            for c, t in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                held[0].append(c)
                held[1].append(t)
                size += len(t)
                if size >= SLICE_BYTES:
                    yield pack(made)
                    made, held, size = made + 1, ([], []), 0
        if held[0]:
            yield pack(made)

    texts = docs.where(F.col("text").isNotNull()).select(corpus, F.lower("text").cast("binary"))
    return stored(texts.mapInArrow(run, "slice long, corpus array<string>, texts array<binary>"))


def _words(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Keys of the words of texts, the number of each one's text, its place there."""
    codes = [word_codes(t) for t in texts]
    sizes = np.array([len(c) for c in codes], np.int64)
    owner = np.repeat(np.arange(len(codes)), sizes)
    return mixed(np.concatenate([np.empty(0, np.uint64), *codes])), owner, np.arange(len(owner)) - np.repeat(np.cumsum(sizes) - sizes, sizes)


def _asked(evaluated: DataFrame, shards: int) -> DataFrame:
    """(slice, shard, kind, keys): the distinct words and pairs of each slice."""
    names = ["slice", "shard", "kind", "keys"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for slice_, texts in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                keys, _, place = _words(texts)
                at = np.flatnonzero(place > 0)
                rows = [(slice_, s, kind, k) for s, kind, k, _ in _dealt(np.unique(keys), None, WORD, shards) + _dealt(np.unique(pair_keys(keys[at - 1], keys[at])), None, PAIR, shards)]
                yield pa.record_batch(_packed(rows, names))

    return evaluated.select("slice", "texts").mapInArrow(run, "slice long, shard int, kind int, keys binary")


def _bitmap(evaluated: DataFrame) -> np.ndarray:
    """Bits that the pairs of the evaluation set, 2^BITS however large it is."""
    mask = np.uint64((1 << BITS) - 1)

    def bits(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for texts in b.column(0).to_pylist():
                keys, _, place = _words(texts)
                at = np.flatnonzero(place > 0)
                spot = np.unique(pair_keys(keys[at - 1], keys[at]) & mask).astype(np.int64)
                edges = np.searchsorted(spot >> BLOCK_BITS, np.arange((1 << BITS - BLOCK_BITS) + 1))
                rows = [(s, (spot[a:z] & (1 << BLOCK_BITS) - 1).astype(np.uint32).tobytes()) for s, (a, z) in enumerate(zip(edges[:-1].tolist(), edges[1:].tolist(), strict=True)) if z > a]
                yield pa.record_batch(_packed(rows, ["shard", "keys"]))

    def joined(key, found):
        block = np.zeros(1 << BLOCK_BITS, bool)
        for k in found.column("keys").to_pylist():
            block[np.frombuffer(k, np.uint32)] = True
        return pa.table(_packed([(key[0].as_py(), np.packbits(block, bitorder="little").tobytes())], ["shard", "keys"]))

    found = evaluated.select("texts").mapInArrow(bits, "shard int, keys binary").groupBy("shard").applyInArrow(joined, "shard int, keys binary")
    out = np.zeros(1 << BITS - 3, np.uint8)
    step = 1 << BLOCK_BITS - 3
    for r in found.toLocalIterator():
        out[r["shard"] * step : (r["shard"] + 1) * step] = np.frombuffer(r["keys"], np.uint8)
    return out


def perplexities(docs: DataFrame, evaluation: DataFrame, cfg: CurriculumConfig, models: dict[str, tuple[bool, dict[str, float]] | None], contexts: tuple[int, ...], buckets: int = 11, lambdas: tuple[float, float, float] = (0.5, 0.2, 0.3), delta: float = 0.5, corpus: str = "corpus") -> DataFrame:
    """(model, corpus, context, n_tokens, ppl): measures.perplexity() on documents (corpus, text) of a CacheModel for each of
    `models`: fitted on chunks as they are (None), or on build_curriculum(docs, cfg) with its own filtered and mix."""
    if cfg.ratio or cfg.distinct_docs:
        raise ValueError("batches by ratio or of distinct documents are not in one hash order")
    spark, names, n_models = docs.sparkSession, list(models), len(models)
    n_docs, length = cfg.n_docs, cfg.length
    one = one_per_id(docs)
    if any(m and m[0] for m in models.values()):
        scores = chunk_scores(one, cfg)
        every = scores.where(F.col("k") == cfg.ks[0]).select("chunk_id")
        ranked = stored(aggregate_ranks(rank_scales(scores, "range", cfg.ties, cfg.order)), free=True)
        kept = stored(_best(ranked, cfg).select("chunk_id"), free=True)
    else:
        every = stored(chunk_ids(one, cfg))
        kept = every.limit(0)
    slices = max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-every.count() // SLICE_CHUNKS))
    before, extra = [], {}
    for kind, ids in ((1, every), (2, kept)):
        n, away = _borders(ids, n_docs, cfg.seed, slices)
        before.append(n)
        for at, home in away:
            extra.setdefault(at, []).append((home, kind))
    evaluated = _evaluated(evaluation, corpus)
    bitmap = spark.sparkContext.broadcast(_bitmap(evaluated))
    order = layouts(cfg)

    def samples_of(plan, tokens, own, all_at, kept_at, slice_) -> np.ndarray:
        if plan is None:
            return tokens[own]
        filtered, mix = plan
        at, rank = (kept_at, before[1][slice_]) if filtered else (all_at, before[0][slice_])
        skip = -rank % n_docs  # these end a sample of an earlier slice
        many = max(0, len(at) - skip) // n_docs
        batches = tokens[at[skip : skip + many * n_docs]].reshape(many, n_docs * length)
        chosen = strategies((rank + skip) // n_docs + np.arange(many), mix, cfg.seed)
        out = np.empty_like(batches)
        for name, cells in order.items():
            out[chosen == name] = batches[chosen == name][:, cells]
        return out

    def fitted(key, left, right):
        slice_, at, also, texts = key[0].as_py(), [], b"", []
        for r in left.to_pylist():
            at += [r["at"][x : x + 16] for x in range(0, 16 * r["n"], 16)]
            also += r["also"]
            texts.append(pa.decompress(r["texts"], r["size"], "zstd", asbytes=True))
        by_hash = sorted(range(len(at)), key=at.__getitem__)
        tokens = word_codes(b"\n".join(texts)).reshape(-1, length)[by_hash]
        also = np.frombuffer(also, np.uint8)[by_hash]
        best = set(right.column("at").to_pylist())
        own, best = also == 0, np.array([at[i] in best for i in by_hash], bool)
        del texts, at
        words, tokens = np.unique(tokens, return_inverse=True)
        tokens, words = tokens.reshape(-1, length).astype(np.int32), mixed(words)
        counts, told, seen = np.zeros((len(words), 2 * n_models), np.uint32), np.zeros((n_models, 2, buckets)), []
        for m, plan in enumerate(models.values()):
            s = samples_of(plan, tokens, np.flatnonzero(own), np.flatnonzero(own | (also == 1)), np.flatnonzero((own & best) | (also == 2)), slice_)
            if not len(s):
                continue
            counts[:, m] = np.bincount(s.ravel(), minlength=len(words))
            counts[:, n_models + m] = np.bincount(s[:, :-1].ravel(), minlength=len(words))
            told[m, 1] = bucket_sizes(s.shape[1], buckets).sum(axis=0) * len(s)
            for some in np.array_split(s, -(-s.size // 2_000_000)):
                row, place = np.divmod(np.arange(some.size), some.shape[1])
                for _, gap in equal_pairs(row, some.ravel(), place, 2**buckets):
                    told[m, 0] += np.bincount(bucket_of(gap), minlength=buckets)
                pairs = pair_keys(words[some[:, :-1]], words[some[:, 1:]]).ravel()
                spot = (pairs & np.uint64((1 << BITS) - 1)).astype(np.int64)
                pairs = pairs[(bitmap.value[spot >> 3] >> (spot & 7).astype(np.uint8)) & 1 == 1]
                seen.append((pairs, np.full(len(pairs), m, np.int8)))
        rising = np.argsort(words)
        rows = _dealt(words[rising], counts[rising], WORD, slices)
        if seen:
            pairs, at = np.unique(np.concatenate([p for p, _ in seen]), return_inverse=True)
            of = np.bincount(at * n_models + np.concatenate([m for _, m in seen]), minlength=len(pairs) * n_models)
            rows += _dealt(pairs, of.reshape(-1, n_models).astype(np.uint32), PAIR, slices)
        rows.append((slice_, TOLD, b"", told.tobytes()))
        return pa.table(_packed(rows, ["shard", "kind", "keys", "counts"]))

    def answered(key, left, right):
        rows = [(-1, TOLD, b"", c) for kind, c in zip(left.column("kind").to_pylist(), left.column("counts").to_pylist(), strict=True) if kind == TOLD]
        for kind, width in ((WORD, 2 * n_models), (PAIR, n_models)):
            mine = left.filter(pc.equal(left.column("kind"), kind))
            keys, at = np.unique(np.concatenate([np.empty(0, np.uint64), *(keys_of(k) for k in mine.column("keys").to_pylist())]), return_inverse=True)
            parts = [counts_of(c, width) for c in mine.column("counts").to_pylist()]
            total = np.stack([np.bincount(at, np.concatenate([np.empty(0), *(p[x] for p in parts)]), len(keys)) for x in range(width)], axis=1).astype(np.int64)
            if kind == WORD:
                rows.append((-1, WORD, b"", np.stack([total[:, :n_models].sum(axis=0), (total[:, :n_models] > 0).sum(axis=0)]).astype(np.int64).tobytes()))
            theirs = right.filter(pc.equal(right.column("kind"), kind))
            for slice_, k in zip(theirs.column("slice").to_pylist(), theirs.column("keys").to_pylist(), strict=True) if len(keys) else ():
                k = keys_of(k)
                spot = np.minimum(np.searchsorted(keys, k), len(keys) - 1)
                found = keys[spot] == k
                if found.any():
                    rows.append((slice_, kind, packed_keys(k[found]), packed_counts(total[spot[found]])))
        return pa.table(_packed(rows, ["slice", "kind", "keys", "counts"]))

    best = kept.select(F.unhex(hash_order(F.col("chunk_id"), cfg.seed)).alias("at"))
    best = best.select("at", F.expr(f"cast(shiftright(cast(conv(hex(substring(at, 1, 4)), 16, 10) AS BIGINT) * {slices}, 32) AS INT)").alias("slice"))
    counted = _cut(one, cfg, slices, extra).groupBy("slice").cogroup(best.groupBy("slice")).applyInArrow(fitted, DEALT)
    answers = stored(counted.groupBy("shard").cogroup(_asked(evaluated, slices).groupBy("shard")).applyInArrow(answered, "slice long, kind int, keys binary, counts binary"), free=True)

    total, kinds, told = np.zeros(n_models), np.zeros(n_models), np.zeros((n_models, 2, buckets))
    for r in answers.where("slice < 0").select("kind", "counts").toLocalIterator():  # two small rows a slice
        if r["kind"] == TOLD:
            told += np.frombuffer(r["counts"]).reshape(told.shape)
        else:
            one_shard = np.frombuffer(r["counts"], np.int64).reshape(2, -1)
            total, kinds = total + one_shard[0], kinds + one_shard[1]
    rates = np.divide(told[:, 0], told[:, 1], out=np.zeros((n_models, buckets)), where=told[:, 1] > 0)
    weights = np.divide(rates, rates.sum(axis=1, keepdims=True), out=np.zeros_like(rates), where=rates.sum(axis=1, keepdims=True) > 0)
    l1, l2, l3 = lambdas

    def found(table: pa.Table, kind: int, width: int, keys: np.ndarray) -> np.ndarray:
        """(keys, width) counts out of the answers, 0 for what was never seen."""
        mine = table.filter(pc.equal(table.column("kind"), kind))
        if not mine.num_rows:
            return np.zeros((len(keys), width))
        have = np.concatenate([keys_of(k) for k in mine.column("keys").to_pylist()])
        counts = np.concatenate([counts_of(c, width) for c in mine.column("counts").to_pylist()], axis=1).T
        rising = np.argsort(have)
        spot = rising[np.minimum(np.searchsorted(have, keys, sorter=rising), len(have) - 1)]
        return np.where((have[spot] == keys)[:, None], counts[spot], 0)

    def scored(key, left, right):
        rows = []
        for corpora, texts in zip(left.column("corpus").to_pylist(), left.column("texts").to_pylist(), strict=True):
            keys, owner, place = _words(texts)
            of_words = found(right, WORD, 2 * n_models, keys)
            uni = (of_words[:, :n_models] + delta) / (total + delta * (kinds + 1))
            at = np.flatnonzero(place > 0)
            context = of_words[at - 1, n_models:]
            both = found(right, PAIR, n_models, pair_keys(keys[at - 1], keys[at]))
            known = l1 * uni[at] + l2 * np.where(context > 0, both / np.maximum(context, 1), uni[at])
            events = [np.stack([later, gap]) for later, gap in equal_pairs(owner, keys, place, min(2**buckets, max(contexts)))]
            later, gap = np.concatenate([np.empty((2, 0), np.int64), *events], axis=1)
            bucket = bucket_of(gap)
            labels = {c: x for x, c in enumerate(dict.fromkeys(corpora))}
            label = np.array([labels[c] for c in corpora], np.int64)[owner[at]]
            for c in contexts:
                near = place[later] % c >= gap  # both in one window
                hits = np.bincount(later[near] * buckets + bucket[near], minlength=len(keys) * buckets).reshape(-1, buckets)[at]
                i = place[at] % c
                size = bucket_sizes(c, buckets)
                weight = ((size > 0) @ weights.T)[i]
                share = (hits / np.maximum(size, 1)[i]) @ weights.T
                p = known + l3 * np.where(weight > 0, share / np.where(weight > 0, weight, 1.0), uni[at])
                inside = i > 0
                lp = np.log(p[inside])
                n = np.bincount(label[inside], minlength=len(labels))
                for m in range(n_models):
                    sums = np.bincount(label[inside], lp[:, m], len(labels))
                    rows += [(names[m], name, c, int(n[x]), float(sums[x])) for name, x in labels.items() if n[x]]
        cols = list(zip(*rows, strict=True)) if rows else [()] * 5
        return pa.table({n: pa.array(c, t) for n, c, t in zip(("model", corpus, "context", "n", "lp"), cols, (pa.string(), pa.string(), pa.int32(), pa.int64(), pa.float64()), strict=True)})

    sums = evaluated.groupBy("slice").cogroup(answers.where("slice >= 0").groupBy("slice")).applyInArrow(scored, f"model string, `{corpus}` string, context int, n long, lp double")
    return sums.groupBy("model", corpus, "context").agg(F.sum("n").alias("n_tokens"), F.exp(-F.sum("lp") / F.sum("n")).alias("ppl"))
