"""Queries and operators that no SQL states, against plain loops and other independent ways."""

import collections
import itertools
import math
import random
from hashlib import md5

import numpy as np
import pytest
from pyspark.sql import functions as F

from fardep import streaming as st
from fardep.config import TIER_S, TIER_T
from fardep.functions import surface
from fardep.operators import attention as att
from fardep.operators import measures as ms
from fardep.operators import score as sc
from fardep.operators.chunks import build_vocab, chunk_fixed, tokenize
from fardep.plans import queries as plans
from fardep.plans.pipeline import build_curriculum, controls
from fardep.sources import tables as src

# ---- the first layer


def by_loops(p: att.FirstLayerAttention, tokens: list[str]) -> list[list[list[float]]]:
    """Heads x rows x columns of the first layer, a number at a time."""
    w, d = p.weights(), p.width // p.n_heads
    rows = [int(md5(t.encode()).hexdigest()[:8], 16) % len(w["embed"]) for t in tokens]

    def project(matrix, x):
        return [sum(float(matrix[o][i]) * x[i] for i in range(len(x))) for o in range(len(matrix))]

    def turned(v, position):
        out = list(v)
        for pair in range(d // 2):
            f = p.rope.base ** (-2 * pair / d)
            if p.rope.kind == "linear":
                f /= p.rope.factor
            if p.rope.kind == "banded":
                turns = p.rope.window * f / (2 * math.pi)
                keep = min(1, max(0, (turns - p.rope.slow) / (p.rope.fast - p.rope.slow)))
                f = f * keep + f / p.rope.factor * (1 - keep)
            a, b = v[2 * pair], v[2 * pair + 1]
            out[2 * pair], out[2 * pair + 1] = a * math.cos(position * f) - b * math.sin(position * f), a * math.sin(position * f) + b * math.cos(position * f)
        return out

    q, k = [], []
    for position, r in enumerate(rows):
        x = [float(v) for v in w["embed"][r]]
        size = math.sqrt(sum(v * v for v in x) / len(x) + 1e-6)
        x = [v / size * float(g) for v, g in zip(x, w["norm"], strict=True)]
        wide, narrow = project(w["wq"], x), project(w["wk"], x)
        q.append([turned(wide[h * d : (h + 1) * d], position) for h in range(p.n_heads)])
        k.append([turned(narrow[h * d : (h + 1) * d], position) for h in range(p.n_key_heads)])
    gain = (0.1 * math.log(p.rope.factor) + 1) ** 2 if p.rope.kind == "banded" else 1.0
    out = []
    for h in range(p.n_heads):
        of = h // (p.n_heads // p.n_key_heads)
        matrix = []
        for i in range(len(tokens)):
            logits = [gain * sum(a * b for a, b in zip(q[i][h], k[j][of], strict=True)) / math.sqrt(d) for j in range(i + 1)]
            e = [math.exp(v - max(logits)) for v in logits]
            matrix.append([v / sum(e) for v in e] + [0.0] * (len(tokens) - i - 1))
        out.append(matrix)
    return out


@pytest.mark.parametrize("kind", ["native", "linear", "banded"])
@pytest.mark.parametrize("key_heads", [4, 2, 1])
def test_first_layer_equals_plain_loops(kind, key_heads):
    rng = random.Random(3)
    tokens = [rng.choice("abcdefgh") for _ in range(14)]
    p = att.FirstLayerAttention(n_heads=4, n_key_heads=key_heads, width=24, vocab=50, rope=att.Rope(kind, 4.0, window=16, fast=2.0))
    p.weights()["norm"] = np.linspace(0.5, 1.5, 24)
    want = np.array(by_loops(p, tokens))
    assert p.head_rows(tokens, np.arange(14)) == pytest.approx(want)
    assert p.matrix(tokens) == pytest.approx(want.mean(axis=0)) and p.at(tokens, np.array([3, 9])) == pytest.approx(want.mean(axis=0)[[3, 9]])
    far = [(i, j) for i in range(14) for j in range(14) if i - j > 5]
    for heads, pick in (("mean_matrix", lambda s: None), (2, lambda s: s[2]), ("mean_score", lambda s: sum(s) / 4), ("max_score", max)):
        layer = att.FirstLayerAttention(n_heads=4, n_key_heads=key_heads, width=24, vocab=50, rope=p.rope, heads=heads)
        layer.weights()["norm"] = p.weights()["norm"]
        n, s1, s2 = layer.far([tokens], (5,))
        sums = [sum(want[h, i, j] for i, j in far) for h in range(4)]
        expect = sum(want.mean(axis=0)[i, j] for i, j in far) if heads == "mean_matrix" else pick(sums)
        assert n[0, 0] == len(far) and s1[0, 0] == pytest.approx(expect)


def test_sampled_rows_know_their_error():
    rng = random.Random(5)
    chunks = [[rng.choice("abcdefghij") for _ in range(64)] for _ in range(30)]
    base = att.LexicalAttention()
    a, b = att.SampledRows(base, 0.25), att.SampledRows(base, 0.25)
    forward, backward = a.far(chunks, (8, 30)), b.far(chunks[::-1], (8, 30))
    assert all((x == y[::-1]).all() for x, y in zip(forward, backward, strict=True))  # a chunk's score hangs on the chunk alone
    exact = base.far(chunks, (8,))
    inside = 0
    for seed in range(20):
        p = att.SampledRows(base, 0.4, seed)
        got, error = p.far(chunks, (8,)), p.errors(chunks, (8,))
        inside += (np.abs(got[1] / got[0] - exact[1] / exact[0]) <= 2 * error).sum()
    assert 0.85 <= inside / 600 <= 1.0
    whole = att.SampledRows(base, 1.0)
    assert whole.far(chunks, (8,))[1] == pytest.approx(exact[1]) and whole.errors(chunks, (8,)) == pytest.approx(np.zeros((30, 1)))


@pytest.mark.parametrize("heads", ["mean_matrix", 2])
@pytest.mark.parametrize("embed", [1.0, 60.0])
def test_first_layer_in_batches_equals_its_matrices(heads, embed):
    rng = random.Random(9)
    p = att.FirstLayerAttention(n_heads=4, n_key_heads=2, width=24, vocab=50, heads=heads, rope=att.Rope("banded", 4.0, window=16, fast=2.0))
    p.weights()["wq"] = p.weights()["wq"] * embed * embed  # large logits need a shift
    chunks = [[f"t{rng.randrange(99)}" for _ in range(n)] for n in (64, 9, 64, 1, 0, 37)]
    p.rows = None  # batches never ask for the rows of one chunk
    n, s1, s2 = p.far(chunks, (3, 20, 62))
    for c, t in enumerate(chunks):
        m = p.at(t, np.arange(len(t))) if t else np.empty((0, 0))
        i, j = np.indices(m.shape)
        for x, k in enumerate((3, 20, 62)):
            far = m[i - j > k]
            assert (n[c, x], s1[c, x], s2[c, x]) == (len(far), pytest.approx(far.sum(), abs=1e-12), pytest.approx((far**2).sum(), abs=1e-12))


@pytest.mark.parametrize("base", [att.LexicalAttention(), att.LexicalAttention(0.7, {"a": 0.3, "b": 2.0}), att.FirstLayerAttention(width=24, vocab=50)])
def test_drawn_rows_are_measured_together(base):
    rng = random.Random(6)
    chunks = [[rng.choice("abcdef") for _ in range(n)] for n in (64, 64, 9, 1, 64, 0, 9)]
    p, asked = att.SampledRows(base, 0.3), []
    base_sums = base.row_sums
    base.row_sums = lambda part, index, ks: asked.append(len(part)) or base_sums(part, index, ks)
    n, s1, s2, se = p.measured(chunks, (0, 3, 40))
    assert sorted(asked) == [1, 2, 3]  # one call a length, not two a chunk
    for c, t in enumerate(chunks):
        for x, k in enumerate((0, 3, 40)):
            m = base.matrix(t)[p.drawn(t)] if t else np.empty((0, 0))
            far = [r[: max(i - k, 0)] for r, i in zip(m, p.drawn(t) if t else [], strict=True)]
            flat = np.concatenate([np.empty(0), *far])
            assert (n[c, x], s1[c, x], s2[c, x]) == (len(flat), pytest.approx(flat.sum()), pytest.approx((flat**2).sum()))
            if len(far) > 1 and len(flat):
                rest = sum((f.sum() - flat.mean() * len(f)) ** 2 for f in far)
                assert se[c, x] == pytest.approx(math.sqrt((1 - len(far) / len(t)) * len(far) / (len(far) - 1) * rest) / len(flat))


def test_idf_weights_in_batches_equal_the_matrix():
    idf = {"a": 0.3, "b": 2.0}
    p = att.LexicalAttention(beta=0.7, idf=idf)
    t = list("abcabbacab")
    m = p.matrix(t)
    n, s1, s2 = p.far([t], (2,))
    far = [m[i, j] for i in range(10) for j in range(10) if i - j > 2]
    assert (n[0, 0], s1[0, 0], s2[0, 0]) == (len(far), pytest.approx(sum(far)), pytest.approx(sum(x * x for x in far)))
    assert m.sum(axis=1) == pytest.approx(np.ones(10)) and p.at(t, np.array([4])) == pytest.approx(m[4:5])


def test_missing_scores(spark):
    rows = spark.createDataFrame([("c", 0, 0, 1.0), ("c", 1, 0, 0.5), ("c", 1, 1, 0.5)], "chunk_id string, i int, j int, m double")
    stats = sc.precomputed_lds(rows, (0, 5)).drop("lds", "lds_q")
    assert [r.lds is None for r in sc.with_lds(stats).orderBy("k").collect()] == [False, True]
    assert [r.k for r in sc.with_lds(stats, missing="skip").collect()] == [0]
    assert {r.k: r.lds_q for r in sc.with_lds(stats, missing="worst").collect()}[5] == -(2**62)
    with pytest.raises(Exception, match="farther apart"):
        sc.with_lds(stats, missing="error").collect()
    with pytest.raises(ValueError):
        sc.with_lds(stats, missing="maybe")


# ---- registered queries without SQL


def chunks_of(spark, sf):
    rows = chunk_fixed(tokenize(src.read_table(spark, sf, "documents")), 64).select("chunk_id", "tokens").collect()
    return {r.chunk_id: list(r.tokens) for r in rows}


def lds_of(provider, tokens, k):
    m = provider.matrix(tokens)
    i, j = np.indices(m.shape)
    far = m[i - j > k]
    return far.mean() - far.var()


def test_first_layer_query(spark, sf):
    chunks, p = chunks_of(spark, sf), att.FirstLayerAttention()
    got = plans.first_layer_lds(spark, sf).collect()
    assert len(got) == 3 * len(chunks)
    for r in random.Random(1).sample(got, 40):
        assert r.lds == pytest.approx(lds_of(p, chunks[r.chunk_id], r.k))


def test_row_sampled_query(spark, sf):
    chunks, p = chunks_of(spark, sf), att.LexicalAttention()
    got = plans.row_sampled_lds(spark, sf).collect()
    assert len(got) == 3 * len(chunks)
    for r in random.Random(1).sample(got, 60):
        m = p.matrix(chunks[r.chunk_id])
        rows = att.SampledRows(p).drawn(chunks[r.chunk_id])
        far = np.concatenate([m[i, : max(i - r.k, 0)] for i in rows])
        assert (r.n_pairs, r.attn_mean) == (len(far), pytest.approx(far.mean())) and r.attn_se >= 0


def test_cascade_query(spark, sf):
    chunks, cheap = chunks_of(spark, sf), att.LexicalAttention()
    total = collections.Counter()
    for k in TIER_T.ks:
        lds = {c: round(lds_of(cheap, t, k) * 1e10) for c, t in chunks.items()}
        order = sorted(lds.values())
        first = {v: i + 1 for i, v in reversed(list(enumerate(order)))}
        for c, v in lds.items():
            total[c] += first[v]
    best = sorted(total, key=lambda c: (-total[c], c))[: math.ceil(round(0.3 * len(total), 9))]
    got = plans.cascade_lds(spark, sf).collect()
    kept = {r.chunk_id for r in got}
    edge = total[best[-1]]
    # sums of floats may part chunks that tie up to rounding differently: only those at the edge
    assert len(kept) == len(best) and all(abs(total[c] - edge) <= 3 for c in kept ^ set(best))
    costly = att.TableEmbeddingAttention(plans._vectors(spark, sf), 8.0)
    for r in random.Random(1).sample(got, 20):
        assert r.lds == pytest.approx(lds_of(costly, chunks[r.chunk_id], r.k))


def test_scheme_stability_query(spark, sf):
    chunks, kept = chunks_of(spark, sf), {}
    for kind in ("native", "linear", "banded"):
        p, total = att.FirstLayerAttention(rope=att.Rope(kind, 4.0, window=16)), collections.Counter()
        for k in TIER_T.ks:
            n, s1, s2 = p.far(list(chunks.values()), (k,))
            mean = s1[:, 0] / n[:, 0]
            lds = np.rint((mean - np.maximum(s2[:, 0] / n[:, 0] - mean * mean, 0)) * 1e10)
            for c, v in zip(chunks, np.searchsorted(np.sort(lds), lds) + 1, strict=True):
                total[c] += int(v)
        kept[kind] = set(sorted(total, key=lambda c: (-total[c], c))[: math.ceil(0.5 * len(total))])
    for r in plans.scheme_stability(spark, sf).collect():
        a, b = kept[r.scheme], kept[r.other]
        assert r.overlap == pytest.approx(len(a & b) / len(a | b), abs=0.01)


def test_mirror_contrast_query(spark, sf):
    got = {r.strategy: r for r in plans.mirror_contrast(spark, sf).collect()}
    assert set(got) == {"ordered", "mirrored"}
    p = att.LexicalAttention()
    for name in got:
        samples = build_curriculum(src.read_table(spark, sf, "documents"), plans._with({name: 1.0})).collect()
        quadrant = band = 0.0
        for s in samples:
            m = p.matrix(list(s.tokens))
            n = len(m)
            quadrant += m[n // 2 :, : n // 2].sum()
            band += sum(m[a : a + n // 8, a : a + n // 8].sum() for a in range(0, n, n // 8))
        assert got[name].quadrant == pytest.approx(quadrant) and got[name].band == pytest.approx(band) and got[name].contrast == pytest.approx(quadrant / band)


def test_flagship_query(spark, sf):
    got = plans.curriculum(spark, sf).collect()
    assert got and all(r.n_docs == TIER_S.n_docs and r.n_tokens == TIER_S.n_docs * TIER_S.length for r in got)
    assert all(r.mean_gap == pytest.approx(np.mean(ms.expected_gap(TIER_S.n_docs, TIER_S.length, r.strategy))) for r in got)
    kept = plans.kept_chunks(src.read_table(spark, sf, "documents"), TIER_S).count()
    assert len(got) == kept // TIER_S.n_docs


def test_sketch_queries(spark, sf):
    (r,) = plans.sketches(spark, sf).collect()
    t = [list(x.tokens) for x in tokenize(src.read_table(spark, sf, "documents")).collect()]
    sizes = sorted(map(len, t))
    assert r.exact == len({w for x in t for w in x}) and abs(r.about - r.exact) <= 0.06 * r.exact
    assert abs(r.documents - len(t)) <= 0.05 * len(t) and sizes[len(t) // 2 - 4] <= r.median <= sizes[len(t) // 2 + 4]
    exact = {(x.chunk_id, x.k): x.rnk for x in plans.rank_points(spark, sf).collect()}
    n = len(exact) / 3
    for x in plans.rank_sketch(spark, sf).collect():
        assert abs(x.rnk - exact[x.chunk_id, x.k]) <= 0.02 * n + 2


def test_controls(spark, sf):
    docs = src.read_table(spark, sf, "documents")
    made = {name: df.select("sample_id", "tokens", "n_tokens").collect() for name, df in controls(docs, TIER_T).items()}
    assert set(made) == {"base", "random_concat", "ordered_unfiltered", "no_mirror", "full"}
    assert {r.n_tokens for r in made["base"]} == {64} and len({r.sample_id for r in made["base"]}) == len(made["base"])
    for name in set(made) - {"base"}:
        assert {r.n_tokens for r in made[name]} == {256} and all(len(r.tokens) == 256 for r in made[name])
    assert len(made["full"]) == len(made["no_mirror"]) == len(made["ordered_unfiltered"]) // 2


# ---- chunks, sinks, surfaces, streams


def test_short_documents_and_own_tokens(spark):
    docs = spark.createDataFrame([(1, "a b c"), (2, "a b c d e f"), (3, None), (4, "")], "doc_id long, text string")
    t = tokenize(docs)
    assert [(r.chunk_id, list(r.tokens)) for r in chunk_fixed(t, 5, short="keep").orderBy("chunk_id").collect()] == [("1:0", list("abc")), ("2:0", list("abcde")), ("2:1", list("bcdef"))]
    assert [(r.chunk_id, list(r.tokens), r.n_tokens) for r in chunk_fixed(t, 5, short="pad").orderBy("chunk_id").collect()][0] == ("1:0", ["a", "b", "c", "", ""], 5)
    assert [r.chunk_id for r in chunk_fixed(t, 5).orderBy("chunk_id").collect()] == ["2:0", "2:1"]
    got = {r.doc_id: list(r.tokens) for r in tokenize(docs, kind=lambda x: [x[i : i + 2] for i in range(0, len(x), 2)]).collect()}
    assert got == {1: ["a ", "b ", "c"], 2: ["a ", "b ", "c ", "d ", "e ", "f"], 3: [], 4: []}
    marks = tokenize(spark.createDataFrame([(1, "Don't, 3x!")], "doc_id long, text string"), kind="wordpunct").first()
    assert list(marks.tokens) == ["don", "'", "t", ",", "3x", "!"]


def test_shards_manifest_and_gap(spark, sf, tmp_path):
    docs = src.read_table(spark, sf, "documents")
    samples = build_curriculum(docs, TIER_T).cache()
    vocab = build_vocab(tokenize(docs), min_count=2)
    ids = {r.token: r.id for r in vocab.collect()}
    want = {r.sample_id: np.array([ids.get(t, 0) for t in r.tokens], "<u4").tobytes() for r in samples.collect()}
    shards = src.token_shards(samples, vocab)
    src.write_curriculum(shards, str(tmp_path / "shards"))
    assert {r.sample_id: bytes(r.ids) for r in spark.read.parquet(str(tmp_path / "shards")).collect()} == want
    src.write_manifest(samples, str(tmp_path / "m"), window=256)
    assert spark.read.json(str(tmp_path / "m")).agg(F.sum("n_samples")).first()[0] == len(want)
    surface.register(spark)
    samples.createOrReplaceTempView("smp")
    by_sql = {(r.sample_id, r.s): r.g for r in spark.sql("SELECT sample_id, s, fd_gap(layout, s) AS g FROM smp, (SELECT explode(array(1, 2, 3, 4)) AS s)").collect()}
    assert by_sql == {(r.sample_id, r.slot): r.gap for r in plans.layout_report(samples).collect()}
    report = ms.cost_report(lambda: samples)
    assert report["rows"] == len(want) and report["tokens"] == 256 * len(want) and report["seconds"] > 0
    (tmp_path / "npy").mkdir()
    for name in ("1:0", "7:64"):
        np.save(tmp_path / "npy" / f"{name.replace(':', '%3A')}.npy", np.tril(np.full((3, 3), 0.5)))
    got = src.read_attention(spark, str(tmp_path / "npy")).collect()
    assert len(got) == 12 and {r.m for r in got} == {0.5} and all(r.i >= r.j for r in got)


def test_streams_select_dedupe_and_tell_late_rows(spark, sf, tmp_path):
    docs = src.read_table(spark, sf, "documents")
    docs.repartition(3).write.parquet(str(tmp_path / "documents"))
    stream = st.score_stream(st.read_documents(spark, str(tmp_path / "documents"), files_per_trigger=1), 64, TIER_T.ks)
    batch = sc.score_documents(docs, 64, TIER_T.ks)
    grid = plans.sketch_grid(batch, 500)
    sums = plans.aggregate_ranks(plans.rank_by_grid(batch, grid)).collect()
    cutoff = sorted(r.score for r in sums)[len(sums) // 2]
    kept = st.run_once(st.select_stream(st.rank_against_grid(stream, grid), cutoff, TIER_T.ks), "i_kept", str(tmp_path / "c1"))
    assert {(r.chunk_id, r.score) for r in kept.collect()} == {(r.chunk_id, r.score) for r in sums if r.score >= cutoff}

    def at(minute, rows):
        return spark.createDataFrame([(f"t{x}", f"2024-01-01 {minute // 60:02}:{minute % 60:02}:00", "click") for x in rows], "text string, ts string, event_type string").withColumn("ts", F.col("ts").cast("timestamp"))

    import time

    for minute, rows in ([(10, [1, 2, 1]), (400, [3, 3]), (401, [5, 3]), (20, [4])]):
        at(minute, rows).coalesce(1).write.mode("append").parquet(str(tmp_path / "ev"))
        time.sleep(1.1)
    read = lambda: spark.readStream.schema("text string, ts timestamp, event_type string").option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "ev"))
    q = st.windows(read(), "1 hour", late="1 hour").writeStream.format("memory").queryName("i_w").outputMode("append").option("checkpointLocation", str(tmp_path / "c2")).trigger(availableNow=True).start()
    q.awaitTermination()
    assert st.late_rows(q) == 1
    got = st.run_once(st.distinct_documents(read()), "i_d", str(tmp_path / "c3"))
    assert collections.Counter(r.text for r in got.collect()) == {"t1": 1, "t2": 1, "t3": 1, "t5": 1}
    ids = docs.select(F.col("doc_id").cast("string").alias("chunk_id"))
    ids.repartition(2).write.parquet(str(tmp_path / "ids"))
    source = spark.readStream.schema("chunk_id string").option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "ids"))
    full = st.run_once(st.batch_stream(source, 8, 5), "i_b", str(tmp_path / "c4")).collect()
    rest = st.leftovers(spark, str(tmp_path / "c4")).collect()
    seen = [r.chunk_id for r in itertools.chain(full, rest)]
    assert sorted(seen) == sorted(r.chunk_id for r in ids.collect()) and len(rest) < 5 * 8
    st.write_batches(source, str(tmp_path / "out"), str(tmp_path / "c5")).awaitTermination()
    assert spark.read.parquet(str(tmp_path / "out")).select("chunk_id").distinct().count() == ids.count()


def test_words_as_numbers(monkeypatch):
    texts = ["a b  a\tc\nb\r", "", " \n", "é ÀB \x0b\x0c é", "x" * 700 + " y " + "x" * 700, "ab " * 300 + "ab", "\x00 \x00\x00"]
    for piece in (1 << 19, 256, 16):
        monkeypatch.setattr(sc, "PIECE", piece)
        sc._powers.cache_clear()
        book = {}
        for t in texts:
            words = [w for w in sc.BLANKS.split(t) if w]
            codes = sc.word_codes(t.encode()).tolist()
            assert len(codes) == len(words)
            if piece > 700:
                assert all(book.setdefault(w, c) == c for w, c in zip(words, codes, strict=True))
            assert [codes.index(c) for c in codes] == [words.index(w) for w in words]
        assert len(set(book.values())) == len(book)
    monkeypatch.undo()
    sc._powers.cache_clear()


def test_lexical_sums_equal_the_matrix():
    rng = random.Random(8)
    for size, kinds in ((20, 3), (33, 40), (1, 2), (2, 1)):
        chunks = [[f"w{rng.randrange(kinds)}" for _ in range(size)] for _ in range(7)]
        for p in (att.LexicalAttention(1.3), att.LexicalAttention(0.4, {f"w{i}": i / 7 for i in range(kinds)})):
            n, s1, s2 = p.far(chunks, (0, 4, size))
            for c, t in enumerate(chunks):
                m = p.matrix(t)
                for x, k in enumerate((0, 4, size)):
                    far = [m[i, j] for i in range(size) for j in range(size) if i - j > k]
                    assert n[c, x] == len(far) and s1[c, x] == pytest.approx(sum(far)) and s2[c, x] == pytest.approx(sum(v * v for v in far))
