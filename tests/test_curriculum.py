"""Hand-made fixtures and invariants of the curriculum engine."""

import dataclasses
import itertools
import math
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from fardep.config import TIER_T, CurriculumConfig
from fardep.operators import attention as att
from fardep.operators import measures as ms
from fardep.operators import score as sc
from fardep.operators.chunks import chunk_fixed, tokenize
from fardep.operators.ranks import TIES, aggregate_ranks, rank_by_grid, rank_scales, select_top, sketch_grid
from fardep.operators.synth import interleave, layout_report, random_concat, restore, sample_batches, within_budget
from fardep.plans import queries as plans
from fardep.plans import surrogate
from fardep.plans.pipeline import build_curriculum, final_scores
from fardep.sources import tables as src


def numbered(spark, n):
    return tokenize(spark.createDataFrame([(1, " ".join(f"t{i}" for i in range(n)))], "doc_id long, text string"))


def starts_of(spark, n, mode, stride=None):
    return [r.start for r in chunk_fixed(numbered(spark, n), 4, mode, stride).orderBy("start").collect()]


def test_chunk_starts(spark):
    assert starts_of(spark, 10, "cover") == [0, 3, 6]
    assert starts_of(spark, 10, "anchors3") == [0, 3, 6]
    assert starts_of(spark, 10, "stride", 4) == [0, 4, 6]
    assert [starts_of(spark, n, "cover") for n in (4, 5, 3)] == [[0], [0, 1], []]


@pytest.mark.parametrize("n", [4, 7, 16, 17, 41])
def test_cover_leaves_nothing_out(n):
    starts = sc.chunk_starts(n, 4)
    assert starts[0] == 0 and starts[-1] == n - 4 and all(b - a <= 4 for a, b in zip(starts, starts[1:]))


def test_edge_texts(spark):
    rows = [(1, None), (2, ""), (3, " \t\n"), (4, "one"), (5, "a a a a"), (6, "A a\ta\r\na")]
    got = {r.doc_id: r.n_tokens for r in tokenize(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == {1: 0, 2: 0, 3: 0, 4: 1, 5: 4, 6: 4}


def test_uniform_attention(spark):
    rows = [("c", i, j, 1 / (i + 1)) for i in range(4) for j in range(i + 1)]
    m = spark.createDataFrame(rows, "chunk_id string, i int, j int, m double")
    got = {r.k: r for r in sc.precomputed_lds(m, (0, 1, 2, 3), alpha=2.0).collect()}
    assert [got[k].n_pairs for k in range(4)] == [6, 3, 1, 0]
    assert got[0].attn_mean == pytest.approx(23 / 72) and got[1].attn_mean == pytest.approx(5 / 18) and got[1].attn_var == pytest.approx(1 / 648)
    assert got[1].lds == pytest.approx(89 / 324) and got[2].attn_var == 0 and got[3].lds is None


@pytest.mark.parametrize("how", [{}, {"direction": "literal_upper"}, {"exclude_first_key": True}])
def test_listed_matrices_score_like_their_entries(spark, how):
    rng = random.Random(3)
    chunks = spark.createDataFrame([(f"c{x}", [rng.choice("abcd") for _ in range(n)]) for x, n in enumerate([16, 5, 16, 1, 0, 9])], "chunk_id string, tokens array<string>")
    listed = sc.matrices(chunks, digits=12)
    assert {r.chunk_id: len(r.m) for r in listed.collect()} == {f"c{x}": n * (n + 1) // 2 for x, n in enumerate([16, 5, 16, 1, 0, 9])}
    whole = {r.chunk_id: att.LexicalAttention().matrix(r.tokens) for r in chunks.collect() if r.tokens}
    assert all(m == pytest.approx(whole[r.chunk_id][i, j], abs=1e-12) for r in listed.collect() for i, j, m in zip(r.i, r.j, r.m, strict=True))
    if how.get("direction"):
        listed = listed.select("chunk_id", F.col("j").alias("i"), F.col("i").alias("j"), "m")
    entries = listed.select("chunk_id", F.explode(F.arrays_zip("i", "j", "m")).alias("x")).select("chunk_id", "x.*")
    values = lambda df: {(r.chunk_id, r.k): (r.n_pairs, None if r.lds is None else round(r.lds, 10), r.lds_q is None) for r in df.collect() if r.chunk_id != "c4"}
    got = sc.precomputed_lds(listed, (0, 3, 15), alpha=2.0, **how)
    assert values(got) == values(sc.precomputed_lds(entries, (0, 3, 15), alpha=2.0, **how)) and len(values(got)) == 15
    assert got.where("chunk_id = 'c4'").select("n_pairs").distinct().collect() == [(0,)]


@pytest.mark.parametrize("name", ["attn_precomputed_lds", "attn_literal_upper", "attn_missing_worst"])
def test_precomputed_queries_deal_no_entries(spark, sf, name):
    plan = plans.QUERIES[name](spark, sf)._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan


def test_lexical_by_hand():
    p = att.LexicalAttention(beta=math.log(3))
    n, s1, _ = p.far([["a", "b", "a", "c"]], (1,))
    assert n[0, 0] == 3 and s1[0, 0] / 3 == pytest.approx(16 / 63)
    m = p.matrix(["a", "b", "a", "c"])
    assert m.sum(axis=1) == pytest.approx(np.ones(4)) and np.triu(m, 1).sum() == 0


@pytest.mark.parametrize("provider", [att.LexicalAttention(), att.FirstLayerAttention(), att.FirstLayerAttention(rope=att.Rope("banded", 4.0, window=16), n_key_heads=2), att.FirstLayerAttention(rope=att.Rope("linear", 2.0))])
def test_far_sums_equal_the_matrix(provider):
    rng = np.random.default_rng(3)
    tokens = [f"w{i}" for i in rng.integers(0, 9, 40)]
    m = provider.matrix(tokens)
    assert m.sum(axis=1) == pytest.approx(np.ones(40)) and np.allclose(np.triu(m, 1), 0)
    n, s1, s2 = provider.far([tokens], (0, 5, 38, 39))
    for x, k in enumerate((0, 5, 38, 39)):
        far = np.array([m[i, j] for i in range(40) for j in range(40) if i - j > k])
        assert (n[0, x], s1[0, x], s2[0, x]) == pytest.approx((len(far), far.sum(), (far**2).sum()))


def test_head_aggregation_and_layers():
    tokens = [f"w{i % 7}" for i in range(20)]
    one = att.FirstLayerAttention(heads=0).far([tokens], (4,))[1]
    best = att.FirstLayerAttention(heads="max_score").far([tokens], (4,))[1]
    mean = att.FirstLayerAttention(heads="mean_score").far([tokens], (4,))[1]
    assert best >= one - 1e-12 and mean == pytest.approx(att.FirstLayerAttention().far([tokens], (4,))[1])
    with pytest.raises(ValueError):
        att.FirstLayerAttention(layer=2)


def test_sampled_rows_come_near():
    tokens = [f"w{i % 11}" for i in range(200)]
    exact = att.LexicalAttention().far([tokens], (32,))
    some = att.SampledRows(att.LexicalAttention(), 0.5, 1).far([tokens], (32,))
    assert some[1][0, 0] / some[0][0, 0] == pytest.approx(exact[1][0, 0] / exact[0][0, 0], rel=0.25)


def test_arrow_and_relational_scores_agree(spark, sf):
    docs = src.read_table(spark, sf, "documents")
    arrow = sc.score_documents(docs, 64, (16, 48)).select("chunk_id", "k", "lds_q")
    relational = sc.score_relational(chunk_fixed(tokenize(docs), 64), (16, 48)).select("chunk_id", "k", "lds_q")
    assert arrow.count() == relational.count() > 0
    off = arrow.join(relational.withColumnRenamed("lds_q", "other"), ["chunk_id", "k"]).where("abs(lds_q - other) > 1")
    assert off.count() == 0


def scored(spark, columns):
    rows = [(c, k, v) for k, values in columns.items() for c, v in zip("xyzw", values)]
    return spark.createDataFrame(rows, "chunk_id string, k int, lds_q long")


def test_rank_sum_by_hand(spark):
    r = rank_scales(scored(spark, {1: [9, 5, 1], 2: [1, 2, 3]}), "range")
    sums = {x.chunk_id: x.score for x in aggregate_ranks(r).collect()}
    assert sums == {"x": 4, "y": 4, "z": 4}


def test_ties_by_hand(spark):
    s = scored(spark, {1: [5, 5, 3, 1]})
    want = {"min": [3, 3, 2, 1], "max": [4, 4, 2, 1], "avg": [3.5, 3.5, 2, 1], "dense": [3, 3, 2, 1], "ordinal": [3, 4, 2, 1]}
    for ties in TIES:
        for method in ("window", "range") + (("histogram",) if ties != "ordinal" else ()):
            got = {r.chunk_id: r.rnk for r in rank_scales(s, method, ties).collect()}
            assert [got[c] for c in "xyzw"] == want[ties], (ties, method)


def test_selection_counts_and_thresholds(spark):
    s = spark.createDataFrame([("x", 5), ("y", 5), ("z", 3), ("w", 1)], "chunk_id string, score long")
    ids = lambda df: sorted(r.chunk_id for r in df.collect())
    assert ids(select_top(s, 0.5)) == ["x", "y"] and ids(select_top(s, 0.25)) == ["x"]
    assert ids(select_top(s, 0.25, "threshold")) == ["x", "y"] and ids(select_top(s, 1.0)) == ["w", "x", "y", "z"]
    assert select_top(s.where("score > 9"), 0.5).count() == 0


def test_methods_agree_on_many_rows(spark):
    rng = np.random.default_rng(0)
    rows = [(f"c{i}", k, int(v)) for k in (1, 2) for i, v in enumerate(rng.integers(0, 300, 2000))]
    s = spark.createDataFrame(rows, "chunk_id string, k int, lds_q long")
    want = {(r.chunk_id, r.k): r.rnk for r in rank_scales(s, "window").collect()}
    for method in ("range", "histogram"):
        assert {(r.chunk_id, r.k): r.rnk for r in rank_scales(s, method).collect()} == want
    off = [abs(r.rnk - want[r.chunk_id, r.k]) for r in rank_by_grid(s, sketch_grid(s, 200)).collect()]
    assert max(off) <= 2000 * 3 / 200
    assert sum(r.rnk for r in rank_scales(s.where("k = 1"), "range", "avg").collect()) == 2000 * 2001 / 2


def fixture_samples(spark, docs, mix, **how):
    rows = [(c, list(t)) for c, t in docs]
    chunks = spark.createDataFrame(rows, "chunk_id string, tokens array<string>")
    batches = spark.createDataFrame([(0, i + 1, c) for i, (c, _) in enumerate(docs)], "batch_id long, slot int, chunk_id string")
    return interleave(batches, chunks, mix, **how)


def test_interleaving_by_hand(spark):
    docs = [("1", "abcd"), ("2", "efgh"), ("3", "ijk")]
    text = lambda mix, **how: "".join(fixture_samples(spark, docs, mix, **how).first().tokens)
    assert text("ordered") == "abefi" + "cdghjk" and text("mirrored") == "abefi" + "jkghcd" and text("concat") == "abcdefghijk"
    assert text("ordered", larger="first") == "abefij" + "cdghk"
    assert text("ordered", separator="|") == "ab|ef|i|cd|gh|jk|"


def test_gaps_by_hand(spark):
    docs = [(str(i), "x" * 8) for i in range(4)]
    gap = lambda mix: [r.gap for r in layout_report(fixture_samples(spark, docs, mix)).orderBy("slot").collect()]
    assert gap("ordered") == ms.expected_gap(4, 8, "ordered") == [12.0] * 4
    assert gap("mirrored") == ms.expected_gap(4, 8, "mirrored") == [24, 16, 8, 0]


def test_curriculum_invariants(spark, sf):
    docs = src.read_table(spark, sf, "documents")
    samples = build_curriculum(docs, TIER_T).cache()
    assert samples.count() > 0 and samples.where("n_tokens <> 256 or n_docs <> 4 or size(tokens) <> 256").count() == 0
    used = samples.select(F.explode("layout").alias("x")).groupBy("x.chunk_id").count()
    assert used.where("count <> 2").count() == 0  # two halves, one batch
    chunks = chunk_fixed(tokenize(docs), 64)
    back = restore(samples).join(chunks.select("chunk_id", F.col("tokens").alias("t")), "chunk_id")
    assert back.count() == used.count() and back.where("tokens <> t").count() == 0
    kinds = {r.strategy for r in samples.select("strategy").distinct().collect()}
    assert kinds == {"mirrored", "ordered"}
    small, large = (within_budget(samples, n).select("sample_id") for n in (2_000, 4_000))
    assert small.count() == 7 and small.exceptAll(large).count() == 0


def test_partitions_do_not_change_the_curriculum(spark, sf):
    docs = src.read_table(spark, sf, "documents")
    digest = lambda d: sorted((r.sample_id, r.h) for r in build_curriculum(d, TIER_T).select("sample_id", F.xxhash64("tokens").alias("h")).collect())
    assert digest(docs.coalesce(1)) == digest(docs.repartition(9))


def test_points_and_positions_choose_alike(spark):
    rng = np.random.default_rng(5)
    rows = [(f"c{i:03}", k, int(v)) for k in (1, 2, 3) for i, v in enumerate(rng.permutation(100))]
    s = spark.createDataFrame(rows, "chunk_id string, k int, lds_q long")
    up = {r.chunk_id: r.score for r in aggregate_ranks(rank_scales(s)).collect()}
    down = {r.chunk_id: r.score for r in aggregate_ranks(rank_scales(s, order="position")).collect()}
    assert all(up[c] + down[c] == 3 * 101 for c in up)


def test_batches_are_disjoint(spark):
    kept = spark.createDataFrame([(f"c{i}",) for i in range(103)], "chunk_id string")
    b = sample_batches(kept, 8)
    assert b.count() == 96 and b.select("chunk_id").distinct().count() == 96
    assert sample_batches(kept, 8, remainder="keep").count() == 103
    assert sample_batches(kept, 8, replacement=True, epochs=3).count() == 304
    assert sample_batches(kept.limit(3), 8).count() == 0


def test_config_is_checked():
    with pytest.raises(ValueError):
        CurriculumConfig(length=64, ks=(63,))
    with pytest.raises(ValueError):
        CurriculumConfig(mix={"sideways": 1.0})
    assert CurriculumConfig(length=4096, target_tokens=65536).n_docs == 16 and CurriculumConfig().ks == (64, 128, 192)


def test_uniform_model_has_the_perplexity_of_its_size(spark):
    train = spark.createDataFrame([(0, list("abcdefg"))], "sample_id long, tokens array<string>")
    model = ms.CacheModel(train, buckets=3, lambdas=(1.0, 0.0, 0.0), delta=0.0)
    rows = spark.createDataFrame([(1, "x", list("gfedcba" * 2), 14)], "doc_id long, corpus string, tokens array<string>, n_tokens int")
    for r in ms.perplexity(model, rows, (2, 7, 14)).collect():
        assert r.ppl == pytest.approx(7.0)


def test_models_fitted_together_equal_those_fitted_alone(spark, sf, monkeypatch):
    """In slices of the hash order so small that samples begin in one and end in another, or a third."""
    monkeypatch.setattr(surrogate, "SLICE_CHUNKS", 6)
    docs = src.read_table(spark, sf, "documents").where("doc_id < 60").select("doc_id", "text", "lang")
    docs = docs.unionByName(spark.createDataFrame([(1000, None, "en"), (1001, "", "en"), (1002, " \n", "de"), (1003, "a\nb\ta " * 50, "en"), (None, "a b " * 50, "en")], docs.schema))
    train, rows = ms.split_corpus(docs, 0.3)[0], docs.where("doc_id % 3 = 0 or doc_id > 999")
    models = {"base": None, "concat": (False, {"concat": 1.0}), "full": (True, TIER_T.mix)}
    got = {(r.model, r.lang, r.context): (r.n_tokens, r.ppl) for r in surrogate.perplexities(train, rows, TIER_T, models, (5, 64, 300), 8, corpus="lang").collect()}
    samples = {n: build_curriculum(train, dataclasses.replace(TIER_T, mix=m[1]), filtered=m[0]) for n, m in models.items() if m}
    samples["base"] = chunk_fixed(tokenize(train), 64).select(F.col("chunk_id").alias("sample_id"), "tokens")
    asked = tokenize(rows).join(rows.select("doc_id", "lang"), "doc_id")
    want = {(n, r.lang, r.context): (r.n_tokens, pytest.approx(r.ppl, rel=1e-9)) for n, s in samples.items() for r in ms.perplexity(ms.CacheModel(s, buckets=8), asked, (5, 64, 300), "lang").collect()}
    assert got == want and len(want) > 9


def test_surrogate_tasks_write_and_shuffle_no_samples(spark, sf, monkeypatch):
    def never(*_, **__):
        raise AssertionError("samples of a model are made")

    monkeypatch.setattr(plans, "build_curriculum", never)
    monkeypatch.setattr(ms, "CacheModel", never)
    assert len(plans.QUERIES["surrogate_tasks"](spark, sf).collect()) == 12


def test_numbers_packed_in_planes():
    keys = np.array([0, 3, 2**40, 2**64 - 1], np.uint64)
    counts = np.array([[1, 1, 0], [5, 7, 2**32 - 1], [0, 0, 9], [3, 0, 3]])
    assert (surrogate.keys_of(surrogate.packed_keys(keys)) == keys).all() and (surrogate.counts_of(surrogate.packed_counts(counts), 3) == counts.T).all()


def test_printed_means(spark):
    got = {(r.model, r.category): r.mean_score for r in ms.task_report(ms.printed_scores(spark)).collect()}
    assert [round(got[m, None], 3) for m in ms.MODELS] == [30.496, 31.053, 30.601, 31.261]


def test_logged_scores_are_means_of_tasks(spark):
    rows = [(0, "a", "2024-01-01 05:10:00", 1.0), (4, "a", "2024-02-01 05:59:59", 3.0), (0, "a", "2024-01-01 06:00:00", 8.0), (-1, "b", "2024-01-01 00:00:00", None), (3, "b", "2024-01-01 00:00:00", 5.0), (None, "a", "2024-01-01 05:00:00", 9.0), (0, None, "2024-01-01 05:00:00", 9.0)]
    events = spark.createDataFrame(rows, "user_id long, event_type string, ts string, value double").withColumn("ts", F.col("ts").cast("timestamp_ntz"))
    got = {(r.model, r.task): (r.category, r.score) for r in ms.logged_scores(events).collect()}
    assert got == {("base", "a_5"): ("a", 2.0), ("base", "a_6"): ("a", 8.0), ("full", "b_0"): ("b", 5.0)}
    means = {(r.model, r.category): (r.mean_score, r.n_tasks) for r in ms.task_report(ms.logged_scores(events)).collect()}
    assert means == {("base", "a"): (5.0, 2), ("base", None): (5.0, 2), ("full", "b"): (5.0, 1), ("full", None): (5.0, 1)}


@pytest.mark.parametrize("name", ["task_means", "task_deltas"])
def test_task_queries_read_a_table(spark, sf, name):
    df = plans.QUERIES[name](spark, sf)
    assert df.inputFiles() and len(df.select("category").distinct().collect()) == 6


def test_task_deltas_read_events_themselves(spark, sf):
    df = plans.QUERIES["task_deltas"](spark, sf)
    assert [f.rsplit("/", 1)[1] for f in df.inputFiles()] == ["events.parquet"]
    assert df._jdf.queryExecution().executedPlan().toString().count("FileScan") == 1  # in one pass, with no table of its own between


def test_deltas_of_models_without_the_other(spark):
    rows = [("full", "a", 2.0), ("base", "a", 5.0), ("base", "b", 1.0), ("full", None, None), ("base", None, 4.0)]
    got = {tuple(r) for r in ms.ablation_deltas(spark.createDataFrame(rows, "model string, category string, mean_score double")).collect()}
    assert got == {("full", "a", 2.0, 0.0), ("base", "a", 5.0, 3.0), ("full", None, None, None), ("base", None, 4.0, None)}


def test_heatmap_mass_is_the_number_of_rows(spark, sf):
    chunks = chunk_fixed(tokenize(src.read_table(spark, sf, "documents")), 64).limit(20)
    mass = ms.attention_heatmap(chunks).groupBy("chunk_id").agg(F.sum("mass").alias("m"))
    assert mass.where("abs(m - 64) > 1e-9").count() == 0


def test_high_scores_attend_farther(spark, sf):
    docs = src.read_table(spark, sf, "documents")
    fin = final_scores(docs, TIER_T)
    chunks = chunk_fixed(tokenize(docs), 64)
    ends = []
    for sign in (1, -1):
        ids = select_top(fin.withColumn("score", sign * F.col("score")), 0.1).select("chunk_id")
        ends.append(ms.longrange_contrast(ms.attention_heatmap(chunks.join(ids, "chunk_id"))).first().contrast)
    assert ends[0] > ends[1]


# ---- odd rows, ties and clashing names


def odd_documents(spark):
    w = lambda tag, n: " ".join(f"{tag}{i % 37}" for i in range(n))
    rows = [(1, w("a", 64)), (1, w("b", 64)), (None, w("c", 64)), (None, w("d", 64)), (2, None), (3, ""), *((i, w(f"e{i}x", 64 + i)) for i in range(4, 12))]
    return spark.createDataFrame([(i, t, "en", "src1", 0, 1, 2, 3, "x") for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long, cuts int, place int, _v int, chunk_id string")


def test_null_and_repeated_ids_give_samples_of_the_right_length(spark):
    docs = odd_documents(spark)
    for filtered in (True, False):
        got = build_curriculum(docs, dataclasses.replace(TIER_T, share=1.0), filtered=filtered).collect()
        assert got and all(r.n_tokens == len(r.tokens) == 256 and len({x.chunk_id for x in r.layout}) == 4 for r in got)
        tokens = {t for r in got for t in r.tokens}
        assert not any(t[0] in "cd" for t in tokens) and not ({"a0", "b0"} <= tokens)
    from fardep.sources.tables import one_per_id

    assert {(r.doc_id, r.text[:2]) for r in one_per_id(docs).collect() if r.doc_id == 1} == {(1, "a0")}
    assert chunk_fixed(tokenize(docs), 64).where("doc_id is null").count() == 0


def test_clashing_columns_survive(spark):
    scored = spark.createDataFrame([(f"{i}:0", i % 5, i, -i, "k", i) for i in range(40)], "chunk_id string, score int, cuts int, place int, _v string, __fd_rows int")
    kept = select_top(scored.drop("__fd_rows"), 0.25)
    assert kept.columns == ["chunk_id", "score", "cuts", "place", "_v"] and kept.count() == 10
    assert {(r.cuts, r.place) for r in kept.collect()} <= {(i, -i) for i in range(40)}
    lds = spark.createDataFrame([(f"{i}:0", k, i * k, 9, 8) for i in range(20) for k in (1, 2)], "chunk_id string, k int, lds_q long, _m int, _r int")
    for method in ("window", "histogram", "range"):
        got = {(r.chunk_id, r.k): r.rnk for r in rank_scales(lds, method).collect()}
        assert got == {(f"{i}:0", k): i + 1 for i in range(20) for k in (1, 2)}


def test_empty_tables_give_empty_results(spark):
    none = odd_documents(spark).limit(0)
    assert build_curriculum(none, TIER_T).count() == 0 and build_curriculum(none, TIER_T, filtered=False).count() == 0
    ids = spark.createDataFrame([], "chunk_id string, score long")
    assert select_top(ids).count() == 0 and select_top(ids, method="threshold").count() == 0
    for how in ({}, {"distinct_docs": True}, {"replacement": True, "epochs": 2}, {"remainder": "keep"}):
        assert sample_batches(ids, 4, **how).count() == 0
    chunks = spark.createDataFrame([], "chunk_id string, tokens array<string>")
    assert all(random_concat(chunks, 10, pack=p).count() == 0 for p in ("fixed", "split", "whole"))


def test_a_million_equal_values_are_spread(spark):
    from fardep.operators.ranks import PART, laid_out, positions

    rows = spark.range(1_000_000).select(F.lit(7).alias("score"), F.col("id").cast("string").alias("chunk_id"))
    spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", "false")
    try:
        sizes = [r["count"] for r in laid_out(rows, [F.col("score"), F.col("chunk_id")]).groupBy(PART).count().collect()]
    finally:
        spark.conf.unset("spark.sql.adaptive.coalescePartitions.enabled")
    assert len(sizes) >= 4 and max(sizes) <= 2 * sum(sizes) / len(sizes)
    placed = positions(rows.where("cast(chunk_id as int) < 5000"), F.col("score"), ["chunk_id"], name="p")
    assert placed.agg(F.min("p"), F.max("p"), F.countDistinct("p")).first() == (1, 5000, 5000)
    first = [r.chunk_id for r in placed.where("p <= 3").orderBy("p").collect()]
    assert first == sorted(str(i) for i in range(5000))[:3]


def test_documents_stay_apart_in_batches(spark):
    kept = spark.createDataFrame([(f"{d}:{64 * c}",) for d in range(12) for c in range(1 + d % 6)], "chunk_id string")
    got = sample_batches(kept, 4, distinct_docs=True).collect()
    by = {}
    for r in got:
        by.setdefault(r.batch_id, []).append(r)
    assert len(by) == kept.count() // 4
    assert all(sorted(r.slot for r in v) == [1, 2, 3, 4] and len({r.chunk_id.split(":")[0] for r in v}) == 4 for v in by.values())


def test_texts_and_chunks_give_the_same_samples(spark, sf):
    from fardep.operators.synth import gathered, interleave, weave

    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text")
    chunks = chunk_fixed(tokenize(docs), 64)
    batches = sample_batches(chunks.select("chunk_id"), 4)
    for parts, separator in ((2, None), (3, "<sep>")):
        a = interleave(batches, chunks, {"ordered": 1, "mirrored": 1}, parts=parts, separator=separator)
        b = weave(gathered(batches, docs, 64), {"ordered": 1, "mirrored": 1}, parts=parts, separator=separator, blank=" ")
        same = a.exceptAll(b).count() + b.exceptAll(a).count()
        assert same == 0 and a.count() > 0


def test_whole_packing_is_greedy(spark):
    rng = random.Random(4)
    sizes = {f"c{i}": rng.choice([1, 3, 5, 9, 14]) for i in range(300)}
    chunks = spark.createDataFrame([(c, [c] * n) for c, n in sizes.items()], "chunk_id string, tokens array<string>")
    got = random_concat(chunks, 10, pack="whole").orderBy("sample_id").collect()
    assert sorted(t for r in got for t in set(r.tokens)) == sorted(sizes)
    assert all(r.n_tokens <= 10 or r.n_docs == 1 for r in got)
    assert all(a.n_tokens + sizes[b.tokens[0]] > 10 for a, b in itertools.pairwise(got))


def test_only_the_shuffle_by_batch_carries_tokens(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    plan = build_curriculum(docs, TIER_T)._jdf.queryExecution().executedPlan().toString()
    exchanges = [line for line in plan.splitlines() if "Exchange hashpartitioning" in line or "Exchange rangepartitioning" in line]
    keys = [x.split("hashpartitioning(")[1].split("#")[0] for x in exchanges if "hashpartitioning" in x]
    assert keys.count("batch_id") == 1 and set(keys) <= {"batch_id", "doc_id", "__fd_part"} and len(keys) == len(exchanges)
