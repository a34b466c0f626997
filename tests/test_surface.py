"""Streams against batches, SQL functions, pipeline stages, sources and sinks."""

import tempfile

import numpy as np
from pyspark.ml import Pipeline
from pyspark.sql import functions as F

from fardep import streaming as st
from fardep.config import TIER_T
from fardep.functions import surface
from fardep.operators.chunks import chunk_fixed, tokenize
from fardep.operators.ranks import rank_by_grid, rank_scales, sketch_grid
from fardep.operators.score import precomputed_lds, score_chunks, score_documents
from fardep.plans.pipeline import build_curriculum
from fardep.sources import tables as src

KEYS = ["chunk_id", "k", "lds_q"]


def rows(df, *cols):
    return sorted(tuple(r) for r in df.select(*cols).collect())


def landed(spark, sf, tmp_path, name, parts=3):
    src.read_table(spark, sf, name).repartition(parts).write.parquet(str(tmp_path / name))
    return str(tmp_path / name)


def test_streamed_scores_and_ranks_equal_the_batch(spark, sf, tmp_path):
    path = landed(spark, sf, tmp_path, "documents")
    batch = score_documents(src.read_table(spark, sf, "documents"), 64, TIER_T.ks)
    stream = st.score_stream(st.read_documents(spark, path, files_per_trigger=1), 64, TIER_T.ks)
    got = st.run_once(stream, "s_scores", str(tmp_path / "c1"))
    assert rows(got, *KEYS) == rows(batch, *KEYS)
    grid = sketch_grid(batch, 500)
    exact = {(r.chunk_id, r.k): r.rnk for r in rank_scales(batch).collect()}
    ranked = st.run_once(st.rank_against_grid(stream, grid), "s_ranks", str(tmp_path / "c2"))
    assert rows(ranked, "chunk_id", "k", "rnk") == rows(rank_by_grid(batch, grid), "chunk_id", "k", "rnk")
    assert max(abs(r.rnk - exact[r.chunk_id, r.k]) for r in ranked.collect()) <= len(exact) / 3 * 0.02 + 2
    labelled = st.run_once(st.join_labels(stream, src.read_table(spark, sf, "labels")), "s_labels", str(tmp_path / "c3"))
    assert labelled.count() == batch.join(src.read_table(spark, sf, "labels").select("doc_id", "quality"), "doc_id", "left").count()
    sums = st.run_once(st.select_stream(st.rank_against_grid(stream, grid), 0, TIER_T.ks), "s_kept", str(tmp_path / "c4"))
    assert sums.count() == batch.select("chunk_id").distinct().count()


def test_streamed_batches_hold_every_chunk_once(spark, sf, tmp_path):
    path = landed(spark, sf, tmp_path, "documents")
    docs = st.read_documents(spark, path, files_per_trigger=1)
    got = st.run_once(st.batch_stream(docs.select(F.col("doc_id").cast("string").alias("chunk_id")), 4, 3), "s_batches", str(tmp_path / "c")).collect()
    ids = [r.chunk_id for r in got]
    assert len(ids) == len(set(ids)) and 200 - 3 * 3 <= len(ids) <= 200
    per = {}
    for r in got:
        per.setdefault(r.batch_id, []).append(r.slot)
    assert all(sorted(v) == [1, 2, 3, 4] for v in per.values())


def events(spark, sf, tmp_path):
    ev = src.read_table(spark, sf, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    ev.coalesce(1).write.parquet(str(tmp_path / "events"))
    return ev, spark.readStream.schema(ev.schema).parquet(str(tmp_path / "events"))


def test_event_windows_sessions_and_follow_ups(spark, sf, tmp_path):
    ev, stream = events(spark, sf, tmp_path)
    for slide in (None, "15 minutes"):
        got = st.run_once(st.windows(stream, "1 hour", slide), f"s_w{bool(slide):d}", str(tmp_path / f"c{bool(slide):d}"), "complete")
        assert rows(got, "begins", "event_type", "n") == rows(st.windows(ev, "1 hour", slide), "begins", "event_type", "n")
    got = st.run_once(st.sessions(stream), "s_sessions", str(tmp_path / "c5"), "complete")
    assert rows(got, "user_id", "begins", "n") == rows(st.sessions(ev), "user_id", "begins", "n")
    pairs = st.run_once(st.follow_ups(stream.where("event_type = 'click'"), stream), "s_pairs", str(tmp_path / "c6"))
    want = st.follow_ups(ev.where("event_type = 'click'"), ev)
    assert rows(pairs, "first_id", "next_id") == rows(want, "first_id", "next_id")


def test_drift_of_scores(spark, sf):
    s = score_documents(src.read_table(spark, sf, "documents"), 64, TIER_T.ks).withColumn("ts", F.timestamp_seconds(F.col("doc_id") * 600))
    d = st.drift(s)
    assert d.agg(F.sum("n")).first()[0] == s.count() and d.where("median > upper").count() == 0


def test_sql_functions(spark, sf):
    surface.register(spark, src.read_table(spark, sf, "documents"), TIER_T)
    r = spark.sql("SELECT fd_tokens('A b\\tC') AS t, fd_halves(array('a', 'b', 'c')) AS h, fd_fraction('x') AS f").first()
    assert r.t == ["a", "b", "c"] and r.h == [["a"], ["b", "c"]] and 0 <= r.f < 1
    assert spark.sql("SELECT count(*) FROM fd_scores WHERE k = 16").first()[0] == spark.sql("SELECT count(*) FROM fd_chunks").first()[0] > 0
    pairs = spark.sql("SELECT * FROM attention_pairs(array('a', 'b', 'a', 'c'), 1)").collect()
    assert sorted((p.i, p.j) for p in pairs) == [(2, 0), (3, 0), (3, 1)]


def test_attention_files(spark, sf, tmp_path):
    from fardep.operators.attention import LexicalAttention

    surface.register(spark)
    chunks = chunk_fixed(tokenize(src.read_table(spark, sf, "documents")), 64).limit(3).cache()
    for r in chunks.collect():
        np.save(tmp_path / f"{r.chunk_id}.npy", LexicalAttention().matrix(r.tokens))
    m = spark.read.format("attention_npy").load(str(tmp_path))
    got = rows(precomputed_lds(m, (16, 32)).select("chunk_id", "k", F.round("lds", 9).alias("lds")), "chunk_id", "k", "lds")
    assert got == rows(score_chunks(chunks, (16, 32)).select("chunk_id", "k", F.round("lds", 9).alias("lds")), "chunk_id", "k", "lds")


def test_ml_pipeline(spark, sf):
    docs = src.read_table(spark, sf, "documents")
    model = Pipeline(stages=[surface.DependencyScorer(cfg=TIER_T), surface.RankSelector(share=0.5)]).fit(docs)
    kept = model.transform(docs)
    n = chunk_fixed(tokenize(docs), 64).count()
    assert abs(kept.count() / n - 0.5) < 0.05
    samples = surface.CurriculumSynthesizer(documents=docs, cfg=TIER_T).transform(kept)
    assert samples.count() == kept.count() // 4
    for stage in (surface.DependencyScorer(cfg=TIER_T), surface.RankSelector(share=0.25), model.stages[1]):
        path = f"file://{tempfile.mkdtemp()}/stage"
        stage.write().save(path)
        again = type(stage).load(path)
        assert {p.name: again.getOrDefault(p) for p in again.params} == {p.name: stage.getOrDefault(p) for p in stage.params}
    assert rows(again.transform(surface.DependencyScorer(cfg=TIER_T).transform(docs)), "chunk_id", "score") == rows(kept, "chunk_id", "score")


def test_sinks_and_sources(spark, sf, tmp_path):
    docs = src.read_table(spark, sf, "documents")
    samples = build_curriculum(docs, TIER_T)
    for fmt in ("parquet", "jsonl"):
        src.write_curriculum(samples, str(tmp_path / fmt), fmt)
    back = spark.read.parquet(str(tmp_path / "parquet"))
    assert rows(back, "sample_id", "strategy") == rows(samples, "sample_id", "strategy")
    schema = "sample_id long, tokens array<string>, strategy string"
    assert rows(src.read_corpus(spark, str(tmp_path / "jsonl"), "json", schema).select("sample_id", F.size("tokens").alias("n")), "sample_id", "n") == rows(samples, "sample_id", "n_tokens")
    src.write_chunks(chunk_fixed(tokenize(docs), 64), "chunk_store", 4)
    assert spark.table("chunk_store").count() == chunk_fixed(tokenize(docs), 64).count()
    spark.sql("DROP TABLE chunk_store")
    assert src.manifest(samples, window=256).agg(F.sum("n_samples")).first()[0] == samples.count()
    for fmt in ("csv", "orc"):
        docs.select("doc_id", "lang").write.format(fmt).save(str(tmp_path / fmt))
        assert src.read_corpus(spark, str(tmp_path / fmt), fmt, "doc_id long, lang string").count() == docs.count()
