"""The experiment workloads on a scale factor: prints Markdown tables of every measure for the controls and the factorial
grid. Usage: python benches/experiments.py [sf_dir] [tier T|S|M]."""

from __future__ import annotations

import dataclasses
import os
import sys

sys.path.insert(0, os.path.dirname(os.path.dirname(os.path.abspath(__file__))))


def main(sf_dir: str = "/root/testdata/sf0.01", tier: str = "S") -> None:
    from pyspark.sql import SparkSession
    from pyspark.sql import functions as F

    from fardep import config
    from fardep.functions.expressions import held_out
    from fardep.operators import measures as ms
    from fardep.operators.chunks import chunk_fixed, tokenize
    from fardep.operators.ranks import rank_scales, scale_agreement, select_top
    from fardep.operators.score import score_documents, with_lds
    from fardep.operators.synth import layout_report, within_budget
    from fardep.plans.pipeline import build_curriculum, final_scores
    from fardep.sources.store import stored

    cpus = os.environ.get("BENCH_CPUS", "4")
    spark = SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.driver.memory", "8g").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    cfg = getattr(config, f"TIER_{tier}")
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    train = docs.where(~held_out(F.col("text")))
    rows = docs.where(held_out(F.col("text"))).select("doc_id", "text", F.when(F.col("lang") == "en", "prose").otherwise("other").alias("corpus"))
    evaluation = stored(tokenize(rows).join(rows.select("doc_id", "corpus"), "doc_id"))
    size = cfg.length * cfg.n_docs
    contexts = tuple(c for c in (size // 32, size // 16, size // 8, size // 4, size // 2, size) if c >= 8)
    mixes = {"concat": {"concat": 1.0}, "ordered": {"ordered": 1.0}, "mirrored": {"mirrored": 1.0}, "mixed": cfg.mix}
    print(f"\n## {os.path.basename(sf_dir)}, tier {tier}: L={cfg.length}, K={cfg.ks}, N={cfg.n_docs}\n")
    print("| filter | synthesis | samples | mean gap | half-linking | " + " | ".join(f"prose ppl {c}" for c in contexts) + " | " + " | ".join(f"other ppl {c}" for c in contexts) + " |")
    print("| --- " * (5 + 2 * len(contexts)) + "|")
    for filtered in (False, True):
        for name, mix in mixes.items():
            s = stored(build_curriculum(train, dataclasses.replace(cfg, mix=mix), filtered=filtered))
            gap = layout_report(s).agg(F.avg("gap")).first()[0]
            linked = ms.half_linking(s).agg(F.avg(F.col("linked").cast("int"))).first()[0]
            ppl = {(r.corpus, r.context): r.ppl for r in ms.perplexity(ms.CacheModel(s), evaluation, contexts).collect()}
            cells = [f"{ppl.get((c, n), float('nan')):.1f}" for c in ("prose", "other") for n in contexts]
            print(f"| {'kept half' if filtered else 'none'} | {name} | {s.count()} | {gap:.0f} | {linked:.3f} | " + " | ".join(cells) + " |", flush=True)
    print("\n| tokens of curriculum | " + " | ".join(f"prose ppl {c}" for c in contexts) + " |\n| --- " + "| --- " * len(contexts) + "|")
    full = stored(build_curriculum(train, cfg))
    total = full.agg(F.sum("n_tokens")).first()[0]
    for share in (0.5, 1.0):
        part = within_budget(full, int(total * share))
        ppl = {(r.corpus, r.context): r.ppl for r in ms.perplexity(ms.CacheModel(part), evaluation, contexts).collect()}
        print(f"| {int(total * share)} | " + " | ".join(f"{ppl['prose', c]:.1f}" for c in contexts) + " |", flush=True)
    fin = stored(final_scores(docs, cfg))
    chunks = chunk_fixed(tokenize(docs), cfg.length)
    print("\n| chunks | lower-left quadrant / diagonal band |\n| --- | --- |")
    for name, sign in (("best tenth", 1), ("worst tenth", -1)):
        ids = select_top(fin.withColumn("score", sign * F.col("score")), 0.1).select("chunk_id")
        print(f"| {name} | {ms.longrange_contrast(ms.attention_heatmap(chunks.join(ids, 'chunk_id'))).first().contrast:.4f} |", flush=True)
    scores = stored(score_documents(docs, cfg.length, cfg.ks))
    print("\n| alpha | overlap of kept half with alpha 1 |\n| --- | --- |")
    from fardep.operators.ranks import aggregate_ranks

    keep = lambda a: select_top(aggregate_ranks(rank_scales(with_lds(scores.drop("lds", "lds_q"), float(a)))), 0.5).select("chunk_id")
    base = stored(keep(1))
    n = base.count()
    for a in (0, 1, 10, 100):
        print(f"| {a} | {keep(a).join(base, 'chunk_id').count() / n:.3f} |", flush=True)
    print("\n| scales | Spearman |\n| --- | --- |")
    for r in scale_agreement(rank_scales(scores)).orderBy("k1", "k2").collect():
        print(f"| {r.k1}, {r.k2} | {r.spearman:.3f} |")
    print("\n| shots | accuracy |\n| --- | --- |")
    for r in ms.many_shot(spark.read.parquet(f"{sf_dir}/embeddings.parquet"), (1, 2, 4, 8, 16)).orderBy("shots").collect():
        print(f"| {r.shots} | {r.accuracy:.3f} |")


if __name__ == "__main__":
    main(*sys.argv[1:])
