"""Each stage of the pipeline on its own input, and the whole."""

import collections
import random

import corpus_pipeline as cp
from fardep.llm import quality, simhash, substring
from fardep.llm.common import documents


def test_stages_in_turn(spark, sf):
    docs = documents(spark, sf)
    assert [name for name, _ in cp.STAGES] == ["quality_classifier", "simhash_near_dedup", "substring_dedup", "packing"]
    kept = cp.STAGES[0][1](spark, docs, sf).cache()
    model = quality.learn(docs, spark.read.parquet(f"{sf}/labels.parquet"))
    want = {r.doc_id for r in quality.scored(docs, model).where("score >= 0.3").collect()}
    assert {r.doc_id for r in kept.collect()} == want and kept.columns == docs.columns

    one = cp.STAGES[1][1](spark, kept, sf).cache()
    groups = {r.doc_id: r.component for r in simhash.near_duplicates(kept).collect()}
    assert {r.doc_id for r in one.collect()} == {d for d, c in groups.items() if d == c} and one.columns == docs.columns

    cut = cp.STAGES[2][1](spark, one, sf).cache()
    spans = {r.doc_id for r in substring.passages(one).collect()}
    before = {r.doc_id: r.text for r in one.collect()}
    after = {r.doc_id: r.text for r in cut.collect()}
    assert cut.columns == docs.columns and all(after[d] == before[d] for d in before if d not in spans)
    assert all(d not in after or len(after[d]) < len(before[d]) for d in spans)
    assert substring.passages(cut).count() == 0 or substring.passages(cut).count() < len(spans)

    packed = cp.STAGES[3][1](spark, cut, sf)
    assert {r.doc_id for r in packed.select("doc_id").distinct().collect()} == set(after)


def planted(spark, tmp_path):
    """Good and bad texts, exact and near copies, a passage that two texts share, and odd rows."""
    rng = random.Random(17)
    vocab = ["".join(rng.choice(["ka", "lo", "mi", "ne", "ru", "so", "ta"]) for _ in range(rng.randint(2, 5))) for _ in range(6000)]
    words = lambda n: [rng.choice(vocab) for _ in range(n)]
    texts = {i: " ".join(words(150)) + "." for i in range(150)}
    junk = {i: " | ".join(words(100)) for i in range(300, 450)}
    base = texts[5].split()
    texts[161] = texts[7]
    texts[162] = " ".join([*base[:80], "changed", *base[81:]])
    passage = words(70)
    texts[163], texts[164] = " ".join(words(60) + passage + words(50)), " ".join(words(40) + passage + words(80))
    rows = [*texts.items(), *junk.items(), (None, " ".join(words(120))), (170, " ".join(words(130))), (170, " ".join(words(130)))]
    docs = spark.createDataFrame([(i, t, "en", "src1", len(t or "")) for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long")
    docs.repartition(3).write.parquet(str(tmp_path / "documents.parquet"))
    labels = spark.createDataFrame([(i, int(i < 200), 0) for i in [*range(0, 140), *range(300, 440)]] + [(None, 1, 0), (3, None, 1)], "doc_id long, quality int, toxic int")
    labels.write.parquet(str(tmp_path / "labels.parquet"))
    return texts, passage


def test_planted_cases_are_caught_and_clean_documents_stay(spark, tmp_path):
    from fardep import _tokenizer_assets
    from tokenizers import Tokenizer

    texts, passage = planted(spark, tmp_path)
    rows = cp.run(spark, str(tmp_path)).collect()
    kept = {r.doc_id for r in rows}
    clean = set(range(150)) | {163, 164, 170, None}
    assert clean <= kept and not kept & {161, 162}  # the exact and the near copy are gone, all clean documents stay
    assert len(kept - clean) <= 15  # of 150 junk documents
    library = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json"))
    count = lambda t: len(library.encode(t, add_special_tokens=False).ids) + 1
    total = {r.doc_id: r.doc_tokens for r in rows if r.doc_id not in (170, None)}
    assert all(total[i] == count(texts[i]) for i in range(150)) and total[163] == count(texts[163])
    shorter = " ".join(w for i, w in enumerate(texts[164].split()) if not 40 <= i < 110)
    assert total[164] == count(shorter)  # the later holder of the passage loses it, the first keeps it
    by = {}
    for r in rows:
        by.setdefault((r.sequence_id, r.offset), []).append(r)
    assert all(len(v) == 1 for v in by.values())
    parts = collections.Counter()
    for r in rows:
        parts[r.doc_id] += r.length
    assert all(parts[i] == total[i] for i in total)


def test_run_on_empty_and_odd_tables(spark, tmp_path):
    odd = [(None, None), (1, None), (2, ""), (2, ""), (3, " \t"), (4, "word " * 3000), (4, "x")]
    for name, rows in (("none", []), ("odd", odd)):
        folder = tmp_path / name
        spark.createDataFrame([(i, t, None, None, 0) for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long").write.parquet(str(folder / "documents.parquet"))
        spark.createDataFrame([], "doc_id long, quality int, toxic int").write.parquet(str(folder / "labels.parquet"))
        got = cp.run(spark, str(folder)).collect()
        assert {r.doc_id for r in got} <= {i for i, _ in rows} and (name == "odd") == bool(got)


def test_run_equals_the_stages(spark, sf):
    whole = cp.run(spark, sf)
    docs = documents(spark, sf)
    for _, stage in cp.STAGES:
        docs = stage(spark, docs, sf)
    cols = ["doc_id", "start", "length", "ids_crc32", "doc_tokens"]
    total = lambda df: sorted((r.doc_id, r.doc_tokens) for r in df.select(*cols).collect() if r.start == 0)
    assert total(whole) == total(docs)
