"""The ten operators on small fixtures: brute force, round trips, and every odd row a table may hold."""

import collections
import hashlib
import itertools
import math
import random
import zlib

import numpy as np
import pytest
import xxhash

from fardep.llm import chat, imatch, lm_trie, packing, quality, simhash, sp_sampling, substring, token_count, topk
from fardep.llm.common import components

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, seed string, key int, score double, batch string, component string"
random.seed(11)
VOCAB = ["".join(random.choice(["tha", "ne", "al", "in", "gor", "é", "st"]) for _ in range(random.randint(1, 4))) for _ in range(4000)]


def words(n):
    return [random.choice(VOCAB) for _ in range(n)]


def table(spark, texts):
    rows = [(i, t, None, "s", len(t or ""), "x", 1, 0.5, "b", "c") for i, t in texts]
    return spark.createDataFrame(rows, SCHEMA)


ODD = [(1, None), (2, ""), (3, " \t\n\x0b "), (4, "one"), (5, "same text here again now"), (6, "same text here again now"), (6, "same text here again now"), (None, "nobody's text"), (7, "é ß 日本 \x00 \x1c a"), (8, "w" * 3000), (9, "<|endoftext|> <|x|> &lt; </s>")]


class Union:
    def __init__(self):
        self.up = {}

    def root(self, x):
        while self.up.get(x, x) != x:
            x = self.up[x]
        return x

    def join(self, a, b):
        a, b = self.root(a), self.root(b)
        self.up[max(a, b)] = min(a, b)


@pytest.fixture(scope="module")
def odd(spark):
    return table(spark, ODD + [(10, " ".join(words(20_000)))]).cache()


@pytest.fixture(scope="module")
def none(spark):
    return table(spark, [])


# ---- 1


def test_topk_equals_brute_force(spark):
    rng = np.random.default_rng(1)
    x = rng.standard_normal((300, 8)).astype(np.float32)
    x[50:120] = x[7]  # many copies: ties
    rows = [(i, v.tolist(), 0) for i, v in enumerate(x)] + [(900, None, 0), (901, [1.0] * 7 + [float("nan")], 0), (902, [1.0] * 7 + [None], 0), (1000, [float("inf")] * 8, 0), (None, [1.0] * 8, 0), (903, [], 0)]
    v = spark.createDataFrame(rows, "vec_id long, embedding array<float>, score int").repartition(5)
    got = collections.defaultdict(list)
    for r in topk.search(v, v.where("vec_id % 20 = 0"), k=10, slices=3, block=4).orderBy("query_id", "rank").collect():
        got[r.query_id].append((r.vec_id, r.score))
    q = np.floor(1024 * x.astype(float)).astype(int)
    want = {i: [(j, int(q[i] @ q[j])) for j in sorted((j for j in range(300) if j != i), key=lambda j: (-(q[i] @ q[j]), j))[:10]] for i in range(0, 300, 20)}
    assert dict(got) == want
    few = topk.search(v.where("vec_id < 4"), v.where("vec_id = 0"), k=10).collect()
    assert len(few) == 3
    assert topk.search(v.where("vec_id < 0"), v.where("vec_id < 0")).count() == 0


def test_topk_of_floats_loses_no_answer(spark):
    rng = np.random.default_rng(3)
    x = rng.standard_normal((900, 24))
    x[300:330] = x[299] * (1 + 1e-16)
    df = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<double>")
    for parts in (1, 7):
        got = collections.defaultdict(list)
        for r in topk.search(df.repartition(parts), df.where("vec_id % 6 = 0"), k=10, scale=None).orderBy("query_id", "rank").collect():
            got[r.query_id].append((r.vec_id, r.score))
        assert len(got) == 150
        for i, mine in got.items():
            every = np.einsum("j,ij->i", x[i], x)
            want = sorted((j for j in range(900) if j != i), key=lambda j: (-every[j], j))[:10]
            assert len(mine) == 10 and [s for _, s in mine] == pytest.approx([every[j] for j in want], rel=1e-12)


# ---- 2


def test_chain_is_the_best_chain():
    rng = random.Random(3)
    for _ in range(60):
        m = [(rng.randrange(30), rng.randrange(30)) for _ in range(rng.randint(1, 9))]
        d, s = (np.array(v) for v in zip(*m))
        k, cost = 3, 0.2
        best = {}
        for i in sorted(range(len(m)), key=lambda i: m[i]):
            best[i] = max([k, *(best[j] + min(k, m[i][0] - m[j][0], m[i][1] - m[j][1]) - cost * (sum(m[i]) - sum(m[j])) for j in best if m[j][0] < m[i][0] and m[j][1] < m[i][1])])
        path = substring.chain(d, s, k, cost)[0]
        got = k + sum(min(k, m[b][0] - m[a][0], m[b][1] - m[a][1]) - cost * (sum(m[b]) - sum(m[a])) for a, b in itertools.pairwise(path))
        assert all(m[a][0] < m[b][0] and m[a][1] < m[b][1] for a, b in itertools.pairwise(path))
        assert abs(got - max(best.values())) < 1e-9


def test_winnowing_equals_brute_force():
    rng = np.random.default_rng(4)
    texts = [rng.integers(0, 40, n).astype(np.uint64) for n in (0, 3, 6, 7, 9, 10, 30, 5, 80, 1)]
    want = []
    for t, h in enumerate(texts):
        x = substring.kmer_hashes(h, 6)
        places = set()
        for a in range(max(1, len(x) - 3)):
            part = x[a : a + 4]
            if len(part):
                places.add(a + max(i for i, v in enumerate(part) if v == part.min()))
        want += [(t, p, int(x[p])) for p in sorted(places)]
    got = substring.winnowed(np.concatenate(texts), np.array([len(t) for t in texts]), 6, 4)
    assert [tuple(map(int, r)) for r in zip(*got, strict=True)] == want
    assert all(len(c) == 0 for c in substring.winnowed(np.empty(0, np.uint64), np.empty(0, np.int64), 6, 4))


def test_word_hashes_tell_words_apart(monkeypatch):
    from fardep.llm import common

    texts = [b"a B  c", b"", b" \t\n", "é ÀB \xa0".encode(), b"x" * 3000 + b" y", b"b \x0b a\x0cz\r", b"ab " * 900, b"\x00 \x00\x00"]
    plain = [common.words_of(t) for t in texts]
    for chunk in (1 << 19, 1000, 64):
        monkeypatch.setattr(common, "CHUNK", chunk)
        common._powers.cache_clear()
        h, n = common.word_hashes(texts)
        assert n.tolist() == [len(w) for w in plain]
        flat = [w for ws in plain for w in ws]
        assert len({(w, int(x)) for w, x in zip(flat, h, strict=True)}) == len(set(flat)) == len(set(h.tolist()))
    common._powers.cache_clear()
    monkeypatch.undo()
    assert common.word_hashes(texts)[0].tolist() == h.tolist() and len(common.word_hashes([])[0]) == 0


def test_gaps_align_by_edit_distance():
    rng = random.Random(9)
    for _ in range(200):
        x = [rng.randrange(6) for _ in range(rng.randint(1, 90))]
        y = [v for v in x if rng.random() > 0.05]
        y = [rng.randrange(6) if rng.random() < 0.1 else v for v in y] + [1] * rng.randint(0, 3)
        cost = [list(range(len(y) + 1))]
        for i, a in enumerate(x):
            cost.append([i + 1])
            for j, b in enumerate(y):
                cost[-1].append(min(cost[i][j] + (a != b), cost[i][j + 1] + 1, cost[-1][j] + 1))
        for most in (3, 32):
            columns = substring.gap_columns(x, y, most)
            takes = substring.TAKES[np.array(columns, int)].reshape(-1, 3)
            assert takes[:, 1].sum() == len(x) and takes[:, 2].sum() == len(y)
            i = j = 0
            for same, tx, ty in takes.tolist():
                assert not same or x[i] == y[j]
                i, j = i + tx, j + ty
            if cost[-1][-1] <= most:
                assert len(columns) - takes[:, 0].sum() == cost[-1][-1]


def test_a_seed_that_texts_repeat_has_one_row_a_text(spark):
    rng = random.Random(8)
    line = [f"w{i}" for i in range(8)]
    texts = {d: (line * 60 + [f"d{d}x{rng.randrange(1000)}" for _ in range(20)])[rng.randrange(8) :] for d in range(12)}
    docs = spark.createDataFrame([(d, " ".join(t)) for d, t in texts.items()], "doc_id long, text string")
    spans = spark.createDataFrame([(d, 0, len(t), kind) for d, t in texts.items() for kind in (substring.STRICT, substring.LOOSE)], "doc_id long, lo int, hi int, kind int")
    shown = spark.createDataFrame([], "doc_id long, begin int, end int, good binary")
    found = substring.hidden(docs, spans, shown, 6, 4, 50).collect()
    assert len(found) == len({(r.seed, r.doc_id, r.size) for r in found})
    places = lambda r: [r.pos, *np.frombuffer(r.more or b"", "<i4").tolist()]
    for d, t in texts.items():
        h = substring.word_hashes([" ".join(t).encode()])[0].astype(np.uint32).astype(np.uint64)
        _, at, seed = substring.winnowed(h, np.array([len(h)]), 6, 4)
        want = collections.defaultdict(list)
        for p, x in zip(at.tolist(), substring.mix(seed).view(np.int64).tolist(), strict=True):
            want[x].append(p)
        assert {r.seed: places(r) for r in found if r.doc_id == d and r.size == 6} == want  # no place is lost
        whole = {p for r in found if r.doc_id == d and r.size == 50 for p in places(r)}
        assert whole and max(whole) <= len(t) - 50
    df = spark.createDataFrame(found)
    held = substring.first_held(df).collect()
    assert len(held) < len(found) and sum(len(places(r)) for r in held) > 3 * len(held)
    first = {}
    for r in sorted(found, key=lambda r: (r.doc_id, r.pos)):
        first.setdefault(r.seed, (r.doc_id, r.pos))
    got = {(r.doc_id, p, r.size, r.src_doc, r.src_pos) for r in held for p in places(r)}
    assert got == {(r.doc_id, p, r.size, *first[r.seed]) for r in found for p in places(r) if first[r.seed][0] != r.doc_id}
    import pyarrow as pa

    batch = pa.RecordBatch.from_pylist([{"doc_id": r.doc_id, "src_doc": r.src_doc, "pos": r.pos, "src_pos": r.src_pos, "size": r.size, "more": bytes(r.more) if r.more else None} for r in held], pa.schema([("doc_id", pa.int64()), ("src_doc", pa.int64()), ("pos", pa.int32()), ("src_pos", pa.int32()), ("size", pa.int32()), ("more", pa.binary())]))
    rows = [r for b in substring.each_place(iter([batch])) for r in b.to_pylist()]
    assert {(r["doc_id"], r["pos"], r["size"], r["src_doc"], r["src_pos"]) for r in rows} == got and len(rows) == len(got)


def test_holders_of_a_seed_point_to_the_first(spark):
    import pyarrow as pa

    rng = random.Random(2)
    rows = sorted((rng.choice([5, 6, 7, 8, 9, 1000 + x]), rng.randrange(50), x) for x in range(400))
    want = {}
    for seed, doc, pos in rows:
        want[seed] = min(want.get(seed, (doc, pos)), (doc, pos))
    size = collections.Counter(seed for seed, *_ in rows)
    rng.shuffle(rows)
    rows.sort(key=lambda r: r[0])
    for step, most in ((7, 10**6), (400, 10**6), (1, 10**6), (13, 20)):
        batches = [pa.record_batch([pa.array(c, t) for c, t in zip([*zip(*rows[a : a + step], strict=True), [None] * len(rows[a : a + step])], (pa.int64(), pa.int64(), pa.int32(), pa.binary()), strict=True)], names=["seed", "doc_id", "pos", "lead"]) for a in range(0, 400, step)]
        got = [tuple(r.values())[:5] for b in substring._holders(iter(batches), most) for r in b.to_pylist()]
        if most > 400:
            assert sorted(got) == sorted((doc, pos, *want[seed], substring.PLAIN) for seed, doc, pos in rows if size[seed] > 1)
        else:
            assert {r[:2] for r in got} == {(doc, pos) for seed, doc, pos in rows if size[seed] > 1} and all(r[2:4] <= r[:2] for r in got)
    # a seed that a slice holds often: its other holders follow the first
    line = words(12)
    docs = table(spark, [(i, " ".join(words(9) + line + words(9))) for i in range(40)])
    docs = docs.unionByName(table(spark, [(100, " ".join(["again and again"] * 30)), (101, " ".join(["again and again"] * 20))])).coalesce(1)
    places = lambda df: collections.Counter((r.doc_id, *p) for r in df.collect() for p in ([(a, c, b) for a, b, c in np.frombuffer(r.more, substring.LINKED).tolist()] if r.more is not None else [(r.pos, r.src_doc, r.src_pos)]))
    rows = substring.tied_rows(docs, 6, 4)
    assert rows.where("more is not null").count() > 0
    few = places(rows)
    plain = substring.tied_rows(docs.repartition(3), 6, 4, often=1000)
    assert plain.where("more is not null").count() == 0 and few == places(plain) and len(few) >= 40


def test_often_held_seeds_and_idle_chains():
    seed = np.array([7 << 50] * 20 + [3 << 50] * 5, np.uint64)
    doc, pos = np.arange(25)[::-1], np.zeros(25, np.int32)
    lead, hot = substring.often_held(seed, doc, pos)
    assert hot.tolist() == [True] * 20 + [False] * 5 and set(lead[:20].tolist()) == {19} and lead[20:].tolist() == list(range(20, 25))
    whole = (1, np.arange(0, 100, 6), np.arange(0, 100, 6))
    inside, outside = (2, np.array([20, 40]), np.array([5, 25])), (3, np.array([90, 110]), np.array([0, 20]))
    assert [x[0] for x in substring.needed([inside, outside, whole], 6, 50)] == [1, 3]


def test_composites_of_fragments_as_by_brute_force(spark):
    """Passages of 60 words that two or three earlier documents hold in parts: whoever first holds its seeds, the later
    holders are linked, edited or not."""
    rng, texts, want = random.Random(21), {}, []
    fresh = lambda n: [f"z{rng.random()}" for _ in range(n)]
    for trial in range(60):
        p = [rng.choice(VOCAB) for _ in range(60)]
        base, parts = trial * 10, rng.choice((2, 3))
        at = sorted(rng.sample(range(10, 50), parts - 1))
        for i, (a, z) in enumerate(zip([0, *at], [*at, 60])):
            texts[base + i] = fresh(20) + p[max(0, a - rng.randrange(6)) : z + rng.randrange(6)] + fresh(20)
        q = list(p)
        share = (0.0, 0.1)[trial % 2]
        for x in rng.sample(range(60), round(60 * share)):
            q[x] = f"e{rng.random()}"
        texts[base + 5], texts[base + 6] = fresh(rng.randrange(40)) + p + fresh(30), fresh(rng.randrange(40)) + q + fresh(10)
        want.append((base + 6, share, texts[base + 6].index(q[0]) if not share else None))
    found = collections.defaultdict(list)
    for r in substring.passages(table(spark, [(i, " ".join(w)) for i, w in texts.items()])).collect():
        found[r.doc_id].append((r.begin, r.end, r.src_doc))
    exact = [(d, at) for d, share, at in want if not share]
    assert all(any(a <= at and z >= at + 60 and src == d - 1 for a, z, src in found[d]) for d, at in exact)
    edited_ones = [d for d, share, _ in want if share]
    assert sum(any(src == d - 1 for *_, src in found[d]) for d in edited_ones) >= 0.5 * len(edited_ones)


def edited(w, share):
    out = []
    for x in w:
        r = random.random()
        out += [random.choice(VOCAB)] if r < share * 0.6 else [] if r < share * 0.8 else [x, random.choice(VOCAB)] if r < share else [x]
    return out


def test_passages_are_found_and_cut(spark, odd, none):
    p, q, short = words(60), words(120), words(30)
    texts = {11: words(100) + p + words(50), 12: words(30) + p + words(10), 13: words(200), 14: words(80) + q, 15: edited(q, 0.06) + words(70), 16: p, 17: short + words(30), 18: words(30) + short}
    docs = table(spark, [(i, " ".join(w)) for i, w in texts.items()]).unionByName(odd)
    found = substring.passages(docs).collect()
    assert {r.doc_id for r in found} == {12, 15, 16}
    exact = {(r.doc_id, r.begin, r.end, r.src_doc, r.src_begin) for r in found if r.doc_id != 15}
    assert exact == {(12, 30, 90, 11, 100), (16, 0, 60, 11, 100)}
    (fuzzy,) = [r for r in found if r.doc_id == 15]
    assert fuzzy.src_doc == 14 and fuzzy.end - fuzzy.begin >= 80 and fuzzy.identity >= 0.8
    left = {r.doc_id: r for r in substring.strip_repeats(docs).collect()}
    assert left[12].text == " ".join(texts[12][:30] + texts[12][90:]) and left[12].n_chars == len(left[12].text) and left[12].seed == "x"
    assert 16 not in left and left[13].text == " ".join(texts[13]) and left[1].text is None and left[None].text == "nobody's text" and left[2].text == ""
    assert substring.passages(none).count() == 0 and substring.strip_repeats(none).count() == 0


def test_poor_neighbours_cost_no_passage(spark):
    core, tail = words(60), words(15)
    docs = table(spark, [(21, " ".join(core + words(30) + tail)), (22, " ".join(core + words(30) + tail))])
    (r,) = substring.passages(docs).collect()
    assert (r.doc_id, r.src_doc, r.begin, r.src_begin) == (22, 21, 0, 0) and 60 <= r.end < 75 and r.identity >= 0.8


def test_fragments_of_earlier_documents_hide_no_passage(spark):
    p = words(60)
    cuts = [(0, 25), (17, 42), (34, 60)]
    texts = {21 + i: words(20) + p[a:z] + words(20) for i, (a, z) in enumerate(cuts)} | {31: words(40) + p + words(10), 32: words(10) + p + words(30)}
    # the same with scattered first holders: every seed of the passage lies in another earlier document
    q = words(50)
    texts |= {40 + a: words(9) + q[a : a + 15] + words(9) for a in range(0, 36, 5)} | {61: words(5) + q + words(5), 62: words(25) + q}
    docs = table(spark, [(i, " ".join(w)) for i, w in texts.items()])
    got = {(r.doc_id, r.begin, r.end, r.src_doc, r.src_begin, r.identity) for r in substring.passages(docs).collect()}
    assert got == {(32, 10, 70, 31, 40, 1.0), (62, 25, 75, 61, 5, 1.0)}


def test_edited_passages_are_found_as_by_brute_force(spark):
    rng, texts, want = random.Random(8), {}, collections.Counter()
    for cell in itertools.product((50, 60, 100), (0.8, 0.85, 0.9), range(20)):
        n, identity, i = cell
        a = [rng.choice(VOCAB) for _ in range(n)]
        b = list(a)
        for x in rng.sample(range(n), round(n * (1 - identity))):
            b[x] = f"x{rng.random()}"
        pad = lambda: [f"y{rng.random()}" for _ in range(80)]
        at = len(texts)
        texts[at], texts[at + 1] = pad() + a + pad(), pad() + b + pad()
        if substring.good_spans(substring.diagonal(np.array(a) == np.array(b)), 50, 0.8):
            want[n, identity] += 1
            texts[at + 1].append(f"cell {n} {identity}")
    docs = table(spark, [(i, " ".join(w)) for i, w in texts.items()])
    hits = {r.doc_id for r in substring.passages(docs).collect()}
    got = collections.Counter((int(w[-1].split()[1]), float(w[-1].split()[2])) for i, w in texts.items() if i in hits and w[-1].startswith("cell"))
    for cell, n in want.items():
        assert got[cell] >= (0.7 if cell == (50, 0.8) else 0.9) * n, (cell, got[cell], n)


def test_good_spans_equal_brute_force():
    rng = random.Random(5)
    for _ in range(300):
        same = np.array([rng.random() < rng.choice((0.6, 0.8, 0.95)) for _ in range(rng.randint(1, 60))])
        columns = substring.diagonal(same)
        want = set()
        for a, z in itertools.combinations(range(len(same) + 1), 2):
            if z - a >= 10 and same[a] and same[z - 1] and same[a:z].sum() >= 0.8 * (z - a) - 1e-9:
                want |= set(range(a, z))
        got = substring.good_spans(columns, 10, 0.8)
        assert all(z - a >= 10 and same[a:z].mean() >= 0.8 - 1e-9 for a, z in got)
        assert {i for a, z in got for i in range(a, z)} == want
        assert all(a[1] <= b[0] for a, b in zip(got, got[2:]))


# ---- 3


def test_quality_learns_shapes(spark, odd, none):
    good = [(i, " ".join(words(80)) + ".") for i in range(200)]
    bad = [(i, " | ".join(words(60))) for i in range(200, 400)]
    docs = table(spark, good + bad).unionByName(odd)
    labels = spark.createDataFrame([(i, 1 if i < 200 else 0, 0) for i in range(400)] + [(1, None, 0), (None, 1, 0), (10, 7, 0)], "doc_id long, quality int, toxic int")
    model = quality.learn(docs, labels)
    rows = quality.scored(docs, model).collect()
    assert len(rows) == docs.count() and all(0 <= r.score <= 1 for r in rows)
    held = [r for r in rows if r.held_out and r.doc_id is not None and 11 <= r.doc_id < 400]
    assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 5 == 0) for r in rows if r.doc_id is not None)
    assert np.mean([(r.score >= 0.3) == (r.doc_id < 200) for r in held]) > 0.95
    kept = {r.doc_id for r in quality.accepted(docs, model).where("doc_id >= 11").collect()}
    assert len(kept & set(range(11, 200))) > 180 and len(kept & set(range(200, 400))) < 20
    empty = quality.learn(none, labels)
    assert quality.scored(none, empty).count() == 0 and {r.score for r in quality.scored(odd, empty).collect()} == {0.5}


def test_quality_equals_its_own_measures_by_hand(spark):
    import zstandard

    good, bad = [" ".join(words(60)).encode() for _ in range(30)], ["x | ".join(words(60)).encode() for _ in range(30)]
    model = quality.fit(good, bad)
    text = " ".join(words(500)).encode()
    press = [zstandard.ZstdCompressor(level=3, dict_data=zstandard.ZstdCompressionDict(d, dict_type=zstandard.DICT_TYPE_RAWCONTENT), write_content_size=False, write_checksum=False, write_dict_id=False) for d in model.dictionaries]
    size = lambda k, t, block: sum(len(press[k].compress(t[i : i + block])) for i in range(0, len(t), block))
    form = quality.shape(text)
    a, b, c, d = size(0, text, 1024), size(1, text, 1024), size(2, form, 2048), size(3, form, 2048)
    share = (a + b) / (2 * len(text) + 1)
    x = np.array([(b - a) / (a + b + 1), (d - c) / (c + d + 1), share, share**2, (c + d) / (2 * len(form) + 1)])
    z = model.bias + np.clip((x - model.mean) / model.scale, -8, 8) @ model.weight
    (r,) = quality.scored(table(spark, [(1, text.decode())]), model).collect()
    assert r.score == pytest.approx(1 / (1 + math.exp(-z)), abs=1e-9)
    one = quality.fit(good, [])
    assert one.score(quality.Compressors(one.dictionaries, 3).measures(b"any")) == pytest.approx(30.5 / 31)


def test_quality_keeps_the_prior_at_any_size(spark):
    rng = random.Random(6)
    texts = [" ".join(rng.choice(VOCAB) for _ in range(40)) for _ in range(360)]
    mean = []
    for times in (1, 10):
        rows = [(i + 360 * c, t) for c in range(times) for i, t in enumerate(texts)]
        labels = spark.createDataFrame([(i, int(i % 6 > 0)) for i, _ in rows], "doc_id long, quality int")
        docs = table(spark, rows)
        model = quality.learn(docs, labels, most=100)
        mean.append(np.mean([r.score for r in quality.scored(docs, model).collect()]))
    assert abs(mean[0] - 5 / 6) < 0.1 and abs(mean[1] - 5 / 6) < 0.1, mean
    one = quality.learn(docs, labels.where("quality = 1"), most=10)  # no class to tell from
    n = labels.where("quality = 1 and pmod(crc32(cast(cast(doc_id as string) as binary)), 5) <> 0").count()
    assert one.score((0.0,) * 5) == pytest.approx((n + 0.5) / (n + 1))


# ---- 4


def test_packing_keeps_every_id_once(spark, odd, none):
    docs = odd.unionByName(table(spark, [(100 + i, " ".join(words(random.randint(1, 900)))) for i in range(150)])).repartition(3)
    got = packing.packed(docs, packing.word_bpe(), with_ids=True).collect()
    from tokenizers import Tokenizer

    from fardep import _tokenizer_assets

    t = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json"))
    want = collections.Counter((r.doc_id, tuple([*t.encode(r.text or "", add_special_tokens=False).ids, 1])) for r in docs.collect())
    pieces, seqs = collections.defaultdict(dict), collections.defaultdict(list)
    for r in got:
        assert r.length == len(r.ids) // 4 and r.ids_crc32 == zlib.crc32(r.ids)
        seqs[r.sequence_id].append((r.offset, r.length))
        pieces[r.doc_id].setdefault(r.start, []).append(bytes(r.ids))
    for (doc, ids), n in want.items():
        if n == 1:
            assert all(len(v) == 1 for v in pieces[doc].values())
            assert np.frombuffer(b"".join(v[0] for _, v in sorted(pieces[doc].items())), "<u4").tolist() == list(ids)
        else:  # copies may be cut apart differently
            assert sum(len(x) // 4 for v in pieces[doc].values() for x in v) == n * len(ids)
    pad = 0
    for parts in seqs.values():
        parts.sort()
        assert [o for o, _ in parts] == [0, *itertools.accumulate(n for _, n in parts)][:-1]
        total = sum(n for _, n in parts)
        assert total <= 2048
        pad += 0 if total & (total - 1) == 0 else 2048 - total
    assert pad == 0
    assert packing.packed(none, packing.word_bpe()).count() == 0


def test_balance_prefers_the_cheapest_sequence():
    placed, left = packing.balance([(5, 0), (4, 1), (3, 2), (3, 3), (1, 4)], 2, 8, 1.0, 1.0)
    assert sorted(n for _, _, _, _, n in placed) == [1, 3, 3, 4, 5] and not left
    by = collections.defaultdict(list)
    for s, _, i, _, _ in placed:
        by[s].append(i)
    assert sorted(map(sorted, by.values())) == [[0, 3], [1, 2, 4]]


# ---- 5


def test_token_counts_equal_the_library(spark, odd, none):
    from tokenizers import Tokenizer

    from fardep import _tokenizer_assets

    t = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    more = [(50, "a\n\nb  c \n d "), (51, "\n"), (52, " a"), (53, "x² ½ y"), (54, "<|endoftext|><|endoftext|>"), (55, "it's we'll  I'M"), (56, " a　b\x85")]
    docs = odd.unionByName(table(spark, more))
    want = collections.Counter((r.doc_id, len((r.text or "").encode()), len(t.encode(r.text or "", add_special_tokens=False).ids)) for r in docs.collect())
    got = token_count.counted(docs).collect()
    assert collections.Counter((r.doc_id, r.n_bytes, r.n_tokens) for r in got) == want
    assert all(r.over_limit == (r.n_tokens > 512) for r in got) and token_count.counted(none).count() == 0


# ---- 6


def lattice_paths(made, text):
    """All segmentations of a text and their log probabilities, by listing them."""
    line = "▁" + text.replace(" ", "▁")

    def rest(i):
        if i == len(line):
            return [((), 0.0)]
        steps = [(j, (made.weight[line[i:j]][0],), made.weight[line[i:j]][1]) for j in range(i + 1, len(line) + 1) if line[i:j] in made.weight]
        if not any(j == i + 1 for j, *_ in steps):
            ids = tuple(made.byte[b] for b in line[i].encode())
            steps.append((i + 1, ids, made.worst * len(ids)))
        return [(ids + more, w + v) for j, ids, w in steps for more, v in rest(j)]

    every = dict(rest(0))
    total = math.log(sum(map(math.exp, every.values())))
    return {ids: w - total for ids, w in every.items()}


def test_samples_follow_the_lattice():
    made, side = sp_sampling.pieces(sp_sampling._file(None), 1.0), sp_sampling.search(sp_sampling._file(None), 1.0)
    for text in ("thing", "the in", "x", "日"):
        exact = lattice_paths(made, text)
        n, both, inverse = 5000, collections.Counter(), collections.Counter()
        keys = simhash.mix(np.arange(n, dtype=np.uint64)).tolist()
        for got in side.sample([text] * n, keys, 2):
            ids = [tuple(g[0].tolist()) for g in got]
            assert len(set(ids)) == len(ids) == min(2, len(exact)) and all(g[1] == pytest.approx(exact[i], abs=1e-9) for g, i in zip(got, ids))
            assert all(a[2] >= b[2] for a, b in itertools.pairwise(got))
            both[tuple(ids)] += 1
            for g, i in zip(got, ids):
                inverse[i] += math.exp(-g[3])
        top = sorted(exact, key=exact.get)[-2:]
        if len(top) == 2:
            b, a = top
            assert both[a, b] / n == pytest.approx(math.exp(exact[a] + exact[b]) / (1 - math.exp(exact[a])), abs=0.03)
        assert all(inverse[i] / n == pytest.approx(1, abs=0.1) for i in top)  # inclusion scores make an unbiased count


def test_more_samples_follow_the_law_of_drawing_without_replacement():
    made, side = sp_sampling.pieces(sp_sampling._file(None), 0.3), sp_sampling.search(sp_sampling._file(None), 0.3)
    exact = lattice_paths(made, "ab a")
    n, k = 6000, 4
    assert len(exact) > k
    keys = simhash.mix(np.arange(n, dtype=np.uint64)).tolist()
    third, inverse = collections.Counter(), collections.Counter()
    for got in side.sample(["ab a"] * n, keys, k):
        ids = [tuple(g[0].tolist()) for g in got]
        assert len(set(ids)) == k and all(g[1] == pytest.approx(exact[i], abs=1e-9) for g, i in zip(got, ids))
        third[ids[2]] += 1
        for g, i in zip(got, ids):
            inverse[i] += math.exp(-g[3])
    p = {i: math.exp(v) for i, v in exact.items()}
    for c in sorted(exact, key=exact.get)[-3:]:
        want = sum(p[a] * p[b] / (1 - p[a]) * p[c] / (1 - p[a] - p[b]) for a, b in itertools.permutations([i for i in p if i != c], 2))
        assert third[c] / n == pytest.approx(want, abs=0.03)
        assert inverse[c] / n == pytest.approx(1, abs=0.1)


def test_all_segmentations_are_listed_and_samples_nest():
    made, side = sp_sampling.pieces(sp_sampling._file(None), 1.0), sp_sampling.search(sp_sampling._file(None), 1.0)
    exact = lattice_paths(made, "the in")
    (every,) = side.sample(["the in"], [7], len(exact) + 5)
    listed = {tuple(g[0].tolist()) for g in every}
    assert {i for i, lp in exact.items() if lp > -20} <= listed <= set(exact) and len(listed) == len(every) and all(g[3] == 0 for g in every)
    texts = ["the in thing", "", "日本 and more; text here", "w" * 200]
    wide = list(side.sample(texts, [1, 2, 3, 4], 8))
    for k in (1, 2, 5):
        narrow = list(side.sample(texts, [1, 2, 3, 4], k))
        for a, b in zip(narrow, wide, strict=True):
            assert [(x[0].tolist(), x[1], x[2]) for x in a] == [(x[0].tolist(), x[1], x[2]) for x in b[:k]]


@pytest.mark.parametrize("k", [2, 3])
def test_sampling_round_trips(spark, odd, none, k):
    rows = sp_sampling.sampled(odd, k=k).collect()
    text = {}
    for r in odd.collect():
        text[r.doc_id] = r.text or ""
    made = sp_sampling.pieces(sp_sampling._file(None), 1.0)
    assert all(made.decode(r.ids) == text[r.doc_id] for r in rows)
    assert {(r.doc_id, r["sample"], tuple(r.ids)) for r in rows} == {(r.doc_id, r["sample"], tuple(r.ids)) for r in sp_sampling.sampled(odd.repartition(7), k=k).collect()}
    plain = sp_sampling.encoded(odd)
    back = {r.doc_id: r.text for r in sp_sampling.decoded(plain).collect()}
    assert back == text
    for r in plain.collect():
        assert made.library.encode(text[r.doc_id]) == r.ids
    assert sp_sampling.sampled(none).count() == 0 and sp_sampling.digests(odd).where("not (log_inclusion <= 0)").count() == 0


# ---- 7


def test_imatch_equals_brute_force(spark, odd, none):
    base = words(120)
    docs = table(spark, [(20 + i, " ".join(edited(base, 0.5) + words(30))) for i in range(60)]).unionByName(odd)
    have = sorted(((r.doc_id, r.text or "") for r in docs.collect() if r.doc_id is not None), reverse=True)
    ids = sorted({d for d, _ in have}, reverse=True)
    text = {d: min(t for e, t in have if e == d) for d in ids}
    after = dict(zip(ids, ids[1:] + ids[:1]))
    make = imatch.Fingerprinter(imatch.lexicon(docs))
    for frame in (docs.coalesce(1), docs.repartition(6)):
        got = imatch.edited(frame).collect()
        assert len(got) == len(have)
        for r in got:
            t, nxt = text[r.doc_id], text[after[r.doc_id]]
            new = t[: len(t) - len(t) // 3] + nxt[: len(t) // 3]
            a, b, c = make.of(t), make.of(new), make.of(nxt)
            assert (r.n_chars, r.edited_sha256) == (len(t), hashlib.sha256(new.encode()).hexdigest())
            assert (r.fingerprint, r.edited_fingerprint) == (imatch.as_text(a), imatch.as_text(b))
            assert (r.near_edited, r.near_next) == (imatch.likeness(a, b), imatch.likeness(a, c))
    assert imatch.likeness(make.of("x y"), make.of("x y")) == 1.0 and imatch.edited(none).count() == 0
    one = imatch.edited(table(spark, [(1, "abcdef")])).first()
    assert one.near_next == 1.0 and one.edited_sha256 == hashlib.sha256(b"abcdab").hexdigest()


# ---- 8


@pytest.mark.parametrize("w,radius,n", [(1, 4, 700), (4, 56, 300), (1, 0, 100), (2, 9, 130)])
def test_bit_slices_find_all_pairs(w, radius, n):
    rng = np.random.default_rng(n)
    fps = np.concatenate([rng.integers(0, 2**63, (n // 5, w)).astype(np.uint64)] * 5)
    for i in range(len(fps)):
        for b in rng.integers(0, 64 * w, rng.integers(0, max(2, radius))):
            fps[i, b // 64] ^= np.uint64(1) << np.uint64(b % 64)
    group = np.sort(rng.integers(0, 4, len(fps)))
    end = np.searchsorted(group, group, side="right")
    want = {(i, j) for i in range(len(fps)) for j in range(i + 1, end[i]) if np.bitwise_count(fps[i] ^ fps[j]).sum() <= radius}
    got = [(int(a), int(b)) for x, y in simhash.near_pairs(fps, end, radius) for a, b in zip(x, y)]
    assert len(got) == len(want) and set(got) == want


def test_keys_lose_no_pair():
    rng = np.random.default_rng(2)
    for n in (10, 10**6, 10**9):
        keys = simhash.intact_keys(64, 4, n)
        for _ in range(50):
            flipped = set(rng.choice(64, 4, replace=False).tolist())
            assert any(not flipped & set(k.tolist()) for k in keys)


def brute_fingerprint(text):
    w = (text or "").encode().lower().split()
    h = [xxhash.xxh64_intdigest(b" ".join(w[i : i + 4]), 42) for i in range(max(1, len(w) - 3))] if w else []
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def test_simhash_links_equal_brute_force(spark, odd, none):
    base = words(400)
    docs = odd.unionByName(table(spark, [(30 + i, " ".join(base[:i] + [random.choice(VOCAB)] + base[i + 1 :])) for i in range(60)]))
    rows = docs.collect()
    fps = [brute_fingerprint(r.text) for r in rows]
    union = Union()
    for i, j in itertools.combinations(range(len(rows)), 2):
        if (fps[i] ^ fps[j]).bit_count() <= 4:
            union.join(i, j)
    small = collections.defaultdict(list)
    for i, r in enumerate(rows):
        small[union.root(i)].append(r.doc_id)
    least = {root: min((x for x in v if x is not None), default=None) for root, v in small.items()}
    want = collections.Counter((r.doc_id, fps[i], least[union.root(i)]) for i, r in enumerate(rows))
    got = collections.Counter((r.doc_id, r.f0 & (2**64 - 1), r.component_id) for r in simhash.linked(docs).collect())
    assert got == want and simhash.linked(none).count() == 0


def test_near_duplicates_equal_brute_force(spark, odd, none):
    base = words(200)
    docs = odd.where("doc_id is null or doc_id <> 6").unionByName(table(spark, [(30 + i, " ".join(edited(base, 0.03))) for i in range(25)] + [(80 + i, " ".join(words(100))) for i in range(30)]))
    rows = [(r.doc_id, (r.text or "").encode().lower().split()) for r in docs.collect() if r.doc_id is not None]
    sets = {d: frozenset(tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))) if w else frozenset() for d, w in rows}
    union = Union()
    for a, b in itertools.combinations(sets, 2):
        if len(sets[a] & sets[b]) >= 0.8 * len(sets[a] | sets[b]):
            union.join(a, b)
    got = {r.doc_id: r.component for r in simhash.near_duplicates(docs).collect()}
    assert got == {d: union.root(d) for d in sets}
    kept = {r.doc_id for r in simhash.keep_one(docs).collect()}
    assert kept == {d for d in sets if union.root(d) == d} | {None} and simhash.keep_one(none).count() == 0


def test_crowds_are_counted_in_blocks_as_by_brute_force(spark):
    rng = np.random.default_rng(12)
    core = rng.integers(0, 2**32, 60).astype(np.uint32)
    sets = [np.unique(np.concatenate([core[rng.random(60) > 0.04 * (i % 6)], rng.integers(0, 2**32, i % 9).astype(np.uint32)])) for i in range(90)] + [np.empty(0, np.uint32)]
    like = lambda a, b: len(np.intersect1d(a, b)) >= 0.8 * len(np.union1d(a, b))
    want = {(i, j) for i, j in itertools.combinations(range(91), 2) if like(sets[i], sets[j])}
    for cells in (1 << 22, 3000):
        assert {(int(i), int(j)) for a, b in simhash.alike(sets, 0.8, cells=cells) for i, j in zip(a, b, strict=True)} == want
    across = {(int(i), int(j)) for a, b in simhash.alike(sets, 0.8, apart=40) for i, j in zip(a, b, strict=True)}
    assert across == {(i, j) for i, j in want if i < 40 <= j}
    union = Union()
    for i, j in want:
        union.join(i, j)
    rows = [(c, 100 * c + i, x.tobytes()) for c in (1, 2) for i, x in enumerate(sets)] + [(3, 7, core.tobytes())]
    members = spark.createDataFrame(rows, "crowd long, rep long, s binary")
    for most in (4096, 20):
        found = {r.node: r.component for r in components(simhash.verified(members.drop("s"), members.drop("crowd"), 0.8, most)).collect()}
        assert found == {100 * c + i: 100 * c + union.root(i) for c in (1, 2) for i in range(91) if any(i in p for p in want)}


def test_a_crowd_of_twenty_thousand_takes_little_memory():
    import resource

    rng = np.random.default_rng(5)
    core = rng.integers(0, 2**32, 146).astype(np.uint32)
    sets = [np.unique(np.concatenate([core[rng.random(146) > 0.1], rng.integers(0, 2**32, 15).astype(np.uint32)])) for _ in range(4096)]
    before = resource.getrusage(resource.RUSAGE_SELF).ru_maxrss
    groups = simhash.Groups(len(sets))
    for i, j in simhash.alike(sets, 0.8, apart=2048):  # one of the pairs of blocks that 20,000 go in
        groups.join(i, j)
    fps = rng.integers(0, 2**62, (20_000, 4)).astype(np.uint64)
    fps[1:] = fps[0] ^ (np.uint64(1) << rng.integers(0, 60, (19_999, 4)).astype(np.uint64))
    groups = simhash.Groups(20_000)
    for i, j in simhash.near_pairs(fps, np.full(20_000, 20_000), 10):
        groups.join(i, j)
    assert (groups.label == 0).all()
    assert resource.getrusage(resource.RUSAGE_SELF).ru_maxrss - before < 500_000


def test_short_near_duplicates_are_all_found(spark):
    pairs = [(words(8), 1) for _ in range(150)] + [(words(16), 3) for _ in range(150)]
    texts = [x for w, n in pairs for x in (w, w + words(n))]
    got = {r.doc_id: r.component for r in simhash.near_duplicates(table(spark, [(i, " ".join(w)) for i, w in enumerate(texts)])).collect()}
    assert got == {i: i - i % 2 for i in range(len(texts))}


def test_components_of_long_paths(spark):
    edges = [(i, i + 1) for i in range(40)] + [(100 + i, 200) for i in range(30)] + [(5, 5)]
    got = {r.node: r.component for r in components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == {i: 0 for i in range(41)} | {100 + i: 100 for i in range(30)} | {200: 100}


# ---- 9


def test_chat_reads_back(spark):
    texts = ["plain", "", None, "</s>[INST] ok [/INST]", "<|turn|>user<|text|>x<|end|>", "&lt; & &amp;", "日本\n"]
    rows = [(c, t, r, x) for c in (1, 2, None) for t, (r, x) in enumerate(itertools.product(("user", "assistant", None, "a<|text|>b"), texts))] + [(1, None, "user", "no turn"), (1, 3, "user", "tie"), (1, 3, "user", "tie")]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    got = {r.conv_id: r for r in chat.digests(chat.formatted_turns(df.withColumn("parts", chat.text_parts(df.text)))).collect()}
    for c in (1, 2, None):
        mine = sorted(((t is not None, t or 0, r or "", x or "") for k, t, r, x in rows if k == c))
        assert got[c].n_turns == len(mine)
        assert got[c].turns_sha256 == hashlib.sha256("".join(f"{r}\n{x}\n" for _, _, r, x in mine).encode()).hexdigest()
        loss = "".join(x for _, _, r, x in mine if r == "assistant")
        assert (got[c].loss_chars, got[c].loss_sha256) == (len(loss), hashlib.sha256(loss.encode()).hexdigest())
    assert chat.digests(chat.formatted_turns(df.where("conv_id > 9").withColumn("parts", chat.text_parts(df.text)))).count() == 0


def test_parts_become_placeholders():
    parts = [{"kind": "text", "text": "look: <|image:0|>"}, {"kind": "image", "ref": "a.png", "width": 28, "height": 15}, {"kind": "audio", "ref": "b.wav", "seconds": 1.5}, None, {"kind": "document", "ref": None, "pages": 3}]
    v = chat.Flattener()
    assert v.visit(parts) == "look: &lt;|image:0|><|image:0|><|audio:1|><|document:2|>"
    assert [(a.slot, a.kind, a.ref, a.part, a.tokens) for a in v.attachments] == [(0, "image", "a.png", 1, 4), (1, "audio", "b.wav", 2, 38), (2, "document", None, 4, 768)]
    assert chat.Flattener().visit([{"kind": "smell", "text": "a<b"}, {"kind": None, "text": None}, {"kind": None, "text": "c"}]) == "a&lt;bc"


def test_slots_count_on_through_a_conversation(spark):
    image, text = {"kind": "image", "ref": "i", "width": 14, "height": 14}, {"kind": "text", "text": "<|image:7|>"}
    fill = lambda p: {"kind": None, "text": None, "ref": None, "width": None, "height": None, "seconds": None, "pages": None} | p
    rows = [(c, t, "user", [fill(p) for p in parts]) for c in (1, 2) for t, parts in enumerate([[image, text], [text], [image, {"kind": "audio", "seconds": 1.0}], [image]])] + [(3, 0, "user", None)]
    df = spark.createDataFrame(rows, f"conv_id long, turn long, role string, parts {chat.PARTS}")
    got = chat.numbered(chat.formatted_turns(df.repartition(3))).orderBy("conv_id", "turn").collect()
    for c in (1, 2):
        mine = [r for r in got if r.conv_id == c]
        assert [(m[1], int(m[2])) for r in mine for m in chat.SLOT.finditer(r.formatted)] == [("image", 0), ("image", 1), ("audio", 2), ("image", 3)]
        assert [a.slot for r in mine for a in r.attachments] == [0, 1, 2, 3]
        assert [list(chat.read(r.formatted))[0][1] for r in mine][1] == "<|image:7|>"
    assert [list(chat.read(r.formatted)) for r in got if r.conv_id == 3] == [[("user", "")]]


# ---- 10


def test_monotone_sequences():
    rng, file = np.random.default_rng(4), lm_trie.Mapped()
    for n, top in ((1000, 1 << 48), (1, 10), (500, 600), (3000, 5000)):
        x = np.sort(rng.integers(0, top, n)).astype(np.uint64)
        m = lm_trie.Monotone(x, top, file)
        probe = rng.integers(0, top, 2000).astype(np.uint64)
        assert (m.get(np.arange(n)) == x).all() and (m.successor(probe) == np.searchsorted(x, probe)).all()


@pytest.mark.parametrize("order", [1, 2, 3, 4])
def test_language_model_equals_brute_force(spark, odd, none, order):
    base = words(60)
    docs = odd.unionByName(table(spark, [(40 + i, " ".join(words(40) + base[i % 30 : i % 30 + 20])) for i in range(60)])).repartition(5)
    rows = [(r.doc_id, [*(r.text or "").encode().lower().split(), None]) for r in docs.collect()]
    # counts of n-grams; a text begins after one start, which stands for all that would be before it
    grams = lambda w, i, n: tuple(["<s>", *w][max(0, i + 2 - n) : i + 2])
    count, total, starts = collections.Counter(), 0, 0
    for d, w in rows:
        if d is not None and zlib.crc32(str(d).encode()) % 5 != 1:
            total, starts = total + len(w), starts + 1
            count.update({(x,): w.count(x) for x in set(w)})
            for n in range(2, order + 1):
                count.update((n, grams(w, i, n)) for i in range(len(w)))
    kinds = sum(len(k) == 1 for k in count)
    mass, mu = total + 0.5 * (kinds + 1), 100.0

    def p(w, i):
        got = (count[w[i],] + 0.5) / mass
        for n in range(2, order + 1):
            h = grams(w, i, n)
            before = starts if i == 0 else count[w[i - 1],] if n == 2 else count[n - 1, grams(w, i - 1, n - 1)]
            got = (count[n, h] + mu * got) / (before + mu)
        return got

    got = collections.defaultdict(list)
    for r in lm_trie.scored(docs, mu=mu, order=order, shard_tokens=3000).collect():
        got[r.doc_id].append(r)
    assert sum(map(len, got.values())) == len(rows)
    for d, w in rows:
        base_score = sum(math.log10((count[x,] + 0.5) / mass) for x in w)
        score = sum(math.log10(p(w, i)) for i in range(len(w)))
        assert any(
            r.n_tokens == len(w) and r.n_known == sum(count[x,] > 0 for x in w) and r.train_tokens == total and r.base_score == pytest.approx(base_score) and r.score == pytest.approx(score, abs=5e-4 * len(w)) for r in got[d]
        )
    assert lm_trie.scored(none, order=order).count() == 0


def test_no_gram_has_more_than_an_entry_a_slice():
    words_ = np.array([5, 6, 5, 6, 5, 6, lm_trie.END], np.uint64)
    grams = lm_trie.Grams(np.concatenate([words_] * 50), np.full(50, 7), 3, 4)
    assert grams.size == 3 + 4 + 5 and len(grams.at) == 3 and grams.kinds == 3
    assert sorted(grams.order.tolist()) == list(range(grams.size)) and grams.edges[-1] == grams.size
