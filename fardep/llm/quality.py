"""Quality classifier by compression.

Zstandard dictionaries are built from texts labelled good and from texts labelled bad, and two more from their shapes
(runs of letters, capitals and digits reduced to one sign each), which see layout in any language. A text is cut into
blocks short enough for a dictionary to matter, and each block is compressed with either; the difference of the two
total sizes over their sum, with how far the text shrinks at all, goes into a logistic curve fitted on texts that no
dictionary saw. The result is a probability. A text is scored whole, and nothing but the text enters a score.

Learning takes a bounded sample of labelled rows (the `most` smallest hashes of doc_id per class, texts of at most
`longest` characters), so the driver's share does not grow with the data; one aggregate counts the classes over all
labelled documents, for the curve's prior. Scoring is one map over all rows.

Nulls: a null text is empty; an empty text has no blocks, all its sizes are 0. Labels that are null, or neither 0 nor 1,
teach nothing. Of a doc_id with several label rows the smallest label counts. With no labels of one class every score is
the share of good labels (0.5 with none at all). Repeated rows get equal scores; other columns are ignored.
"""

from __future__ import annotations

import dataclasses
import math
import re
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import id_text, lean, slices

BLOCK = 1024


#: Letters become a, capitals A, digits 0: what is left of a text is its shape.
SHAPE = bytes(ord("a") if 97 <= c <= 122 or c >= 128 else ord("A") if 65 <= c <= 90 else ord("0") if 48 <= c <= 57 else c for c in range(256))
RUNS = tuple((re.compile(x), y) for x, y in ((rb"a+", b"a"), (rb"A{2,}", b"U"), (rb"0+", b"0")))


def shape(text: bytes) -> bytes:
    text = text.translate(SHAPE)
    for run, to in RUNS:
        text = run.sub(to, text)
    return text


@dataclasses.dataclass(frozen=True)
class Model:
    """Dictionaries of good and bad texts and of good and bad shapes; a curve over five measures."""

    dictionaries: tuple[bytes, bytes, bytes, bytes]
    mean: tuple[float, ...]
    scale: tuple[float, ...]
    weight: tuple[float, ...]
    bias: float
    level: int = 3

    def score(self, measures: tuple[float, ...]) -> float:
        z = self.bias + sum(w * max(-8.0, min(8.0, (x - m) / s)) for w, x, m, s in zip(self.weight, measures, self.mean, self.scale, strict=True))
        return 1 / (1 + math.exp(-z)) if z >= 0 else math.exp(max(z, -700.0)) / (1 + math.exp(max(z, -700.0)))


def held_out(doc_id: int, fold: int = 0, folds: int = 5) -> bool:
    return zlib.crc32(str(doc_id).encode()) % folds == fold


class Compressors:
    """Compressed sizes under each dictionary; made once for each worker task."""

    def __init__(self, dictionaries: tuple[bytes, ...], level: int):
        import zstandard as z

        self.by = []
        for d in dictionaries:
            kind = z.ZstdCompressionDict(d, dict_type=z.DICT_TYPE_RAWCONTENT)
            kind.precompute_compress(level=level)
            self.by.append(z.ZstdCompressor(level=level, dict_data=kind, write_content_size=False, write_checksum=False, write_dict_id=False))

    def size(self, k: int, text: bytes, block: int) -> int:
        press = self.by[k].compress
        return sum(len(press(text[at : at + block])) for at in range(0, len(text), block))

    def measures(self, text: bytes) -> tuple[float, ...]:
        """Normalised size differences of the text and of its shape, then how far either shrinks at all."""
        a, b = self.size(0, text, BLOCK), self.size(1, text, BLOCK)
        form = shape(text)
        c, d = self.size(2, form, 2 * BLOCK), self.size(3, form, 2 * BLOCK)
        share = (a + b) / (2 * len(text) + 1)
        return (b - a) / (a + b + 1), (d - c) / (c + d + 1), share, share * share, (c + d) / (2 * len(form) + 1)


def dictionary(texts: list[bytes], size: int, block: int) -> bytes:
    """A dictionary of at most size bytes: zstandard's own choice of segments, or, of few texts, their blocks as they are."""
    import zstandard as z

    blocks = [t[at : at + block] for t in texts for at in range(0, len(t), block)]
    try:
        return z.train_dictionary(size, blocks).as_bytes() if sum(map(len, blocks)) > 8 * size else b"".join(blocks)[-size:]
    except z.ZstdError:
        return b"".join(blocks)[-size:]


def fit(good: list[bytes], bad: list[bytes], size: int = 64 << 10, level: int = 3, counts: tuple[int, int] | None = None) -> Model:
    """Dictionaries from half of the rarer class and as many texts of the other, so that both are as rich; the curve from
    the rest, so that no text is measured against itself. counts: good and bad rows of the table that the texts were
    drawn from; the curve's odds are carried from the texts it saw to those of the table."""
    counts = counts or (len(good), len(bad))
    fewer = min(len(good), len(bad)) // 2
    if not fewer:
        p = (counts[0] + 0.5) / (sum(counts) + 1)
        return Model((b"", b"", b"", b""), (0.0,) * 5, (1.0,) * 5, (0.0,) * 5, math.log(p / (1 - p)), level)
    seen = [x[:fewer] for x in (good, bad)]
    words = [dictionary(x, size, BLOCK) for x in seen]
    forms = [dictionary([shape(t) for t in x], size // 2, 2 * BLOCK) for x in seen]
    c = Compressors((*words, *forms), level)
    x = np.array([c.measures(t) for t in good[fewer:] + bad[fewer:]])
    y = np.array([1.0] * len(good[fewer:]) + [0.0] * len(bad[fewer:]))
    mean, scale, weight, bias = logistic(x, y)
    drawn = len(good[fewer:]) / len(bad[fewer:])
    return Model((*words, *forms), mean, scale, weight, bias + math.log(counts[0] / counts[1] / drawn), level)


def logistic(x: np.ndarray, y: np.ndarray, ridge: float = 0.1, steps: int = 60) -> tuple:
    """Newton's method with halved steps where the loss would rise; the ridge keeps separable samples finite."""
    mean, scale = x.mean(axis=0), np.maximum(x.std(axis=0), 1e-9)
    a = np.c_[np.clip((x - mean) / scale, -8, 8), np.ones(len(x))]
    w = np.zeros(a.shape[1])
    loss = lambda w: np.logaddexp(0, -(2 * y - 1) * (a @ w)).sum() + ridge / 2 * (w @ w)
    for _ in range(steps):
        p = 1 / (1 + np.exp(-np.clip(a @ w, -30, 30)))
        step = np.linalg.solve(a.T @ (a * (p * (1 - p))[:, None]) + ridge * np.eye(len(w)), a.T @ (y - p) - ridge * w)
        while loss(w + step) > loss(w) and np.abs(step).max() > 1e-9:
            step = step / 2
        w = w + step
        if np.abs(step).max() < 1e-9:
            break
    return tuple(mean.tolist()), tuple(scale.tolist()), tuple(w[:-1].tolist()), float(w[-1])


def learn(docs: DataFrame, labels: DataFrame, most: int = 2000, longest: int = 20_000, fold: int = 0, folds: int = 5) -> Model:
    """A model from labelled rows whose crc32(doc_id as text) mod folds is not fold. Two bounded reads: the ids of at most
    `most` rows a class by hash order, then their texts. The share of the classes is that of all labelled documents, so
    neither the sample nor the size of the table moves the scores."""
    usable = (
        labels.where("doc_id is not null and quality in (0, 1)").groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg(F.min("quality").alias("quality"))
        .where(F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(folds)) != fold)
        .withColumn("h", F.md5(F.col("doc_id").cast("string")))
    )
    chosen = {q: [r.doc_id for r in usable.where(F.col("quality") == q).orderBy("h", "doc_id").limit(most).select("doc_id").collect()] for q in (0, 1)}
    known = usable.join(docs.select(F.col("doc_id").cast("long").alias("doc_id")), "doc_id", "left_semi")
    counts = {r.quality: r["count"] for r in known.groupBy(F.col("quality").cast("int").alias("quality")).count().collect()}
    spark = docs.sparkSession
    ids = spark.createDataFrame([(d, q) for q, v in chosen.items() for d in v], "doc_id long, quality int")
    rows = (
        id_text(docs.where(F.length("text") <= longest)).join(F.broadcast(ids), "doc_id")  # at most 2 x most ids
        .groupBy("doc_id", "quality").agg(F.min("text").alias("text")).orderBy(F.md5(F.col("doc_id").cast("string")), "doc_id").limit(2 * most).collect()
    )
    return fit(*([bytes(r.text) for r in rows if r.quality == q] for q in (1, 0)), counts=(counts.get(1, 0), counts.get(0, 0)))


def scored(docs: DataFrame, model: Model, fold: int = 0, folds: int = 5) -> DataFrame:
    """(doc_id, held_out, score): a map over whole texts."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = Compressors(model.dictionaries, model.level)
        for keys, texts in slices(batches):
            yield pa.record_batch([
                pa.array(keys, pa.int64()), pa.array([k is not None and held_out(k, fold, folds) for k in keys]), pa.array([model.score(c.measures(t)) for t in texts], pa.float64()),
            ], names=["doc_id", "held_out", "score"])

    return id_text(docs).mapInArrow(run, "doc_id long, held_out boolean, score double")


def accepted(docs: DataFrame, model: Model, least: float = 0.3) -> DataFrame:
    """The rows of docs whose text scores at least `least`, as they are. One map; no key is needed, so rows with null or
    repeated ids are judged by their own text."""
    names = docs.columns

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = Compressors(model.dictionaries, model.level)
        for b in batches:
            keep = [model.score(c.measures((t or "").encode())) >= least for t in b.column(names.index("text")).to_pylist()]
            yield b.filter(pa.array(keep, pa.bool_()))

    return lean(docs).mapInArrow(run, docs.schema)
