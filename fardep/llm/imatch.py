"""I-Match fingerprints over randomised lexicons.

Terms (runs of ASCII letters, digits and any other letters or signs beyond ASCII, in lower case) are kept if their document frequency lies in a band: neither rare nor
common. Each of several lexicons keeps a random part of the band, from an eighth down to 1/512 of it; the sorted distinct
terms of a text that are in a lexicon are hashed, one component each. Dense lexicons tell short texts apart, sparse ones
still agree when a long text is edited, so the share of agreeing components follows the overlap of the term sets.

Document frequencies count all documents, pre-aggregated before their shuffle. The band's lexicon is broadcast. A term has to
be in a share `low` of the documents, so there are at most (mean distinct terms a document) / low terms however many
documents there are: a few hundred thousand, by 8 bytes. The band is what the parameters say at every size; documents so
rich in terms that the lexicon would pass `most_terms` need a larger low, and are told so.

A text none of whose terms is in the band is fingerprinted by its own hash; an empty component is eight zeros. Nulls: a
null text is empty; a row with a null doc_id has no place in the order of documents and is left out of edited(). Of rows
that repeat a doc_id, the smallest text stands for it when it is the next document. An empty table gives no rows.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import GOLDEN, U64, cut, id_text, mix, slices

TERM = re.compile(rb"[a-z0-9\x80-\xff]+")
#: Lexicons of level l keep a term with probability 2 ** -l; so many lexicons a level.
LEVELS, SEEDS = (3, 5, 7, 9), 12
PARTS = len(LEVELS) * SEEDS


def terms_of(text: str) -> np.ndarray:
    """Distinct term hashes of a text, sorted."""
    import xxhash

    h = xxhash.xxh64_intdigest
    words = set(TERM.findall(text.lower().encode()))
    return np.sort(np.fromiter((h(w, 42) for w in words), U64, len(words)))


def frequencies(docs: DataFrame) -> DataFrame:
    """(h, df): in how many rows each term occurs."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for _, texts in slices(batches, 16 << 20):
            h, c = np.unique(np.concatenate([np.empty(0, U64), *(terms_of(t.decode()) for t in texts)]), return_counts=True)
            yield pa.record_batch([pa.array(h.view(np.int64)), pa.array(c.astype(np.int64))], names=["h", "df"])

    return id_text(docs).mapInArrow(run, "h long, df long").groupBy("h").agg(F.sum("df").alias("df"))


def lexicon(docs: DataFrame, low: float = 0.001, high: float = 0.1, most_terms: int = 8_000_000) -> np.ndarray:
    """Sorted hashes of the terms whose document frequency is at least 2 and in [low, high] of all documents."""
    counts = cut(frequencies(docs))
    n = docs.count()
    rows = counts.where((F.col("df") >= max(2.0, low * n)) & (F.col("df") <= max(2.0, high * n))).select("h").limit(most_terms + 1).toArrow()
    if rows.num_rows > most_terms:
        raise ValueError(f"more than {most_terms} terms are in {low} to {high} of the documents: raise low")
    return np.sort(rows.column(0).to_numpy().view(U64))


class Fingerprinter:
    def __init__(self, lexicon: np.ndarray):
        import xxhash

        self.hash = xxhash.xxh64_intdigest
        self.lexicon = lexicon
        # which lexicons hold a term: those of level l hold it if l leading bits of its scrambled hash are zero
        self.masks = np.zeros((PARTS, len(lexicon)), bool)
        for part in range(PARTS):
            x = mix(lexicon + U64(((part + 1) * int(GOLDEN)) & (2**64 - 1)))
            self.masks[part] = (x >> U64(64 - LEVELS[part // SEEDS])) == 0

    def of(self, text: str) -> list[int]:
        terms = terms_of(text)
        at = np.minimum(np.searchsorted(self.lexicon, terms), max(len(self.lexicon) - 1, 0))
        inside = at[self.lexicon[at] == terms] if len(self.lexicon) else at[:0]
        if not len(inside):
            return [self.hash(text.encode(), 42) & 0xFFFFFFFF or 1] * PARTS
        mine, have = self.lexicon[inside], self.masks[:, inside]
        some = have.any(axis=1)
        return [(self.hash(mine[row].tobytes(), 42) & 0xFFFFFFFF or 1) if any_here else 0 for row, any_here in zip(have, some.tolist(), strict=True)]


def likeness(a: list[int], b: list[int]) -> float:
    """The share of agreeing components among those that either text fills, at the level where it is highest; a level
    counts if at least three are filled (all components together, if there is no such level)."""
    filled = [[(x, y) for x, y in zip(a[at : at + SEEDS], b[at : at + SEEDS], strict=True) if x or y] for at in range(0, PARTS, SEEDS)]
    shares = [sum(x == y for x, y in f) / len(f) for f in filled if len(f) >= 3]
    if shares:
        return max(shares)
    rest = [xy for f in filled for xy in f]
    return sum(x == y for x, y in rest) / len(rest) if rest else 1.0


def as_text(parts: list[int]) -> str:
    return "".join(f"{p:08x}" for p in parts)


def fingerprints(docs: DataFrame, words: np.ndarray) -> DataFrame:
    """(doc_id, fingerprint) for a lexicon() of bounded size."""
    shared = docs.sparkSession.sparkContext.broadcast(words)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        make = Fingerprinter(shared.value)
        for keys, texts in slices(batches):
            yield pa.record_batch([pa.array(keys, pa.int64()), pa.array([as_text(make.of(t.decode())) for t in texts], pa.string())], names=["doc_id", "fingerprint"])

    return id_text(docs).mapInArrow(run, "doc_id long, fingerprint string")


def following(docs: DataFrame) -> DataFrame:
    """(doc_id, next_id): the next smaller doc_id; after the smallest comes the largest. Ids alone are range-partitioned;
    only the ends of the ranges, two ids a range, meet on the driver."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last, first = None, True
        for b in batches:
            x = b.column(0).to_numpy()
            if not len(x):
                continue
            if last is not None:
                x = np.append(last, x)
            yield pa.record_batch([pa.array(x[:-1]), pa.array(x[1:]), pa.array(np.arange(len(x) - 1) == 0 if first else np.zeros(len(x) - 1, bool))], names=["doc_id", "next_id", "first"])
            first = first and len(x) < 2
            last = x[-1]
        if last is not None:
            yield pa.record_batch([pa.array([last]), pa.array([None], pa.int64()), pa.array([first])], names=["doc_id", "next_id", "first"])

    ids = docs.where("doc_id is not null").select(F.col("doc_id").cast("long").alias("doc_id")).distinct()
    ranges = cut(ids.repartitionByRange(F.col("doc_id").desc()).sortWithinPartitions(F.col("doc_id").desc()).mapInArrow(run, "doc_id long, next_id long, first boolean"))
    ends = ranges.where("first or next_id is null").collect()
    heads = sorted((r.doc_id for r in ends if r.first), reverse=True)
    tails = sorted((r.doc_id for r in ends if r.next_id is None), reverse=True)
    after = {t: heads[(i + 1) % len(heads)] for i, t in enumerate(tails)}
    fixed = docs.sparkSession.createDataFrame(list(after.items()), "doc_id long, next_id long")
    return ranges.where("next_id is not null").select("doc_id", "next_id").unionByName(fixed)


NAMES = ["doc_id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", "near_edited", "near_next"]
KINDS = "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"


def edited(docs: DataFrame, low: float = 0.001, high: float = 0.1) -> DataFrame:
    """Each text's fingerprint beside that of its edited text, whose last third is replaced by the start of the next
    document (descending doc_id), and beside the next document's. Where the next document lies in the same slice of a
    file, the row is made in place; only texts at the ends of slices, or of files that are not in order, are shuffled."""
    words = docs.sparkSession.sparkContext.broadcast(lexicon(docs, low, high))

    def row(make: Fingerprinter, key: int, text: str, own: list[int], after: str, theirs: list[int]) -> tuple:
        third = len(text) // 3
        new = text[: len(text) - third] + after[:third]
        changed = make.of(new)
        return key, len(text), hashlib.sha256(new.encode()).hexdigest(), as_text(own), as_text(changed), likeness(own, changed), likeness(own, theirs)

    def out(rows: list[tuple], after: list) -> pa.RecordBatch:
        kinds = [pa.int64(), pa.int64(), pa.string(), pa.string(), pa.string(), pa.float64(), pa.float64()]
        cols = list(zip(*rows, strict=True)) if rows else [()] * 7
        return pa.record_batch([*(pa.array(c, t) for c, t in zip(cols, kinds, strict=True)), pa.array(after, pa.int64())], names=[*NAMES, "after"])

    def in_place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        make = Fingerprinter(words.value)
        for keys, texts in slices(batches):
            mine = sorted(((k, t.decode()) for k, t in zip(keys, texts, strict=True)), key=lambda x: (-x[0], x[1]))
            own = [make.of(t) for _, t in mine]
            lead = [i for i in range(len(mine)) if i == 0 or mine[i][0] != mine[i - 1][0]]
            nxt = dict(zip([mine[i][0] for i in lead], lead[1:], strict=False))
            rows = [(row(make, k, t, own[i], mine[nxt[k]][1], own[nxt[k]]), mine[nxt[k]][0]) for i, (k, t) in enumerate(mine) if k in nxt]
            yield out([r for r, _ in rows], [a for _, a in rows])

    def apart(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        make = Fingerprinter(words.value)
        for b in batches:
            rows = []
            for key, text, after in zip(*(b.column(i).to_pylist() for i in range(3)), strict=True):
                text, after = text.decode(), after.decode()
                rows.append(row(make, key, text, make.of(text), after, make.of(after)))
            yield out(rows, [r[0] for r in rows])

    have = docs.where("doc_id is not null")
    made = cut(id_text(have).mapInArrow(in_place, KINDS + ", after long"))
    order = cut(following(have))
    # a row made in place is right if its neighbour in the slice is its true successor and all rows of both are in there
    several = have.groupBy("doc_id").agg(F.count("*").alias("n")).where("n > 1").select("doc_id")
    several = cut(several.unionByName(order.join(several.withColumnRenamed("doc_id", "next_id"), "next_id").select("doc_id")).distinct())
    right = made.select("doc_id", "after").distinct()
    wrong = order.join(right, (order.doc_id == right.doc_id) & (order.next_id == right.after), "left_anti")
    wrong = cut(wrong.unionByName(order.join(several, "doc_id", "left_semi")).distinct())
    texts = id_text(have)
    heads = texts.join(wrong.select(F.col("next_id").alias("doc_id")).distinct(), "doc_id", "left_semi").groupBy("doc_id").agg(F.min("text").alias("after"))
    rest = (
        texts.join(wrong, "doc_id").join(heads.withColumnRenamed("doc_id", "next_id"), "next_id")
        .select("doc_id", "text", F.col("after")).mapInArrow(apart, KINDS + ", after long")
    )
    kept = made.join(wrong.select("doc_id"), "doc_id", "left_anti")
    return kept.select(*NAMES).unionByName(rest.select(*NAMES))
