"""Language-model scoring over an Elias-Fano n-gram trie.

Model. Words and one end token; p1(w) = (c(w) + 0.5) / (N + 0.5 (V + 1)), and after a context h of n - 1 tokens (a text begins
after a start token) pn(w | h) = (c(h, w) + mu p(n-1)(w | h less its first token)) / (c(h) + mu), up to n = order. The
probabilities of a context add up to one.

Trie. Its first level holds words, its second the contexts of any length seen before each word; a word alone is one with a
context of its own. Both levels are monotone sequences in Elias-Fano form, as are the pointers between them. The contexts
of a word are sorted hashes relative to the word: each range is lifted by the range before it, and a context is found by a
successor search inside its word's range. Levels, 16-bit quantised logs of the smoothed joint probability of word and
context, and exact counts of single words lie in a memory-mapped file of the task.

At scale. A slice of texts sends its distinct n-grams, one row a shard, each with its count in the slice's training texts;
shards follow a hash of the whole n-gram, so no word or pair, however frequent, brings a shard more than one entry a slice.
A shard adds the counts up, builds its part of the trie and answers each slice with a code for each entry in the order
asked. The slice's own words go straight to where the answers meet, as numbers in one row, from a second map over the same
slices; a slice whose two halves do not fit stops the query. Tokens never become rows. The number of shards follows the number of training tokens; only totals reach the driver.

Words are as in common.words_of; an n-gram is told apart by 56 bits within a shard: 24 of its word
and 32 of both. Nulls: a null text is empty (its one
token is the end); a null doc_id is scored and never learned from. Repeated rows count and are scored each. With nothing to
learn from, p is uniform over the unknown. Empty tables give no rows; other columns are ignored.
"""

from __future__ import annotations

import math
import tempfile
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import GOLDEN, U64, cut, even_keys, id_text, larger, mix, slices, trim, word_hashes

LOW32, LOW24 = U64((1 << 32) - 1), U64((1 << 24) - 1)
END, START = U64(0x3B9ACA07A5C3F12D), U64(0x51ED270B9C8F4E63)


# ---- Elias-Fano


class Monotone:
    """A non-decreasing sequence of n numbers below `universe`: low bits in an array, high parts in unary, with a running
    count of zeros for each 64 bits. file: where the arrays are mapped."""

    def __init__(self, values: np.ndarray, universe: int, file: Mapped):
        self.n = len(values)
        self.low = max(0, int(math.floor(math.log2(max(1, universe // max(1, self.n))))))
        high = (values >> U64(self.low)).astype(np.int64)
        bits = np.zeros(-(-(self.n + (universe >> self.low) + 2) // 64) * 64, np.uint8)
        bits[high + np.arange(self.n)] = 1
        words = np.packbits(bits, bitorder="little").view(U64)
        width = 1 if self.low <= 8 else 2 if self.low <= 16 else 4 if self.low <= 32 else 8
        self.lows = file.put((values & ((U64(1) << U64(self.low)) - U64(1))).astype(f"<u{width}"))
        self.bits = file.put(words)
        self.zeros = file.put(np.concatenate([[0], np.cumsum(64 - np.bitwise_count(words).astype(np.int64))]).astype(np.int64))
        ones = 64 * np.arange(len(words) + 1) - self.zeros
        self.ones = file.put(ones)

    def _select(self, k: np.ndarray, zeros: bool) -> np.ndarray:
        """Positions of the k-th (from 0) zero or one bits."""
        sums = self.zeros if zeros else self.ones
        at = np.searchsorted(sums, k, side="right") - 1
        word = self.bits[at]
        word = ~word if zeros else word
        left = (k - sums[at]).astype(np.int64)
        place = np.zeros(len(k), np.int64)
        for half in (32, 16, 8, 4, 2, 1):
            some = np.bitwise_count((word >> place.astype(U64)) & U64((1 << half) - 1)).astype(np.int64)
            up = left >= some
            left -= np.where(up, some, 0)
            place += np.where(up, half, 0)
        return at * 64 + place

    def get(self, i: np.ndarray) -> np.ndarray:
        high = self._select(i, False) - i
        return (high.astype(U64) << U64(self.low)) | self.lows[i].astype(U64)

    def successor(self, x: np.ndarray) -> np.ndarray:
        """Index of the first element of at least x, for x below the universe."""
        high = (x >> U64(self.low)).astype(np.int64)
        begin = np.where(high > 0, self._select(np.maximum(high - 1, 0), True) - np.maximum(high - 1, 0), 0)
        end = self._select(high, True) - high
        want = x & ((U64(1) << U64(self.low)) - U64(1))
        going = np.flatnonzero(begin < end)
        while len(going):
            going = going[self.lows[begin[going]].astype(U64) < want[going]]
            begin[going] += 1
            going = going[begin[going] < end[going]]
        return begin


class Mapped:
    """Arrays appended to one unlinked temporary file and mapped from it; gone with the task."""

    def __init__(self):
        self.file = tempfile.TemporaryFile(prefix="fardep-trie-")

    def put(self, x: np.ndarray) -> np.ndarray:
        x = np.ascontiguousarray(x)
        if not x.nbytes:
            return x
        at = self.file.seek(0, 2)
        at = self.file.seek(-(-at // 64) * 64)
        x.tofile(self.file)
        self.file.flush()
        return np.memmap(self.file, x.dtype, "r", at, x.shape)


class Trie:
    """words sorted and distinct; contexts of word i are contexts[begin[i]:begin[i + 1]], sorted, with a count and a log10
    probability each. Words are below 2^24, contexts below 2^32, so
    that all ranges together stay below 2^56."""

    def __init__(self, words: np.ndarray, begin: np.ndarray, contexts: np.ndarray, counts: np.ndarray, logs: np.ndarray, bins: int = 65_534):
        file = Mapped()
        self.words = Monotone(words, 1 << 24, file) if len(words) else None
        self.counts = file.put(counts)
        self.begin = Monotone(begin.astype(U64), int(begin[-1]) + 1, file) if len(words) else None
        # each range is lifted by the last lifted value of the range before it, so all ranges form one monotone sequence
        lasts = contexts[begin[1:] - 1] + U64(1) if len(words) else np.empty(0, U64)
        lift = np.concatenate([np.zeros(1, U64), np.cumsum(lasts, dtype=U64)])
        self.lift = file.put(lift)
        lifted = contexts + np.repeat(lift[:-1], np.diff(begin)) if len(words) else contexts
        self.contexts = Monotone(lifted, int(lift[-1]) + 1, file) if len(contexts) else None
        self.least = float(logs.min()) if len(logs) else 0.0
        self.step = (float(logs.max()) - self.least) / bins or 1.0 if len(logs) else 1.0
        self.codes = file.put(1 + np.rint((logs - self.least) / self.step).astype("<u2"))

    def find(self, words: np.ndarray, contexts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """For each (word, context): its exact count and its code, from 1 on (0 and 0: not seen)."""
        count, code = np.zeros(len(words), np.int64), np.zeros(len(words), "<u2")
        if self.words is None or not len(words):
            return count, code
        new = np.append(True, words[1:] != words[:-1])  # words that follow each other are looked up once
        kind = words[new]
        i = self.words.successor(kind)
        known = np.flatnonzero(i < self.words.n)
        known = known[self.words.get(i[known]) == kind[known]]
        base, top, first = np.zeros(len(kind), U64), np.zeros(len(kind), U64), np.zeros(len(kind), np.int64)
        base[known], top[known], first[known] = self.lift[i[known]], self.lift[i[known] + 1], self.begin.get(i[known]).astype(np.int64)
        of = np.cumsum(new) - 1
        x = contexts + base[of]
        inside = np.flatnonzero(x < top[of])
        x = x[inside]
        j = self.contexts.successor(x)
        ok = (j >= first[of[inside]]) & (j < self.contexts.n)
        inside, j, x = inside[ok], j[ok], x[ok]
        ok = self.contexts.get(j) == x
        count[inside[ok]], code[inside[ok]] = self.counts[j[ok]], self.codes[j[ok]]
        return count, code

    def log(self, code: np.ndarray) -> np.ndarray:
        return self.least + (code.astype(np.float64) - 1) * self.step


# ---- counts


def learned(doc_id: int | None, fold: int, folds: int) -> bool:
    return doc_id is not None and zlib.crc32(str(doc_id).encode()) % folds != fold


def word_counts(docs: DataFrame, fold: int, folds: int) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for keys, texts in slices(batches):
            mine = [t for k, t in zip(keys, texts, strict=True) if learned(k, fold, folds)]
            h, c = np.unique(np.concatenate([word_hashes(mine)[0], np.full(len(mine), END)]), return_counts=True)
            yield pa.record_batch([pa.array(h.view(np.int64)), pa.array(c.astype(np.int64))], names=["h", "c"])

    return id_text(docs).mapInArrow(run, "h long, c long").groupBy("h").agg(F.sum("c").alias("c"))


def packed(x: np.ndarray) -> bytes:
    """Rising numbers as their steps, in as few bytes a step as the largest needs; the first byte tells how many."""
    step = np.diff(x, prepend=U64(0))
    width = max(1, -(-int(step.max(initial=0)).bit_length() // 8))
    return bytes([width]) + np.ascontiguousarray(step).view(np.uint8).reshape(-1, 8)[:, :width].tobytes()


def unpacked(x: bytes) -> np.ndarray:
    width = x[0]
    out = np.zeros(((len(x) - 1) // width, 8), np.uint8)
    out[:, :width] = np.frombuffer(x, np.uint8, offset=1).reshape(-1, width)
    return np.cumsum(out.view(U64).reshape(-1), dtype=U64)


def narrow(x: np.ndarray) -> np.ndarray:
    """Counts as the narrowest kind that holds them; the bytes a number tell which."""
    top = int(x.max(initial=0))
    return x.astype("<u1" if top < 1 << 8 else "<u2" if top < 1 << 16 else "<u4" if top < 1 << 32 else "<u8")


class Grams:
    """The distinct n-grams of a slice, for n from 1 to order, in an order that its words alone decide.

    words: hashes of all tokens, an end after each text; lengths: tokens of each text. Entry e of all levels together has a
    key (24 bits of its word, then 32 of word and context) and a shard; at[n - 1] gives the entry of the n-gram that ends
    at each token. order lists the entries of shard s from edges[s] on: single words first, then by key."""

    def __init__(self, words: np.ndarray, lengths: np.ndarray, order: int, shards: int):
        self.first = np.cumsum(lengths) - lengths
        gram, self.at, keys, by, n = words, [], [], [], 0
        for level in range(order):
            if level:
                context = np.roll(gram, 1)
                context[self.first] = START
                gram = mix(context * GOLDEN + words)
            kind, row, at = np.unique(gram, return_index=True, return_inverse=True)
            self.at.append(at + n)
            scrambled = mix(kind + U64(level))
            keys.append(((mix(words[row]) & LOW24) << U64(32)) | (scrambled & LOW32))
            by.append((scrambled >> U64(32)) % U64(shards))
            self.kinds = len(kind) if not level else self.kinds
            n += len(kind)
        self.size, self.key, shard = n, np.concatenate(keys), np.concatenate(by).astype(np.int64)
        self.order = np.lexsort((self.key, np.arange(n) >= self.kinds, shard))
        self.edges = np.searchsorted(shard[self.order], np.arange(shards + 1))


def scored(docs: DataFrame, fold: int = 1, folds: int = 5, mu: float = 100.0, order: int = 2, shard_tokens: int = 2_500_000) -> DataFrame:
    """(doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score): log10 probabilities of whole texts under the
    unigram base and under the trie's model of `order`, learned from the rows whose crc32(doc_id as text) mod folds is not
    fold."""
    counts = cut(word_counts(docs, fold, folds))
    total, kinds = counts.agg(F.coalesce(F.sum("c"), F.lit(0)), F.count("*")).first()
    ends = counts.where(F.col("h") == int(END.astype(np.int64))).agg(F.coalesce(F.sum("c"), F.lit(0))).first()[0]
    shards = max(32, math.ceil(1.25 * total * order / 2 / shard_tokens))
    mass = total + 0.5 * (kinds + 1)
    label = np.array(even_keys(docs.sparkSession, shards))
    place = {int(x): i for i, x in enumerate(label)}

    def cut_up(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple]:
        """(number of the slice, keys, hashes of all tokens, tokens of each text, whether it is learned from)."""
        part = None

        def noted() -> Iterator[pa.RecordBatch]:
            nonlocal part
            for b in batches:
                if part is None and b.num_rows:
                    part = b.column(2)[0].as_py()  # the scan's own partition: that of the task would count a union's others too
                yield b

        batch = 0
        for keys, texts in larger(slices(noted()), 8 << 20):
            h, n = word_hashes(texts)
            lengths = n + 1
            words = np.full(len(h) + len(n), END)
            inner = np.ones(len(words), bool)
            inner[np.cumsum(lengths) - 1] = False
            words[inner] = h
            yield (part << 32) + batch, keys, words, lengths, np.array([learned(k, fold, folds) for k in keys])
            batch += 1

    def ask(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch, _, words, lengths, mine in cut_up(batches):
            grams = Grams(words, lengths, order, shards)
            taught = np.repeat(mine, lengths)
            m = np.zeros(grams.size, np.int64)
            for at in grams.at:
                m += np.bincount(at[taught], minlength=grams.size)
            rows = []
            for s in range(shards):
                x = grams.order[grams.edges[s] : grams.edges[s + 1]]
                if len(x):
                    one = int((x < grams.kinds).sum())
                    rows.append((batch, int(label[s]), packed(grams.key[x[:one]]), packed(grams.key[x[one:]]), narrow(m[x]).tobytes()))
            types = [pa.int64(), pa.int32(), *[pa.binary()] * 3]
            for a in range(0, len(rows), 200):
                yield pa.record_batch([pa.array(c, t) for c, t in zip(zip(*rows[a : a + 200], strict=True), types, strict=True)], names=["batch", "shard", "singles", "keys", "m"])

    def home(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch, keys, words, lengths, mine in cut_up(batches):
            kind, number, often = np.unique(words, return_inverse=True, return_counts=True)
            rank = np.empty(len(kind), np.int64)  # frequent words get small numbers
            rank[np.argsort(-often, kind="stable")] = np.arange(len(kind))
            number, spelled = rank[number], np.empty_like(kind)
            spelled[rank] = kind
            rare = number >= 65_535
            yield out([(batch, None, spelled.tobytes(), np.where(rare, 65_535, number).astype("<u2").tobytes(), None, None, number[rare].astype("<u4").tobytes(), keys, lengths.tolist(), mine.tolist())])

    back = ["batch", "shard", "codes", "counts", "least", "step", "rare", "ids", "tokens", "trained"]
    back_types = [pa.int64(), pa.int32(), pa.binary(), pa.binary(), pa.float64(), pa.float64(), pa.binary(), pa.list_(pa.int64()), pa.list_(pa.int64()), pa.list_(pa.bool_())]

    def out(rows: list[tuple]) -> pa.RecordBatch:
        return pa.record_batch([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), back_types, strict=True)], names=back)

    def answer(shard: int, rows: list[tuple]) -> Iterator[pa.RecordBatch]:
        """One shard: the trie of its training entries, then a code for each entry of each slice."""
        asked = [(unpacked(r[2]), unpacked(r[3])) for r in rows]
        m = [np.frombuffer(r[4], f"<u{len(r[4]) // (len(x) + len(y))}").astype(np.int64) for r, (x, y) in zip(rows, asked, strict=True)]
        key = np.concatenate([x[c > 0] for x, c in zip(map(np.concatenate, asked), m, strict=True)])
        taught = np.concatenate([c[c > 0] for c in m])
        turn = np.argsort(key, kind="stable")
        key, taught = key[turn], taught[turn]
        first = np.flatnonzero(np.append(True, key[1:] != key[:-1])[: len(key)])
        tc = np.add.reduceat(taught, first) if len(first) else np.empty(0, np.int64)
        tw, tv = key[first] >> U64(32), key[first] & LOW32
        begin = np.append(np.flatnonzero(np.append(True, tw[1:] != tw[:-1])), len(tw)) if len(tw) else np.zeros(1, np.int64)
        trie = Trie(tw[begin[:-1]], begin, tv, tc, np.log10((tc + 0.5) / mass) if len(tc) else np.empty(0))
        done = []
        for r, (x, y) in zip(rows, asked, strict=True):
            count, _ = trie.find(x >> U64(32), x & LOW32)
            _, code = trie.find(y >> U64(32), y & LOW32)
            done.append((r[0], place[shard], code.tobytes(), narrow(count).tobytes(), trie.least, trie.step, None, None, None, None))
            if len(done) >= 200:
                yield out(done)
                done = []
        if done:
            yield out(done)

    def serve(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, shard = [], None
        for b in batches:
            for row in zip(*(b.column(i).to_pylist() for i in range(5)), strict=True):
                if row[1] != shard:
                    if held:
                        yield from answer(shard, held)
                    held, shard = [], row[1]
                held.append(row)
        if held:
            yield from answer(shard, held)
        trim()

    def sums(rows: list[tuple]) -> pa.RecordBatch:
        """One slice: its words again, the shards' answers, and what they make of each text."""
        (own,) = (r for r in rows if r[7] is not None)
        ids, lengths, trained = own[7], np.array(own[8]), own[9]
        number = np.frombuffer(own[3], "<u2").astype(np.int64)
        number[number == 65_535] = np.frombuffer(own[6], "<u4")
        grams = Grams(np.frombuffer(own[2], U64)[number], lengths, order, shards)
        c, answered = np.zeros(grams.size), 0
        for _, s, codes, singles, least, step, *_ in (r for r in rows if r[7] is None):
            x = grams.order[grams.edges[s] : grams.edges[s + 1]]
            code = np.frombuffer(codes, "<u2")
            n = len(x) - len(code)
            answered += len(x)
            c[x[n:]] = np.where(code > 0, np.maximum(mass * 10 ** (least + (code - 1.0) * step) - 0.5, 0.0), 0.0)
            if n:
                c[x[:n]] = np.frombuffer(singles, f"<u{len(singles) // n}")
        if answered != grams.size:
            raise RuntimeError("a slice of texts was cut otherwise the second time")
        one = c[grams.at[0]]
        p = (one + 0.5) / mass
        base = np.log10(one + 0.5)
        for level in range(1, order):
            before = np.roll(c[grams.at[level - 1]], 1)
            before[grams.first] = ends  # a text begins after its start, of which there are as many as ends
            p = (c[grams.at[level]] + mu * p) / (before + mu)
        total_of = lambda x: np.add.reduceat(x, grams.first)
        return pa.record_batch([
            pa.array(ids, pa.int64()), pa.array([k is not None and not t for k, t in zip(ids, trained, strict=True)], pa.bool_()), pa.array(lengths), pa.array(total_of((one > 0).astype(np.int64))),
            pa.array(np.full(len(ids), total, np.int64)), pa.array(total_of(base) - lengths * math.log10(mass)), pa.array(total_of(np.log10(p))),
        ], names=["doc_id", "held_out", "n_tokens", "n_known", "train_tokens", "base_score", "score"])

    def gather(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple] = []
        for b in batches:
            for row in zip(*(b.column(i).to_pylist() for i in range(10)), strict=True):
                if held and row[0] != held[0][0]:
                    yield sums(held)
                    held = []
                held.append(row)
        if held:
            yield sums(held)
        trim()

    texts = id_text(docs).withColumn("part", F.spark_partition_id())
    asked = texts.mapInArrow(ask, "batch long, shard int, singles binary, keys binary, m binary").repartition(shards, "shard").sortWithinPartitions("shard")
    schema = "batch long, shard int, codes binary, counts binary, least double, step double, rare binary, ids array<long>, tokens array<long>, trained array<boolean>"
    both = asked.mapInArrow(serve, schema).unionByName(texts.mapInArrow(home, schema))
    return both.repartition("batch").sortWithinPartitions("batch").mapInArrow(gather, "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double")
