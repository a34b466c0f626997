"""SimHash near-dedup by bit-sliced comparison.

A fingerprint has 64 bits a plane word; candidates share a key made of some of its bits. Inside a key, fingerprints lie
in vertical bit planes (64 of them to a machine word), and the distances of one fingerprint to 64 others are counted
together by carry-save adders; a block is abandoned as soon as all 64 distances exceed the radius.

Two ways to make keys: intact_keys (any two fingerprints within the radius share a key, so no link is lost) and
sampled_keys (random bits, for radii where the former would need too many tables; recall is a parameter).

Nulls: a null text is empty, a text without words has fingerprint zero; a row with a null key gets a fingerprint and the
component of its fingerprint's other rows. Repeated rows share fingerprint and component. Other columns are ignored.
"""

from __future__ import annotations

import itertools
import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import GOLDEN, U64, components, cut, id_text, mix, slices, whole_groups, word_hashes, words_of

ONES = U64(0xFFFFFFFFFFFFFFFF)


# ---- fingerprints


def shingle_hashes(words: list[bytes], k: int) -> np.ndarray:
    """XXH64 (seed 42) of each run of k words joined by spaces; of all words if there are fewer; none for no words."""
    import xxhash

    h = xxhash.xxh64_intdigest
    if len(words) <= k:
        return np.array([h(b" ".join(words), 42)] if words else [], dtype=U64)
    line = b" ".join(words)
    ends = list(itertools.accumulate(len(w) + 1 for w in words))
    begins = [0, *ends[: len(words) - k]]
    return np.fromiter((h(line[a : b - 1], 42) for a, b in zip(begins, ends[k - 1 :], strict=True)), dtype=U64, count=len(begins))


def majority(h: np.ndarray, planes: int = 1) -> np.ndarray:
    """planes x 64 bits, each set if it is set in over half of the hashes; plane p > 0 scrambles the hashes anew."""
    if not len(h):
        return np.zeros(planes, U64)
    out = np.zeros((planes, 64), np.int64)
    for at in range(0, len(h), 65536):  # bounded memory for very long texts
        part = h[at : at + 65536]
        for p in range(planes):
            x = part if p == 0 else mix(part + U64((p * int(GOLDEN)) & int(ONES)))
            out[p] += np.unpackbits(np.ascontiguousarray(x).view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return np.packbits((out * 2 > len(h)).astype(np.uint8), axis=1, bitorder="little").view(U64).reshape(planes)


def fingerprints(docs: DataFrame, k: int = 4) -> DataFrame:
    """(doc_id, f0 long): the SimHash of each whole text over k-word shingles, repeats counted. A map: no shuffle."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for keys, texts in slices(batches):
            got = np.array([majority(shingle_hashes(words_of(t), k))[0] for t in texts], U64)
            yield pa.record_batch([pa.array(keys, pa.int64()), pa.array(got.view(np.int64))], names=["doc_id", "f0"])

    return id_text(docs).mapInArrow(run, "doc_id long, f0 long")


def shingle_sets(texts: list[bytes], k: int) -> tuple[np.ndarray, np.ndarray]:
    """(the distinct shingle hashes of all texts, sorted within each, how many of each text): runs of k words, or all words
    of a text that has fewer."""
    words, sizes = word_hashes(texts)
    first = np.cumsum(sizes) - sizes
    runs = np.where(sizes >= k, sizes - k + 1, sizes > 0).astype(np.int64)
    text = np.repeat(np.arange(len(texts)), runs)
    at = np.repeat(first, runs) + np.arange(len(text)) - np.repeat(np.cumsum(runs) - runs, runs)
    words = np.append(words, np.zeros(k, U64))
    short = sizes[text] < k
    h = np.zeros(len(text), U64)
    for j in range(k):
        w = words[at + j]
        h = h * GOLDEN + (np.where(short & (j >= sizes[text]), U64(0), w) if short.any() else w)
    h = mix(h)
    order = np.lexsort((h, text))
    h, text = h[order], text[order]
    new = np.append(True, (h[1:] != h[:-1]) | (text[1:] != text[:-1]))[: len(h)]
    return h[new], np.bincount(text[new], minlength=len(texts))


def set_fingerprints(docs: DataFrame, k: int, planes: int, most: int) -> DataFrame:
    """(doc_id, f0..f{planes-1} long, s): SimHashes of the sets of k-word shingles, and of sets of at most `most` shingles
    the sorted 32-bit hashes. A map."""
    names = [f"f{p}" for p in range(planes)]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for keys, texts in slices(batches):
            h, n = shingle_sets(texts, k)
            edges = np.concatenate([[0], np.cumsum(n)])
            got = np.zeros((len(keys), planes), U64)
            for i in range(len(keys)):
                got[i] = majority(h[edges[i] : edges[i + 1]], planes)
            small = h.astype(np.uint32)
            sets = [np.unique(small[a:z]).tobytes() if z - a <= most else None for a, z in zip(edges[:-1].tolist(), edges[1:].tolist(), strict=True)]
            yield pa.record_batch([pa.array(keys, pa.int64()), *(pa.array(np.ascontiguousarray(got[:, p]).view(np.int64)) for p in range(planes)), pa.array(sets, pa.binary())], names=["doc_id", *names, "s"])

    return id_text(docs).mapInArrow(run, "doc_id long, " + ", ".join(f"{n} long" for n in names) + ", s binary")


# ---- keys


def intact_keys(bits: int, radius: int, n: int) -> list[np.ndarray]:
    """Sets of bit positions. The bits are cut into b blocks; two fingerprints within the radius agree on b - radius
    blocks, so a table for each choice of b - radius blocks loses no pair. b grows with n to keep keys selective."""
    b = radius + 1
    while b < radius + 4 and (b - radius) * bits / b < math.log2(max(n, 2)) - 2:
        b += 1
    blocks = np.array_split(np.arange(bits), b)
    return [np.concatenate(c) for c in itertools.combinations(blocks, b - radius)]


def sampled_keys(bits: int, agree: float, n: int, recall: float = 0.999, seed: int = 7) -> list[np.ndarray]:
    """Sets of random bit positions: as many tables as give a pair whose bits agree with probability `agree` each a mean
    chance of `recall` to share a key, over all numbers of bits that it may agree in (pairs in the lower tail need most
    of the tables). Keys get longer with the logarithm of n, so buckets of unrelated texts keep their size."""
    width = max(14, math.ceil(math.log2(max(n, 2))) - 4)
    choose = lambda j, i: math.lgamma(j + 1) - math.lgamma(i + 1) - math.lgamma(j - i + 1)
    weight = np.array([math.exp(choose(bits, j) + j * math.log(agree) + (bits - j) * math.log(1 - agree)) for j in range(bits + 1)])
    miss = np.array([-math.expm1(choose(j, width) - choose(bits, width)) if j >= width else 1.0 for j in range(bits + 1)])
    tables = 1
    while weight @ miss**tables > 1 - recall:
        tables += 1
    rng = np.random.default_rng(seed)
    return [np.sort(rng.permutation(bits)[:width]) for _ in range(tables)]


# ---- bit-sliced comparison


def planes_of(fps: np.ndarray) -> np.ndarray:
    """(n, w) words -> (64 w, ceil(n / 64)): bit l of [b, g] is bit b of fingerprint 64 g + l."""
    n, w = fps.shape
    groups = -(-n // 64)
    out = np.empty((64 * w, groups), U64)
    for at in range(0, groups, 256):
        part = fps[at * 64 : (at + 256) * 64]
        g = -(-len(part) // 64)
        bits = np.zeros((g * 64, 64 * w), np.uint8)
        bits[: len(part)] = np.unpackbits(np.ascontiguousarray(part).view(np.uint8).reshape(len(part), -1), axis=1, bitorder="little")
        packed = np.packbits(bits.reshape(g, 64, -1), axis=1, bitorder="little")  # (g, 8, bits)
        out[:, at : at + g] = np.ascontiguousarray(packed.transpose(2, 0, 1)).view(U64).reshape(64 * w, g)
    return out


def _above(count: list[np.ndarray], over: np.ndarray, radius: int) -> np.ndarray:
    """Lanes whose bit-sliced count is above the radius."""
    above, equal = over.copy(), ~over
    for level in range(len(count) - 1, -1, -1):
        if radius >> level & 1:
            equal &= count[level]
        else:
            above |= equal & count[level]
            equal &= ~count[level]
    return above


def near_pairs(fps: np.ndarray, end: np.ndarray, radius: int, order: np.ndarray | None = None) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Arrays of (i, j), i < j < end[i], whose fingerprints differ in at most radius bits. Rows of a group lie
    together; end[i] is where row i's group ends. Yields as it goes, so memory follows a block and not the pairs."""
    n, w = fps.shape
    if n < 2:
        return
    planes = planes_of(fps)
    bits = 64 * w
    order = np.arange(bits) if order is None else order
    levels = max(1, radius.bit_length())
    first = np.flatnonzero(end > np.arange(n) + 1)
    for at in range(0, len(first), 16384):
        mine = first[at : at + 16384]
        shift = 0
        while len(mine):
            g = mine // 64 + shift
            keep = g <= (end[mine] - 1) // 64
            mine, g = mine[keep], g[keep]
            if not len(mine):
                break
            row, grp = mine, g
            count = [np.zeros(len(row), U64) for _ in range(levels)]
            over = np.zeros(len(row), U64)
            words = fps[row]
            step = 0
            while step + 1 < bits + 1 and len(row):
                pair = order[step : step + 2]
                d = []
                for b in pair:
                    mask = U64(0) - ((words[:, b // 64] >> U64(b % 64)) & U64(1))
                    d.append(planes[b][grp] ^ mask)
                if len(d) == 1:
                    d.append(np.zeros(len(row), U64))
                # carry-save: two new bits and the lowest counter bit give a sum and one carry, which ripples up
                half = d[0] ^ d[1]
                carry = (d[0] & d[1]) | (count[0] & half)
                count[0] = count[0] ^ half
                for level in range(1, levels):
                    count[level], carry = count[level] ^ carry, count[level] & carry
                over |= carry
                step += 2
                if step % 16 == 0 and step > radius:
                    live = _above(count, over, radius) != ONES
                    if not live.all():
                        row, grp, words, over = row[live], grp[live], words[live], over[live]
                        count = [c[live] for c in count]
            if len(row):
                ok = ~_above(count, over, radius)
                low = np.clip(row + 1 - grp * 64, 0, 63).astype(U64)
                high = np.clip(end[row] - grp * 64, 1, 64)
                ok &= ONES << low
                ok &= ONES >> (64 - high).astype(U64)
                ok[row + 1 - grp * 64 > 63] = 0
                hit = np.flatnonzero(ok)
                if len(hit):
                    x, lane = np.nonzero(np.unpackbits(ok[hit].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little"))
                    yield row[hit[x]], grp[hit[x]] * 64 + lane
            shift += 1


class Groups:
    """Connected groups of rows 0 to n - 1: label[x] is the smallest row that x hangs together with."""

    def __init__(self, n: int):
        self.label = np.arange(n)

    def join(self, i: np.ndarray, j: np.ndarray) -> None:
        """Take in links (i, j): labels hook on to the smallest label that they meet, until no link has two labels."""
        while True:
            a, b = self.label[i], self.label[j]
            apart = a != b
            if not apart.any():
                return
            i, j, a, b = i[apart], j[apart], a[apart], b[apart]
            up = np.arange(len(self.label))
            np.minimum.at(up, np.maximum(a, b), np.minimum(a, b))
            while (up[up] != up).any():
                up = up[up]
            self.label = up[self.label]

    def links(self) -> tuple[np.ndarray, np.ndarray]:
        """(label, row) of the rows that are not their own label: as connected as all links."""
        row = np.flatnonzero(self.label != np.arange(len(self.label)))
        return self.label[row], row


def _dealt(reps: DataFrame, keys: list[np.ndarray], planes: int) -> DataFrame:
    """reps (rep, f0..) -> (key, rep, f0..): a row for each key table, in the order of keys within a partition."""
    names = [f"f{p}" for p in range(planes)]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if not b.num_rows:
                continue
            fps = np.stack([b.column(1 + p).to_numpy().view(U64) for p in range(planes)], axis=1)
            bits = np.unpackbits(np.ascontiguousarray(fps).view(np.uint8).reshape(len(fps), -1), axis=1, bitorder="little")
            for t, positions in enumerate(keys):
                key = bits[:, positions].astype(np.float64) @ (2.0 ** np.arange(len(positions)))  # exact below 2^53
                key = mix(key.astype(U64) + U64(((t + 1) * int(GOLDEN)) & int(ONES)))
                yield pa.record_batch([pa.array(key.view(np.int64)), *b.columns], names=["key", "rep", *names])

    schema = ", ".join(f"{n} long" for n in names)
    rows = reps.where("rep is not null").select("rep", *names).mapInArrow(run, f"key long, rep long, {schema}")
    return rows.repartition("key").sortWithinPartitions("key", "rep")


def _crowds(table: pa.Table, planes: int) -> tuple[np.ndarray, ...]:
    """(key, rep, fingerprints, end of the row's group) of the rows that share their key with another row."""
    key, rep = table.column(0).to_numpy(), table.column(1).to_numpy()
    new = np.append(True, np.diff(key) != 0)
    keep = ~(new & np.append(new[1:], True))
    key, rep = key[keep], rep[keep]
    fps = np.stack([table.column(2 + p).to_numpy().view(U64) for p in range(planes)], axis=1)[keep]
    return key, rep, fps, np.searchsorted(key, key, side="right")


def links(reps: DataFrame, keys: list[np.ndarray], radius: int, planes: int = 1) -> DataFrame:
    """reps (rep, f0..): distinct fingerprints -> (a, b): for every key group links as connected as all its pairs within the
    radius, and never more rows than members. One shuffle of rows of 8 (2 + planes) bytes for
    each key table."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for table in whole_groups(batches):
            _, rep, fps, end = _crowds(table, planes)
            groups = Groups(len(rep))
            for i, j in near_pairs(fps, end, radius):
                groups.join(i, j)
            i, j = groups.links()
            yield pa.record_batch([pa.array(rep[i]), pa.array(rep[j])], names=["a", "b"])

    return _dealt(reps, keys, planes).mapInArrow(run, "a long, b long").distinct()


def crowds(reps: DataFrame, keys: list[np.ndarray], radius: int, planes: int) -> DataFrame:
    """(crowd, rep): for every key group its connected crowds of two or more under the radius; a member has one row a key
    table at most."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for table in whole_groups(batches):
            key, rep, fps, end = _crowds(table, planes)
            groups = Groups(len(rep))
            for i, j in near_pairs(fps, end, radius):
                groups.join(i, j)
            inside = np.flatnonzero(np.bincount(groups.label, minlength=len(rep))[groups.label] > 1)
            crowd = mix(key.view(U64)[inside] + mix(rep.view(U64)[groups.label[inside]])) if len(inside) else np.empty(0, U64)
            yield pa.record_batch([pa.array(crowd.view(np.int64)), pa.array(rep[inside])], names=["crowd", "rep"])

    return _dealt(reps, keys, planes).mapInArrow(run, "crowd long, rep long")


def alike(sets: list[np.ndarray], similarity: float, apart: int | None = None, cells: int = 4 << 20) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Arrays of (i, j), i < j, of sorted distinct numbers whose Jaccard similarity is at least `similarity`: all of them, by
    counting what the sets share in blocks of a matrix of at most `cells` numbers. A number that one set alone holds is
    shared by none and has no column. apart: only pairs of a set before and a set from there on. The 1e-3 is for rounding;
    shared counts are whole numbers."""
    size = np.array([len(s) for s in sets])
    if len(sets) == 2:
        both = len(np.intersect1d(*sets, assume_unique=True))
        if both + 1e-3 >= similarity * (size.sum() - both):
            yield np.array([0]), np.array([1])
        return
    flat, owner = np.concatenate(sets), np.repeat(np.arange(len(sets)), size)
    order = np.argsort(flat, kind="stable")
    flat, owner = flat[order], owner[order]
    new = np.append(True, flat[1:] != flat[:-1])[: len(flat)]
    column = np.cumsum(new) - 1
    held = np.bincount(column)[column] > 1 if len(flat) else new
    column, owner = np.cumsum(new[held]) - 1, owner[held]
    n, columns = len(sets), int(column[-1]) + 1 if len(column) else 0
    wide, tall = max(64, cells // n), max(64, cells // n)
    first, last = (n, 0) if apart is None else (apart, apart)
    for r in range(0, min(first, n), tall):
        top = min(r + tall, first, n)
        shared = np.zeros((top - r, n - last), np.float32)  # counts are exact below 2^24
        for at in range(0, columns, wide):
            x, y = np.searchsorted(column, (at, at + wide))
            block = np.zeros((n, min(wide, columns - at)), np.float32)
            block[owner[x:y], column[x:y] - at] = 1.0
            shared += block[r:top] @ block[last:].T
        hit = shared + 1e-3 >= similarity * (size[r:top, None] + size[None, last:] - shared)
        i, j = np.nonzero(hit)
        i, j = i + r, j + last
        yield i[i < j], j[i < j]


def short_crowds(reps: DataFrame, similarity: float, frequent: int = 50_000) -> DataFrame:
    """reps (rep, s) -> (crowd, rep): of the sets s of 32-bit shingle hashes, those that share one of their first. Two sets
    of size n or more that are similar enough have at least similarity x n in common, so they meet in the first n - that +
    1 shingles of each in any one order of all shingles: no pair is lost. The order is by hash, with shingles that task
    after task holds often put last; that only keeps crowds small, so a bounded list of them, counted in part, will do."""

    def often(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if b.num_rows:
                h, c = np.unique(np.frombuffer(b"".join(b.column(0).to_pylist()), np.uint32), return_counts=True)
                yield pa.record_batch([pa.array(h[c > 3].astype(np.int64)), pa.array(c[c > 3].astype(np.int64))], names=["h", "c"])

    known = reps.where("s is not null").select("rep", "s")
    ranked = known.select("s").mapInArrow(often, "h long, c long").groupBy("h").agg(F.sum("c").alias("c")).orderBy(F.col("c").desc(), "h").limit(frequent)
    last = reps.sparkSession.sparkContext.broadcast(np.sort(ranked.select("h").toArrow().column(0).to_numpy()).astype(np.uint32))  # at most `frequent` numbers

    def first(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        late = last.value
        for b in batches:
            rep, crowd = [np.empty(0, np.int64)], [np.empty(0, U64)]
            for d, s in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                s = np.frombuffer(s, np.uint32)
                if len(s):
                    place = np.minimum(np.searchsorted(late, s), max(len(late) - 1, 0))
                    s = s[np.lexsort((s, late[place] == s if len(late) else np.zeros(len(s), bool)))]
                    s = s[: len(s) - math.ceil(len(s) * similarity - 1e-3) + 1]
                    rep.append(np.full(len(s), d, np.int64))
                    crowd.append(mix(s.astype(U64) + GOLDEN))
            yield pa.record_batch([pa.array(np.concatenate(crowd).view(np.int64)), pa.array(np.concatenate(rep))], names=["crowd", "rep"])

    return known.mapInArrow(first, "crowd long, rep long")


def verified(members: DataFrame, sets: DataFrame, similarity: float, most: int = 4096) -> DataFrame:
    """members (crowd, rep), sets (rep, s: sorted 32-bit shingle hashes as bytes) -> (a, b): links as connected as the pairs in a crowd
    whose sets are similar enough, counted exactly. A crowd of more than `most` goes in blocks, each pair of blocks to a
    task of its own."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for table in whole_groups(batches, 2000):
            key, other, rep = (table.column(i).to_numpy() for i in range(3))
            sets = [np.frombuffer(x, np.uint32) for x in table.column(3).to_pylist()]
            edges = [0, *(np.flatnonzero(np.diff(key)) + 1).tolist(), len(key)]
            groups = Groups(len(key))
            for x, y in zip(edges, edges[1:], strict=False):
                second = int(other[x:y].sum())  # rows of the second of two blocks come last
                if y - x > 1 and second < y - x:
                    for i, j in alike(sets[x:y], similarity, y - x - second if second else None):
                        groups.join(i + x, j + x)
            i, j = groups.links()
            yield pa.record_batch([pa.array(rep[i]), pa.array(rep[j])], names=["a", "b"])

    sizes = members.groupBy("crowd").agg(F.count("*").alias("n")).where("n > 1").select("crowd", F.ceil(F.col("n") / most).cast("int").alias("blocks"))
    rows = members.select("crowd", "rep").join(sizes, "crowd").withColumn("block", F.pmod(F.xxhash64("rep"), F.col("blocks")).cast("int"))
    rows = rows.select("crowd", "rep", "block", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("with"))
    pair = F.xxhash64("crowd", F.least("block", "with"), F.greatest("block", "with")).alias("pair")
    rows = rows.select(pair, (F.col("block") > F.col("with")).cast("int").alias("other"), "rep").join(sets, "rep").select("pair", "other", "rep", "s")
    return rows.repartition("pair").sortWithinPartitions("pair", "other", "rep").mapInArrow(run, "a long, b long").distinct()


def linked(docs: DataFrame, k: int = 4, radius: int = 4) -> DataFrame:
    """(doc_id, f0, component_id): fingerprints of all rows, linked at radius or fewer differing bits, exactly; component_id
    is the smallest doc_id reachable. Copies meet in their fingerprint's row before any comparison."""
    fps = cut(fingerprints(docs, k))
    reps = cut(fps.groupBy("f0").agg(F.min("doc_id").alias("rep")))
    found = components(links(reps, intact_keys(64, radius, reps.count()), radius))
    to = reps.join(found, reps.rep == found.node, "left").select("f0", F.coalesce("component", "rep").alias("component_id"))
    return fps.join(to, "f0").select("doc_id", "f0", "component_id")


def agreement(similarity: float) -> float:
    """Share of equal bits expected of two shingle sets of that Jaccard similarity."""
    return 1 - math.acos(2 * similarity / (1 + similarity)) / math.pi


def near_duplicates(docs: DataFrame, k: int = 5, similarity: float = 0.8, planes: int = 4, recall: float = 0.999, short: int = 64) -> DataFrame:
    """(doc_id, component): groups of texts whose sets of k-word shingles have Jaccard similarity of at least
    `similarity`. Wide fingerprints find crowds: texts that share a key and hang together within four standard deviations
    of the expected distance. Sets of at most `short` shingles, whose fingerprints scatter most, also meet by some of their
    shingles, which loses no pair. In each crowd all pairs are then counted exactly, on the shingle sets (32-bit hashes) of
    whole texts, and links as connected as the similar ones are emitted. Texts of one fingerprint are one class. Rows that
    repeat a doc_id are one document; a null doc_id is left out."""
    bits = 64 * planes
    agree = agreement(similarity)
    radius = math.floor(bits * (1 - agree) + 4 * math.sqrt(bits * agree * (1 - agree)))
    names = [f"f{p}" for p in range(planes)]
    fps = cut(set_fingerprints(docs.where("doc_id is not null"), k, planes, short))
    reps = cut(fps.groupBy(*names).agg(F.min(F.struct("doc_id", "s")).alias("x")).select(*names, F.col("x.doc_id").alias("rep"), F.col("x.s").alias("s")))
    near = crowds(reps, sampled_keys(bits, agree, reps.count(), recall), radius, planes)
    meet = cut(short_crowds(reps, similarity))
    members = cut(near.unionByName(meet.join(meet.groupBy("crowd").agg(F.count("*").alias("n")).where("n > 1").select("crowd"), "crowd", "left_semi")))
    asked = members.select(F.col("rep").alias("doc_id")).distinct()

    def sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for keys, texts in slices(batches):
            h, n = shingle_sets(texts, k)
            small, edges = h.astype(np.uint32), np.concatenate([[0], np.cumsum(n)]).tolist()
            got = [np.unique(small[a:z]).tobytes() for a, z in zip(edges, edges[1:], strict=False)]
            yield pa.record_batch([pa.array(keys, pa.int64()), pa.array(got, pa.binary())], names=["rep", "s"])

    long = reps.where("s is null").select(F.col("rep").alias("doc_id")).join(asked, "doc_id", "left_semi")
    have = id_text(docs).join(long, "doc_id", "left_semi").mapInArrow(sets, "rep long, s binary").groupBy("rep").agg(F.first("s").alias("s"))
    have = cut(have.unionByName(reps.where("s is not null").select("rep", "s").join(asked.withColumnRenamed("doc_id", "rep"), "rep", "left_semi")))
    checked = verified(members, have, similarity)
    found = components(checked)
    to = reps.join(found, reps.rep == found.node, "left").select(*names, F.coalesce("component", "rep").alias("component"))
    return fps.select("doc_id", *names).join(to, names).select("doc_id", "component")


def keep_one(docs: DataFrame, **how) -> DataFrame:
    """docs without the near-duplicates: of each group the row with the smallest doc_id stays; rows without doc_id stay."""
    drop = cut(near_duplicates(docs, **how).where("doc_id <> component").select("doc_id").distinct())
    return docs.join(drop, "doc_id", "left_anti").select(*docs.columns)
