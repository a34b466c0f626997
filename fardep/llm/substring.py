"""Substring dedup by collinear chaining: passages that repeat, exactly or with edits, in an earlier document.

1. Seeds. Of the k-word runs of a text, winnowing keeps the smallest hash of every w in a row, so two texts that agree on
   k + w - 1 words in a row share a seed. One shuffle brings the holders of a seed together in order; each points to the
   first of them, the smallest doc_id, so links grow with the seeds and never with the square of a group. A seed that a
   slice of texts holds often goes on once for the slice, and its other holders there follow what became of that one.
2. Chains. Matches of a document with one earlier document are chained in order: the best predecessor, with a cost for
   each word of gap, comes from a Fenwick tree of prefix maxima. A chain that lies where a better chain of the document
   runs on without holes adds nothing and is left out.
3. Alignment. Words around each chain are fetched from both documents (only documents in chains, only those tiles) and
   aligned: exact runs grow from the anchors, gaps are aligned by edit distance, ends grow while they score. Of each
   alignment the longest spans of at least min_words words with at least min_identity of equal columns count, so a poor
   neighbour never takes a good passage with it.
4. What first holders hide. Where each of a passage's seeds has another first holder, no chain shows the passage. Spans of
   shared seeds that are long enough for a passage and that no alignment covers go through steps 1 to 3 once more: their
   seeds point to the first holder among such spans, to which holders of fragments don't belong. And all runs of min_words
   words of shared seeds that no alignment has shown good by themselves are hashed whole. Whether a run is shown depends on
   its words and their first holders alone, so its holders agree on it: an exact repeat of min_words words is found whoever
   holds its fragments.

Words are as in common.words_of. Nulls: a null text is empty, a row with a null doc_id takes no part. Rows that repeat a
doc_id are one document with that id (no link to itself). Long texts cost memory in proportion to one text. Empty tables
give empty results; other columns, whatever their names, are ignored.
"""

from __future__ import annotations

import bisect
import itertools
import re
from collections import deque
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import GOLDEN, U64, cut, id_text, lean, mix, slices, whole_groups, word_hashes

WORD = re.compile(rb"[^\x20\x09-\x0D]+")
TILE = 64
#: A seed that a slice of texts holds more often than this is sent on once.
OFTEN = 16


# ---- seeds


def kmer_hashes(h: np.ndarray, k: int) -> np.ndarray:
    """Hashes of the k-word runs, from word hashes."""
    n = len(h) - k + 1
    if n <= 0:
        return np.empty(0, U64)
    out = np.zeros(n, U64)
    for j in range(k):
        out = out * GOLDEN + h[j : j + n]
    return mix(out)


def winnowed(words: np.ndarray, sizes: np.ndarray, k: int, w: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(text, place, hash) of the seeds of many texts side by side, given the hashes of all their words and the number of
    words of each: the rightmost smallest of every w runs of k words in a row of a text; of all its runs, if there are
    fewer."""
    x = kmer_hashes(words, k)
    runs = np.maximum(sizes - (k - 1), 0)
    text = np.repeat(np.arange(len(sizes)), runs)
    place = np.arange(len(text)) - np.repeat(np.cumsum(runs) - runs, runs)
    x = x[np.repeat(np.cumsum(sizes) - sizes, runs) + place]
    keep = np.zeros(len(x), bool)
    n = len(x) - w + 1
    if n > 0:
        low, at = x[:n].copy(), np.arange(n)
        for j in range(1, w):
            y = x[j : j + n]
            less = y <= low
            np.copyto(low, y, where=less)
            at[less] = np.flatnonzero(less) + j
        keep[at[text[:n] == text[w - 1 :]]] = True
    ends = np.cumsum(runs)
    for t in np.flatnonzero((runs > 0) & (runs < w)).tolist():
        part = x[ends[t] - runs[t] : ends[t]]
        keep[ends[t] - 1 - int(part[::-1].argmin())] = True
    return text[keep], place[keep], x[keep]


def often_held(seed: np.ndarray, doc: np.ndarray, pos: np.ndarray, often: int = OFTEN) -> tuple[np.ndarray, np.ndarray]:
    """(lead, hot): hot rows hold a seed that occurs more than `often` times here; lead is the row of its smallest (doc, pos)."""
    lead, hot = np.arange(len(seed)), np.zeros(len(seed), bool)
    cell = (seed >> U64(44)).astype(np.int64)
    rows = np.flatnonzero(np.bincount(cell, minlength=1)[cell] > often) if len(seed) else lead
    rows = rows[np.lexsort((pos[rows], doc[rows], seed[rows]))]
    if len(rows):
        begin = np.flatnonzero(np.append(True, seed[rows][1:] != seed[rows][:-1]))
        size = np.diff(np.append(begin, len(rows)))
        much = np.repeat(size > often, size)
        lead[rows[much]] = rows[np.repeat(begin, size)][much]
        hot[rows[much]] = True
    return lead, hot


SEEDS = "seed long, doc_id long, pos int, lead binary"
LINKED = np.dtype([("pos", "<i4"), ("src_pos", "<i4"), ("src", "<i8")])


def seeds(docs: DataFrame, k: int, w: int, often: int = OFTEN) -> DataFrame:
    """A row for each seed that leads or is alone, pos as -1 - pos if it leads; and a row, with a key of its own, for each
    document that follows another one here: lead holds that one's doc_id, then all (pos, the lead's pos) of their seeds."""
    names = ["seed", "doc_id", "pos", "lead"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for keys, texts in slices(batches):
            text, pos, seed = winnowed(*word_hashes(texts), k, w)
            doc, pos = np.array(keys, np.int64)[text], pos.astype(np.int32)
            lead, hot = often_held(seed, doc, pos, often)
            own = lead == np.arange(len(lead))
            x = np.flatnonzero(own)
            out = [seed[x], doc[x], np.where(hot[x], -1 - pos[x], pos[x])]
            to = pa.nulls(len(x), pa.binary())
            f = np.flatnonzero(~own)
            if len(f):
                f = f[np.lexsort((pos[f], doc[lead[f]], doc[f]))]
                begin = np.flatnonzero(np.append(True, (np.diff(doc[f]) != 0) | (np.diff(doc[lead[f]]) != 0)))
                g, ends = f[begin], np.append(begin[1:], len(f)).tolist()
                pairs = np.stack([pos[f], pos[lead[f]]], axis=1).astype("<i4")
                more = [h + pairs[x:z].tobytes() for h, x, z in zip((int(d).to_bytes(8, "little", signed=True) for d in doc[lead[g]]), begin.tolist(), ends, strict=True)]
                key = mix(doc[g].view(U64) * GOLDEN + pos[g].astype(U64))
                out = [np.concatenate(c) for c in zip(out, (key, doc[g], pos[g]), strict=True)]
                to = pa.concat_arrays([to, pa.array(more, pa.binary())])
            yield pa.record_batch([pa.array(out[0].view(np.int64)), pa.array(out[1]), pa.array(out[2].astype(np.int32)), to], names=names)

    return id_text(docs.where("doc_id is not null")).mapInArrow(run, SEEDS)


TIED = "doc_id long, pos int, src_doc long, src_pos int, kind byte, more binary"
PLAIN, LEAD, FOLLOWER = 0, 1, 2


def _holders(batches: Iterator[pa.RecordBatch], most: int = 1_000_000) -> Iterator[pa.RecordBatch]:
    """Rows of seeds(), in the order of seeds -> TIED rows of the seeds that several rows hold, each with its first holder.
    Of a group of more than `most` rows (a seed in as many slices of texts) the rows so far go out with their first holder,
    which then stands for them: each still points to an earlier document that holds the seed."""

    def out(doc, pos, src, src_pos, kind, more=None):
        more = pa.nulls(len(kind), pa.binary()) if more is None else pa.array(more, pa.binary())
        return pa.record_batch([*(pa.array(c, t) for c, t in zip((doc, pos, src, src_pos, kind), (pa.int64(), pa.int32(), pa.int64(), pa.int32(), pa.int8()), strict=True)), more], names=["doc_id", "pos", "src_doc", "src_pos", "kind", "more"])

    def told(seed, doc, pos):
        hot, pos = pos < 0, np.where(pos < 0, -1 - pos, pos)
        begin = np.flatnonzero(np.append(True, seed[1:] != seed[:-1]))
        size = np.diff(np.append(begin, len(seed)))
        x = np.flatnonzero(np.repeat(size > 1, size) | hot)
        seed, doc, pos, hot = seed[x], doc[x], pos[x], hot[x]
        order = np.lexsort((pos, doc, seed))
        begin = np.flatnonzero(np.append(True, seed[order][1:] != seed[order][:-1])) if len(x) else order
        first = order[np.repeat(begin, np.diff(np.append(begin, len(x))))]
        return out(doc[order], pos[order], doc[first], pos[first], np.where(hot[order], LEAD, PLAIN).astype(np.int8))

    held: list[tuple[np.ndarray, ...]] = []
    for b in batches:
        follows = b.column(3).is_valid().to_numpy(zero_copy_only=False)
        if follows.any():
            f = b.filter(pa.array(follows))
            lead = f.column(3).to_pylist()
            head = np.frombuffer(b"".join(x[:8] for x in lead), "<i8")
            yield out(f.column(1), f.column(2), head, np.zeros(len(head), np.int32), np.full(len(head), FOLLOWER, np.int8), [x[8:] for x in lead])
            b = b.filter(pa.array(~follows))
        if not b.num_rows:
            continue
        now = tuple(b.column(i).to_numpy() for i in range(3))
        cut_at = int(np.searchsorted(now[0], now[0][-1]))  # the last group may go on
        if held and (cut_at or held[0][0][0] != now[0][0]):
            ready = [*held, tuple(c[:cut_at] for c in now)]
            yield told(*(np.concatenate(c) for c in zip(*ready, strict=True)))
            held = []
        elif cut_at:
            yield told(*(c[:cut_at] for c in now))
        held.append(tuple(c[cut_at:] for c in now))
        if sum(len(h[0]) for h in held) > most:
            all_rows = tuple(np.concatenate(c) for c in zip(*held, strict=True))
            hot = all_rows[2] < 0
            least = np.lexsort((np.where(hot, -1 - all_rows[2], all_rows[2]), all_rows[1]))[:1]
            yield told(*all_rows)
            held = [tuple(c[least] for c in all_rows)]
    if held:
        yield told(*(np.concatenate(c) for c in zip(*held, strict=True)))


def tied_rows(docs: DataFrame, k: int, w: int, often: int = OFTEN) -> DataFrame:
    """(doc_id, pos, src_doc, src_pos, more): every place of a seed that several places hold, with the seed's first holder; a
    row whose `more` is given stands for all the places that it lists, as LINKED."""
    rows = cut(seeds(docs, k, w, often).repartition("seed").sortWithinPartitions("seed").mapInArrow(_holders, TIED))
    # each lead's own links; its followers lie in its slice, so a lead has no more of them than that
    lead = rows.where(F.col("kind") == LEAD).groupBy(F.col("doc_id").alias("at")).agg(F.collect_list(F.struct("pos", "src_doc", "src_pos")).alias("to"))
    after = rows.where(F.col("kind") == FOLLOWER).select("doc_id", "src_doc", "more").join(lead, F.col("src_doc") == F.col("at")).select("doc_id", "more", "to")

    def resolve(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            ids, more = b.column(0).to_pylist(), b.column(1).to_pylist()
            known = b.column(2)
            edge, flat = known.offsets.to_numpy(), known.values
            pos, src, src_pos = (flat.field(i).to_numpy() for i in range(3))
            out = []
            for i, m in enumerate(more):
                pairs = np.frombuffer(m, "<i4").reshape(-1, 2)
                a, z = int(edge[i]), int(edge[i + 1])
                order = np.argsort(pos[a:z], kind="stable") + a
                at = np.minimum(np.searchsorted(pos[order], pairs[:, 1]), z - a - 1)
                ok = pos[order[at]] == pairs[:, 1]
                at = order[at[ok]]
                got = np.empty(len(at), LINKED)
                got["pos"], got["src_pos"], got["src"] = pairs[ok, 0], src_pos[at], src[at]
                out.append(got.tobytes())
            yield pa.record_batch([pa.array(ids, pa.int64()), pa.nulls(len(ids), pa.int32()), pa.nulls(len(ids), pa.int64()), pa.nulls(len(ids), pa.int32()), pa.array(out, pa.binary())], names=["doc_id", "pos", "src_doc", "src_pos", "more"])

    plain = rows.where(F.col("kind") < FOLLOWER).select("doc_id", "pos", "src_doc", "src_pos", F.lit(None).cast("binary").alias("more"))
    return plain.unionByName(after.mapInArrow(resolve, "doc_id long, pos int, src_doc long, src_pos int, more binary"))


def first_held(found: DataFrame) -> DataFrame:
    """found (seed, doc_id, pos, size, more) -> (doc_id, pos, size, more, src_doc, src_pos) of the rows whose seed an earlier
    document holds: no more rows than found has, each with the first holder of its seed alone."""
    # written out, so that both sides of the join below are dealt anew and adaptive execution can split a frequent seed
    first = cut(found.groupBy("seed").agg(F.count("*").alias("n"), F.min(F.struct("doc_id", "pos")).alias("first")).where("n > 1"))
    held = found.join(first.select("seed", F.col("first.doc_id").alias("src_doc"), F.col("first.pos").alias("src_pos")), "seed")
    return held.where("doc_id <> src_doc").select("doc_id", "pos", "size", "more", "src_doc", "src_pos")


# ---- what first holders hide

STRICT, LOOSE, SHOWN = 0, 1, 2


def stretches(pos: np.ndarray, own: np.ndarray, k: int, w: int, min_words: int) -> list[tuple[int, int]]:
    """Word spans of one text, from the places of its shared seeds, whose windows of min_words words may repeat without that
    a link shows it. Inside a repeat all seeds are shared and at most w apart, and at most w - 1 words lie before the first
    and after the last. own: seeds that the document itself holds first; a window of those alone is what others point to."""
    out: list[tuple[int, int]] = []
    for a, z in parts(pos, w):
        lo, hi = max(0, int(pos[a]) - (w - 1)), int(pos[z - 1]) + k + w - 1
        for p in np.unique(pos[a:z][~own[a:z]]).tolist() if hi - lo >= min_words else ():
            x, y = max(lo, p - (min_words - k)), min(hi, p + min_words)
            if out and lo <= out[-1][0] and x <= out[-1][1] - min_words + 1:
                out[-1] = (out[-1][0], y)
            elif y - x >= min_words:
                out.append((x, y))
    return out


def loose_spans(pos: np.ndarray, own: np.ndarray, k: int, least: int, hole: int = 16) -> list[tuple[int, int]]:
    """Word spans of `least` words or more whose shared seeds, not all the document's own, leave holes of `hole` words at most."""
    return [(int(pos[a]), int(pos[z - 1]) + k) for a, z in parts(pos, k + hole) if pos[z - 1] + k - pos[a] >= least and not own[a:z].all()]


def parts(pos: np.ndarray, most: int) -> list[tuple[int, int]]:
    """Ranges of the rising places pos with no more than `most` between neighbours."""
    edge = (np.flatnonzero(np.diff(pos) > most) + 1).tolist()
    return list(zip([0, *edge], [*edge, len(pos)], strict=True))


def open_spans(within: list[tuple[int, int]], shown: list[tuple[int, int]], min_words: int) -> list[tuple[int, int]]:
    """Word spans of the windows of min_words words that lie in one of `within` and do not begin in one of `shown`."""
    out: list[tuple[int, int]] = []
    shown = sorted(shown)
    for lo, hi in sorted(within):
        at, last = lo, hi - min_words
        for a, z in shown:
            if z <= at:
                continue
            if a > last:
                break
            if a > at:
                out.append((at, a - 1 + min_words))
            at = z
        if at <= last:
            out.append((at, hi))
    return out


def uncovered(within: list[tuple[int, int]], shown: list[tuple[int, int]], least: int) -> list[tuple[int, int]]:
    """What is left of the spans `within` outside those `shown`, in parts of at least `least` words."""
    return open_spans(within, [(a - least + 1, z) for a, z in shown], least)


def spread(x: np.ndarray, step: int) -> np.ndarray:
    """Places of which a value that recurs (in a text of one line again and again) keeps the first, the last and one in each
    `step` places from its first on: runs of twice that length at these places cover what all its places cover."""
    order = np.argsort(x, kind="stable")
    new = np.append(True, x[order][1:] != x[order][:-1])[: len(x)]
    if new.all():
        return np.arange(len(x))
    part = (order - order[np.flatnonzero(new)][np.cumsum(new) - 1]) // step
    keep = new | np.append(True, part[1:] != part[:-1]) | np.append(new[1:], True)
    return np.sort(order[keep])


def hidden(docs: DataFrame, spans: DataFrame, shown: DataFrame, k: int, w: int, min_words: int) -> DataFrame:
    """(seed, doc_id, pos, size, more): in spans (doc_id, lo, hi, kind) that shown (doc_id, begin, end, good) leaves open,
    hashes of all runs of min_words words (STRICT) and winnowed k-word seeds (LOOSE). A seed that a document holds again and
    again, as a text of one line does, has one row there: pos is its first place, more lists the others as 32-bit numbers."""
    least = min_words * 4 // 5

    def pick(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for table in whole_groups(batches, 100_000):
            doc, lo, hi, kind, good = (table.column(i).to_numpy() for i in range(5))
            edges = [0, *(np.flatnonzero(np.diff(doc)) + 1).tolist(), len(doc)]
            rows = []
            for a, z in zip(edges, edges[1:], strict=False):
                of = lambda which: [(int(x), int(y)) for x, y, t in zip(lo[a:z], hi[a:z], kind[a:z], strict=True) if t == which]  # noqa: B023, E731
                good_ones = np.concatenate([np.empty(0, np.int32), *(np.frombuffer(g, np.int32) for g in good[a:z] if g is not None)]).reshape(-1, 2).tolist()
                rows += [(int(doc[a]), x, y, STRICT) for x, y in open_spans(of(STRICT), [tuple(r) for r in good_ones], min_words)]
                rows += [(int(doc[a]), x, y, LOOSE) for x, y in uncovered(of(LOOSE), of(SHOWN), least)]
            if rows:
                yield pa.record_batch([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), (pa.int64(), pa.int32(), pa.int32(), pa.int32()), strict=True)], names=["doc_id", "lo", "hi", "kind"])

    def hashes(doc: int, h: np.ndarray, spans: list[dict]) -> pa.RecordBatch:
        x, pos, size = [], [], []
        for span in spans:
            words = h[span["lo"] : span["hi"]].astype(U64)
            if span["kind"] == STRICT:
                seed = kmer_hashes(words, min_words)
                at = spread(seed, min_words // 2)
                seed = seed[at]
            else:
                _, at, seed = winnowed(words, np.array([len(words)]), k, w)
                seed = mix(seed)
            x.append(seed)
            pos.append((at + span["lo"]).astype(np.int32))
            size.append(np.full(len(at), min_words if span["kind"] == STRICT else k, np.int32))
        x, pos, size = (np.concatenate(c) for c in (x, pos, size))
        order = np.lexsort((pos, size, x))
        x, pos, size = x[order].view(np.int64), pos[order], size[order]
        begin = np.flatnonzero(np.append(True, (x[1:] != x[:-1]) | (size[1:] != size[:-1]))[: len(x)])
        ends = np.append(begin[1:], len(x))[: len(begin)]
        more = [pos[a + 1 : z].astype("<i4").tobytes() if z - a > 1 else None for a, z in zip(begin.tolist(), ends.tolist(), strict=True)]
        return pa.record_batch([pa.array(x[begin]), pa.array(np.full(len(begin), doc, np.int64)), pa.array(pos[begin]), pa.array(size[begin]), pa.array(more, pa.binary())], names=["seed", "doc_id", "pos", "size", "more"])

    both = spans.select("doc_id", "lo", "hi", "kind", F.lit(None).cast("binary").alias("good")).unionByName(
        shown.select("doc_id", F.col("begin").alias("lo"), F.col("end").alias("hi"), F.lit(SHOWN).alias("kind"), "good")
    )
    asked = both.repartition("doc_id").sortWithinPartitions("doc_id").mapInArrow(pick, "doc_id long, lo int, hi int, kind int")
    return worded(docs, asked, hashes, "seed long, doc_id long, pos int, size int, more binary")


# ---- chains


def chain(d: np.ndarray, s: np.ndarray, k: int, gap_cost: float = 0.05, least: float = 0.0) -> list[list[int]]:
    """Chains of matches (d, s), rising in both, best first; each match is in one chain at most. A match is worth its
    new words (k, or fewer where it overlaps its predecessor); each word of distance in d or s costs gap_cost. With
    linear costs the best predecessor that does not overlap is a prefix maximum over s, kept in a Fenwick tree; matches
    that begin fewer than k words before in d wait, and those fewer than k before in s are looked up, k at most."""
    n = len(d)
    kinds = np.unique(s)
    size = len(kinds)
    rank, reach = (np.searchsorted(kinds, s) + 1).tolist(), np.searchsorted(kinds, s - k, side="right").tolist()
    tree, tip = [-1e18] * (size + 1), [-1] * (size + 1)
    score, before = [0.0] * n, [-1] * n
    dl, sl = d.tolist(), s.tolist()
    at_s: dict[int, tuple[float, int]] = {}
    waiting: deque[int] = deque()
    for i in np.lexsort((s, d)).tolist():
        di, si = dl[i], sl[i]
        while waiting and dl[waiting[0]] <= di - k:
            j = waiting.popleft()
            value, r = score[j] + gap_cost * (dl[j] + sl[j]), rank[j]
            if value > at_s.get(sl[j], (-1e18, 0))[0]:
                at_s[sl[j]] = (value, j)
            while r <= size:
                if value > tree[r]:
                    tree[r], tip[r] = value, j
                r += r & -r
        best, who = -1e18, -1
        r = reach[i]
        while r > 0:
            if tree[r] > best:
                best, who = tree[r], tip[r]
            r &= r - 1
        best += k
        for x in range(max(si - k + 1, 0), si):
            got = at_s.get(x)
            if got and got[0] + si - x > best:
                best, who = got[0] + si - x, got[1]
        for j in waiting:
            if dl[j] < di and sl[j] < si:
                value = score[j] + gap_cost * (dl[j] + sl[j]) + min(k, di - dl[j], si - sl[j])
                if value > best:
                    best, who = value, j
        best -= gap_cost * (di + si)
        if who >= 0 and best > k:
            score[i], before[i] = best, who
        else:
            score[i] = float(k)
        waiting.append(i)
    used, out = [False] * n, []
    for i in sorted(range(n), key=lambda x: (-score[x], x)):
        path, x = [], i
        while x >= 0 and not used[x]:
            used[x] = True
            path.append(x)
            x = before[x]
        if path and score[i] - (score[x] if x >= 0 else 0) >= least:
            out.append(path[::-1])
    return out


def thinned(d: np.ndarray, s: np.ndarray, k: int) -> np.ndarray:
    """Which matches to keep: of those that overlap in step, the first, the last, and one in each k words."""
    new = np.append(True, (np.diff(d) > k) | (np.diff(s) != np.diff(d)))
    begin = d[np.flatnonzero(new)][np.cumsum(new) - 1]
    part = (d - begin) // k
    return new | np.append(True, part[1:] != part[:-1]) | np.append(new[1:], True)


def needed(found: list[tuple[int, np.ndarray, np.ndarray]], k: int, least_span: int, hole: int = 16) -> list[tuple[int, np.ndarray, np.ndarray]]:
    """Of the chains (src, d, s) of one document those that no better chain makes idle: one whose words all lie where a
    chain with more words runs on with holes of at most `hole` words, over least_span words or more, would be aligned
    to words that are shown already."""
    out, starts, ends = [], [], []  # solid ranges: rising starts and ends
    order = sorted(range(len(found)), key=lambda i: (-len(found[i][1]), found[i][0], int(found[i][1][0])))
    for i in order:
        _, d, s = found[i]
        lo, hi = int(d[0]), int(d[-1]) + k
        at = bisect.bisect_right(starts, lo) - 1
        if at >= 0 and ends[at] >= hi:
            continue
        out.append(found[i])
        edge = np.flatnonzero((np.diff(d) > k + hole) | (np.diff(s) > k + hole)) + 1
        for a, z in zip([0, *edge.tolist()], [*edge.tolist(), len(d)], strict=True):
            lo, hi = int(d[a]), int(d[z - 1]) + k
            at = bisect.bisect_right(starts, lo) - 1
            if hi - lo < least_span or (at >= 0 and ends[at] >= hi):
                continue
            first = bisect.bisect_left(starts, lo)
            last = bisect.bisect_right(ends, hi, lo=first)
            starts[first:last], ends[first:last] = [lo], [hi]
    return out


CHAINS = "doc_id long, src_doc long, d_lo int, d_hi int, s_lo int, s_hi int, anchors binary"


def chains(links: DataFrame, k: int, least_span: int, w: int | None = None) -> DataFrame:
    """links (doc_id, pos, src_doc, src_pos) -> CHAINS, one row a chain, with the tiles of words that its alignment needs.
    All links of a document meet: their number is bounded by its length. With w, links hold all shared seeds, a document's
    own among them, and rows without src_doc give spans (d_lo, d_hi, their kind in s_lo) in which first holders may hide a
    repeat; without w, a column size gives the words that match, and more lists further places of the row's seed."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kinds = [pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.int32(), pa.int32(), pa.binary()]

        def of_one(doc: int, src: np.ndarray, d: np.ndarray, s: np.ndarray, size: np.ndarray | None) -> Iterator[tuple]:
            if w is not None:
                order = np.argsort(d, kind="stable")
                for kind, spans in ((STRICT, stretches(d[order], (src == doc)[order], k, w, least_span)), (LOOSE, loose_spans(d[order], (src == doc)[order], k, least_span * 4 // 5))):
                    yield from ((doc, None, lo, hi, kind, None, None) for lo, hi in spans)
            edges = [0, *(np.flatnonzero(np.diff(src)) + 1).tolist(), len(src)]
            found = []
            for a, z in zip(edges, edges[1:], strict=False):
                if (z - a > 1 or size is not None) and src[a] != doc:
                    dd, ss = d[a:z], s[a:z]
                    if size is not None:
                        dd, ss = spelled(dd, ss, size[a:z], k)
                    once = np.append(True, (np.diff(dd) != 0) | (np.diff(ss) != 0))  # repeated rows
                    dd, ss = dd[once], ss[once]
                    keep = thinned(dd, ss, k)
                    dd, ss = dd[keep], ss[keep]
                    found += [(int(src[a]), dd[path], ss[path]) for path in chain(dd, ss, k) if len(path) > 1 or least_span <= k]
            for source, dd, ss in needed(found, k, least_span):
                yield (
                    doc, source, max(0, int(dd[0]) // TILE - 1) * TILE, (int(dd[-1] + k) // TILE + 2) * TILE,
                    max(0, int(ss[0]) // TILE - 1) * TILE, (int(ss[-1] + k) // TILE + 2) * TILE, np.stack([dd, ss]).astype(np.int32).tobytes(),
                )

        for table in whole_groups(batches if w is not None else each_place(batches), 100_000):
            doc, src, d, s, *size = (c.to_numpy() if pa.types.is_binary(c.type) else c.fill_null(0).to_numpy() for c in table.columns)
            if w is not None:
                doc, src, d, s = spread_out(doc, src, d, s, size.pop())
            order = np.lexsort((s, d, src, doc))
            doc, src, d, s, *size = (c[order] for c in (doc, src, d, s, *size))
            edges = [0, *(np.flatnonzero(np.diff(doc)) + 1).tolist(), len(doc)]
            rows = [x for a, z in zip(edges, edges[1:], strict=False) for x in of_one(int(doc[a]), src[a:z], d[a:z], s[a:z], size[0][a:z] if size else None)]
            for a in range(0, len(rows), 2000):
                yield pa.record_batch([pa.array(c, t) for c, t in zip(zip(*rows[a : a + 2000], strict=True), kinds, strict=True)], names=["doc_id", "src_doc", "d_lo", "d_hi", "s_lo", "s_hi", "anchors"])

    rows = links.select("doc_id", "src_doc", "pos", "src_pos", *(["size"] if w is None else []), "more")
    return rows.repartition("doc_id").sortWithinPartitions("doc_id").mapInArrow(run, CHAINS)


def each_place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows (doc_id, src_doc, pos, src_pos, size, more) as a row for each place, without more; batch by batch, so that no more
    places are held than a batch lists."""
    for b in batches:
        more = b.column(5).to_pylist()
        n = np.array([len(m) // 4 if m else 0 for m in more], np.int64)
        own = b.select(range(5))
        if n.any():
            rest = own.take(pa.array(np.repeat(np.arange(b.num_rows), n + 1)))
            pos = rest.column(2).to_numpy().copy()
            later = np.ones(len(pos), bool)
            later[np.cumsum(n + 1) - (n + 1)] = False
            pos[later] = np.frombuffer(b"".join(m for m in more if m), "<i4")
            own = pa.record_batch([pa.array(pos, pa.int32()) if i == 2 else rest.column(i) for i in range(5)], names=own.schema.names)
        yield own


def spread_out(doc: np.ndarray, src: np.ndarray, d: np.ndarray, s: np.ndarray, more: np.ndarray) -> tuple[np.ndarray, ...]:
    """Rows that list several places as a row for each place."""
    many = np.array([len(m) // LINKED.itemsize if m is not None else -1 for m in more], np.int64)
    x = np.flatnonzero(many >= 0)
    if not len(x):
        return doc, src, d, s
    one = many < 0
    listed = np.frombuffer(b"".join(more[x]), LINKED)
    whole = lambda c, kind, rest: np.concatenate([c[one].astype(kind), rest])
    return np.concatenate([doc[one], np.repeat(doc[x], many[x])]), whole(src, np.int64, listed["src"]), whole(d, np.int32, listed["pos"]), whole(s, np.int32, listed["src_pos"])


def spelled(d: np.ndarray, s: np.ndarray, size: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Matches of `size` words as matches of k words, sorted."""
    out = [(d[size == k], s[size == k])]
    for m in np.unique(size[size > k]).tolist():
        dd, ss = d[size == m], s[size == m]
        keep = thinned(dd, ss, m)
        steps = np.unique(np.append(np.arange(0, m - k, k), m - k))
        out.append(tuple((x[keep][:, None] + steps).ravel() for x in (dd, ss)))
    d, s = (np.concatenate(x) for x in zip(*out, strict=True))
    order = np.lexsort((s, d))
    return d[order], s[order]


# ---- alignment


def worded(docs: DataFrame, spans: DataFrame, make, schema: str) -> DataFrame:
    """make(doc_id, 32-bit hashes of the words, spans) for each text that spans (doc_id, lo, hi, kind) ask for. Spans are
    tiles, or parts of a text that do not overlap: their number is bounded by its length, not by who asks."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for doc, text, spans in zip(*(b.column(i) for i in range(3)), strict=True):
                h, spans = word_hashes([text.as_py()])[0].astype(np.uint32), spans.as_py()
                for a in range(0, len(spans), 4096):
                    yield make(doc.as_py(), h, spans[a : a + 4096])

    asked = spans.groupBy("doc_id").agg(F.collect_set(F.struct("lo", "hi", "kind")).alias("spans"))
    return id_text(docs).join(asked, "doc_id").select("doc_id", "text", "spans").mapInArrow(run, schema)


def strips(docs: DataFrame, spans: DataFrame) -> DataFrame:
    """spans (doc_id, lo, hi, kind) -> (doc_id, lo, hi, strip): 32-bit hashes of the words lo to hi of the text."""

    def make(doc: int, h: np.ndarray, spans: list[dict]) -> pa.RecordBatch:
        lo, hi = [x["lo"] for x in spans], [x["hi"] for x in spans]
        return pa.record_batch([
            pa.array([doc] * len(lo), pa.int64()), pa.array(lo, pa.int32()), pa.array(hi, pa.int32()), pa.array([h[x:y].tobytes() for x, y in zip(lo, hi, strict=True)], pa.binary()),
        ], names=["doc_id", "lo", "hi", "strip"])

    return worded(docs, spans, make, "doc_id long, lo int, hi int, strip binary")


#: Columns of an alignment: equal words, unequal words, a word of x alone, a word of y alone; and what each takes.
SAME, OTHER, X_ONLY, Y_ONLY = range(4)
TAKES = np.array([(True, True, True), (False, True, True), (False, True, False), (False, False, True)])


def gap_columns(x: list[int], y: list[int], most: int = TILE // 2) -> list[int]:
    """Columns of a gap's alignment by edit distance; all unequal, if more than `most` are. A path with so few steps aside
    stays within `most` of the diagonal, so only that band is filled."""
    n, m = len(x), len(y)
    if not n or not m or abs(n - m) > most:
        return [OTHER] * min(n, m) + [X_ONLY] * (n - m) + [Y_ONLY] * (m - n)
    if n == m <= 2 and all(a != b for a, b in zip(x, y, strict=True)):
        return [OTHER] * n
    far = n + m + 1
    cost = [[j if j <= most else far for j in range(m + 1)]] if n * m <= 400 else _band(x, y, most)
    for i in range(1, n + 1) if n * m <= 400 else ():
        up, row, a = cost[-1], [i], x[i - 1]
        for j in range(1, m + 1):
            best = up[j - 1] + (a != y[j - 1])
            row.append(min(best, up[j] + 1, row[-1] + 1))
        cost.append(row)
    out, i, j = [], n, m
    at = (lambda i, j: cost[i][j]) if n * m <= 400 else (lambda i, j: cost[i, j - i + most])
    while i or j:
        same = bool(i and j and x[i - 1] == y[j - 1])
        if i and j and at(i, j) == at(i - 1, j - 1) + (not same):
            out.append(SAME if same else OTHER)
            i, j = i - 1, j - 1
        elif i and at(i, j) == at(i - 1, j) + 1:
            out.append(X_ONLY)
            i -= 1
        else:
            out.append(Y_ONLY)
            j -= 1
    return out[::-1]


def _band(x: list[int], y: list[int], most: int) -> np.ndarray:
    """Edit distances of beginnings i of x and j of y, at [i, j - i + most]."""
    n, m = len(x), len(y)
    wide, far, other = 2 * most + 1, np.int32(n + m + 1), np.array(y)
    step, column = np.arange(wide, dtype=np.int32), np.arange(-most, most + 1)
    cost = np.full((n + 1, wide + 1), far, np.int32)
    cost[0, :wide] = np.where((column >= 0) & (column <= m), column, far)
    for i in range(1, n + 1):
        j = i + column
        inside = (j >= 0) & (j <= m)
        row = np.minimum(np.where(j > 0, cost[i - 1, :wide] + (other[np.clip(j - 1, 0, m - 1)] != x[i - 1]), far), cost[i - 1, 1:] + 1)
        row = np.minimum.accumulate(np.where(inside, row, far) - step) + step
        cost[i, :wide] = np.where(inside, row, far)
    return cost


def grow(x: np.ndarray, y: np.ndarray, penalty: int = 3, drop: int = 12) -> np.ndarray:
    """Which of the words to take are equal, when an end grows along its diagonal while its score lasts."""
    n = min(len(x), len(y))
    same = x[:n] == y[:n]
    score = np.cumsum(np.where(same, 1, -penalty))
    peak = np.maximum.accumulate(np.maximum(score, 0))
    stop = np.flatnonzero(score < peak - drop)
    n = int(stop[0]) if len(stop) else n
    if not n or score[:n].max() <= 0:
        return same[:0]
    return same[: int(score[:n].argmax()) + 1]


def diagonal(same: np.ndarray) -> np.ndarray:
    """Columns that take a word of either side."""
    return TAKES[np.where(same, SAME, OTHER)]


def good_spans(columns: np.ndarray, min_words: int, min_identity: float) -> list[tuple[int, int]]:
    """Spans of columns that begin and end with equal ones, take min_words words of x and have min_identity of equal
    columns. Every such span lies in the union of those returned: from each start the longest counts, and of these as
    many are kept as cover them all, so that no more than two lie over one column."""
    same = columns[:, 0].astype(np.int8)
    edge = np.diff(np.concatenate([[0], same, [0]]))
    starts, ends = np.flatnonzero(edge == 1), np.flatnonzero(edge == -1)
    if not len(starts):
        return []
    gain = np.concatenate([[0.0], np.cumsum(same - min_identity)])
    words = np.concatenate([[0], np.cumsum(columns[:, 1])])
    later = np.maximum.accumulate(gain[ends][::-1])[::-1]  # falls: the best gain at this end or after it
    far = len(ends) - 1 - np.searchsorted(later[::-1], gain[starts] - 1e-9)
    ends = ends[np.maximum(far, 0)]
    ok = (far >= 0) & (words[ends] - words[starts] >= min_words)
    starts, ends = starts[ok], ends[ok]
    new = ends > np.concatenate([[-1], np.maximum.accumulate(ends)[:-1]]) if len(ends) else ok[:0]
    starts, ends = starts[new], ends[new]
    out: list[tuple[int, int]] = []
    while len(starts):
        reach = out[-1][1] if out else -1
        at = max(int(np.searchsorted(starts, reach, side="right")) - 1, 0)
        out.append((int(starts[at]), int(ends[at])))
        starts, ends = starts[at + 1 :], ends[at + 1 :]
    return out


def good_windows(columns: np.ndarray, min_words: int, min_identity: float) -> list[tuple[int, int]]:
    """Ranges of words of x, counted from the first, at which min_words words begin whose own columns are good enough."""
    at = np.flatnonzero(columns[:, 1])  # the columns of x's words
    n = len(at) - min_words + 1
    if n <= 0:
        return []
    same = np.concatenate([[0], np.cumsum(columns[:, 0])])
    good = same[at[min_words - 1 :] + 1] - same[at[:n]] >= min_identity * (at[min_words - 1 :] + 1 - at[:n]) - 1e-9
    edge = np.diff(np.concatenate([[0], good.astype(np.int8), [0]]))
    return list(zip(np.flatnonzero(edge == 1).tolist(), np.flatnonzero(edge == -1).tolist(), strict=True))


def align(d: np.ndarray, s: np.ndarray, x: np.ndarray, y: np.ndarray, k: int, min_words: int = 1, min_identity: float = 0.8) -> list[tuple[int, int, int, int, int, int, list[tuple[int, int]]]]:
    """Anchors d, s (offsets into the strips x, y) -> aligned passages (d0, d1, s0, s1, equal, columns, good windows) of at
    least min_words and min_identity. A gap with more than TILE / 2 unequal columns ends an alignment; within an alignment
    the spans that are good enough count, whatever lies near them."""
    runs: list[list[int]] = []  # exact runs d0, d1, s0
    lo, low = int(d[0]), int(s[0])
    xl, yl = x[lo : int(d[-1]) + k].tolist(), y[low : int(s[-1]) + k].tolist()
    for a, b in zip((d - lo).tolist(), (s - low).tolist(), strict=True):
        if a + k > len(xl) or b + k > len(yl) or xl[a : a + k] != yl[b : b + k]:
            continue
        if runs and b - a == runs[-1][2] - runs[-1][0] and a <= runs[-1][1]:
            runs[-1][1] = max(runs[-1][1], a + k)
        elif not runs or (a >= runs[-1][1] and b >= runs[-1][2] + runs[-1][1] - runs[-1][0]):
            runs.append([a, a + k, b])
    joined: list[list] = []  # d0, d1, s0, s1, kinds of columns, how many of each
    for d0, d1, s0 in runs:
        s1 = s0 + d1 - d0
        if joined:
            now = joined[-1]
            gx, gy = xl[now[1] : d0], yl[now[3] : s0]
            n, right, left = min(len(gx), len(gy)), 0, 0
            while right < n and gx[right] == gy[right]:
                right += 1
            while left < n - right and gx[-1 - left] == gy[-1 - left]:
                left += 1
            gap = gap_columns(gx[right : len(gx) - left], gy[right : len(gy) - left])
            if len(gap) - gap.count(SAME) <= TILE // 2:
                now[1], now[3] = d1, s1
                now[4] += [SAME, *gap, SAME]
                now[5] += [right, *([1] * len(gap)), left + d1 - d0]
                continue
        joined.append([d0, d1, s0, s1, [SAME], [d1 - d0]])
    out = []
    for d0, d1, s0, s1, kinds, many in joined:
        d0, d1, s0, s1, middle = d0 + lo, d1 + lo, s0 + low, s1 + low, TAKES[np.repeat(kinds, many)]
        before, after = grow(x[:d0][::-1], y[:s0][::-1])[::-1], grow(x[d1:], y[s1:])
        columns = np.concatenate([diagonal(before), middle, diagonal(after)])
        spans = good_spans(columns, min_words, min_identity)
        if not spans:  # edits near the ends of a short passage stop growth too early: judge all words around it
            head, tail = min(d0, s0, min_words), min(len(x) - d1, len(y) - s1, min_words)
            before, after = x[d0 - head : d0] == y[s0 - head : s0], x[d1 : d1 + tail] == y[s1 : s1 + tail]
            columns = np.concatenate([diagonal(before), middle, diagonal(after)])
            spans = good_spans(columns, min_words, min_identity)
        at = np.concatenate([[[0, 0, 0]], np.cumsum(columns, axis=0)])
        d0, s0 = d0 - len(before), s0 - len(before)
        for a, z in spans:
            begin = d0 + int(at[a, 1])
            shown = [(begin + g, begin + h) for g, h in good_windows(columns[a:z], min_words, min_identity)]
            out.append((begin, d0 + int(at[z, 1]), s0 + int(at[a, 2]), s0 + int(at[z, 2]), int(at[z, 0] - at[a, 0]), z - a, shown))
    return out


def aligned(docs: DataFrame, runs: DataFrame, k: int, min_words: int, min_identity: float) -> DataFrame:
    """CHAINS -> (doc_id, begin, end, src_doc, src_begin, src_end, identity, good): good lists the ranges of words of the
    document at which min_words words begin that are alike enough by themselves, as pairs of 32-bit numbers."""
    spans = runs.select(F.explode(F.array(
        F.struct("doc_id", F.col("d_lo").alias("lo"), F.col("d_hi").alias("hi")), F.struct(F.col("src_doc").alias("doc_id"), F.col("s_lo").alias("lo"), F.col("s_hi").alias("hi"))
    )).alias("x")).select("x.*", F.lit(0).alias("kind")).distinct()
    have = cut(strips(docs, spans))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            rows = []
            for doc, src, d_lo, s_lo, anchors, x, y in zip(*(b.column(i).to_pylist() for i in range(7)), strict=True):
                d, s = np.frombuffer(anchors, np.int32).reshape(2, -1)
                for d0, d1, s0, s1, same, columns, shown in align(d - d_lo, s - s_lo, np.frombuffer(x, np.uint32), np.frombuffer(y, np.uint32), k, min_words, min_identity):
                    good = (np.array(shown, np.int32) + d_lo).astype(np.int32).tobytes() if shown else None
                    rows.append((doc, d0 + d_lo, d1 + d_lo, src, s0 + s_lo, s1 + s_lo, same / columns, good))
            if rows:
                kinds = [pa.int64(), pa.int32(), pa.int32(), pa.int64(), pa.int32(), pa.int32(), pa.float64(), pa.binary()]
                yield pa.record_batch([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), kinds, strict=True)], names=["doc_id", "begin", "end", "src_doc", "src_begin", "src_end", "identity", "good"])

    x = have.select("doc_id", F.col("lo").alias("d_lo"), F.col("hi").alias("d_hi"), F.col("strip").alias("x"))
    y = have.select(F.col("doc_id").alias("src_doc"), F.col("lo").alias("s_lo"), F.col("hi").alias("s_hi"), F.col("strip").alias("y"))
    return (
        runs.join(x, ["doc_id", "d_lo", "d_hi"]).join(y, ["src_doc", "s_lo", "s_hi"]).select("doc_id", "src_doc", "d_lo", "s_lo", "anchors", "x", "y")
        .mapInArrow(run, "doc_id long, begin int, end int, src_doc long, src_begin int, src_end int, identity double, good binary")
    )


def passages(docs: DataFrame, k: int = 6, w: int = 4, min_words: int = 50, min_identity: float = 0.8) -> DataFrame:
    """(doc_id, begin, end, src_doc, src_begin, src_end, identity): word spans of a document that repeat a span of a
    document with a smaller doc_id. The smallest holder of a passage keeps it, so it has no row for that passage.
    Copies are not expanded into pairs: every holder points to first holders, of seeds and, where those show no passage,
    of whole runs of min_words words."""
    names = ["doc_id", "begin", "end", "src_doc", "src_begin", "src_end", "identity"]
    runs = cut(chains(tied_rows(docs, k, w), k, min_words, w))
    shown = cut(aligned(docs, runs.where("src_doc is not null"), k, min_words, min_identity))
    spans = runs.where("src_doc is null").select("doc_id", F.col("d_lo").alias("lo"), F.col("d_hi").alias("hi"), F.col("s_lo").alias("kind"))
    more = first_held(cut(hidden(docs, spans, shown, k, w, min_words)))
    found = aligned(docs, cut(chains(more, k, min_words)), k, min_words, min_identity)
    return shown.select(*names).unionByName(found.select(*names)).distinct()


def without(text: bytes, spans: list[tuple[int, int]]) -> bytes:
    """text without the words of the spans (word numbers), and without the white space after each of those words."""
    out, keep_from = [], 0
    merged: list[list[int]] = []
    for a, b in sorted(spans):
        if merged and a <= merged[-1][1]:
            merged[-1][1] = max(merged[-1][1], b)
        else:
            merged.append([a, b])
    marks = [m.start() for m in WORD.finditer(text)] + [len(text)]
    for a, b in merged:
        a, b = min(a, len(marks) - 1), min(b, len(marks) - 1)
        out.append(text[keep_from : marks[a]])
        keep_from = marks[b]
    out.append(text[keep_from:])
    return b"".join(out)


def strip_repeats(docs: DataFrame, **how) -> DataFrame:
    """docs without the passages that an earlier document holds; n_chars follows the text. A row of which no word is
    left goes; rows without repeated passages stay as they are, those without doc_id or with a null text too."""
    spans, names = cut(passages(docs, **how).select("doc_id", "begin", "end").distinct()), docs.columns
    asked = spans.groupBy("doc_id").agg(F.sort_array(F.collect_set(F.struct("begin", "end"))).alias("__fardep_spans"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            texts, spans = b.column("text").to_pylist(), b.column("__fardep_spans").to_pylist()
            new = [t if not s or t is None else without(t.encode(), [(x["begin"], x["end"]) for x in s]).decode() for t, s in zip(texts, spans, strict=True)]
            keep = [not s or bool(t and t.strip()) for t, s in zip(new, spans, strict=True)]
            cols = []
            for name in names:
                c = b.column(name)
                if name == "text":
                    c = pa.array(new, c.type)
                elif name == "n_chars":
                    c = pa.array([len(t) if s and t is not None else x for t, s, x in zip(new, spans, c.to_pylist(), strict=True)], c.type)
                cols.append(c)
            yield pa.record_batch(cols, names=names).filter(pa.array(keep))

    return lean(docs).join(asked, "doc_id", "left").mapInArrow(run, docs.schema)
