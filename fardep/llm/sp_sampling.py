"""SentencePiece encoding, decoding, and sampling of distinct segmentations without replacement.

A text's lattice has the vocabulary's pieces as edges (a character that no piece spells is one edge of its bytes); a
segmentation's weight is the product of its pieces' weights, 1 / (1 + rank) ** alpha by the vocabulary's order. Backward
sums make every step's choice exact. No piece goes across certain signs, so a text falls into units with lattices of their
own.

Sampling is a best-first (A*) search over perturbed weights. A set of segmentations that share a prefix has a perturbed
value, a Gumbel variate located at the log of its probability, which is the maximum over its members and so an exact bound.
The set with the largest value is opened: one member is drawn by walking the lattice, and it takes that value; the rest of
the set falls apart by the unit where they leave the drawn path, and each part gets a value below it. So the k members that
come first are the k largest of all perturbed segmentations, without listing any others. The next value, kappa, gives each
its inclusion score 1 - exp(-exp(log p - kappa)), which is 1 when all segmentations are listed (a set whose chance is below
1e-13 of its prefix's counts as empty). The searches of all texts
of a slice go side by side: the n-th set of every text is opened at once, and all their units are walked together.

Draws come from a counter-based generator keyed by the row's key, the unit, the step and the number of the sample: a row
gives the same samples in any partition and on any retry, and the first samples are the same whatever k is. Work and
memory follow one slice's length and k. Nulls: a null text is empty (one segmentation without pieces); a null key draws as
key 0. Repeated rows give equal samples. Other columns are ignored.
"""

from __future__ import annotations

import functools
import heapq
import math
import re
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import GOLDEN, U64, id_text, mix, slices

SPACE = "▁"


def log_inclusion(log_p: float, kappa: float) -> float:
    """log(1 - exp(-exp(log_p - kappa))), which for long texts is far below the smallest number; 0 if nothing is left out."""
    if kappa == -math.inf:
        return 0.0
    x = log_p - kappa
    return x if x < -30 else math.log1p(-math.exp(-math.exp(min(x, 700.0)))) if x > 0 else math.log(-math.expm1(-math.exp(x)))


class Pieces:
    def __init__(self, path: str, alpha: float):
        import sentencepiece

        self.library = sentencepiece.SentencePieceProcessor(model_file=path)
        n = self.library.get_piece_size()
        self.weight: dict[str, tuple[int, float]] = {}
        self.text: list[str | bytes] = []
        worst = -alpha * math.log(1 + n)
        self.byte = [0] * 256
        for i in range(n):
            piece = self.library.id_to_piece(i)
            self.text.append(piece)
            if self.library.is_byte(i):
                self.byte[int(piece[3:5], 16)] = i
                self.text[i] = bytes([int(piece[3:5], 16)])
            elif not (self.library.is_control(i) or self.library.is_unknown(i)):
                rank = -self.library.get_score(i)
                self.weight[piece] = (i, -alpha * math.log(1 + rank) if rank < n else worst)
        self.longest, self.worst = max(map(len, self.weight)), worst
    def decode(self, ids: list[int]) -> str:
        """The text of ids, as the library spells it: bytes join into characters, the first space mark falls away."""
        out = b"".join(t if isinstance(t, bytes) else t.encode() for t in map(self.text.__getitem__, ids)).decode(errors="replace")
        out = out.replace(SPACE, " ")
        return out[1:] if out.startswith(" ") else out


class Numbers(dict):
    """Numbers what it is asked for, from 0 on."""

    def __missing__(self, key: str) -> int:
        n = self[key] = len(self)
        return n


class Path:
    """A drawn segmentation: places and lengths of its pieces, where each unit's pieces begin, and the log probability of
    what is before each unit."""

    __slots__ = ("before", "bounds", "p", "size")

    def __init__(self, p: np.ndarray, size: np.ndarray, bounds: np.ndarray, before: np.ndarray):
        self.p, self.size, self.bounds, self.before = p, size, bounds, before


class Search:
    """Best-first search of many texts side by side. Whole units are the steps at which a set falls apart, and lattices of a
    slice's distinct units lie in arrays. A set is (- value, tie, path, unit, segmentations of the unit that are gone): what
    agrees with the path before the unit and has another segmentation there."""

    PUNCTUATION = ".,;:!?|"

    def __init__(self, made: Pieces):
        self.made = made
        marks = "".join(c for c in self.PUNCTUATION if not any(re.search(f"[^{SPACE}{re.escape(self.PUNCTUATION)}]{re.escape(c)}", p) for p in made.weight))
        alone = "".join(c for c in "\n\0" if not any(c in p for p in made.weight))
        assert "\0" in alone, "a piece holds the sign that parts units here"
        m, apart = re.escape(marks), not any(SPACE in p.lstrip(SPACE) for p in made.weight)  # a piece may go on into the space mark
        if not apart:
            self.unit = re.compile(f"[{alone}]|[^{alone}]+")
        elif marks:  # no piece goes on from another sign into these marks, so units end before them
            self.unit = re.compile(f"[{alone}]|{SPACE}*[{m}]*[^{SPACE}{alone}{m}]+|{SPACE}*[{m}]+|{SPACE}+")
        else:
            self.unit = re.compile(f"[{alone}]|{SPACE}*[^{SPACE}{alone}]+|{SPACE}+")
        # a trie of the pieces in an open hash table: (node, code point) -> node
        edges: dict[tuple[int, int], int] = {}
        ends: dict[int, tuple[int, float]] = {}
        for piece, (i, w) in made.weight.items():
            node = 0
            for c in piece:
                node = edges.setdefault((node, ord(c)), len(edges) + 1)
            ends[node] = (i, w)
        self.bits = max(10, (4 * len(edges)).bit_length())
        self.keys = np.full(1 << self.bits, 2**64 - 1, U64)
        self.nodes = np.zeros(1 << self.bits, np.int32)
        where = self.place(np.array([n << 21 | c for n, c in edges], U64)).tolist()
        taken = self.keys.tolist()
        for (n, c), child, at in zip(edges, edges.values(), where, strict=True):
            while taken[at] != 2**64 - 1:
                at = (at + 1) & ((1 << self.bits) - 1)
            taken[at] = n << 21 | c
            self.nodes[at] = child
        self.keys = np.array(taken, U64)
        self.end_id = np.full(len(edges) + 1, -1, np.int32)
        self.end_weight = np.zeros(len(edges) + 1)
        for node, (i, w) in ends.items():
            self.end_id[node], self.end_weight[node] = i, w
        plain = [t if isinstance(t, bytes) else t.replace(SPACE, " ").encode() for t in made.text]
        self.letters, self.length = np.frombuffer(b"".join(plain), np.uint8), np.fromiter(map(len, plain), np.int64, len(plain))
        self.first = np.cumsum(self.length) - self.length

    def place(self, key: np.ndarray) -> np.ndarray:
        return ((key * GOLDEN) >> U64(64 - self.bits)).astype(np.int64)

    def step(self, node: np.ndarray, code: np.ndarray) -> np.ndarray:
        """Child nodes, 0 where there is none."""
        key = node.astype(U64) << U64(21) | code.astype(U64)
        at, out = self.place(key), np.zeros(len(key), np.int32)
        left = np.arange(len(key))
        while len(left):
            here = self.keys[at[left]]
            hit = here == key[left]
            out[left[hit]] = self.nodes[at[left[hit]]]
            left = left[~hit & (here != U64(2**64 - 1))]
            at[left] = (at[left] + 1) & ((1 << self.bits) - 1)
        return out

    def lattices(self, units: list[str]) -> None:
        """Arrays over the characters of all units, each followed by a sign that ends it: weight of the piece of length l
        at a place, log sums to the unit's end, running probabilities over l, ids."""
        made = self.made
        self.codes = np.frombuffer(("\0".join(units) + "\0").encode("utf-32-le"), np.uint32)
        length = np.fromiter(map(len, units), np.int64, len(units))
        self.stop = np.cumsum(length + 1) - 1
        self.start = self.stop - length
        n = len(self.codes)
        live = np.ones(n, bool)
        live[self.stop] = False
        at, node, found = np.flatnonzero(live), None, []
        places, node = at, np.zeros(len(at), np.int32)
        size = 1
        while len(at) and size <= made.longest:
            node = self.step(node, self.codes[at + size - 1])
            on = node > 0
            at, node = at[on], node[on]
            end = self.end_id[node] >= 0
            found.append((at[end], self.end_id[node[end]], self.end_weight[node[end]]))
            on = at + size < n
            at, node = at[on], node[on]
            size += 1
        while len(found) > 1 and not len(found[-1][0]):
            found.pop()
        single = np.zeros(n, bool)
        single[found[0][0]] = True
        bare = places[~single[places]] if found else places
        code = self.codes[bare]
        wide = 1 + (code > 0x7F).astype(np.int64) + (code > 0x7FF) + (code > 0xFFFF)
        spelled = np.where(code < 128, np.array(made.byte, np.int32)[np.minimum(code, 127)], -1)
        found[0] = tuple(np.concatenate(x) for x in zip(found[0], (bare, spelled, made.worst * wide), strict=True))
        self.reach = len(found)
        self.weight = np.full((self.reach, n), -np.inf, np.float64)
        self.ids = np.zeros((self.reach, n), np.int32)
        for size, (p, i, w) in enumerate(found):
            self.weight[size, p], self.ids[size, p] = w, i
        back = self.back = np.zeros(n + self.reach)
        order = np.argsort(-length, kind="stable")
        ends, falling = self.stop[order], -length[order]
        for r in range(1, int(length.max(initial=0)) + 1):
            p = ends[: np.searchsorted(falling, -r, side="right")] - r
            x = [self.weight[size, p] + back[p + size + 1] for size in range(min(r, self.reach))]
            top = functools.reduce(np.maximum, x)
            back[p] = top + np.log(sum(np.exp(y - top) for y in x))
        self.sums = np.zeros((self.reach, n), np.float32)
        for size, (p, _, w) in enumerate(found):
            if size:
                self.sums[size] = self.sums[size - 1]
            self.sums[size, p] += np.exp(w + back[p + size + 1] - back[p])

    def log_p(self, p: np.ndarray, size: np.ndarray) -> np.ndarray:
        return np.minimum(self.weight[size - 1, p] + self.back[p + size] - self.back[p], 0.0)

    def draw(self, key: np.ndarray, step: int, purpose: int) -> np.ndarray:
        x = mix(key + U64(((step * 2 + 1) * 0xD1342543DE82EF95 + purpose * int(GOLDEN)) & (2**64 - 1)))
        return ((x >> U64(11)).astype(np.float64) + 0.5) * 2.0**-53

    def walk(self, unit: np.ndarray, key: np.ndarray, purpose: int, place: np.ndarray | None = None) -> tuple[np.ndarray, ...]:
        """A segmentation of each unit (from place on): (unit's row, place, piece length) in the order of rows."""
        p = self.start[unit] if place is None else place
        row, rows, ps, sizes, steps, t = np.arange(len(unit)), [], [], [], [], 0
        on = p < self.stop[unit]
        row, p = row[on], p[on]
        while len(row):
            u = self.draw(key[row], t, purpose) * self.sums[-1, p]
            size = np.ones(len(row), np.int64)
            left = np.arange(len(row))
            for level in range(self.reach - 1):
                left = left[u[left] >= self.sums[level, p[left]]]
                if not len(left):
                    break
                size[left] = level + 2
            rows.append(row), ps.append(p), sizes.append(size), steps.append(np.full(len(row), t))
            p = p + size
            on = p < self.stop[unit[row]]
            row, p, t = row[on], p[on], t + 1
        if not rows:
            return tuple(np.empty(0, np.int64) for _ in range(3))
        row, p, size, step = map(np.concatenate, (rows, ps, sizes, steps))
        to = (np.cumsum(np.bincount(row, minlength=len(unit))) - np.bincount(row, minlength=len(unit)))[row] + step
        out = tuple(np.empty(len(row), np.int64) for _ in range(3))
        for target, values in zip(out, (row, p, size), strict=True):
            target[to] = values
        return out

    def spell(self, p: np.ndarray, size: np.ndarray) -> np.ndarray:
        ids = self.ids[size - 1, p]
        if (ids >= 0).all():
            return ids
        out: list[int] = []
        for i, c in zip(ids.tolist(), self.codes[p].tolist(), strict=True):
            out += [i] if i >= 0 else [self.made.byte[b] for b in chr(c).encode()]
        return np.array(out, np.int32)

    def chance(self, unit: int, sizes: tuple[int, ...]) -> float:
        """Log probability of one segmentation of a unit."""
        p = int(self.start[unit]) + np.concatenate([[0], np.cumsum(sizes)[:-1]]).astype(np.int64)
        return float(self.log_p(p, np.array(sizes)).sum())

    def another(self, unit: int, gone: list[tuple[tuple[int, ...], float]], key: np.ndarray, purpose: int) -> tuple[int, ...]:
        """A segmentation of a unit that is none of those gone, by its chance among the rest: at each place the chance of
        those gone that are still on the way is taken off their next piece."""
        p, stop, t = int(self.start[unit]), int(self.stop[unit]), 0
        live = []
        for sizes, _ in gone:
            at = p + np.concatenate([[0], np.cumsum(sizes)[:-1]]).astype(np.int64)
            live.append((sizes, np.cumsum(self.log_p(at, np.array(sizes))[::-1])[::-1]))
        out: list[int] = []
        steps = (np.arange(stop - p, dtype=U64) * U64(2) + U64(1)) * U64(0xD1342543DE82EF95)
        draws = (((mix(key + steps + U64(purpose * int(GOLDEN) & (2**64 - 1))) >> U64(11)).astype(np.float64) + 0.5) * 2.0**-53).tolist()
        while p < stop:
            q = np.exp(self.weight[:, p] + self.back[p + 1 : p + 1 + self.reach] - self.back[p])
            for sizes, rest in live:
                q[sizes[t] - 1] -= math.exp(rest[t])
            q[q < 1e-15] = 0.0
            run = np.cumsum(q)
            size = min(int(np.searchsorted(run, draws[t] * run[-1], side="right")), self.reach - 1) + 1
            while not q[size - 1] > 0 and size > 1:
                size -= 1
            out.append(size)
            live = [x for x in live if x[0][t] == size]
            p, t = p + size, t + 1
        return tuple(out)

    def below(self, mass: np.ndarray, key: np.ndarray, top: np.ndarray, purpose: int) -> np.ndarray:
        """Gumbel variates at the log masses, cut off above top; none for no mass."""
        out = np.full(len(mass), -np.inf)
        on = mass > -np.inf
        m, top = mass[on], top[on]
        out[on] = m - np.log(np.exp(np.minimum(m - top, 700.0)) - np.log(self.draw(key[on], 0, purpose)))
        return out

    def sample(self, texts: list[str], keys: list[int], k: int) -> Iterator[list[tuple[np.ndarray, float, float, float]]]:
        """For each text up to k distinct (ids, log probability, perturbed value, log inclusion score), largest perturbed
        value first."""
        book = Numbers()
        number: list[int] = []
        counts = []
        for t in texts:
            mine = self.unit.findall(SPACE + t.replace(" ", SPACE)) if t else []
            number += map(book.__getitem__, mine)
            counts.append(len(mine))
        if not number:
            for _ in texts:
                yield [(np.empty(0, np.int32), 0.0, 0.0, 0.0)]
            return
        self.lattices(list(book))
        unit, counts = np.array(number), np.array(counts)
        bound = np.concatenate([[0], np.cumsum(counts)])
        doc = np.repeat(np.arange(len(texts)), counts)
        row_key = np.array(keys, U64)
        key = mix(row_key[doc] + (np.arange(len(unit)) - bound[doc]).astype(U64) * U64(0xA0761D6478BD642F))

        def walked(rows: np.ndarray, purpose: int) -> tuple[np.ndarray, ...]:
            """Fresh segmentations of units: places, lengths, where each unit's pieces begin, log probabilities."""
            row, p, size = self.walk(unit[rows], key[rows], purpose)
            at = np.concatenate([[0], np.cumsum(np.bincount(row, minlength=len(rows)))])
            logs = np.bincount(row, self.log_p(p, size), len(rows))
            logs[logs > -1e-13] = 0.0
            return p, size, at, logs

        def apart(logs: np.ndarray, before: np.ndarray) -> np.ndarray:
            """Log masses of the sets that leave a path at each of its units."""
            return before + np.log(-np.expm1(logs), out=np.full(len(logs), -np.inf), where=logs < 0)

        queues: list[list[tuple]] = [[] for _ in texts]
        ties = 0

        def push(d: int, path: int, first: int, value: np.ndarray, most: int) -> None:
            nonlocal ties
            best = np.argpartition(-value, most - 1)[:most] if len(value) > most else range(len(value))
            for x in best:
                if value[x] > -np.inf:
                    ties += 1
                    heapq.heappush(queues[d], (-float(value[x]), ties, path, first + int(x), None))

        p, size, at, logs = walked(np.arange(len(unit)), 1)
        run = np.cumsum(logs)
        before = run - logs - np.concatenate([[0.0], run])[bound[doc]]
        root = -np.log(-np.log(self.draw(row_key, 0, 9)))
        value = self.below(apart(logs, before), key, root[doc], 4)
        paths: list[list[Path]] = []
        found: list[list[tuple[float, float]]] = []  # log probability, perturbed value
        for d in range(len(texts)):
            a, z = bound[d], bound[d + 1]
            total = float(logs[a:z].sum())
            paths.append([Path(p[at[a] : at[z]], size[at[a] : at[z]], at[a : z + 1] - at[a], np.append(before[a:z], total))])
            found.append([(total, float(root[d]) if z > a else 0.0)])
            push(d, 0, 0, value[a:z], k)
        for r in range(2, k + 1):
            jobs = []
            for d, queue in enumerate(queues):
                if queue:
                    g, _, path, o, gone = heapq.heappop(queue)
                    old = paths[d][path]
                    have = tuple(old.size[old.bounds[o] : old.bounds[o + 1]].tolist())
                    u = int(unit[bound[d] + o])
                    gone = [(have, self.chance(u, have))] if gone is None else gone
                    new = self.another(u, gone, key[bound[d] + o : bound[d] + o + 1], 16 * r + 5)
                    chance = self.chance(u, new)
                    jobs.append((d, -g, old, o, [*gone, (new, chance)], u, chance))
            if not jobs:
                break
            begin = np.array([bound[d] + o + 1 for d, _, _, o, *_ in jobs])
            many = np.array([bound[d + 1] for d, *_ in jobs]) - begin
            rows = np.repeat(begin - (np.cumsum(many) - many), many) + np.arange(int(many.sum()))
            p, size, at, logs = walked(rows, 16 * r + 6)
            edge = np.concatenate([[0], np.cumsum(many)])
            run = np.concatenate([[0.0], np.cumsum(logs)])
            base = np.array([old.before[o] + chance for _, _, old, o, _, _, chance in jobs])
            before = run[:-1] + np.repeat(base - run[edge[:-1]], many)
            top = np.array([g for _, g, *_ in jobs])
            value = self.below(apart(logs, before), key[rows], np.repeat(top, many), 16 * r + 7)
            left = np.array([1 - sum(math.exp(x) for _, x in gone) for _, _, _, _, gone, *_ in jobs])
            mass = np.array([old.before[o] for _, _, old, o, *_ in jobs]) + np.log(left, out=np.full(len(jobs), -np.inf), where=left > 1e-13)
            again = self.below(mass, key[begin - 1], top, 16 * r + 8)
            for x, (d, g, old, o, gone, u, _) in enumerate(jobs):
                a, z = edge[x], edge[x + 1]
                new = np.array(gone[-1][0])
                n = int(old.bounds[o])
                place = self.start[u] + np.concatenate([[0], np.cumsum(new)[:-1]])
                total = float(base[x] + run[z] - run[a])
                paths[d].append(Path(
                    np.concatenate([old.p[:n], place, p[at[a] : at[z]]]), np.concatenate([old.size[:n], new, size[at[a] : at[z]]]),
                    np.concatenate([old.bounds[: o + 1], n + len(new) + at[a : z + 1] - at[a]]), np.concatenate([old.before[: o + 1], before[a:z], [total]]),
                ))
                found[d].append((total, g))
                if again[x] > -np.inf:
                    ties += 1
                    # the same unit of the new path, whose prefix is the old one's
                    heapq.heappush(queues[d], (-float(again[x]), ties, len(paths[d]) - 1, o, gone))
                push(d, len(paths[d]) - 1, o + 1, value[a:z], k + 1 - r)
        for d in range(len(texts)):
            kappa = -queues[d][0][0] if queues[d] else -math.inf
            yield [(self.spell(path.p, path.size), total, g, log_inclusion(total, kappa)) for path, (total, g) in zip(paths[d], found[d], strict=True)]

    def decode(self, ids: np.ndarray) -> bytes:
        many = self.length[ids]
        end = np.cumsum(many)
        out = self.letters[np.repeat(self.first[ids] - (end - many), many) + np.arange(int(end[-1]) if len(end) else 0)].tobytes()
        return out[1:] if out.startswith(b" ") else out


@functools.cache
def pieces(path: str, alpha: float) -> Pieces:
    """One for each worker process."""
    return Pieces(path, alpha)


@functools.cache
def search(path: str, alpha: float) -> Search:
    return Search(pieces(path, alpha))


def _file(path: str | None) -> str:
    from fardep import _tokenizer_assets

    return path or _tokenizer_assets.path("piece_bpe_32k.model")


def encoded(docs: DataFrame, path: str | None = None) -> DataFrame:
    """(doc_id, ids): the library's own segmentation of whole texts."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        library = pieces(_file(path), 1.0).library
        for keys, texts in slices(batches):
            yield pa.record_batch([pa.array(keys, pa.int64()), pa.array(library.encode([t.decode() for t in texts], num_threads=1), pa.list_(pa.int32()))], names=["doc_id", "ids"])

    return id_text(docs).mapInArrow(run, "doc_id long, ids array<int>")


def decoded(ids: DataFrame, path: str | None = None) -> DataFrame:
    """(doc_id, ids) -> (doc_id, text); null ids give a null text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        made = pieces(_file(path), 1.0)
        for b in batches:
            yield pa.record_batch([b.column(0), pa.array([None if x is None else made.decode(x) for x in b.column(1).to_pylist()], pa.string())], names=["doc_id", "text"])

    return ids.select(ids.doc_id.cast("long").alias("doc_id"), ids.ids.cast("array<int>").alias("ids")).mapInArrow(run, "doc_id long, text string")


def _samples(batches: Iterator[pa.RecordBatch], k: int, seed: int, alpha: float, path: str | None) -> Iterator[list[tuple]]:
    """Rows (doc_id, sample, ids, log probability, perturbed value, log inclusion score), a slice at a time."""
    file = _file(path)
    for keys, texts in slices(batches, 2 << 20):
        row_keys = mix(np.array([((d or 0) * 2 + 1) % 2**64 for d in keys], U64) + U64(seed * int(GOLDEN) % 2**64)).tolist()
        plain = [t.decode() for t in texts]
        got = search(file, alpha).sample(plain, row_keys, k)
        yield [(d, i + 1, *one) for d, mine in zip(keys, got, strict=True) for i, one in enumerate(mine)]


def sampled(docs: DataFrame, k: int = 2, seed: int = 0, alpha: float = 1.0, path: str | None = None) -> DataFrame:
    """(doc_id, sample, ids, log_prob, perturbed, log_inclusion): up to k distinct segmentations of each whole text, drawn
    without replacement. The rows of a text are the same in any partition, and with a larger k the first ones stay (but for
    their inclusion scores, which tell of the whole sample)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kinds = [pa.int64(), pa.int32(), pa.list_(pa.int32()), pa.float64(), pa.float64(), pa.float64()]
        for rows in _samples(batches, k, seed, alpha, path):
            yield pa.record_batch([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), kinds, strict=True)], names=["doc_id", "sample", "ids", "log_prob", "perturbed", "log_inclusion"])

    return id_text(docs).mapInArrow(run, "doc_id long, sample int, ids array<int>, log_prob double, perturbed double, log_inclusion double")


def digests(docs: DataFrame, k: int = 2, seed: int = 0, alpha: float = 1.0, path: str | None = None) -> DataFrame:
    """sampled() with n_pieces, the crc32 of the ids (little-endian 32-bit) and of the decoded text in place of the ids."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kinds = [pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.float64(), pa.float64(), pa.float64()]
        made = search(_file(path), alpha)
        for rows in _samples(batches, k, seed, alpha, path):
            out = [(d, i, len(ids), zlib.crc32(ids.astype("<i4").tobytes()), zlib.crc32(made.decode(ids)), lp, g, q) for d, i, ids, lp, g, q in rows]
            yield pa.record_batch([pa.array(c, t) for c, t in zip(zip(*out, strict=True), kinds, strict=True)], names=["doc_id", "sample", "n_pieces", "ids_crc32", "text_crc32", "log_prob", "perturbed", "log_inclusion"])

    return id_text(docs).mapInArrow(run, "doc_id long, sample int, n_pieces long, ids_crc32 long, text_crc32 long, log_prob double, perturbed double, log_inclusion double")
