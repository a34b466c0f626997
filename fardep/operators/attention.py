"""Where a chunk's attention matrix comes from.

A provider gives, for a batch of equally long chunks, the causal row-stochastic matrix of a first layer: rows attend, columns
are attended to. Every provider offers matrix(tokens) (L x L, for one chunk), and far(chunks, ks): for each chunk and k the
count, sum and sum of squares of the entries with row - column > k. The lexical provider needs no matrix for that; the
others go through it in blocks of rows, so no more than a block of a matrix is held."""

from __future__ import annotations

import math
import os
from collections.abc import Sequence
from dataclasses import dataclass, field

import numpy as np

BLOCK = 256


class Attention:
    """Base: subclasses give rows(tokens, first, last), the rows first to last - 1 of the matrix of one chunk."""

    def rows(self, tokens: Sequence[str], first: int, last: int) -> np.ndarray:
        raise NotImplementedError

    def at(self, tokens: Sequence[str], index: np.ndarray) -> np.ndarray:
        """The rows of a list of places."""
        return np.stack([self.rows(tokens, i, i + 1)[0] for i in index.tolist()])

    def matrix(self, tokens: Sequence[str]) -> np.ndarray:
        return self.rows(tokens, 0, len(tokens))

    def matrices(self, chunks: list[Sequence[str]]) -> np.ndarray:
        """The matrices of chunks of one length."""
        return np.stack([self.matrix(t) for t in chunks])

    def profile(self, tokens: Sequence[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """For each distance 0 to L - 1: entries, their sum, their sum of squares."""
        n = len(tokens)
        s1, s2 = np.zeros(n), np.zeros(n)
        for a in range(0, n, BLOCK):
            z = min(n, a + BLOCK)
            m = self.rows(tokens, a, z)
            i, j = np.tril_indices(z - a, a, n)
            s1 += np.bincount(i + a - j, m[i, j], n)
            s2 += np.bincount(i + a - j, m[i, j] ** 2, n)
        return n - np.arange(n), s1, s2

    def row_sums(self, chunks: list[Sequence[str]], index: np.ndarray, ks: Sequence[int]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """For chunks of one length, the rows index[c] of each and each k: far entries, their sum, their sum of squares."""
        wide = np.maximum(index[:, :, None] - np.array(ks), 0)
        s1, s2 = np.zeros(wide.shape), np.zeros(wide.shape)
        for c, tokens in enumerate(chunks):
            m = self.at(tokens, index[c])
            for x, values in ((s1, m), (s2, m * m)):
                run = np.concatenate([np.zeros((len(m), 1)), np.cumsum(values, axis=1)], axis=1)
                x[c] = np.take_along_axis(run, wide[c], axis=1)
        return wide, s1, s2

    def far(self, chunks: list[Sequence[str]], ks: Sequence[int]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        out = np.zeros((3, len(chunks), len(ks)))
        for c, tokens in enumerate(chunks):
            n, s1, s2 = self.profile(tokens)
            for x, values in enumerate((n, s1, s2)):
                tail = np.append(np.cumsum(values[::-1])[::-1], 0.0)
                out[x, c] = [tail[min(k + 1, len(tokens))] for k in ks]
        return out[0], out[1], out[2]


@dataclass
class LexicalAttention(Attention):
    """Softmax with logit beta (times the token's idf, if given) where the attended token equals the attending one, 0
    elsewhere. Row sums over far columns follow from occurrence counts, exactly, without a matrix."""

    beta: float = 4.0
    idf: dict[str, float] | None = None

    def weight(self, token: str) -> float:
        return math.exp(self.beta * (1.0 if self.idf is None else self.idf.get(token, 1.0)))

    def rows(self, tokens, first, last):
        codes = np.unique(np.asarray(tokens, object), return_inverse=True)[1]
        w = np.array([self.weight(t) for t in tokens[first:last]])
        same = codes[first:last, None] == codes[None, :]
        m = np.where(same, w[:, None], 1.0)
        m[np.arange(first, last)[:, None] < np.arange(len(tokens))[None, :]] = 0.0
        return m / m.sum(axis=1, keepdims=True)

    def coded(self, chunks: list[Sequence[str]]) -> tuple[np.ndarray, np.ndarray | None]:
        """(chunks of one length as rows of numbers, equal for equal tokens; the weight of each number, if they differ)."""
        size, book = len(chunks[0]), {}
        codes = np.fromiter((book.setdefault(t, len(book)) for c in chunks for t in c), np.int64, size * len(chunks))
        return codes.reshape(len(chunks), size), None if self.idf is None else np.array([self.weight(t) for t in book])

    def matrices(self, chunks):
        codes, weights = self.coded(chunks)
        size = codes.shape[1]
        w = math.exp(self.beta) if weights is None else weights[codes][:, :, None]
        m = np.where(codes[:, :, None] == codes[:, None, :], w, 1.0)
        m *= np.tri(size)
        return m / m.sum(axis=2, keepdims=True)

    def row_sums(self, chunks, index, ks):
        """A row holds two values alone, so its sums follow from how many earlier tokens equal its own."""
        codes, weights = self.coded(chunks)
        mine = np.take_along_axis(codes, index, axis=1)
        w = (math.exp(self.beta) if weights is None else weights[mine][:, :, None]) * np.ones((*index.shape, 1))
        equal = np.cumsum(mine[:, :, None] == codes[:, None, :], axis=2, dtype=np.int32)  # up to and with each column
        upto = np.take_along_axis(equal, index[:, :, None], axis=2)
        z = index[:, :, None] + 1 - upto + upto * w
        wide = np.maximum(index[:, :, None] - np.array(ks), 0)
        hits = np.where(wide > 0, np.take_along_axis(equal, np.maximum(wide - 1, 0), axis=2), 0)
        return wide, (hits * w + (wide - hits)) / z, (hits * w * w + (wide - hits)) / (z * z)

    def far(self, chunks, ks):
        if not chunks:
            return (np.zeros((0, len(ks))),) * 3
        size = len(chunks[0])
        if any(len(c) != size for c in chunks):
            parts = [self.far([c], ks) for c in chunks]
            return tuple(np.concatenate(x) for x in zip(*parts, strict=True))
        codes, weights = self.coded(chunks)
        return self.far_codes(codes, ks, weights)

    def far_codes(self, codes: np.ndarray, ks: Sequence[int], weights: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """far() of chunks (rows) whose tokens are told apart by numbers; weights: of each number, if they differ. All counts
        come from one stable sort of each row: a token's place in its run of equals is its number of occurrences so far."""
        rows, size = codes.shape
        order = np.argsort(codes, axis=1, kind="stable")
        code = np.take_along_axis(codes, order, axis=1)
        new = np.ones((rows, size), bool)
        new[:, 1:] = code[:, 1:] != code[:, :-1]
        run = np.cumsum(new.ravel()) - 1  # equal tokens of a chunk have one number
        begin = np.flatnonzero(new.ravel())[run]
        pos = order.ravel()
        upto = np.arange(rows * size) - begin + 1
        w = math.exp(self.beta) if weights is None else weights[code.ravel()]
        z = (pos + 1 - upto) + upto * w
        keys = run * size + pos  # rising
        out = np.zeros((3, rows, len(ks)))
        for x, k in enumerate(ks):
            wide = np.maximum(pos - k, 0)
            hits = np.searchsorted(keys, run * size + wide) - begin
            out[0, :, x] = max(size - k - 1, 0) * max(size - k, 0) // 2
            out[1, :, x] = ((hits * w + (wide - hits)) / z).reshape(rows, size).sum(axis=1)
            out[2, :, x] = ((hits * w * w + (wide - hits)) / (z * z)).reshape(rows, size).sum(axis=1)
        return out[0], out[1], out[2]


def softmax_rows(logits: np.ndarray, places: np.ndarray) -> np.ndarray:
    """Causal softmax: row r attends to columns up to places[r]."""
    hidden = np.arange(logits.shape[-1])[None, :] > places[:, None]
    logits = np.where(hidden, -np.inf, logits)
    e = np.exp(logits - logits.max(axis=-1, keepdims=True))
    return e / e.sum(axis=-1, keepdims=True)


@dataclass
class TableEmbeddingAttention(Attention):
    """Queries and keys are vectors of a table, found by a hash of the token; logits are scaled inner products."""

    vectors: np.ndarray
    scale: float = 8.0

    def ids(self, tokens) -> np.ndarray:
        from hashlib import md5

        return np.array([int(md5(t.encode()).hexdigest()[:8], 16) % len(self.vectors) for t in tokens])

    def rows(self, tokens, first, last):
        return self.at(tokens, np.arange(first, last))

    def at(self, tokens, index):
        x = self.vectors[self.ids(tokens)]
        return softmax_rows(self.scale * (x[index] @ x.T), index)


@dataclass
class Rope:
    """Rotary positions: native; linear (positions divided by factor); banded (slow frequencies divided, fast ones kept, a
    ramp between, logits scaled up a little)."""

    kind: str = "native"
    factor: float = 1.0
    base: float = 10_000.0
    window: int = 4096
    fast: float = 32.0
    slow: float = 1.0

    def frequencies(self, d: int) -> tuple[np.ndarray, float]:
        f = self.base ** (-2.0 * np.arange(d // 2) / d)
        if self.kind == "native":
            return f, 1.0
        if self.kind == "linear":
            return f / self.factor, 1.0
        if self.kind != "banded":
            raise ValueError(f"rope kind {self.kind!r}")
        turns = self.window * f / (2 * math.pi)  # full turns within the native window
        keep = np.clip((turns - self.slow) / (self.fast - self.slow), 0, 1)
        return f * keep + f / self.factor * (1 - keep), (0.1 * math.log(self.factor) + 1.0) ** 2

    def turn(self, x: np.ndarray, positions: np.ndarray) -> np.ndarray:
        f, _ = self.frequencies(x.shape[-1])
        turn = np.exp(1j * positions[:, None] * f[None, :])
        return (np.ascontiguousarray(x).view(np.complex128) * turn).view(np.float64)


@dataclass
class FirstLayerAttention(Attention):
    """The first layer of a pre-trained decoder: embed, normalise, project to queries and keys a head (fewer key heads are
    shared), rotate, scaled softmax. weights_dir holds embed.npy, norm.npy, wq.npy, wk.npy (rows x columns = out x in),
    mapped into memory on each worker; without it, seeded weights of the same shapes, which mean nothing. heads: how heads
    combine (mean_matrix, mean_score, max_score, or a head's number)."""

    weights_dir: str | None = None
    n_heads: int = 4
    n_key_heads: int = 4
    width: int = 64
    vocab: int = 4096
    seed: int = 0
    rope: Rope = field(default_factory=Rope)
    heads: str | int = "mean_matrix"
    layer: int = 1
    _w: dict = field(default_factory=dict, repr=False)
    _last: tuple = field(default=(None, None), repr=False)
    _ids: dict = field(default_factory=dict, repr=False)

    def __post_init__(self):
        if self.layer != 1:
            raise ValueError("only the first layer is cheap to reach; deeper layers need a full forward pass")

    def __getstate__(self):
        return self.__dict__ | {"_w": {}, "_last": (None, None), "_ids": {}}  # weights are loaded where they are used

    def weights(self) -> dict[str, np.ndarray]:
        if not self._w:
            if self.weights_dir:
                self._w = {k: np.load(os.path.join(self.weights_dir, f"{k}.npy"), mmap_mode="r") for k in ("embed", "norm", "wq", "wk")}
            else:
                r = np.random.default_rng(self.seed)
                d = self.width // self.n_heads
                self._w = {
                    "embed": r.standard_normal((self.vocab, self.width)), "norm": np.ones(self.width),
                    "wq": r.standard_normal((self.n_heads * d, self.width)) / math.sqrt(self.width), "wk": r.standard_normal((self.n_key_heads * d, self.width)) / math.sqrt(self.width),
                }
        return self._w

    def projected(self, tokens) -> tuple[np.ndarray, np.ndarray]:
        """Queries and keys (heads, n, d), rotated. A token's projection depends on its id alone, so each is made once, and
        those of the last chunk are kept for its other rows."""
        from hashlib import md5

        if self._last[0] is tokens:
            return self._last[1]

        w = self.weights()
        ids = np.array([int(md5(t.encode()).hexdigest()[:8], 16) % len(w["embed"]) for t in tokens])
        kinds, at = np.unique(ids, return_inverse=True)
        x = np.asarray(w["embed"][kinds], np.float64)
        x = x / np.sqrt((x * x).mean(axis=1, keepdims=True) + 1e-6) * w["norm"]
        q, k = ((x @ np.asarray(w[n], np.float64).T)[at].reshape(len(tokens), h, -1).transpose(1, 0, 2) for n, h in (("wq", self.n_heads), ("wk", self.n_key_heads)))
        positions = np.arange(len(tokens), dtype=np.float64)
        self._last = tokens, (self.rope.turn(q, positions), np.repeat(self.rope.turn(k, positions), self.n_heads // self.n_key_heads, axis=0))
        return self._last[1]

    def head_rows(self, tokens, index: np.ndarray) -> np.ndarray:
        q, k = self.projected(tokens)
        _, gain = self.rope.frequencies(q.shape[-1])
        return softmax_rows(gain * (q[:, index] @ k.transpose(0, 2, 1)) / math.sqrt(q.shape[-1]), index)

    def rows(self, tokens, first, last):
        return self.at(tokens, np.arange(first, last))

    def at(self, tokens, index):
        m = self.head_rows(tokens, index)
        return m[self.heads] if isinstance(self.heads, int) else m.mean(axis=0)

    def token_ids(self, tokens: list[str]) -> list[int]:
        """Rows of the embedding, by hashes that are remembered for as many as a million tokens."""
        from hashlib import md5

        book, size = self._ids, len(self.weights()["embed"])
        out = []
        for t in tokens:
            got = book.get(t)
            if got is None:
                if len(book) >= 1_000_000:
                    book.clear()
                got = book[t] = int(md5(t.encode()).hexdigest()[:8], 16) % size
            out.append(got)
        return out

    def far_of_one_length(self, chunks, ks) -> np.ndarray:
        """far() of chunks of one length, side by side: only rows that have far entries, in blocks of rows whose columns end
        with the block. (3, chunks, ks)."""
        w, size, many = self.weights(), len(chunks[0]), len(chunks)
        ids = np.array(self.token_ids([t for c in chunks for t in c]), np.int64)
        kinds, at = np.unique(ids, return_inverse=True)
        x = np.asarray(w["embed"][kinds], np.float64)
        x = x / np.sqrt((x * x).mean(axis=1, keepdims=True) + 1e-6) * w["norm"]
        positions, shared, wanted = np.arange(size, dtype=np.float64), self.n_heads // self.n_key_heads, range(self.n_heads) if self.heads == "mean_matrix" else [self.heads]
        q, k = (self.rope.turn((x @ np.asarray(w[n], np.float64).T)[at].reshape(many, size, h, -1).transpose(0, 2, 1, 3), positions) for n, h in (("wq", self.n_heads), ("wk", self.n_key_heads)))
        q, k = q[:, list(wanted)], k[:, [h // shared for h in wanted]]
        q *= self.rope.frequencies(q.shape[-1])[1] / math.sqrt(q.shape[-1])
        # no logit exceeds this: exp() of them needs no shift then
        safe = math.sqrt(float((q * q).sum(axis=-1).max()) * float((k * k).sum(axis=-1).max())) < 300
        k = np.ascontiguousarray(k.transpose(0, 1, 3, 2))
        out = np.zeros((3, many, len(ks)))
        out[0] = [max(size - t - 1, 0) * max(size - t, 0) // 2 for t in ks]
        for a in range(max(0, min(ks) + 1), size, 16):
            z = min(size, a + 16)
            e = q[:, :, a:z] @ k[..., :z]
            hidden = np.triu(np.ones((z - a, z - a), bool), 1)
            if not safe:
                e[..., a:][..., hidden] = -np.inf
                e -= e.max(axis=-1, keepdims=True)
            np.exp(e, out=e)
            e[..., a:][..., hidden] = 0.0
            m = np.einsum("chrz,chr->crz", e, 1.0 / (len(wanted) * e.sum(axis=-1))).reshape(many, -1)
            gap = (np.arange(a, z)[:, None] - np.arange(z)).reshape(-1, 1)
            far = (gap > np.array(ks)).astype(np.float64)
            out[1] += m @ far
            out[2] += (m * m) @ far
        return out

    def far(self, chunks, ks):
        if self.heads not in ("mean_score", "max_score"):
            out, by_size = np.zeros((3, len(chunks), len(ks))), {}
            for c, tokens in enumerate(chunks):
                by_size.setdefault(len(tokens), []).append(c)
            for size, at in by_size.items():
                step = max(1, 32_768 // max(1, size * self.n_heads))
                for part in (at[a : a + step] for a in range(0, len(at), step)) if size else ():
                    out[:, part] = self.far_of_one_length([chunks[c] for c in part], ks)
            return out[0], out[1], out[2]
        single = [Attention.far(_Head(self, h), chunks, ks) for h in range(self.n_heads)]
        n, s1, s2 = (np.stack([s[x] for s in single]) for x in range(3))
        if self.heads == "mean_score":
            return n[0], s1.mean(axis=0), s2.mean(axis=0)
        best = s1.argmax(axis=0)[None]
        return n[0], np.take_along_axis(s1, best, 0)[0], np.take_along_axis(s2, best, 0)[0]


@dataclass
class _Head(Attention):
    layer: FirstLayerAttention
    head: int

    def rows(self, tokens, first, last):
        return self.layer.head_rows(tokens, np.arange(first, last))[self.head]


@dataclass
class SampledRows(Attention):
    """A seeded share of the query rows of another provider: an unbiased mean of far entries for that share of the cost. Rows
    are drawn by the chunk's own tokens, so a chunk has one score wherever it lies."""

    base: Attention
    share: float = 0.25
    seed: int = 0

    def drawn(self, tokens) -> np.ndarray:
        from hashlib import md5

        key = int(md5(f"{self.seed}:{' '.join(tokens)}".encode()).hexdigest()[:16], 16)
        n = len(tokens)
        return np.sort(np.random.default_rng(key).permutation(n)[: max(1, math.ceil(self.share * n))])

    def measured(self, chunks, ks) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """(chunks, ks) each: far entries of the drawn rows, their sum, their sum of squares, and the standard error of their
        mean: rows as clusters, a ratio of sums, without replacement. Chunks of one length are measured together."""
        out, by_size = np.zeros((4, len(chunks), len(ks))), {}
        out[3] = np.nan
        for c, tokens in enumerate(chunks):
            by_size.setdefault(len(tokens), []).append(c)
        for size, all_at in by_size.items():
            step = max(1, 1_000_000 // max(1, size * size))
            for at in (all_at[a : a + step] for a in range(0, len(all_at), step)) if size else ():
                part = [chunks[c] for c in at]
                n, s1, s2 = self.base.row_sums(part, np.stack([self.drawn(t) for t in part]), ks)
                total, m = n.sum(axis=1), n.shape[1]
                out[0, at], out[1, at], out[2, at] = total, s1.sum(axis=1), s2.sum(axis=1)
                with np.errstate(invalid="ignore", divide="ignore"):
                    rest = s1 - (s1.sum(axis=1) / total)[:, None, :] * n
                    if m > 1:
                        out[3, at] = np.sqrt((1 - m / size) * m / (m - 1) * (rest**2).sum(axis=1)) / total
        return out[0], out[1], out[2], out[3]

    def far(self, chunks, ks):
        return self.measured(chunks, ks)[:3]

    def errors(self, chunks, ks) -> np.ndarray:
        return self.measured(chunks, ks)[3]
