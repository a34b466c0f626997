"""Token counts by byte-pair merging with a heap and a linked list.

A text is cut by the vocabulary's own rule; each part starts as its bytes in a doubly linked list, and the adjacent pair
of lowest rank (the leftmost, among equals) is popped from a heap and merged until no pair has a rank. The count is the
number of bytes less the number of merges; ids are never emitted. Special strings inside a text count as one token each,
as in the library's default. Parts and words between white space are remembered within bounds.

Nulls: a null text is empty and has no tokens; a null key is kept. Very long parts cost n log n. Repeated rows count each;
an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import functools
import heapq
import json
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame

from .common import TwoAges, byte_letters, id_text, slices

#: The rule that cuts text before merging; a fixed value of this kind of vocabulary.
PATTERN = r"""'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"""
#: White space that is not a single space or line feed between words, or that Python's and the vocabulary's rules may see
#: differently: such texts are cut by the rule as a whole.
ODD = re.compile("[\x00-\x09\x0b-\x1f\x85\xa0 -　]|[ \n][ \n]|[ \n]$")


class Merger:
    def __init__(self, path: str):
        import regex

        with open(path, encoding="utf-8") as f:
            model = json.load(f)
        self.specials = sorted((t["content"] for t in model["added_tokens"]), key=len, reverse=True)
        ids = model["model"]["vocab"]
        self.first = [ids[letter] for letter in byte_letters()]
        self.pairs: dict[int, int] = {}  # two ids -> rank of their merge
        self.made: list[int] = []  # rank -> id
        for rank, pair in enumerate(model["model"]["merges"]):
            a, b = pair if isinstance(pair, list) else pair.split(" ")
            self.pairs.setdefault(ids[a] << 32 | ids[b], rank)
            self.made.append(ids[a + b])
        self.rule = regex.compile(PATTERN)
        self.special = regex.compile("|".join(map(regex.escape, self.specials))) if self.specials else None
        self.parts = TwoAges(lambda part: self.merged(part.encode()), 500_000)
        self.words = TwoAges(self.by_rule, 500_000)

    def merged(self, part: bytes) -> int:
        """Symbols of part less the merges made."""
        n = len(part)
        if n < 2:
            return n
        first, rank_of, made, push, pop = self.first, self.pairs.get, self.made, heapq.heappush, heapq.heappop
        ids = [first[b] for b in part]
        after, before = list(range(1, n + 1)), list(range(-1, n - 1))
        heap = [rank * n + i for i in range(n - 1) if (rank := rank_of(ids[i] << 32 | ids[i + 1])) is not None]
        heapq.heapify(heap)
        left = n
        while heap:
            rank, i = divmod(pop(heap), n)
            j = after[i]
            if ids[i] < 0 or j >= n or rank_of(ids[i] << 32 | ids[j]) != rank:
                continue  # one of the two has been merged since
            ids[i], ids[j] = made[rank], -1
            left -= 1
            k = after[i] = after[j]
            if k < n:
                before[k] = i
                if (rank := rank_of(ids[i] << 32 | ids[k])) is not None:
                    push(heap, rank * n + i)
            h = before[i]
            if h >= 0 and (rank := rank_of(ids[h] << 32 | ids[i])) is not None:
                push(heap, rank * n + h)
        return left

    def by_rule(self, text: str) -> int:
        return sum(self.parts[p] if len(p) <= 64 else self.merged(p.encode()) for p in self.rule.findall(text))

    def count(self, text: str) -> int:
        if self.special is not None and any(s in text for s in self.specials):
            plain = self.special.split(text)
            return len(plain) - 1 + sum(self.count_plain(t) for t in plain)
        return self.count_plain(text)

    def count_plain(self, text: str) -> int:
        if not text:
            return 0
        if ODD.search(text):
            return self.by_rule(text)
        # single spaces go with the word after them, single line feeds stand alone: words can be counted one by one
        return sum(map(self.words.__getitem__, text.replace(" ", "\0 ").replace("\n", "\0\n\0").split("\0")))


@functools.cache
def merger(path: str) -> Merger:
    """One for each worker process."""
    return Merger(path)


def counted(docs: DataFrame, path: str | None = None, limit: int = 512) -> DataFrame:
    """(doc_id, n_bytes, n_tokens, over_limit): a map over whole texts. path: a byte-level vocabulary file with merges;
    without one, the installed 50k vocabulary."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from fardep import _tokenizer_assets

        count = merger(path or _tokenizer_assets.path("byte_bpe_50k.json")).count
        for keys, texts in slices(batches):
            n = [count(t.decode()) for t in texts]
            yield pa.record_batch([
                pa.array(keys, pa.int64()), pa.array([len(t) for t in texts], pa.int64()), pa.array(n, pa.int64()), pa.array([x > limit for x in n], pa.bool_()),
            ], names=["doc_id", "n_bytes", "n_tokens", "over_limit"])

    return id_text(docs).mapInArrow(run, "doc_id long, n_bytes long, n_tokens long, over_limit boolean")
