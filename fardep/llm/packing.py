"""Cost-balanced packing of tokenised documents into training sequences.

A piece of n tokens costs linear * n + quadratic * n * n: the work of its layers and of attention inside it. Documents are
taken in windows of `window` sequences; their pieces go, dearest first, to the cheapest sequence with room. A piece that
fits nowhere whole is cut: the cheapest sequence with any room takes what it can, the rest queues again. So all sequences
of a window are full, and what is left over starts the next window. The end of a task's rows is cut into sequences whose
lengths are powers of two, which need no padding.

It is a map without shuffle: a task packs its own rows, holding one window of tokens and one text at a time, and numbers
its sequences within its partition, so a task that runs again after a loss gives the same rows.

Nulls: a null text is empty, and every document gets an end id, so an empty text is a piece of one token; a null doc_id is
kept. Repeated rows are packed each. An empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import functools
import heapq
import os
import re
import unicodedata
import zlib
from array import array
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame

from .common import TwoAges, byte_letters, id_text, slices

#: Outside this range, or with one of these signs, lower case and white space follow rules of the library's own.
PLAIN = re.compile("[^\x00-\x1b\x20-įı-ɏ]")


#: How the vocabulary's text is cut before merging; a fixed value of this kind of vocabulary.
PATTERN = r"""'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"""


class WordIds:
    """Texts to ids as little-endian bytes. Between white space the tokenizer sees every word alone, and every part that
    its pattern cuts out too, so a text's ids are its parts' ids: the library's merges run once for each part that is not
    remembered, without its costlier normalising and cutting of known text."""

    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"  # a task has one core
        import regex
        from tokenizers import Tokenizer

        self.library = Tokenizer.from_file(path)
        self.merge, self.cut, self.letters = self.library.model.tokenize, regex.compile(PATTERN), byte_letters()
        self.known = TwoAges(self.word, 300_000)

    def word(self, word: str) -> bytes:
        if word.isalpha() and word.isascii():
            return array("I", [x.id for x in self.merge(word)]).tobytes()
        if len(word) > 1 and word[-1] in ".,;:!?|" and word[:-1].isalpha():
            return self.known[word[:-1]] + self.known[word[-1]]
        return b"".join(array("I", [x.id for x in self.merge("".join(map(self.letters.__getitem__, part.encode())))]).tobytes() for part in self.cut.findall(word))

    def words(self, text: str) -> list[str]:
        if not PLAIN.search(text) and (text.isascii() or unicodedata.is_normalized("NFC", text)):
            return text.lower().split()
        return self.library.normalizer.normalize_str(text).split(" ")

    def encode_all(self, texts: list[str]) -> Iterator[bytes]:
        for t in texts:
            if "<|" in t:  # may hold a special token, which need not stand between white space
                yield np.array(self.library.encode(t, add_special_tokens=False).ids, "<u4").tobytes()
            else:
                yield b"".join(map(self.known.__getitem__, self.words(t)))


@functools.cache
def word_ids(path: str) -> WordIds:
    """One for each worker process: tasks that follow each other in it share what it remembers."""
    return WordIds(path)


def balance(pieces: list[tuple[int, int]], sequences: int, room: int, linear: float, quadratic: float) -> tuple[list, list]:
    """pieces (length, number) -> placed (sequence, offset, number, begin, length), left over (length, number, begin).
    begin counts from the piece's own start."""
    cost, free = np.zeros(sequences), np.full(sequences, room)
    queue = [(-n, i, 0) for n, i in pieces if n]
    heapq.heapify(queue)
    placed, left = [], []
    open_rooms = sequences
    while queue:
        n, i, begin = heapq.heappop(queue)
        n = -n
        if not open_rooms:
            left.append((n, i, begin))
            continue
        to = int(np.where(free >= n, cost, np.inf).argmin())
        if free[to] < n:
            to = int(np.where(free > 0, cost, np.inf).argmin())
        take = min(n, int(free[to]))
        placed.append((to, int(room - free[to]), i, begin, take))
        free[to] -= take
        cost[to] += linear * take + quadratic * take * take
        open_rooms -= free[to] == 0
        if take < n:
            heapq.heappush(queue, (take - n, i, begin + take))
    return placed, sorted(left, key=lambda x: (x[1], x[2]))


def packed(
    docs: DataFrame, encoder: Callable[[], Callable[[list[str]], Iterator[bytes]]], end: int = 1, room: int = 2048, window: int = 64, linear: float = 1.0, quadratic: float = 1 / 2048, with_ids: bool = False,
) -> DataFrame:
    """(doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset[, ids]): pieces of documents in sequences of at
    most `room` tokens. encoder() makes, in each task, a function from texts to their ids as little-endian 32-bit bytes."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode, tail = encoder(), np.array([end], "<u4").tobytes()
        task = TaskContext.get()
        sequence = (task.partitionId() if task else 0) << 32
        held: list[tuple] = []  # (doc_id, start, bytes, tokens of the whole document)
        size = 0

        def out(rows: list[tuple]) -> pa.RecordBatch:
            cols = list(zip(*rows, strict=True)) if rows else [()] * 8
            kinds = [pa.int64()] * 7 + [pa.binary()]
            names = ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset", "ids"]
            n = 8 if with_ids else 7
            return pa.record_batch([pa.array(c, t) for c, t in zip(cols[:n], kinds[:n], strict=True)], names=names[:n])

        def settle(sequences: int, length: int) -> list[tuple]:
            nonlocal held, size, sequence
            placed, left = balance([(len(h[2]) // 4, i) for i, h in enumerate(held)], sequences, length, linear, quadratic)
            rows = []
            for s, offset, i, begin, take in sorted(placed):
                doc, start, ids, total = held[i]
                part = ids[4 * begin : 4 * (begin + take)]
                rows.append((doc, start + begin, take, zlib.crc32(part), total, sequence + s, offset, part))
            held = [(held[i][0], held[i][1] + begin, held[i][2][4 * begin : 4 * (begin + n)], held[i][3]) for n, i, begin in left]
            size = sum(n for n, _, _ in left)
            sequence += sequences
            return rows

        for keys, texts in slices(batches):
            for k, ids in zip(keys, encode([t.decode() for t in texts]), strict=True):
                ids += tail
                n = len(ids) // 4
                for at in range(0, n, room):  # no piece is longer than a sequence
                    part = ids[4 * at : 4 * (at + room)]
                    held.append((k, at, part, n))
                    size += len(part) // 4
                    if size >= window * room:
                        yield out(settle(size // room, room))
        if size >= room:
            yield out(settle(size // room, room))
        while size:
            yield out(settle(1, 1 << (size.bit_length() - 1)))

    kinds = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"
    return id_text(docs).mapInArrow(run, kinds + ", ids binary" * with_ids)


def word_bpe(path: str | None = None) -> Callable[[], Callable[[list[str]], Iterator[bytes]]]:
    """An encoder for packed() from a tokenizer file; without a path, the installed 49k word vocabulary."""

    def make() -> Callable[[list[str]], Iterator[bytes]]:
        from fardep import _tokenizer_assets

        return word_ids(path or _tokenizer_assets.path("word_bpe_49k.json")).encode_all

    return make
