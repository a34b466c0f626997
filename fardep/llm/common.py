"""What the operators of this subpackage share: shared-folder tables, words, connected components."""

from __future__ import annotations

import functools
import os
import re
import tempfile
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

U64 = np.uint64
GOLDEN = U64(0x9E3779B97F4A7C15)
WHITE = re.compile(rb"[\x20\x09-\x0D]")


def shared_dir(spark: SparkSession) -> str:
    """The folder that the driver and all executors share: spark.checkpoint.dir. Where it is unset a local master gets a
    local folder; on a cluster there is none that all could read."""
    set_to = spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not set_to and not spark.sparkContext.master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    return set_to or "file://" + os.path.join(tempfile.gettempdir(), "fardep-shared")


def cut(df: DataFrame) -> DataFrame:
    """Write df once as a table in the shared folder and read it back: lineage ends there, a lost executor costs no
    recomputation, and no row is computed twice. Eight files a core at most, since a folder of very many small files is
    slow to write and to list. The table is removed when the driver's JVM ends."""
    spark = df.sparkSession
    path = f"{shared_dir(spark).rstrip('/')}/fardep-{uuid.uuid4().hex}"
    df.coalesce(8 * spark.sparkContext.defaultParallelism).write.parquet(path)
    jvm = spark.sparkContext._jvm
    hadoop = jvm.org.apache.hadoop.fs.Path(path)
    hadoop.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(hadoop)
    return spark.read.schema(df.schema).parquet(path)


def forget(df: DataFrame) -> None:
    """Remove a table that cut() wrote and that nothing reads any more."""
    spark = df.sparkSession
    for path in {os.path.dirname(p) for p in df.inputFiles()}:
        if "/fardep-" in path:
            hadoop = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
            hadoop.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(hadoop, True)


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def lean(df: DataFrame, most_bytes: int = 4 << 20) -> DataFrame:
    """df, in a session whose batches to and from Python hold at most about most_bytes: texts differ in length by orders
    of magnitude, and rows say nothing of memory. A smaller limit that is set already stays."""
    conf, name = df.sparkSession.conf, "spark.sql.execution.arrow.maxBytesPerBatch"
    now = conf.get(name, None)
    size = df.sparkSession._jvm.org.apache.spark.network.util.JavaUtils.byteStringAsBytes(now) if now and not now.startswith("-") else None
    if size is None or size > most_bytes:
        conf.set(name, str(most_bytes))
    return df


def id_text(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Only the key and the text as bytes (null: empty), whatever else docs has."""
    return lean(docs).select(
        docs[key].cast("long").alias("doc_id"),
        F.coalesce(docs[text].cast("string"), F.lit("")).cast("binary").alias("text"),
    )


def words_of(text: bytes) -> list[bytes]:
    """Words between ASCII white space (space and bytes 9 to 13), A-Z in lower case; other letters stay."""
    return text.lower().split()


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective scramble of 64-bit numbers (two multiply-xorshift rounds)."""
    x = (x ^ (x >> U64(30))) * U64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> U64(27))) * U64(0x94D049BB133111EB)
    return x ^ (x >> U64(31))


#: Bytes that are hashed at a time, and the odd number whose powers weigh them.
CHUNK, BASE = 1 << 19, 0x9FB21C651E98DF25
SPACES = np.zeros(256, bool)
SPACES[[9, 10, 11, 12, 13, 32]] = True


@functools.cache
def _powers() -> tuple[np.ndarray, np.ndarray]:
    """BASE to the power of 0, 1, 2, ... and of 0, -1, -2, ..., modulo 2^64."""
    return tuple(np.cumprod(np.concatenate([np.ones(1, U64), np.full(CHUNK, b, U64)])) for b in (BASE, pow(BASE, -1, 1 << 64)))


def word_hashes(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """(64-bit hashes of all words of all texts in order, number of words of each text); words as in words_of. A word's hash
    is its polynomial in BASE, scrambled, from running sums over bytes: no word becomes an object."""
    power, inverse = _powers()
    out, counts, at = [], np.zeros(len(texts), np.int64), 0
    while at < len(texts):
        end, size = at + 1, len(texts[at])
        while end < len(texts) and size + 1 + len(texts[end]) <= CHUNK - 1:
            size += 1 + len(texts[end])
            end += 1
        if size > CHUNK - 1:  # a long text, in pieces that end where a word does
            got = list(_long(texts[at].lower()))
            out += got
            counts[at] = sum(map(len, got))
        else:
            raw = b"\n".join(texts[at:end]).lower()
            h, begin = _hashed(np.frombuffer(raw, np.uint8), power, inverse)
            out.append(h)
            edges = np.cumsum([len(t) + 1 for t in texts[at:end]])
            counts[at:end] = np.diff(np.searchsorted(begin, edges), prepend=0)
        at = end
    return np.concatenate([*out, np.empty(0, U64)]), counts


def _hashed(raw: np.ndarray, power: np.ndarray, inverse: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(hashes, first bytes) of the words of at most CHUNK bytes."""
    space = np.concatenate([[True], SPACES[raw], [True]])
    edge = np.flatnonzero(space[1:] != space[:-1])
    begin, end = edge[::2], edge[1::2]
    total = np.concatenate([np.zeros(1, U64), np.cumsum((raw.astype(U64) + U64(1)) * power[: len(raw)], dtype=U64)])
    return mix((total[end] - total[begin]) * inverse[begin]), begin


def _long(text: bytes) -> Iterator[np.ndarray]:
    power, inverse = _powers()
    at = 0
    while at < len(text):
        end = min(at + CHUNK, len(text))
        if end < len(text):
            space = np.flatnonzero(SPACES[np.frombuffer(text, np.uint8, end - at, at)])
            if len(space):
                end = at + int(space[-1]) + 1
            else:  # one word longer than a chunk
                space = WHITE.search(text, end)
                end = space.start() if space else len(text)
                word = np.frombuffer(text, np.uint8, end - at, at)
                total, weight, step = 0, 1, pow(BASE, CHUNK, 1 << 64)
                for a in range(0, len(word), CHUNK):
                    part = word[a : a + CHUNK]
                    total += weight * int(((part.astype(U64) + U64(1)) * power[: len(part)]).sum(dtype=U64))
                    weight = weight * step % (1 << 64)
                yield mix(np.array([total % (1 << 64)], U64))
                at = end
                continue
        yield _hashed(np.frombuffer(text, np.uint8, end - at, at), power, inverse)[0]
        at = end


def byte_letters() -> list[str]:
    """The printable letter that stands for each byte in vocabulary files of byte pairs: printable Latin-1 stands for itself,
    the rest follows from 256 on."""
    own = {*range(33, 127), *range(161, 173), *range(174, 256)}
    rest = iter(range(256, 512))
    return [chr(b if b in own else next(rest)) for b in range(256)]


class TwoAges(dict):
    """A bounded memo of make(key): when it is full, what was used since the last time is kept and the rest forgotten.
    Values never depend on what is remembered."""

    def __init__(self, make, most: int = 150_000):
        super().__init__()
        self.make, self.most, self.old = make, most, {}

    def __missing__(self, key):
        got = self.old.get(key)
        if got is None:
            got = self.make(key)
        if len(self) >= self.most:
            self.old = dict(self)
            self.clear()
        self[key] = got
        return got


def trim() -> None:
    """Give freed memory back to the system: a Python worker outlives its tasks, and so would what they once took."""
    import ctypes

    pa.default_memory_pool().release_unused()
    libc = ctypes.CDLL(None)
    if hasattr(libc, "malloc_trim"):
        libc.malloc_trim(0)


def slices(batches: Iterator[pa.RecordBatch], most_bytes: int = 4 << 20) -> Iterator[tuple[list, list[bytes]]]:
    """(keys, texts) of at most about most_bytes of text each; one text is never divided."""
    for b in batches:
        keys, texts = b.column(0).to_pylist(), b.column(1)
        at, size = 0, 0
        sizes = np.diff(np.frombuffer(texts.buffers()[1], np.int32, len(texts) + 1, texts.offset * 4)) if pa.types.is_binary(texts.type) else None
        for i in range(len(keys)):
            size += int(sizes[i]) if sizes is not None else len(texts[i].as_py())
            if size >= most_bytes or i + 1 == len(keys):
                yield keys[at : i + 1], texts.slice(at, i + 1 - at).to_pylist()
                at, size = i + 1, 0
    trim()


def even_keys(spark: SparkSession, n: int) -> list[int]:
    """n numbers, number i of which repartition(n, key) puts into part i: keys 0 to n - 1 would leave a third of the parts
    empty and fill others several times."""
    rows = spark.range(40 * n + 1000).select(F.pmod(F.hash(F.col("id").cast("int")), F.lit(n)).alias("part"), "id").groupBy("part").agg(F.min("id").alias("id")).collect()
    at = {r.part: r.id for r in rows}  # n rows
    spare = 40 * n + 1000
    return [at.get(i, spare + i) for i in range(n)]


def larger(parts: Iterator[tuple[list, list[bytes]]], most_bytes: int) -> Iterator[tuple[list, list[bytes]]]:
    """slices() joined to about most_bytes each."""
    keys, texts, size = [], [], 0
    for k, t in parts:
        keys, texts, size = keys + k, texts + t, size + sum(map(len, t))
        if size >= most_bytes:
            yield keys, texts
            keys, texts, size = [], [], 0
    if keys:
        yield keys, texts


def whole_groups(batches: Iterator[pa.RecordBatch], rows: int = 400_000) -> Iterator[pa.Table]:
    """Tables of whole key groups (first column, sorted) of about `rows` rows: a group is never divided, and no more than
    one table and one group are held."""
    held, n = [], 0
    for b in batches:
        if not b.num_rows:
            continue
        held.append(b)
        n += b.num_rows
        if n >= rows:
            table = pa.Table.from_batches(held).combine_chunks()
            key = table.column(0).to_numpy()
            whole = int(np.searchsorted(key, key[-1]))
            if whole:
                yield table.slice(0, whole).combine_chunks()
                held = table.slice(whole).combine_chunks().to_batches()
                n -= whole
    if n:
        yield pa.Table.from_batches(held).combine_chunks()
    trim()


def components(edges: DataFrame) -> DataFrame:
    """edges (a, b): undirected links of longs -> (node, component), component the smallest node reachable. Nodes
    without links are not listed. Alternates two star rewirings until nothing changes (rounds grow with the logarithm
    of the diameter); every round is a written table. Keys are pre-aggregated before each shuffle. Nodes with more than a
    partition's share of the links, fewer than twice the partitions by count, get their minimum by broadcast, all others
    by an equi-join, so no node's links meet in one place."""
    spark = edges.sparkSession
    e = cut(
        edges.where("a is not null and b is not null and a <> b")
        .select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v"))
        .distinct()
    )

    def digest(df):
        return tuple(df.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first())

    def with_least(rows: DataFrame, low: DataFrame, share: float) -> DataFrame:
        """rows (u, v), low (u, m, n) -> (u, v, m)."""
        heavy = low.where(F.col("n") > share).select(F.col("u").alias("hu"), F.col("m").alias("hm"))
        marked = rows.join(F.broadcast(heavy), rows.u == F.col("hu"), "left")
        rest = marked.where("hu is null").select("u", "v").join(low.where(F.col("n") <= share).select("u", "m"), "u")
        return marked.where("hu is not null").select("u", "v", F.col("hm").alias("m")).unionByName(rest)

    seen = digest(e)
    while seen[0]:
        share = max(200.0, 2.0 * seen[0] / int(spark.conf.get("spark.sql.shuffle.partitions")))
        both = e.unionByName(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"), F.count("*").alias("n"))
        large = with_least(both.where("v > u"), low, share).select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        low = large.groupBy("u").agg(F.min("v").alias("m"), F.count("*").alias("n"))
        small = (
            with_least(large, low, share)
            .select(F.explode(F.array(F.struct("u", F.col("m").alias("v")), F.struct(F.col("v").alias("u"), F.col("m").alias("v")))).alias("x"))
            .select("x.u", "x.v")
            .where("u <> v")
            .distinct()
        )
        e, before = cut(small), e
        now = digest(e)
        forget(before)
        if now == seen:
            break
        seen = now
    roots = e.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct()
    return e.select(F.col("u").alias("node"), F.col("v").alias("component")).unionByName(roots) if seen[0] else (
        spark.createDataFrame([], "node long, component long")
    )
