"""Shared pieces: the shared folder, tables written there, Arrow batches, words, fingerprints."""

from __future__ import annotations

import contextlib
import ctypes
import tempfile
import uuid
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
U64 = np.uint64


def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that all executors share: spark.checkpoint.dir.  Where it is unset, a local master gets a folder of its own; a cluster gets an error."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        found = f"file://{tempfile.mkdtemp(prefix='shared-')}"
        spark.conf.set("spark.checkpoint.dir", found)
    return found


def materialize(df: DataFrame, name: str) -> DataFrame:
    """Write df to the shared folder and read it back: lineage ends there, lost executors cost nothing."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out.written_to = path
    for tables in _SCRATCH[-1:]:
        tables.append(out)
    return out


_SCRATCH: list[list[DataFrame]] = []


@contextlib.contextmanager
def scratch():
    """Tables that materialize writes inside are removed at the end, but for those that are taken out of the list."""
    _SCRATCH.append([])
    try:
        yield _SCRATCH[-1]
    finally:
        discard(*_SCRATCH.pop())


def discard(*tables: DataFrame) -> None:
    """Remove tables of materialize that no frame reads any more."""
    for df in tables:
        path = df.sparkSession._jvm.org.apache.hadoop.fs.Path(df.written_to)
        path.getFileSystem(df.sparkSession._jsc.hadoopConfiguration()).delete(path, True)


def numbered(docs: DataFrame) -> tuple[DataFrame, str]:
    """(docs written to the shared folder with a distinct long for each row, that column's name)."""
    name = f"row_{uuid.uuid4().hex}"
    return materialize(docs.withColumn(name, F.monotonically_increasing_id()), "numbered"), name


#: Most keys that are broadcast; so few can have more than their share of the rows.
BROADCAST_KEYS = 200_000


def spread_join(rows: DataFrame, groups: DataFrame, key: str, size: str, total: int) -> DataFrame:
    """Inner join of rows with groups (one row a key; `size` its rows, `total` the rows of all keys) in which no key is hot.

    Fewer than BROADCAST_KEYS keys can have over total / BROADCAST_KEYS rows: those are broadcast and their rows
    stay where they are; the others are shuffled.  Both inputs are read several times, so they should be written tables.
    """
    least = max(1000, total // BROADCAST_KEYS)
    hot = F.broadcast(groups.where(F.col(size) > least))
    cold = rows.join(hot.select(key), key, "left_anti").join(groups.where(F.col(size) <= least), key)
    return rows.join(hot, key).unionByName(cold)


def partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


#: Most rows and bytes of an Arrow batch: the same for all operators, so that lazy frames run alike whatever was built after them.
BATCH_ROWS, BATCH_BYTES = 1000, 8 << 20


def small_batches(spark: SparkSession) -> None:
    """Small Arrow batches in this session, so that long texts don't add up."""
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", str(BATCH_ROWS))
    spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(BATCH_BYTES))


#: Bytes of text that an operator works on at a time.
TEXT_BYTES = 1 << 20


def lean(run):
    """run, a function over record batches, giving memory back to the system at the end of each task: workers live on between stages."""

    def wrapped(batches):
        try:
            yield from run(batches)
        finally:
            trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
            if trim:
                trim(0)

    wrapped.__name__ = run.__name__
    return wrapped


def rebatched(batches: Iterable[pa.RecordBatch], rows: int = 100_000) -> Iterator[pa.RecordBatch]:
    """Batches of fixed-size columns put together until they have so many rows."""
    held, n = [], 0
    for b in batches:
        held.append(b)
        n += b.num_rows
        if n >= rows:
            yield pa.Table.from_batches(held).combine_chunks().to_batches()[0]
            held, n = [], 0
    if n:
        yield pa.Table.from_batches(held).combine_chunks().to_batches()[0]


def text_batches(batches: Iterable[pa.RecordBatch], most: int = TEXT_BYTES, column: int = 1) -> Iterator[tuple[list, list[bytes]]]:
    """(ids, texts in UTF-8) of some MB each; null texts count as empty.  The first column has the ids."""
    ids: list = []
    texts: list[bytes] = []
    held = 0
    for b in batches:
        new = [t or b"" for t in b.column(column).cast(pa.binary()).to_pylist()]
        for i, t in zip(b.column(0).to_pylist(), new, strict=True):
            ids.append(i)
            texts.append(t)
            held += len(t)
            if held >= most:
                yield ids, texts
                ids, texts, held = [], [], 0
    if ids:
        yield ids, texts


def mix(h: np.ndarray) -> np.ndarray:
    """Finaliser of 64-bit hashes (shift-multiply rounds): each output bit depends on all input bits."""
    h = h ^ (h >> U64(33))
    h = h * U64(0xFF51AFD7ED558CCD)
    h = h ^ (h >> U64(33))
    h = h * U64(0xC4CEB9FE1A85EC53)
    return h ^ (h >> U64(33))


class WordHashes(dict):
    """64-bit hash of a word (bytes), kept for words already seen; forgets all when it grows large."""

    def __init__(self, seed: int = 7, most: int = 400_000):
        self.seed, self.most = seed, most

    def __missing__(self, word: bytes) -> int:
        h = xxhash.xxh64_intdigest(word, self.seed)
        if len(word) <= 64:
            self[word] = h
        return h

    def of(self, words: list[bytes]) -> np.ndarray:
        if len(self) > self.most:
            self.clear()
        return np.fromiter(map(self.__getitem__, words), U64, len(words))


#: Odd multiplier of the window hashes.
BASE = 0x9E3779B97F4A7C15


def window_hashes(h: np.ndarray, k: int) -> np.ndarray:
    """Hash of the k words from each position (polynomial in BASE modulo 2**64, then mixed); len(h)-k+1 values.

    Built by doubling: windows of 1, 2, 4 ... words, joined by the bits of k.
    """
    n = len(h)
    if n < k:
        return np.empty(0, U64)
    out, have = None, 0
    power, width, doubled = BASE, 1, h
    mask = (1 << 64) - 1
    while True:
        if k & width:  # the window so far, followed by `width` more words
            if out is None:
                out, have = doubled, width
            else:
                out = out[: n - have - width + 1] * U64(pow(BASE, width, 1 << 64)) + doubled[have : n - width + 1]
                have += width
        if width * 2 > k:
            return mix(out[: n - k + 1])
        doubled = doubled[: n - 2 * width + 1] * U64(power) + doubled[width : n - width + 1]
        width, power = width * 2, power * power & mask


def ranges(starts: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """The integers of all ranges start, start+1 ..., one range after the other."""
    lengths = np.asarray(lengths, np.int64)
    total = int(lengths.sum())
    if not total:
        return np.empty(0, np.int64)
    before = np.cumsum(lengths) - lengths
    return np.repeat(np.asarray(starts, np.int64) - before, lengths) + np.arange(total, dtype=np.int64)


def packed_rows(part: np.ndarray, *columns: np.ndarray) -> Iterator[pa.RecordBatch]:
    """(part, n, payload): one row a part with its rows' columns of 8 bytes, one after the other."""
    order = np.argsort(part, kind="stable")
    part, columns = part[order], [c[order] for c in columns]
    cut = np.flatnonzero(np.r_[True, part[1:] != part[:-1]]) if len(part) else np.empty(0, np.int64)
    ends = np.r_[cut[1:], len(part)]
    for i in range(0, len(cut), 500):
        some = slice(i, i + 500)
        pay = [b"".join(c[x:y].tobytes() for c in columns) for x, y in zip(cut[some].tolist(), ends[some].tolist(), strict=True)]
        yield pa.RecordBatch.from_arrays([pa.array(part[cut[some]], pa.int32()), pa.array((ends - cut)[some], pa.int32()), pa.array(pay, pa.binary())], ["part", "n", "payload"])


def runs(batches: Iterable[pa.RecordBatch]) -> Iterator[tuple[int, list]]:
    """(part, [(n, payload), ...]) of rows sorted by part; one part is held at a time."""
    now, held = None, []
    for batch in batches:
        for part, n, payload in zip(*(c.to_pylist() for c in batch.columns), strict=True):
            if part != now:
                if held:
                    yield now, held
                now, held = part, []
            held.append((n, payload))
    if held:
        yield now, held


def crc32_of_id(doc_id) -> F.Column:
    """crc32 of the id written in decimal."""
    return F.crc32(doc_id.cast("string").cast("binary"))
