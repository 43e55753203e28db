"""Token-id output compressed by a grammar of frequent pairs (Re-Pair), one grammar a shard.

A shard holds whole documents in ascending doc_id order.  In rounds, the frequent pairs of neighbouring symbols
get nonterminals and all their occurrences are replaced; rules and the expansion length of each symbol are
stored, with the running expansion length at every 1024th symbol, so that any range of ids is decoded alone.

Shard payload (little-endian): magic ``RPG1``; counts of rules, symbols, documents and ids (4 x uint64); width of a
symbol in bytes (uint64); rules (2 x uint32 each); running lengths (uint64 each); ids before each document (uint64
each); symbols (width bytes each).  Shards are rows of a Parquet table, so that Spark's own commit protocol
makes the writing safe against lost executors and any file system that Spark knows will do.

Defined cases: null text is empty and is just the end id; equal doc_ids keep an arbitrary order among each other;
null doc_ids come first and stay null; a long text makes its shard longer; an empty table gives no shards; only doc_id and the text
column are read, so other columns may have any names.
"""

from __future__ import annotations

import functools
import os
import struct
import uuid
import zlib

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .bpe import ChunkTable, batches_of_columns, vocabulary_content
from .common import lean, partitions, ranges, shared_dir, small_batches

FIRST_RULE = 1 << 20  # symbols below are token ids
EVERY = 1024
MAGIC = b"RPG1"
#: Bytes of text that are looked up in the chunk table at a time, and Arrow batches put together for it.
LOOKED_UP, JOINED = 6 << 20, 3
#: Bytes of chunks already encoded that an encoder keeps: of long runs, a third fewer chunks are new to it than with 100 MB.
TABLE_BYTES = 300 << 20
SHARD = "part int, shard int, start long, n_tokens long, n_docs int, n_null int, doc_ids binary, payload binary"


SLOT_BITS = 20
_ODD = np.uint64(0x9E3779B97F4A7C15)


def _slots(pair: np.ndarray) -> np.ndarray:
    """A number below 2**SLOT_BITS for each pair."""
    return (pair.view(np.uint64) * _ODD >> np.uint64(64 - SLOT_BITS)).view(np.int64)


def compress(ids: np.ndarray, rounds: int = 8, least: int = 12, most: int = 8192) -> tuple[np.ndarray, np.ndarray]:
    """(symbols, rules): in each round the pairs that occur `least` times or more, the `most` frequent ones, are replaced.

    Pairs are found by a table of slots: only slots met `least` times are sorted, and of frequent pairs that share a slot the more
    frequent one goes first, the other in a later round.
    """
    sym = ids.astype(np.int64)
    rules = np.empty((0, 2), np.int64)
    table = np.full(1 << SLOT_BITS, -1, np.int32)
    for _ in range(rounds):
        if len(sym) < 2:
            break
        pair = sym[:-1] << 32
        pair |= sym[1:]
        slot = _slots(pair)
        met = np.flatnonzero((np.bincount(slot, minlength=1 << SLOT_BITS) >= least)[slot])
        pair, slot = pair[met], slot[met]
        ordered = np.sort(pair)
        cut = np.flatnonzero(np.r_[True, ordered[1:] != ordered[:-1]]) if len(ordered) else np.empty(0, np.int64)
        counts = np.diff(np.r_[cut, len(ordered)])
        often = np.flatnonzero(counts >= least)
        if not len(often):
            break
        often = often[np.argsort(-counts[often], kind="stable")[:most]]
        chosen = ordered[cut[often]]
        own = _slots(chosen)
        table[own[::-1]] = np.arange(len(chosen) - 1, -1, -1, dtype=np.int32)
        at = table[slot]
        table[own] = -1
        hit = np.flatnonzero((at >= 0) & (chosen[at] == pair))
        where, at = met[hit], at[hit]
        # of occurrences that overlap, every second one from the left
        run = np.flatnonzero(np.r_[True, np.diff(where) != 1])
        every_second = (where - np.repeat(where[run], np.diff(np.r_[run, len(where)]))) % 2 == 0
        where, at = where[every_second], at[every_second]
        is_used = np.zeros(len(chosen), bool)
        is_used[at] = True
        used = np.flatnonzero(is_used)
        name = np.cumsum(is_used) - 1
        base = FIRST_RULE + len(rules)
        rules = np.concatenate([rules, np.stack([chosen[used] >> 32, chosen[used] & 0xFFFFFFFF], 1)])
        sym[where] = base + name[at]
        keep = np.ones(len(sym), bool)
        keep[where + 1] = False
        before, sym = len(sym), sym[keep]
        if len(sym) > 0.985 * before:
            break
    return sym, rules


def expansions(rules: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(ids of all rules, start, length): rules refer to ids and to earlier rules, so each is expanded once, by levels."""
    n = len(rules)
    length = np.ones(n, np.int64)
    level = np.zeros(n, np.int64)
    low = [np.where(rules[:, k] >= FIRST_RULE, rules[:, k] - FIRST_RULE, -1) for k in (0, 1)]
    while n:  # a rule's level is one more than that of the rules it uses
        new = 1 + np.maximum(np.where(low[0] >= 0, level[low[0]], -1), np.where(low[1] >= 0, level[low[1]], -1))
        if (new == level).all():
            break
        level = new
    for k in range(int(level.max(initial=-1)) + 1):
        mine = np.flatnonzero(level == k)
        length[mine] = sum(np.where(x[mine] >= 0, length[x[mine]], 1) for x in low)
    start = np.cumsum(length) - length
    flat = np.zeros(int(length.sum()), np.uint32)
    for k in range(int(level.max(initial=-1)) + 1):
        mine = np.flatnonzero(level == k)
        at = start[mine]
        for side in (0, 1):
            ref = low[side][mine]
            plain = ref < 0
            flat[at[plain]] = rules[mine[plain], side]
            flat[ranges(at[~plain], length[ref[~plain]])] = flat[ranges(start[ref[~plain]], length[ref[~plain]])]
            at = at + np.where(plain, 1, length[np.maximum(ref, 0)])
    return flat, start, length


def pack(ids: np.ndarray, before: np.ndarray) -> bytes:
    """A shard's payload.  before: ids of the shard before each document."""
    sym, rules = compress(ids)
    _, _, length = expansions(rules)
    each = np.where(sym >= FIRST_RULE, length[np.maximum(sym - FIRST_RULE, 0)] if len(rules) else 1, 1)
    running = (np.cumsum(each) - each)[::EVERY]
    # nonterminals follow the largest id in use
    base = int(ids.max(initial=0)) + 1
    small = np.where(sym >= FIRST_RULE, sym - FIRST_RULE + base, sym)
    width = 2 if base + len(rules) <= 1 << 16 else 3
    raw = small.astype("<u4").view(np.uint8).reshape(-1, 4)[:, :width]
    return b"".join([MAGIC, struct.pack("<6Q", len(rules), len(sym), len(before), len(ids), width, base), rules.astype("<u4").tobytes(), running.astype("<u8").tobytes(), before.astype("<u8").tobytes(), raw.tobytes()])


class Shard:
    """Reads a payload; decode(a, b) gives ids a..b without decoding what is before."""

    def __init__(self, payload: bytes):
        if payload[:4] != MAGIC:
            raise ValueError("no shard")
        n_rules, n_sym, n_docs, self.n_ids, width, base = struct.unpack_from("<6Q", payload, 4)
        at = 4 + 48
        rules = np.frombuffer(payload, "<u4", 2 * n_rules, at).reshape(-1, 2).astype(np.int64)
        at += 8 * n_rules
        self.running = np.frombuffer(payload, "<u8", -(-n_sym // EVERY), at).astype(np.int64)
        at += 8 * len(self.running)
        self.before = np.frombuffer(payload, "<u8", n_docs, at).astype(np.int64)
        at += 8 * n_docs
        raw = np.zeros((n_sym, 4), np.uint8)
        raw[:, :width] = np.frombuffer(payload, np.uint8, n_sym * width, at).reshape(-1, width)
        sym = raw.view("<u4")[:, 0].astype(np.int64)
        flat, start, length = expansions(rules)
        # ids stand for themselves: they follow the rules' expansions
        rule = sym >= base
        self.flat = np.concatenate([flat, np.arange(base, dtype=np.uint32)])
        self.start = np.where(rule, np.r_[start, 0][np.where(rule, sym - base, 0)], len(flat) + sym)
        self.length = np.where(rule, np.r_[length, 1][np.where(rule, sym - base, 0)], 1)

    def decode(self, a: int = 0, b: int | None = None) -> np.ndarray:
        b = self.n_ids if b is None else min(b, self.n_ids)
        if a >= b:
            return np.empty(0, np.uint32)
        first = (int(np.searchsorted(self.running, a, "right")) - 1) * EVERY
        last = int(np.searchsorted(self.running, b, "left")) * EVERY
        ids = self.flat[ranges(self.start[first:last], self.length[first:last])]
        skip = a - int(self.running[first // EVERY])
        return ids[skip : skip + b - a]


class LibraryEncoder:
    """The tokenizers library over chunks that aren't known yet."""

    def __init__(self, content: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_str(content)
        self.tokenizer.no_truncation()
        self.tokenizer.no_padding()
        self.added = {t.content: i for i, t in self.tokenizer.get_added_tokens_decoder().items()}
        vocab = self.tokenizer.get_vocab(with_added_tokens=False)
        self.byte_count = np.zeros(max([*vocab.values(), *self.added.values()]) + 1, np.int64)
        for piece, i in [*vocab.items(), *((x.encode(), i) for x, i in self.added.items())]:
            self.byte_count[i] = len(piece)  # a letter of a byte-level vocabulary is one byte
        self.joins = not any(" " in x for x in self.added)
        self.table = ChunkTable(self.encode_chunks, self.added, TABLE_BYTES)

    def encode_chunks(self, chunks: list[str], plain: np.ndarray, most: int = 1 << 12) -> tuple[np.ndarray, np.ndarray]:
        """The ids of all chunks, one after the other, and the number of ids of each.

        Neighbouring chunks that begin with a space and a visible character go to the library as one text: no pre-token
        crosses their starts, and ids stand for known numbers of bytes, so the text's ids are cut at the chunks' bytes.
        """
        cut = np.flatnonzero(~plain | (not self.joins) | (np.arange(len(chunks)) % most == 0)).tolist()
        texts = ["".join(chunks[a:b]) for a, b in zip(cut, [*cut[1:], len(chunks)], strict=True)]
        ids = [np.array(e.ids, np.uint32) for e in self.tokenizer.encode_batch_fast(texts, add_special_tokens=False)]
        flat = np.concatenate([np.empty(0, np.uint32), *ids])
        edges = np.cumsum(np.r_[0, self.byte_count[flat]])
        cuts = np.searchsorted(edges, np.cumsum(np.fromiter(map(len, map(str.encode, chunks)), np.int64, len(chunks))))
        return flat, np.diff(np.r_[0, cuts])

    def encode(self, texts: list[str]) -> list[np.ndarray]:
        return self.table.encode(texts)


@functools.lru_cache(maxsize=1)
def kept_encoder(content: str) -> LibraryEncoder:
    """One encoder for all tasks of a Python worker: its chunk table, of bounded size, outlives a task."""
    return LibraryEncoder(content)


def write_shards(docs: DataFrame, path: str, text: str = "text", vocabulary: str | None = None, end_id: int = 0, shard_tokens: int = 1 << 20, files: int | None = None) -> None:
    """Encode docs and write shards of about shard_tokens ids (more only where one document is longer) to path."""
    spark = docs.sparkSession
    small_batches(spark)
    content = spark.sparkContext.broadcast(vocabulary_content(vocabulary))

    def run(batches):
        encoder = kept_encoder(content.value)
        part, shard, start = TaskContext.get().partitionId(), 0, 0
        held, ids, tokens = [], [], 0

        def row():
            counts = np.array([len(x) + 1 for x in held[::2]], np.int64)
            flat = np.concatenate(held)
            known = np.array([0 if i is None else i for i in ids], "<i8")
            payload = pack(flat, np.cumsum(counts) - counts)
            columns = [part, shard, start, len(flat), len(ids), sum(i is None for i in ids), known.tobytes(), payload]
            kinds = [pa.int32(), pa.int32(), pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.binary(), pa.binary()]
            return pa.RecordBatch.from_arrays([pa.array([c], k) for c, k in zip(columns, kinds, strict=True)], [x.split()[0] for x in SHARD.split(", ")])

        end = np.array([end_id], np.uint32)
        for batch, texts in batches_of_columns(batches, LOOKED_UP, JOINED):
            for i, x in zip(batch.column(0).to_pylist(), encoder.encode(texts), strict=True):
                held += (x, end)
                ids.append(i)
                tokens += len(x) + 1
                if tokens >= shard_tokens:
                    yield row()
                    shard, start = shard + 1, start + tokens
                    held, ids, tokens = [], [], 0
        if ids:
            yield row()

    dealt = docs.select("doc_id", F.col(text).alias("text")).repartitionByRange(files or partitions(spark), "doc_id").sortWithinPartitions("doc_id")
    dealt.mapInArrow(lean(run), SHARD).write.option("compression", "zstd").parquet(path)


def _ids(known: bytes, n_null: int) -> pa.Array:
    """doc_ids of a shard; null ones come first in the order of doc_ids."""
    doc = np.frombuffer(known, "<i8")
    return pa.array(doc, mask=np.arange(len(doc)) < n_null)


def read_shards(spark, path: str) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32: the ids of each document, decoded from the shards, as a digest.

    start needs the ids of all parts before: one row a part goes to the driver (their number is that of the files written).
    """
    small_batches(spark)
    shards = spark.read.parquet(path)
    totals = sorted((r["part"], r["n"]) for r in shards.groupBy("part").agg(F.sum("n_tokens").alias("n")).collect())
    before, so_far = {}, 0
    for part, n in totals:
        before[part] = so_far
        so_far += n

    def run(batches):
        for batch in batches:
            for part, start, n_null, known, payload in zip(*(batch.column(k).to_pylist() for k in range(5)), strict=True):
                s = Shard(payload)
                raw = memoryview(s.decode().astype("<u4", copy=False)).cast("B")
                edges = np.r_[s.before, s.n_ids].astype(np.int64)
                crc = [zlib.crc32(raw[4 * a : 4 * b]) for a, b in zip(edges[:-1].tolist(), edges[1:].tolist(), strict=True)]
                yield pa.RecordBatch.from_arrays([_ids(known, n_null), pa.array(edges[:-1] + (start + before[part])), pa.array(np.diff(edges)), pa.array(crc, pa.int64())], ["doc_id", "start", "n_tokens", "ids_crc32"])

    return shards.select("part", "start", "n_null", "doc_ids", "payload").mapInArrow(lean(run), "doc_id long, start long, n_tokens long, ids_crc32 long")


def read_ids(spark, path: str) -> DataFrame:
    """doc_id, ids (array of int) of every document in the shards."""
    small_batches(spark)

    def run(batches):
        for batch in batches:
            for n_null, known, payload in zip(*(batch.column(k).to_pylist() for k in range(3)), strict=True):
                s = Shard(payload)
                edges = np.r_[s.before, s.n_ids].astype(np.int32)
                yield pa.RecordBatch.from_arrays([_ids(known, n_null), pa.ListArray.from_arrays(pa.array(edges), pa.array(s.decode().astype(np.int32)))], ["doc_id", "ids"])

    return spark.read.parquet(path).select("n_null", "doc_ids", "payload").mapInArrow(lean(run), "doc_id long, ids array<int>")


def token_output(docs: DataFrame, text: str = "text", path: str | None = None, **options) -> DataFrame:
    """Write shards (to the shared folder if no path is given), then read every document back."""
    spark = docs.sparkSession
    path = path or f"{shared_dir(spark)}/token-shards-{uuid.uuid4().hex}"
    write_shards(docs, path, text, **options)
    return read_shards(spark, path)
