"""Benchmark decontamination by template canonicalisation.

A text becomes tokens: letters in a row or digits in a row (so "5kg" is two).  Numbers, units and names (words that start
with a capital) become typed placeholders, all else is lower-cased.  Windows of `size` tokens of the benchmark
and of the documents are joined by hash; where a question was re-parameterised its template still matches.  A match counts
if the slots are consistent: along an unbroken run of windows each value of the item stands for one value of the document and the
other way round; other runs, and windows that are equal but for case, count whatever the slots of the run say.  Windows with too few plain words (fewer in proportion for short items) say little as templates:
they count only if the whole item is matched and it has enough of them.  Every window is also hashed with its lower-cased
values, so verbatim copies match whatever their case and however few plain words they have.

Before the join, documents only keep windows that hit a bitmap of the benchmark's windows (a fixed number of bits,
whatever the benchmark's size; a false hit is dropped by the join).

Defined cases: null and empty texts have no windows; items shorter than `size` tokens are matched as a whole, items without
a token never; equal items are all reported; repeated doc_ids are one document; an empty benchmark leaves all documents clean.
"""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import U64, lean, materialize, mix, small_batches, text_batches, window_hashes

_TOKEN = re.compile(r"\d+(?:[.,]\d+)*|[^\W\d_]+(?:['’][^\W\d_]+)*")
#: Words that are units when a number is before them.
UNITS = frozenset("mm cm m km in ft yd mi mg g kg lb lbs oz t ml cl l gal s sec secs second seconds min mins minute minutes h hr hrs hour hours day days week weeks month months year years cent cents dollar dollars euro euros pound pounds percent meter meters metre metres mile miles inch inches foot feet gram grams kilogram kilograms liter liters litre litres degrees".split())
PLAIN, NUMBER, NAME, UNIT = range(4)
VERBATIM, TEMPLATE, FEW = range(3)
BITMAP_BITS = 1 << 23
_MARK = np.array([0, 0xA5A5A5A500000001, 0xA5A5A5A500000002, 0xA5A5A5A500000003], U64)


class Tokens(dict):
    """(hash of the lower-cased token, kind, whether it is a unit after a number)."""

    def __missing__(self, token: str) -> tuple[int, int, int]:
        import xxhash

        low = token.lower()
        kind = NUMBER if token[0].isdigit() else NAME if token[0] != low[0] else PLAIN
        found = (xxhash.xxh64_intdigest(low.encode(), 11), kind, int(low in UNITS))
        if len(token) <= 64:
            self[token] = found
        return found


def canonical(known: Tokens, texts: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(value hashes, kinds, tokens of each text)."""
    each = [_TOKEN.findall(t.decode("utf-8", "replace")) for t in texts]
    counts = np.fromiter(map(len, each), np.int64, len(each))
    if len(known) > 200_000:
        known.clear()
    got = [known[w] for x in each for w in x]
    value = np.fromiter((g[0] for g in got), U64, len(got))
    kind = np.fromiter((g[1] for g in got), np.int8, len(got))
    unit = np.fromiter((g[2] for g in got), bool, len(got))
    text = np.repeat(np.arange(len(texts)), counts)
    after_number = np.r_[False, (kind[:-1] == NUMBER) & (text[1:] == text[:-1])] if len(got) else np.empty(0, bool)
    return value, np.where(unit & after_number, UNIT, kind), counts


def windows(value: np.ndarray, kind: np.ndarray, counts: np.ndarray, size: int, least_plain: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(text * 2**32 + position, hash, mode) of all windows of `size` tokens: each as VERBATIM, and as TEMPLATE or, with few plain words, FEW."""
    n = len(value)
    if n < size:
        return np.empty(0, np.int64), np.empty(0, U64), np.empty(0, np.int8)
    text = np.repeat(np.arange(len(counts)), counts)
    start = np.cumsum(counts) - counts
    plain = np.cumsum(np.r_[0, kind == PLAIN])
    templates = window_hashes(np.where(kind == PLAIN, value, _MARK[kind]), size)
    verbatim = window_hashes(value, size) ^ U64(size)
    whole = text[size - 1 :] == text[: n - size + 1]
    at = np.flatnonzero(whole)
    few = plain[at + size] - plain[at] < least_plain
    hashes = mix(np.concatenate([verbatim[at], templates[at]]) + U64(size))
    mode = np.concatenate([np.full(len(at), VERBATIM, np.int8), np.where(few, FEW, TEMPLATE).astype(np.int8)])
    at = np.concatenate([at, at])
    return text[at] << 32 | (at - start[text[at]]), hashes, mode


SLOTS = "array<long>"


def enough_plain(length: int, size: int, least_plain: int) -> int:
    """Plain words that a window of `length` tokens needs: least_plain for the full size, for shorter ones in proportion."""
    return -(-least_plain * length // size)


def _slots(value: np.ndarray, kind: np.ndarray, at: np.ndarray, mode: np.ndarray, size: int) -> list[list[int]]:
    """For each window the values at its placeholders; a verbatim window has none."""
    signed = value.view(np.int64)
    return [signed[a : a + size][kind[a : a + size] != PLAIN].tolist() if m != VERBATIM else [] for a, m in zip(at.tolist(), mode.tolist(), strict=True)]


def item_windows(items: DataFrame, size: int, least_plain: int, text: str = "text") -> DataFrame:
    """item_id, item_at, item_tokens, size, hash, mode, item_slots of the benchmark."""

    def run(batches):
        known = Tokens()
        for ids, texts in text_batches(batches):
            value, kind, counts = canonical(known, texts)
            start = np.cumsum(counts) - counts
            ends = np.cumsum(np.r_[0, kind == PLAIN])
            words = ends[start + counts] - ends[start]
            for length in sorted({min(size, int(c)) for c in counts if c}):
                where, h, mode = windows(value, kind, counts, length, enough_plain(length, size, least_plain))
                of, pos = where >> 32, where & 0xFFFFFFFF
                mine = (counts[of] == length) if length < size else (counts[of] >= size)
                mine &= (mode != FEW) | (words[of] >= enough_plain(length, size, least_plain))
                of, pos, h, mode = of[mine], pos[mine], h[mine], mode[mine]
                yield pa.RecordBatch.from_arrays(
                    [pa.array([ids[k] for k in of], pa.int64()), pa.array(pos), pa.array(counts[of]), pa.array(np.full(len(of), length, np.int32)), pa.array(h.view(np.int64)), pa.array(mode), pa.array(_slots(value, kind, start[of] + pos, mode, length), pa.list_(pa.int64()))],
                    ["item_id", "item_at", "item_tokens", "size", "hash", "mode", "item_slots"],
                )

    return items.select("item_id", F.col(text).alias("text")).mapInArrow(lean(run), f"item_id long, item_at long, item_tokens long, size int, hash long, mode byte, item_slots {SLOTS}")


def document_windows(docs: DataFrame, bitmap: np.ndarray, sizes: list[int], size: int, least_plain: int, text: str = "text") -> DataFrame:
    """doc_id, doc_at, size, hash, doc_slots of the windows that hit the bitmap."""
    held = docs.sparkSession.sparkContext.broadcast(bitmap)  # BITMAP_BITS bits

    def run(batches):
        known, bits = Tokens(), held.value
        for ids, texts in text_batches(batches):
            value, kind, counts = canonical(known, texts)
            start = np.cumsum(counts) - counts
            for length in sizes:
                where, h, mode = windows(value, kind, counts, length, enough_plain(length, size, least_plain))
                slot = (h & U64(BITMAP_BITS - 1)).astype(np.int64)
                hit = np.flatnonzero(bits[slot >> 3] >> (slot & 7).astype(np.uint8) & 1)
                of, pos, h, mode = where[hit] >> 32, where[hit] & 0xFFFFFFFF, h[hit], mode[hit]
                for a in range(0, len(of), 20_000):
                    o, p, m = of[a : a + 20_000], pos[a : a + 20_000], mode[a : a + 20_000]
                    yield pa.RecordBatch.from_arrays(
                        [pa.array([ids[k] for k in o], pa.int64()), pa.array(p), pa.array(np.full(len(o), length, np.int32)), pa.array(h[a : a + 20_000].view(np.int64)), pa.array(_slots(value, kind, start[o] + p, m, length), pa.list_(pa.int64()))],
                        ["doc_id", "doc_at", "size", "hash", "doc_slots"],
                    )

    return docs.select("doc_id", F.col(text).alias("text")).mapInArrow(lean(run), f"doc_id long, doc_at long, size int, hash long, doc_slots {SLOTS}")


def bitmap_of(items: DataFrame) -> np.ndarray:
    """Bits set at the benchmark's window hashes; gathered by bytes, so at most BITMAP_BITS / 8 rows reach the driver."""
    slot = F.col("hash").bitwiseAND(F.lit(BITMAP_BITS - 1))
    rows = items.select((slot / 8).cast("int").alias("byte"), slot.bitwiseAND(F.lit(7)).cast("int").alias("bit")).distinct()
    rows = rows.groupBy("byte").agg(F.expr("bit_or(shiftleft(1, bit))").alias("bits"))
    out = np.zeros(BITMAP_BITS // 8, np.uint8)
    for r in rows.toLocalIterator():
        out[r["byte"]] = r["bits"]
    return out


def matches(docs: DataFrame, benchmark: DataFrame, size: int = 13, least_plain: int = 5, text: str = "text") -> DataFrame:
    """doc_id, item_id, shift, n_windows, n_tokens, verbatim: stretches of a document that follow an item verbatim or with consistent slots.

    shift: position in the document less that in the item.  verbatim: some window is the item's own, case aside.
    """
    spark = docs.sparkSession
    small_batches(spark)
    items = materialize(item_windows(benchmark, size, least_plain), "benchmark-windows")
    sizes = sorted(r["size"] for r in items.select("size").distinct().collect())  # at most `size` rows
    hits = document_windows(docs, bitmap_of(items), sizes, size, least_plain, text)
    hits = materialize(hits, "template-hits")
    pair = F.arrays_zip(F.col("item_slots").alias("i"), F.col("doc_slots").alias("d"))
    joined = hits.join(items, ["hash", "size"]).where(F.size("item_slots") == F.size("doc_slots"))
    joined = joined.select("doc_id", "item_id", (F.col("doc_at") - F.col("item_at")).alias("shift"), "item_at", "item_tokens", "size", "mode", F.array_distinct(pair).alias("pairs"))
    stretch = ["doc_id", "item_id", "shift"]
    same = joined.where(F.col("mode") == VERBATIM).select(*stretch, "item_at", "size", F.lit(True).alias("verbatim"))
    place = Window.partitionBy(*stretch).orderBy("item_at")
    runs = joined.where(F.col("mode") == TEMPLATE).withColumn("run", F.col("item_at") - F.dense_rank().over(place))
    groups = runs.groupBy(*stretch, "run").agg(
        F.collect_set(F.struct("item_at", "size")).alias("at"),
        F.array_distinct(F.flatten(F.collect_set("pairs"))).alias("pairs"),  # bounded by the item's length
    )
    left = F.array_distinct(F.transform("pairs", lambda x: x["i"]))
    right = F.array_distinct(F.transform("pairs", lambda x: x["d"]))
    one_to_one = (F.size(left) == F.size("pairs")) & (F.size(right) == F.size("pairs"))
    # items with windows of few plain words count as a whole only
    few = items.where(F.col("mode") == FEW).select("item_id").distinct()
    wholes = joined.where(F.col("mode") != VERBATIM).join(few, "item_id", "left_semi").groupBy(*stretch).agg(
        F.collect_set(F.struct("item_at", "size")).alias("at"),
        F.array_distinct(F.flatten(F.collect_set("pairs"))).alias("pairs"),
        F.max(F.col("item_tokens") - F.col("size") + 1).alias("all"),
    )
    groups = groups.drop("run").unionByName(wholes.where(F.size("at") == F.col("all")).drop("all"))
    alike = groups.where(one_to_one).select(*stretch, F.explode("at").alias("x")).select(*stretch, "x.*", F.lit(False).alias("verbatim"))
    return same.unionByName(alike).groupBy(*stretch).agg(
        F.count_distinct("item_at").alias("n_windows"),
        (F.max(F.col("item_at") + F.col("size")) - F.min("item_at")).alias("n_tokens"),
        F.bool_or("verbatim").alias("verbatim"),
    )


def decontaminate(docs: DataFrame, benchmark: DataFrame, size: int = 13, least_plain: int = 5, text: str = "text") -> DataFrame:
    """doc_id, contaminated, n_windows, item_ids (array, ascending) - a row for each row of docs."""
    found = matches(docs, benchmark, size, least_plain, text)
    by_doc = found.groupBy("doc_id").agg(F.sum("n_windows").alias("n_windows"), F.array_sort(F.collect_set("item_id")).alias("item_ids"), F.bool_or("verbatim").alias("verbatim"))
    by_doc = materialize(by_doc, "contaminated")
    ids = docs.select("doc_id")
    out = ids.join(by_doc, "doc_id", "left")
    return out.select("doc_id", F.col("n_windows").isNotNull().alias("contaminated"), F.coalesce("n_windows", F.lit(0)).cast("long").alias("n_windows"), F.coalesce("item_ids", F.array().cast("array<long>")).alias("item_ids"), F.coalesce("verbatim", F.lit(False)).alias("verbatim"))
