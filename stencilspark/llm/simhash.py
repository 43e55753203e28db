"""SimHash near-dedup with multi-index hashing.

A document's fingerprint has a bit set where over half of its shingle hashes have it.  To find fingerprints
at few differing bits, the fingerprint is cut into segments.  Two fingerprints that differ in at most r bits
differ in at most r // segments bits of one segment at least; so each fingerprint is put into the tables of
its segments, the small Hamming ball (radius 1) around each segment value is enumerated, table matches are
fetched, and the complete distance is verified.

A segment has two tables, one for each half of its bits: values that differ in one bit agree in one half.  So a
fingerprint goes to one part of each table, named by high bits of that half, and the ball over the other half is enumerated
inside the part in flat arrays.  There are more parts the more fingerprints there are.  Links of all parts of a task become
one forest: at most one link a node, never all pairs.  Small buckets compare neighbours at growing lags, large ones walk
breadth-first over what is not yet linked.

Defined cases: null or empty text has no words and the fingerprint zero, linked like any other; fewer words
than a shingle give one shingle of all words; long texts count whole; repeated ids and texts are rows like any other; a null
doc_id is a row like any other, but is never a component's smallest id (which is null if there is no other); an empty
table gives an empty result.  Only doc_id and the text column are read, so other columns may have any names.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import U64, lean, materialize, mix, packed_rows, partitions, rebatched, runs, small_batches, spread_join, text_batches
from .components import connected_components, forest


def shingle_hashes(text: bytes, size: int, distinct: bool = False) -> np.ndarray:
    """XXH64 (seed 42) of the shingles of a text whose A-Z are already lower case."""
    words = text.split()
    if not words:
        return np.empty(0, U64)
    h = xxhash.xxh64_intdigest
    joined = b" ".join(words)
    n = len(words) - size + 1
    if n <= 1:
        return np.array([h(joined, 42)], U64)
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
    starts = [0, *(ends[: n - 1] + 1).tolist()]
    view = joined
    out = np.array([h(view[a:b], 42) for a, b in zip(starts, ends[size - 1 :].tolist(), strict=True)], U64)
    return np.unique(out) if distinct else out


def majority(hashes: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """(documents, 64) bits: set where over half of a document's hashes have it.  counts: hashes of each document."""
    out = np.zeros((len(counts), 64), np.int64)
    full = np.flatnonzero(counts)
    if len(full):
        bits = np.unpackbits(hashes.astype(">u8").view(np.uint8)).reshape(-1, 64).view(np.uint64)  # 8 counters in a word
        blocks = -(-counts[full] // 255)
        first = np.cumsum(counts[full]) - counts[full]
        owner = np.repeat(np.arange(len(full)), blocks)
        within = np.arange(len(owner)) - np.repeat(np.cumsum(blocks) - blocks, blocks)
        sums = np.add.reduceat(bits, first[owner] + within * 255, axis=0).view(np.uint8).reshape(-1, 64)
        out[full] = np.add.reduceat(sums.astype(np.int64), np.cumsum(blocks) - blocks, axis=0)
    return 2 * out > counts[:, None]


def packed_fingerprints(h: np.ndarray, counts: np.ndarray, lanes: int = 1) -> np.ndarray:
    """(documents, 8 * lanes) bytes.  Lane 0 counts the bits of the hashes themselves, the others those of the mixed hash."""
    bits = [np.packbits(majority(h if not k else mix(h + U64(k * 0x9E3779B97F4A7C15 & (1 << 64) - 1)), counts), axis=1) for k in range(lanes)]
    return np.concatenate(bits, axis=1)


def fingerprints(docs: DataFrame, text: str = "text", shingle: int = 3) -> DataFrame:
    """doc_id, fingerprint (binary of 8 bytes), node (the fingerprint as a signed integer)."""
    small_batches(docs.sparkSession)

    def run(batches):
        for ids, texts in text_batches(batches):
            each = [shingle_hashes(t.lower(), shingle) for t in texts]
            packed = packed_fingerprints(np.concatenate(each), np.array([len(x) for x in each], np.int64))
            node = np.ascontiguousarray(packed).view(">u8")[:, 0].astype(U64).view(np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array([x.tobytes() for x in packed], pa.binary()), pa.array(node)], ["doc_id", "fingerprint", "node"])

    return docs.select("doc_id", F.col(text).alias("text")).mapInArrow(lean(run), "doc_id long, fingerprint binary, node long")


def distances(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return np.bitwise_count(a ^ b).sum(axis=-1, dtype=np.int64)


def segment_values(fp: np.ndarray, segments: int, width: int) -> np.ndarray:
    """(fingerprints, segments): the width bits of each segment, counted from the fingerprint's first bit."""
    bits = np.unpackbits(fp.astype(">u8").view(np.uint8).reshape(len(fp), -1), axis=1)[:, : segments * width].reshape(len(fp), segments, width)
    return bits.astype(np.int64) @ (1 << np.arange(width - 1, -1, -1, dtype=np.int64))


def linked(bucket: np.ndarray, fp: np.ndarray, rep: np.ndarray, most: int, lags: int = 24) -> tuple[np.ndarray, np.ndarray]:
    """Links (a, b) of rep that connect all fingerprints of a bucket at `most` differing bits or fewer."""
    order = np.argsort(bucket, kind="stable")
    bucket, fp, rep = bucket[order], fp[order], rep[order]
    starts = np.flatnonzero(np.r_[True, bucket[1:] != bucket[:-1]]) if len(bucket) else np.empty(0, np.int64)
    sizes = np.diff(np.r_[starts, len(bucket)])
    small = np.repeat((sizes > 1) & (sizes <= lags), sizes)
    a, b = [np.empty(0, np.int64)], [np.empty(0, np.int64)]
    at = np.flatnonzero(small)
    for lag in range(1, lags):
        at = at[at + lag < len(bucket)]
        at = at[bucket[at] == bucket[at + lag]]
        if not len(at):
            break
        near = at[(distances(fp[at], fp[at + lag]) <= most) & (rep[at] != rep[at + lag])]
        a.append(rep[near])
        b.append(rep[near + lag])
    for k in np.flatnonzero(sizes > lags):  # breadth-first; what is linked leaves the set that is still compared
        rest = np.arange(starts[k], starts[k] + sizes[k])
        while len(rest):
            todo, rest = [rest[0]], rest[1:]
            while todo and len(rest):
                x = todo.pop()
                near = distances(fp[rest], fp[x]) <= most
                found = rest[near]
                if len(found):
                    a.append(np.full(len(found), rep[x]))
                    b.append(rep[found])
                    todo.extend(found.tolist())
                    rest = rest[~near]
    a, b = np.concatenate(a), np.concatenate(b)
    differ = a != b
    return a[differ], b[differ]


def part_bits(rows: int, tasks: int, half: int) -> int:
    """High bits of half a segment that name a part: some thousand rows a part, and several parts a task."""
    return min(half, math.ceil(math.log2(max(1, rows / 4096, tasks))))


#: Nodes of a task's forest up to which it is held; beyond, it leaves the task and a new one begins.
HELD_LINKS = 2_000_000


def links(prints: DataFrame, segments: int, width: int, most: int, lanes: int = 1) -> DataFrame:
    """(a, b): links between nodes of (fingerprint binary, node long) at `most` differing bits or fewer; a forest for each task.

    Complete if most < 2 * segments; else a link is found if one segment differs in at most one bit.  prints is read twice.
    """
    spark = prints.sparkSession
    low = width // 2
    sizes = (width - low, low)  # bits of the upper and the lower half
    k = part_bits(prints.count(), partitions(spark), low)

    def route(batches):
        for batch in rebatched(batches):
            fp = np.frombuffer(b"".join(batch.column(0).to_pylist()), ">u8").astype(U64).reshape(-1, lanes)
            node = batch.column(1).to_numpy().view(U64)
            values = segment_values(fp, segments, width)
            for s in range(segments):
                upper, lower = values[:, s] >> low, values[:, s] & (1 << low) - 1
                for half, key in enumerate((upper, lower)):
                    yield from packed_rows((2 * s + half) << k | key >> sizes[half] - k, node, *fp.T)

    def match(batches):
        a, b = np.empty(0, np.int64), np.empty(0, np.int64)
        for part, rows in runs(batches):
            columns = np.concatenate([np.frombuffer(x, U64).reshape(1 + lanes, n) for n, x in rows], axis=1)
            node, fp = columns[0].view(np.int64), np.ascontiguousarray(columns[1:].T)
            s, half = divmod(part >> k, 2)
            value = segment_values(fp, segments, width)[:, s]
            bucket, row = [value], [np.arange(len(value))]
            for bit in range(low, width) if half else range(low):  # the ball over the other half; of two neighbours the one without the bit sets it
                zero = np.flatnonzero(value >> bit & 1 == 0)
                bucket.append(value[zero] | 1 << bit)
                row.append(zero)
            row = np.concatenate(row)
            new = linked(np.concatenate(bucket), fp[row], node[row], most)
            if len(new[0]):
                a, b = forest(np.concatenate([a, new[0]]), np.concatenate([b, new[1]]))
            if len(a) > HELD_LINKS:
                yield from link_batches(a, b)
                a, b = a[:0], b[:0]
        yield from link_batches(a, b)

    small_batches(spark)
    routed = prints.select("fingerprint", "node").mapInArrow(lean(route), "part int, n int, payload binary")
    spread = min(2 * segments << k, partitions(spark) * 4)
    return routed.repartition(spread, "part").sortWithinPartitions("part").mapInArrow(lean(match), "a long, b long")


def link_batches(a: np.ndarray, b: np.ndarray):
    for i in range(0, len(a), 100_000):
        yield pa.RecordBatch.from_arrays([pa.array(a[i : i + 100_000]), pa.array(b[i : i + 100_000])], ["a", "b"])


def near_duplicates(docs: DataFrame, text: str = "text", shingle: int = 3, segments: int = 2, width: int = 32, most: int = 2) -> DataFrame:
    """doc_id, fingerprint (hex), component_id (smallest doc_id reachable over links; itself included).  A row for each row of docs."""
    found = materialize(fingerprints(docs, text, shingle), "simhash")
    prints = found.groupBy("node").agg(F.first("fingerprint").alias("fingerprint"), F.min("doc_id").alias("least"), F.count("*").alias("n"))
    prints = materialize(prints, "simhash-distinct")
    edges = materialize(links(prints, segments, width, most), "simhash-links")
    reach = connected_components(edges, contract=False)
    named = materialize(prints.select("node", "least", "n").join(reach, "node", "left").withColumn("component", F.coalesce("component", "node")), "simhash-named")
    least = materialize(named.groupBy("component").agg(F.min("least").alias("component_id"), F.count("*").alias("of")), "simhash-least")
    named = spread_join(named.select("node", "n", "component"), least, "component", "of", named.count())
    out = spread_join(found, named.select("node", "n", "component_id"), "node", "n", found.count())
    return out.select("doc_id", F.lower(F.hex("fingerprint")).alias("fingerprint"), "component_id")


def similar_documents(docs: DataFrame, text: str = "text", similarity: float = 0.8, row: str | None = None) -> DataFrame:
    """Documents linked at a Jaccard similarity over sets of five-word shingles: multi-index hashing finds candidates, exact sets decide."""
    from . import similar

    return similar.similar_documents(docs, text, similarity, row=row)
