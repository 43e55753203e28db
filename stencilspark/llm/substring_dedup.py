"""Substring dedup over prefix-partitioned suffix trees, on words.

Every word position starts a suffix.  Suffixes are split by variable-length prefixes into groups that fit in
memory: a prefix is one word where few suffixes share it, two where many do, three where still too many do (words are taken
by hash codes).  A group holds the subtree below its prefixes, cut at depth `size` words: a node there stands for one
sequence of `size` words (by a 64-bit fingerprint, within the group's own prefix), and it is a repeat if suffixes of
two documents reach it.  Neighbouring repeats of a document join into its maximal repeated spans.

What moves: each batch of documents first looks at its own subtrees.  Of the suffixes of one node only those of
its smallest doc_id in the batch go on; the others are known to be repeats there and then.  So a passage that a
third of all rows share is one row a batch, not one a document.

Defined cases: null text has no words; documents of fewer than `size` words have no window; rows with equal doc_id
count as one document (none is smaller than the other); a null doc_id is smaller than all others; an empty table gives
an empty result.  Only doc_id and the text column are read.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import U64, WordHashes, lean, materialize, mix, partitions, ranges, small_batches, text_batches, window_hashes

FIRST_BITS, SECOND_BITS = 10, 8
#: Bytes of spans up to which they are broadcast to the documents; beyond, they are joined by shuffle.
BROADCAST_BYTES = 24 << 20
NO_ID = np.iinfo(np.int64).min


def codes(h: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(code of the first two words, code of the third) at each position; past the end the word counts as zero."""
    after = np.r_[h[1:], np.zeros(min(1, len(h)), U64)]
    third = np.r_[h[2:], np.zeros(min(2, len(h)), U64)]
    first = (mix(h) >> U64(64 - FIRST_BITS)) << U64(SECOND_BITS) | mix(after + U64(1)) >> U64(64 - SECOND_BITS)
    return first.astype(np.int64), (mix(third + U64(2)) >> U64(32)).astype(np.int64)


class Words:
    """Hashes of all words of a batch of texts, with the windows that lie in one document."""

    def __init__(self, hashes: WordHashes, texts: list[bytes], size: int):
        each = [t.split() for t in texts]
        self.counts = np.fromiter(map(len, each), np.int64, len(each))
        self.h = hashes.of([w for x in each for w in x])
        windows = np.maximum(self.counts - size + 1, 0)
        self.starts = np.cumsum(self.counts) - self.counts
        self.doc = np.repeat(np.arange(len(texts)), windows)
        self.at = ranges(self.starts, windows)  # flat position of each window


def prefix_counts(docs: DataFrame, size: int) -> np.ndarray:
    """How many suffixes start with each code of two words, over all documents (the table has 2**18 numbers, whatever the input)."""

    def count(batches):
        hashes, total = WordHashes(), np.zeros(1 << FIRST_BITS + SECOND_BITS, np.int64)
        for _, texts in text_batches(batches):
            w = Words(hashes, texts, size)
            total += np.bincount(codes(w.h)[0][w.at], minlength=len(total))
        code = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(code), pa.array(total[code])], ["code", "n"])

    out = np.zeros(1 << FIRST_BITS + SECOND_BITS, np.int64)
    for r in docs.mapInArrow(lean(count), "code long, n long").groupBy("code").agg(F.sum("n").alias("n")).collect():
        out[r["code"]] = r["n"]
    return out


def plan_groups(counts: np.ndarray, target: int) -> tuple[np.ndarray, np.ndarray, int]:
    """(first group, number of groups) of each two-word code, and the number of groups.

    Prefixes with few suffixes are packed together; a first word with more than `target` is told apart by its second
    word, and a pair of words with more by the third.
    """
    first = np.zeros(len(counts), np.int64)
    ways = np.ones(len(counts), np.int64)
    by_word = counts.reshape(1 << FIRST_BITS, 1 << SECOND_BITS)
    group = held = 0
    for k in range(1 << FIRST_BITS):
        parts = [(slice(None), int(by_word[k].sum()))] if by_word[k].sum() <= target else [(slice(j, j + 1), int(n)) for j, n in enumerate(by_word[k])]
        for where, n in parts:
            if n > target:
                if held:
                    group, held = group + 1, 0
                split = -(-n // target)
                first[(k << SECOND_BITS) + where.start] = group
                ways[(k << SECOND_BITS) + where.start] = split
                group += split
                continue
            if held + n > target:
                group, held = group + 1, 0
            first[k << SECOND_BITS : (k + 1) << SECOND_BITS][where] = group
            held += n
    return first, ways, group + 1


def _planes(x: np.ndarray) -> bytes:
    """Unsigned 32-bit integers, all lowest bytes first: the higher planes are nearly constant and compress away."""
    return x.astype("<u4").view(np.uint8).reshape(-1, 4).T.tobytes()


def _from_planes(raw: bytes) -> np.ndarray:
    return np.ascontiguousarray(np.frombuffer(raw, np.uint8).reshape(4, -1).T).view("<u4")[:, 0].astype(np.int64)


#: Marks travel in rows for 2**BUNDLE neighbouring doc_ids, so that few rows leave each group.
BUNDLE = 6
MARKS = "bundle long, docs binary, positions binary"


def _bundles(doc: np.ndarray, pos: np.ndarray):
    """(bundle, low bits of each doc_id, position planes) for marks sorted by doc_id."""
    if not len(doc):
        return
    bundle = doc >> BUNDLE
    cut = np.flatnonzero(np.r_[True, bundle[1:] != bundle[:-1]])
    for a, b in zip(cut, np.r_[cut[1:], len(doc)], strict=True):
        yield int(bundle[a]), (doc[a:b] & (1 << BUNDLE) - 1).astype(np.uint8).tobytes(), _planes(pos[a:b])


def repeated_positions(docs: DataFrame, size: int, target: int) -> DataFrame:
    """Windows of documents that also start in a document of smaller id: rows of (bundle of doc_ids, low bits of the id, positions).

    A bundle may have several rows.
    """
    spark = docs.sparkSession
    first, ways, groups = plan_groups(prefix_counts(docs, size), target)
    plan = spark.sparkContext.broadcast((first, ways))  # 2**18 numbers each

    def suffixes(batches):
        hashes = WordHashes()
        first, ways = plan.value
        for ids, texts in text_batches(batches, 6 << 20):
            w = Words(hashes, texts, size)
            if not len(w.at):
                continue
            whole = window_hashes(w.h, size)[w.at]
            pair, third = codes(w.h)
            group = (first[pair[w.at]] + third[w.at] % ways[pair[w.at]]).astype(np.int32)
            del pair, third
            doc_id = np.array([NO_ID if i is None else i for i in ids], np.int64)
            place = np.unique(doc_id, return_inverse=True)[1]  # order of ids
            pos = (w.at - w.starts[w.doc]).astype(np.int64)
            # subtree nodes of this batch: suffixes with equal windows
            order = np.argsort(whole, kind="stable")
            run = np.r_[True, whole[order][1:] != whole[order][:-1]]
            node = np.cumsum(run) - 1
            smallest = np.minimum.reduceat(place[w.doc[order]], np.flatnonzero(run))[node]
            later = np.sort(order[place[w.doc[order]] > smallest])
            goes = np.ones(len(order), bool)
            goes[later] = False
            if len(later):
                later = later[np.argsort(doc_id[w.doc[later]], kind="stable")]
                known = list(_bundles(doc_id[w.doc[later]], pos[later]))
                yield _rows([x[0] % groups for x in known], [b""] * len(known), [np.int64(x[0]).tobytes() for x in known], [x[1] for x in known], [x[2] for x in known])
            keep = np.flatnonzero(goes)
            keep = keep[np.argsort(group[keep], kind="stable")]
            cut = np.flatnonzero(np.r_[True, group[keep][1:] != group[keep][:-1]])
            ends = np.r_[cut[1:], len(keep)]
            out = ([], [], [], [], [])
            for a, b in zip(cut.tolist(), ends.tolist(), strict=True):
                mine = keep[a:b]
                begin = np.flatnonzero(np.r_[True, w.doc[mine][1:] != w.doc[mine][:-1]])
                each = doc_id[w.doc[mine[begin]]].tobytes()
                per = _planes(np.diff(np.r_[begin, len(mine)]))
                for column, x in zip(out, (int(group[mine[0]]), whole[mine].tobytes(), each, per, _planes(pos[mine])), strict=True):
                    column.append(x)
            yield _rows(*out)

    def subtrees(batches):
        # rows come in the order of their groups: one group is held at a time, with the marks of the groups before it
        held: list = []
        marks: list = []
        now = None
        for batch in batches:
            for g, hashes, docs_of, per, pos in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if not hashes:  # found before the shuffle
                    yield _mark_rows([np.frombuffer(docs_of, np.int64)[0]], [per], [pos])
                    continue
                if g != now and held:
                    marks.append(_repeats(held))
                    held = []
                    if sum(len(x[0]) for x in marks) > HELD_MARKS:
                        yield from _bundled(marks)
                        marks = []
                now = g
                held.append((hashes, docs_of, per, pos))
        if held:
            marks.append(_repeats(held))
        yield from _bundled(marks)

    routed = docs.mapInArrow(lean(suffixes), "part int, hashes binary, docs binary, per binary, positions binary")
    spread = max(min(groups, 100_000), 1)
    return routed.repartition(max(spread, partitions(spark)), "part").sortWithinPartitions("part").mapInArrow(lean(subtrees), MARKS)


#: Marks that a task holds, over several groups, before they leave it in bundles.
HELD_MARKS = 2_000_000


def _repeats(rows: list) -> tuple[np.ndarray, np.ndarray]:
    """(doc_id, position) of a group's suffixes whose node a suffix of a smaller doc_id reaches; empties rows."""
    h = np.frombuffer(b"".join(r[0] for r in rows), U64)
    doc = np.concatenate([np.repeat(np.frombuffer(r[1], np.int64), _from_planes(r[2])) for r in rows])
    pos = np.concatenate([_from_planes(r[3]).astype(np.uint32) for r in rows])
    rows.clear()
    order = np.argsort(h)
    run = np.r_[True, h[order][1:] != h[order][:-1]]
    lowest = np.minimum.reduceat(doc[order], np.flatnonzero(run))
    again = order[doc[order] > lowest[np.cumsum(run) - 1]]
    return doc[again], pos[again]


def _mark_rows(bundle, docs, positions) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(bundle, pa.int64()), pa.array(docs, pa.binary()), pa.array(positions, pa.binary())], ["bundle", "docs", "positions"])


def _bundled(marks: list):
    """Batches of the marks, a row for each bundle."""
    if not marks:
        return
    doc, pos = (np.concatenate(x) for x in zip(*marks, strict=True))
    order = np.lexsort((pos, doc))
    found = list(_bundles(doc[order], pos[order]))
    for k in range(0, len(found), 5000):
        yield _mark_rows(*zip(*found[k : k + 5000], strict=True))


def _rows(part, *blobs):
    return pa.RecordBatch.from_arrays([pa.array(part, pa.int32()), *(pa.array(b, pa.binary()) for b in blobs)], ["part", "hashes", "docs", "per", "positions"])


def repeated_spans(marks: DataFrame, size: int) -> DataFrame:
    """doc_id, spans (binary of uint32 start, end): the maximal runs of words that repeated windows cover."""

    def join(batches):
        for batch in batches:
            ids, out = [], []
            for bundle, rows in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                low = np.concatenate([np.frombuffer(r["docs"], np.uint8) for r in rows]).astype(np.int64)
                pos = np.concatenate([_from_planes(r["positions"]) for r in rows])
                marks = np.unique(low << 32 | pos)
                new = np.r_[True, (marks[1:] > marks[:-1] + size)]
                last = np.r_[np.flatnonzero(new)[1:] - 1, len(marks) - 1]
                start, stop = marks[new], marks[last] + size
                doc = start >> 32
                cut = np.flatnonzero(np.r_[True, doc[1:] != doc[:-1]])
                for a, b in zip(cut, np.r_[cut[1:], len(doc)], strict=True):
                    ids.append((bundle << BUNDLE) + int(doc[a]))
                    out.append(np.stack([start[a:b], stop[a:b]], 1).astype("<u4").tobytes())
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(out, pa.binary())], ["doc_id", "spans"])

    return marks.groupBy("bundle").agg(F.collect_list(F.struct("docs", "positions")).alias("rows")).mapInArrow(lean(join), "doc_id long, spans binary")


def substring_dedup(docs: DataFrame, text: str = "text", size: int = 13, target: int = 1_500_000, with_text: bool = False) -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256, spans (array of start, end) and, if asked for, the kept text - a row for each row of docs.

    A word goes if a window of `size` words that covers it also starts in a document of smaller doc_id.
    target: suffixes of a group (about 100 bytes of memory each).
    """
    spark = docs.sparkSession
    small_batches(spark)
    base = docs.select("doc_id", F.col(text).alias("text"))
    marks = materialize(repeated_positions(base, size, target), "repeat-marks")
    spans = materialize(repeated_spans(marks, size), "repeat-spans")
    held = spans.agg(F.sum(F.octet_length("spans") + 40)).first()[0] or 0
    if held <= BROADCAST_BYTES:
        spans = F.broadcast(spans)
    schema = "doc_id long, n_words long, n_removed long, kept_sha256 string, spans array<struct<start:int,stop:int>>" + ", kept string" * with_text
    kind = pa.list_(pa.struct([("start", pa.int32()), ("stop", pa.int32())]))

    def remove(batches):
        for batch in batches:
            n_words, n_removed, digest, found, kept = [], [], [], [], []
            for raw, t in zip(batch.column(1).to_pylist(), batch.column(2).cast(pa.binary()).to_pylist(), strict=True):
                words = (t or b"").split()
                n_words.append(len(words))
                pairs = np.frombuffer(raw, "<u4").reshape(-1, 2).tolist() if raw else []
                left, at = [], 0
                for a, b in pairs:
                    left += words[at:a]
                    at = b
                left += words[at:]
                n_removed.append(len(words) - len(left))
                left = b" ".join(left)
                digest.append(hashlib.sha256(left).hexdigest())
                found.append([{"start": a, "stop": b} for a, b in pairs])
                if with_text:
                    kept.append(left.decode("utf-8", "replace"))
            columns = [batch.column(0), pa.array(n_words, pa.int64()), pa.array(n_removed, pa.int64()), pa.array(digest, pa.string()), pa.array(found, kind)]
            yield pa.RecordBatch.from_arrays(columns + [pa.array(kept, pa.string())] * with_text, [x.split()[0] for x in ("doc_id x", "n_words x", "n_removed x", "kept_sha256 x", "spans x") + ("kept x",) * with_text])

    marked = base.join(spans.withColumnRenamed("doc_id", "span_id"), F.coalesce("doc_id", F.lit(NO_ID)) == F.col("span_id"), "left")
    return marked.select("doc_id", "spans", "text").mapInArrow(lean(remove), schema)
