"""Near-dedup at a Jaccard similarity of shingle sets: SimHash candidates by multi-index hashing, decided by the exact sets.

1. Each text gets a fingerprint of several words of 64 bits over its distinct shingles, and a node: the hash of its shingle set,
   so that texts with equal sets are one node.
2. Multi-index hashing (``simhash.links``) links nodes whose fingerprints are near.  Segments are short and the distance loose, so
   that all but about one in two hundred pairs right at the threshold are found, and more of those above it.  The links' components
   are rough: they hold pairs below the threshold too.
3. Shingle sets of the rough components decide.  A component of few shingles meets in one task, which counts overlaps by
   an inverted index and walks breadth-first over what is not yet linked.  A heavy one is thinned first, without meeting anywhere: its
   members are compared with a hub.  The Jaccard distance is a metric, so a member nearer to the hub than (the nearest member
   that isn't linked to it) - (1 - similarity) has links to the hub's own partners only; its link to the hub says all, and it leaves.

Similarities are exact (shingles by 64-bit hashes), so no pair below the threshold is linked.  A component that stays heavy
after ROUNDS hubs, or whose hubs thin it by less than a quarter, meets in one task in the end.

Defined cases: A-Z are lower-cased and white space does not count; fewer words than a shingle give one shingle of all words;
null and empty texts are equal to each other; long texts count whole; a null doc_id is a row like any other, never the smallest one; repeated
rows are equal texts; an empty table gives an empty result; only doc_id, the text and the row column are read.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import BROADCAST_KEYS, U64, discard, lean, materialize, numbered, partitions, ranges, small_batches, spread_join, text_batches
from .components import connected_components
from .simhash import links, packed_fingerprints, shingle_hashes

#: Fingerprint of LANES * 64 bits in SEGMENTS of WIDTH; at similarity 0.8 a bit differs with 0.152, so 39 of 256 (deviation 5.7).
LANES, SEGMENTS, WIDTH, DISTANCE = 4, 16, 16, 66
#: Shingles of a component that may meet in one task; hubs that a heavier one is compared with at most.
HEAVY, ROUNDS = 1 << 18, 8
#: The one shingle of a text without words.
_NOTHING = np.array([xxhash.xxh64_intdigest(b"", 42)], U64)


def shingle_set(text: bytes, shingle: int) -> np.ndarray:
    """Sorted hashes of the distinct shingles of a text."""
    found = shingle_hashes(text.lower(), shingle, True)
    return np.sort(found) if len(found) else _NOTHING


def signatures(docs: DataFrame, text: str, shingle: int, row: str) -> DataFrame:
    """row, doc_id, node, n (distinct shingles), fingerprint."""
    small_batches(docs.sparkSession)

    def run(batches):
        for batch in batches:
            at = 0
            for _, texts in text_batches([batch], column=2):
                some = batch.slice(at, len(texts))
                at += len(texts)
                each = [shingle_set(t, shingle) for t in texts]
                counts = np.array([len(x) for x in each], np.int64)
                packed = packed_fingerprints(np.concatenate(each), counts, LANES)
                node = np.array([xxhash.xxh64_intdigest(x.tobytes(), 3) for x in each], U64).view(np.int64)
                yield pa.RecordBatch.from_arrays([some.column(0), some.column(1), pa.array(node), pa.array(counts), pa.array([x.tobytes() for x in packed], pa.binary())], ["row", "doc_id", "node", "n", "fingerprint"])

    return docs.select(F.col(row).alias("row"), F.col("doc_id").cast("long").alias("doc_id"), F.col(text).alias("text")).mapInArrow(lean(run), "row long, doc_id long, node long, n long, fingerprint binary")


def exact_links(sets: list[np.ndarray], similarity: float) -> list[tuple[int, np.ndarray]]:
    """(x, those linked to it): links at the similarity or above that connect all sets which are connected by any.

    Partners have similarity * n shingles in common at least, so with each set's shared shingles in one order, rarest first, the first
    common one is among the first (shared - that + 1) of both: only sets that meet there are compared.
    """
    n = np.array([len(s) for s in sets], np.int64)
    owner = np.repeat(np.arange(len(sets)), n)
    _, ids, times = np.unique(np.concatenate(sets), return_inverse=True, return_counts=True)
    order = np.lexsort((ids, times[ids], owner))
    order = order[times[ids[order]] > 1]
    ids, owner = ids[order], owner[order]
    held = np.bincount(owner, minlength=len(sets))
    starts = np.cumsum(held) - held
    prefix = np.maximum(held - np.maximum(1, np.ceil(similarity * n - 1e-9)).astype(np.int64) + 1, 0)
    mark = np.zeros(len(times), bool)
    head = ranges(starts, prefix)
    head = head[np.argsort(ids[head], kind="stable")]
    loose = prefix > 0
    out: list[tuple[int, np.ndarray]] = []
    left = 0
    for root in range(len(sets)):
        if not loose[root]:
            continue
        loose[root] = False
        todo = [root]
        while todo:
            x = todo.pop()
            now = np.count_nonzero(loose)
            if not now:
                return out
            if not left or now < left // 2:  # buckets of what is not linked yet
                left = now
                head = head[loose[owner[head]]]
                members, bucket = owner[head], np.searchsorted(ids[head], np.arange(len(times) + 1))
            met = ids[starts[x] : starts[x] + prefix[x]]
            flag = np.zeros(len(sets), bool)
            flag[members[ranges(bucket[met], bucket[met + 1] - bucket[met])]] = True
            other = np.flatnonzero(flag & loose & (np.minimum(n, n[x]) >= similarity * np.maximum(n, n[x]) - 1e-9))
            if not len(other):
                continue
            mine = ids[starts[x] : starts[x] + held[x]]
            mark[mine] = True
            common = np.add.reduceat(mark[ids[ranges(starts[other], held[other])]].astype(np.int64), np.cumsum(held[other]) - held[other])
            mark[mine] = False
            near = other[common / (n[x] + n[other] - common) >= similarity - 1e-12]
            if len(near):
                out.append((x, near))
                loose[near] = False
                todo.extend(near.tolist())
    return out


SETS = "component long, node long, hashes binary"


def shingle_sets(docs: DataFrame, members: DataFrame, text: str, shingle: int, row: str) -> DataFrame:
    """component, node, hashes (sorted, 8 bytes each) of the rows that members (row, component, node) names."""
    small_batches(docs.sparkSession)

    def run(batches):
        for batch in batches:
            at = 0
            for _, texts in text_batches([batch], column=2):
                some = batch.slice(at, len(texts))
                at += len(texts)
                yield pa.RecordBatch.from_arrays([some.column(0), some.column(1), pa.array([shingle_set(t, shingle).tobytes() for t in texts], pa.binary())], ["component", "node", "hashes"])

    if members.count() <= BROADCAST_KEYS:
        members = F.broadcast(members)  # 24 bytes each; beyond, rows are dealt by their number, which no two share
    base = docs.select(F.col(row).alias("row"), F.col(text).alias("text"))
    return base.join(members.select("row", "component", "node"), "row").select("component", "node", "text").mapInArrow(lean(run), SETS)


def _distance_to_hub(batches):
    for batch in batches:
        node, hub = batch.column(1).to_pylist(), batch.column(3).to_pylist()
        out, last, whole = [], None, None
        for own, (k, h) in zip(batch.column(2).to_pylist(), zip(hub, batch.column(4).to_pylist(), strict=True), strict=True):
            if k != last:
                last, whole = k, np.frombuffer(h, U64)
            mine = np.frombuffer(own, U64)
            at = np.minimum(np.searchsorted(whole, mine), len(whole) - 1)
            common = int(np.count_nonzero(whole[at] == mine))
            out.append(1.0 - common / (len(mine) + len(whole) - common))
        yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(node, pa.int64()), batch.column(2), pa.array(hub, pa.int64()), pa.array(out, pa.float64())], ["component", "node", "hashes", "hub", "d"])


def thinned(sets: DataFrame, similarity: float) -> tuple[DataFrame, list[DataFrame]]:
    """(sets that still have to meet, links found): heavy components are compared with one hub a round."""
    reach, found, before = 1.0 - similarity, [], None
    weight = F.octet_length("hashes") / 8
    for k in range(ROUNDS):
        heavy = sets.groupBy("component").agg(F.sum(weight).alias("w"), F.min_by("node", F.xxhash64("node", F.lit(k))).alias("hub")).where(F.col("w") > HEAVY)
        heavy = materialize(heavy, "similar-heavy")
        left = heavy.agg(F.sum("w")).first()[0] or 0
        if not left or before is not None and left > 0.75 * before:  # none, or hubs don't help: their members lie all around the threshold
            break
        before = left
        # one set for HEAVY shingles of the input
        hubs = materialize(sets.join(F.broadcast(heavy.select("component", F.col("hub").alias("node"))), ["component", "node"]).select("component", F.col("node").alias("hub"), F.col("hashes").alias("hub_hashes")).dropDuplicates(["component"]), "similar-hubs")
        held = hubs.agg(F.sum(F.octet_length("hub_hashes"))).first()[0] or 0
        small = F.broadcast(hubs) if held <= 64 << 20 else hubs
        scored = sets.join(small, "component").select("component", "node", "hashes", "hub", "hub_hashes").mapInArrow(lean(_distance_to_hub), SETS + ", hub long, d double")
        scored = materialize(scored, "similar-scored")
        found.append(scored.where((F.col("d") <= reach + 1e-12) & (F.col("node") != F.col("hub"))).select(F.col("node").alias("a"), F.col("hub").alias("b")))
        edge = scored.where((F.col("d") > reach + 1e-12) & (F.col("d") <= 2 * reach + 1e-9)).groupBy("component").agg(F.min("d").alias("edge"))
        kept = scored.join(F.broadcast(edge), "component", "left")
        done = (F.col("node") == F.col("hub")) | (F.col("d") <= reach + 1e-12) & (F.col("edge").isNull() | (F.col("d") < F.col("edge") - reach - 1e-9))
        rest = kept.where(~done).select("component", "node", "hashes")
        light = sets.join(F.broadcast(heavy.select("component")), "component", "left_anti")
        old, sets = sets, materialize(light.unionByName(rest), "similar-rest")
        discard(old, hubs, heavy)
    return sets, found


def similar_documents(docs: DataFrame, text: str = "text", similarity: float = 0.8, shingle: int = 5, row: str | None = None) -> DataFrame:
    """doc_id, component_id (smallest doc_id reachable over pairs at the similarity or above), kept - a row for each row of docs.

    kept is true for one row of each component: one with the smallest doc_id.  row: a column of distinct longs, which is then returned too.
    """
    spark = docs.sparkSession
    if not row:
        docs, key = numbered(docs.select("doc_id", text))
    else:
        key = row
    found = materialize(signatures(docs, text, shingle, key), "similar-signatures")
    prints = found.groupBy("node").agg(F.first("fingerprint").alias("fingerprint"), F.min("row").alias("row"), F.count("*").alias("of"))
    prints = materialize(prints, "similar-distinct")
    rough = connected_components(materialize(links(prints, SEGMENTS, WIDTH, DISTANCE, LANES), "similar-rough-links"), contract=False)
    rough = rough.union(rough.select("component", "component").distinct())
    members = materialize(prints.select("node", "row").join(rough, "node").select("row", "component", "node"), "similar-members")
    sets = materialize(shingle_sets(docs, members, text, shingle, key), "similar-sets")
    sets, near = thinned(sets, similarity)

    def verify(batches):
        now, held = None, []

        def settle():
            if len(held) > 1:
                node = np.array([r[0] for r in held], np.int64)
                for x, others in exact_links([np.frombuffer(r[1], U64) for r in held], similarity):
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(len(others), node[x])), pa.array(node[others])], ["a", "b"])

        for batch in batches:
            for component, *rest in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if component != now:
                    yield from settle()
                    now, held = component, []
                held.append(rest)
        yield from settle()

    meet = sets.repartition(partitions(spark) * 4, "component").sortWithinPartitions("component")
    edges = meet.mapInArrow(lean(verify), "a long, b long")
    for one in near:
        edges = edges.unionByName(one)
    reach = connected_components(materialize(edges, "similar-links"), contract=False)
    # the row that stays: the smallest doc_id of the component, and of equal ids the smallest row
    linked = prints.select("node", "of").join(reach, "node", "left").withColumn("component", F.coalesce("component", "node"))
    linked = materialize(linked, "similar-components")
    placed = materialize(spread_join(found.select("row", "doc_id", "node"), linked, "node", "of", found.count()).select("row", "doc_id", "component"), "similar-placed")
    first = F.min(F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "row"))
    groups = materialize(placed.groupBy("component").agg(first.alias("first"), F.count("*").alias("size")), "similar-groups")
    out = spread_join(placed, groups.select("component", F.col("first.doc_id").alias("component_id"), F.col("first.row").alias("keep"), "size"), "component", "size", found.count())
    return out.select("doc_id", *[F.col("row").alias(name) for name in [row] if name], "component_id", (F.col("row") == F.col("keep")).alias("kept"))
