"""Connected components over a distributed table of links; nothing is collected."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import discard, lean, materialize, spread_join

LINKS = "a long, b long"


def forest(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(node, smallest node of its component) for each node but the smallest, of the links a-b; by hooking and pointer jumping."""
    nodes, inverse = np.unique(np.concatenate([a, b]), return_inverse=True)
    u, v = inverse[: len(a)], inverse[len(a) :]
    parent = np.arange(len(nodes))
    while True:
        pu, pv = parent[u], parent[v]
        low, high = np.minimum(pu, pv), np.maximum(pu, pv)
        if not (low != high).any():
            break
        np.minimum.at(parent, high, low)
        while (parent[parent] != parent).any():
            parent = parent[parent]
    other = parent != np.arange(len(nodes))
    return nodes[other], nodes[parent[other]]


def contracted(links: DataFrame) -> DataFrame:
    """The links of each partition as stars around their smallest nodes: as connected, and no more rows than before."""

    def contract(batches):
        kept_a, kept_b = np.empty(0, np.int64), np.empty(0, np.int64)
        for batch in batches:
            kept_a = np.concatenate([kept_a, batch.column(0).to_numpy(zero_copy_only=False)])
            kept_b = np.concatenate([kept_b, batch.column(1).to_numpy(zero_copy_only=False)])
            if len(kept_a) > 500_000:
                kept_a, kept_b = forest(kept_a, kept_b)
        if len(kept_a):
            kept_a, kept_b = forest(kept_a, kept_b)
        for i in range(0, len(kept_a), 100_000):
            yield pa.RecordBatch.from_arrays([pa.array(kept_a[i : i + 100_000]), pa.array(kept_b[i : i + 100_000])], ["a", "b"])

    return links.mapInArrow(lean(contract), LINKS)


def connected_components(links: DataFrame, rounds: int = 60, contract: bool = True) -> DataFrame:
    """node, component (smallest node reached) for every node of links (a long, b long) that isn't the smallest itself.

    Alternating large-star and small-star steps on the links; each result is written to the shared folder.
    Links inside a partition are contracted first (contract=False: they are forests already).  Self links are ignored; nulls are ignored.
    """
    links = links.select(F.col("a").cast("long"), F.col("b").cast("long")).where("a <> b")
    links = contracted(links) if contract else links
    links = materialize(links.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), "links")
    for _ in range(rounds):
        # each node's larger neighbours move to its smallest one
        both = links.union(links.select("b", "a"))
        lowest = both.groupBy("a").agg(F.min("b").alias("m"), F.count_if(F.col("b") > F.col("a")).alias("n"))
        lowest = materialize(lowest.where("n > 0").select("a", F.least("a", "m").alias("m"), "n"), "lowest")
        large = spread_join(links.select(F.col("b").alias("a"), F.col("a").alias("b")), lowest, "a", "n", links.count())
        large = large.select(F.col("b").alias("a"), F.col("m").alias("b"))
        large = contracted(large.where("a <> b").distinct())
        # and its smaller ones, with itself
        low = large.groupBy("a").agg(F.min("b").alias("m"))
        small = large.join(low, "a").select(F.explode(F.array(F.struct("a", F.col("m").alias("b")), F.struct(F.col("b").alias("a"), F.col("m").alias("b")))).alias("e")).select("e.*")
        new = materialize(small.where("a <> b").distinct(), "links")
        # done when all links are stars around nodes that are no star's point
        loose = new.select("b").distinct().join(new.select(F.col("a").alias("b")), "b", "left_semi").limit(1).count()
        many = new.groupBy("a").count().where("count > 1").limit(1).count()
        discard(links, lowest)
        links = new
        if not loose and not many:
            return links.select(F.col("a").alias("node"), F.col("b").alias("component"))
    raise RuntimeError("connected components did not settle")
