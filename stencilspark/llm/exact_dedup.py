"""Exact dedup by progressive refinement: group by length, then by prefix hash, then by full hash.

Each level only looks at rows whose group at the level before had two rows or more:

* level 1 counts rows by byte length (partial counts before the shuffle, one row a length);
* level 2 counts the survivors by (length, hash of the first bytes), partial counts first as well;
* level 3 hashes whole texts of rows whose level-2 group survived, and groups by that hash.

Defined cases: null text counts as empty; ``doc_id`` may repeat (each row counts, all rows of the kept id
are kept); a null ``doc_id`` never wins while another is there; an empty table gives an empty result.
Only ``doc_id`` and the text column are read, so other columns may have any names.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import BROADCAST_KEYS, LOWER, UPPER, materialize, spread_join


def normalised(text) -> F.Column:
    """A-Z to a-z and nothing else; null is empty."""
    return F.translate(F.coalesce(text.cast("string"), F.lit("")), UPPER, LOWER)


def surviving_keys(signatures: DataFrame) -> DataFrame:
    """Levels 1 and 2: the (length, prefix hash) keys that two rows or more share.

    The lengths of two rows or more are few and broadcast, so that a very common length meets in no task; should there be too
    many, level 2 counts all rows.  Both levels count in each task before the shuffle.
    """
    lengths = signatures.groupBy("n_bytes").count().where("count > 1").select("n_bytes")
    lengths = materialize(lengths, "dedup-lengths")
    if lengths.count() <= BROADCAST_KEYS:
        signatures = signatures.join(F.broadcast(lengths), "n_bytes", "left_semi")
    return signatures.groupBy("n_bytes", "prefix_hash").count().where("count > 1").select("n_bytes", "prefix_hash")


def exact_dedup(docs: DataFrame, text: str = "text", prefix_bytes: int = 64, digest_all: bool = True, row: str | None = None) -> DataFrame:
    """doc_id, keep_id (largest doc_id of the equal texts), group_size, kept, text_sha256 - a row for each row of docs.

    digest_all: give every row its hash, also those that level 2 has shown to be unique (else null there).
    row: a column of distinct longs; it is returned too, and of rows with the largest doc_id only the one with the largest `row` is kept.
    """
    mark = [F.col(row).alias("row")] if row else []
    base = docs.select(F.col("doc_id"), F.col(text).alias("text"), *mark)
    names = ["row"] * bool(row)
    raw = F.coalesce(F.col("text"), F.lit(""))
    head = F.translate(F.substring(raw, 1, prefix_bytes), UPPER, LOWER)
    signature = [F.octet_length(raw).alias("n_bytes"), F.xxhash64(head).alias("prefix_hash")]
    keys = materialize(surviving_keys(materialize(base.select(*signature), "dedup-signatures")), "dedup-keys")
    full = F.sha2(normalised(F.col("text")), 256)
    if keys.count() <= BROADCAST_KEYS:  # 24 bytes each
        rows = base.select("doc_id", *names, "text", *signature).join(F.broadcast(keys.withColumn("again", F.lit(True))), ["n_bytes", "prefix_hash"], "left")
        rows = rows.select("doc_id", *names, F.col("again").isNotNull().alias("again"), (full if digest_all else F.when(F.col("again"), full)).alias("text_sha256"))
    else:  # a join would move whole texts; hashing them all where they are moves 40 bytes a row
        rows = base.select("doc_id", *names, F.lit(True).alias("again"), full.alias("text_sha256"))
    rows = materialize(rows, "dedup-digests")
    # rows that level 2 has shown to be unique don't move; a hot group's rows meet its one result where they are
    again = rows.where("again").select("doc_id", *names, "text_sha256")
    last = F.max(F.struct("doc_id", *names))
    groups = again.groupBy("text_sha256").agg(last.alias("last"), F.count("*").alias("group_size"))
    groups = materialize(groups.select("text_sha256", F.col("last.doc_id").alias("keep_id"), *[F.col("last.row").alias("keep_row")] * bool(row), "group_size"), "dedup-groups")
    joined = spread_join(again, groups, "text_sha256", "group_size", again.count())
    single = rows.where("NOT again").select("doc_id", *names, "text_sha256", F.col("doc_id").alias("keep_id"), *[F.col("row").alias("keep_row")] * bool(row), F.lit(1).cast("long").alias("group_size"))
    kept = F.col("keep_row") == F.col("row") if row else F.col("keep_id").eqNullSafe(F.col("doc_id"))
    return single.unionByName(joined).select("doc_id", *[F.col("row").alias(row) for _ in names], "keep_id", "group_size", kept.alias("kept"), "text_sha256")
