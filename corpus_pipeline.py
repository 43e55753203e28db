"""A training corpus from raw documents: five stages, each over all that the one before has kept.

Stages decide on rows, not on doc_ids: rows are numbered where a stage has to name them, so that another row of the same doc_id keeps
its own verdict.  Defined cases: null texts are scored, compared and encoded as empty ones; a null doc_id is a row like any other (it
never wins against another id); of rows that are equal in all that a stage looks at, one stays; long texts count whole; extra columns pass
through the first four stages; an empty table stays empty.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from stencilspark.llm import bpe, decontamination, exact_dedup, quality, simhash
from stencilspark.llm.common import BROADCAST_KEYS, crc32_of_id, discard, materialize, numbered, read, scratch

#: SQL can't express hashed regression, fingerprints or byte-pair merges; tests compare the stages with brute force.
ORACLE_SQL = None


def _without(docs: DataFrame, row: str, dropped: DataFrame) -> DataFrame:
    """docs without the rows whose number is in dropped, and without the number."""
    dropped = materialize(dropped.select(row).distinct(), "dropped-rows")
    if dropped.count() <= BROADCAST_KEYS:
        dropped = F.broadcast(dropped)
    return docs.join(dropped, row, "left_anti").drop(row)


def good_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier does not reject.  It learns from two thirds of the labels, as op7 does."""
    weights = quality.train(docs, read(spark, sf_dir, "labels").where(F.pmod(crc32_of_id(F.col("doc_id")), F.lit(3)) != 1))
    return quality.accepted(docs, weights)


def without_exact_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of equal texts (A-Z aside) the row with the largest doc_id."""
    rows, row = numbered(docs)
    return _without(rows, row, exact_dedup.exact_dedup(rows, digest_all=False, row=row).where("NOT kept"))


def without_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of documents linked by similarity 0.8 or more over five-word shingles, the one with the smallest doc_id."""
    rows, row = numbered(docs)
    return _without(rows, row, simhash.similar_documents(rows, row=row).where("NOT kept"))


def without_benchmark(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold no benchmark item's template."""
    rows, row = numbered(docs)
    found = decontamination.matches(rows.select(F.col(row).alias("doc_id"), "text"), read(spark, sf_dir, "benchmark"))
    return _without(rows, row, found.select(F.col("doc_id").alias(row)))


def encoded(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, ids, n_tokens."""
    return bpe.bpe_encode(docs).withColumn("n_tokens", F.size("ids"))


STAGES = [
    ("quality", good_quality),
    ("exact_dedup", without_exact_copies),
    ("near_dedup", without_near_copies),
    ("decontamination", without_benchmark),
    ("encode", encoded),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The last stage's rows.  What a stage has written on its way, and its input, are removed once its result is written."""
    docs = read(spark, sf_dir, "documents")
    for name, stage in STAGES:
        before = docs
        with scratch() as written:
            docs = materialize(stage(spark, before, sf_dir), f"pipeline-{name}")
            written.pop()  # the result itself, written last
        if hasattr(before, "written_to"):
            discard(before)
    return docs
