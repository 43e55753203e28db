"""The ten operators' queries over their whole tables, and SQL for those that SQL can express."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bpe, decontamination, exact_dedup, html_extraction, language, quality, simhash, substring_dedup, token_counts, token_output
from .common import LOWER, UPPER, crc32_of_id, read

Query = Callable[[SparkSession, str], DataFrame]


def op1_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontamination.decontaminate(read(spark, sf_dir, "documents"), read(spark, sf_dir, "benchmark"))


def op2_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return substring_dedup.substring_dedup(read(spark, sf_dir, "documents")).select("doc_id", "n_words", "n_removed", "kept_sha256")


def op3_html_extraction(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_extraction.extract(read(spark, sf_dir, "pages")).select("page_id", "url", "text", "n_chars")


def op4_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.near_duplicates(read(spark, sf_dir, "documents"))


def op5_token_output(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_output.token_output(read(spark, sf_dir, "documents"))


def op6_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.bpe_round_trip(read(spark, sf_dir, "documents"))


def op7_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents")
    held_out = F.pmod(crc32_of_id(F.col("doc_id")), F.lit(3)) == 1
    weights = quality.train(docs, read(spark, sf_dir, "labels").where(~held_out))
    scored = quality.score(docs, weights)
    return scored.select("doc_id", F.coalesce(held_out, F.lit(False)).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


def op8_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents")
    held_out = F.pmod(crc32_of_id(F.col("doc_id")), F.lit(4)) == 2
    model = language.train(docs.where(~held_out))
    return language.predict(docs, model).select("doc_id", F.coalesce(held_out, F.lit(False)).alias("held_out"), "lang_pred", "score")


def op9_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup.exact_dedup(read(spark, sf_dir, "documents"))


def op10_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_counts.token_counts(read(spark, sf_dir, "documents"))


def queries() -> dict[str, Query]:
    return {f.__name__: f for f in (op1_decontamination, op2_substring_dedup, op3_html_extraction, op4_simhash, op5_token_output, op6_bpe, op7_quality, op8_language_id, op9_exact_dedup, op10_token_counts)}


def oracle_sql() -> dict[str, str]:
    text = f"translate(coalesce(text, ''), '{UPPER}', '{LOWER}')"
    return {
        "op9_exact_dedup": f"""
            SELECT doc_id, max(doc_id) OVER g AS keep_id, count(*) OVER g AS group_size,
                   doc_id IS NOT DISTINCT FROM max(doc_id) OVER g AS kept, sha256(t) AS text_sha256
            FROM (SELECT doc_id, {text} AS t FROM documents) WINDOW g AS (PARTITION BY t)""",
        "op2_substring_dedup": """
            WITH w AS (SELECT doc_id, list_filter(regexp_split_to_array(coalesce(text, ''), '[ \\t\\n\\x0B\\f\\r]+'), lambda x: x <> '') AS words FROM documents),
            win AS (SELECT doc_id, i, array_to_string(words[i:i + 12], ' ') AS g
                    FROM (SELECT doc_id, words, unnest(range(1, len(words) - 11)) AS i FROM w WHERE len(words) >= 13)),
            first AS (SELECT g, min(doc_id) AS d FROM win GROUP BY g),
            hit AS (SELECT doc_id, list(i) AS spots FROM win JOIN first USING (g) WHERE doc_id > d GROUP BY doc_id),
            gone AS (SELECT doc_id, list_distinct(flatten(list_transform(spots, lambda a: range(a, a + 13)))) AS p FROM hit),
            res AS (SELECT w.doc_id, words, p, list_filter(words, lambda x, k: p IS NULL OR NOT list_contains(p, k)) AS kept FROM w LEFT JOIN gone USING (doc_id))
            SELECT doc_id, len(words)::BIGINT AS n_words, (len(words) - len(kept))::BIGINT AS n_removed, sha256(array_to_string(kept, ' ')) AS kept_sha256 FROM res""",
    }
