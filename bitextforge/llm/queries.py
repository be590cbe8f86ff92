"""The thin queries opN_<name>: each applies an operator, with production parameters, to its whole table."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .session import table


def op2_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .substring_dedup import remove_repeats

    return remove_repeats(table(spark, sf_dir, "documents", "doc_id", "text"), width=50, with_text=False).select("doc_id", "n_words", "n_removed", "kept_sha256")


def op3_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .packing import pack

    return pack(table(spark, sf_dir, "documents", "doc_id", "text"), width=4096, with_ids=False)


def op4_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .decontamination import scan

    out = scan(table(spark, sf_dir, "documents", "doc_id", "text"), table(spark, sf_dir, "benchmark", "item_id", "text"))
    return out.select("doc_id", "n_words", "n_hit", "n_items", F.sha2(F.array_join("items", ",").cast("binary"), 256).alias("items_sha256"), "contaminated")


def op5_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .near_dedup import classes

    return classes(table(spark, sf_dir, "documents", "doc_id", "text"), k=2, percent=80)


def op7_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .fingerprints import with_edits

    return with_edits(table(spark, sf_dir, "documents", "doc_id", "text"))


def in_fold(remainder: int):
    """Whether crc32 of the id as text leaves this remainder by 5, for arrays of ids."""
    import zlib

    import numpy as np

    return lambda ids: np.array([zlib.crc32(str(int(i)).encode()) % 5 == remainder for i in ids], bool)


def fold_of(remainder: int):
    return F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5 == remainder


def op6_pitman_yor(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .pitman_yor import score

    held = in_fold(1)
    out = score(table(spark, sf_dir, "documents", "doc_id", "text"), lambda ids: ~held(ids))
    return out.select("doc_id", fold_of(1).alias("held_out"), "n_tokens", "n_known", "train_tokens", "base_score", "score")


def _learnable(spark: SparkSession, sf_dir: str, label: str) -> DataFrame:
    return table(spark, sf_dir, "labels", "doc_id", label).filter(~fold_of(0))


def op8_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .quality import fit, score

    docs = table(spark, sf_dir, "documents", "doc_id", "text")
    out = score(docs, fit(docs, _learnable(spark, sf_dir, "quality")))
    return out.select("doc_id", fold_of(0).alias("held_out"), "score", (F.col("score") >= 0.3).cast("int").alias("predicted"))


def op9_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .toxicity import fit, score

    docs = table(spark, sf_dir, "documents", "doc_id", "text")
    out = score(docs, fit(docs, _learnable(spark, sf_dir, "toxic")))
    return out.select("doc_id", fold_of(0).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


def op1_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .pii import PATTERNS, pseudonymise, query_key

    out = pseudonymise(table(spark, sf_dir, "documents", "doc_id", "text"), query_key(spark))
    return out.select("doc_id", "text", *(F.coalesce(F.col("pii")[k], F.lit(0)).cast("long").alias(f"n_{k}") for k in PATTERNS))


def op10_licences(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .licences import scan

    return scan(table(spark, sf_dir, "documents", "doc_id", "text"))
