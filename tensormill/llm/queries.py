"""The registered queries of this subpackage and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tensormill.llm.common import table


def tokenizer_path(name: str) -> str:
    from tensormill import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op1_warc_revisits(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tensormill.llm.archives import deduplicated_archives

    records = deduplicated_archives(spark, table(spark, sf_dir, "pages"), F.col("html"))
    return records.select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


def op2_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tensormill.llm.winnowing import decontaminate

    found = decontaminate(spark, table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
    return found.select("doc_id", "n_words", "n_hit", F.size("items").cast("long").alias("n_items"), F.sha2(F.concat_ws(",", "items"), 256).alias("items_sha256"), (F.col("n_hit") > 0).alias("contaminated"))


def op3_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tensormill.llm.forest import near_duplicates

    return near_duplicates(spark, table(spark, sf_dir, "documents")).drop("text_key")


def op4_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tensormill.llm.token_counts import token_counts

    return token_counts(table(spark, sf_dir, "documents"), tokenizer_path("byte_bpe_50k.json"), budget=512)


def op5_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tensormill.llm.toxicity import toxicity_scores

    return toxicity_scores(spark, table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op10_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tensormill.llm.quality import quality_verdicts

    return quality_verdicts(spark, table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op6_repeated_bytes(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tensormill.llm.repeats import remove_repeats

    return remove_repeats(spark, table(spark, sf_dir, "documents"))


def op7_personal_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tensormill.llm.pii import personal_data

    found = personal_data(spark, table(spark, sf_dir, "documents"), ["doc_id"])
    return found.select("doc_id", "n_email", "n_ip", "n_card", "n_phone", F.sha2("base", 256).alias("base_sha256"), "spans")


def op8_main_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tensormill.llm.pages import extract_main_text

    return extract_main_text(spark, table(spark, sf_dir, "pages"))


def op9_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tensormill.llm.rank_queue import encode_documents

    return encode_documents(table(spark, sf_dir, "documents"), tokenizer_path("byte_bpe_multi_50k.tiktoken"), digests=True)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_warc_revisits": op1_warc_revisits,
        "op2_decontamination": op2_decontamination,
        "op3_near_duplicates": op3_near_duplicates,
        "op4_token_counts": op4_token_counts,
        "op5_toxicity": op5_toxicity,
        "op6_repeated_bytes": op6_repeated_bytes,
        "op7_personal_data": op7_personal_data,
        "op8_main_text": op8_main_text,
        "op9_byte_bpe": op9_byte_bpe,
        "op10_quality_rules": op10_quality_rules,
    }


def oracle_sql() -> dict[str, str]:
    from tensormill.llm.oracles import ORACLES

    return dict(ORACLES)
