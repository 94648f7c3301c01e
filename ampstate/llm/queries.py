"""The registered queries of the text operators, and their SQL where SQL can express them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ampstate.llm import decontam, langid, licenses, mixing, oracles, quality, records, simhash, spans, tokens, urls
from ampstate.llm.common import table

BYTE_BPE = "byte_bpe_50k.json"
PIECE_BPE = "piece_bpe_32k.model"


def tokenizer_path(name: str = BYTE_BPE) -> str:
    from ampstate import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op1_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mixed(spark, table(spark, sf_dir, "documents"))


def op2_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = decontam.judged(spark, table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
    return out.select("doc_id", "n_words", "n_hit", "n_items", F.sha2(F.concat_ws(",", "items"), 256).alias("items_sha256"), "contaminated")


def op3_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tokens.count_tokens(table(spark, sf_dir, "documents"), tokenizer_path())


def op4_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = simhash.grouped(spark, table(spark, sf_dir, "documents"))
    return out.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def op5_licenses(spark: SparkSession, sf_dir: str) -> DataFrame:
    return licenses.digest(table(spark, sf_dir, "documents"))


def op6_token_records(spark: SparkSession, sf_dir: str) -> DataFrame:
    manifest = records.write_records(spark, table(spark, sf_dir, "documents"), tokenizer_path(), end_id=0)
    return records.read_records(manifest, with_ids=False)


def op7_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spans.deduplicated(spark, table(spark, sf_dir, "documents"))


def op8_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.judged(table(spark, sf_dir, "documents"), tokenizer_path(PIECE_BPE))


def op9_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    return urls.judged(spark, table(spark, sf_dir, "pages")).drop("score")


def op10_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    return langid.identified(spark, table(spark, sf_dir, "documents"))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_mixing": op1_mixing,
    "op2_decontamination": op2_decontamination,
    "op3_token_counts": op3_token_counts,
    "op4_simhash": op4_simhash,
    "op5_licenses": op5_licenses,
    "op6_token_records": op6_token_records,
    "op7_substring_dedup": op7_substring_dedup,
    "op8_quality": op8_quality,
    "op9_url_filter": op9_url_filter,
    "op10_language": op10_language,
}

SQL: dict[str, str] = {
    "op1_mixing": oracles.MIXING,
    "op2_decontamination": oracles.DECONTAMINATION,
    "op9_url_filter": oracles.url_filter(),
}
