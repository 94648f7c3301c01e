"""From raw documents to token records: five stages, each written as Parquet and read again by the next.

All stages but the last return the columns of documents, whatever other columns there are and whatever these are called. Nulls in
any column, empty and very long texts, repeated rows and an empty table have the results that each stage states.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from ampstate.llm import decontam, mixing, quality, records, simhash
from ampstate.llm.common import table, written
from ampstate.llm.queries import PIECE_BPE, tokenizer_path


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows whose text passes the rules; null, empty and short texts go, repeated rows stay or go alike."""
    return quality.kept_rows(docs, tokenizer_path(PIECE_BPE))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of texts similar by five-word shingles, the one of smallest doc_id; rows without a doc_id stay, rows that repeat one stay
    or go together, texts without words are alike."""
    return simhash.representatives(spark, docs)


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows that no benchmark item contaminates; null and empty texts are clean, repeated rows stay or go together."""
    return decontam.clean_rows(spark, docs, table(spark, sf_dir, "benchmark"))


def mixing_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each row as often as the mix takes it; a null source is a source of its own, a null text has no words."""
    return mixing.mixed_rows(spark, docs)


def token_records(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """What the written records hold, in order of doc_id with nulls first; a null text is an empty one."""
    return records.read_records(records.write_records(spark, docs, tokenizer_path(), end_id=0), with_ids=False)


STAGES = [
    ("quality_rules", quality_rules),
    ("near_duplicates", near_duplicates),
    ("decontamination", decontamination),
    ("mixing_sources", mixing_sources),
    ("token_records", token_records),
]

#: The first stage's verdict rests on a tokeniser, which SQL has not.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The last stage's result over the documents of sf_dir; no documents give no rows."""
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = written(spark, stage(spark, docs, sf_dir), name)
    return docs
