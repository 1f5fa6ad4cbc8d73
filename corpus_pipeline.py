"""From documents to tokens: language ID, exact and near dedup, source mix, BPE.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame that is written
as Parquet and read again as the next one's docs; all but the last keep the
columns of documents.  Documents that a stage drops are gone for the rest:
texts in no language, all but the first of equal texts, all but the first of
each component of near copies (SimHash of five-word shingles, and of the pairs
it links those of similarity 0.8 or more), and what the mix does not take; a
document that the mix takes twice goes on as two rows.

Defined results: texts that are null, empty or without a letter are in no
language; null doc_ids come after all others where one of several rows stays;
repeated rows are copies of each other; texts of any length are worked on whole;
further columns, whatever their names, stay as they are up to the last stage;
an empty table gives no row.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from tallygrid.llm import bpe, exact_dedup, language, mixing, near_copies, queries
from tallygrid.llm.shared import documents, materialize


#: Text bytes a worker encodes at once: executors have grown by then, and smaller parts take less.
ENCODED_AT_ONCE = 1 << 20


def identify_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return language.keep_identified(docs)


def exact_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return exact_dedup.drop_exact_duplicates(docs)


def near_documents(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return near_copies.drop_near_copies(docs)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return mixing.mixed_documents(docs)


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return bpe.encode_decode(docs, queries.vocabulary(queries.WORD_VOCABULARY), ENCODED_AT_ONCE)


STAGES = [
    ("language_id", identify_language),
    ("exact_dedup", exact_copies),
    ("near_dedup", near_documents),
    ("mix_sources", mix_sources),
    ("bpe_encode", encode),
]

#: Language inference, SimHash of shingles and BPE have no SQL form.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    for name, stage in STAGES[:-1]:
        docs = materialize(stage(spark, docs, sf_dir), f"pipeline-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
