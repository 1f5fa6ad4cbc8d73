"""The operators' queries over whole tables, and DuckDB SQL where SQL can say it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from tallygrid.llm import bpe, exact_dedup, language, licences, lines, media, mixing, sharding, simhash, token_files
from tallygrid.llm.shared import documents

#: Where the public tokenizers' files are; a path may stand for either name.
BYTE_VOCABULARY = "byte_bpe_50k.json"
WORD_VOCABULARY = "word_bpe_49k.json"

Query = Callable[[SparkSession, str], DataFrame]


def op1_mix_pareto(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mixed_sizes(documents(spark, sf_dir))


def vocabulary(name: str) -> str:
    from tallygrid import _tokenizer_assets

    return name if "/" in name else _tokenizer_assets.path(name)


def op2_fuzzy_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lines.removed_lines(documents(spark, sf_dir)).drop("tag")


def op3_media_columns(spark: SparkSession, sf_dir: str) -> DataFrame:
    return media.text_media(documents(spark, sf_dir))


def op5_licence_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return licences.scan(documents(spark, sf_dir))


def op4_simhash_components(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.component_rows(documents(spark, sf_dir))


def op6_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_files.token_rows(documents(spark, sf_dir), vocabulary(BYTE_VOCABULARY), end_id=0)


def op8_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    return language.languages(documents(spark, sf_dir))


def op9_word_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.encode_decode(documents(spark, sf_dir), vocabulary(WORD_VOCABULARY))


def op7_shard_bytes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sharding.balanced_shards(documents(spark, sf_dir), shards=16)


def op10_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup.exact_duplicates(documents(spark, sf_dir)).drop("tag")


QUERIES: dict[str, Query] = {
    "op1_mix_pareto": op1_mix_pareto,
    "op2_fuzzy_lines": op2_fuzzy_lines,
    "op3_media_columns": op3_media_columns,
    "op5_licence_scan": op5_licence_scan,
    "op4_simhash_components": op4_simhash_components,
    "op6_token_files": op6_token_files,
    "op7_shard_bytes": op7_shard_bytes,
    "op8_language": op8_language,
    "op9_word_bpe": op9_word_bpe,
    "op10_exact_dedup": op10_exact_dedup,
}

ORACLES: dict[str, str] = {
    "op1_mix_pareto": mixing.ORACLE,
    "op10_exact_dedup": exact_dedup.ORACLE,
}
