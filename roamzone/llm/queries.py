"""One query per operator over its whole table, with production parameters."""

from __future__ import annotations

from collections.abc import Callable

from roamzone import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from roamzone.llm import bpe, chat, licenses, packing, quality, simhash, spotsigs, substring, tiff, tokenfile
from roamzone.llm.common import documents, table


def op1_simhash_groups(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.groups(documents(spark, sf_dir))


def op2_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return licenses.scan(documents(spark, sf_dir))


def op3_pu_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.fit_and_score(documents(spark, sf_dir), table(spark, sf_dir, "labels"))


def op4_repeated_spans(spark: SparkSession, sf_dir: str) -> DataFrame:
    return substring.digests(substring.dedup(documents(spark, sf_dir)))


def op5_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tokenfile.round_trip(spark, documents(spark, sf_dir), _tokenizer_assets.path("byte_bpe_50k.json"))


def op7_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(packing.pieces(documents(spark, sf_dir), _tokenizer_assets.path("word_bpe_49k.json")))


def op8_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.digests(documents(spark, sf_dir), _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"), _tokenizer_assets.PATTERN)


def op9_tiff_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tiff.read_back(tiff.stored(documents(spark, sf_dir)))


def op6_spotsigs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spotsigs.neighbours(documents(spark, sf_dir))


def op10_chat_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    return chat.digests(chat.format_turns(chat.conversations(chat.probe(table(spark, sf_dir, "conversations")))))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_simhash_groups": op1_simhash_groups,
    "op2_license_scan": op2_license_scan,
    "op3_pu_quality": op3_pu_quality,
    "op4_repeated_spans": op4_repeated_spans,
    "op5_token_files": op5_token_files,
    "op7_best_fit_packing": op7_best_fit_packing,
    "op8_byte_bpe": op8_byte_bpe,
    "op6_spotsigs": op6_spotsigs,
    "op9_tiff_media": op9_tiff_media,
    "op10_chat_format": op10_chat_format,
}

ORACLE_SQL: dict[str, str] = {"op10_chat_format": chat.ORACLE}
