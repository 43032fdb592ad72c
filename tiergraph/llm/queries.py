"""The registered queries of this subpackage: each operator over its whole table."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import bpe
from .language import predicted
from .licences import scan
from .media import media_digests
from .minhash import near_duplicates
from .mixing import mix
from .quality import quality
from .repeats import remove_repeats
from .sharding import shard_documents
from .tokenfiles import tokenize_to_files


def vocabulary() -> str:
    """The default vocabulary file of the queries; the operators take any path."""
    from tiergraph import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def _docs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def op1_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tokenize_to_files(_docs(spark, sf_dir), vocabulary(), end_id=1)


def op2_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.digests(_docs(spark, sf_dir), vocabulary())


def op3_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    return media_digests(_docs(spark, sf_dir))


def op4_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shard_documents(_docs(spark, sf_dir), 16)


def op5_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(_docs(spark, sf_dir), width=4, percent=80)


def op6_repeats(spark: SparkSession, sf_dir: str) -> DataFrame:
    return remove_repeats(_docs(spark, sf_dir), length=400, digest=True, words=51)


def op7_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    return predicted(_docs(spark, sf_dir))


def op8_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality(_docs(spark, sf_dir))


def op9_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mix(_docs(spark, sf_dir)).select("doc_id", "source", "size", "source_size", "target", "copies", "taken")


def op10_licences(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan(_docs(spark, sf_dir))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {"op1_token_files": op1_token_files, "op2_bpe": op2_bpe, "op3_media": op3_media, "op4_sharding": op4_sharding, "op5_near_duplicates": op5_near_duplicates, "op6_repeats": op6_repeats, "op7_language": op7_language, "op8_quality": op8_quality, "op9_mixing": op9_mixing, "op10_licences": op10_licences}


def oracle_sql() -> dict[str, str]:
    return {}
