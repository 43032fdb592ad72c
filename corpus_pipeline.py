"""A training corpus made of `documents` in five stages.

Each stage takes all that its predecessor kept, as a table read again, and its decisions take effect: texts without a
language go, one document of each near-duplicate class stays, repeated passages are cut out of the texts, sources are
mixed to target weights (documents taken twice are there twice), and what is left is encoded.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tiergraph.llm import bpe
from tiergraph.llm.language import identify, train
from tiergraph.llm.minhash import classes
from tiergraph.llm.mixing import mixed_documents
from tiergraph.llm.passages import remove_passages
from tiergraph.llm.queries import vocabulary
from tiergraph.llm.shared import kept

#: Share of its n-grams that a document's language must have at least.
LEAST_SCORE = 0.2


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents without a letter and those that no learned language fits; the score bound is far below clean text."""
    named = identify(docs, train(docs))
    return named.where((F.col("lang_pred") != "und") & (F.col("score") >= LEAST_SCORE)).select(*docs.columns)


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps one document of each class (five-word shingles, similarity 0.8): of those of least doc_id, the one whose
    text's hash is least. Rows are known by doc_id and text, so different texts under one doc_id are documents of their
    own; of rows alike in both, one stays. Documents without a doc_id can't be named by another and stay, as do all
    without words."""
    body = F.coalesce(F.col("text"), F.lit(""))
    named = docs.where("doc_id is not null").withColumn("_th", F.xxhash64(body))
    first = classes(named, width=5, percent=80, carry="_th").where("kept")
    alone = F.col("class").isNull()
    stay = first.where(~alone).groupBy("class", "doc_id").agg(F.min("_th").alias("_th")).select("doc_id", "_th")
    stay = kept(stay.union(first.where(alone).select("doc_id", "_th")).groupBy("doc_id", "_th").agg(F.count(F.lit(1)).alias("_n")), "kept")
    out = named.join(stay, ["doc_id", "_th"])
    if named.groupBy("doc_id", "_th").agg(F.count(F.lit(1)).alias("_n")).where("_n > 1").limit(1).count():
        out = out.dropDuplicates(["doc_id", "_th"])
    return out.select(*docs.columns).union(docs.where("doc_id is null"))


def repeats(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Cuts passages of over 50 words that occur elsewhere out of the texts; n_chars follows. Emptied documents stay, empty."""
    cut = remove_passages(docs, width=51)
    return cut.withColumn("n_chars", F.length("text").cast("long")).select(*docs.columns) if "n_chars" in docs.columns else cut.select(*docs.columns)


def mixing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Takes each document as often as the mix says: not at all, once or twice."""
    return mixed_documents(docs)


def encoding(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids of every text left: doc_id, lang, source, n_tokens, ids."""
    out = bpe.encode(docs.select("doc_id", "lang", "source", "text"), vocabulary())
    return out.select("doc_id", "lang", "source", F.size("ids").cast("long").alias("n_tokens"), "ids")


STAGES = [("language", language), ("near_dedup", near_dedup), ("repeats", repeats), ("mixing", mixing), ("encoding", encoding)]

#: SQL can't express these stages; tests hold them against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for k, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k + 1 < len(STAGES):
            docs = kept(docs, f"stage-{name}")
    return docs
