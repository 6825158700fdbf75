"""The corpus pipeline: toxicity, near duplicates, repeated passages, personal data, packing.

Each stage takes (spark, docs, sf_dir) and works on all rows that the stage before kept; run() writes
every stage's rows as a table in the shared folder and reads them again. All stages but the last return
the columns of documents. Rows without an id stay; null texts are empty from the second stage on.
"""

from __future__ import annotations

from flowmine import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from flowmine import scratch, shipping
from flowmine.llm.ngram_join import ngram_join
from flowmine.llm.packing import pack
from flowmine.llm.pseudonyms import pseudonymise
from flowmine.llm.queries import PSEUDONYM_KEY
from flowmine.llm.suffix_dedup import suffix_dedup
from flowmine.llm.toxicity import keep_clean

#: the stages are not expressible in SQL; tests hold them against brute force
ORACLE_SQL = None


def reject_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that score 0.5 or more go; the model learns from the labels of the same scale."""
    shipping.ensure(spark)
    return keep_clean(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each class of near duplicates the document with the smallest id stays."""
    shipping.ensure(spark)
    return ngram_join(docs, as_documents=True)


def cut_repeats(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Strings of 50 bytes that a document with a smaller id holds are cut out; n_chars follows the text."""
    shipping.ensure(spark)
    return suffix_dedup(docs, as_documents=True).withColumn("n_chars", F.length("text").cast("long"))


def hide_personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str, key: bytes = PSEUDONYM_KEY) -> DataFrame:
    """Personal data become pseudonyms of the same format. The default key is public: a real run gives its own."""
    shipping.ensure(spark)
    return pseudonymise(docs, key).withColumn("n_chars", F.length("text").cast("long")).select(docs.columns)


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of sequences of at most 4096 tokens."""
    shipping.ensure(spark)
    return pack(docs, _tokenizer_assets.path("word_bpe_49k.json"))


STAGES = [("toxicity", reject_toxic), ("ngram_join", drop_near_duplicates), ("suffix_dedup", cut_repeats), ("pii", hide_personal_data), ("packing", pack_sequences)]


def run(spark: SparkSession, sf_dir: str, key: bytes = PSEUDONYM_KEY) -> DataFrame:
    shipping.ensure(spark)
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES:
        more = {"key": key} if stage is hide_personal_data else {}
        with scratch.scope(spark):  # a stage's own tables go once its rows are written
            new = stage(spark, docs, sf_dir, **more)
            docs = scratch.materialise(new, f"stage_{name}", keep=True)
    return docs
