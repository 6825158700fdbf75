"""The registered queries of the training-data operators, and SQL for those that SQL can express."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from flowmine import shipping

#: the registered queries' key; a real run gives its own secret one
PSEUDONYM_KEY = b"flowmine registered query key"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    shipping.ensure(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_ngram_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    from flowmine.llm.ngram_join import ngram_join

    return ngram_join(table(spark, sf_dir, "documents"))


def op2_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from flowmine.llm.suffix_dedup import suffix_dedup

    return suffix_dedup(table(spark, sf_dir, "documents"))


def op3_pseudonyms(spark: SparkSession, sf_dir: str) -> DataFrame:
    from flowmine.llm.pseudonyms import pseudonymise

    return pseudonymise(table(spark, sf_dir, "documents").select("doc_id", "text"), PSEUDONYM_KEY)


def op4_pieces(spark: SparkSession, sf_dir: str) -> DataFrame:
    from flowmine import _tokenizer_assets

    from flowmine.llm.pieces import round_trip

    return round_trip(table(spark, sf_dir, "documents"), _tokenizer_assets.path("piece_bpe_32k.model"))


def op5_pack(spark: SparkSession, sf_dir: str) -> DataFrame:
    from flowmine import _tokenizer_assets

    from flowmine.llm.packing import pack

    return pack(table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"))


def op6_exact_top_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    from flowmine.llm.exact_search import exact_top_k

    return exact_top_k(table(spark, sf_dir, "embeddings"))


def op7_ann_search(spark: SparkSession, sf_dir: str) -> DataFrame:
    from flowmine.llm.ann_search import ann_search

    return ann_search(table(spark, sf_dir, "embeddings"))


def op8_lm_score(spark: SparkSession, sf_dir: str) -> DataFrame:
    from flowmine.llm.lm_score import lm_score

    return lm_score(table(spark, sf_dir, "documents"))


def op9_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    from flowmine.llm.toxicity import score

    return score(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op10_licenses(spark: SparkSession, sf_dir: str) -> DataFrame:
    from flowmine.llm.licenses import scan

    return scan(table(spark, sf_dir, "documents"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {k: v for k, v in globals().items() if k.startswith("op") and callable(v)}


def oracle_sql() -> dict[str, str]:
    from flowmine.llm import oracles
    from flowmine.llm.licenses import scan_sql

    # the search's SQL is exhaustive: it equals a search whose recall is complete, as at sf0.01
    return {"op1_ngram_join": oracles.NGRAM_JOIN, "op2_suffix_dedup": oracles.SUFFIX_DEDUP, "op7_ann_search": oracles.ANN_SEARCH, "op6_exact_top_k": oracles.EXACT_TOP_K, "op10_licenses": scan_sql()}
