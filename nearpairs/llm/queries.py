"""The registered queries of the training-data operators, and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nearpairs.llm import decontaminate, exact_dedup, language, near_dup, oracle, packing, pii, repeats, sharding, token_store, url_filter

#: Rules of the URL query: verdict and prefix.
URL_RULES = [
    ("block", "com/en/"),
    ("allow", "example.com/en/7"),
    ("allow", "net/de/"),
    ("block", "example.net/de/8"),
    ("block", "org/es/"),
]


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_jump_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents in shards 0 to 7 by jump consistent hashing of doc_id."""
    return sharding.assign_shards(table(spark, sf_dir, "documents"), shards=8)


def op2_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Exact copies among all documents; the largest doc_id stays."""
    return exact_dedup.find_copies(table(spark, sf_dir, "documents"), keep="max")


def op3_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The language of every document; a quarter of the documents is held out from training."""
    docs = table(spark, sf_dir, "documents").withColumn("held_out", language.held_out())
    found = language.identify(docs, learn=~F.col("held_out"), carry=["held_out"])
    return found.select("doc_id", "held_out", "lang_pred", "score")


def op4_ngram_jaccard(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Classes of documents whose sets of five-word runs have a similarity of 0.8 or more."""
    return near_dup.link_documents(table(spark, sf_dir, "documents"), threshold=0.8, width=5)


def tokenizer_path(name: str) -> str:
    """Where a public tokenizer's file lies on this machine and on the executors."""
    from nearpairs import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op5_token_store(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents as token ids in binary shards, read back."""
    return token_store.store_and_read(table(spark, sf_dir, "documents"), tokenizer_path("word_bpe_49k.json"), end_id=2)


def op6_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Verdicts on all URLs, by rules and by the ratio of two character models."""
    return url_filter.filter_urls(table(spark, sf_dir, "pages"), URL_RULES).drop("score")


def op7_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every occurrence of a benchmark item in any document, within an edit budget."""
    return decontaminate.find_leaks(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op8_personal_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Personal data in every document: fixed patterns and what the field adds."""
    return pii.find_personal_data(table(spark, sf_dir, "documents"))


def op9_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents packed into sequences of 2048 tokens."""
    return packing.pack(table(spark, sf_dir, "documents"), tokenizer_path("byte_bpe_50k.json"), end_id=1, window=2048)


def op10_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents without the bytes that 400-byte repeats cover."""
    return repeats.remove_repeats(table(spark, sf_dir, "documents"), length=400)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    ops = (
        op1_jump_sharding,
        op2_exact_dedup,
        op3_language_id,
        op4_ngram_jaccard,
        op5_token_store,
        op6_url_filter,
        op7_decontamination,
        op8_personal_data,
        op9_packing,
        op10_suffix_dedup,
    )
    return {f.__name__: f for f in ops}


def oracle_sql() -> dict[str, str]:
    return {
        "op1_jump_sharding": oracle.sharding(shards=8),
        "op2_exact_dedup": oracle.EXACT_DEDUP,
        "op4_ngram_jaccard": oracle.near_copies(4, 5, width=5),
        "op6_url_filter": oracle.url_filter(URL_RULES, order=3, alphabet=256, scale=url_filter.SCALE),
    }
