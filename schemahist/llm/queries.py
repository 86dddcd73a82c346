"""The queries of the training-data operators and, where SQL can say it, what they must equal."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from schemahist.llm import chat, decontam, embeddings, katz, packing, pii, recompress, setjoin, suffixes, toxicity


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _over(operator: Callable[..., DataFrame], *tables: str) -> Callable[[SparkSession, str], DataFrame]:
    return lambda spark, sf_dir: operator(*(_table(spark, sf_dir, t) for t in tables))


QUERIES = {
    "op6_katz_language_model": _over(katz.score, "documents"),
    "op4_suffix_array_dedup": _over(suffixes.digest, "documents"),
    "op3_substring_dedup": _over(recompress.digest, "documents"),
    "op1_ngram_jaccard_join": _over(setjoin.join, "documents"),
    "op2_benchmark_decontamination": _over(decontam.digest, "documents", "benchmark"),
    "op5_embedding_near_dedup": _over(embeddings.near_duplicates, "embeddings"),
    "op7_chat_formatting": _over(chat.format_chats, "conversations"),
    "op8_toxicity": _over(toxicity.digest, "documents", "labels"),
    "op9_packing": _over(packing.digest, "documents"),
    "op10_pii_surrogates": _over(pii.pseudonymise, "documents"),
}

ORACLES = {
    "op3_substring_dedup": recompress.ORACLE,
    "op1_ngram_jaccard_join": setjoin.ORACLE,
    "op7_chat_formatting": chat.ORACLE,
}
