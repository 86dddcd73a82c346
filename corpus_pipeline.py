"""The corpus pipeline: STAGES in order, each from documents to documents, the last to packed pieces.

Defined cases, in every stage: null and empty texts are documents of no words, which no stage rejects; rows without doc_id
stay and are judged by their own text, but are never near copies; rows that repeat a doc_id share the fate that the near
copies' components give that id; empty tables give empty tables; columns other than those of documents go.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from schemahist.llm import decontam, packing, pii, setjoin, toxicity
from schemahist.llm import textkit as tk

COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose score reaches their language's threshold, calibrated on labelled rows not trained on, go."""
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    model = toxicity.prepared(toxicity.fit(docs, labels, toxicity.reserved), spark)
    limits = toxicity.language_thresholds(toxicity.calibration_scores(docs, labels, model), labels)  # one for each language
    scored = toxicity.scored(docs, model, COLUMNS)
    return scored.filter(F.col("score") < toxicity.limit_of(limits, F.col("lang"))).select(*COLUMNS)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of documents alike in 0.8 of their five-word shingles, the smallest doc_id stays."""
    groups = tk.staged(setjoin.join(docs, size=5, num=80, den=100))
    rest = groups.filter(F.col("doc_id") != F.col("component_id")).select("doc_id").distinct()
    return tk.without(docs.select(*COLUMNS), "doc_id", rest)


def cut_benchmarks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Passages of test items are cut out; documents that mostly are such passages go."""
    benchmark = spark.read.parquet(f"{sf_dir}/benchmark.parquet")
    found = decontam.decontaminate(docs, benchmark, keep=COLUMNS)
    n_chars = F.when(F.col("n_hit") > 0, F.char_length("text").cast("long")).otherwise(F.col("n_chars"))
    return found.filter("not rejected").withColumn("n_chars", n_chars).select(*COLUMNS)


def replace_personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Entities give way to keyed surrogates."""
    found = pii.pseudonymise(docs, keep=COLUMNS)
    n_chars = F.when(F.col("changed"), F.char_length("text").cast("long")).otherwise(F.col("n_chars"))
    return found.withColumn("n_chars", n_chars).select(*COLUMNS)


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of documents, neighbours on the curve in common sequences."""
    return packing.digest(docs)


STAGES = [
    ("toxicity", drop_toxic),
    ("near copies", drop_near_copies),
    ("benchmark decontamination", cut_benchmarks),
    ("personal data", replace_personal_data),
    ("packing", pack_sequences),
]
#: training and tokenisation are beyond SQL; tests/llm/test_pipeline.py holds each stage against a brute-force version
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages, each written to the shared folder before the next."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for i, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if i < len(STAGES) - 1:
            docs = tk.staged(docs)
    return docs
