"""A training corpus from raw documents: five stages, each one operator, each over all that its predecessor kept."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lockscope.llm import decontaminate, exchange, jaccard_join, language, packing, private

#: A document stays if its language is likelier than all others together.
LEAST_SCORE = 0.5
#: Documents are near copies if the Jaccard similarity of their word shingles of this width is at least this percentage.
NEAR_WIDTH, NEAR_PERCENT = 5, 80


def known_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without letters, or of no language that the labelled ones show, go."""
    found = language.predict(docs, language.train(docs), keep=docs.columns)
    return found.where((F.col("lang_pred") != "und") & (F.col("score") >= LEAST_SCORE)).select(*(F.col(f"_keep_{c}").alias(c) for c in docs.columns))


def one_of_similar(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each component of similar documents, the one of least id stays, null ids last.

    Of rows that repeat an id and text, and of different texts of one id in one component, one stays.
    """
    return jaccard_join.representatives(docs, width=NEAR_WIDTH, percent=NEAR_PERCENT)


def without_benchmark(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Contaminated documents go, each row by its own text: null and repeated ids make no difference."""
    items = spark.read.parquet(f"{sf_dir}/benchmark.parquet")
    judged = decontaminate.measure(docs, items, keep=docs.columns)
    return judged.where(~F.col("contaminated")).select(*(F.col(f"_keep_{c}").alias(c) for c in docs.columns))


def without_private(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Personal data is replaced by the name of its kind."""
    found = private.detect(docs, private.train(docs), keep=docs.columns, with_text=True)
    columns = {"text": F.col("redacted"), "n_chars": F.coalesce(F.length("redacted").cast(docs.schema["n_chars"].dataType), F.col("_keep_n_chars"))}
    return found.select(*(columns.get(c, F.col(f"_keep_{c}")).alias(c) for c in docs.columns))


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The place of every piece of every document in sequences of 4096 tokens."""
    return packing.pack(docs)


STAGES = [
    ("language ID", known_language),
    ("n-gram Jaccard join", one_of_similar),
    ("benchmark decontamination", without_benchmark),
    ("PII", without_private),
    ("best-fit packing", packed),
]

#: Trained models and tokenizers are beyond SQL.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for _, stage in STAGES:
        docs = exchange.stored(stage(spark, docs, sf_dir))
    return docs
