"""The corpus pipeline: toxicity, exact dedup, near dedup, secrets, packing.

Each stage takes what its predecessor kept and returns the columns of ``documents``; the last returns packed pieces.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from meetpoint.llm import exact, packing, secrets, simhash, toxicity
from meetpoint.plans.scratch import materialise


def toxicity_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose toxicity score is below one half."""
    scored = toxicity.score_documents(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"), score_col="__mp_toxic")
    return scored.where("__mp_toxic < 0.5").select(docs.columns)


def exact_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group that is equal but for white space."""
    return exact.drop_duplicates(docs)


def near_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near duplicates."""
    return simhash.drop_near_duplicates(docs)


def secrets_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, with every secret replaced by a mark; ``n_chars`` follows the text."""
    found = secrets.scan(docs, prefix="__mp_")
    text = F.col("__mp_redacted")
    new = {"text": text, "n_chars": F.when(F.col("__mp_spans") == "", F.col("n_chars")).otherwise(F.length(text).cast(docs.schema["n_chars"].dataType))}
    return found.select(*[new.get(c, F.col(f"`{c}`")).alias(c) for c in docs.columns])


def packing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The documents' token ids in sequences of powers of two."""
    from meetpoint import _tokenizer_assets

    return packing.pack(docs, _tokenizer_assets.path("word_bpe_49k.json"))


STAGES = [
    ("toxicity", toxicity_stage),
    ("exact_dedup", exact_stage),
    ("near_dedup", near_stage),
    ("secret_scan", secrets_stage),
    ("packing", packing_stage),
]

#: SQL cannot express the learned stages; the tests hold the run against plain Python instead.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = materialise(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
