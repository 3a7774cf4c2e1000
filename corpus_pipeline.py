"""A corpus pipeline of five stages over the documents table.

Each stage takes (spark, docs, sf_dir) and gives the documents it keeps, with the columns of documents (the last gives token counts and checksums). Each result is written as
Parquet in the shared folder and read again, so a lost executor repeats one stage at most.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from routeweave.llm import bpe, mixing, neardup, pii, toxicity
from routeweave.llm.common import discard, materialize, table, unused
from routeweave.llm.queries import tokenizer_path

MIX_ROUNDS = 60
MIX_TOLERANCE = 1e-4


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier scores under its cut; fitted on the labelled ones."""
    scored = toxicity.score(docs, toxicity.fit(docs, table(spark, sf_dir, "labels")))
    return scored.where(F.col(unused(docs.columns, "toxicity")) < toxicity.CUT).select(*(F.col(f"`{c}`") for c in docs.columns))


def keep_one_copy(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies."""
    return neardup.keep_one(docs)


def mask_personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Spans of personal data replaced; n_chars follows the new text."""
    masked = pii.mask(docs)
    return masked.withColumn("n_chars", F.length("text").cast(dict(docs.dtypes)["n_chars"])).select(*docs.columns) if "n_chars" in docs.columns else masked


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """A draw with repetition, about as many rows as documents: expected token shares of sources, languages and topics are the operator's tempered ones."""
    return mixing.resample(docs, rounds=MIX_ROUNDS, tolerance=MIX_TOLERANCE)


def tokenize(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token counts and checksums of ids and decoded texts."""
    return bpe.digest(docs, tokenizer_path())


STAGES = [
    ("toxicity", drop_toxic),
    ("near duplicates", keep_one_copy),
    ("personal data", mask_personal_data),
    ("mixing", mix_sources),
    ("tokens", tokenize),
]

ORACLE_SQL = None  # models and the tokenizer are beyond SQL; tests hold each stage against brute force


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        before, docs = docs, materialize(stage(spark, docs, sf_dir), "pipeline-" + name.replace(" ", "-"))
        if name != STAGES[0][0]:
            discard(before)
    return docs
