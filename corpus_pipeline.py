"""A corpus pipeline of five stages over ``documents``.

Each stage takes (spark, docs, sf_dir) and gives what the next one reads; its
result is written as Parquet and read again in between.

Defined cases: a null or empty text is an ordinary clean document without words;
rows with a null id are judged like any others, except that one of them is a
copy only of a row with an id; of repeated rows one stays; other columns pass
through whatever their names; an empty table passes every stage empty.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession

from heatsplit.llm import decontam, minhash, pieces, secrets, toxicity
from heatsplit.llm.common import shared_root, table


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the toxicity model rejects go; it learns from the labelled documents of the table."""
    return toxicity.drop_toxic(docs, table(spark, sf_dir, "labels"), source=table(spark, sf_dir, "documents"))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near duplicates stays, the one of smallest id."""
    return minhash.keep_one(docs)


def decontaminate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with benchmark windows in a twentieth of their words go; from the others the windows are cut."""
    return decontam.remove_spans(docs, table(spark, sf_dir, "benchmark"), excise=True)


def mask_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Secrets in the texts are replaced by a mark."""
    return secrets.redact(docs)


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts become token ids, checked by decoding."""
    return pieces.with_tokens(docs)


STAGES = [
    ("toxicity", drop_toxic),
    ("near_duplicates", near_duplicates),
    ("decontamination", decontaminate),
    ("secret_scan", mask_secrets),
    ("pieces", encode),
]

#: SQL can't express the trained model of the first stage; tests compare the stages with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, root = table(spark, sf_dir, "documents"), f"{shared_root(spark)}/pipeline-{uuid.uuid4().hex}"
    for at, (name, stage) in enumerate(STAGES):
        path = f"{root}/{at}-{name}"
        stage(spark, docs, sf_dir).write.parquet(path)
        docs = spark.read.parquet(path)
    return docs
