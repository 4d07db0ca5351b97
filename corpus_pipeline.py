"""Corpus pipeline: stages over documents, each written as Parquet and reread by the next.

Toxic documents go, documents whose language is not accepted go, one document of each
component of near duplicates stays, sources are mixed to their target weights (documents
repeat as often as they are taken), and what is left is encoded and decoded.  Every stage
works on all rows that its predecessor kept and returns the columns of documents with their
values, whatever else the table has (the last returns ids and digests).

Null and empty texts: not toxic by themselves, but without a letter and so of no accepted
language, so they go there.  Null ids are kept like others; of near duplicates they stay last.
Repeated rows are one group of duplicates, and different texts of one id are different
documents.  Empty tables give no rows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from skewgraph.llm import byte_bpe, common, language_id, ngram_join, source_mix, toxicity


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return toxicity.clean(docs, common.table(spark, sf_dir, "labels"))


def keep_known_languages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return language_id.accepted(docs)


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return ngram_join.deduplicate(docs)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return source_mix.apply(docs, source_mix.mix(docs))


def encode_and_decode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return byte_bpe.of_documents(docs)


STAGES = [
    ("toxicity", drop_toxic),
    ("language_id", keep_known_languages),
    ("ngram_join", drop_near_duplicates),
    ("source_mix", mix_sources),
    ("byte_bpe", encode_and_decode),
]
#: Learned models and random draws are no SQL; tests/llm/test_pipeline.py holds every stage against
#: plain Python.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = common.table(spark, sf_dir, "documents")
    scratch = common.Scratch(spark, "pipeline")
    for i, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if i < len(STAGES) - 1:
            docs = scratch.write(docs, name, keep=True)
            if i:
                scratch.drop(STAGES[i - 1][0])
    return docs
