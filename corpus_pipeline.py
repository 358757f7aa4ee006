"""A corpus through five stages: language ID, exact copies, near copies, benchmark passages, tokens."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from coalval.llm import bpe, decontaminate, exact_dedup, language_id, partenum_join
from coalval.llm.common import Settled, documents


def identify(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose language is not rejected; the model learns from this stage's input."""
    return language_id.keep_identified(docs, language_id.fit(docs, language_id.fold("doc_id", 4) != 2))


def drop_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return exact_dedup.drop_copies(docs)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return partenum_join.keep_first(docs)


def decontaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return decontaminate.decontaminate(docs, documents(spark, sf_dir, "benchmark"))


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return bpe.bpe_encode(docs, bpe.public_vocabulary(), digests=True)


STAGES = [("language_id", identify), ("exact_dedup", drop_copies), ("near_dedup", drop_near_copies), ("decontaminate", decontaminated), ("bpe", tokens)]

#: Learned languages and token merges are beyond SQL. No test holds run() against a brute-force version yet.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The stages one after another on the whole of ``documents``: each stage's rows are written as Parquet to the shared
    folder and read again as the next one's documents; the last stage's rows are returned."""
    docs, keep = documents(spark, sf_dir), Settled(spark)
    for name, stage in STAGES:
        done = stage(spark, docs, sf_dir)
        docs = done if name == STAGES[-1][0] else keep(done, docs)
    return docs
