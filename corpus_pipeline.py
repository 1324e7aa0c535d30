"""Corpus pipeline: five stages over ``documents``, each through an operator of ``kdiff.llm``.

Each stage gets what its predecessor kept, written as Parquet and read again.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession

from kdiff.llm import bpe
from kdiff.llm.common import shared_dir
from kdiff.llm.mixing import Mixture, default_domain
from kdiff.llm.ngram_join import NgramJoin
from kdiff.llm.quality import QualityRules
from kdiff.llm.secrets import SecretScan

#: Target weights of the mixture beside siblings; what is not named has 1.
WEIGHTS = {("source", "src0"): 0.5}


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the base rules or their language's perplexity band reject go."""
    return QualityRules(docs).kept()


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of near duplicates (five words, 0.8) the document with the least id stays."""
    join = NgramJoin(docs, n=5, num=80, den=100)
    return join.only(docs, join.representatives())


def secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Secrets in texts are replaced by a mark; no document goes."""
    return SecretScan(spark).redacted(docs)


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """As many tokens as there are, by target weights; a document of a raised source may come once an epoch."""
    return Mixture(docs, default_domain(), WEIGHTS).documents()


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, n_tokens and the packed ids of each text."""
    return bpe.encode(docs, bpe.public_path())


STAGES = [("quality", quality), ("near_duplicates", near_duplicates), ("secrets", secrets), ("mix", mix), ("bpe", tokens)]

#: Perplexity, Markov ratios and BPE have no SQL; the stages are tested against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages in order, each written to the shared folder before the next one reads it."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    folder = f"{shared_dir(spark)}/pipeline_{uuid.uuid4().hex}"
    for name, stage in STAGES[:-1]:
        stage(spark, docs, sf_dir).write.parquet(f"{folder}/{name}")
        docs = spark.read.parquet(f"{folder}/{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
