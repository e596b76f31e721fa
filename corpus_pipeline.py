"""A corpus pipeline of five stages, each of which calls one operator of ``pathgrid.llm``.

Every stage gets all rows its predecessor kept, as rows with the columns of ``documents``; the last returns
the packed pieces. The stages: toxic documents go; one document of each class of near duplicates stays;
personal data is replaced by pseudonyms; documents are repeated or left out so that the sources have their
target weights; what is left is packed into windows of tokens.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pathgrid.llm import mixing, neardup, packing, pii, toxicity
from pathgrid.llm.queries import TOXIC_FROM
from pathgrid.runtime import ship, table


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose toxicity score is below the rejection threshold, as they were."""
    model = toxicity.train(docs, table(ship(spark), sf_dir, "labels"))
    scored = toxicity.score(docs, model, tuple(docs.columns), "text")
    return scored.where(F.col("__score") < TOXIC_FROM).select(*docs.columns)


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    ship(spark)
    return neardup.keep_one_of_each_class(docs)


def replace_personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return pii.pseudonymise(docs)


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return mixing.mix_sources(docs).select(*docs.columns)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return packing.pack_documents(docs.select("doc_id", "text") if "text" in docs.columns else docs)


STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("toxicity", drop_toxic),
    ("near_duplicates", drop_near_duplicates),
    ("pii", replace_personal_data),
    ("mixing", mix),
    ("packing", pack),
]

#: SQL cannot express the models, the sampling hashes or the tokenizer; tests hold the stages against brute force.
ORACLE_SQL: str | None = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over the documents of ``sf_dir``."""
    docs = table(spark, sf_dir, "documents")
    for _, stage in STAGES:
        docs = stage(spark, docs, sf_dir)
    return docs
