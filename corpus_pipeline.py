"""A training-corpus pipeline over ``documents``: each stage applies one text operator.

Stages take (spark, docs, sf_dir) and return a DataFrame that is written and read again as the next
stage's ``docs``. All but the last return the columns of documents, with any further ones, whatever
their names, untouched.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from contrast_lattice.llm.common import materialize, table
from contrast_lattice.llm.jaccard_join import keep_one_per_component
from contrast_lattice.llm.language_id import fit_language_model, with_language
from contrast_lattice.llm.mixing import resampled
from contrast_lattice.llm.packing import pack
from contrast_lattice.llm.pii import redact


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose language is found with confidence; an unknown ``lang`` is filled in.

    Null texts and texts without a letter go; with no labelled row at all, every text goes. Repeated rows share
    their fate, texts of any length are read whole, and of an empty table nothing is left.
    """
    return with_language(docs, fit_language_model(docs))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of every group of equal and near-equal ones: the one with the least id.

    Null and empty texts link with nothing and stay; of repeated rows one stays; ties of ids go to the least hash of
    the row. Rows with null or shared ids are told apart by their texts.
    """
    return keep_one_per_component(docs)


def private_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts with personal data replaced by the names of its kinds, and their new length.

    Rows stay as they are in number; null texts stay null, with a null length, and empty ones empty.
    """
    return redact(docs).withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType)).select(*[F.col(f"`{c}`") for c in docs.columns])


def mixture(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents thinned or repeated to the target weights of the domains.

    Null and empty texts have no tokens and are dealt like any other; rows of equal id and text share their copies;
    without labels all stay once.
    """
    return resampled(docs, table(spark, sf_dir, "labels"))


def packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of documents in sequences, in order along the curve; null and empty texts are one closing token each."""
    return pack(docs)


STAGES = [("language", language), ("near_duplicates", near_duplicates), ("private_data", private_data), ("mixture", mixture), ("packing", packing)]

#: The stages learn models and walk a curve, which SQL cannot express; tests hold them against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents, each written and read again."""
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = materialize(stage(spark, docs, sf_dir), f"pipeline-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
