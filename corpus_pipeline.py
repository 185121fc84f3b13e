"""The corpus pipeline: each stage applies one text operator to all that the stage before it kept.

``STAGES`` lists (name, function); a function takes (spark, docs, sf_dir) and returns a
DataFrame, which is written as Parquet and read again as the next one's ``docs``. All but the
last return the columns of ``documents``.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from densitygrid.llm import jaccard, linededup, mixing, packing, toxicity
from densitygrid.llm.base import materialise, read


def clean(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the chain of classifiers rejects go."""
    return toxicity.drop_toxic(docs, read(spark, sf_dir, "documents"), read(spark, sf_dir, "labels"))


def unclutter(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Boilerplate lines of each source go; ``n_chars`` follows the text."""
    from pyspark.sql import functions as F

    kept = linededup.drop_lines(docs, "source", "text")
    return kept.withColumn("n_chars", F.length("text").cast("long")).select(*docs.columns)


def deduplicate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near-duplicates stays: five-word shingles, Jaccard similarity of 0.8 or more."""
    return jaccard.keep_one(docs)


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Sources are brought to their target weights: documents are repeated or left out."""
    return mixing.repeat_copies(docs)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as token pieces with their sequence and place."""
    return packing.pack(packing.pieces(docs))


STAGES = [("toxicity", clean), ("line dedup", unclutter), ("near-dedup", deduplicate), ("source mix", mix), ("best-fit packing", pack)]

#: Fitted models, hashes of shingles and token ids have no SQL form.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = materialise(stage(spark, docs, sf_dir), name.replace(" ", "-"))
    return STAGES[-1][1](spark, docs, sf_dir)
