"""A corpus from raw documents to packed sequences, one operator a stage.

Every stage takes (spark, docs, sf_dir) and returns a DataFrame; all but the last
return the columns of ``docs``, whatever they are called beside doc_id, text and source.  ``run`` writes each
stage's rows as Parquet in the shared folder and rereads them for the next.
In every stage a null text counts as an empty one, an empty table gives an empty
table, and rows that repeat an id are rows of their own unless a stage says otherwise.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from blockdex.llm import exact_dedup, mixing, packing, quality, similar
from blockdex.llm.common import fresh, materialise, table


def keep_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality classifier accepts (score 0.3 or more).

    Every row is scored by its own text; without any label all scores are one half and all rows stay.
    Whole rows go through Python, so they are written here, where batches are held to few bytes, whoever reads them."""
    score = fresh(docs, "_score")
    model = quality.train(docs, table(spark, sf_dir, "labels"))
    return materialise(quality.with_score(docs, model, score_col=score).filter(F.col(score) >= 0.3).select(*docs.columns), "accepted")


def drop_exact(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each group of equal texts (A-Z lower-cased): the one with the largest doc_id, null being the smallest.

    Rows that repeat both id and text are one document, of which one row stays."""
    return exact_dedup.distinct_documents(docs)


def drop_near(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each near-duplicate class: the one with the smallest doc_id.

    Links are similarities of 0.8 or more of five-word shingles, between texts that the pigeonhole
    search brings together; a class is what links reach.  Texts without words are one class.
    Rows that repeat the id that stays are told apart by their texts: one of them stays."""
    return similar.distinct_documents(docs)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often as the mix takes them; a null source is a source like any other.

    Each of the rows that repeat an id is taken as often as the others of its size and source."""
    copies = fresh(docs, "_copies")
    taken = mixing.with_copies(docs, copies).filter(F.col(copies) > 0)
    return taken.withColumn(copies, F.explode(F.sequence(F.lit(1).cast("bigint"), F.col(copies)))).select(*docs.columns)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every piece of every document with its sequence and place; copies of a document are packed each for itself."""
    return packing.pack_documents(docs)


STAGES = [("quality", keep_quality), ("exact_dedup", drop_exact), ("near_dedup", drop_near), ("mix", mix_sources), ("pack", pack)]
#: The classifier's model, the fingerprints and the tokenizer are beyond SQL.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = materialise(stage(spark, docs, sf_dir), f"stage-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
