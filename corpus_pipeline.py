"""A corpus pipeline of five stages over `documents`; each takes the columns of documents and, but for the last, returns them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from stx.llm import linededup, mixing, nearcopies, pieces, simhash, toxicity
from stx.llm.common import table
from stx.llm.files import new_folder, remove


def toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier rejects go."""
    return toxicity.drop_toxic(docs, table(spark, sf_dir, "labels"))


def lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Boilerplate lines of each source go; n_chars follows the text."""
    return linededup.drop_boilerplate(docs).withColumn("n_chars", F.char_length("text").cast("long"))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group stays; fingerprints link as in operator 7, and so do five-word shingles at a similarity of 0.8."""
    return simhash.keep_one(docs, nearcopies.joined(simhash.near_duplicates(docs), nearcopies.near_copies(docs)), "doc_id", "text")


def mixture(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents come as often as their source's target asks."""
    return mixing.mix(docs)


def encoded(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Ids and scores of the best segmentation, and the three after it."""
    return pieces.encode_documents(docs, pieces.load())


STAGES = [("toxicity", toxic), ("line_dedup", lines), ("simhash", near_duplicates), ("mixing", mixture), ("pieces", encoded)]

#: SQL expresses neither the classifier nor the segmentation; tests hold the stages against plain versions.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over all documents; what each returns is written to the shared folder and read again.

    A stage's rows are removed once the next stage's are written, so that at most two are there; the
    last of them stay, since the result reads them.
    """
    docs, folder, before = table(spark, sf_dir, "documents"), new_folder(spark, "pipeline"), None
    for k, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k < len(STAGES) - 1:
            now = f"{folder}/{k}-{name}"
            docs.write.parquet(now)
            docs = spark.read.parquet(now)
            if before:
                remove(before)
            before = now
    return docs
