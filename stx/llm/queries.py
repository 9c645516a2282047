"""The queries of this subpackage by name, and SQL for those that SQL can express."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from stx.llm import annsearch, linededup, maxscore, mixing, packing, pieces, ringshard, simhash, toxicity, warc
from stx.llm.common import table

Query = Callable[[SparkSession, str], DataFrame]


def op1_mix_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.plan(table(spark, sf_dir, "documents"))


def op2_projection_neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    return annsearch.nearest(table(spark, sf_dir, "embeddings"), F.col("id") % 20 == 0)


def op3_ring_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ringshard.shard_documents(table(spark, sf_dir, "documents"))


def op4_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = linededup.drop_boilerplate(table(spark, sf_dir, "documents"), dropped="dropped_lines")
    return out.select("doc_id", "source", "text", "dropped_lines")


def op5_maxscore(spark: SparkSession, sf_dir: str) -> DataFrame:
    return maxscore.top_scores(table(spark, sf_dir, "embeddings"), F.col("id") % 50 == 0)


def op6_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return warc.archive_and_read(table(spark, sf_dir, "pages"))


def op7_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = simhash.near_duplicates(table(spark, sf_dir, "documents"))
    return out.select("doc_id", simhash.hex16().alias("fingerprint"), F.col("component_id"))


def op8_pack_tokens(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack_documents(table(spark, sf_dir, "documents"), packing.load())


def op9_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.score_documents(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op10_piece_nbest(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pieces.encode_documents(table(spark, sf_dir, "documents"), pieces.load())


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def queries() -> dict[str, Query]:
    own = (op1_mix_sources, op2_projection_neighbours, op3_ring_shards, op4_line_dedup, op5_maxscore, op6_warc, op7_simhash, op8_pack_tokens, op9_toxicity, op10_piece_nbest, pipeline)
    return {f.__name__: f for f in own}


def oracle_sql() -> dict[str, str]:
    return {"op1_mix_sources": mixing.SQL, "op4_line_dedup": linededup.SQL, "op5_maxscore": maxscore.SQL, "op6_warc": warc.SQL}
