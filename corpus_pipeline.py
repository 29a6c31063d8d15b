"""A corpus pipeline of five stages: quality, near copies, benchmark passages, mixture, shards.

Every stage takes documents with nulls in any column, empty and very long texts, repeated
rows and further columns (which it leaves out), and gives no rows for none.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sketchsearch.llm import decontam, mixing, nearcopies, quality, shards
from sketchsearch.llm.common import DOC_COLUMNS, read, written
from sketchsearch.llm.queries import BLOCK, CUT, SHARDS, SLOTS, held_out


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality classifier rejects go. Null and empty texts are scored like others; without labels nothing is rejected."""
    model = quality.train(docs, read(spark, sf_dir, "labels"), usable=~held_out(), cut=CUT)
    return quality.keep_good(docs.select(*DOC_COLUMNS), model, CUT)


def near_copy_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """SimHash near-dedup: of each group of near copies (5-word shingles, similarity >= 0.8) the row with the least doc_id stays, nulls last; of equal rows one."""
    return nearcopies.keep_first(docs.select(*DOC_COLUMNS))


def benchmark_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold passages of the benchmark go. Texts without words hold none."""
    return decontam.drop_documents(docs.select(*DOC_COLUMNS), read(spark, sf_dir, "benchmark"))


def mixture_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each document occurs as often as the mix takes it, to the nearest whole number: 0 to 3 times. Rows without words are no part of it; equal rows share what is taken of them."""
    return mixing.repeat(docs.select(*DOC_COLUMNS), BLOCK)


def shard_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every row gets its slot and shard; the copies of a document go to one shard, rows without an id by their text."""
    key = F.coalesce(F.col("doc_id").cast("string"), F.md5("text"))
    return shards.assign(docs.select(*DOC_COLUMNS), key, SHARDS, SLOTS)


STAGES = [("quality", quality_stage), ("near_copies", near_copy_stage), ("benchmark", benchmark_stage), ("mixture", mixture_stage), ("shards", shard_stage)]

#: XXH64 and the trained classifier are beyond SQL; tests compare the stages with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = written(stage(spark, docs, sf_dir), f"stage-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
