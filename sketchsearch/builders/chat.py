"""Conversations as projects, turns as elements; no data attribute, as nothing is referred to."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..schema import ModelGraph
from ..sources import table


def graph(spark: SparkSession, sf_dir: str) -> ModelGraph:
    turns = table(spark, sf_dir, "conversations").where("conv_id is not null").select("conv_id", "turn", "role", "text")
    turns = turns.withColumn("project_id", F.concat(F.lit("V"), F.col("conv_id").cast("string"))).withColumn("turn_id", F.concat("project_id", F.lit(":"), F.col("turn").cast("string")))
    roots = turns.select("project_id").distinct()
    null = F.lit(None).cast("string").alias("data")
    models = roots.select("project_id", F.col("project_id").alias("project_name"), F.lit("conversations").alias("source"))
    segments = roots.select("project_id", F.col("project_id").alias("segment_id"), F.lit("conversation").alias("segment_name"))
    vertices = roots.select("project_id", F.col("project_id").alias("segment_id"), F.col("project_id").alias("vertex_id"), F.lit("conversation").alias("name"), F.lit("Thread").alias("type"), null)
    vertices = vertices.unionByName(turns.select("project_id", F.col("project_id").alias("segment_id"), F.col("turn_id").alias("vertex_id"), F.col("text").alias("name"), F.col("role").alias("type"), null))
    contains = turns.select("project_id", F.col("project_id").alias("src"), F.col("turn_id").alias("dst"), F.lit("contains").alias("etype"), F.lit(False).alias("is_link"))
    after = turns.withColumn("next_id", F.lead("turn_id").over(W.partitionBy("project_id").orderBy("turn"))).where("next_id is not null")
    reply = after.select("project_id", F.col("turn_id").alias("src"), F.col("next_id").alias("dst"), F.lit("reply").alias("etype"), F.lit(True).alias("is_link"))
    return ModelGraph(models, segments, vertices, contains.unionByName(reply))
