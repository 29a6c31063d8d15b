"""Users as projects, sessions as segments (a gap of 12 hours ends one), events as elements."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..schema import ModelGraph
from ..sources import table

GAP_SECONDS = 12 * 3600


def sessions(events: DataFrame, gap_seconds: int = GAP_SECONDS) -> DataFrame:
    """events with session_no, counted from 0 within each user."""
    w = W.partitionBy("user_id").orderBy("ts", "event_id")
    gap = F.unix_timestamp(F.col("ts").cast("timestamp")) - F.unix_timestamp(F.lag("ts").over(w).cast("timestamp"))
    return events.withColumn("new", F.when(gap >= gap_seconds, 1).otherwise(0)).withColumn("session_no", F.sum("new").over(w).cast("long")).drop("new")


def graph(spark: SparkSession, sf_dir: str, gap_seconds: int = GAP_SECONDS) -> ModelGraph:
    events = sessions(table(spark, sf_dir, "events").where("user_id is not null").select("event_id", "ts", "user_id", "event_type", "props"), gap_seconds)
    events = events.withColumn("project_id", F.concat(F.lit("U"), F.col("user_id").cast("string")))
    events = events.withColumn("segment_id", F.concat("project_id", F.lit("#"), F.col("session_no").cast("string"))).withColumn("vertex_id", F.concat(F.lit("E"), F.col("event_id").cast("string")))
    events = events.withColumn("data", F.get_json_object("props", "$.k"))
    models = events.select("project_id").distinct().select("project_id", F.col("project_id").alias("project_name"), F.lit("events").alias("source"))
    segments = events.select("project_id", "segment_id").distinct().withColumn("segment_name", F.lit("session"))
    vertices = events.select("project_id", "segment_id", "vertex_id", F.col("event_type").alias("name"), F.col("event_type").alias("type"), "data")
    after = events.withColumn("next_id", F.lead("vertex_id").over(W.partitionBy("project_id").orderBy("ts", "event_id"))).where("next_id is not null")
    edges = after.select("project_id", F.col("vertex_id").alias("src"), F.col("next_id").alias("dst"), F.lit("next").alias("etype"), F.lit(True).alias("is_link"))
    return ModelGraph(models, segments, vertices, edges)
