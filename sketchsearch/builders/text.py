"""Sources as projects, documents as segments, lines as elements, the quality label as data."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..schema import ModelGraph
from ..sources import table


def graph(spark: SparkSession, sf_dir: str) -> ModelGraph:
    labels = table(spark, sf_dir, "labels").groupBy("doc_id").agg(F.min("quality").cast("string").alias("data"))
    docs = table(spark, sf_dir, "documents").where("text is not null and doc_id is not null").select("doc_id", "text", "lang", F.col("source").alias("project_id"))
    docs = docs.join(labels, "doc_id", "left").withColumn("segment_id", F.concat(F.lit("D"), F.col("doc_id").cast("string")))
    models = docs.select("project_id").distinct().select("project_id", F.col("project_id").alias("project_name"), F.lit("documents").alias("source"))
    segments = docs.select("project_id", "segment_id", F.lit("document").alias("segment_name"))
    lines = docs.select("project_id", "segment_id", "lang", "data", F.posexplode(F.split("text", "\n")).alias("line_no", "line")).where("line != ''")
    lines = lines.withColumn("vertex_id", F.concat("segment_id", F.lit(":"), F.col("line_no").cast("string")))
    first = F.split("text", "\n")[0]
    vertices = docs.select("project_id", "segment_id", F.col("segment_id").alias("vertex_id"), first.alias("name"), F.concat(F.lit("doc_"), F.col("lang")).alias("type"), "data")
    vertices = vertices.unionByName(lines.select("project_id", "segment_id", "vertex_id", F.col("line").alias("name"), F.concat(F.lit("line_"), F.col("lang")).alias("type"), "data"))
    contains = lines.select("project_id", F.col("segment_id").alias("src"), F.col("vertex_id").alias("dst"), F.lit("contains").alias("etype"), F.lit(False).alias("is_link"))
    after = lines.withColumn("next_id", F.lead("vertex_id").over(W.partitionBy("segment_id").orderBy("line_no"))).where("next_id is not null")
    follows = after.select("project_id", F.col("vertex_id").alias("src"), F.col("next_id").alias("dst"), F.lit("follows").alias("etype"), F.lit(True).alias("is_link"))
    return ModelGraph(models, segments, vertices, contains.unionByName(follows))
