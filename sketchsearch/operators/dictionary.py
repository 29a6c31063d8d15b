"""Dictionary encoding: layout, grid and verification run on distinct values, vertices come last."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..schema import ATTRIBUTES


def value_id(attr: Column, value: Column) -> Column:
    return F.xxhash64(attr, value)


def unpivot(vertices: DataFrame, keys: list[str], attributes=ATTRIBUTES) -> DataFrame:
    """(keys..., attr, value), a row for each attribute that is not null."""
    return vertices.unpivot(keys, list(attributes), "attr", "value").where("value is not null")


def build(vertices: DataFrame, attributes=ATTRIBUTES) -> DataFrame:
    """(attr, value_id, value, n): distinct values with the number of their vertices. A missing attribute has no value."""
    rows = unpivot(vertices, ["vertex_id"], attributes)
    return rows.groupBy("attr", "value").agg(F.count("*").alias("n")).select("attr", value_id(F.col("attr"), F.col("value")).alias("value_id"), "value", "n")


def of_labels(labels: DataFrame, attributes=ATTRIBUTES) -> DataFrame:
    """build() from the distinct attribute triples and their counts, a far smaller table than the vertices."""
    rows = labels.unpivot(["label", "n"], list(attributes), "attr", "value").where("value is not null")
    return rows.groupBy("attr", "value").agg(F.sum("n").alias("n")).select("attr", value_id(F.col("attr"), F.col("value")).alias("value_id"), "value", "n")


def postings(vertices: DataFrame, attributes=ATTRIBUTES) -> DataFrame:
    """(attr, value_id, project_id, vertex_id)."""
    rows = unpivot(vertices, ["project_id", "vertex_id"], attributes)
    return rows.select("attr", value_id(F.col("attr"), F.col("value")).alias("value_id"), "project_id", "vertex_id")


def collisions(dictionary: DataFrame) -> DataFrame:
    """Value ids that two values share; an index is only built if there is none."""
    return dictionary.groupBy("attr", "value_id").agg(F.count("*").alias("n")).where("n > 1")


def new_values(dictionary: DataFrame, vertices: DataFrame) -> DataFrame:
    """Dictionary rows of values that an index does not have yet."""
    return build(vertices).join(dictionary.select("attr", "value_id"), ["attr", "value_id"], "left_anti")


def project_index(vertices: DataFrame) -> DataFrame:
    """(vertex_id, project_id), the inverted list from a vertex to its project."""
    return vertices.select("vertex_id", "project_id")
