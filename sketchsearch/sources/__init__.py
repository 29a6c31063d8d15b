"""Readers and writers: the given tables, model files in several formats, results."""

from __future__ import annotations

import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def models(spark: SparkSession, path: str, fmt: str, schema: T.StructType | None = None, row_tag: str = "model") -> DataFrame:
    """Model files as rows. Whole-file formats (text, html) give (path, content); no schema is inferred."""
    if fmt in ("text", "html"):
        return spark.read.format("binaryFile").load(path).selectExpr("path", "decode(content, 'UTF-8') AS content")
    reader = spark.read
    if schema is None and fmt not in ("parquet", "orc"):
        raise ValueError(f"a schema is needed to read {fmt}")
    if schema is not None:
        reader = reader.schema(schema)
    if fmt == "csv":
        reader = reader.option("header", True)
    if fmt == "xml":
        reader = reader.option("rowTag", row_tag)
    return reader.format(fmt).load(path)


def write(df: DataFrame, fmt: str = "noop", path: str | None = None, partition_by: list[str] | None = None) -> None:
    """Results to parquet, json, csv or orc files, or to the benchmark sink that discards them."""
    writer = df.write.mode("overwrite").format(fmt)
    if partition_by:
        writer = writer.partitionBy(*partition_by)
    if fmt == "csv":
        writer = writer.option("header", True)
    writer.save(path) if path else writer.save()


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share; a local one only where a local session names none (tests)."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if not named and not spark.sparkContext.master.startswith("local["):
        raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    return named or "/tmp/checkpoints"


@contextmanager
def shuffles_freed(spark: SparkSession) -> Iterator[None]:
    """What runs inside gives its shuffle files back when it ends, and not only when the driver's memory is next collected."""
    name = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    before = spark.conf.get(name, None)
    spark.conf.set(name, "true")
    try:
        yield
    finally:
        spark.conf.unset(name) if before is None else spark.conf.set(name, before)


def written(df: DataFrame, name: str) -> DataFrame:
    """Cut lineage by way of a table in the shared folder."""
    path = f"{shared_dir(df.sparkSession)}/{name}-{uuid.uuid4().hex}"
    with shuffles_freed(df.sparkSession):
        df.write.option("compression", "zstd").parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)
