"""Customers as projects, orders as segments, and lines, parts and suppliers as their elements."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..schema import ModelGraph
from ..sources import table, written


def _id(letter: str, *cols):
    parts = [F.lit(letter)]
    for i, c in enumerate(cols):
        parts += [F.lit(":"), F.col(c).cast("string")] if i else [F.col(c).cast("string")]
    return F.concat(*parts)


def graph(spark: SparkSession, sf_dir: str, projects: int | None = None, share: float | None = None, only: DataFrame | None = None) -> ModelGraph:
    """The commerce graph; `projects` keeps the first of them by md5 of their id, `share` a hashed share, `only` those in a short list of project_id."""
    t = {n: table(spark, sf_dir, n) for n in ("customer", "orders", "lineitem", "part", "supplier", "nation", "region")}
    where = t["nation"].join(F.broadcast(t["region"]), F.col("n_regionkey") == F.col("r_regionkey")).select("n_nationkey", "r_name")
    customer = t["customer"].select("c_custkey", "c_name", "c_nationkey", "c_mktsegment").withColumn("project_id", _id("C", "c_custkey"))
    if projects is not None:
        picked = customer.select("project_id").orderBy(F.md5(F.col("project_id").cast("binary")), "project_id").limit(projects)
        customer = customer.join(F.broadcast(picked), "project_id", "left_semi")
    if share is not None:
        customer = customer.where(F.conv(F.substring(F.md5(F.col("project_id").cast("binary")), 1, 8), 16, 10).cast("long") < int(share * (1 << 32)))
    few = F.broadcast if only is not None else lambda df: df
    if only is not None:
        customer = customer.join(F.broadcast(only.select("project_id")), "project_id", "left_semi")
    models = customer.select("project_id", F.col("c_name").alias("project_name"), F.lit("customer").alias("source"))
    orders = t["orders"].select("o_orderkey", "o_custkey", "o_orderstatus", "o_orderdate", "o_orderpriority")
    orders = orders.join(few(customer.select("c_custkey", "project_id")), F.col("o_custkey") == F.col("c_custkey")).withColumn("order_id", _id("O", "o_orderkey"))
    segments = orders.select("project_id", F.col("order_id").alias("segment_id"), F.concat(F.lit("order "), F.col("o_orderkey").cast("string")).alias("segment_name"))
    part = t["part"].select("p_partkey", "p_name", "p_type", F.element_at(F.split("p_name", " "), 2).alias("noun"))
    supplier = t["supplier"].join(F.broadcast(where), F.col("s_nationkey") == F.col("n_nationkey")).select("s_suppkey", F.col("r_name").alias("s_region"))
    key = F.concat_ws("|", *[F.col(c).cast("string") for c in ("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber")], F.date_format("l_shipdate", "yyyy-MM-dd"))
    lines = t["lineitem"].select("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_shipdate").withColumn("line_id", F.concat(F.lit("L"), F.md5(key.cast("binary"))))
    lines = lines.join(few(orders.select("o_orderkey", "order_id", "project_id", "o_custkey")), F.col("l_orderkey") == F.col("o_orderkey"))
    if only is not None:
        lines = written(lines, "lines")
    lines = few(lines).join(part, F.col("l_partkey") == F.col("p_partkey")).join(few(supplier), F.col("l_suppkey") == F.col("s_suppkey"))
    lines = lines.withColumn("part_id", _id("P", "o_custkey", "l_partkey")).withColumn("supp_id", _id("S", "o_custkey", "l_suppkey"))

    def vertices(df: DataFrame, segment, vertex, name, kind, data) -> DataFrame:
        null = F.lit(None).cast("string")
        return df.select("project_id", (null if segment is None else F.col(segment)).alias("segment_id"), F.col(vertex).alias("vertex_id"), F.col(name).alias("name"), kind.alias("type"), (null if data is None else F.col(data)).alias("data"))

    accounts = customer.join(F.broadcast(where), F.col("c_nationkey") == F.col("n_nationkey")).withColumn("root", F.col("project_id"))
    every = vertices(accounts, None, "root", "c_mktsegment", F.lit("Account"), "r_name")
    every = every.unionByName(vertices(orders, "order_id", "order_id", "o_orderpriority", F.lit("Purchase"), "o_orderstatus"))
    every = every.unionByName(vertices(lines, "order_id", "line_id", "p_name", F.col("p_type"), "noun"))
    every = every.unionByName(vertices(lines, None, "part_id", "p_name", F.lit("Product"), "noun").distinct())
    every = every.unionByName(vertices(lines, None, "supp_id", "s_region", F.lit("Vendor"), None).distinct())

    def edges(df: DataFrame, src, dst, etype: str, link: bool) -> DataFrame:
        return df.select("project_id", F.col(src).alias("src"), F.col(dst).alias("dst"), F.lit(etype).alias("etype"), F.lit(link).alias("is_link"))

    in_time = W.partitionBy("project_id").orderBy("o_orderdate", "o_orderkey")
    chain = orders.withColumn("next_id", F.lead("order_id").over(in_time)).where("next_id is not null")
    links = edges(orders.withColumn("root", F.col("project_id")), "root", "order_id", "contains", False)
    links = links.unionByName(edges(lines, "order_id", "line_id", "contains", False)).unionByName(edges(lines, "line_id", "part_id", "uses", True))
    links = links.unionByName(edges(lines, "line_id", "supp_id", "ships_from", True)).unionByName(edges(chain, "order_id", "next_id", "next", True))
    return ModelGraph(models, segments, every, links)
