"""Hosts as projects, pages as segments, sections and their units as elements."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..schema import ModelGraph
from ..sources import table

#: Section kinds with the expression that finds a section's inner markup; legal in Java and RE2.
SECTIONS = (("Nav", r"(?s)<nav>(.*?)</nav>"), ("Ad", r'(?s)<div class="ad">(.*?)</div>'), ("Article", r"(?s)<article>(.*?)</article>"), ("Footer", r"(?s)<footer>(.*?)</footer>"))
#: Unit kinds with the section they occur in and their expression.
UNITS = (("Anchor", "Nav", r'<a href="([^"]*)">'), ("Heading", "Article", r"(?s)<h1>(.*?)</h1>"), ("Paragraph", "Article", r"(?s)<p>(.*?)</p>"))
HOST = r"^[a-z]+://([^/]+)"
LANGUAGE = r"^[a-z]+://[^/]+/([^/?#]+)"


def pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = table(spark, sf_dir, "pages").where("url is not null and html is not null and page_id is not null")
    return rows.select("page_id", "html", F.regexp_extract("url", HOST, 1).alias("project_id"), F.regexp_extract("url", LANGUAGE, 1).alias("data"), F.concat(F.lit("G"), F.col("page_id").cast("string")).alias("segment_id"))


def units(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(project_id, segment_id, section, type, unit_no, raw, data): units in order of occurrence within their kind."""
    out = None
    source = pages(spark, sf_dir)
    patterns = dict(SECTIONS)
    for kind, section, pattern in UNITS:
        inner = F.regexp_extract("html", patterns[section], 1)
        found = source.select("project_id", "segment_id", "data", F.posexplode(F.regexp_extract_all(inner, F.lit(pattern), F.lit(1))).alias("unit_no", "raw"))
        found = found.select("project_id", "segment_id", F.lit(section).alias("section"), F.lit(kind).alias("type"), F.col("unit_no").cast("long").alias("unit_no"), "raw", "data")
        out = found if out is None else out.unionByName(found)
    return out


def graph(spark: SparkSession, sf_dir: str) -> ModelGraph:
    source = pages(spark, sf_dir)
    null = F.lit(None).cast("string")
    models = source.select("project_id").distinct().select("project_id", F.col("project_id").alias("project_name"), F.lit("pages").alias("source"))
    segments = source.select("project_id", "segment_id", F.lit("page").alias("segment_name"))
    title = F.regexp_extract("html", r"(?s)<title>(.*?)</title>", 1)
    vertices = source.select("project_id", "segment_id", F.col("segment_id").alias("vertex_id"), title.alias("name"), F.lit("Page").alias("type"), null.alias("data"))
    sections = source.select("project_id", "segment_id", F.explode(F.array(*[F.lit(k) for k, _ in SECTIONS])).alias("type")).withColumn("vertex_id", F.concat("segment_id", F.lit("/"), F.col("type")))
    vertices = vertices.unionByName(sections.select("project_id", "segment_id", "vertex_id", F.lower("type").alias("name"), "type", null.alias("data")))
    each = units(spark, sf_dir).withColumn("owner", F.concat("segment_id", F.lit("/"), F.col("section")))
    each = each.withColumn("vertex_id", F.concat("owner", F.lit("/"), F.col("type"), F.col("unit_no").cast("string")))
    stripped = F.trim(F.regexp_replace("raw", "<[^>]*>", " "))
    vertices = vertices.unionByName(each.select("project_id", "segment_id", "vertex_id", stripped.alias("name"), "type", "data"))
    targets = each.where("type = 'Anchor'").select("project_id", F.concat(F.lit("T"), F.col("raw")).alias("vertex_id"), F.col("raw").alias("name")).distinct()
    vertices = vertices.unionByName(targets.select("project_id", null.alias("segment_id"), "vertex_id", "name", F.lit("Target").alias("type"), null.alias("data")))

    def edges(df, src, dst, etype, link):
        return df.select("project_id", F.col(src).alias("src"), F.col(dst).alias("dst"), F.lit(etype).alias("etype"), F.lit(link).alias("is_link"))

    links = edges(sections, "segment_id", "vertex_id", "contains", False).unionByName(edges(each, "owner", "vertex_id", "contains", False))
    anchors = each.where("type = 'Anchor'").withColumn("target", F.concat(F.lit("T"), F.col("raw")))
    after = each.where("type = 'Paragraph'").withColumn("next_id", F.lead("vertex_id").over(W.partitionBy("segment_id").orderBy("unit_no"))).where("next_id is not null")
    return ModelGraph(models, segments, vertices, links.unionByName(edges(anchors, "vertex_id", "target", "navigate", True)).unionByName(edges(after, "vertex_id", "next_id", "follows", True)))
