"""Subgraphs of patterns, edit operation counts, graph edit distance and ranking."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..sources import written
from .candidates import small

PROFILES = ("graded", "count", "structural")
COUNTS = ("vs", "vd", "vi", "es", "ed", "ei")


def keyed(patterns: DataFrame) -> DataFrame:
    """patterns with pattern_key, the slots as text: stable, and the tie-break of ranks."""
    return patterns.withColumn("pattern_key", F.array_join("slots", ",", "-"))


def induce(patterns: DataFrame, edges: DataFrame) -> DataFrame:
    """(query_id, project_id, pattern_key, src, dst, etype, is_link): all project edges among a pattern's vertices."""
    members = keyed(patterns).select("query_id", "project_id", "pattern_key", F.explode(F.concat(F.array_compact("slots"), "extra")).alias("v"))
    out = edges.distinct().join(members.select("query_id", "project_id", "pattern_key", F.col("v").alias("src")), ["project_id", "src"])
    both = out.join(members.select("query_id", "project_id", "pattern_key", F.col("v").alias("dst")), ["query_id", "project_id", "pattern_key", "dst"])
    return both.select("query_id", "project_id", "pattern_key", "src", "dst", "etype", "is_link")


def matched_edges(patterns: DataFrame, induced: DataFrame, queries: DataFrame, qedges: DataFrame, directed: bool = True) -> DataFrame:
    """(query_id, project_id, pattern_key, es, crossed): query edges matched one to one, and how many of them link to link of another type.

    Ends must be substituted, and the types equal or both links. Between two vertices
    edges of one type are matched first, as many as both sides have; of what is left,
    links meet links. That is a largest matching, since all that remain suit each other.
    """
    pattern = ["query_id", "project_id", "pattern_key"]
    pos = queries.select("query_id", "qv", (F.row_number().over(W.partitionBy("query_id").orderBy("qv")) - 1).alias("pos"))
    ends = qedges.select("query_id", "src_qv", "dst_qv", F.col("etype").alias("q_etype"), F.col("is_link").alias("q_link")).distinct()
    ends = ends.join(pos.select("query_id", F.col("qv").alias("src_qv"), F.col("pos").alias("src_pos")), ["query_id", "src_qv"])
    ends = ends.join(pos.select("query_id", F.col("qv").alias("dst_qv"), F.col("pos").alias("dst_pos")), ["query_id", "dst_qv"])
    asked = keyed(patterns).join(small(ends), "query_id").withColumn("src", F.expr("slots[src_pos]")).withColumn("dst", F.expr("slots[dst_pos]")).where("src is not null and dst is not null")

    def pair(rows: DataFrame) -> list:
        x, y = (F.col("src"), F.col("dst")) if directed else (F.least("src", "dst"), F.greatest("src", "dst"))
        return [rows[c] for c in pattern] + [x.alias("x"), y.alias("y")]

    def flag(c: str):
        return F.coalesce(F.col(c), F.lit(False)).cast("int")

    zero, one = F.lit(0), F.lit(1)
    mine = asked.select(*pair(asked), F.col("q_etype").alias("etype"), one.alias("n_q"), flag("q_link").alias("l_q"), zero.alias("n_p"), zero.alias("l_p"))
    theirs = induced.select(*pair(induced), "etype", zero.alias("n_q"), zero.alias("l_q"), one.alias("n_p"), flag("is_link").alias("l_p"))
    each = mine.unionByName(theirs).groupBy(*pattern, "x", "y", "etype").agg(*[F.sum(c).alias(c) for c in ("n_q", "l_q", "n_p", "l_p")])
    met = F.least("n_q", "n_p")
    each = each.select(*pattern, "x", "y", met.alias("met"), F.least(F.col("l_q"), F.col("n_q") - met).alias("left_q"), F.least(F.col("l_p"), F.col("n_p") - met).alias("left_p"))
    pairs = each.groupBy(*pattern, "x", "y").agg(F.sum("met").alias("met"), F.least(F.sum("left_q"), F.sum("left_p")).alias("crossed"))
    return pairs.groupBy(*pattern).agg(F.sum(F.col("met") + F.col("crossed")).alias("es"), F.sum("crossed").alias("crossed"))


def score(patterns: DataFrame, cands: DataFrame, edges: DataFrame, queries: DataFrame, qedges: DataFrame, profile: str = "graded", directed: bool = True, normalise: bool = False) -> DataFrame:
    """Edit operation counts and distance of each pattern for its given correspondence; there is no search.

    (query_id, project_id, pattern_key, slots, extra, vs, vd, vi, es, ed, ei, ged).
    graded: a substituted vertex costs its least passing distance, a substituted edge
    0 or, between two link types, 0.5, everything else 1; count: every operation 1;
    structural: substitutions 0, everything else 1.
    """
    if profile not in PROFILES:
        raise ValueError(f"profile must be one of {PROFILES}")
    pattern = ["query_id", "project_id", "pattern_key"]
    rows = keyed(patterns)
    induced = written(induce(patterns, edges), "induced")
    n_induced = induced.groupBy(*pattern).agg(F.count("*").alias("n_induced"))
    met = matched_edges(patterns, induced, queries, qedges, directed)
    sizes = queries.groupBy("query_id").agg(F.count("*").alias("nv"))
    links = qedges.distinct().groupBy("query_id").agg(F.count("*").alias("ne"))
    pos = queries.select("query_id", "qv", (F.row_number().over(W.partitionBy("query_id").orderBy("qv")) - 1).alias("pos"))
    filled = rows.select(*pattern, F.posexplode("slots").alias("pos", "vertex_id")).where("vertex_id is not null").join(small(pos), ["query_id", "pos"])
    dist = cands.select("query_id", "qv", "project_id", "vertex_id", "dist")
    graded = filled.join(dist, ["query_id", "qv", "project_id", "vertex_id"]).groupBy(*pattern).agg(F.sum("dist").alias("vs_cost"))
    out = rows.join(small(sizes), "query_id").join(small(links), "query_id", "left").join(n_induced, pattern, "left").join(met, pattern, "left").join(graded, pattern, "left")
    zero = F.lit(0)
    out = out.withColumn("vs", F.size(F.array_compact("slots"))).withColumn("vd", F.col("nv") - F.col("vs")).withColumn("vi", F.size("extra"))
    out = out.withColumn("es", F.coalesce("es", zero)).withColumn("ed", F.coalesce("ne", zero) - F.col("es")).withColumn("ei", F.coalesce("n_induced", zero) - F.col("es"))
    rest = F.col("vd") + F.col("vi") + F.col("ed") + F.col("ei")
    ged = {"graded": F.coalesce("vs_cost", F.lit(0.0)) + F.coalesce(0.5 * F.col("crossed"), F.lit(0.0)) + rest, "count": F.col("vs") + F.col("es") + rest, "structural": rest}[profile].cast("double")
    if normalise:
        ged = ged / F.greatest(F.col("nv") + F.coalesce("ne", zero) + F.col("vs") + F.col("vi") + F.coalesce("n_induced", zero), F.lit(1))
    return out.select(*pattern, "slots", "extra", *[F.col(c).cast("long").alias(c) for c in COUNTS], ged.alias("ged"))


def top(scored: DataFrame, k: int | None = 150, dedupe: bool = True, of: tuple[str, ...] = ("query_id",)) -> DataFrame:
    """scored with rank among the rows `of` a query, by rising distance; ties go by project, then pattern key. dedupe keeps the best of equal vertex sets."""
    order = [F.round("ged", 9), "project_id", "pattern_key"]
    if dedupe:
        scored = scored.withColumn("vertex_set", F.array_sort(F.concat(F.array_compact("slots"), "extra")))
        same = W.partitionBy(*of, "project_id", "vertex_set").orderBy(*order)
        scored = scored.withColumn("no", F.row_number().over(same)).where("no = 1").drop("no", "vertex_set")
    ranked = scored.withColumn("rank", F.row_number().over(W.partitionBy(*of).orderBy(*order)))
    return ranked if k is None else ranked.where(F.col("rank") <= k)
