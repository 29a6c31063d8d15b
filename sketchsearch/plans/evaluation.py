"""Relevance, precision and recall, 11-point curves, and the measures of the layout."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..operators.candidates import small

#: Rule-based stand-ins for three human judges: (name distance, structural share).
JUDGES = ((1, 0.2, 0.4), (2, 0.4, 0.5), (3, 0.5, 0.75))


def judges(vertices: DataFrame, edges: DataFrame, queries: DataFrame, qedges: DataFrame) -> DataFrame:
    """(query_id, segment_id, judge, score): scores of rules, not people.

    textual: at least half of the query's names have a segment name within the
    judge's edit distance; structural: at least the judge's share of the query's
    (type, etype, type) triples occur on edges that leave the segment's vertices.
    3 for both, 1 for one, 0 for none. Every query meets every segment by design.
    """
    from ..functions.distance import edit

    own = vertices.where("segment_id is not null")
    names = own.select("segment_id", "name").where("name is not null").distinct()
    distinct = names.select("name").distinct()
    asked = queries.where("name is not null").select("query_id", F.col("name").alias("q_name")).distinct()
    near = distinct.crossJoin(small(asked)).withColumn("d", edit(F.col("q_name"), F.col("name"))).where("d <= 0.5")
    best = names.join(near, "name").groupBy("query_id", "segment_id", "q_name").agg(F.min("d").alias("d"))
    n_names = asked.groupBy("query_id").agg(F.count("*").alias("n_names"))
    kinds = vertices.select("project_id", "vertex_id", "segment_id", "type")
    triple = edges.join(kinds.select("project_id", F.col("vertex_id").alias("src"), "segment_id", F.col("type").alias("src_type")).where("segment_id is not null"), ["project_id", "src"])
    triple = triple.join(kinds.select("project_id", F.col("vertex_id").alias("dst"), F.col("type").alias("dst_type")), ["project_id", "dst"])
    triple = triple.select("segment_id", "src_type", "etype", "dst_type").distinct()
    q = queries.select("query_id", "qv", "type")
    wanted = qedges.join(q.select("query_id", F.col("qv").alias("src_qv"), F.col("type").alias("src_type")), ["query_id", "src_qv"])
    wanted = wanted.join(q.select("query_id", F.col("qv").alias("dst_qv"), F.col("type").alias("dst_type")), ["query_id", "dst_qv"]).select("query_id", "src_type", "etype", "dst_type").distinct()
    n_triples = wanted.groupBy("query_id").agg(F.count("*").alias("n_triples"))
    met = triple.join(small(wanted), ["src_type", "etype", "dst_type"]).groupBy("query_id", "segment_id").agg(F.count("*").alias("met"))
    out = None
    for judge, t, share in JUDGES:
        said = best.where(F.col("d") <= t).groupBy("query_id", "segment_id").agg(F.count("*").alias("hits"))
        grid = own.select("segment_id").distinct().crossJoin(small(queries.select("query_id").distinct()))
        rows = grid.join(said, ["query_id", "segment_id"], "left").join(met, ["query_id", "segment_id"], "left").join(n_names, "query_id", "left").join(n_triples, "query_id", "left")
        textual = F.coalesce(F.col("hits") * 2 >= F.col("n_names"), F.lit(False))
        structural = F.coalesce(F.col("met") >= F.col("n_triples") * share, F.lit(False))
        score = F.when(textual & structural, 3).when(textual | structural, 1).otherwise(0)
        rows = rows.select("query_id", "segment_id", F.lit(judge).alias("judge"), score.alias("score"))
        out = rows if out is None else out.unionByName(rows)
    return out


def merge(judged: DataFrame) -> DataFrame:
    """(query_id, segment_id, relevance): the mean of the judges' scores to the nearest integer."""
    return judged.groupBy("query_id", "segment_id").agg(F.round(F.avg("score")).cast("long").alias("relevance"))


def of_patterns(ranked: DataFrame, vertices: DataFrame, merged: DataFrame, over: str = "all") -> DataFrame:
    """ranked with relevance (mean over the segments a pattern spans; 0 if it spans none) and relevant (above 0).

    over='all' takes matched and added vertices, 'matched' only the former.
    """
    members = F.concat(F.array_compact("slots"), "extra") if over == "all" else F.array_compact("slots")
    key = ["query_id", "project_id", "pattern_key"]
    each = ranked.select(*key, F.explode(members).alias("vertex_id"))
    spans = each.join(vertices.where("segment_id is not null").select("project_id", "vertex_id", "segment_id"), ["project_id", "vertex_id"]).select(*key, "segment_id").distinct()
    mean = spans.join(merged, ["query_id", "segment_id"]).groupBy(*key).agg(F.avg("relevance").alias("relevance"))
    return ranked.join(mean, key, "left").withColumn("relevance", F.coalesce("relevance", F.lit(0.0))).withColumn("relevant", F.col("relevance") > 0)


def pr_curve(flagged: DataFrame, vertices: DataFrame | None = None, merged: DataFrame | None = None, pool: str = "returned", totals: DataFrame | None = None) -> DataFrame:
    """(query_id, rank, relevant, precision, found, total): at each rank the precision, and recall as found over total.

    returned: relevant patterns so far over those in the list; segments: relevant
    segments covered so far over all relevant segments of the query; pooled: over
    the relevant patterns in `merged`, the union of all compared runs (query_id, total).
    `totals` (query_id, total) of relevant segments goes with a `merged` of only the
    segments that patterns span.
    """
    so_far = W.partitionBy("query_id").orderBy("rank").rowsBetween(W.unboundedPreceding, 0)
    hits = F.sum(F.col("relevant").cast("long")).over(so_far)
    rows = flagged.withColumn("hits", hits).withColumn("precision", F.col("hits") / F.col("rank"))
    if pool == "returned":
        rows = rows.withColumn("found", F.col("hits")).withColumn("total", F.sum(F.col("relevant").cast("long")).over(W.partitionBy("query_id")))
    elif pool == "pooled":
        rows = rows.withColumn("found", F.col("hits")).join(merged.select("query_id", "total"), "query_id")
    else:
        good = merged.where("relevance > 0")
        totals = good.groupBy("query_id").agg(F.count("*").alias("total")) if totals is None else totals
        each = flagged.select("query_id", "rank", "project_id", F.explode(F.concat(F.array_compact("slots"), "extra")).alias("vertex_id"))
        seen = each.join(vertices.where("segment_id is not null").select("project_id", "vertex_id", "segment_id"), ["project_id", "vertex_id"])
        seen = seen.join(good.select("query_id", "segment_id"), ["query_id", "segment_id"], "left_semi").groupBy("query_id", "segment_id").agg(F.min("rank").alias("rank"))
        fresh = seen.groupBy("query_id", "rank").agg(F.count("*").alias("fresh"))
        rows = rows.join(fresh, ["query_id", "rank"], "left").join(totals, "query_id", "left")
        rows = rows.withColumn("found", F.sum(F.coalesce("fresh", F.lit(0))).over(so_far)).withColumn("total", F.coalesce("total", F.lit(0)))
    return rows.select("query_id", "rank", "relevant", "precision", F.col("found").cast("long").alias("found"), F.col("total").cast("long").alias("total"))


def interpolated(curve: DataFrame, queries: DataFrame, strict: bool = False) -> DataFrame:
    """(query_id, level, precision) at recall levels 0 to 10 (tenths): the largest precision at any recall of at least the level.

    strict takes recalls above the level, which gives 0 at the last. Queries without
    results have 0 everywhere. Levels are compared in whole numbers.
    """
    levels = queries.select("query_id").distinct().crossJoin(F.broadcast(curve.sparkSession.range(11).select(F.col("id").alias("level"))))
    reach = F.col("found") * 10 > F.col("level") * F.col("total") if strict else F.col("found") * 10 >= F.col("level") * F.col("total")
    rows = levels.join(curve.where("total > 0"), "query_id", "left")
    return rows.groupBy("query_id", "level").agg(F.coalesce(F.max(F.when(reach, F.col("precision"))), F.lit(0.0)).alias("precision"))


def eleven_point(curve: DataFrame, queries: DataFrame, strict: bool = False, empty: str = "zero") -> DataFrame:
    """(level, precision): the mean over all queries (empty='zero') or over those with results (empty='drop')."""
    each = interpolated(curve, queries, strict)
    if empty == "drop":
        each = each.join(curve.select("query_id").distinct(), "query_id", "left_semi")
    return each.groupBy("level").agg(F.avg("precision").alias("precision"))


def best_queries(curve: DataFrame, queries: DataFrame, n: int = 2) -> DataFrame:
    """The curves of the n queries with the highest mean interpolated precision."""
    each = interpolated(curve, queries)
    mean = each.groupBy("query_id").agg(F.round(F.avg("precision"), 9).alias("mean")).orderBy(F.desc("mean"), "query_id").limit(n)
    return each.join(F.broadcast(mean.select("query_id")), "query_id")


def at_k(flagged: DataFrame, totals: DataFrame, k: int) -> DataFrame:
    """(query_id, precision, recall, f1, ap, ndcg) at depth k; totals has (query_id, total)."""
    rows = flagged.where(F.col("rank") <= k).join(totals, "query_id")
    so_far = W.partitionBy("query_id").orderBy("rank").rowsBetween(W.unboundedPreceding, 0)
    rel = F.col("relevant").cast("double")
    rows = rows.withColumn("hits", F.sum(rel).over(so_far)).withColumn("gain", rel / F.log2(F.col("rank") + 1.0)).withColumn("p", F.when(F.col("relevant"), F.col("hits") / F.col("rank")).otherwise(0.0))
    out = rows.groupBy("query_id", "total").agg(F.sum(rel).alias("hits"), F.sum("p").alias("sp"), F.sum("gain").alias("dcg"))
    ideal = F.aggregate(F.sequence(F.lit(1), F.greatest(F.least(F.col("total"), F.lit(k)), F.lit(1)).cast("int")), F.lit(0.0), lambda a, i: a + 1.0 / F.log2(i + 1.0))
    p, r = F.col("hits") / k, F.col("hits") / F.greatest("total", F.lit(1))
    return out.select("query_id", p.alias("precision"), r.alias("recall"), F.when(p + r > 0, 2 * p * r / (p + r)).otherwise(0.0).alias("f1"), (F.col("sp") / F.greatest(F.least(F.col("total"), F.lit(k)), F.lit(1))).alias("ap"), (F.col("dcg") / ideal).alias("ndcg"))


def candidate_recall(found: DataFrame, exact: DataFrame) -> DataFrame:
    """(query_id, qv, n_exact, n_found, n_both, recall, precision) of verified grid candidates against the full scan."""
    key = ["query_id", "qv", "project_id", "vertex_id"]
    both = exact.select(*key).distinct().withColumn("e", F.lit(1)).join(found.select(*key).distinct().withColumn("f", F.lit(1)), key, "full_outer")
    out = both.groupBy("query_id", "qv").agg(F.count("e").alias("n_exact"), F.count("f").alias("n_found"), F.sum(F.when(F.col("e").isNotNull() & F.col("f").isNotNull(), 1).otherwise(0)).alias("n_both"))
    return with_shares(out)


def with_shares(out: DataFrame) -> DataFrame:
    return out.withColumn("recall", F.when(F.col("n_exact") > 0, F.col("n_both") / F.col("n_exact")).otherwise(1.0)).withColumn("precision", F.when(F.col("n_found") > 0, F.col("n_both") / F.col("n_found")).otherwise(1.0))


def pruning(hits: DataFrame, values: DataFrame, asked: DataFrame, within: DataFrame) -> DataFrame:
    """(attr, pairs, discarded, beyond, beyond_discarded): of all (query value, value) pairs, those the grid discards, and of those truly beyond the threshold the same.

    hits and within have (query_id, qv, attr, value); within is the exact answer.
    """
    totals = asked.groupBy("attr").agg(F.count("*").alias("q")).join(values.groupBy("attr").agg(F.count("*").alias("n")), "attr").select("attr", (F.col("q") * F.col("n")).alias("pairs"))
    key = ["query_id", "qv", "attr", "value"]
    kept = hits.select(*key).distinct()
    n_hits = kept.groupBy("attr").agg(F.count("*").alias("hits"))
    exact = within.select(*key).distinct()
    n_true = exact.groupBy("attr").agg(F.count("*").alias("true_n"))
    wrong = kept.join(exact, key, "left_anti").groupBy("attr").agg(F.count("*").alias("wrong"))
    zero = F.lit(0)
    out = totals.join(n_hits, "attr", "left").join(n_true, "attr", "left").join(wrong, "attr", "left")
    out = out.select("attr", "pairs", (F.col("pairs") - F.coalesce("hits", zero)).alias("discarded"), (F.col("pairs") - F.coalesce("true_n", zero)).alias("beyond"), F.coalesce("wrong", zero).alias("wrong"))
    return out.withColumn("beyond_discarded", F.col("beyond") - F.col("wrong")).drop("wrong")


def size_ratio(ranked: DataFrame, queries: DataFrame) -> DataFrame:
    """(query_id, rank, ratio): vertices of each result over those of its query."""
    sizes = queries.groupBy("query_id").agg(F.count("*").alias("nv"))
    return ranked.join(small(sizes), "query_id").select("query_id", "rank", ((F.col("vs") + F.col("vi")) / F.col("nv")).alias("ratio"))


def attribute_recall(hits: DataFrame, within: DataFrame) -> DataFrame:
    """(attr, n_exact, n_found, n_both, recall): pairs (query_id, qv, attr, value) within the radius that the grid finds, for each attribute."""
    key = ["query_id", "qv", "attr", "value"]
    both = within.select(*key).distinct().withColumn("e", F.lit(1)).join(hits.select(*key).distinct().withColumn("f", F.lit(1)), key, "full_outer")
    out = both.groupBy("attr").agg(F.count("e").alias("n_exact"), F.count("f").alias("n_found"), F.count_if(F.col("e").isNotNull() & F.col("f").isNotNull()).alias("n_both"))
    return out.withColumn("recall", F.when(F.col("n_exact") > 0, F.col("n_both") / F.col("n_exact")).otherwise(1.0))
