"""Potential matches: the full scan, the union over attributes and verification with real distances.

Distances are computed between a query vertex and the distinct (name, type,
data) triples of the repository, queries being broadcast (a sketch has tens of
vertices; their number is checked), and only verified triples fan out to
vertices.
"""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.distance import edit
from ..schema import ATTRIBUTES
from .local import label_id

MAX_QUERY_VERTICES = 10_000
MODES = ("any", "retrieved", "all")


def small(queries: DataFrame) -> DataFrame:
    """A query table marked for a broadcast, if its size allows; else it is joined by shuffle. The searches cut larger query sets into blocks()."""
    return F.broadcast(queries) if queries.limit(MAX_QUERY_VERTICES + 1).count() <= MAX_QUERY_VERTICES else queries


def blocks(queries: DataFrame, qedges: DataFrame) -> Iterator[tuple[DataFrame, DataFrame]]:
    """The query set in blocks of at most MAX_QUERY_VERTICES query vertices, whole queries together."""
    sizes = queries.groupBy("query_id").count().orderBy("query_id")
    if (queries.count()) <= MAX_QUERY_VERTICES:
        yield queries, qedges
        return
    now, n = [], 0
    for query_id, count in [*sizes.toLocalIterator(), (None, MAX_QUERY_VERTICES + 1)]:
        if now and n + count > MAX_QUERY_VERTICES:
            inside = F.col("query_id").between(now[0], now[-1])
            yield queries.where(inside), qedges.where(inside)
            now, n = [], 0
        now.append(query_id)
        n += count


def with_distances(pairs: DataFrame, type_dist: DataFrame, norm: str = "max") -> DataFrame:
    """Pairs of a query vertex (q_name, q_type, q_data) and a triple (name, type, data) with d_name, d_type and d_data; null where either side is."""
    types = type_dist.select(F.col("type_a").alias("q_type"), F.col("type_b").alias("type"), F.col("dist").alias("d_type"))
    rows = pairs.join(F.broadcast(types), ["q_type", "type"], "left")
    return rows.withColumn("d_name", edit(F.col("q_name"), F.col("name"), norm)).withColumn("d_data", edit(F.col("q_data"), F.col("data"), norm))


def passes(radius: dict, mode: str = "any", attributes=ATTRIBUTES):
    """Condition of verification.

    any: some attribute lies within its radius; all: every attribute that the query
    vertex has does; retrieved: some attribute that retrieved the vertex (column
    `attrs`) does. A missing attribute never matches.
    """
    if mode not in MODES:
        raise ValueError(f"mode must be one of {MODES}")
    within = {a: F.coalesce(F.col(f"d_{a}") <= F.lit(radius[a]), F.lit(False)) for a in attributes}
    out = None
    for a, ok in within.items():
        if mode == "all":
            ok = F.col(f"q_{a}").isNull() | ok
        if mode == "retrieved":
            ok = ok & F.array_contains("attrs", a)
        out = ok if out is None else (out & ok if mode == "all" else out | ok)
    return out


def best_distance(radius: dict, attributes=ATTRIBUTES, weights: dict | None = None):
    """Least distance over the attributes that lie within their radius; `weights` multiply an attribute's distance in ranking."""
    weights = weights or {}
    return F.least(*[F.when(F.col(f"d_{a}") <= F.lit(radius[a]), F.col(f"d_{a}") * F.lit(float(weights.get(a, 1.0)))) for a in attributes], F.lit(None).cast("double"))


def triples(vertices: DataFrame) -> DataFrame:
    return vertices.select(*ATTRIBUTES).distinct()


def _named(queries: DataFrame) -> DataFrame:
    return queries.select("query_id", "qv", *[F.col(a).alias(f"q_{a}") for a in ATTRIBUTES])


def scan_pairs(vertices: DataFrame, queries: DataFrame, type_dist: DataFrame, norm: str = "max") -> DataFrame:
    """All pairs of query vertices and distinct triples, with distances: a stated query set against every value."""
    return with_distances(triples(vertices).crossJoin(small(_named(queries))), type_dist, norm)


def fan_out(matched: DataFrame, vertices: DataFrame) -> DataFrame:
    """Verified triples joined back to their vertices."""
    t = matched.select("query_id", "qv", "d_name", "d_type", "d_data", "dist", *[F.col(a).alias(f"t_{a}") for a in ATTRIBUTES])
    same = None
    for a in ATTRIBUTES:
        eq = F.col(a).eqNullSafe(F.col(f"t_{a}"))
        same = eq if same is None else same & eq
    return vertices.join(t, same).select("query_id", "qv", "project_id", "segment_id", "vertex_id", "d_name", "d_type", "d_data", "dist")


def scan(vertices: DataFrame, queries: DataFrame, type_dist: DataFrame, radius: dict, mode: str = "any", norm: str = "max") -> DataFrame:
    """Full-scan candidates: (query_id, qv, project_id, segment_id, vertex_id, d_name, d_type, d_data, dist)."""
    pairs = scan_pairs(vertices, queries, type_dist, norm)
    if mode == "retrieved":  # everything within its radius counts as retrieved
        mode = "any"
    matched = pairs.where(passes(radius, mode)).withColumn("dist", F.coalesce(best_distance(radius), F.lit(0.0)))
    return fan_out(matched, vertices)


def scan_labels(labels: DataFrame, queries: DataFrame, type_dist: DataFrame, radius: dict, mode: str = "any", norm: str = "max", weights: dict | None = None) -> DataFrame:
    """(query_id, qv, label, dist): verified labels (see local.labels) of each query vertex, all labels being tried.

    Everything within its radius counts as retrieved, so `retrieved` is `any` here.
    """
    pairs = with_distances(labels.crossJoin(small(_named(queries))), type_dist, norm)
    return _passing(pairs, radius, "any" if mode == "retrieved" else mode, weights)


def _passing(pairs: DataFrame, radius: dict, mode: str, weights: dict | None) -> DataFrame:
    return pairs.where(passes(radius, mode)).select("query_id", "qv", "label", F.coalesce(best_distance(radius, weights=weights), F.lit(0.0)).alias("dist"))


def verify_labels(hits: DataFrame, labels: DataFrame, queries: DataFrame, type_dist: DataFrame, radius: dict, mode: str = "any", norm: str = "max", weights: dict | None = None) -> DataFrame:
    """The same for labels with a hit (query_id, qv, attr, value) on some attribute: the union over attributes, then real distances.

    Labels are looked up by a hit's value, in one join over the unpivoted dictionary.
    """
    hits = hits.select("query_id", "qv", "attr", "value").distinct()
    known = labels.select("label", *ATTRIBUTES).unpivot(["label"], list(ATTRIBUTES), "attr", "value").where("value is not null")
    united = known.join(hits, ["attr", "value"]).groupBy("query_id", "qv", "label").agg(F.collect_set("attr").alias("attrs"))
    pairs = united.join(labels.select("label", *ATTRIBUTES), "label").join(small(_named(queries)), ["query_id", "qv"])
    return _passing(with_distances(pairs, type_dist, norm), radius, mode, weights)


def of_labels(matched: DataFrame, vertices: DataFrame) -> DataFrame:
    """Verified labels fanned out to vertices: (query_id, qv, project_id, segment_id, vertex_id, dist)."""
    rows = vertices.select("project_id", "segment_id", "vertex_id", label_id().alias("label"))
    return rows.join(matched, "label").select("query_id", "qv", "project_id", "segment_id", "vertex_id", "dist")


def overlap(vertices: DataFrame, queries: DataFrame, type_dist: DataFrame, radius: dict) -> DataFrame:
    """(query_id, qv, by_name, by_type, by_data, n): vertices by the attributes that admit them."""
    pairs = scan_pairs(vertices, queries, type_dist)
    for a in ATTRIBUTES:
        pairs = pairs.withColumn(f"by_{a}", F.coalesce(F.col(f"d_{a}") <= radius[a], F.lit(False)))
    counted = vertices.groupBy(*ATTRIBUTES).agg(F.count("*").alias("n")).select("n", *[F.col(a).alias(f"t_{a}") for a in ATTRIBUTES])
    same = F.col("name").eqNullSafe(F.col("t_name")) & F.col("type").eqNullSafe(F.col("t_type")) & F.col("data").eqNullSafe(F.col("t_data"))
    rows = pairs.where("by_name or by_type or by_data").join(counted, same)
    return rows.groupBy("query_id", "qv", "by_name", "by_type", "by_data").agg(F.sum("n").alias("n"))
