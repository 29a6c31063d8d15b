"""Indexing and the whole search, over the grid or by full scan."""

from __future__ import annotations

import json
from dataclasses import asdict, dataclass, replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..builders import packed as packing
from ..functions import metamodel
from ..operators import candidates, dictionary, expand, grid, local, mds, narrow, neigh, subgraph
from ..schema import ATTRIBUTES, EDGES, QEDGES, QUERIES, MdsParams, ModelGraph, SearchParams
from ..sources import written


@dataclass(frozen=True)
class Index:
    """What the search reads: points and cells of each attribute, landmarks, labels, packed projects, and the graph.

    `large` holds the projects too large to pack. Neighbourhood pairs of packed projects
    are made from their edges inside a task; `neigh` gives them as a table, and is
    evaluated only where it is read.
    """

    graph: ModelGraph
    kind: str
    values: DataFrame
    points: DataFrame
    landmarks: DataFrame
    cells: DataFrame
    labels: DataFrame
    packed: DataFrame
    large: DataFrame
    neigh: DataFrame
    mds: MdsParams
    side: dict
    slack: dict
    repo: packing.Repository | None = None  # read in place of `packed`, where the index was built over one

    @property
    def type_dist(self) -> DataFrame:
        return type_distance(self.values.sparkSession, self.kind)


def type_distance(spark: SparkSession, kind: str) -> DataFrame:
    return metamodel.type_distance(metamodel.metamodel(spark, kind))


def metrics_of(kind: str, norm: str = "max") -> dict[str, mds.Metric]:
    return {"name": mds.string_metric(norm), "data": mds.string_metric(norm), "type": mds.table_metric(metamodel.distances(kind))}


def build(graph: ModelGraph, kind: str, params: MdsParams = MdsParams(), side: dict | None = None, hops: int = 2, reading: str = "both", hub_cap: int | None = None, engine: str = "landmark", recall: float = 0.98, repo: packing.Repository | None = None) -> Index:
    """All index tables of a graph. The cells' side defaults to the default radius of each attribute.

    A layout has no bound on its error, so each attribute's radius gets the slack at
    which `recall` of the landmark pairs within the default radius are within it in the
    layout (mds.calibrate); 0 leaves the radius as it is. Over a repository neither
    vertices nor edges are written.
    """
    side = side or dict(SearchParams().radius)
    graph = graph if repo else kept(graph, "vertices", "edges")
    labels = written(packing.counted(repo) if repo else local.labels(graph.vertices), "labels")
    _distinct_ids(labels.groupBy("label"))
    values = dictionary.of_labels(labels)
    values = written(values, "values")
    _distinct_ids(values.groupBy("attr", "value_id"))
    points, marks = mds.layout(values, metrics_of(kind), params, engine)
    points = written(points, "points")
    slack = mds.calibrate(marks, metrics_of(kind), params, SearchParams().radius, recall) if recall else dict.fromkeys(ATTRIBUTES, 0.0)
    return Index(
        graph, kind, values, points, marks, written(grid.build(points, side, params.dims), "cells"), labels,
        repo.projects if repo else written(local.pack(graph.vertices, graph.edges), "packed"), repo.large if repo else written(local.large_projects(graph.vertices), "large"),
        neigh.build(graph.edges, hops, reading, hub_cap), params, side, slack, repo,
    )


def _distinct_ids(groups) -> None:
    if not groups.agg(F.count("*").alias("n")).where("n > 1").isEmpty():
        raise ValueError("two values share an id")


def append(index: Index, graph: ModelGraph) -> Index:
    """The index with more projects: new values are placed against the landmarks, old points stay."""
    fresh = dictionary.new_values(index.values, graph.vertices)
    placed = mds.place(fresh, index.landmarks, metrics_of(index.kind), index.mds)
    points = index.points.unionByName(placed.select(*index.points.columns))
    old = index.graph
    whole = ModelGraph(*(getattr(old, t).unionByName(getattr(graph, t)) for t in ("models", "segments", "vertices", "edges")))
    labels = index.labels.unionByName(local.labels(graph.vertices)).groupBy("label", *ATTRIBUTES).agg(F.sum("n").alias("n"))
    return replace(
        index, graph=whole, values=index.values.unionByName(fresh), points=points, cells=grid.build(points, index.side, index.mds.dims),
        labels=labels, repo=None, packed=index.packed.unionByName(local.pack(graph.vertices, graph.edges)), large=index.large.unionByName(local.large_projects(graph.vertices)),
        neigh=index.neigh.unionByName(neigh.build(graph.edges).select(*index.neigh.columns)),
    )


BY_ATTRIBUTE = ("values", "points", "landmarks", "cells")
BY_PROJECT = ("packed", "neigh")
GRAPH = ("models", "segments", "vertices", "edges")


def save(index: Index, path: str, projects_by: int = 16) -> None:
    """Parquet tables, those of attributes partitioned by attribute and those of graphs sorted by project, with a manifest."""
    for name in BY_ATTRIBUTE:
        getattr(index, name).write.mode("overwrite").partitionBy("attr").parquet(f"{path}/{name}")
    for name in ("labels", "large"):
        getattr(index, name).write.mode("overwrite").parquet(f"{path}/{name}")
    for name in BY_PROJECT:
        getattr(index, name).repartition(projects_by, "project_id").sortWithinPartitions("project_id").write.mode("overwrite").parquet(f"{path}/{name}")
    for name in GRAPH:
        getattr(index.graph, name).repartition(projects_by, "project_id").sortWithinPartitions("project_id").write.mode("overwrite").parquet(f"{path}/{name}")
    manifest = json.dumps({"kind": index.kind, "mds": asdict(index.mds), "side": index.side, "slack": index.slack})
    index.values.sparkSession.range(1).select(F.lit(manifest).alias("value")).coalesce(1).write.mode("overwrite").text(f"{path}/manifest")


def load(spark: SparkSession, path: str) -> Index:
    manifest = json.loads(spark.read.text(f"{path}/manifest").first()[0])
    t = {name: spark.read.parquet(f"{path}/{name}") for name in (*BY_ATTRIBUTE, *BY_PROJECT, "labels", "large", *GRAPH)}
    graph = ModelGraph(*(t[name] for name in GRAPH))
    return Index(graph, manifest["kind"], t["values"], t["points"], t["landmarks"], t["cells"], t["labels"], t["packed"], t["large"], t["neigh"], MdsParams(**manifest["mds"]), manifest["side"], manifest["slack"])


def from_rows(spark: SparkSession, vertices: list[tuple], edges: list[tuple]) -> tuple[DataFrame, DataFrame]:
    """A query set from rows (query_id, qv, name, type, data) and (query_id, src_qv, dst_qv, etype, is_link)."""
    return spark.createDataFrame(vertices, QUERIES), spark.createDataFrame(edges, QEDGES)


def from_fragments(graph: ModelGraph, count: int = 10, size: int = 3, seed: int = 0) -> tuple[DataFrame, DataFrame]:
    """Query sets cut from the repository itself: for each of `count` projects, taken by md5 of their id and the seed, one connected fragment.

    A fragment is a vertex of highest degree with its first neighbours, `size`
    vertices in all, and the edges among them; it is transformed as stored models are.
    """
    from pyspark.sql import Window as W

    enough = graph.vertices.groupBy("project_id").count().where(F.col("count") >= size)
    key = F.md5(F.concat("project_id", F.lit(f"|{seed}")).cast("binary"))
    picked = enough.orderBy(key, "project_id").limit(count)
    picked = written(picked.select("project_id", (F.row_number().over(W.orderBy(key, "project_id"))).cast("int").alias("query_id")), "picked")
    links = neigh.one_hop(graph.edges.join(F.broadcast(picked), "project_id", "left_semi"))
    degree = links.groupBy("project_id", "vertex_id").agg(F.count("*").alias("d"), F.array_sort(F.collect_list("nbr")).alias("nbrs"))
    centre = degree.withColumn("no", F.row_number().over(W.partitionBy("project_id").orderBy(F.desc("d"), "vertex_id"))).where("no = 1")
    chosen = centre.select("project_id", F.posexplode(F.concat(F.array("vertex_id"), F.slice("nbrs", 1, size - 1))).alias("qv", "vertex_id")).join(picked, "project_id")
    chosen = written(chosen, "fragments")
    verts = graph.vertices.join(F.broadcast(chosen), ["project_id", "vertex_id"]).select("query_id", "qv", *ATTRIBUTES)
    src = chosen.select("project_id", "query_id", F.col("vertex_id").alias("src"), F.col("qv").alias("src_qv"))
    dst = chosen.select("project_id", F.col("vertex_id").alias("dst"), F.col("qv").alias("dst_qv"))
    cut = graph.edges.join(F.broadcast(src), ["project_id", "src"]).join(F.broadcast(dst), ["project_id", "dst"]).select("query_id", "src_qv", "dst_qv", "etype", "is_link")
    return verts, cut


def fragments_of(repo: packing.Repository, count: int = 10, size: int = 3, seed: int = 0) -> tuple[DataFrame, DataFrame]:
    """from_fragments() of a repository: the first projects by md5 are built, and more of them until `count` are large enough."""
    spark = repo.rows.sparkSession
    every = repo.graph.models.select("project_id").distinct()
    n = 4 * count
    while True:
        key = F.md5(F.concat("project_id", F.lit(f"|{seed}")).cast("binary"))
        some = written(every.orderBy(key, "project_id").limit(n), "first")
        graph = kept(repo.of(some), "vertices", "edges")
        enough = graph.vertices.groupBy("project_id").count().where(F.col("count") >= size).count()
        if enough >= count or some.count() < n:
            return from_fragments(graph, count, size, seed)
        n *= 4


def query_values(queries: DataFrame) -> DataFrame:
    """(query_id, qv, attr, value_id, value): the attributes a query vertex has; a missing one skips its grid."""
    rows = dictionary.unpivot(queries, ["query_id", "qv"])
    return rows.select("query_id", "qv", "attr", dictionary.value_id(F.col("attr"), F.col("value")).alias("value_id"), "value")


def place_queries(index: Index, queries: DataFrame, reuse: bool = True) -> DataFrame:
    """Query points (query_id, qv, attr, p0...): one layout round against the landmarks, or the point the value has in the index."""
    asked = query_values(candidates.small(queries))
    values = asked.select("attr", "value_id", "value").distinct()
    known = index.points.join(F.broadcast(values.select("attr", "value_id")), ["attr", "value_id"], "left_semi") if reuse else None
    placed = mds.place(values, index.landmarks, metrics_of(index.kind), index.mds, known)
    renamed = placed.select("attr", "value_id", *[F.col(c).alias(f"p{i}") for i, c in enumerate(grid.coords(index.mds.dims))])
    return asked.join(renamed, ["attr", "value_id"]).drop("value", "value_id")


def grid_hits(index: Index, queries: DataFrame, radius: dict, slack: float | None = None, reuse: bool = True) -> DataFrame:
    """(query_id, qv, attr, value, layout_dist): values within the radius of a query point in the layout, grown by `slack` or by the index's own."""
    wide = {a: r * (1 + (index.slack[a] if slack is None else slack)) for a, r in radius.items()}
    hits = grid.within(place_queries(index, queries, reuse), index.cells, index.side, wide, index.mds.dims)
    return hits.join(index.values.select("attr", "value_id", "value"), ["attr", "value_id"]).select("query_id", "qv", "attr", "value", "layout_dist")


def grid_labels(index: Index, queries: DataFrame, p: SearchParams = SearchParams()) -> DataFrame:
    """(query_id, qv, label, dist): labels that the grid retrieves and real distances verify."""
    hits = grid_hits(index, queries, p.radius, p.slack, p.reuse)
    return candidates.verify_labels(hits, index.labels, queries, index.type_dist, p.radius, p.verify, p.norm, p.rank_weights)


def grid_candidates(index: Index, queries: DataFrame, p: SearchParams = SearchParams()) -> DataFrame:
    """grid_labels() fanned out to vertices."""
    return candidates.of_labels(grid_labels(index, queries, p), index.graph.vertices)


def expand_and_rank(cands: DataFrame, near: DataFrame, edges: DataFrame, queries: DataFrame, qedges: DataFrame, p: SearchParams) -> DataFrame:
    """Growth, completion, scores and ranks of verified candidates, by joins."""
    return subgraph.top(_joined(cands, near, edges, queries, qedges, p), p.k, p.dedupe)


def _joined(cands: DataFrame, near: DataFrame, edges: DataFrame, queries: DataFrame, qedges: DataFrame, p: SearchParams) -> DataFrame:
    cands = written(cands, "candidates")
    projects = cands.select("project_id").distinct()
    near = written(near.join(projects, "project_id", "left_semi"), "near")
    edges = written(edges.join(projects, "project_id", "left_semi"), "edges")
    patterns = expand.grow(cands, near, queries, p.order, p.update, p.injective, p.cap, p.max_patterns)
    patterns = written(expand.complete(patterns, near, p.rule), "patterns")
    return subgraph.score(patterns, cands, edges, queries, qedges, p.costs, p.directed, p.normalise)


def _ranked(matched: DataFrame, packed: DataFrame | packing.Repository, large: DataFrame, graph: ModelGraph, queries: DataFrame, qedges: DataFrame, p: SearchParams) -> DataFrame:
    """Packed projects by the project-local search, large ones by joins; both together are ranked."""
    matched = written(matched, "matched")
    found = (narrow.search if isinstance(packed, packing.Repository) else local.search)(packed, matched, queries, qedges, p)
    if not large.isEmpty():
        found = found.unionByName(_of_large(matched, large, graph, queries, qedges, p).select(*found.columns))
    return subgraph.top(found, p.k, dedupe=False)


def _of_large(matched: DataFrame, large: DataFrame, graph: ModelGraph, queries: DataFrame, qedges: DataFrame, p: SearchParams) -> DataFrame:
    """The best patterns of large projects, by joins."""
    vertices, edges = (t.join(large, "project_id", "left_semi") for t in (graph.vertices, graph.edges))
    near = neigh.build(edges, p.hops, p.reading)
    return subgraph.top(_joined(candidates.of_labels(matched, vertices), near, edges, queries, qedges, p), p.k, p.dedupe)


def kept(graph: ModelGraph, *tables: str) -> ModelGraph:
    """The graph with the named tables (all by default) written once, for plans that read them often."""
    names = tables or ("models", "segments", "vertices", "edges")
    return replace(graph, **{t: written(getattr(graph, t), t) for t in names})


def run_scan(graph: ModelGraph, kind: str, queries: DataFrame, qedges: DataFrame, p: SearchParams = SearchParams(), near: DataFrame | None = None) -> DataFrame:
    """The search without an index: the exact limit of the grid search.

    Given neighbourhood pairs in `near`, or with options that only the joins have
    (a beam, repeated vertices), everything goes by joins.
    """
    dist = type_distance(queries.sparkSession, kind)
    by_joins = near is not None or p.cap is not None or not p.injective
    graph = kept(graph, "vertices", "edges")
    labels = written(local.labels(graph.vertices), "labels")
    packed = None if by_joins else written(local.pack(graph.vertices, graph.edges), "packed")
    large = None if by_joins else written(local.large_projects(graph.vertices), "large")
    out = None
    for some, links in candidates.blocks(queries, qedges):
        matched = candidates.scan_labels(labels, some, dist, p.radius, p.verify, p.norm, p.rank_weights)
        if by_joins:
            near = near if near is not None else neigh.build(graph.edges, p.hops, p.reading)
            part = expand_and_rank(candidates.of_labels(matched, graph.vertices), near, graph.edges, some, links, p)
        else:
            part = _ranked(matched, packed, large, graph, some, links, p)
        out = part if out is None else out.unionByName(part)
    return out


def run_repository(repo: packing.Repository, kind: str, queries: DataFrame, qedges: DataFrame, p: SearchParams = SearchParams()) -> DataFrame:
    """run_scan() over the narrow rows of a repository, which several searches can share."""
    if p.cap is not None or not p.injective:
        return run_scan(repo.graph, kind, queries, qedges, p)
    dist, out = type_distance(queries.sparkSession, kind), None
    for some, links in candidates.blocks(queries, qedges):
        matched = candidates.scan_labels(repo.labels, some, dist, p.radius, p.verify, p.norm, p.rank_weights)
        part = _ranked(matched, repo, repo.large, repo.graph, some, links, p)
        out = part if out is None else out.unionByName(part)
    return out


def run_variants(repo: packing.Repository, kind: str, queries: DataFrame, qedges: DataFrame, variants: list[SearchParams]) -> DataFrame:
    """run_repository() with each of several options, in one pass over the rows; `variant` is an option's place in the list."""
    if any(p.cap is not None or not p.injective or p.k != variants[0].k for p in variants):
        raise ValueError("one pass takes options without a beam or repeated vertices, and one k")
    dist, out = type_distance(queries.sparkSession, kind), None
    for some, links in candidates.blocks(queries, qedges):
        matched: dict[str, DataFrame] = {}
        asked = []
        for p in variants:
            key = str((sorted(p.radius.items()), p.verify, p.norm, p.rank_weights))
            if key not in matched:
                matched[key] = written(candidates.scan_labels(repo.labels, some, dist, p.radius, p.verify, p.norm, p.rank_weights), "matched")
            asked.append((matched[key], p))
        found = narrow.searches(repo, asked, some, links)
        if not repo.large.isEmpty():
            for i, (labels, p) in enumerate(asked):
                rest = _of_large(labels, repo.large, repo.graph, some, links, p)
                found = found.unionByName(rest.select(F.lit(i).alias("variant"), *narrow.NAMES))
        part = subgraph.top(found, variants[0].k, dedupe=False, of=("variant", "query_id"))
        out = part if out is None else out.unionByName(part)
    return out


def run(index: Index, queries: DataFrame, qedges: DataFrame, p: SearchParams = SearchParams()) -> DataFrame:
    """The whole search over the grid: ranked (query_id, rank, project_id, pattern_key, slots, extra, counts, ged)."""
    out = None
    for some, links in candidates.blocks(queries, qedges):
        if p.cap is not None or not p.injective:
            part = expand_and_rank(grid_candidates(index, some, p), index.neigh, index.graph.edges, some, links, p)
        else:
            part = _ranked(grid_labels(index, some, p), index.repo or index.packed, index.large, index.graph, some, links, p)
        out = part if out is None else out.unionByName(part)
    return out


def advise(index: Index, queries: DataFrame, p: SearchParams = SearchParams()) -> dict:
    """Counts that decide between grid and scan: values, probes and the choice."""
    values = {r[0]: r[1] for r in index.values.groupBy("attr").count().collect()}
    probes = grid.counters(query_values(queries), index.side, p.radius, index.mds.dims)
    n_values, n_probes = sum(values.values()), sum(probes.values())
    return {"values": values, "probes": probes, "choice": "grid" if n_values > 4 * n_probes or n_values > 100_000 else "scan"}


def register_views(index: Index) -> None:
    """The index as temporary views: vertices, edges, points, cells, neigh, labels and dictionary."""
    for name, df in {"vertices": index.graph.vertices, "edges": index.graph.edges, "points": index.points, "cells": index.cells, "neigh": index.neigh, "labels": index.labels, "dictionary": index.values}.items():
        df.createOrReplaceTempView(name)


def empty_graph(spark: SparkSession) -> ModelGraph:
    from ..schema import MODELS, SEGMENTS, VERTICES

    return ModelGraph(*(spark.createDataFrame([], s) for s in (MODELS, SEGMENTS, VERTICES, EDGES)))


def counters(index: Index, queries: DataFrame, qedges: DataFrame, p: SearchParams = SearchParams()) -> DataFrame:
    """(query_id, stage, n): how much each stage of a search makes, from cells probed to edit operations of the ranked results."""
    placed = place_queries(index, queries, p.reuse)
    wide = {a: r * (1 + (index.slack[a] if p.slack is None else p.slack)) for a, r in p.radius.items()}
    hits = grid_hits(index, queries, p.radius, p.slack, p.reuse)
    matched = written(grid_labels(index, queries, p), "matched")
    found = _vertex_counts(index, matched)
    ranked = written(run(index, queries, qedges, p), "ranked")

    def stage(rows: DataFrame, name: str, n=None) -> DataFrame:
        return rows.groupBy("query_id").agg((F.count("*") if n is None else n).cast("long").alias("n")).select("query_id", F.lit(name).alias("stage"), "n")

    parts = [
        stage(grid.probes(placed, index.side, wide, index.mds.dims), "cells probed"), stage(hits, "values hit"), stage(matched, "labels verified"),
        stage(found, "vertices verified", F.sum("n")), stage(found, "projects with a candidate", F.count_distinct("project_id")), stage(ranked, "results"),
        *[stage(ranked, name, F.sum(c)) for name, c in (("vertices substituted", "vs"), ("vertices deleted", "vd"), ("vertices added", "vi"), ("edges substituted", "es"), ("edges deleted", "ed"), ("edges added", "ei"))],
    ]
    out = parts[0]
    for part in parts[1:]:
        out = out.unionByName(part)
    return out


def _vertex_counts(index: Index, matched: DataFrame) -> DataFrame:
    """(query_id, project_id, n): how often the labels of a query's vertices occur in each project that has any."""
    if index.repo:
        counts = narrow.occurrences(index.repo, matched)
        if counts is not None:
            if not index.large.isEmpty():
                rest = candidates.of_labels(matched, index.graph.vertices.join(index.large, "project_id", "left_semi"))
                counts = counts.unionByName(rest.groupBy("query_id", "project_id").agg(F.count("*").alias("n")))
            return counts
    return candidates.of_labels(matched, index.graph.vertices).groupBy("query_id", "project_id").agg(F.count("*").alias("n"))


def vertex_recall(index: Index, queries: DataFrame, p: SearchParams) -> DataFrame:
    """evaluation.candidate_recall() of the grid's candidates against those of a scan with p.verify; over a repository labels are compared and vertices counted."""
    from . import evaluation

    exact = candidates.scan_labels(index.labels, queries, index.type_dist, p.radius, p.verify, p.norm, p.rank_weights)
    found = grid_labels(index, queries, p)
    counts = narrow.counted(index.repo, {"n_exact": written(exact, "exact"), "n_found": written(found, "found")}) if index.repo and index.large.isEmpty() else None
    if counts is None:
        return evaluation.candidate_recall(candidates.of_labels(found, index.graph.vertices), candidates.of_labels(exact, index.graph.vertices))
    out = counts.groupBy("query_id", "qv").agg(F.sum("n_exact").alias("n_exact"), F.sum("n_found").alias("n_found"), F.sum("every").alias("n_both"))
    return evaluation.with_shares(out)


def serve(index: Index, queries: DataFrame, qedges: DataFrame, p: SearchParams = SearchParams()) -> None:
    """The SQL surface: register_views(), and for a query set the views graph_candidates and graph_search, evaluated when they are read."""
    register_views(index)
    grid_candidates(index, queries, p).createOrReplaceTempView("graph_candidates")
    run(index, queries, qedges, p).createOrReplaceTempView("graph_search")
