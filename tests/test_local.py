"""The project-local search against the joins, edge matching by hand, and searches in the default matching mode."""

import itertools
import random

import pytest
from pyspark.sql import functions as F

from sketchsearch.builders import commerce
from sketchsearch.operators import candidates, local, neigh, subgraph
from sketchsearch.plans import experiments, search
from sketchsearch.schema import EDGES, QEDGES, QUERIES, VERTICES, ModelGraph, SearchParams
from sketchsearch.sources import written

KINDS = ["A", "B", "C", "D"]


def random_graph(spark, seed, projects=4, n=14, m=30):
    rng = random.Random(seed)
    verts = [(f"P{p}", f"P{p}s", f"P{p}v{i}", rng.choice(["red rod", "red bolt", "blue ring", "old rod"]), rng.choice(KINDS), rng.choice(["x", "y", None])) for p in range(projects) for i in range(n)]
    edges = {(f"P{p}", f"P{p}v{rng.randrange(n)}", f"P{p}v{rng.randrange(n)}", *rng.choice([("contains", False), ("uses", True), ("next", True), ("see", True)])) for p in range(projects) for _ in range(m)}
    empty = spark.createDataFrame([], "project_id string")
    return ModelGraph(empty, empty, spark.createDataFrame(verts, VERTICES), spark.createDataFrame(sorted(edges), EDGES))


@pytest.fixture(scope="module")
def made(spark):
    types = {(a, b): (0.0 if a == b else 0.3 if {a, b} == {"A", "B"} else 1.0) for a in KINDS for b in KINDS}
    dist = spark.createDataFrame([(a, b, d) for (a, b), d in types.items()], "type_a string, type_b string, dist double")
    queries = spark.createDataFrame([(1, 0, "red rod", "A", "x"), (1, 1, "blue ring", "B", None), (1, 2, "old rod", "C", "y"), (2, 0, "red bolt", "D", None), (2, 3, "red rod", "A", "x"), (3, 0, "old rod", "B", "y")], QUERIES)
    qedges = spark.createDataFrame([(1, 0, 1, "uses", True), (1, 0, 1, "see", True), (1, 1, 0, "next", True), (1, 1, 2, "contains", False), (2, 3, 0, "see", True), (2, 3, 0, "next", True), (3, 0, 0, "uses", True)], QEDGES)
    return random_graph(spark, 5), dist, queries, qedges


VARIANTS = [{}, {"verify": "all"}, {"update": "keep"}, {"order": "fewest"}, {"rule": "all"}, {"rule": "suffix", "k": 40}, {"rule": "none", "costs": "count"}, {"costs": "structural", "k": 7}, {"directed": False}, {"normalise": True}, {"hops": 1}, {"hops": 3, "dedupe": False}, {"reading": "chain"}, {"rank_weights": {"type": 2.0}}]


@pytest.mark.parametrize("options", VARIANTS, ids=lambda o: ",".join(map(str, o)) or "default")
def test_local_equals_joins(spark, made, options):
    graph, dist, queries, qedges = made
    p = SearchParams(**options)
    matched = candidates.scan_labels(local.labels(graph.vertices), queries, dist, p.radius, p.verify, weights=p.rank_weights)
    want = search.expand_and_rank(candidates.of_labels(matched, graph.vertices), neigh.build(graph.edges, p.hops, p.reading), graph.edges, queries, qedges, p)
    got = subgraph.top(local.search(local.pack(graph.vertices, graph.edges), matched, queries, qedges, p), p.k, dedupe=False)

    def rows(df):
        return {(r["query_id"], r["rank"]): (r["project_id"], r["pattern_key"], tuple(s for s in r["slots"] if s), tuple(r["extra"]), *[r[c] for c in subgraph.COUNTS], round(r["ged"], 8)) for r in df.collect()}

    assert rows(got) == rows(want)


def test_many_labels_go_by_join(spark, made, monkeypatch):
    graph, dist, queries, qedges = made
    p = SearchParams(k=20)
    matched = candidates.scan_labels(local.labels(graph.vertices), queries, dist, p.radius).cache()
    packed = local.pack(graph.vertices, graph.edges)
    first = subgraph.top(local.search(packed, matched, queries, qedges, p), 20, False).select("query_id", "rank", "pattern_key").collect()
    monkeypatch.setattr(local, "BROADCAST_PAIRS", 1)
    again = subgraph.top(local.search(packed, matched, queries, qedges, p), 20, False).select("query_id", "rank", "pattern_key").collect()
    assert sorted(first) == sorted(again)


def test_large_projects_go_by_joins(spark, made, monkeypatch):
    graph, dist, queries, qedges = made
    p = SearchParams(k=30)
    matched = written(candidates.scan_labels(local.labels(graph.vertices), queries, dist, p.radius), "m")
    no_large = spark.createDataFrame([], "project_id string")
    whole = search._ranked(matched, local.pack(graph.vertices, graph.edges), no_large, graph, queries, qedges, p)
    one = spark.createDataFrame([("P1",)], "project_id string")
    parts = search._ranked(matched, local.pack(graph.vertices.where("project_id != 'P1'"), graph.edges.where("project_id != 'P1'")), one, graph, queries, qedges, p)
    key = ["query_id", "rank", "project_id", "pattern_key"]
    assert sorted(whole.select(*key).collect()) == sorted(parts.select(*key).collect())
    monkeypatch.setattr(local, "MAX_VERTICES", 3)
    assert local.pack(graph.vertices, graph.edges).count() == 0 and local.large_projects(graph.vertices).count() == 4


def largest_matching(mine, theirs):
    """Edges matched at most, and of those with equal types at most, by trying all ways."""
    best = (0, 0)
    theirs = theirs + [None] * len(mine)
    for way in set(itertools.permutations(theirs, len(mine))):
        ok = [(q, e) for q, e in zip(mine, way) if e is not None and (q[0] == e[0] or (q[1] and e[1]))]
        best = max(best, (len(ok), sum(q[0] == e[0] for q, e in ok)))
    return best


def test_parallel_edges_match_as_often_as_they_can(spark):
    """Query edges A, B against project edges A, C, all links, match twice; and every other small case."""
    kinds = [("a", True), ("b", True), ("c", True), ("n", False)]
    cases = [([("a", True), ("b", True)], [("a", True), ("c", True)])]
    rng = random.Random(1)
    cases += [(rng.sample(kinds, rng.randint(1, 3)), rng.sample(kinds, rng.randint(0, 3))) for _ in range(40)]
    queries = spark.createDataFrame([(i, v, f"{i}-{v}", "T", None) for i in range(len(cases)) for v in (0, 1)], QUERIES)
    qedges = spark.createDataFrame([(i, 0, 1, t, li) for i, (mine, _) in enumerate(cases) for t, li in mine], QEDGES)
    edges = spark.createDataFrame([(f"P{i}", "u", "v", t, li) for i, (_, theirs) in enumerate(cases) for t, li in theirs], EDGES)
    none = F.expr("cast(array() as array<string>)")
    patterns = spark.createDataFrame([(i, f"P{i}", ["u", "v"]) for i in range(len(cases))], "query_id int, project_id string, slots array<string>").withColumn("extra", none)
    got = {r["query_id"]: (r["es"], r["es"] - r["crossed"]) for r in subgraph.matched_edges(patterns, subgraph.induce(patterns, edges), queries, qedges).collect()}
    assert got.get(0) == (2, 1)
    assert all(got.get(i, (0, 0)) == largest_matching(mine, theirs) for i, (mine, theirs) in enumerate(cases))


def test_default_mode_on_a_whole_repository(spark, sf):
    """One attribute suffices: no refusal, and the same as the joins on some projects."""
    graph = commerce.graph(spark, sf, projects=3)
    queries, qedges = experiments.query_set(spark)
    p = SearchParams()
    quick = search.run_scan(graph, "commerce", queries, qedges, p)
    slow = search.run_scan(graph, "commerce", queries, qedges, p, near=neigh.build(graph.edges))
    key = ["query_id", "rank", "project_id", "pattern_key", "vi", "es", "ei"]
    a, b = (df.select(*key, F.round("ged", 8).alias("ged")).collect() for df in (quick, slow))
    assert len(a) > 500 and sorted(a) == sorted(b)
    assert search.run_scan(commerce.graph(spark, sf), "commerce", queries, qedges, p).groupBy("query_id").count().where("count = 150").count() == 10


def test_blocks_of_queries(spark, made, monkeypatch):
    graph, dist, queries, qedges = made
    monkeypatch.setattr(candidates, "MAX_QUERY_VERTICES", 3)
    found = [sorted({r[0] for r in q.select("query_id").collect()}) for q, _ in candidates.blocks(queries, qedges)]
    assert found == [[1], [2, 3]]
