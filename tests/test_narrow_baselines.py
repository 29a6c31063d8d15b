"""Best-first search and patterns over narrow rows, against the joins."""

import pytest
from pyspark.sql import functions as F

from sketchsearch import workloads
from sketchsearch.builders import commerce, packed
from sketchsearch.functions import metamodel
from sketchsearch.operators import baselines, candidates, expand, narrow, neigh, subgraph
from sketchsearch.plans import experiments, search
from sketchsearch.schema import SearchParams


def rows(df):
    return sorted(map(tuple, df.collect()), key=str)


@pytest.fixture(scope="module")
def graph(spark, sf):
    return search.kept(commerce.graph(spark, sf), "vertices", "edges")


@pytest.mark.parametrize("most", [1024, 45])
def test_patterns(spark, sf, graph, monkeypatch, most):
    """Those of joins, with projects too large for a row among them."""
    monkeypatch.setattr(packed, "MAX_VERTICES", most)
    queries, _ = experiments.query_set(spark)
    cands = candidates.scan(graph.vertices, queries, search.type_distance(spark, "commerce"), SearchParams().radius, "all").cache()
    grown = subgraph.keyed(expand.grow(cands, neigh.build(graph.edges).cache(), queries)).select("query_id", "project_id", "pattern_key")
    assert rows(workloads.QUERIES["x_patterns_replace"](spark, sf)) == rows(grown)


@pytest.mark.parametrize("options", [{"k": 1}, {"ranked": 20, "k": 20}, {"unit": "segment", "bound": "zero", "ranked": 20, "k": 20}], ids=str)
def test_best_first(spark, sf, graph, monkeypatch, options):
    monkeypatch.setattr(packed, "MAX_VERTICES", 90)
    queries, qedges = experiments.query_set(spark)
    repo = packed.repository(spark, sf, keep=False)
    assert not repo.large.isEmpty()
    got = narrow.astar(repo, search.type_distance(spark, "commerce"), queries, qedges, SearchParams().radius, **options)
    want = baselines.astar(graph.vertices, graph.edges, queries, qedges, metamodel.distances("commerce"), SearchParams().radius, **options)
    if "ranked" in options:
        columns = ["query_id", "rank", "unit_id", F.array_join("slots", ",", "-"), F.round("cost", 9)]
        got, want = (baselines.rank_assignments(df, 20).select(*columns) for df in (got, want))
    else:
        got, want = (df.select("query_id", "unit_id", F.round("cost", 9)) for df in (got, want))
    assert rows(got) == rows(want)


@pytest.mark.parametrize("name", ["b_astar", "b_astar_top", "b_astar_segment", "x_patterns_keep", "x_patterns_replace"])
def test_no_graph_is_built(spark, sf, monkeypatch, name):
    """Texts of all vertices and edges went through joins, several times the input."""
    monkeypatch.setattr(workloads, "_full", lambda *a: pytest.fail("the whole graph is read"))
    workloads.QUERIES[name](spark, sf)
