"""Searches and judges over narrow rows against the joins, and best-first search that stops at the ranks that count."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from sketchsearch import workloads
from sketchsearch.builders import commerce, packed
from sketchsearch.functions import metamodel
from sketchsearch.operators import baselines, narrow, neigh
from sketchsearch.plans import evaluation, experiments, search
from sketchsearch.schema import SearchParams
from tests.test_packed import odd


def rows(df):
    return sorted(map(tuple, df.collect()), key=str)


@pytest.mark.parametrize("most", [1024, 45])
def test_search_and_judges(spark, sf, tmp_path, monkeypatch, most):
    """As by joins, on odd tables, with projects too large to pack among them where few rows are allowed."""
    path = odd(spark, sf, tmp_path)
    spark.read.parquet(f"{path}/lineitem.parquet").distinct().write.parquet(f"{path}/once.parquet")
    whole = commerce.table
    monkeypatch.setattr(commerce, "table", lambda s, d, n: whole(s, d, "once" if n == "lineitem" else n))
    monkeypatch.setattr(packed, "table", commerce.table)
    monkeypatch.setattr(packed, "MAX_VERTICES", most)
    graph = search.kept(commerce.graph(spark, path), "vertices", "edges")
    repo = packed.repository(spark, path)
    assert repo.large.isEmpty() == (most == 1024)
    queries, qedges = experiments.query_set(spark)
    p = SearchParams(verify="all")
    assert rows(workloads._shown(search.run_repository(repo, "commerce", queries, qedges, p))) == rows(workloads._shown(search.run_scan(graph, "commerce", queries, qedges, p, near=neigh.build(graph.edges))))
    got = narrow.judged(repo, queries, qedges).select("segment_id", F.inline("scores")).select("query_id", "segment_id", "judge", "score")
    judged = evaluation.judges(graph.vertices, graph.edges, queries, qedges)
    assert rows(got) == rows(judged)
    assert rows(workloads._relevance(narrow.judged(repo, queries, qedges)).select("query_id", "segment_id", "relevance")) == rows(evaluation.merge(judged))


@pytest.mark.parametrize("name", ["s_search_scan_any", "s_search_fragments", "a_judges", "a_relevance"])
def test_lines_are_read_once_and_no_graph_is_written(spark, sf, monkeypatch, name):
    """The graph's vertices and edges were written whole, some four times the input."""
    monkeypatch.setattr(search, "kept", lambda graph, *tables, kept=search.kept: kept(graph, *tables) if graph.vertices.select("project_id").distinct().count() < 100 else pytest.fail("a whole graph is written"))
    workloads.QUERIES[name](spark, sf)


def test_best_first_stops_at_the_ranks_that_count(spark, sf):
    graph = search.kept(commerce.graph(spark, sf, projects=40), "vertices", "edges")
    queries, qedges = experiments.query_set(spark)
    for options in ({}, {"unit": "segment", "bound": "zero"}):
        find = lambda **more: baselines.astar(graph.vertices, graph.edges, queries, qedges, metamodel.distances("commerce"), SearchParams().radius, 20, **options, **more)  # noqa: E731, B023
        every, some = find().cache(), find(ranked=20).cache()
        columns = ["query_id", "rank", "unit_id", F.array_join("slots", ",", "-"), F.round("cost", 9)]
        assert rows(baselines.rank_assignments(some, 20).select(*columns)) == rows(baselines.rank_assignments(every, 20).select(*columns))
        assert some.count() < every.count()


def test_ids_of_chosen_vertices(spark, sf):
    """Ids are made for any choice of vertices, and are those of packed()."""
    import pyarrow as pa

    b = packed.Projects(pa.Table.from_batches(packed.repository(spark, sf).rows.toArrow().to_batches()).combine_chunks().to_batches()[0])
    every = b.packed().column("vertex_ids").flatten()
    pick = np.random.default_rng(3).permutation(len(b.project))[:50]
    assert b.ids(pick).to_pylist() == every.take(pa.array(pick)).to_pylist()
