"""Recall by attribute, stage counters, SQL views, streams against batches, and searches cut at a budget."""

import pytest
from pyspark.sql import functions as F

from sketchsearch import streaming, workloads
from sketchsearch.builders import commerce
from sketchsearch.functions import metamodel
from sketchsearch.operators import baselines, local
from sketchsearch.plans import experiments, search
from sketchsearch.schema import MdsParams, SearchParams

FAST = MdsParams(iters=40, landmarks=40)  # fewer landmarks than names, so that names are placed


@pytest.fixture(scope="module")
def index(spark, sf):
    return search.build(commerce.graph(spark, sf, projects=5), "commerce", FAST)


def test_recall_by_attribute(spark, index):
    """With the calibrated slack every attribute keeps nine in ten, whether query values have a point or are placed anew, with many landmarks or few."""
    from sketchsearch.plans import evaluation

    queries, _ = experiments.query_set(spark)
    exact = search.written(workloads._exact_hits(index, queries), "exact")
    for ix, least in ((index, 0.9), (search.build(index.graph, "commerce", MdsParams(iters=60, landmarks=300)), 0.9)):
        for reuse in (True, False):
            got = {r["attr"]: r["recall"] for r in evaluation.attribute_recall(search.grid_hits(ix, queries, SearchParams().radius, None, reuse), exact).collect()}
            assert set(got) == {"name", "type", "data"} and min(got.values()) >= least
    assert index.slack["name"] > 0 and search.build(index.graph, "commerce", FAST, recall=0).slack["name"] == 0


def test_counters_and_views(spark, index):
    queries, qedges = experiments.query_set(spark)
    p = SearchParams(verify="all")
    n = {(r["query_id"], r["stage"]): r["n"] for r in search.counters(index, queries, qedges, p).collect()}
    assert n[1, "vertices verified"] >= n[1, "labels verified"] > 0 and n[1, "results"] <= 150
    assert n[1, "vertices substituted"] + n[1, "vertices deleted"] == 3 * n[1, "results"]
    search.serve(index, queries, qedges, p)
    assert spark.sql("SELECT count(*) FROM graph_search WHERE query_id = 1 AND rank <= 10").first()[0] == 10
    assert spark.sql("SELECT count(*) FROM graph_candidates JOIN vertices USING (project_id, vertex_id)").first()[0] > 0


def test_search_plan_has_no_exchange_before_ranking(spark, index):
    queries, qedges = experiments.query_set(spark)
    p = SearchParams(verify="all")
    found = local.search(index.packed, search.written(search.grid_labels(index, queries, p), "m"), queries, qedges, p)
    plan = found._jdf.queryExecution().executedPlan().toString()
    assert "MapInPandas" in plan and "Exchange" not in plan and "Cartesian" not in plan


def test_budget_is_flagged(spark, index):
    queries, qedges = experiments.query_set(spark)
    types = metamodel.distances("commerce")
    cut = baselines.astar(index.graph.vertices, index.graph.edges, queries, qedges, types, SearchParams().radius, k=5, budget=0)
    assert cut.where("cut and slots is null").count() == 50 and baselines.rank_assignments(cut).count() == 0
    whole = baselines.astar(index.graph.vertices, index.graph.edges, queries, qedges, types, SearchParams().radius, k=5)
    assert whole.where("cut").count() == 0


def test_stream_of_sketches_is_the_batch(spark, sf, index):
    queries, qedges = experiments.query_set(spark)
    p, schema = SearchParams(verify="all", rule="none"), "query_id int, rank int, project_id string, ged double"

    def find(batch):
        return search.run(index, batch, qedges.join(batch.select("query_id").distinct(), "query_id", "left_semi"), p).select("query_id", "rank", "project_id", "ged")

    got = streaming.searched(spark, queries, find, schema).select("query_id", "rank", "project_id", F.round("ged", 8)).collect()
    assert sorted(got) == sorted(search.run(index, queries, qedges, p).select("query_id", "rank", "project_id", F.round("ged", 8)).collect())


def test_late_rows_are_counted(spark, sf):
    rows = spark.read.parquet(f"{sf}/events.parquet")
    last = rows.agg(F.max("ts")).first()[0]
    near = F.col("ts") >= F.lit(last).cast("timestamp_ntz") - F.expr("INTERVAL 3 DAYS")
    n_near, n = rows.where(near).count(), rows.count()
    got = streaming.late_rows(spark, rows.where(near), rows.where(~near)).first()
    assert (got["kept"], got["dropped"]) == (n_near, n - n_near)
