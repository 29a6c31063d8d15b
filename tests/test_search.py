"""Builders, whole searches, measures, streams and plans on the smallest tables."""

import itertools
import numbers

import pandas as pd
import pytest
from pyspark.sql import functions as F

from sketchsearch import streaming
from sketchsearch.builders import BUILDERS, commerce
from sketchsearch.operators import candidates
from sketchsearch.plans import evaluation, experiments, search
from sketchsearch.schema import MdsParams, SearchParams

FAST = MdsParams(iters=20, landmarks=80)


@pytest.mark.parametrize("kind", sorted(BUILDERS))
def test_builders_are_sound(spark, sf, kind):
    g = BUILDERS[kind].graph(spark, sf)
    v = g.vertices.select("project_id", "vertex_id")
    assert v.count() == v.distinct().count() > 0
    for end in ("src", "dst"):
        assert g.edges.join(v, (g.edges["project_id"] == v["project_id"]) & (g.edges[end] == v["vertex_id"]), "left_anti").count() == 0
    assert g.vertices.join(g.models, "project_id", "left_anti").count() == 0
    assert g.vertices.where("segment_id is not null").join(g.segments, "segment_id", "left_anti").count() == 0


@pytest.fixture(scope="module")
def index(spark, sf):
    return search.build(commerce.graph(spark, sf, projects=6), "commerce", FAST)


def test_grid_within_scan(spark, index):
    queries, _ = experiments.query_set(spark)
    key = ["query_id", "qv", "project_id", "vertex_id"]
    for mode in ("any", "all"):
        found = search.grid_candidates(index, queries, SearchParams(verify=mode, slack=0.5)).select(*key)
        exact = candidates.scan(index.graph.vertices, queries, index.type_dist, SearchParams().radius, mode).select(*key)
        assert found.exceptAll(exact).count() == 0
        recall = evaluation.candidate_recall(found, exact)
        assert recall.where("precision < 1").count() == 0


def test_search_and_round_trip(spark, index, tmp_path):
    queries, qedges = experiments.query_set(spark)
    p = SearchParams(verify="all", rule="none")
    ranked = search.run(index, queries, qedges, p)
    first = {(r["query_id"], r["rank"], r["pattern_key"], round(r["ged"], 6)) for r in ranked.collect()}
    search.save(index, str(tmp_path))
    again = search.run(search.load(spark, str(tmp_path)), queries, qedges, p)
    assert first == {(r["query_id"], r["rank"], r["pattern_key"], round(r["ged"], 6)) for r in again.collect()} and first


def test_grid_plan_has_no_cartesian(spark, index):
    queries, _ = experiments.query_set(spark)
    plan = search.grid_hits(index, queries, SearchParams().radius)._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in plan and "BroadcastHashJoin" in plan


def test_planted_fragment_is_found(spark, index):
    queries, qedges = search.from_fragments(index.graph, 2, 3)
    ranked = search.run_scan(index.graph, "commerce", queries, qedges, SearchParams(verify="all", rule="none"))
    assert {r["query_id"]: round(r["ged"], 9) for r in ranked.where("rank = 1").collect()} == {1: 0.0, 2: 0.0}


def test_append_places_new_projects(spark, sf, index):
    more = commerce.graph(spark, sf, projects=8)
    fresh = more.models.join(index.graph.models, "project_id", "left_anti").select("project_id")
    part = type(more)(*(getattr(more, t).join(F.broadcast(fresh), "project_id", "left_semi").select(getattr(more, t).columns) for t in ("models", "segments", "vertices", "edges")))
    grown = search.append(index, part)
    assert grown.graph.models.count() == 8 and grown.points.count() >= index.points.count()
    assert search.advise(grown, experiments.query_set(spark)[0])["choice"] in ("grid", "scan")


def test_judges(spark):
    rows = [(1, f"s{i}", j, s) for i, t in enumerate(itertools.product((0, 1, 3), repeat=3)) for j, s in enumerate(t)]
    got = {r["segment_id"]: r["relevance"] for r in evaluation.merge(spark.createDataFrame(rows, "query_id int, segment_id string, judge int, score int")).collect()}
    for i, t in enumerate(itertools.product((0, 1, 3), repeat=3)):
        assert got[f"s{i}"] == round(sum(t) / 3)


def test_curves(spark):
    relevant = [True, False, True, True, False, False, True, False, False, False]
    flagged = spark.createDataFrame([(1, i + 1, x) for i, x in enumerate(relevant)], "query_id int, rank int, relevant boolean")
    queries = spark.createDataFrame([(1,), (2,)], "query_id int")
    curve = evaluation.pr_curve(flagged)
    got = {r["rank"]: (round(r["precision"], 6), r["found"], r["total"]) for r in curve.collect()}
    assert got[1] == (1.0, 1, 4) and got[4] == (0.75, 3, 4) and got[10] == (0.4, 4, 4)
    loose = {(r["query_id"], r["level"]): r["precision"] for r in evaluation.interpolated(curve, queries).collect()}
    strict = {(r["query_id"], r["level"]): r["precision"] for r in evaluation.interpolated(curve, queries, strict=True).collect()}
    assert loose[1, 0] == 1.0 and loose[1, 10] == pytest.approx(4 / 7) and strict[1, 10] == 0 and loose[2, 5] == 0
    assert all(strict[k] <= loose[k] for k in loose) and all(loose[1, i] >= loose[1, i + 1] for i in range(10))
    mean = {r["level"]: r["precision"] for r in evaluation.eleven_point(curve, queries).collect()}
    assert mean[0] == 0.5
    assert evaluation.eleven_point(curve, queries, empty="drop").where("level = 0").first()["precision"] == 1.0


def test_streams_equal_batch(spark, sf, tmp_path):
    path = f"{sf}/events.parquet"
    out = streaming.run(streaming.tumbling(streaming.events(spark, path)), "complete")
    batch = spark.read.parquet(path).withColumn("ts", F.col("ts").cast("timestamp")).groupBy(F.window("ts", "1 day").alias("w"), "event_type").agg(F.count("*").alias("n"))
    assert {(r["w"]["start"], r["event_type"], r["n"]) for r in out.collect()} == {(r["w"]["start"], r["event_type"], r["n"]) for r in batch.collect()}
    closed = streaming.run(streaming.open_sessions(streaming.events(spark, path)))
    assert closed.where("last_us < first_us or n < 1").count() == 0
    # a restart goes on where it ended: nothing new, nothing twice
    state, rows = str(tmp_path / "state"), str(tmp_path / "rows")
    one = streaming.run(streaming.distinct_events(streaming.events(spark, path)).select("event_id"), "append", state, rows).count()
    assert streaming.run(streaming.distinct_events(streaming.events(spark, path)).select("event_id"), "append", state, rows).count() == one == spark.read.parquet(path).count()


def test_queries_equal_sql(spark, sf):
    """A spread of named queries against their SQL; all of them are compared by the driver."""
    import os

    import duckdb

    from sketchsearch import workloads

    con = duckdb.connect()
    for f in os.listdir(sf):
        con.sql(f"CREATE VIEW {f.removesuffix('.parquet')} AS SELECT * FROM read_parquet('{sf}/{f}')")

    def cell(x):
        if pd.isna(x):
            return None
        return round(float(x), 6) if isinstance(x, numbers.Number) else str(x)

    def cells(df):
        return sorted([tuple(map(cell, r)) for r in df[sorted(df.columns)].astype(object).itertuples(index=False)], key=repr)

    for name in ("g_models", "g_edges", "t_type_distance", "d_edit_pairs_04", "n_degree_top", "k_scan_name", "k_verified_all", "k_pivot_grid", "b_keyword", "o_asof", "o_range_join", "o_agg_rollup"):
        assert cells(workloads.QUERIES[name](spark, sf).toPandas()) == cells(con.sql(workloads.SQL[name]).df()), name
