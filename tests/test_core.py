"""Distances, metamodels, neighbourhoods, growth, completion and edit counts on hand-made graphs."""

import pytest
from pyspark.sql import functions as F

from sketchsearch.functions import distance, metamodel
from sketchsearch.operators import baselines, candidates, expand, grid, mds, neigh, subgraph
from sketchsearch.schema import EDGES, METAMODEL, QEDGES, QUERIES, VERTICES, MdsParams

TREE7 = [("R", None), ("A", "R"), ("B", "R"), ("a1", "A"), ("a2", "A"), ("b1", "B"), ("deep", "b1")]


def edges_of(spark, *rows):
    return spark.createDataFrame([("P", a, b, t, link) for a, b, t, link in rows], EDGES)


def test_edit_norms(spark):
    rows = spark.createDataFrame([("red", "red"), ("", ""), ("red", "rod"), ("a", ""), (None, "a"), ("Ab", "aB")], "a string, b string")
    got = rows.select(*[distance.edit(F.col("a"), F.col("b"), n).alias(n) for n in distance.NORMS], distance.edit(F.col("a"), F.col("b"), fold=True).alias("fold")).collect()
    assert [got[i]["max"] for i in range(6)] == [0, 0, pytest.approx(1 / 3), 1, None, 1]
    assert got[2]["sum"] == pytest.approx(1 / 6) and got[2]["metric"] == pytest.approx(2 / 7) and got[2]["raw"] == 1
    assert got[5]["fold"] == 0


def test_edit_within_agrees(spark):
    words = ["red", "rod", "", "redder", "blue ring", "old rod"]
    pairs = spark.createDataFrame([(a, b) for a in words for b in words], "a string, b string")
    for norm, limit in (("max", 0.4), ("raw", 2), ("sum", 0.2)):
        off = pairs.where(distance.edit_within(F.col("a"), F.col("b"), limit, norm) != (distance.edit(F.col("a"), F.col("b"), norm) <= limit))
        assert off.count() == 0


def test_tree7(spark):
    meta = spark.createDataFrame(metamodel.closure(TREE7), METAMODEL)
    d = {(r[0], r[1]): r[2] for r in metamodel.type_distance(meta).collect()}
    assert d["deep", "a1"] == 1.0 and d["a1", "a2"] == pytest.approx(2 / 5) and d["R", "R"] == 0 and d["deep", "b1"] == pytest.approx(1 / 5)
    assert all(d[a, b] == d[b, a] for a, b in d)
    with pytest.raises(ValueError):
        metamodel.closure([("x", "y"), ("y", "x")])


def test_closure_sql_equals_python(spark):
    got = {(r["type"], r["parent"], r["depth"], tuple(r["path"])) for r in metamodel.closure_sql(spark, "web").collect()}
    assert got == {(t, p, d, tuple(x)) for t, p, d, x in metamodel.closure(metamodel.TREES["web"])}


def test_two_hop(spark):
    edges = edges_of(spark, ("a", "b", "c", False), ("b", "c", "c", False), ("c", "d", "c", False), ("h", "b", "c", False), ("a", "a", "self", True))
    both = {(r["vertex_id"], r["nbr"]): r["hops"] for r in neigh.build(edges).collect()}
    assert both["a", "b"] == 1 and both["a", "c"] == 2 and ("a", "d") not in both and both["a", "h"] == 2 and ("a", "a") not in both
    assert all((b, a) in both for a, b in both)
    chain = {(r["vertex_id"], r["nbr"]) for r in neigh.build(edges, reading="chain").collect()}
    assert chain < set(both) and ("a", "h") not in chain and ("a", "c") in chain
    one = {(r["vertex_id"], r["nbr"]) for r in neigh.build(edges, hops=1).collect()}
    three = {(r["vertex_id"], r["nbr"]) for r in neigh.build(edges, hops=3).collect()}
    assert one < set(both) < three and ("a", "d") in three
    capped = {(r["vertex_id"], r["nbr"]) for r in neigh.build(edges, hub_cap=2).collect()}
    assert one <= capped < set(both)


@pytest.fixture(scope="module")
def tiny(spark):
    """A sketch P -contains-> I -uses-> T and a project with one exact copy and one lone item."""
    verts = [("P", "s", "p1", "top", "Page", None), ("P", "s", "i1", "red rod", "Item", "rod"), ("P", None, "t1", "red rod", "Target", "rod"), ("P", "s", "i2", "red rod", "Item", "rod"), ("P", "s", "x", "other", "Box", None)]
    edges = edges_of(spark, ("p1", "i1", "contains", False), ("i1", "t1", "uses", True), ("p1", "x", "contains", False), ("x", "i1", "contains", False))
    queries = spark.createDataFrame([(1, 0, "top", "Page", None), (1, 1, "red rod", "Item", "rod"), (1, 2, "red rod", "Target", "rod")], QUERIES)
    qedges = spark.createDataFrame([(1, 0, 1, "contains", False), (1, 1, 2, "uses", True)], QEDGES)
    kinds = ["Page", "Item", "Target", "Box"]
    types = spark.createDataFrame([(a, b, 0.0 if a == b else 1.0) for a in kinds for b in kinds], "type_a string, type_b string, dist double")
    return spark.createDataFrame(verts, VERTICES), edges, queries, qedges, types


R = {"name": 0.4, "type": 0.4, "data": 0.4}


def test_growth_and_scores(tiny):
    verts, edges, queries, qedges, types = tiny
    cands = candidates.scan(verts, queries, types, R, "all")
    assert {(r["qv"], r["vertex_id"]) for r in cands.collect()} == {(0, "p1"), (1, "i1"), (1, "i2"), (2, "t1")}
    near = neigh.build(edges)
    grown = {tuple(r["slots"]) for r in expand.grow(cands, near, queries).collect()}
    assert grown == {("p1", "i1", "t1"), (None, "i1", "t1"), (None, "i2", None), (None, None, "t1")}
    kept = {tuple(r["slots"]) for r in expand.grow(cands, near, queries, update="keep").collect()}
    assert grown < kept
    assert {tuple(r["slots"]) for r in expand.grow_kernel(cands, near, queries).collect()} == grown
    fewest = {tuple(r["slots"]) for r in expand.grow(cands, near, queries, order="fewest").collect()}
    assert ("p1", "i1", "t1") in fewest
    patterns = expand.grow(cands, near, queries)
    assert {tuple(r["slots"]) for r in expand.maximal(patterns).collect()} == {("p1", "i1", "t1"), (None, "i2", None)}
    done = {tuple(r["slots"]): r["extra"] for r in expand.complete(patterns, near).collect()}
    assert done["p1", "i1", "t1"] == ["x"] and done[None, "i2", None] == []
    by_rule = {rule: {(tuple(r["slots"]), x) for r in expand.complete(patterns, near, rule).collect() if sum(v is not None for v in r["slots"]) > 1 for x in r["extra"]} for rule in ("none", "all", "pairwise", "suffix")}
    assert by_rule["none"] == set() and by_rule["all"] <= by_rule["pairwise"] <= by_rule["suffix"]
    whole = {r["pattern_key"]: r for r in subgraph.score(expand.complete(patterns, near), cands, edges, queries, qedges).collect()}
    full = whole["p1,i1,t1"]
    assert [full[c] for c in subgraph.COUNTS] == [3, 0, 1, 2, 0, 2] and full["ged"] == 3.0
    for r in whole.values():
        assert r["vs"] + r["vd"] == 3 and r["es"] + r["ed"] == 2
    exact = {r["pattern_key"]: r["ged"] for r in subgraph.score(expand.complete(patterns, near, "none"), cands, edges, queries, qedges).collect()}
    assert exact["p1,i1,t1"] == 0.0
    ranked = subgraph.top(subgraph.score(expand.complete(patterns, near, "none"), cands, edges, queries, qedges)).orderBy("rank").collect()
    assert ranked[0]["pattern_key"] == "p1,i1,t1"
    with pytest.raises(ValueError):
        expand.grow(cands, near, queries, max_patterns=1)


def test_modes_nest(tiny):
    verts, _, queries, _, types = tiny
    of = {m: {(r["qv"], r["vertex_id"]) for r in candidates.scan(verts, queries, types, R, m).collect()} for m in candidates.MODES}
    assert of["all"] <= of["retrieved"] <= of["any"]


def test_no_candidates(tiny, spark):
    verts, edges, _, _, types = tiny
    queries, qedges = spark.createDataFrame([(1, 0, "zzzzzz", "None", None)], QUERIES), spark.createDataFrame([], QEDGES)
    cands = candidates.scan(verts, queries, types, R)
    assert expand.grow(cands, neigh.build(edges), queries).count() == 0


def test_best_first_equals_enumeration():
    types = {("I", "I"): 0.0, ("T", "T"): 0.0, ("I", "T"): 0.3, ("T", "I"): 0.3}
    sketch = baselines.Sketch([(0, "red rod", "I", None), (1, "red rod", "T", None), (2, "blue", "I", None)], [(0, 1, "uses", True), (0, 2, "contains", False)], types, R)
    verts = [("v1", ("red rod", "I", None)), ("v2", ("red rod", "T", None)), ("v3", ("blue", "I", None)), ("v4", ("red bod", "I", None))]
    edges = {("v1", "v2"): {"ships": True}, ("v1", "v3"): {"contains": False}}
    every = baselines.enumerate_assignments(sketch, verts, edges)
    for bound in ("label", "zero"):
        found, _, cut = baselines.best_first(sketch, verts, edges, 10_000, bound)
        assert not cut and sorted((round(c, 9), str(s)) for s, c in found) == sorted((round(c, 9), str(s)) for s, c in every)
        assert [c for _, c in found] == sorted(c for _, c in found)
    assert baselines.best_first(sketch, verts, edges, 5, budget=1)[2]


@pytest.mark.parametrize("radius", [0.3, 0.5, 1.0])
def test_grid_is_exact(spark, radius):
    rows = [("v", i, ((i * 37) % 19) / 7 - 1.2, ((i * 53) % 23) / 9 - 1.0) for i in range(120)] + [("v", 500, 0.5, 0.5), ("v", 501, -0.5, 0.0)]
    points = spark.createDataFrame(rows, "attr string, value_id long, c0 double, c1 double")
    asked = spark.createDataFrame([("v", 1, 0.0, 0.0), ("v", 2, -0.5, 0.5)], "attr string, id long, p0 double, p1 double")
    for side in (0.25, 0.5, 2.0):
        got = {(r["id"], r["value_id"]) for r in grid.within(asked, grid.build(points, side, 2), side, radius, 2).collect()}
        want = {(i, v) for _, i, x, y in [("v", 1, 0.0, 0.0), ("v", 2, -0.5, 0.5)] for _, v, a, b in rows if ((x - a) ** 2 + (y - b) ** 2) ** 0.5 <= radius}
        assert got == want


def test_layout_on_an_exact_metric(spark):
    import numpy as np

    x = np.array([[0, 0], [0, 1], [1, 0], [1, 1], [0.5, 0.5], [0.2, 0.8]])
    target = np.sqrt(((x[:, None] - x[None, :]) ** 2).sum(-1))
    p = MdsParams(dims=3, iters=300, tol=0)
    pos = mds.spring_layout(target, p)
    assert mds.stress(target, pos) < 0.05 and np.array_equal(pos, mds.spring_layout(target, p))
    assert mds.stress(target, mds.classical(target, 2)) < 1e-6
    assert mds.stress(target, pos) < mds.stress(target, mds.spring_layout(target, MdsParams(dims=3, iters=1)))


def test_placement_reuses_points(spark):
    values = spark.createDataFrame([("name", i, w) for i, w in enumerate(["red rod", "red bolt", "old rod", "blue ring", "cold ring"])], "attr string, value_id long, value string")
    metric = {"name": mds.string_metric()}
    points, marks = mds.layout(values, metric, MdsParams(iters=30, landmarks=4))
    again = {r["value_id"]: r for r in mds.place(values, marks, metric, MdsParams(), points).collect()}
    assert all(abs(again[r["value_id"]]["c0"] - r["c0"]) < 1e-12 for r in points.collect()) and len(again) == 5
    moved = mds.frame(values, metric, MdsParams(iters=2)).collect()
    assert len(moved) == 5 and mds.stress_of(points, values, metric, 3).first()["pairs"] == 10
