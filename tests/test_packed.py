"""Projects packed from narrow rows, and what is made of them, against the joins."""

import pytest
from pyspark.sql import functions as F

from sketchsearch import workloads
from sketchsearch.builders import commerce, packed
from sketchsearch.functions import metamodel
from sketchsearch.sources import table
from sketchsearch.operators import local, neigh


def shown(projects):
    out = {}
    for r in projects.collect():
        edges = sorted((r.vertex_ids[a], r.vertex_ids[b], r.etypes[k], li) for a, b, k, li in zip(r.src, r.dst, r.kind, r.link, strict=True))
        out[r.project_id] = sorted(zip(r.vertex_ids, r.labels, strict=True)), edges
    return out


def test_packed_projects_are_those_of_the_joins(spark, sf):
    g = commerce.graph(spark, sf)
    got = packed.packed(spark, sf)
    assert got.large.isEmpty()
    assert shown(got.projects) == shown(local.pack(g.vertices, g.edges))


def odd(spark, sf, path):
    """The tables with an account without nation, a repeated line, a line of no part, and lines of null date and number."""
    for t in ("orders", "part", "supplier", "nation", "region"):
        spark.read.parquet(f"{sf}/{t}.parquet").write.parquet(f"{path}/{t}.parquet")
    c = spark.read.parquet(f"{sf}/customer.parquet")
    c.withColumn("c_nationkey", F.when(F.col("c_custkey") % 3 == 0, -1).otherwise(F.col("c_nationkey")).cast("int")).write.parquet(f"{path}/customer.parquet")
    rows = spark.read.parquet(f"{sf}/lineitem.parquet")
    none = F.col("l_orderkey") % 5 == 0
    rows = rows.withColumn("l_shipdate", F.when(~none, F.col("l_shipdate"))).withColumn("l_linenumber", F.when(F.col("l_orderkey") % 7 != 0, F.col("l_linenumber")))
    rows = rows.withColumn("l_partkey", F.when(F.col("l_orderkey") % 11 == 0, -5).otherwise(F.col("l_partkey")))
    rows.unionByName(rows.where("l_orderkey % 4 = 0")).write.parquet(f"{path}/lineitem.parquet")
    return str(path)


@pytest.mark.parametrize("most", [1024, 45])
def test_neighbourhoods_of_packed_projects(spark, sf, tmp_path, monkeypatch, most):
    """All as by joins, with projects too large to pack among them where few vertices are allowed."""
    path = odd(spark, sf, tmp_path)
    edges = commerce.graph(spark, path).edges
    monkeypatch.setattr(packed, "MAX_VERTICES", most)
    assert packed.whole(spark, path).large.isEmpty() == (most == 1024)
    near = neigh.build(edges)
    want = {
        "n_one_hop": neigh.one_hop(edges), "n_two_hop_both": workloads._hop_counts(near), "n_two_hop_chain": workloads._hop_counts(neigh.build(edges, reading="chain")),
        "n_lists": neigh.lists(near).withColumn("nbrs", F.array_join("nbrs", "|")),
    }
    for name, df in want.items():
        got = workloads.QUERIES[name](spark, path)
        assert got.dtypes == df.dtypes and sorted(map(tuple, got.collect())) == sorted(map(tuple, df.collect())), name


def test_lines_are_dealt_out_once(spark, sf):
    """Neighbourhoods read lineitem in one branch, not in one for each kind of edge."""
    for name in ("n_one_hop", "n_two_hop_both", "n_two_hop_chain", "n_lists"):
        plan = workloads.QUERIES[name](spark, sf)._jdf.queryExecution().optimizedPlan().toString()
        assert plan.count("l_suppkey#") and plan.count("Relation [l_orderkey#") == 1, name


@pytest.mark.parametrize("name", ["t_closure", "t_type_distance"])
def test_type_trees_are_read_from_orders(spark, sf, name):
    """The tree that the recursive query makes of a table, against the driver's closure and DuckDB."""
    import duckdb

    pairs = sorted(map(tuple, metamodel.of_orders(table(spark, sf, "orders")).collect()), key=str)
    assert len(pairs) > 10 and ("Purchase", None) in pairs
    got = sorted(map(tuple, workloads.QUERIES[name](spark, sf).collect()), key=str)
    if name == "t_closure":
        assert got == sorted(((t, p, d, ">".join(path)) for t, p, d, path in metamodel.closure(pairs)), key=str)
    con = duckdb.connect()
    con.execute(f"CREATE VIEW orders AS SELECT * FROM '{sf}/orders.parquet'")
    assert got == sorted(con.execute(workloads.SQL[name]).fetchall(), key=str)
