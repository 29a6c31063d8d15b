"""Narrow rows by exchanges of blocks: the same rows as in one plan, for less on disk."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from sketchsearch.builders import blocks, packed
from sketchsearch.operators import narrow
from sketchsearch.plans import evaluation, experiments, search
from tests.test_packed import odd

MOST = np.iinfo(np.int64).max


@pytest.mark.parametrize("n", [1, 7, 5000])
def test_blocks_come_back(n):
    rng = np.random.default_rng(n)
    wide = rng.integers(-MOST - 1, MOST, n)
    columns = [np.sort(wide), wide, wide[rng.integers(0, min(n, 9), n)], np.full(n, -3), rng.integers(0, 300, n), np.sort(wide)[::-1]]
    for got, want in zip(blocks.decoded(blocks.encoded(columns)), columns, strict=True):
        assert got.dtype == np.int64 and (got == want).all()
    columns = [rng.permutation(np.array([MOST, -MOST - 1] * n)), np.zeros(2 * n, dtype=np.int64)]
    columns[0].sort()
    assert (blocks.decoded(blocks.encoded(columns))[0] == columns[0]).all()


def shown(rows):
    """Rows with what has no order in one."""
    lines = F.sort_array(F.arrays_zip("okey", "number", "day", "part", "supp", "line", "product", "vendor"))
    return sorted(map(str, rows.select("cust", F.sort_array("accounts"), "orders", "order_labels", lines.alias("lines")).collect()))


@pytest.mark.parametrize("rows, most", [(400_000, 1024), (700, 1024), (700, 45)])
def test_rows_are_those_of_one_plan(spark, sf, tmp_path, monkeypatch, rows, most):
    """Also with many blocks and buckets, orders that occur twice, customers twice, no dates, and projects left out."""
    path = odd(spark, sf, tmp_path)
    for name, some in (("orders", "o_orderkey % 6 = 0"), ("customer", "c_custkey % 10 = 0")):
        df = spark.read.parquet(f"{path}/{name}.parquet")
        if name == "orders":
            df = df.withColumn("o_orderdate", F.when(F.col("o_orderkey") % 9 != 0, F.col("o_orderdate")))
        df.unionByName(df.where(some)).write.parquet(f"{path}/more-{name}.parquet")
    read = packed.table
    monkeypatch.setattr(packed, "table", lambda s, d, n: read(s, d, f"more-{n}" if n in ("orders", "customer") else n))
    monkeypatch.setattr(packed, "MAX_VERTICES", most)
    monkeypatch.setattr(blocks, "BUCKET_ROWS", rows)
    got, want = packed.repository(spark, path), packed.repository(spark, path, keep=False)
    assert got.rows.dtypes == want.rows.dtypes
    assert shown(got.rows) == shown(want.rows) and got.rows.count() > 20
    assert sorted(got.large.collect()) == sorted(want.large.collect()) and got.large.isEmpty() == (most == 1024)


def test_lines_take_few_bytes(spark, sf):
    """A line with its labels took some twenty bytes in each exchange."""
    _, _, keys, part, supplier, _ = packed._tables(spark, sf.replace("0.001", "0.01"))
    lines = packed._fields(keys, part, supplier).select("okey", "part", "supp", "number", "day", "line", "product", "vendor").coalesce(1)
    assert blocks.dealt(lines, 1, 12, ("number", "day")).agg(F.sum(F.length("block"))).first()[0] < 12 * lines.count()


def test_shuffle_files_go_before_the_search(spark, sf):
    """Rows for one reader were part of its plan, and their shuffle files stayed while it ran."""
    plan = packed.repository(spark, sf).rows._jdf.queryExecution().optimizedPlan().toString()
    assert "Join" not in plan and "Repartition" not in plan


@pytest.mark.parametrize("most", [1024, 45])
def test_judges_a_score_a_row(spark, sf, monkeypatch, most):
    """Scores and relevance of all segments, those of projects left to joins among them, as by joins."""
    monkeypatch.setattr(packed, "MAX_VERTICES", most)
    repo, (queries, qedges) = packed.repository(spark, sf), experiments.query_set(spark)
    graph = search.kept(repo.graph, "vertices", "edges")
    want = evaluation.judges(graph.vertices, graph.edges, queries, qedges)
    rows = lambda df: sorted(map(tuple, df.collect()))
    got = narrow.judges(repo, queries, qedges)
    assert got.columns == want.columns and rows(got) == rows(want)
    got = narrow.relevance(repo, queries, qedges)
    assert got.dtypes == evaluation.merge(want).dtypes and rows(got) == rows(evaluation.merge(want))
