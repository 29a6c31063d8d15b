"""Neighbourhood index: for each vertex the vertices within two hops, as normalised pairs."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def one_hop(edges: DataFrame) -> DataFrame:
    """(project_id, vertex_id, nbr), both ways, once each, no vertex its own neighbour."""
    there = edges.select("project_id", F.col("src").alias("vertex_id"), F.col("dst").alias("nbr"))
    back = edges.select("project_id", F.col("dst").alias("vertex_id"), F.col("src").alias("nbr"))
    return there.unionByName(back).where("vertex_id != nbr").distinct()


def build(edges: DataFrame, hops: int = 2, reading: str = "both", hub_cap: int | None = None) -> DataFrame:
    """(project_id, vertex_id, nbr, hops): neighbours within `hops` steps, with the least number of steps.

    both: edges count both ways, so siblings are neighbours; chain: only steps down
    and only steps up. hub_cap leaves out middle vertices of a higher degree; what
    that loses is for the caller to report (hubs()).
    """
    if reading == "chain":
        down = edges.select("project_id", F.col("src").alias("vertex_id"), F.col("dst").alias("nbr")).where("vertex_id != nbr").distinct()
        reached = _reach(down, hops, hub_cap)
        up = reached.select("project_id", F.col("nbr").alias("vertex_id"), F.col("vertex_id").alias("nbr"), "hops")
        return reached.unionByName(up).groupBy("project_id", "vertex_id", "nbr").agg(F.min("hops").alias("hops"))
    if reading != "both":
        raise ValueError("reading must be both or chain")
    return _reach(one_hop(edges), hops, hub_cap)


def _reach(steps: DataFrame, hops: int, hub_cap: int | None) -> DataFrame:
    found = steps.withColumn("hops", F.lit(1))
    through = steps
    if hub_cap is not None:
        small = steps.groupBy("project_id", "vertex_id").count().where(F.col("count") <= hub_cap).select("project_id", "vertex_id")
        through = steps.join(small, ["project_id", "vertex_id"], "left_semi")
    onward = through.select("project_id", F.col("vertex_id").alias("nbr"), F.col("nbr").alias("next"))
    last = found
    for hop in range(2, hops + 1):
        last = last.join(onward, ["project_id", "nbr"]).where("vertex_id != next")
        last = last.select("project_id", "vertex_id", F.col("next").alias("nbr"), F.lit(hop).alias("hops"))
        found = found.unionByName(last)
    return found.groupBy("project_id", "vertex_id", "nbr").agg(F.min("hops").alias("hops"))


def hubs(edges: DataFrame, top: int = 20) -> DataFrame:
    """The vertices of highest degree, for choosing a hub_cap."""
    return one_hop(edges).groupBy("project_id", "vertex_id").agg(F.count("*").alias("degree")).orderBy(F.desc("degree"), "project_id", "vertex_id").limit(top)


def lists(neigh: DataFrame) -> DataFrame:
    """(project_id, vertex_id, nbrs): the index as sorted arrays."""
    return neigh.groupBy("project_id", "vertex_id").agg(F.array_sort(F.collect_set("nbr")).alias("nbrs"))


# ---------------------------------------------- the same of packed projects (local.PACKED), without an exchange

STEPS = 4_000_000  # two-step walks looked at together


def packed_one_hop(projects: DataFrame) -> DataFrame:
    """one_hop() of packed projects."""
    n = F.size("vertex_ids").cast("long")
    ways = F.zip_with("src", "dst", lambda a, b: F.when(a != b, F.array(a * n + b, b * n + a)).otherwise(F.expr("cast(array() as array<bigint>)")))
    pair = F.transform(F.array_distinct(F.flatten(ways)), lambda c: F.struct(F.get("vertex_ids", ((c - c % n) / n).cast("int")).alias("vertex_id"), F.get("vertex_ids", (c % n).cast("int")).alias("nbr")))
    return projects.select("project_id", F.inline(pair))


def packed_counts(projects: DataFrame, reading: str = "both") -> DataFrame:
    """(project_id, hops, n, vertices): pairs of build() by hops, and how many vertices have one."""

    def counted(ids: pa.Array, project: np.ndarray, one: np.ndarray, two: np.ndarray, n: int, _) -> pa.RecordBatch:
        at, hops, pairs, verts = [], [], [], []
        for hop, code in ((1, one), (2, two)):
            u = code // n
            by = np.bincount(project[u], minlength=len(ids))
            has = np.flatnonzero(by)
            at.append(has)
            hops.append(np.full(len(has), hop))
            pairs.append(by[has])
            verts.append(np.bincount(project[u[np.concatenate(([True], u[1:] != u[:-1]))]] if len(u) else u, minlength=len(ids))[has])
        at, hops, pairs, verts = (np.concatenate(x).astype(np.int64) for x in (at, hops, pairs, verts))
        return pa.RecordBatch.from_arrays([ids.take(pa.array(at)), pa.array(hops), pa.array(pairs), pa.array(verts)], names=["project_id", "hops", "n", "vertices"])

    return projects.select("project_id", "vertex_ids", "src", "dst").mapInArrow(_walked(reading, counted), "project_id string, hops long, n long, vertices long")


def packed_lists(projects: DataFrame, reading: str = "both") -> DataFrame:
    """lists() of packed projects, joined by |."""

    def listed(ids: pa.Array, project: np.ndarray, one: np.ndarray, two: np.ndarray, n: int, names: pa.Array) -> pa.RecordBatch:
        order = pc.sort_indices(pa.table({"project": project, "name": names}), [("project", "ascending"), ("name", "ascending")]).to_numpy().astype(np.int64)
        rank = np.empty(n, dtype=np.int64)
        rank[order] = np.arange(n)
        code = np.concatenate([one, two])
        code = np.sort(code // n * n + rank[code % n])
        u = code // n
        own = np.flatnonzero(np.concatenate(([True], u[1:] != u[:-1]))) if len(u) else np.zeros(0, dtype=np.int64)
        lists = pa.ListArray.from_arrays(pa.array(np.append(own, len(u)), pa.int32()), names.take(pa.array(order[code % n])))
        return pa.RecordBatch.from_arrays([ids.take(pa.array(project[u[own]])), names.take(pa.array(u[own])), pc.binary_join(lists, "|")], names=["project_id", "vertex_id", "nbrs"])

    return projects.select("project_id", "vertex_ids", "src", "dst").mapInArrow(_walked(reading, listed), "project_id string, vertex_id string, nbrs string")


def _walked(reading: str, then):
    """A function for mapInArrow: then(project ids, project of each vertex, pairs at one hop, pairs at two, vertices, vertex ids); a pair u, v is u * vertices + v."""
    if reading not in ("both", "chain"):
        raise ValueError("reading must be both or chain")

    def walked(batch: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        names, ends = batch.column("vertex_ids"), [batch.column(c) for c in ("src", "dst")]
        sizes = np.diff(names.offsets.to_numpy())
        n, first = int(sizes.sum()), np.cumsum(sizes) - sizes
        shift = np.repeat(first, np.diff(ends[0].offsets.to_numpy()))
        src, dst = (e.flatten().to_numpy().astype(np.int64) + shift for e in ends)
        u, v = (np.concatenate([src, dst]), np.concatenate([dst, src])) if reading == "both" else (src, dst)
        one = np.unique((u * n + v)[u != v])
        u, v = one // n, one % n
        start = np.searchsorted(u, np.arange(n + 1))
        many = np.diff(start)[v]
        total = int(many.sum())
        if total > STEPS and batch.num_rows > 1:
            half = batch.num_rows // 2
            yield from walked(batch.slice(0, half))
            yield from walked(batch.slice(half))
            return
        at = np.repeat(start[v] - (np.cumsum(many) - many), many) + np.arange(total)
        far, near = v[at], np.repeat(u, many)
        two = (near * n + far)[near != far]
        if reading == "chain":
            one, two = (np.concatenate([x, x % n * n + x // n]) for x in (one, two))
        code = np.sort(np.concatenate([one * 2, two * 2 + 1]))  # the least number of hops of a pair comes first
        code = code[np.concatenate(([True], code[1:] >> 1 != code[:-1] >> 1))] if len(code) else code
        one, two = code[code & 1 == 0] >> 1, code[code & 1 == 1] >> 1
        yield then(batch.column("project_id"), np.repeat(np.arange(batch.num_rows), sizes), one, two, n, names.flatten())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, 1000):
                yield from walked(batch.slice(at, 1000))

    return run
