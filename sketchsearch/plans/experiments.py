"""The experiments: threshold sweep, curves, best queries, vocabulary, runtime, tuning, pruning, ablations."""

from __future__ import annotations

import time
from dataclasses import replace
from itertools import product

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import sketches
from ..builders import commerce, packed, web
from ..functions import metamodel
from ..operators import baselines, candidates, mds
from ..schema import SETTINGS, MdsParams, ModelGraph, SearchParams
from ..sources import table, write
from . import evaluation, search


def radius(setting: tuple) -> dict:
    return dict(zip(("name", "type", "data"), setting, strict=True))


def query_set(spark: SparkSession) -> tuple[DataFrame, DataFrame]:
    return search.from_rows(spark, sketches.VERTICES, sketches.EDGES)


def threshold_sweep(spark: SparkSession, graph: ModelGraph, mode: str = "any") -> DataFrame:
    """(setting, query_id, qv, n): verified vertices under each of the four settings, on the scan path."""
    queries, _ = query_set(spark)
    dist = search.type_distance(spark, "commerce")
    counted = graph.vertices.groupBy("name", "type", "data").agg(F.count("*").alias("n")).select("n", F.col("name").alias("t_name"), F.col("type").alias("t_type"), F.col("data").alias("t_data"))
    pairs = candidates.scan_pairs(graph.vertices, queries, dist)
    same = F.col("name").eqNullSafe(F.col("t_name")) & (F.col("type") == F.col("t_type")) & F.col("data").eqNullSafe(F.col("t_data"))
    rows = pairs.join(counted, same)
    out = None
    for i, s in enumerate(SETTINGS):
        part = rows.where(candidates.passes(radius(s), mode)).groupBy("query_id", "qv").agg(F.sum("n").alias("n")).select(F.lit(i).alias("setting"), "query_id", "qv", "n")
        out = part if out is None else out.unionByName(part)
    return out


def grid_sweep(spark: SparkSession, graph: ModelGraph, kind: str, queries: DataFrame, params: MdsParams, mode: str = "any") -> DataFrame:
    """(setting, query_id, qv, n): the same counts through the grid, one index for all settings."""
    index, out = search.build(graph, kind, params), None
    for i, s in enumerate(SETTINGS):
        matched = search.grid_labels(index, queries, SearchParams(radius=radius(s), verify=mode))
        part = matched.join(index.labels.select("label", "n"), "label").groupBy("query_id", "qv").agg(F.sum("n").alias("n")).select(F.lit(i).alias("setting"), "query_id", "qv", "n")
        out = part if out is None else out.unionByName(part)
    return out


def curve_of(spark: SparkSession, graph: ModelGraph, ranked: DataFrame, merged: DataFrame, pool: str = "segments") -> DataFrame:
    flagged = evaluation.of_patterns(ranked, graph.vertices, merged)
    return evaluation.pr_curve(flagged, graph.vertices, merged, pool)


def eleven_point(spark: SparkSession, sf_dir: str, projects: int | None = None, baseline: bool = True, kind: str = "commerce") -> DataFrame:
    """(run, level, precision): 11-point curves of the four settings and of the best-first baseline, judged by rules, not people.

    kind: commerce with its query set, or web with ten fragments cut from its pages.
    """
    graph = search.kept(commerce.graph(spark, sf_dir, projects=projects) if kind == "commerce" else web.graph(spark, sf_dir))
    queries, qedges = query_set(spark) if kind == "commerce" else search.from_fragments(graph, 10, 3)
    queries, qedges = search.written(queries, "queries"), search.written(qedges, "qedges")
    merged = search.written(evaluation.merge(evaluation.judges(graph.vertices, graph.edges, queries, qedges)), "merged")
    out = None
    for s in SETTINGS:
        ranked = search.run_scan(graph, kind, queries, qedges, SearchParams(radius=radius(s)))
        part = evaluation.eleven_point(curve_of(spark, graph, ranked, merged), queries).select(F.lit(str(s)).alias("run"), "level", "precision")
        out = part if out is None else out.unionByName(part)
    if baseline:
        found = baselines.astar(graph.vertices, graph.edges, queries, qedges, metamodel.distances(kind), radius(SETTINGS[1]))
        ranked = baselines.rank_assignments(found).select("query_id", F.col("unit_id").alias("project_id"), F.array_join("slots", ",", "-").alias("pattern_key"), "slots", F.expr("cast(array() as array<string>)").alias("extra"), "rank")
        part = evaluation.eleven_point(curve_of(spark, graph, ranked, merged), queries).select(F.lit("best-first").alias("run"), "level", "precision")
        out = out.unionByName(part)
    return out


def runtime(spark: SparkSession, sf_dir: str, shares=(0.05, 0.1, 0.25, 0.5, 1.0), runs: int = 3, k: int = 150, params: MdsParams = MdsParams(iters=60, landmarks=300), mode: str = "any") -> list[dict]:
    """Mean seconds of the indexed search and of best-first search over the query set, by share of the projects indexed.

    Both take a vertex for similar if one attribute is; index building is timed apart.
    With more than one run, the first of each is a warm-up and discarded.
    """
    queries, qedges = query_set(spark)
    types, out = metamodel.distances("commerce"), []
    p = SearchParams(verify=mode, k=k)
    for share in shares:
        graph = search.kept(commerce.graph(spark, sf_dir, share=None if share >= 1 else share))
        began = time.time()
        index = search.build(graph, "commerce", params)
        built = time.time() - began
        ours, theirs = [], []
        for _ in range(runs + (runs > 1)):
            began = time.time()
            write(search.run(index, queries, qedges, p))
            ours.append(time.time() - began)
            began = time.time()
            write(baselines.rank_assignments(baselines.astar(graph.vertices, graph.edges, queries, qedges, types, p.radius, k=k), k))
            theirs.append(time.time() - began)
        ours, theirs = ours[-runs:], theirs[-runs:]
        out.append({"share": share, "vertices": graph.vertices.count(), "build_s": built, "indexed_s": sum(ours) / runs, "best_first_s": sum(theirs) / runs})
    return out


def speedup(rows: list[dict]) -> dict:
    """Ratio of mean seconds, for each index size and the mean of the ratios."""
    ratios = {r["vertices"]: r["best_first_s"] / r["indexed_s"] for r in rows}
    return {"by_vertices": ratios, "mean": sum(ratios.values()) / max(1, len(ratios))}


def part_names(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The dictionary of part names, as an attribute of its own."""
    from ..operators import dictionary

    rows = table(spark, sf_dir, "part").where("p_name is not null").groupBy(F.col("p_name").alias("value")).agg(F.count("*").alias("n"))
    return rows.select(F.lit("name").alias("attr"), dictionary.value_id(F.lit("name"), F.col("value")).alias("value_id"), "value", "n")


def mds_tuning(spark: SparkSession, sf_dir: str, iters=(20, 60, 120), random=(5, 10), dims=(2, 3)) -> DataFrame:
    """(iters, random, dims, stress, seconds) of layouts of the part names, one task for each setting."""
    values = part_names(spark, sf_dir)
    marks = mds.landmarks(values, 400)
    pairs = search.written(mds.matrix(marks, {"name": mds.string_metric()}), "matrix")
    settings = spark.createDataFrame([(i, r, d) for i, r, d in product(iters, random, dims)], "iters int, random int, dims int")

    def run(key, pdf):
        import numpy as np
        import pandas as pd

        p = MdsParams(iters=int(key[0]), random=int(key[1]), dims=int(key[2]))
        ids = np.sort(pdf["a"].unique())
        target = np.zeros((len(ids), len(ids)))
        target[np.searchsorted(ids, pdf["a"]), np.searchsorted(ids, pdf["b"])] = pdf["dist"]
        began = time.time()
        pos = mds.spring_layout(target, p)
        return pd.DataFrame([(p.iters, p.random, p.dims, mds.stress(target, pos), time.time() - began)], columns=["iters", "random", "dims", "stress", "seconds"])

    # the matrix is bounded by the landmarks, and so is its product with the grid of settings
    return settings.crossJoin(pairs).groupBy("iters", "random", "dims").applyInPandas(run, "iters int, random int, dims int, stress double, seconds double")


def best_layout(tuned: DataFrame) -> DataFrame:
    """The setting of least stress."""
    return tuned.orderBy("stress", "iters", "random", "dims").limit(1)


def ablation(spark: SparkSession, sf_dir: str, projects: int | None = None) -> DataFrame:
    """(variant, query_id, results, best, total): the effect of each option on the ranked lists of the scan path."""
    repo = packed.repository(spark, sf_dir) if projects is None else None
    graph = None if repo else search.kept(commerce.graph(spark, sf_dir, projects=projects))
    queries, qedges = query_set(spark)
    base = SearchParams(verify="all")
    variants = {"default": base, "hops 1": replace(base, hops=1), "hops 3": replace(base, hops=3), "chain": replace(base, reading="chain"), "keep": replace(base, update="keep"), "fewest": replace(base, order="fewest")}
    variants |= {f"rule {r}": replace(base, rule=r) for r in ("all", "suffix", "none")} | {f"costs {c}": replace(base, costs=c) for c in ("count", "structural")} | {"any": replace(base, verify="any")}
    if repo:
        ranked = search.run_variants(repo, "commerce", queries, qedges, list(variants.values()))
        return _summed(ranked, F.get(F.array(*[F.lit(name) for name in variants]), F.col("variant")))
    out = None
    for name, p in variants.items():
        part = _summed(search.run_scan(graph, "commerce", queries, qedges, p), F.lit(name))
        out = part if out is None else out.unionByName(part)
    return out


def _summed(ranked: DataFrame, variant) -> DataFrame:
    return ranked.groupBy(variant.alias("variant"), "query_id").agg(F.count("*").alias("results"), F.round(F.min("ged"), 6).alias("best"), F.round(F.sum("ged"), 4).alias("total"))


def known_item(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(item_id, doc_id): documents that hold an item's text, the independent truth of known-item search.

    A document holds an item only if it holds the item's second to fourth words between
    blanks, so an inverted index over word triples proposes pairs and whole texts confirm
    them. Items of fewer than five words are tried on every document.
    """
    items = table(spark, sf_dir, "benchmark").where("text is not null").select("item_id", F.col("text").alias("item"), F.split("text", " ").alias("w"))
    docs = table(spark, sf_dir, "documents").where("text is not null").select("doc_id", "text")

    def triple(w, i):
        return F.xxhash64(F.get(w, i), F.get(w, i + 1), F.get(w, i + 2))

    long = items.where(F.size("w") >= 5).select("item_id", "item", triple(F.col("w"), F.lit(1)).alias("g"))
    words = docs.select("doc_id", F.split("text", " ").alias("w")).where(F.size("w") >= 3)
    grams = words.select("doc_id", F.explode(F.array_distinct(F.transform(F.sequence(F.lit(0), F.size("w") - 3), lambda i: triple(F.col("w"), i)))).alias("g"))
    met = grams.join(long, "g").join(docs, "doc_id").where(F.contains("text", "item")).select("item_id", "doc_id")
    short = items.where(F.size("w") < 5).select("item_id", "item")
    return met.unionByName(docs.join(short, F.contains("text", "item")).select("item_id", "doc_id"))
