"""Match expansion: verified vertices grow into patterns inside one project.

A pattern is an array of slots, one for each query vertex in order, null where
unmatched. Growth goes over the query vertices from left to right, by joins on
(query, project, neighbour) that a partitioning by project serves; the number of
rounds is the size of the largest sketch.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..sources import written
from .candidates import small

KEY = ["query_id", "project_id"]


def ordered(cands: DataFrame, queries: DataFrame, order: str = "given") -> DataFrame:
    """Positions of query vertices: (query_id, qv, pos). given: by qv; fewest: by number of candidates, then qv."""
    if order == "given":
        return queries.select("query_id", "qv", (F.row_number().over(W.partitionBy("query_id").orderBy("qv")) - 1).alias("pos"))
    if order != "fewest":
        raise ValueError("order must be given or fewest")
    counts = cands.groupBy("query_id", "qv").agg(F.count("*").alias("n"))
    rows = queries.select("query_id", "qv").join(counts, ["query_id", "qv"], "left").withColumn("n", F.coalesce("n", F.lit(0)))
    return rows.select("query_id", "qv", (F.row_number().over(W.partitionBy("query_id").orderBy("n", "qv")) - 1).alias("pos"))


def pattern_bound(cands: DataFrame) -> float:
    """Upper bound of the number of patterns: over projects, the product over query vertices of one more than their candidates."""
    n = cands.groupBy("query_id", "project_id", "qv").agg(F.count("*").alias("n"))
    each = n.groupBy("query_id", "project_id").agg(F.exp(F.sum(F.log(F.col("n") + 1.0))).alias("p"))
    return float(each.agg(F.sum("p")).first()[0] or 0)


def _put(at: int, vertex):
    """A function that sets slot `at` of a pattern."""

    def put(slot, i):
        return F.when(i == at, vertex).otherwise(slot)

    return put


def _slots(size: int, at: int, vertex) -> F.Column:
    return F.array(*[vertex if i == at else F.lit(None).cast("string") for i in range(size)])


def grow(cands: DataFrame, neigh: DataFrame, queries: DataFrame, order: str = "given", update: str = "replace", injective: bool = True, cap: int | None = None, max_patterns: float | None = None) -> DataFrame:
    """(query_id, project_id, slots): patterns of verified vertices.

    A candidate of a later query vertex joins a pattern if it lies in the same project
    and within the neighbourhood of some slot. replace: an extended pattern gives way
    to its extensions; keep: it stays as well. cap keeps, after each round, the
    patterns of a (query, project) with most slots, a beam that is off by default;
    a caller may have a bound above max_patterns refused.
    """
    if update not in ("replace", "keep"):
        raise ValueError("update must be replace or keep")
    if max_patterns is not None and cap is None and (bound := pattern_bound(cands)) > max_patterns:
        raise ValueError(f"up to {bound:.3g} patterns; set cap or tighten the radius")
    size = queries.groupBy("query_id").count().agg(F.max("count")).first()[0] or 0
    pos = ordered(cands, queries, order)
    cands = cands.join(small(pos), ["query_id", "qv"]).select("query_id", "pos", *KEY[1:], "vertex_id")
    near = neigh.select("project_id", F.col("vertex_id").alias("slot"), F.col("nbr").alias("vertex_id"))
    patterns = None
    for at in range(size):
        seeds = cands.where(F.col("pos") == at).select(*KEY, "vertex_id")
        fresh = seeds.select(*KEY, _slots(size, at, F.col("vertex_id")).alias("slots"))
        if patterns is None:
            patterns = fresh
            continue
        reach = patterns.select(*KEY, "slots", F.explode(F.array_compact("slots")).alias("slot")).join(near, ["project_id", "slot"])
        found = reach.join(seeds, [*KEY, "vertex_id"])
        if injective:
            found = found.where(~F.array_contains(F.array_compact("slots"), F.col("vertex_id")))
        # read twice below, so it is kept; each round then reads only what the last one left
        found = written(found.select(*KEY, "slots", "vertex_id").distinct(), "extensions")
        longer = found.select(*KEY, F.transform("slots", _put(at, F.col("vertex_id"))).alias("slots"))
        if update == "replace":
            done = found.select(*[F.col(c).alias(f"d_{c}") for c in (*KEY, "slots")]).distinct()
            same = (F.col("query_id") == F.col("d_query_id")) & (F.col("project_id") == F.col("d_project_id")) & F.col("slots").eqNullSafe(F.col("d_slots"))
            patterns = patterns.join(done, same, "left_anti")
        patterns = written(patterns.unionByName(longer).unionByName(fresh), "patterns")
        if cap is not None:
            best = W.partitionBy(*KEY).orderBy(F.desc(F.size(F.array_compact("slots"))), F.to_json("slots"))
            patterns = patterns.withColumn("no", F.row_number().over(best)).where(F.col("no") <= cap).drop("no")
    return _in_query_order(patterns, pos, size, order)


def _in_query_order(patterns: DataFrame, pos: DataFrame, size: int, order: str) -> DataFrame:
    if order == "given" or patterns is None:
        return patterns
    back = pos.withColumn("given", F.row_number().over(W.partitionBy("query_id").orderBy("qv")) - 1)
    back = back.groupBy("query_id").agg(F.array_sort(F.collect_list(F.struct("given", "pos"))).alias("m"))
    rows = patterns.join(small(back), "query_id")
    moved = F.array(*[F.when(F.size("m") > i, F.expr(f"slots[m[{i}].pos]")) for i in range(size)])
    return rows.select(*KEY, moved.alias("slots"))


def maximal(patterns: DataFrame) -> DataFrame:
    """Patterns whose slots are not contained in another's of the same (query, project)."""
    other = patterns.select(*KEY, F.col("slots").alias("wider"))
    inside = F.forall(F.zip_with("slots", "wider", lambda a, b: a.isNull() | F.coalesce(a == b, F.lit(False))), lambda x: x)
    more = F.size(F.array_compact("wider")) > F.size(F.array_compact("slots"))
    slot = F.array_compact("slots")[0]
    # partners are looked up by a shared vertex, not by pairing whole groups
    a = patterns.withColumn("anchor", slot)
    b = other.withColumn("anchor", F.explode(F.array_compact("wider")))
    covered = a.join(b, [*KEY, "anchor"]).where(inside & more).select(*KEY, "slots").distinct()
    same = [a["query_id"] == covered["query_id"], a["project_id"] == covered["project_id"], a["slots"].eqNullSafe(covered["slots"])]
    return a.join(covered, same, "left_anti").select(*KEY, "slots")


def complete(patterns: DataFrame, neigh: DataFrame, rule: str = "pairwise") -> DataFrame:
    """patterns with `extra`, the sorted vertices added from the neighbourhoods of the matched ones.

    pairwise: in the lists of at least two matched vertices; all: in every list;
    suffix: in any list; none: nothing is added. Matched vertices are never extra.
    """
    none = F.expr("cast(array() as array<string>)")
    if rule == "none":
        return patterns.withColumn("extra", none)
    least = {"pairwise": F.lit(2), "all": F.col("n_slots"), "suffix": F.lit(1)}[rule]
    near = neigh.select("project_id", F.col("vertex_id").alias("slot"), "nbr")
    each = patterns.withColumn("n_slots", F.size(F.array_compact("slots"))).withColumn("slot", F.explode(F.array_compact("slots")))
    counted = each.join(near, ["project_id", "slot"]).where(~F.array_contains(F.array_compact("slots"), F.col("nbr")))
    counted = counted.groupBy(*KEY, "slots", "n_slots", "nbr").agg(F.count_distinct("slot").alias("lists")).where(F.col("lists") >= least)
    added = counted.groupBy(*KEY, "slots").agg(F.array_sort(F.collect_set("nbr")).alias("extra"))
    added = added.select(F.col("query_id").alias("a_q"), F.col("project_id").alias("a_p"), F.col("slots").alias("a_s"), "extra")
    same = (F.col("query_id") == F.col("a_q")) & (F.col("project_id") == F.col("a_p")) & F.col("slots").eqNullSafe(F.col("a_s"))
    return patterns.join(added, same, "left").select(*KEY, "slots", F.coalesce("extra", none).alias("extra"))


def grow_kernel(cands: DataFrame, neigh: DataFrame, queries: DataFrame, update: str = "replace", injective: bool = True) -> DataFrame:
    """grow() in one task for each (query, project): no further exchange, for many small projects and long sketches.

    A group holds one project's candidates and neighbour pairs. Projects too large
    for a task are for grow().
    """
    size = queries.groupBy("query_id").count().agg(F.max("count")).first()[0] or 0
    pos = ordered(cands, queries)
    rows = cands.join(small(pos), ["query_id", "qv"]).select("project_id", "query_id", "pos", "vertex_id")
    pairs = neigh.select("project_id", "vertex_id", "nbr").join(rows.select("project_id").distinct(), "project_id", "left_semi")

    def run(key, left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        near: dict[str, set] = {}
        for v, n in zip(right["vertex_id"], right["nbr"], strict=True):
            near.setdefault(v, set()).add(n)
        out = []
        for query_id, own in left.groupby("query_id"):
            patterns: list[tuple] = []
            by_pos = {p: sorted(g["vertex_id"]) for p, g in own.groupby("pos")}
            for at in range(size):
                seeds = by_pos.get(at, [])
                kept = []
                for pattern in patterns:
                    have = [s for s in pattern if s is not None]
                    reach = set().union(*(near.get(s, set()) for s in have))
                    longer = [pattern[:at] + (v,) + pattern[at + 1 :] for v in seeds if v in reach and not (injective and v in have)]
                    kept += longer
                    if update == "keep" or not longer:
                        kept.append(pattern)
                patterns = kept + [tuple(v if i == at else None for i in range(size)) for v in seeds]
            out += [(query_id, key[0], list(p)) for p in patterns]
        return pd.DataFrame(out, columns=["query_id", "project_id", "slots"])

    return rows.groupBy("project_id").cogroup(pairs.groupBy("project_id")).applyInPandas(run, "query_id int, project_id string, slots array<string>")


def conditions_hold(patterns: Iterator, near: dict, project_of: dict) -> bool:
    """Re-check of grown patterns in the driver, for tests: one project, distinct vertices, each slot near an earlier one."""
    for row in patterns:
        have = [s for s in row["slots"] if s is not None]
        if len(set(have)) != len(have) or {project_of[v] for v in have} != {row["project_id"]}:
            return False
        if any(not any(v in near.get(u, ()) for u in have[:i]) for i, v in enumerate(have) if i):
            return False
    return True
