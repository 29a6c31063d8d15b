"""The methods that the indexed search is compared with.

Best-first edit-distance search without an index, exact keyword search, and the
enumeration of all assignments on tiny graphs, for tests.
"""

from __future__ import annotations

import heapq
from itertools import product

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.distance import edit
from ..schema import ATTRIBUTES
from .candidates import small
from .local import Best

RESULT = "query_id int, unit_id string, slots array<string>, cost double, expanded long, cut boolean"


def _levenshtein(a: str, b: str) -> int:
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        above, row[0] = row[0], i
        for j, y in enumerate(b, 1):
            above, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, above + (x != y))
    return row[-1]


class Sketch:
    """A query graph with vertex costs against any vertex: the least passing distance, or deletion."""

    def __init__(self, vertices: list[tuple], edges: list[tuple], types: dict, radius: dict):
        self.vertices, self.edges, self.types, self.radius = vertices, edges, types, radius  # (qv, name, type, data), (src, dst, etype, is_link)
        self.at = {v[0]: i for i, v in enumerate(vertices)}
        self.memo: dict[tuple, float | None] = {}

    def substitution(self, i: int, label: tuple) -> float | None:
        """Cost of mapping query vertex i to a vertex with (name, type, data), or None if not similar."""
        key = (i, label)
        if key not in self.memo:
            best = None
            for attr, mine, theirs in zip(ATTRIBUTES, self.vertices[i][1:], label, strict=True):
                if mine is None or theirs is None:
                    continue
                if attr == "type":
                    d = self.types.get((mine, theirs))
                else:
                    d = _levenshtein(mine, theirs) / max(len(mine), len(theirs), 1)
                if d is not None and d <= self.radius[attr] and (best is None or d < best):
                    best = d
            self.memo[key] = best
        return self.memo[key]

    def edge_cost(self, slots: tuple, i: int, edges: dict) -> float:
        """Cost of the query edges whose later end is vertex i: 0 same type, 0.5 link for link, 1 deleted."""
        cost = 0.0
        for src, dst, etype, is_link in self.edges:
            a, b = self.at[src], self.at[dst]
            if max(a, b) != i:
                continue
            u, v = slots[a], slots[b]
            found = edges.get((u, v), {}) if u is not None and v is not None else {}
            if etype in found:
                continue
            cost += 0.5 if is_link and any(found.values()) else 1.0
        return cost


def best_first(sketch: Sketch, vertices: list[tuple], edges: dict, k: int, bound: str = "label", budget: int | None = None, limit: float = float("inf")) -> tuple[list[tuple], int, bool]:
    """The k cheapest assignments of the sketch to vertices (id, label) of one project, in rising cost; states expanded; whether the budget cut it.

    A state assigns a prefix of the query vertices, each to an unused similar vertex
    or to deletion (cost 1). f adds, for the rest, each vertex's cheapest cost
    (`label`) or nothing (`zero`): neither overstates, so the order is exact.
    Assignments without any substitution are no results, nor are those that cost more
    than `limit`.
    """
    size = len(sketch.vertices)
    options = []
    for i in range(size):
        own = [(c, vid) for vid, label in vertices if (c := sketch.substitution(i, label)) is not None]
        options.append(sorted(own))
    rest = [0.0] * (size + 1)
    for i in range(size - 1, -1, -1):
        rest[i] = rest[i + 1] + (min([1.0, *[c for c, _ in options[i][:1]]]) if bound == "label" else 0.0)
    heap, tie, out, expanded = [(rest[0], 0, 0.0, ())], 1, [], 0
    while heap and len(out) < k:
        f, _, cost, slots = heapq.heappop(heap)
        if f > limit:  # so is all that is left
            break
        if len(slots) == size:
            if any(s is not None for s in slots):
                out.append((slots, cost))
            continue
        expanded += 1
        if budget is not None and expanded > budget:
            return out, expanded - 1, True
        i = len(slots)
        for step, vid in [*options[i], (1.0, None)]:
            if vid is not None and vid in slots:
                continue
            longer = (*slots, vid)
            now = cost + step + sketch.edge_cost(longer, i, edges)
            if now + rest[i + 1] <= limit:
                heapq.heappush(heap, (now + rest[i + 1], tie, now, longer))
                tie += 1
    return out, expanded, False


def _sketches(queries: DataFrame, qedges: DataFrame, types: dict, radius: dict) -> dict[int, Sketch]:
    verts: dict[int, list] = {}
    for r in queries.orderBy("query_id", "qv").collect():  # a query set: tens of rows
        verts.setdefault(r["query_id"], []).append((r["qv"], r["name"], r["type"], r["data"]))
    links: dict[int, list] = {}
    for r in qedges.distinct().collect():
        links.setdefault(r["query_id"], []).append((r["src_qv"], r["dst_qv"], r["etype"], r["is_link"]))
    return {q: Sketch(v, sorted(links.get(q, [])), types, radius) for q, v in verts.items()}


def astar(vertices: DataFrame, edges: DataFrame, queries: DataFrame, qedges: DataFrame, types: dict, radius: dict, k: int = 150, unit: str = "project", bound: str = "label", budget: int | None = None, ranked: int | None = None) -> DataFrame:
    """(query_id, unit_id, slots, cost, expanded, cut): best-first search of every query in every project (or segment), with no index.

    Each unit is one group holding its vertices and edges; every task runs all
    queries on it. Searches run to their end unless a budget of states is given; then
    `cut` marks those that ended at it, one that found nothing by a row without slots.
    Ranking over all units is rank_assignments(); for that alone, `ranked` leaves out what
    is behind so many assignments of the units that the task has seen (ties stay where
    ranks can need them).
    """
    sketches = _sketches(queries, qedges, types, radius)
    column = {"project": "project_id", "segment": "segment_id"}[unit]
    verts = vertices.where(F.col(column).isNotNull()).select(F.col(column).alias("unit_id"), "vertex_id", *ATTRIBUTES)
    if unit == "segment":
        owner = vertices.where("segment_id is not null").select("project_id", F.col("vertex_id").alias("src"), F.col("segment_id").alias("unit_id"))
        links = edges.join(owner, ["project_id", "src"]).select("unit_id", "src", "dst", "etype", "is_link")
    else:
        links = edges.select(F.col("project_id").alias("unit_id"), "src", "dst", "etype", "is_link")

    best = {q: Best(ranked) for q in sketches}  # a task has its own copy, which its units share

    def run(key, left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        known: dict[tuple, dict] = {}
        for src, dst, etype, is_link in zip(right["src"], right["dst"], right["etype"], right["is_link"], strict=True):
            known.setdefault((src, dst), {})[etype] = bool(is_link)
        clean = [[None if x is None or x != x else x for x in left[a]] for a in ATTRIBUTES]
        own = sorted(zip(left["vertex_id"], zip(*clean, strict=True), strict=True), key=lambda v: v[0])
        out = []
        for query_id, sketch in sketches.items():
            found, expanded, cut = best_first(sketch, own, known, k, bound, budget, best[query_id].limit(key[0]))
            best[query_id].add([round(cost, 9) for _, cost in found], key[0])
            out += [(query_id, key[0], list(slots), cost, expanded, cut) for slots, cost in found]
            if cut and not found:
                out.append((query_id, key[0], None, None, expanded, True))
        return pd.DataFrame(out, columns=["query_id", "unit_id", "slots", "cost", "expanded", "cut"])

    return verts.groupBy("unit_id").cogroup(links.groupBy("unit_id")).applyInPandas(run, RESULT)


def rank_assignments(found: DataFrame, k: int = 150) -> DataFrame:
    """found with rank: the k cheapest of each query, ties by unit, then slots."""
    order = W.partitionBy("query_id").orderBy(F.round("cost", 9), "unit_id", F.array_join("slots", ",", "-"))
    return found.where("slots is not null").withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)


def enumerate_assignments(sketch: Sketch, vertices: list[tuple], edges: dict) -> list[tuple[tuple, float]]:
    """All assignments of a tiny sketch with their costs, cheapest first: the yardstick of best_first()."""
    choices = [[(sketch.substitution(i, label), vid) for vid, label in vertices if sketch.substitution(i, label) is not None] + [(1.0, None)] for i in range(len(sketch.vertices))]
    out = []
    for combo in product(*choices):
        slots = tuple(v for _, v in combo)
        used = [s for s in slots if s is not None]
        if not used or len(set(used)) != len(used):
            continue
        cost = sum(c for c, _ in combo) + sum(sketch.edge_cost(slots, i, edges) for i in range(len(slots)))
        out.append((slots, cost))
    return sorted(out, key=lambda x: (round(x[1], 9), str(x[0])))


def keyword(vertices: DataFrame, queries: DataFrame, unit: str = "project_id", scoring: str = "count", k: int = 150) -> DataFrame:
    """(query_id, unit_id, score, rank): units by exact matches of the queries' label words, structure ignored.

    count: number of element occurrences of the words; tfidf: their counts weighted
    by log(units / units that hold the word).
    """
    words = vertices.where(F.col(unit).isNotNull() & F.col("name").isNotNull()).select(F.col(unit).alias("unit_id"), F.explode(F.split(F.lower("name"), " ")).alias("word")).where("word != ''")
    inverted = words.groupBy("word", "unit_id").agg(F.count("*").alias("tf"))
    asked = queries.where("name is not null").select("query_id", F.explode(F.split(F.lower("name"), " ")).alias("word")).where("word != ''").distinct()
    hits = inverted.join(small(asked), "word")
    if scoring == "tfidf":
        units = words.select("unit_id").distinct().agg(F.count("*").alias("units"))
        df = inverted.join(small(asked.select("word").distinct()), "word", "left_semi").groupBy("word").agg(F.count("*").alias("df"))
        hits = hits.join(small(df), "word").crossJoin(F.broadcast(units)).withColumn("w", F.col("tf") * F.log(F.col("units") / F.col("df")))
    elif scoring == "count":
        hits = hits.withColumn("w", F.col("tf"))
    else:
        raise ValueError("scoring must be count or tfidf")
    scored = hits.groupBy("query_id", "unit_id").agg(F.round(F.sum("w").cast("double"), 6).alias("score"))
    order = W.partitionBy("query_id").orderBy(F.desc("score"), "unit_id")
    return scored.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)


def edit_pairs(values: DataFrame, limit: float | None = None, norm: str = "max") -> DataFrame:
    """(a, b, dist) of the pairs of values (column value), those within a limit if one is given; a dictionary against itself."""
    a, b = values.select(F.col("value").alias("a")), values.select(F.col("value").alias("b"))
    pairs = a.crossJoin(F.broadcast(b)).withColumn("dist", edit(F.col("a"), F.col("b"), norm))
    return pairs if limit is None else pairs.where(F.col("dist") <= limit)
