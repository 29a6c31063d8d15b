"""Multidimensional scaling by a sampled spring heuristic, with landmark placement.

Every object keeps a small set of near neighbours and draws a fresh random set in
each round; drawn objects that are closer than the farthest near one replace it.
Springs between an object and both sets pull by target minus current distance.
All draws are hashes of (object, round, slot, seed): reruns and retried tasks
repeat them.

Engines: `kernel` lays out at most a few thousand landmarks in one task, from
their distance matrix; `landmark` (default) lays out that many hashed values and
places all others by one round against them, in one pass without iteration;
`frame` iterates over the whole dictionary with joins, a table written each round.
"""

from __future__ import annotations

import math
from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.distance import edit
from ..schema import MdsParams
from ..sources import written
from .grid import coords

Metric = Callable[[Column, Column], Column]
MAX_LANDMARKS = 2000


def string_metric(norm: str = "max") -> Metric:
    return lambda a, b: edit(a, b, norm)


def table_metric(dist: dict[tuple[str, str], float]) -> Metric:
    """A metric looked up in a small constant map, as for metamodel types; unknown values are at distance 1, or 0 from themselves."""
    entries = [x for (a, b), d in dist.items() for x in (F.lit(f"{a}\x1f{b}"), F.lit(float(d)))]

    def of(a: Column, b: Column) -> Column:
        known = F.create_map(*entries)[F.concat(a, F.lit("\x1f"), b)]
        return F.coalesce(known, F.when(a == b, 0.0).otherwise(1.0))

    return of


# ------------------------------------------------------------------ kernel


_ALL = (1 << 64) - 1


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def _unit_floats(n: int, dims: int, seed: int) -> np.ndarray:
    keys = _mix(np.arange(n * dims, dtype=np.uint64) + np.uint64(seed * 0x9E3779B97F4A7C15 & _ALL))
    return (keys >> np.uint64(11)).astype(np.float64).reshape(n, dims) / (1 << 53)


def spring_layout(target: np.ndarray, p: MdsParams) -> np.ndarray:
    """Coordinates of n objects from their n x n distances."""
    n = len(target)
    pos = _unit_floats(n, p.dims, p.seed)
    if n < 2:
        return pos
    velocity = np.zeros_like(pos)
    near = np.zeros((n, 0), dtype=np.int64)
    rows, last = np.arange(n)[:, None], math.inf
    for turn in range(p.iters):
        slots = np.arange(p.random, dtype=np.uint64)[None, :]
        drawn = (_mix(np.arange(n, dtype=np.uint64)[:, None] * np.uint64(1_000_003) + np.uint64((turn * 8191 + p.seed) * 0x9E3779B97F4A7C15 & _ALL) + slots) % np.uint64(n)).astype(np.int64)
        both = np.concatenate([near, drawn], axis=1)
        away = target[rows, both] + np.where(both == rows, 9.0, 0.0)
        # near set: the closest distinct objects seen so far
        by = np.lexsort((both, away), axis=1)
        best, far = np.take_along_axis(both, by, 1), np.take_along_axis(away, by, 1)
        double = np.concatenate([np.zeros((n, 1), dtype=bool), best[:, 1:] == best[:, :-1]], axis=1)
        keep = np.argsort(double | (far > 8), axis=1, kind="stable")[:, : p.near]
        near = np.take_along_axis(best, keep, 1)
        partners = np.concatenate([near, drawn], axis=1)
        delta = pos[partners] - pos[:, None, :]
        length = np.sqrt((delta**2).sum(-1))
        flat = length < 1e-12  # coincident points part in a hashed direction
        delta[flat] = _unit_floats(n, p.dims, p.seed + turn + 1)[np.nonzero(flat)[0]] - 0.5
        unit = delta / np.maximum(np.sqrt((delta**2).sum(-1, keepdims=True)), 1e-12)
        gap = np.where(partners == rows, 0.0, length - target[rows, partners])
        force = (unit * gap[..., None]).mean(1)
        cooled = p.step * (1 - turn / p.iters)  # the random sets' noise dies down with the step
        velocity = p.damping * velocity + cooled * force
        pos = pos + velocity
        now = float((gap**2).sum() / max(1e-12, (target[rows, partners] ** 2).sum())) ** 0.5
        if turn > 10 and abs(last - now) < p.tol * 1e-2:
            break
        last = now
    return pos


def classical(target: np.ndarray, dims: int) -> np.ndarray:
    """Classical scaling (double centring and eigenvectors), the yardstick on small sets."""
    n = len(target)
    centre = np.eye(n) - 1.0 / n
    values, vectors = np.linalg.eigh(-0.5 * centre @ (target**2) @ centre)
    top = np.argsort(-values)[:dims]
    return vectors[:, top] * np.sqrt(np.maximum(values[top], 0))


def stress(target: np.ndarray, pos: np.ndarray) -> float:
    """Normalised stress of all pairs."""
    d = np.sqrt(((pos[:, None] - pos[None, :]) ** 2).sum(-1))
    return float(np.sqrt(((target - d) ** 2).sum() / max(1e-12, (target**2).sum())))


# --------------------------------------------------------------- DataFrames


def landmarks(values: DataFrame, count: int) -> DataFrame:
    """At most `count` values of each attribute, by a hash: (attr, value_id, value)."""
    if count > MAX_LANDMARKS:
        raise ValueError(f"at most {MAX_LANDMARKS} landmarks")
    order = W.partitionBy("attr").orderBy(F.xxhash64("value_id"), "value_id")
    return values.select("attr", "value_id", "value").withColumn("no", F.row_number().over(order)).where(F.col("no") <= count).drop("no")


def matrix(marks: DataFrame, metric: dict[str, Metric]) -> DataFrame:
    """(attr, a, b, dist) of all pairs of landmarks, a count bounded by MAX_LANDMARKS squared."""
    pairs = marks.select("attr", F.col("value_id").alias("a"), F.col("value").alias("va")).join(marks.select("attr", F.col("value_id").alias("b"), F.col("value").alias("vb")), "attr")
    dist = F.lit(None).cast("double")
    for attr, m in metric.items():
        dist = F.when(F.col("attr") == attr, m(F.col("va"), F.col("vb"))).otherwise(dist)
    return pairs.select("attr", "a", "b", dist.alias("dist"))


def kernel(pairs: DataFrame, p: MdsParams) -> DataFrame:
    """(attr, value_id, c0...) from a distance matrix in pairs, one task for each attribute."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        ids = np.sort(pdf["a"].unique())
        target = np.zeros((len(ids), len(ids)))
        target[np.searchsorted(ids, pdf["a"]), np.searchsorted(ids, pdf["b"])] = pdf["dist"]
        pos = spring_layout(target, p)
        return pd.DataFrame({"attr": pdf["attr"].iloc[0], "value_id": ids} | {c: pos[:, i] for i, c in enumerate(coords(p.dims))})

    return pairs.groupBy("attr").applyInPandas(run, "attr string, value_id long, " + ", ".join(f"{c} double" for c in coords(p.dims)))


def place(values: DataFrame, marks: DataFrame, metric: dict[str, Metric], p: MdsParams, reuse: DataFrame | None = None) -> DataFrame:
    """Coordinates of values (attr, value_id, value) by a single round against frozen landmark points (attr, value_id, value, c0...).

    A value starts at its closest landmark (ties: the smallest id), and one spring
    step towards its target distances from its `near` closest and `random` hashed
    landmarks moves it. Values that `reuse` holds take their own points instead.
    """
    # landmarks are one bounded array for each attribute, so that placing is a map: no row meets another
    m = marks.groupBy("attr").agg(F.collect_list(F.struct(F.col("value_id").alias("id"), "value", *coords(p.dims))).alias("marks"))
    m = m.select(F.col("attr").alias("m_attr"), "marks")
    rows = values.select("attr", "value_id", "value").join(F.broadcast(m), F.col("attr") == F.col("m_attr"))

    def entry(e: Column) -> Column:
        dist = F.lit(None).cast("double")
        for attr, d in metric.items():
            dist = F.when(F.col("attr") == attr, d(F.col("value"), e["value"])).otherwise(dist)
        drawn = F.xxhash64(F.col("value_id"), e["id"], F.lit(p.seed))
        return F.struct(dist.alias("d"), e["id"].alias("id"), drawn.alias("h"), *[e[c].alias(c) for c in coords(p.dims)])

    seen = rows.select("attr", "value_id", "value", F.transform("marks", entry).alias("all"))
    seen = seen.withColumn("byd", F.array_sort("all")).withColumn("start", F.col("byd")[0])
    by_hash = F.array_sort(F.transform("all", lambda e: F.struct(e["h"].alias("h"), e.alias("e"))))
    near, rand = F.slice("byd", 1, p.near), F.transform(F.slice(by_hash, 1, p.random), lambda x: x["e"])
    seen = seen.select("attr", "value_id", "value", "start", F.concat(near, rand).alias("partners"))

    def pull(i: int) -> Column:
        c = coords(p.dims)[i]

        def force(acc, e):
            gaps = [e[x] - F.col("start")[x] for x in coords(p.dims)]
            length = F.sqrt(sum((g * g for g in gaps[1:]), gaps[0] * gaps[0]))
            return acc + F.when(length > 1e-12, (length - e["d"]) * gaps[i] / length).otherwise(0.0)

        total = F.aggregate("partners", F.lit(0.0), force)
        return (F.col("start")[c] + p.step * total / F.size("partners")).alias(c)

    placed = seen.select("attr", "value_id", *[pull(i) for i in range(p.dims)])
    if reuse is None:
        return placed
    own = reuse.select("attr", "value_id", *[F.col(c).alias(f"r_{c}") for c in coords(p.dims)])
    joined = placed.join(own, ["attr", "value_id"], "left")
    return joined.select("attr", "value_id", *[F.coalesce(f"r_{c}", c).alias(c) for c in coords(p.dims)])


def layout(values: DataFrame, metric: dict[str, Metric], p: MdsParams = MdsParams(), engine: str = "landmark") -> tuple[DataFrame, DataFrame]:
    """(points, landmarks): points (attr, value_id, c0...) of all values and the landmarks with their points."""
    if engine == "frame":
        points = frame(values, metric, p)
        marks = landmarks(values, p.landmarks).join(points, ["attr", "value_id"])
        return points, marks
    if engine not in ("landmark", "kernel"):
        raise ValueError("engine must be landmark, kernel or frame")
    if engine == "kernel":
        biggest = values.groupBy("attr").count().agg(F.max("count")).first()[0] or 0
        if biggest > MAX_LANDMARKS:
            raise ValueError(f"{biggest} values of one attribute are too many for one task; take engine='landmark'")
    marks = landmarks(values, MAX_LANDMARKS if engine == "kernel" else p.landmarks)
    marks = written(marks.join(kernel(matrix(marks, metric), p), ["attr", "value_id"]), "landmarks")
    own = marks.select("attr", "value_id", *coords(p.dims))
    if engine == "kernel":
        return own, marks
    rest = values.join(own, ["attr", "value_id"], "left_anti")
    return own.unionByName(place(rest, marks, metric, p)), marks


def frame(values: DataFrame, metric: dict[str, Metric], p: MdsParams) -> DataFrame:
    """Distributed rounds over all values: two joins a round, each round's state written to the shared folder."""
    order = W.partitionBy("attr").orderBy("value_id")
    state = values.select("attr", "value_id", "value").withColumn("no", (F.row_number().over(order) - 1).cast("long"))
    total = state.groupBy("attr").agg(F.count("*").alias("total"))
    start = [(F.pmod(F.xxhash64("value_id", F.lit(i), F.lit(p.seed)), F.lit(1 << 30)) / F.lit(float(1 << 30))).alias(c) for i, c in enumerate(coords(p.dims))]
    v = [F.lit(0.0).alias(f"v{i}") for i in range(p.dims)]
    state = state.join(F.broadcast(total), "attr").select("*", *start, *v, F.expr("cast(array() as array<struct<d:double,no:long>>)").alias("near"))
    state = written(state, "layout")
    for turn in range(p.iters):
        slots = F.explode(F.sequence(F.lit(0), F.lit(p.random - 1)))
        asked = state.select("*", slots.alias("slot")).withColumn("other", F.pmod(F.xxhash64("value_id", F.lit(turn), "slot", F.lit(p.seed)), F.col("total")))
        asked = asked.drop("slot").unionByName(state.select("*", F.explode("near.no").alias("other"))).where("other != no").dropDuplicates(["attr", "no", "other"])
        target = state.select("attr", F.col("no").alias("other"), F.col("value").alias("o_value"), *[F.col(c).alias(f"o_{c}") for c in coords(p.dims)])
        pairs = asked.join(target, ["attr", "other"])
        dist = F.lit(None).cast("double")
        for attr, m in metric.items():
            dist = F.when(F.col("attr") == attr, m(F.col("value"), F.col("o_value"))).otherwise(dist)
        gaps = [F.col(f"o_{c}") - F.col(c) for c in coords(p.dims)]
        length = F.sqrt(sum((g * g for g in gaps[1:]), gaps[0] * gaps[0]))
        pairs = pairs.withColumn("dist", dist).withColumn("length", length)
        pull = [F.avg(F.when(F.col("length") > 1e-12, (F.col("length") - F.col("dist")) * g / F.col("length")).otherwise(F.pmod(F.xxhash64("value_id", F.lit(turn + i)), F.lit(1000)) / 1000.0 - 0.5)).alias(f"f{i}") for i, g in enumerate(gaps)]
        seen = F.slice(F.array_sort(F.collect_list(F.struct(F.col("dist").alias("d"), F.col("other").alias("no")))), 1, p.near).alias("near")
        moved = pairs.groupBy("attr", "no").agg(*pull, seen)
        state = state.drop("near").join(moved, ["attr", "no"], "left")
        speed = [(p.damping * F.col(f"v{i}") + p.step * F.coalesce(f"f{i}", F.lit(0.0))).alias(f"v{i}") for i in range(p.dims)]
        state = state.select("attr", "value_id", "value", "no", "total", *coords(p.dims), *speed, F.coalesce("near", F.expr("cast(array() as array<struct<d:double,no:long>>)")).alias("near"))
        state = state.select("attr", "value_id", "value", "no", "total", *[(F.col(c) + F.col(f"v{i}")).alias(c) for i, c in enumerate(coords(p.dims))], *[f"v{i}" for i in range(p.dims)], "near")
        state = written(state, "layout")
    return state.select("attr", "value_id", *coords(p.dims))


def pivot(values: DataFrame, pivots: list[str], metric: Metric) -> DataFrame:
    """Coordinates that are distances to pivots: (attr, value_id, value, c0...).

    Under a true metric two values are never closer than their coordinates' largest
    difference, so an L-infinity ball loses nothing.
    """
    return values.select("attr", "value_id", "value", *[metric(F.col("value"), F.lit(x)).alias(f"c{i}") for i, x in enumerate(pivots)])


def stress_of(points: DataFrame, values: DataFrame, metric: dict[str, Metric], dims: int, sample: int = 300) -> DataFrame:
    """(attr, stress, correlation, pairs) over all pairs of at most `sample` hashed values of each attribute."""
    some = landmarks(values, sample).join(points, ["attr", "value_id"])
    a = some.select("attr", F.col("value_id").alias("a"), F.col("value").alias("va"), *[F.col(c).alias(f"p{i}") for i, c in enumerate(coords(dims))])
    pairs = a.join(some.select("attr", F.col("value_id").alias("b"), F.col("value").alias("vb"), *coords(dims)), "attr").where("a < b")
    dist = F.lit(None).cast("double")
    for attr, m in metric.items():
        dist = F.when(F.col("attr") == attr, m(F.col("va"), F.col("vb"))).otherwise(dist)
    gap = [F.col(f"p{i}") - F.col(c) for i, c in enumerate(coords(dims))]
    pairs = pairs.withColumn("target", dist).withColumn("shown", F.sqrt(sum((g * g for g in gap[1:]), gap[0] * gap[0])))
    return pairs.groupBy("attr").agg(F.sqrt(F.sum((F.col("target") - F.col("shown")) ** 2) / F.sum(F.col("target") ** 2)).alias("stress"), F.corr("target", "shown").alias("correlation"), F.count("*").alias("pairs"))


def calibrate(marks: DataFrame, metric: dict[str, Metric], p: MdsParams, radius: dict[str, float], recall: float) -> dict[str, float]:
    """For each attribute the slack by which its radius must grow in the layout so that `recall` of the pairs within the radius are met.

    Two kinds of pairs are measured, and the larger slack is taken: landmarks with each
    other, and landmarks of one hashed half, placed against the other half as values
    are that the layout has not seen, with the landmarks of that other half.
    """
    names = coords(p.dims)
    half = F.pmod(F.xxhash64("value_id", F.lit(p.seed)), F.lit(2))
    seen, unseen = marks.where(half == 0), marks.where(half == 1)
    placed = place(unseen.select("attr", "value_id", "value"), seen, metric, p)
    limit, slack = F.lit(None).cast("double"), dict.fromkeys(radius, 0.0)
    for attr, r in radius.items():
        limit = F.when(F.col("attr") == attr, F.lit(float(r))).otherwise(limit)
    gaps = [F.col(f"p{i}") - F.col(c) for i, c in enumerate(names)]
    shown = F.sqrt(sum((g * g for g in gaps[1:]), gaps[0] * gaps[0]))
    target = matrix(marks, metric).withColumn("limit", limit).where((F.col("a") != F.col("b")) & (F.col("dist") <= F.col("limit")))
    for left, right in ((marks, marks), (placed, seen)):
        a = left.select("attr", F.col("value_id").alias("a"), *[F.col(c).alias(f"p{i}") for i, c in enumerate(names)])
        near = target.join(a, ["attr", "a"]).join(right.select("attr", F.col("value_id").alias("b"), *names), ["attr", "b"])
        found = near.groupBy("attr").agg(F.percentile(shown / F.col("limit"), F.lit(recall)).alias("ratio")).collect()  # a row for each attribute
        slack |= {attr: max(slack[attr], float(ratio) - 1.0) for attr, ratio in found if attr in slack and ratio is not None}
    return slack
