"""Grid index over points: one grid for each attribute; a radius search is an equi-join on cells.

Points are unrolled into columns c0, c1, ... so that distances stay inside
generated code. The same operators serve the layout's points, pivot embeddings
(L-infinity balls) and plain vectors.
"""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.distance import euclid


def coords(dims: int, prefix: str = "c") -> list[str]:
    return [f"{prefix}{i}" for i in range(dims)]


def _per_attr(amounts: dict | float):
    if not isinstance(amounts, dict):
        return F.lit(float(amounts))
    out = F.lit(None).cast("double")
    for a, x in amounts.items():
        out = F.when(F.col("attr") == a, F.lit(float(x))).otherwise(out)
    return out


def cell_of(dims: int, side, prefix: str = "c"):
    return F.array(*[F.floor(F.col(c) / side).cast("long") for c in coords(dims, prefix)])


def build(points: DataFrame, side: dict | float, dims: int) -> DataFrame:
    """points (attr, value_id, c0...) with `cell`; side is the cells' width, for each attribute or for all."""
    return points.withColumn("cell", cell_of(dims, _per_attr(side)))


def probes(qpoints: DataFrame, side: dict | float, radius: dict | float, dims: int) -> DataFrame:
    """Query points (attr, p0...), a row for each cell that meets the ball's bounding box."""
    s, r = _per_attr(side), _per_attr(radius)
    out = qpoints.withColumn("__s", s).withColumn("__r", r).where("__r is not null")
    for i in range(dims):
        span = F.sequence(F.floor((F.col(f"p{i}") - F.col("__r")) / F.col("__s")).cast("long"), F.floor((F.col(f"p{i}") + F.col("__r")) / F.col("__s")).cast("long"))
        out = out.withColumn(f"__k{i}", F.explode(span))
    return out.withColumn("cell", F.array(*[F.col(f"__k{i}") for i in range(dims)])).drop("__s", "__r", *[f"__k{i}" for i in range(dims)])


def within(qpoints: DataFrame, cells: DataFrame, side: dict | float, radius: dict | float, dims: int, metric: str = "euclid") -> DataFrame:
    """Query columns with value_id and layout_dist, for points within the radius of a query point (the border counts).

    Probes are few: they come from a sketch, whose size the caller checks.
    metric: euclid, or linf for pivot embeddings.
    """
    p, c = [F.col(x) for x in coords(dims, "p")], [F.col(x) for x in coords(dims)]
    asked = F.broadcast(probes(qpoints, side, radius, dims))
    near = asked.join(cells.select("attr", "value_id", "cell", *coords(dims)), ["attr", "cell"])
    dist = euclid(p, c) if metric == "euclid" else F.greatest(*[F.abs(a - b) for a, b in zip(p, c, strict=True)]) if dims > 1 else F.abs(p[0] - c[0])
    return near.withColumn("layout_dist", dist).where(F.col("layout_dist") <= _per_attr(radius)).drop("cell", *coords(dims), *coords(dims, "p"))


def nearest(qpoints: DataFrame, cells: DataFrame, side: float, k: int, dims: int, most: float) -> DataFrame:
    """The k nearest points of each query point (column `id`), by rings of growing radius up to `most`."""
    from pyspark.sql import Window as W

    radius, found = side, None
    while True:
        hits = within(qpoints, cells, side, radius, dims)
        order = W.partitionBy("id", "attr").orderBy("layout_dist", "value_id")
        found = hits.withColumn("no", F.row_number().over(order)).where(F.col("no") <= k)
        short = qpoints.select("id", "attr").join(found.where(F.col("no") == k).select("id", "attr"), ["id", "attr"], "left_anti")
        if radius >= most or short.isEmpty():
            return found
        radius = min(radius * 2, most)


def counters(qpoints: DataFrame, side: dict, radius: dict, dims: int) -> dict[str, int]:
    """Probes that a search will make, for each attribute: query points times cells of a ball's box."""
    n = {r[0]: r[1] for r in qpoints.groupBy("attr").count().collect()}
    return {a: n.get(a, 0) * (2 * math.ceil(radius[a] / side[a]) + 1) ** dims for a in radius}
