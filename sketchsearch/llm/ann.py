"""Approximate nearest neighbours by multiprobe p-stable hashing.

Each of `tables` tables hashes a unit vector by `hashes` random projections,
shifted and cut into cells of width `width`; the cell numbers are the bucket.
A neighbour at distance r of a query lies, along one projection, normally
distributed about the query with deviation r, so each bucket's chance of holding
the neighbour is a product of normal intervals. A query visits perturbed buckets
in falling order of that chance until the chances visited add up to `chance`
for a neighbour at distance `reach`; candidates of all tables are merged and
ranked by the exact cosine in double precision on the original vectors.

Buckets: index rows and probes meet by (table, bucket, slice, probe slice). A bucket
with more than `slice_rows` vectors is cut into slices and its probes are sent to
each; more than `slice_rows` probes of a bucket are cut likewise and its vectors are
sent to each, so no task gathers an unbounded group and no candidate is dropped. Each
pair of slices gives a query its `k` best (ties: smaller id), which are then merged.
A query whose bucket list would be longer than `most` visits every bucket of the
first table instead, which is the exact scan.

Vectors that are null, empty, zero, of another length than most, or that hold
null or non-finite components take no part. Ties go to the smaller id; repeated
ids of equal vectors count once. With too few candidates all are returned. An
empty table gives an empty result.
"""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import ship_by_value, written

ship_by_value(__name__)


class Hasher:
    """Projections of all tables; made anew from the seed wherever it is needed."""

    def __init__(self, dims: int, tables: int = 2, hashes: int = 4, width: float = 0.25, seed: int = 11):
        rng = np.random.default_rng(seed)
        self.a = rng.standard_normal((tables, dims, hashes))
        self.b = rng.uniform(0, width, (tables, hashes))
        self.width = width

    def places(self, unit: np.ndarray, table: int) -> np.ndarray:
        return (unit @ self.a[table] + self.b[table]) / self.width

    @staticmethod
    def code(cells: np.ndarray) -> np.ndarray:
        """Bucket number of rows of cell numbers, each in -128..127."""
        out = np.zeros(len(cells), dtype=np.int64)
        for column in np.clip(cells, -128, 127).astype(np.int64).T:
            out = out * 256 + column + 128
        return out

    def probes(self, place: np.ndarray, reach: float, chance: float, most: int = 100_000) -> np.ndarray | None:
        """Buckets to visit for one query in one table, best first; None if more than `most` buckets would have to be weighed."""
        home = np.floor(place).astype(np.int64)
        span = int(math.ceil(4 * reach / self.width))
        offsets = np.arange(-span, span + 1)
        joint, cells = np.ones(1), np.zeros((1, 0), dtype=np.int64)
        slack = (1 - chance) / (4 * len(home))  # what the least likely cells of each step may lack in all
        for h, x in zip(home, place, strict=True):
            edges = (h + np.append(offsets, span + 1) - x) * self.width / reach
            more = np.diff([0.5 * math.erf(e / math.sqrt(2)) for e in edges])
            joint = (joint[:, None] * more[None, :]).ravel()
            cells = np.concatenate([np.repeat(cells, len(offsets), axis=0), np.tile(offsets + h, len(cells))[:, None]], axis=1)
            order = np.argsort(-joint, kind="stable")
            kept = int(np.searchsorted(np.cumsum(joint[order]), joint.sum() - slack)) + 1
            if kept > most:
                return None
            joint, cells = joint[order[:kept]], cells[order[:kept]]
        last = int(np.searchsorted(np.cumsum(joint), chance)) + 1
        return self.code(cells[:last])


def usable(vectors: DataFrame, id_col: str, vector_col: str) -> tuple[DataFrame, int]:
    """(id, v) of the vectors that take part, v in doubles, and their length."""
    rows = vectors.select(F.col(id_col).cast("long").alias("id"), F.transform(vector_col, lambda x: x.cast("double")).alias("v"))
    rows = rows.where("id is not null and v is not null and size(v) > 0").where(~F.exists("v", lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf"))))
    rows = rows.where(F.exists("v", lambda x: x != 0.0))
    sizes = rows.groupBy(F.size("v").alias("n")).count().orderBy(F.desc("count"), "n").first()
    dims = sizes[0] if sizes else 0
    return rows.where(F.size("v") == dims).dropDuplicates(["id", "v"]), dims


def _matrix(column: pd.Series) -> np.ndarray:
    return np.stack(column.to_numpy()).astype(np.float64)


def _unit(x: np.ndarray) -> np.ndarray:
    peak = np.abs(x).max(axis=1, keepdims=True)
    scaled = x / peak
    return scaled / np.sqrt((scaled * scaled).sum(axis=1, keepdims=True))


def exact_cosine(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Cosines of rows of a and b in double precision, each row summed in one fixed order."""
    a, b = a / np.abs(a).max(axis=-1, keepdims=True), b / np.abs(b).max(axis=-1, keepdims=True)
    return (a * b).sum(axis=-1) / (np.sqrt((a * a).sum(axis=-1)) * np.sqrt((b * b).sum(axis=-1)))


def nearest(vectors: DataFrame, is_query, k: int = 5, id_col: str = "vec_id", vector_col: str = "embedding", tables: int = 2, hashes: int = 3, width: float = 0.9, reach: float = 1.1, chance: float = 0.75, slice_rows: int = 4096, seed: int = 11, most: int = 100_000) -> DataFrame:
    """(query_id, rank, vec_id, score): the k nearest found of each query row; `is_query` is a condition over `id`.

    A query's own row is no candidate of it.
    """
    spark = vectors.sparkSession
    rows, dims = usable(vectors, id_col, vector_col)
    if not dims:
        return spark.range(0).select(F.col("id").alias("query_id"), F.lit(1).alias("rank"), F.col("id").alias("vec_id"), F.lit(0.0).alias("score"))
    params = (dims, tables, hashes, width, seed)
    rows = written(rows, "vectors")

    @F.pandas_udf("array<long>")
    def buckets(v: pd.Series) -> pd.Series:
        hasher, unit = Hasher(*params), _unit(_matrix(v))
        codes = [hasher.code(np.floor(hasher.places(unit, t))) for t in range(tables)]
        return pd.Series(list(np.stack(codes, axis=1)))

    @F.pandas_udf("array<struct<t:int,bucket:long>>")
    def visits(v: pd.Series) -> pd.Series:
        hasher, unit = Hasher(*params), _unit(_matrix(v))
        places, out = [hasher.places(unit, t) for t in range(tables)], []
        for i in range(len(unit)):
            found = [hasher.probes(places[t][i], reach, chance, most) for t in range(tables)]
            everything = any(f is None for f in found)
            out.append([{"t": 0, "bucket": None}] if everything else [{"t": t, "bucket": int(b)} for t in range(tables) for b in found[t]])
        return pd.Series(out)

    index = rows.select("id", "v", F.posexplode(buckets("v")).alias("t", "bucket"))
    index = written(index, "index")
    asked = rows.where(is_query).select(F.col("id").alias("q"), F.col("v").alias("qv"), F.explode(visits("v")).alias("p")).select("q", "qv", F.col("p.t").alias("t"), F.col("p.bucket").alias("bucket"))
    asked = written(asked, "visits")
    held = index.groupBy("t", "bucket").agg(F.count("*").alias("n"))
    whole = asked.where("bucket is null").select("q", "qv").join(held.where("t = 0").select("t", "bucket"))
    asked = asked.where("bucket is not null").unionByName(whole)
    wanted = asked.groupBy("t", "bucket").agg(F.count("*").alias("n_probes"))
    slices = held.join(wanted, ["t", "bucket"])  # buckets that no query visits fall away
    slices = slices.select(F.col("t").alias("t_"), F.col("bucket").alias("b_"), F.ceil(F.col("n") / slice_rows).cast("int").alias("slices"), F.ceil(F.col("n_probes") / slice_rows).cast("int").alias("probe_slices"))
    slices = written(slices, "slices")
    same = (F.col("t") == F.col("t_")) & (F.col("bucket") == F.col("b_"))

    def own(of: str, n: str):
        return F.pmod(F.xxhash64(of), F.col(n)).cast("int")

    def each(n: str):
        return F.explode(F.sequence(F.lit(0), F.col(n) - 1))

    index = index.join(slices, same).withColumn("slice", own("id", "slices")).withColumn("part", each("probe_slices")).select("t", "bucket", "slice", "part", "id", "v")
    probes = asked.join(slices, same).withColumn("part", own("q", "probe_slices")).withColumn("slice", each("slices")).select("q", "qv", "t", "bucket", "slice", "part")

    def rank(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        out = []
        if len(left) and len(right):
            left = left.sort_values("id", kind="stable")
            ids, x, y = left["id"].to_numpy(), _matrix(left["v"]), _matrix(right["qv"])
            units, asked = _unit(x), _unit(y)
            for i in range(0, len(y), 256):
                near = asked[i : i + 256] @ units.T
                near[right["q"].to_numpy()[i : i + 256, None] == ids[None, :]] = -2
                at = max(0, near.shape[1] - k)
                floor = np.partition(near, at, axis=1)[:, at] - 1e-9
                for row, (scores, low, q) in enumerate(zip(near, floor, right["q"].to_numpy()[i : i + 256], strict=True)):
                    chosen = np.flatnonzero((scores >= low) & (scores > -1.5))
                    exact = exact_cosine(y[i + row][None, :], x[chosen])
                    best = np.lexsort((ids[chosen], -exact))[:k]
                    out.append((np.full(len(best), q), ids[chosen][best], exact[best]))
        parts = [np.concatenate(c) for c in zip(*out, strict=True)] if out else [[], [], []]
        return pd.DataFrame(dict(zip(("query_id", "vec_id", "score"), parts, strict=True)))

    keys = ["t", "bucket", "slice", "part"]
    found = index.groupBy(*keys).cogroup(probes.groupBy(*keys)).applyInPandas(rank, "query_id long, vec_id long, score double")
    found = found.groupBy("query_id", "vec_id").agg(F.max("score").alias("score"))
    order = W.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return found.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def exact_nearest(x: np.ndarray, ids: np.ndarray, queries: np.ndarray, k: int = 5) -> dict[int, list[int]]:
    """Brute force in one process, to measure recall on."""
    out = {}
    for q in queries:
        at = int(np.flatnonzero(ids == q)[0])
        scores = exact_cosine(x[at][None, :], x)
        scores[ids == q] = -2
        order = np.lexsort((ids, -scores))[:k]
        out[int(q)] = [int(i) for i in ids[order] if i != q]
    return out
