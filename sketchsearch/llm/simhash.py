"""SimHash near-duplicates by the generalised pigeonhole principle.

Each text becomes a 64-bit fingerprint. Distinct fingerprints are linked when
they differ in at most `tau` bits; copies share a fingerprint and need no link.

Search: the 64 bits are split into m partitions with thresholds T that add up to
tau - m + 1 (a threshold of -1 leaves a partition out). If every partition p
differed in more than T[p] bits, the whole would differ in more than tau, so two
linked fingerprints agree within T[p] bits on some partition. Correlated bits,
by the correlation matrix of all fingerprints, go to one partition. For every m
a dynamic programme allots the thresholds that minimise the estimated number of
probes and candidates (from the bits' frequencies over all fingerprints), and
the cheapest m is taken: short partitions looked up exactly for small corpora,
longer ones probed within a bit or two for large ones.

A fingerprint is filed under its value on each partition and probes all values
within the partition's threshold. Rows of one bucket meet in one task, which
verifies distances blockwise and emits a spanning forest of what it linked: a
bucket of n rows makes fewer than n links, never all pairs. A bucket of more
than HOT rows is cut into chunks, and every pair of chunks is a bucket of its
own, so no task gathers an unbounded group. Links then go through components().

Nulls and empty texts have no words: fingerprint zero, linked like any other.
Null doc_ids take part; a component whose ids are all null has a null id. Ties
and repeated rows share fingerprints. An empty table gives an empty result.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import ship_by_value, written
from .components import components

ship_by_value(__name__)

BITS = 64
HOT = 8192
SIDE = 2048


def fingerprint(text: str | None, shingle: int = 3, seed: int = 42) -> int:
    """Majority bits of the XXH64 hashes of word shingles, repeats included; as a signed integer."""
    words = [] if text is None else text.encode("utf-8", "surrogatepass").lower().split()
    if not words:
        return 0
    joined = b" ".join(words)
    stops = np.cumsum([len(w) + 1 for w in words]) - 1
    starts = [0, *(stops[:-1] + 1).tolist()]
    size = min(shingle, len(words))
    ends = stops.tolist()[size - 1 :]
    digest = xxhash.xxh64_intdigest
    counts, n = np.zeros(BITS, dtype=np.int64), len(ends)
    for k in range(0, n, 1 << 15):
        hashes = np.array([digest(joined[a:b], seed) for a, b in zip(starts[k : k + (1 << 15)], ends[k : k + (1 << 15)], strict=False)], dtype=np.uint64)
        counts += np.unpackbits(hashes.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    value = sum(1 << i for i in np.flatnonzero(2 * counts > n).tolist())
    return value - (1 << 64) if value >= 1 << 63 else value


def with_fingerprint(docs: DataFrame, shingle: int = 3, seed: int = 42) -> DataFrame:
    """(doc_id, fp)."""

    @F.pandas_udf("long")
    def fp(text: pd.Series) -> pd.Series:
        return pd.Series([fingerprint(t, shingle, seed) for t in text], dtype="int64")

    return docs.select("doc_id", fp("text").alias("fp"))


def bit_statistics(fps: DataFrame) -> tuple[int, np.ndarray]:
    """Number of fingerprints, and how many have both bits i and j, over all of them."""

    def count(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        total, n = np.zeros((BITS, BITS), dtype=np.int64), 0
        for batch in batches:
            bits = np.unpackbits(batch["fp"].to_numpy(dtype=np.int64).view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").astype(np.float32)
            total += (bits.T @ bits).astype(np.int64)
            n += len(bits)
        i, j = np.triu_indices(BITS)
        yield pd.DataFrame({"i": np.append(i, -1).astype(np.int32), "j": np.append(j, -1).astype(np.int32), "n": np.append(total[i, j], n)})

    rows = fps.select("fp").mapInPandas(count, "i int, j int, n long").groupBy("i", "j").agg(F.sum("n").alias("n")).collect()
    both, n = np.zeros((BITS, BITS)), 0
    for i, j, c in rows:  # at most 64 * 65 / 2 + 1 rows
        if i < 0:
            n = c
        else:
            both[i, j] = both[j, i] = c
    return n, both


def partitions(n: int, both: np.ndarray, m: int) -> list[list[int]]:
    """Bits in m groups of near-equal size, correlated ones together."""
    p = np.diag(both) / max(1, n)
    spread = np.sqrt(np.maximum(p * (1 - p), 1e-12))
    corr = np.abs((both / max(1, n) - np.outer(p, p)) / np.outer(spread, spread))
    np.fill_diagonal(corr, 0)
    left, out = set(range(BITS)), []
    for k in range(m):
        size = (len(left) + m - k - 1) // (m - k)
        rest = sorted(left)
        group = [max(rest, key=lambda b: (corr[b, rest].sum(), -b))]
        while len(group) < size:
            rest = sorted(left - set(group))
            group.append(max(rest, key=lambda b: (corr[b, group].mean(), -b)))
        left -= set(group)
        out.append(sorted(group))
    return out


def allocate(n: int, both: np.ndarray, groups: list[list[int]], tau: int, probe_cost: float = 20.0, share: float = 1.0) -> tuple[float, list[int]]:
    """Estimated cost and thresholds of the partitions, by dynamic programming on the sum so far.

    A probe costs as much as `probe_cost` comparisons; `share` of all pairs can meet.
    """
    p = np.diag(both) / max(1, n)
    differ = 2 * p * (1 - p)
    goal, best = tau - len(groups) + 1, {0: (0.0, [])}
    for group in groups:
        chance = np.ones(1)
        for b in group:
            chance = np.convolve(chance, [1 - differ[b], differ[b]])
        options = [(-1, 0.0)]
        for t in range(tau + 1):
            probes = sum(math.comb(len(group), k) for k in range(t + 1))
            options.append((t, probe_cost * max(1, n) * probes + share * n * n / 2 * float(chance[: t + 1].sum())))
        after: dict[int, tuple[float, list[int]]] = {}
        for done, (cost, chosen) in best.items():
            for t, more in options:
                if done + t not in after or cost + more < after[done + t][0]:
                    after[done + t] = (cost + more, [*chosen, t])
        best = after
    return best[goal]


def plan(n: int, both: np.ndarray, tau: int, most: int = 6, probe_cost: float = 20.0, share: float = 1.0) -> list[tuple[list[int], int]]:
    """The cheapest (bits, threshold) partitions over all numbers of partitions up to `most`."""
    choices = []
    for m in range(1, min(most, BITS) + 1):
        groups = partitions(n, both, m)
        cost, thresholds = allocate(n, both, groups, tau, probe_cost, share)
        choices.append((cost, m, list(zip(groups, thresholds, strict=True))))
    return [(g, t) for g, t in min(choices, key=lambda c: c[:2])[2] if t >= 0]


def _signed(x: int) -> int:
    return x - (1 << 64) if x >= 1 << 63 else x


def filed(fps: DataFrame, parts: list[tuple[list[int], int]], carried: tuple[str, ...] = ()) -> DataFrame:
    """(part, bucket, fp, carried columns): each fingerprint under its own value and those it probes, on every partition."""
    out = None
    for no, (group, t) in enumerate(parts):
        mask = sum(1 << b for b in group)
        flips = [sum(1 << b for b in c) for k in range(t + 1) for c in combinations(group, k)]
        own = F.col("fp").bitwiseAND(F.lit(_signed(mask)))
        flip = F.explode(F.array(*[F.lit(_signed(x)) for x in flips])) if len(flips) > 1 else F.lit(0).cast("long")
        rows = fps.select("fp", *carried, flip.alias("flip")).select(F.lit(no).alias("part"), own.bitwiseXOR(F.col("flip")).alias("bucket"), "fp", *carried)
        out = rows if out is None else out.unionByName(rows)
    return out


def _labels(n: int, a: np.ndarray, b: np.ndarray, start: np.ndarray | None = None) -> np.ndarray:
    """Least member of each row's component, under links a - b and a labelling so far."""
    label = np.arange(n) if start is None else start.copy()
    while len(a):
        la, lb = label[a], label[b]
        open_ = la != lb
        a, b, la, lb = a[open_], b[open_], la[open_], lb[open_]
        low = np.minimum(la, lb)
        np.minimum.at(label, la, low)
        np.minimum.at(label, lb, low)
        while True:
            up = label[label]
            if np.array_equal(up, label):
                break
            label = up
    return label


def forest(fps: np.ndarray, group: np.ndarray, tau: int) -> tuple[np.ndarray, np.ndarray]:
    """Links (row, row) that span the components of rows of one group within tau bits; rows come sorted by group."""
    n = len(fps)
    first = np.flatnonzero(np.concatenate(([True], group[1:] != group[:-1])))
    sizes = np.diff(np.append(first, n))
    size_of = np.repeat(sizes, sizes)
    small = size_of <= 256
    found_a, found_b = [np.zeros(0, dtype=np.int64)], [np.zeros(0, dtype=np.int64)]
    top = int(sizes[sizes <= 256].max(initial=1))
    for lag in range(1, top):  # small groups: neighbours at every distance
        a = np.flatnonzero(small[: n - lag] & (group[: n - lag] == group[lag:]))
        if not len(a):
            continue
        a = a[np.bitwise_count(fps[a] ^ fps[a + lag]) <= tau]
        found_a.append(a)
        found_b.append(a + lag)
    label = _labels(n, np.concatenate(found_a), np.concatenate(found_b))
    for at, size in zip(first[sizes > 256], sizes[sizes > 256], strict=True):  # large ones: block by block
        for i in range(at, at + size, SIDE):
            for j in range(i, at + size, SIDE):
                x, y = fps[i : min(i + SIDE, at + size)], fps[j : min(j + SIDE, at + size)]
                a, b = np.nonzero(np.bitwise_count(x[:, None] ^ y[None, :]) <= tau)
                label = _labels(n, a + i, b + j, label)
    a = np.flatnonzero(label != np.arange(n))
    return a, label[a]


def links(fps: DataFrame, tau: int = 3, parts: list | None = None) -> DataFrame:
    """Links (a, b) whose components are those of all pairs of distinct fingerprints within tau bits."""
    fps = fps.select("fp").distinct()
    parts = parts or plan(*bit_statistics(fps), tau)
    rows = filed(fps, parts)
    crowded = rows.groupBy("part", "bucket").count().where(F.col("count") > HOT)
    crowded = written(crowded.select(F.col("part").alias("__p"), F.col("bucket").alias("__b"), F.ceil(F.col("count") / (HOT // 2)).cast("int").alias("chunks")), "crowded")
    n_crowded = crowded.count()
    if n_crowded:
        hot = F.broadcast(crowded) if n_crowded <= 100_000 else crowded
        rows = rows.join(hot, (F.col("part") == F.col("__p")) & (F.col("bucket") == F.col("__b")), "left")
        own = F.pmod(F.xxhash64("fp"), F.col("chunks")).cast("int")
        rows = rows.withColumn("own", F.coalesce(own, F.lit(0))).withColumn("other", F.explode(F.sequence(F.lit(0), F.coalesce("chunks", F.lit(1)) - 1)))
        chunk = F.least("own", "other") * 65536 + F.greatest("own", "other")
    else:
        chunk = F.lit(0)
    rows = rows.select(F.xxhash64("part", "bucket", chunk.cast("long").alias("c")).alias("key"), "fp")

    def verify(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        """Rows come sorted by key, so a group ends where the key changes; at most one group is carried over."""
        kept_k, kept_f = [], []
        for batch in batches:
            kept_k.append(batch["key"].to_numpy(dtype=np.int64))
            kept_f.append(batch["fp"].to_numpy(dtype=np.int64))
            if sum(map(len, kept_k)) >= 200_000:
                keys, fp = np.concatenate(kept_k), np.concatenate(kept_f)
                stop = int(np.searchsorted(keys, keys[-1]))
                kept_k, kept_f = [keys[stop:]], [fp[stop:]]
                yield emit(keys[:stop], fp[:stop])
        if kept_k:
            yield emit(np.concatenate(kept_k), np.concatenate(kept_f))

    def emit(keys: np.ndarray, fp: np.ndarray) -> pd.DataFrame:
        if not len(keys):
            return pd.DataFrame({"a": [], "b": []}).astype("int64")
        a, b = forest(fp.view(np.uint64), keys, tau)
        return pd.DataFrame({"a": fp[a], "b": fp[b]})

    # groups of one row make no link; they are left out by the sort, not by another shuffle
    return rows.repartition("key").sortWithinPartitions("key").mapInPandas(verify, "a long, b long")


def groups(docs: DataFrame, tau: int = 3, shingle: int = 3, seed: int = 42) -> DataFrame:
    """(doc_id, fp, component_id), a row for each row of docs."""
    marked = written(with_fingerprint(docs, shingle, seed), "fingerprints")
    each = written(marked.groupBy("fp").agg(F.min("doc_id").alias("least")), "distinct")
    roots = components(links(each, tau)).select(F.col("node").alias("fp"), "root")
    rooted = each.join(roots, "fp", "left").withColumn("root", F.coalesce("root", "fp"))
    least = rooted.groupBy("root").agg(F.min("least").alias("component_id"))
    of_fp = written(rooted.join(least, "root").select("fp", "component_id"), "groups")
    return marked.join(of_fp, "fp").select("doc_id", "fp", "component_id")


def row_tie(docs: DataFrame):
    """A hash of all columns, which tells rows of one doc_id apart."""
    return F.xxhash64(*[F.col(c) for c in docs.columns]).alias("tie")


def keep_least(docs: DataFrame, marked: DataFrame, roots: DataFrame) -> DataFrame:
    """One row of docs for each group: the least doc_id, nulls last; of its rows the least tie, and of equal rows one.

    marked has (doc_id, tie, node) for each row of docs, roots (node, root) for nodes that have a link.
    """
    rooted = marked.join(roots, "node", "left").withColumn("root", F.coalesce("root", "node"))
    best = F.min(F.struct(F.col("doc_id").isNull().alias("none"), F.col("doc_id").alias("id"), F.col("tie").alias("t")))
    kept = written(rooted.groupBy("root").agg(best.alias("best")).select(F.col("best.id").alias("__i"), F.col("best.t").alias("__t")), "kept")
    tied = docs.withColumn("__tie", row_tie(docs))
    found = tied.join(kept, (F.col("__tie") == F.col("__t")) & F.col("doc_id").cast("long").eqNullSafe(F.col("__i")), "left_semi")
    twice = marked.groupBy("doc_id", "tie").count().where("count > 1").select(F.col("tie").alias("__tie")).distinct()
    if twice.isEmpty():
        return found.select(*docs.columns)
    twice = written(twice, "twice")
    once = found.join(twice, "__tie", "left_semi").dropDuplicates(["doc_id", "__tie"])
    return found.join(twice, "__tie", "left_anti").unionByName(once).select(*docs.columns)


def keep_first(docs: DataFrame, tau: int = 3, shingle: int = 3, seed: int = 42) -> DataFrame:
    """One row of docs for each group of groups(): the least doc_id, nulls last; of equal rows one."""

    @F.pandas_udf("long")
    def fp(text: pd.Series) -> pd.Series:
        return pd.Series([fingerprint(t, shingle, seed) for t in text], dtype="int64")

    marked = written(docs.select(F.col("doc_id").cast("long").alias("doc_id"), row_tie(docs), fp("text").alias("node")), "marked")
    roots = components(links(marked.select(F.col("node").alias("fp")).distinct(), tau))
    return keep_least(docs, marked, roots)
