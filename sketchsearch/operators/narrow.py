"""What local and evaluation do, over the narrow rows of a repository (builders.packed): one pass, and ids only for what is returned.

Candidates and lower bounds of all projects of a batch are found at once, so a project
that cannot reach the first k costs no more than its share of a few array operations.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..builders import packed
from ..functions import metamodel
from ..functions.distance import edit
from ..plans import evaluation
from ..schema import QEDGES, SearchParams
from . import baselines, batch, candidates, local

#: Rows that a pass over the repository collects before any is made: queries' labels, and what judges know of labels.
SHARED_ROWS = local.BROADCAST_PAIRS


class Found:
    """Verified labels as arrays, looked up for the vertices of many projects."""

    def __init__(self, rows: pd.DataFrame):
        self.by = {}
        for key, group in rows.groupby(["query_id", "qv"]):
            ids = group["label"].to_numpy(dtype=np.int64)
            order = np.argsort(ids)
            self.by[key] = ids[order], group["dist"].to_numpy(dtype=float)[order]

    def among(self, key: tuple, labels: np.ndarray, number: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The vertices that a query vertex accepts, with distances; labels are the distinct ones and number has each vertex's."""
        if key not in self.by or not len(labels):
            return np.zeros(0, dtype=np.int64), np.zeros(0)
        ids, dist = self.by[key]
        at = np.minimum(np.searchsorted(ids, labels), len(ids) - 1)
        hit = ids[at] == labels
        rows = np.flatnonzero(hit[number])
        return rows, dist[at[number[rows]]]


def search(repo: packed.Repository, matched: DataFrame, queries: DataFrame, qedges: DataFrame, p: SearchParams) -> DataFrame:
    """local.search() of the repository's projects; unlike there, neighbourhoods and completions have ends of edges that are no vertices, as by joins."""
    return searches(repo, [(matched, p)], queries, qedges).drop("variant")


def searches(repo: packed.Repository, asked: list[tuple[DataFrame, SearchParams]], queries: DataFrame, qedges: DataFrame) -> DataFrame:
    """search() for each (matched, options) in one pass over the rows; `variant` is its place in the list. A table that several of them name is collected once."""
    if not all(p.injective for _, p in asked):
        raise ValueError("patterns with repeated vertices take the join-based operators")
    spark = repo.rows.sparkSession
    tables = {id(m): m for m, _ in asked}
    few = {k: m.select("query_id", "qv", "label", "dist").limit(SHARED_ROWS + 1).toPandas() for k, m in tables.items()}
    out, shared = None, {k: spark.sparkContext.broadcast(pdf) for k, pdf in few.items() if len(pdf) <= SHARED_ROWS}
    runs, counts = [], {}
    for i, (m, p) in enumerate(asked):
        k = id(m)
        if k not in shared:
            part = local.search(repo.projects, m, queries, qedges, p).select(F.lit(i).alias("variant"), *NAMES)
            out = part if out is None else out.unionByName(part)
            continue
        if p.order == "fewest" and k not in counts:
            counts[k] = _counts(repo, shared[k])
        runs.append((i, k, p, local.sketches(queries, qedges, counts[k] if p.order == "fewest" else None)))
    if not runs:
        return out
    runs.sort(key=lambda r: (r[2].hops, r[2].reading))  # neighbourhoods are kept for one kind at a time

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = {k: Found(pdf.value) for k, pdf in shared.items()}
        best = {i: {s.query_id: local.Best(None if p.normalise else p.k) for s in sketches} for i, _, p, sketches in runs}
        for b in packed.batches_of(batches, True):  # paths lead through accounts that are no vertices, as by joins
            kept: dict = {"labels": np.unique(b.labels, return_inverse=True), "sizes": list(batch.classes(b))}
            kind = None
            for i, k, p, sketches in runs:
                if kind != (p.hops, p.reading):
                    kind, kept["bits"] = (p.hops, p.reading), {}
                rows = _searched(b, known[k], sketches, best[i], max((s.size for s in sketches), default=0), p, kept)
                yield from pa.Table.from_pylist([dict(zip(FOUND.names, (i, *r), strict=True)) for r in rows], FOUND).to_batches()

    found = repo.rows.mapInArrow(run, "variant int, " + local.FOUND)
    return found if out is None else found.unionByName(out)


def _counts(repo: packed.Repository, shared) -> dict[tuple, int]:
    """How many vertices each query vertex (query_id, qv) accepts."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known, n = Found(shared.value), {}
        for b in packed.batches_of(batches):
            labels, number = np.unique(b.labels, return_inverse=True)
            for key in known.by:
                n[key] = n.get(key, 0) + len(known.among(key, labels, number)[0])
        yield from pa.Table.from_pylist([{"query_id": int(q), "qv": int(v), "n": c} for (q, v), c in n.items()], pa.schema([("query_id", pa.int32()), ("qv", pa.int32()), ("n", pa.int64())])).to_batches()

    rows = repo.rows.mapInArrow(run, "query_id int, qv int, n long").groupBy("query_id", "qv").agg(F.sum("n").alias("n"))
    return {(r[0], r[1]): r[2] for r in rows.collect()}  # a row for each query vertex


NAMES = [c.split()[0] for c in local.FOUND.split(", ")]
_KINDS = {"int": pa.int32(), "long": pa.int64(), "double": pa.float64(), "string": pa.string(), "array<string>": pa.list_(pa.string())}
FOUND = pa.schema([("variant", pa.int32()), *[(c.split()[0], _KINDS[c.split()[1]]) for c in local.FOUND.split(", ")]])


def _searched(b: packed.Projects, known: Found, sketches: list, best: dict, width: int, p: SearchParams, kept: dict | None = None) -> list[tuple]:
    """`kept` has what searches of other options over the same batch share: distinct labels, projects by size, and neighbourhoods of these hops and reading."""
    kept = kept or {"labels": np.unique(b.labels, return_inverse=True), "sizes": list(batch.classes(b)), "bits": {}}
    (labels, number), by_size, bits = kept["labels"], kept["sizes"], kept["bits"]
    flat = {"count": 1.0, "structural": 0.0}.get(p.costs)
    names, pending, made = b.project_ids().to_pylist(), [], {}
    texts = np.array(names, dtype=str)
    for s in sketches:
        own = [known.among((s.query_id, qv), labels, number) for qv in s.order]
        # no pattern of a project costs less: each query vertex at its cheapest, and edges that must be lost
        least = np.zeros((len(own), b.n))
        there = np.zeros((len(own), b.n), dtype=bool)
        for i, (rows, dist) in enumerate(own):
            least[i] = 1.0
            np.minimum.at(least[i], b.project[rows], np.minimum(dist if flat is None else flat, 1.0))
            there[i, b.project[rows]] = True
        cost = np.zeros(b.n) if p.normalise else least.sum(0)
        if not p.normalise:
            for x, y, *_ in s.edges:
                cost = cost + ~(there[x] & there[y])
        some = np.flatnonzero(there.any(0))
        starts = [np.searchsorted(rows, b.first) for rows, _ in own]
        paid = own if flat is None else [(rows, np.full(len(rows), flat)) for rows, _ in own]

        def bounded(some: np.ndarray, most: np.ndarray) -> np.ndarray:
            """Which projects of `some` can reach the distance `most`, by bounds that also go into `cost`."""
            open_ = np.zeros(b.n, dtype=bool)
            open_[some] = True
            for words, projects in by_size:
                projects = projects[open_[projects] & (cost[projects] <= most[projects])]
                if len(projects):
                    few = batch.lowest(_bits(b, bits, words, by_size, p), s, [(rows[ok], dist[ok]) for rows, dist in paid for ok in [np.isin(b.project[rows], projects)]], p, most, packed.ETYPES)
                    cost[projects] = few[projects]
            return some[cost[some] <= most[some]]

        def in_turn(some: np.ndarray) -> list[int]:
            near = np.round(cost, 9)
            return sorted(some.tolist(), key=lambda i: (near[i], names[i]), reverse=True)

        told = not batch.serves(p)
        if not told:
            most = np.minimum(best[s.query_id].limits(texts), _alone(b, s, paid, p) + local.ROUND)
            if np.isfinite(most).all():
                some, told = bounded(some, most), True
        todo = in_turn(some)
        while todo:  # ties of later projects then fall away
            if not told and len(best[s.query_id].rows) == p.k:  # the first projects have given k patterns
                todo, told = in_turn(bounded(np.array(todo), best[s.query_id].limits(texts))), True
                continue
            i = todo.pop()
            limit = best[s.query_id].limit(names[i])
            if cost[i] > limit:
                continue
            if i not in made:
                lo, hi = b.first_edge[i], b.first_edge[i + 1]
                kinds = b.kinds[lo:hi]
                made[i] = local.Project(int(b.first[i + 1] - b.first[i]), b.src[lo:hi] - b.first[i], b.dst[lo:hi] - b.first[i], kinds, kinds > 0, list(packed.ETYPES), p.hops, p.reading)
            cands = [(rows[st[i] : st[i + 1]] - b.first[i], dist[st[i] : st[i + 1]]) for (rows, dist), st in zip(own, starts, strict=True)]
            one = local.Local(made[i], s, cands, p, limit)
            one.run()
            if one.kept:
                best[s.query_id].add(one._narrow(), names[i])
                one.groups = one.cands = None
                pending.append((s, one, i))
    # rows are written out once the whole batch has narrowed what is of interest
    out, ids = [], {}
    for s, one, i in pending:
        limit = best[s.query_id].limit(names[i])
        if not (one.kept[0][0] <= limit).any():
            continue
        if i not in ids:
            ids[i] = b.ids(np.arange(b.first[i], b.first[i + 1])).to_pylist()
        out += [(s.query_id, names[i], key, slots, extra, *counts, ged) for key, slots, extra, counts, ged in one.result(ids[i], width, limit)]
    return out


def _bits(b: packed.Projects, made: dict, words: int, by_size: list, p: SearchParams) -> batch.Bits:
    if words not in made:
        made[words] = batch.Bits(b, words, dict(by_size)[words], p.hops, p.reading)
    return made[words]


def _alone(b: packed.Projects, s: local.Sketch, paid: list, p: SearchParams) -> float:
    """A distance that k patterns do not exceed: each candidate of the last query vertex is a pattern by itself."""
    rows, dist = paid[-1]
    if p.rule in ("suffix", "all") or len(b.loops) or not len(rows):
        return np.inf
    vertices, at = np.unique(b.vertex[rows], return_inverse=True)
    if len(vertices) < p.k:
        return np.inf
    worst = np.zeros(len(vertices))
    np.maximum.at(worst, at, dist)
    return float(np.partition(worst, p.k - 1)[p.k - 1]) + s.size - 1 + len(s.edges)


def counted(repo: packed.Repository, sets: dict[str, DataFrame]) -> DataFrame | None:
    """(query_id, qv, project_id, <name>...): for each project with candidates, how many distinct vertices the labels (query_id, qv, label) of each named set admit, and all sets at once (`every`). None if the sets are too large to share."""
    rows = {name: df.select("query_id", "qv", "label").distinct().limit(SHARED_ROWS + 1).toPandas() for name, df in sets.items()}
    if max(map(len, rows.values())) > SHARED_ROWS:
        return None
    shared = repo.rows.sparkSession.sparkContext.broadcast({name: pdf.assign(dist=0.0) for name, pdf in rows.items()})
    names = [*sets, "every"]
    schema = pa.schema([("query_id", pa.int32()), ("qv", pa.int32()), ("project_id", pa.string()), *[(n, pa.int64()) for n in names]])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = {name: Found(pdf) for name, pdf in shared.value.items()}
        keys = sorted(set().union(*[f.by for f in known.values()]))
        for b in packed.batches_of(batches):
            labels, number = np.unique(b.labels, return_inverse=True)
            ids = b.project_ids()
            for q, v in keys:
                hits, every = [], np.ones(len(b.vertex), dtype=bool)
                for f in known.values():
                    has = np.zeros(len(b.vertex), dtype=bool)
                    has[b.vertex[f.among((q, v), labels, number)[0]]] = True  # an id may have several labels
                    hits.append(has)
                    every &= has
                n = [np.bincount(b.project[np.flatnonzero(h)], minlength=b.n) for h in (*hits, every)]
                some = np.flatnonzero(np.any(n, axis=0))
                if len(some):
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(len(some), x, dtype=np.int32)) for x in (q, v)] + [ids.take(pa.array(some))] + [pa.array(x[some]) for x in n], schema=schema)

    return repo.rows.mapInArrow(run, "query_id int, qv int, project_id string, " + ", ".join(f"{n} long" for n in names))


def occurrences(repo: packed.Repository, matched: DataFrame) -> DataFrame | None:
    """(query_id, project_id, n): vertices that labels of matched (query_id, qv, label) admit, once for each query vertex. None if matched is too large to share."""
    few = matched.select("query_id", "qv", "label").limit(SHARED_ROWS + 1).toPandas()
    if len(few) > SHARED_ROWS:
        return None
    shared = repo.rows.sparkSession.sparkContext.broadcast(few.assign(dist=0.0))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = Found(shared.value)
        for b in packed.batches_of(batches):
            labels, number = np.unique(b.labels, return_inverse=True)
            ids, n = b.project_ids(), {}
            for q, v in known.by:
                n[q] = n.get(q, 0) + np.bincount(b.project[known.among((q, v), labels, number)[0]], minlength=b.n)
            for q, counts in n.items():
                some = np.flatnonzero(counts)
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(some), q, dtype=np.int32)), ids.take(pa.array(some)), pa.array(counts[some].astype(np.int64))], names=["query_id", "project_id", "n"])

    return repo.rows.mapInArrow(run, "query_id int, project_id string, n long")


def judged(repo: packed.Repository, queries: DataFrame, qedges: DataFrame) -> DataFrame:
    """(segment_id, scores): evaluation.judges() of every segment, `scores` having (query_id, judge, score)."""
    rows, ids, rest = _judged(repo, queries, qedges)
    if rows is None:
        return _by_segment(rest)
    keys = [(q, j) for q in ids for j, *_ in evaluation.JUDGES]
    scores = F.array(*[F.struct(F.lit(q).alias("query_id"), F.lit(j).alias("judge"), F.get("s", F.lit(i)).cast("int").alias("score")) for i, (q, j) in enumerate(keys)])
    out = rows.select("segment_id", scores.alias("scores"))
    return out if rest is None else out.unionByName(_by_segment(rest))


def judges(repo: packed.Repository, queries: DataFrame, qedges: DataFrame) -> DataFrame:
    """(query_id, segment_id, judge, score): judged(), a score a row."""
    rows, ids, rest = _judged(repo, queries, qedges)
    if rows is None:
        return rest
    keys = [(q, j) for q in ids for j, *_ in evaluation.JUDGES]
    of = lambda i: F.get(F.array(*[F.lit(k[i]) for k in keys]), F.col("at"))
    out = rows.select("segment_id", F.posexplode("s").alias("at", "score")).select(of(0).alias("query_id"), "segment_id", of(1).alias("judge"), F.col("score").cast("int").alias("score"))
    return out if rest is None else out.unionByName(rest)


def relevance(repo: packed.Repository, queries: DataFrame, qedges: DataFrame) -> DataFrame:
    """(query_id, segment_id, relevance): evaluation.merge() of judges(), the judges' scores being put together in the pass that gives them."""
    rows, ids, rest = _judged(repo, queries, qedges, merged=True)
    if rows is None:
        return evaluation.merge(rest)
    out = rows.select("segment_id", F.posexplode("s").alias("at", "relevance"))
    out = out.select(F.get(F.array(*[F.lit(q) for q in ids]), F.col("at")).alias("query_id"), "segment_id", F.col("relevance").cast("long").alias("relevance"))
    return out if rest is None else out.unionByName(evaluation.merge(rest))


def _judged(repo: packed.Repository, queries: DataFrame, qedges: DataFrame, merged: bool = False) -> tuple[DataFrame | None, list[int], DataFrame | None]:
    """(segment_id, s) with the scores by query and judge, or one for each query, of segments of projects that have a row; the queries; and evaluation.judges() of what is left to joins."""
    spark = repo.rows.sparkSession
    asked = queries.where("name is not null").select("query_id", F.col("name").alias("q_name")).distinct()
    types = {(r[0], r[1]): r[2] for r in queries.select("query_id", "qv", "type").collect()}
    ids = sorted({q for q, _ in types})
    wanted = sorted({(r[0], types[r[0], r[1]], r[3], types[r[0], r[2]]) for r in qedges.collect() if types.get((r[0], r[1])) is not None and types.get((r[0], r[2])) is not None and r[3] in packed.ETYPES})
    n_triples = _sizes(sorted({(r[0], types[r[0], r[1]], r[3], types[r[0], r[2]]) for r in qedges.collect() if (r[0], r[1]) in types and (r[0], r[2]) in types}, key=str))
    words = sorted(map(tuple, asked.collect()))
    n_names = _sizes(words)
    names = repo.labels.where("name is not null").crossJoin(F.broadcast(asked)).withColumn("d", edit(F.col("q_name"), F.col("name"))).where("d <= 0.5").select("query_id", "q_name", "label", "d").limit(SHARED_ROWS + 1).toPandas()
    kinds = repo.labels.where(F.col("type").isin(sorted({t for w in wanted for t in (w[1], w[3])}))).select("label", "type").limit(SHARED_ROWS + 1).toPandas()
    large = repo.large
    if max(len(names), len(kinds)) > SHARED_ROWS:
        return None, ids, evaluation.judges(repo.graph.vertices, repo.graph.edges, queries, qedges)
    shared = spark.sparkContext.broadcast((names, kinds))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names, kinds = shared.value
        near = Found(names.rename(columns={"q_name": "qv", "d": "dist"}))
        of_type = {t: np.sort(g["label"].to_numpy(dtype=np.int64)) for t, g in kinds.groupby("type")}
        for b in packed.batches_of(batches):
            segments = np.flatnonzero(b.holder == np.arange(len(b.holder)))
            at = np.full(len(b.holder), -1, dtype=np.int64)
            at[segments] = np.arange(len(segments))
            inside = np.where(b.holder >= 0, at[b.holder], -1)
            labels, number = np.unique(b.labels, return_inverse=True)
            scores = _scores(b, near, of_type, labels, number, inside, len(segments), ids, words, n_names, wanted, n_triples)
            if merged:  # a half is rounded up, as round() does
                scores = np.floor(scores.reshape(len(segments), len(ids), -1).mean(2) + 0.5).astype(np.int8)
            flat = pa.ListArray.from_arrays(pa.array(np.arange(len(segments) + 1, dtype=np.int32) * scores.shape[1]), pa.array(scores.ravel()))
            yield pa.RecordBatch.from_arrays([b.ids(segments), flat], names=["segment_id", "s"])

    rows = repo.rows.mapInArrow(run, "segment_id string, s array<tinyint>")
    if large.isEmpty():
        return rows, ids, None
    return rows, ids, evaluation.judges(*(t.join(large, "project_id", "left_semi") for t in (repo.graph.vertices, repo.graph.edges)), queries, qedges)


def _by_segment(rows: DataFrame) -> DataFrame:
    return rows.groupBy("segment_id").agg(F.collect_list(F.struct("query_id", "judge", "score")).alias("scores"))


def _sizes(rows: list[tuple]) -> dict:
    out: dict = {}
    for q, *_ in rows:
        out[q] = out.get(q, 0) + 1
    return out


def _scores(b, near, of_type, labels, number, inside, n, ids, words, n_names, wanted, n_triples) -> np.ndarray:
    """Of each segment and (query, judge)."""
    seen: dict = {}

    def of(label_type: str) -> np.ndarray:
        if label_type not in seen:
            own = of_type.get(label_type, np.zeros(0, dtype=np.int64))
            seen[label_type] = np.isin(labels, own)[number]
        return seen[label_type]

    met = {q: np.zeros(n, dtype=np.int64) for q in ids}
    for q, a, etype, c in wanted:
        rows = np.flatnonzero(b.kinds == packed.ETYPES.index(etype))
        rows = rows[of(a)[b.src[rows]] & of(c)[b.dst[rows]]]
        holds = np.zeros(n, dtype=bool)
        holder = inside[b.src[rows]]
        holds[holder[holder >= 0]] = True
        met[q] += holds
    hits = {(q, j): np.zeros(n, dtype=np.int64) for q in ids for j, *_ in evaluation.JUDGES}
    for q, word in words:
        rows, dist = near.among((q, word), labels, number)
        good = inside[rows] >= 0
        rows, dist = rows[good], dist[good]
        for j, t, _ in evaluation.JUDGES:
            holds = np.zeros(n, dtype=bool)
            holds[inside[rows[dist <= t]]] = True
            hits[q, j] += holds
    out = np.zeros((n, len(hits)), dtype=np.int8)
    for i, ((q, j), h) in enumerate(hits.items()):
        share = next(s for k, _, s in evaluation.JUDGES if k == j)
        textual = (h > 0) & (h * 2 >= n_names.get(q, 0))
        structural = (met[q] > 0) & (met[q] >= n_triples.get(q, 0) * share)
        out[:, i] = np.where(textual & structural, 3, np.where(textual | structural, 1, 0))
    return out


def patterns(repo: packed.Repository, matched: DataFrame, queries: DataFrame, update: str) -> DataFrame | None:
    """(query_id, project_id, pattern_key): all patterns that expand.grow() makes of verified labels in the repository's projects. None if matched is too large to share."""
    few = matched.select("query_id", "qv", "label", "dist").limit(SHARED_ROWS + 1).toPandas()
    if len(few) > SHARED_ROWS:
        return None
    sketches = local.sketches(queries, queries.sparkSession.createDataFrame([], QEDGES))
    width = max((s.size for s in sketches), default=0)
    shared = repo.rows.sparkSession.sparkContext.broadcast(few)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = Found(shared.value)
        for b in packed.batches_of(batches, True):  # paths lead through accounts that are no vertices, as by joins
            labels, number = np.unique(b.labels, return_inverse=True)
            ids, made = b.project_ids(), [batch.Bits(b, words, projects, 2) for words, projects in batch.classes(b)]
            for s in sketches:
                own = [known.among((s.query_id, qv), labels, number) for qv in s.order]
                for bits in made:
                    for pats, _, _ in batch.grown(bits, own, update):
                        keys = [_slot(b, pats[:, i] if i < s.size else np.full(len(pats), -1)) for i in range(width)]
                        key = keys[0] if width == 1 else pc.binary_join_element_wise(*keys, ",")
                        yield pa.RecordBatch.from_arrays([pa.array(np.full(len(pats), s.query_id, dtype=np.int32)), ids.take(pa.array(b.project[pats.max(1)])), key], names=["query_id", "project_id", "pattern_key"])

    return repo.rows.mapInArrow(run, "query_id int, project_id string, pattern_key string")


def _slot(b: packed.Projects, slot: np.ndarray) -> pa.Array:
    """The ids of the vertices in a slot, - where it is empty."""
    vertices, at = np.unique(slot, return_inverse=True)
    ids = b.ids(vertices[vertices >= 0])
    if len(vertices) and vertices[0] < 0:
        ids = pa.concat_arrays([pa.array(["-"], pa.string()), ids])
    return ids.take(pa.array(at))


class Costs(baselines.Sketch):
    """A query graph whose vertex costs are those of verified labels."""

    def __init__(self, vertices: list[tuple], edges: list[tuple], costs: list[dict]):
        super().__init__(vertices, edges, {}, {})
        self.costs = costs

    def substitution(self, i: int, label) -> float | None:
        return self.costs[i].get(label)


def astar(repo: packed.Repository, type_dist: DataFrame, queries: DataFrame, qedges: DataFrame, radius: dict, k: int = 150, unit: str = "project", bound: str = "label", ranked: int | None = None) -> DataFrame:
    """baselines.astar() over the narrow rows, without a budget: a unit is searched best first unless its cheapest assignment is told from arrays of the whole batch.

    With k = 1 that is the answer for sketches of one or two vertices, whose slots and
    states are then not given; with `ranked` it spares units that are behind so many assignments.
    """
    verts, links = {}, {}
    for r in queries.orderBy("query_id", "qv").collect():
        verts.setdefault(r["query_id"], []).append((r["qv"], r["name"], r["type"], r["data"]))
    for r in qedges.distinct().collect():
        links.setdefault(r["query_id"], []).append((r["src_qv"], r["dst_qv"], r["etype"], r["is_link"]))
    old = lambda v, e: baselines.astar(v, e, queries, qedges, metamodel.distances("commerce"), radius, k, unit, bound, None, ranked)
    few = candidates.scan_labels(repo.labels, queries, type_dist, radius).select("query_id", "qv", "label", "dist").limit(SHARED_ROWS + 1).toPandas()
    if len(few) > SHARED_ROWS:
        return old(repo.graph.vertices, repo.graph.edges)
    shared = repo.rows.sparkSession.sparkContext.broadcast(few)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = Found(shared.value)
        sketches = {}
        for q, own in verts.items():
            costs = [dict(zip(*(x.tolist() for x in known.by[q, v[0]]), strict=True)) if (q, v[0]) in known.by else {} for v in own]
            sketches[q] = Costs(own, sorted(links.get(q, [])), costs)
        best = {q: local.Best(ranked) for q in sketches}
        for b in packed.batches_of(batches):
            yield from _assigned(b, sketches, known, best, k, unit, bound, ranked)

    out = repo.rows.mapInArrow(run, baselines.RESULT)
    if repo.large.isEmpty():
        return out
    return out.unionByName(old(*(t.join(repo.large, "project_id", "left_semi") for t in (repo.graph.vertices, repo.graph.edges))))


ASSIGNED = pa.schema([("query_id", pa.int32()), ("unit_id", pa.string()), ("slots", pa.list_(pa.string())), ("cost", pa.float64()), ("expanded", pa.int64()), ("cut", pa.bool_())])


def _assigned(b: packed.Projects, sketches: dict, known: Found, best: dict, k: int, unit: str, bound: str, ranked: int | None) -> Iterator[pa.RecordBatch]:
    labels, number = np.unique(b.labels, return_inverse=True)
    if unit == "project":
        of, n = b.project, b.n
        names = lambda units: b.project_ids().take(pa.array(units))
    else:
        heads = np.unique(b.vertex[b.holder[b.holder >= 0]])  # the orders, once for each id
        of, n = np.where(b.holder >= 0, np.searchsorted(heads, b.vertex[b.holder]), -1), len(heads)
        names = lambda units: b.ids(heads[units])
    order = np.argsort(of, kind="stable")
    first = np.searchsorted(of[order], np.arange(n + 1))
    edge_unit = np.where(of[b.src] == of[b.dst], of[b.src], -1)
    edge_order = np.argsort(edge_unit, kind="stable")
    first_edge = np.searchsorted(edge_unit[edge_order], np.arange(n + 1))
    for q, s in sketches.items():
        own = []
        for qv, *_ in s.vertices:
            rows, dist = known.among((q, qv), labels, number)
            own.append((rows[of[rows] >= 0], dist[of[rows] >= 0]))
        low, exact = _cheapest(b, s, own, of, n)
        if k == 1 and ranked is None and exact:
            some = np.flatnonzero(np.isfinite(low))
            if len(some):
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(some), q, dtype=np.int32)), names(some), pa.nulls(len(some), pa.list_(pa.string())), pa.array(low[some]), pa.nulls(len(some), pa.int64()), pa.array(np.zeros(len(some), dtype=bool))], schema=ASSIGNED)
            continue
        rows_out, some = [], np.flatnonzero(np.isfinite(low))
        if ranked is not None and len(best[q].rows) >= ranked:
            some = some[low[some] <= best[q].rows[-1][0] + local.ROUND]
        texts = dict(zip(some.tolist(), names(some).to_pylist(), strict=True)) if len(some) else {}
        near = np.round(low, 9)
        for i in sorted(some.tolist(), key=lambda i: (near[i], texts[i])):
            limit = best[q].limit(texts[i])
            if low[i] > limit:
                continue
            rows = order[first[i] : first[i + 1]]
            ids = b.ids(rows).to_pylist()
            at = dict(zip(b.vertex[rows].tolist(), ids, strict=True))
            edges: dict = {}
            for e in edge_order[first_edge[i] : first_edge[i + 1]].tolist():
                edges.setdefault((at[int(b.src[e])], at[int(b.dst[e])]), {})[packed.ETYPES[b.kinds[e]]] = bool(b.kinds[e] > 0)
            vertices = sorted(zip(ids, b.labels[rows].tolist(), strict=True))
            found, expanded, cut = baselines.best_first(s, vertices, edges, k, bound, None, limit)
            best[q].add([round(cost, 9) for _, cost in found], texts[i])
            rows_out += [(q, texts[i], list(slots), cost, expanded, cut) for slots, cost in found]
        if rows_out:
            yield pa.RecordBatch.from_pylist([dict(zip(ASSIGNED.names, r, strict=True)) for r in rows_out], schema=ASSIGNED)


def _cheapest(b: packed.Projects, s: baselines.Sketch, own: list, of: np.ndarray, n: int) -> tuple[np.ndarray, bool]:
    """For each unit a cost that no assignment is below (infinite if it has none), and whether it is that of the cheapest.

    The first two query vertices are assigned exactly: the states of the first are taken
    from the cheapest on and closed by their cheapest successor, until the least open state
    costs no less. Further vertices and edges add their cheapest cost.
    """
    size = len(s.vertices)
    v = len(b.vertex)
    cheap = np.full((size, v), np.inf)
    for i, (rows, dist) in enumerate(own):
        np.minimum.at(cheap[i], b.vertex[rows], dist)
    least = np.full((size, n), np.inf)
    for i, (rows, dist) in enumerate(own):
        np.minimum.at(least[i], of[rows], dist)
    some = np.isfinite(least).any(0)
    rest = np.minimum(least[2:], 1.0).sum(0)
    ends = [(s.at[a], s.at[c], t, li) for a, c, t, li in s.edges]
    if size == 1 or any(a == c for a, c, *_ in ends):
        low = np.where(some, np.minimum(least, 1.0).sum(0), np.inf)
        return (np.where(some, least[0], np.inf), True) if size == 1 and not ends else (low, False)
    for a, c, t, li in ends:  # an edge to a further vertex costs what the unit's cheapest such edge does
        if max(a, c) > 1:
            good = np.flatnonzero(np.isfinite(cheap[a][b.src]) & np.isfinite(cheap[c][b.dst]) & (of[b.src] == of[b.dst]) & (of[b.src] >= 0))
            kinds = b.kinds[good]
            same = kinds == packed.ETYPES.index(t) if t in packed.ETYPES else np.zeros(len(good), dtype=bool)
            edge = np.ones(n)
            np.minimum.at(edge, of[b.src[good]], np.where(same, 0.0, np.where(li & (kinds > 0), 0.5, 1.0)))
            rest = rest + edge
    pair = [e for e in ends if max(e[0], e[1]) == 1]
    lost = float(len(pair))
    # pairs that an edge joins, in the direction of a query edge
    ties = [(b.src, b.dst) if a == 0 else (b.dst, b.src) for a, *_ in pair] or [(b.src[:0], b.dst[:0])]
    u, w = np.concatenate([x for x, _ in ties]), np.concatenate([x for _, x in ties])
    good = np.isfinite(cheap[0][u]) & np.isfinite(cheap[1][w]) & (u != w) & (of[u] == of[w]) & (of[u] >= 0)
    key = np.unique(u[good] * v + w[good])
    u, w = key // v, key % v
    cost = np.zeros(len(key))
    for a, _, t, li in pair:
        x, y = (u, w) if a == 0 else (w, u)
        asked, cost_e = x * v + y, np.ones(len(key))
        if li:
            cost_e[np.isin(asked, (b.src * v + b.dst)[b.kinds > 0])] = 0.5
        if t in packed.ETYPES:
            cost_e[np.isin(asked, (b.src * v + b.dst)[b.kinds == packed.ETYPES.index(t)])] = 0.0
        cost = cost + cost_e
    joined = np.full(v, np.inf)  # the cheapest successor along an edge
    np.minimum.at(joined, u, cheap[1][w] + cost)
    # the cheapest other successor, for a vertex that is not the first vertex itself
    rows = np.flatnonzero(np.isfinite(cheap[1]) & (of >= 0))
    rows = rows[np.lexsort((cheap[1][rows], of[rows]))]
    top, second, place = np.full(n, -1), np.full(n, np.inf), np.searchsorted(of[rows], np.arange(n + 1))
    has = place[1:] > place[:-1]
    top[has] = rows[place[:-1][has]]
    two = place[1:] > place[:-1] + 1
    second[two] = cheap[1][rows[place[:-1][two] + 1]]
    states = np.flatnonzero(np.isfinite(cheap[0]) & (of >= 0))
    unit = of[states]
    f = cheap[0][states] + np.minimum(least[1][unit], 1.0)
    out = np.minimum(1.0 + lost + least[1], np.inf)  # the first vertex deleted
    if size > 2:
        out = np.minimum(out, 2.0 + lost)
    by = np.lexsort((f, unit))
    states, unit, f = states[by], unit[by], f[by]
    new = np.ones(len(f), dtype=bool)
    new[1:] = (unit[1:] != unit[:-1]) | (f[1:] != f[:-1])
    rank = np.cumsum(new)
    start = np.full(n, np.iinfo(np.int64).max)
    np.minimum.at(start, unit, rank)
    rank = rank - start[unit]
    while len(states):
        now = rank == rank.min()
        x, y = states[now], unit[now]
        other = np.where(top[y] == x, second[y], least[1][y])
        np.minimum.at(out, y, cheap[0][x] + np.minimum(joined[x], np.minimum(other, 1.0) + lost))
        left = ~now & (f < out[unit])
        states, unit, f, rank = states[left], unit[left], f[left], rank[left]
    return np.where(some, out + rest, np.inf), size == 2
