"""Expansion and scoring inside each project: one pass over packed projects, no exchange at query time.

The index packs a project into one row: its vertices' label ids and its edges as
arrays. A search maps label ids to the verified labels of the query and then does
everything that lies inside a project in one task: neighbourhoods, growth,
completion, induced edges, edit operation counts and the project's best patterns.

Growth goes depth first over blocks of patterns. Each block has a lower bound of the
edit distance of all it can become: distances of filled slots, query vertices passed
over, query edges that are lost or cost something for certain, and completing
vertices that no later slot can absorb. A block above the k-th best distance found so
far in this task cannot reach the first k and goes; ties stay, so ranks are exact and
do not depend on how projects are dealt to tasks.

Projects of more than MAX_VERTICES vertices are not packed; they take the join-based
operators of expand and subgraph.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..schema import ATTRIBUTES, SearchParams

MAX_VERTICES = 1024
#: Verified labels are broadcast up to this many (query vertex, label) pairs of 24 bytes, and joined to the projects beyond.
BROADCAST_PAIRS = 1_000_000
BLOCK = 4_000_000  # cells of a block's working table
ROUND = 5e-10  # distances are compared as rounded to nine places
PACKED = "project_id string, vertex_ids array<string>, labels array<long>, etypes array<string>, src array<int>, dst array<int>, kind array<int>, link array<boolean>"
FOUND = "query_id int, project_id string, pattern_key string, slots array<string>, extra array<string>, vs long, vd long, vi long, es long, ed long, ei long, ged double"


def label_id(attributes=ATTRIBUTES) -> Column:
    """An id of a vertex's attribute values, a missing one being a value of its own."""
    return F.xxhash64(*[x for a in attributes for x in (F.col(a).isNull(), F.col(a))])


def labels(vertices: DataFrame) -> DataFrame:
    """(label, name, type, data, n): the distinct attribute triples, with the number of their vertices."""
    return vertices.groupBy(*ATTRIBUTES).agg(F.count("*").alias("n")).select(label_id().alias("label"), *ATTRIBUTES, "n")


def large_projects(vertices: DataFrame) -> DataFrame:
    """(project_id): those with more than MAX_VERTICES vertices."""
    return vertices.groupBy("project_id").count().where(F.col("count") > MAX_VERTICES).select("project_id")


def pack(vertices: DataFrame, edges: DataFrame) -> DataFrame:
    """A row for each project of at most MAX_VERTICES vertices; vertices come in order of their ids, edges are distinct."""
    small = vertices.groupBy("project_id").agg(F.count("*").alias("n")).where(F.col("n") <= MAX_VERTICES)
    kept = vertices.join(small.select("project_id"), "project_id", "left_semi")
    v = kept.groupBy("project_id").agg(F.sort_array(F.collect_list(F.struct("vertex_id", label_id().alias("label")))).alias("v"))
    links = edges.join(small.select("project_id"), "project_id", "left_semi")
    e = links.groupBy("project_id").agg(F.sort_array(F.collect_set(F.struct("src", "dst", "etype", "is_link"))).alias("e"))
    rows = v.join(e, "project_id", "left").select("project_id", F.col("v.vertex_id").alias("vertex_ids"), F.col("v.label").alias("labels"), F.col("e.src").alias("src"), F.col("e.dst").alias("dst"), F.col("e.etype").alias("etype"), F.col("e.is_link").alias("link"))
    return rows.mapInPandas(_numbered, PACKED)


def _numbered(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    for batch in batches:
        types, src, dst, kind, link = [], [], [], [], []
        for ids, a, b, t, is_link in zip(batch["vertex_ids"], batch["src"], batch["dst"], batch["etype"], batch["link"], strict=True):
            at = {v: i for i, v in enumerate(ids)}
            known = [(at[x], at[y], k, bool(li)) for x, y, k, li in zip(a, b, t, is_link, strict=True) if x in at and y in at] if a is not None else []
            names = sorted({k for *_, k, _ in known})
            number = {k: i for i, k in enumerate(names)}
            types.append(names)
            src.append([e[0] for e in known])
            dst.append([e[1] for e in known])
            kind.append([number[e[2]] for e in known])
            link.append([e[3] for e in known])
        yield pd.DataFrame({"project_id": batch["project_id"], "vertex_ids": batch["vertex_ids"], "labels": batch["labels"], "etypes": types, "src": src, "dst": dst, "kind": kind, "link": link})


# ------------------------------------------------------------------- queries


@dataclass(frozen=True)
class Sketch:
    """A query graph in growth order: query vertices, and its edges as (position, position, type, link) in ordered pairs."""

    query_id: int
    order: tuple  # query vertices by position
    edges: tuple

    @property
    def size(self) -> int:
        return len(self.order)


def sketches(queries: DataFrame, qedges: DataFrame, counts: dict | None = None) -> list[Sketch]:
    """The query set (its size is for the caller to check); `counts` of candidates orders the fewest first."""
    verts: dict[int, list] = {}
    for r in queries.select("query_id", "qv").distinct().collect():
        verts.setdefault(r[0], []).append(r[1])
    links: dict[int, set] = {}
    for r in qedges.select("query_id", "src_qv", "dst_qv", "etype", "is_link").distinct().collect():
        links.setdefault(r[0], set()).add(tuple(r)[1:])
    out = []
    for q, own in sorted(verts.items()):
        order = sorted(own, key=(lambda v: ((counts or {}).get((q, v), 0), v)) if counts is not None else None)
        at = {v: i for i, v in enumerate(order)}
        out.append(Sketch(q, tuple(order), tuple(sorted((at[a], at[b], t, bool(li)) for a, b, t, li in links.get(q, ()) if a in at and b in at))))
    return out


# -------------------------------------------------------------------- kernel


class Project:
    """A packed project as arrays, with its neighbourhoods and edge tables made when asked for."""

    def __init__(self, n: int, src, dst, kind, link, etypes, hops: int = 2, reading: str = "both"):
        self.n, self.src, self.dst, self.kind, self.link = n, np.asarray(src, dtype=np.int64), np.asarray(dst, dtype=np.int64), np.asarray(kind, dtype=np.int64), np.asarray(link, dtype=bool)
        self.etypes = {t: i for i, t in enumerate(etypes)}
        self.hops, self.reading = hops, reading
        self._near, self._pairs = None, {}

    @property
    def near(self) -> np.ndarray:
        """near[u, v]: v is within the neighbourhood of u; a last row of none stands for an empty slot."""
        if self._near is None:
            step = np.zeros((self.n, self.n), dtype=np.float32)
            step[self.src, self.dst] = 1
            if self.reading == "both":
                step[self.dst, self.src] = 1
            np.fill_diagonal(step, 0)
            found, last = step > 0, step
            for _ in range(1, self.hops):
                last = (last @ step > 0).astype(np.float32)
                np.fill_diagonal(last, 0)
                found |= last > 0
            if self.reading == "chain":
                found |= found.T
            self._near = np.concatenate([found, np.zeros((1, self.n), dtype=bool)])
        return self._near

    def between(self, etype: str | None, links_only: bool, directed: bool) -> np.ndarray:
        """Number of edges (of a type, or of all) from u to v, or between them if not directed; row and column n are empty slots."""
        key = (etype, links_only, directed)
        if key not in self._pairs:
            use = np.ones(len(self.src), dtype=bool) if etype is None else self.kind == self.etypes.get(etype, -1)
            use = use & self.link if links_only else use
            out = np.zeros((self.n + 1, self.n + 1), dtype=np.int16)
            np.add.at(out, (self.src[use], self.dst[use]), 1)
            if not directed:
                loops = np.diag(out).copy()
                out = out + out.T
                out[np.arange(self.n + 1), np.arange(self.n + 1)] = loops
            self._pairs[key] = out
        return self._pairs[key]


class Local:
    """The search of one sketch in one project."""

    def __init__(self, g: Project, sketch: Sketch, cands: list[tuple[np.ndarray, np.ndarray]], p: SearchParams, limit: float):
        self.g, self.s, self.cands, self.p, self.limit = g, sketch, cands, p, limit
        self.slot = {"graded": None, "count": 1.0, "structural": 0.0}[p.costs]
        self.other = {"graded": 0.5, "count": 1.0, "structural": 0.0}[p.costs]
        self.same = 1.0 if p.costs == "count" else 0.0
        self.prunes = not p.normalise and p.k is not None
        self.kept: list[tuple] = []
        self.n_kept = 0
        self.groups: dict[tuple, dict] = {}
        for a, b, t, li in sketch.edges:
            pair = (a, b) if p.directed or a <= b else (b, a)
            entry = self.groups.setdefault(pair, {}).setdefault(t, [0, 0])
            entry[0] += 1
            entry[1] += li

    def _extra(self, pats: np.ndarray) -> np.ndarray:
        """Mask of the completing vertices of each pattern."""
        g, rule = self.g, self.p.rule
        if rule == "none":
            return np.zeros((len(pats), g.n), dtype=bool)
        lists = np.zeros((len(pats), g.n), dtype=np.uint8)
        for c in pats.T:
            lists += g.near[c]
        least = {"pairwise": 2, "suffix": 1, "all": (pats >= 0).sum(1)[:, None]}[rule]
        out = lists >= least
        for c in pats.T:
            full = np.flatnonzero(c >= 0)
            out[full, c[full]] = False
        return out

    def _edge_bound(self, pats: np.ndarray, level: int) -> np.ndarray:
        out = np.zeros(len(pats))
        for a, b, t, li in self.s.edges:
            lost = np.zeros(len(pats), dtype=bool)
            for end in (a, b):
                if end < level:
                    lost |= pats[:, end] < 0
            if a < level and b < level:
                u, v = pats[:, a], pats[:, b]
                has = self.g.between(t, False, self.p.directed)[u, v] > 0
                cost = np.where(has, self.same, 1.0)
                if li:
                    linked = self.g.between(None, True, self.p.directed)[u, v] > 0
                    cost = np.where(~has & linked, self.other, cost)
                out += np.where(lost, 1.0, cost)
            else:
                out += lost
        return out

    def bound(self, pats: np.ndarray, cost: np.ndarray, level: int) -> np.ndarray:
        """No pattern that these become costs less."""
        out = cost + (pats[:, :level] < 0).sum(1) + self._edge_bound(pats, level)
        if self.p.rule in ("pairwise", "suffix"):
            open_ = out <= self.limit
            if open_.any():
                out[open_] += np.maximum(0, self._extra(pats[open_]).sum(1) - (self.s.size - level))
        return out

    def run(self) -> None:
        size, n = self.s.size, self.g.n
        todo: list[tuple[int, np.ndarray, np.ndarray]] = []
        for at in range(size - 1, -1, -1):
            seeds, dist = self.cands[at]
            if len(seeds):
                pats = np.full((len(seeds), size), -1, dtype=np.int32)
                pats[:, at] = seeds
                todo.append((at + 1, pats, self._slot_cost(dist)))
        while todo:
            level, pats, cost = todo.pop()
            width = max(n, len(self.g.src), len(self.cands[level][0]) if level < size else 1, 1)
            rows = max(1, BLOCK // width)
            if len(pats) > rows:
                todo.append((level, pats[rows:], cost[rows:]))
                pats, cost = pats[:rows], cost[:rows]
            if self.prunes and self.limit < np.inf:
                good = self.bound(pats, cost, level) <= self.limit
                if not good.all():
                    pats, cost = pats[good], cost[good]
            if not len(pats):
                continue
            if level == size:
                self._finish(pats, cost)
                continue
            seeds, dist = self.cands[level]
            if not len(seeds):
                todo.append((level + 1, pats, cost))
                continue
            reach = np.zeros((len(pats), n), dtype=bool)
            for c in pats[:, :level].T:
                reach |= self.g.near[c]
            grows = reach[:, seeds]
            if self.p.injective:
                for c in pats[:, :level].T:
                    grows &= c[:, None] != seeds[None, :]
            stays = np.ones(len(pats), dtype=bool) if self.p.update == "keep" else ~grows.any(1)
            if stays.any():
                todo.append((level + 1, pats[stays], cost[stays]))
            i, j = np.nonzero(grows)
            if len(i):
                longer = pats[i]
                longer[:, level] = seeds[j]
                total = cost[i] + self._slot_cost(dist)[j]
                order = np.argsort(total, kind="stable")
                todo.append((level + 1, longer[order], total[order]))

    def _slot_cost(self, dist: np.ndarray) -> np.ndarray:
        return dist if self.slot is None else np.full(len(dist), self.slot)

    def _finish(self, pats: np.ndarray, cost: np.ndarray) -> None:
        g, p = self.g, self.p
        extra = self._extra(pats)
        members = extra.copy()
        for c in pats.T:
            full = np.flatnonzero(c >= 0)
            members[full, c[full]] = True
        induced = (members[:, g.src] & members[:, g.dst]).sum(1) if len(g.src) else np.zeros(len(pats), dtype=np.int64)
        es, es_cost = np.zeros(len(pats), dtype=np.int64), np.zeros(len(pats))
        for (a, b), types in self.groups.items():
            u, v = pats[:, a], pats[:, b]
            there = (u >= 0) & (v >= 0)
            left_q = np.zeros(len(pats), dtype=np.int64)
            left_p = g.between(None, True, p.directed)[u, v].astype(np.int64)
            equal = np.zeros(len(pats), dtype=np.int64)
            for t, (n_q, n_link) in types.items():
                n_p = g.between(t, False, p.directed)[u, v].astype(np.int64)
                l_p = g.between(t, True, p.directed)[u, v].astype(np.int64)
                met = np.minimum(n_q, n_p)
                equal += met
                left_q += np.minimum(n_link, n_q - met)
                left_p += np.minimum(l_p, n_p - met) - l_p
            crossed = np.minimum(left_q, left_p)
            es += np.where(there, equal + crossed, 0)
            es_cost += np.where(there, self.same * equal + self.other * crossed, 0.0)
        vs, vi = (pats >= 0).sum(1), extra.sum(1)
        vd, ed, ei = self.s.size - vs, len(self.s.edges) - es, induced - es
        ged = cost + es_cost + vd + vi + ed + ei
        if p.normalise:
            ged = ged / np.maximum(self.s.size + len(self.s.edges) + vs + vi + induced, 1)
        good = np.flatnonzero(ged <= self.limit) if self.prunes else np.arange(len(pats))
        if len(good):
            self.kept.append((ged[good], pats[good], np.packbits(members[good], axis=1), np.packbits(extra[good], axis=1), np.stack([vs, vd, vi, es, ed, ei], axis=1)[good]))
            self.n_kept += len(good)
            if self.prunes and self.n_kept > 4096:
                self._narrow()

    def _narrow(self) -> np.ndarray:
        """Keep patterns that may be among the first k, and lower the distance that is still of interest; the k best distances."""
        ged, pats, members, extra, counts = (np.concatenate(x) for x in zip(*self.kept, strict=True))
        near = np.round(ged, 9)
        if self.p.dedupe:
            _, group = np.unique(members, axis=0, return_inverse=True)
            group = group.ravel()
            least = np.full(group.max() + 1, np.inf)
            np.minimum.at(least, group, near)
            good = near <= least[group]
            best = np.sort(least)
        else:
            good, best = np.ones(len(near), dtype=bool), np.sort(near)
        if self.p.k is not None and len(best) >= self.p.k:
            best = best[: self.p.k]
            if self.prunes:
                self.limit = min(self.limit, float(best[-1]) + ROUND)
        if self.prunes:
            good &= ged <= self.limit
        self.kept = [tuple(x[good] for x in (ged, pats, members, extra, counts))]
        self.n_kept = int(good.sum())
        return best

    def result(self, ids: np.ndarray, width: int, limit: float) -> list[tuple]:
        """(pattern key, slots, extra, counts, ged) up to the distance `limit`, the first k by (distance, key) with distinct vertex sets; slots are filled up to `width`."""
        ged, pats, members, extra, counts = self.kept[0]
        back = np.argsort(np.array(self.s.order, dtype=np.int64), kind="stable")  # slots come back by query vertex
        out = []
        for i in np.flatnonzero(ged <= limit):
            slots = [None if v < 0 else str(ids[v]) for v in pats[i][back]] + [None] * (width - self.s.size)
            out.append((round(float(ged[i]), 9), ",".join("-" if s is None else s for s in slots), slots, i))
        out.sort(key=lambda x: x[:2])
        seen, rows = set(), []
        for _, key, slots, i in out:
            if self.p.dedupe:
                mark = members[i].tobytes()
                if mark in seen:
                    continue
                seen.add(mark)
            more = sorted(str(ids[v]) for v in np.flatnonzero(np.unpackbits(extra[i], count=self.g.n)))
            rows.append((key, slots, more, [int(x) for x in counts[i]], float(ged[i])))
            if self.p.k is not None and len(rows) == self.p.k:
                break
        return rows


class Matches:
    """Verified labels of all query vertices: sorted label ids and, for each query vertex, its distance to each (infinite if not verified)."""

    def __init__(self, rows: pd.DataFrame, sketches: list[Sketch]):
        self.ids = np.unique(rows["label"].to_numpy(dtype=np.int64))
        self.by: dict[tuple, tuple] = {}
        at = np.searchsorted(self.ids, rows["label"].to_numpy(dtype=np.int64))
        for key, group in rows.assign(at=at).groupby(["query_id", "qv"]):
            order = np.argsort(group["at"].to_numpy())
            self.by[key] = (group["at"].to_numpy()[order], group["dist"].to_numpy(dtype=float)[order])

    def of_project(self, own: np.ndarray):
        """A function from a query vertex to its candidates in a project with these labels: (vertices, distances)."""
        if not len(self.ids):
            return None
        at = np.minimum(np.searchsorted(self.ids, own), len(self.ids) - 1)
        hit = np.flatnonzero(self.ids[at] == own)
        if not len(hit):
            return None
        at = at[hit]

        def cands(query_id: int, qv: int) -> tuple[np.ndarray, np.ndarray]:
            known = self.by.get((query_id, qv))
            if known is None:
                return np.zeros(0, dtype=np.int64), np.zeros(0)
            place = np.minimum(np.searchsorted(known[0], at), len(known[0]) - 1)
            good = known[0][place] == at
            return hit[good], known[1][place[good]]

        return cands


class Best:
    """The k best (distance, project) of one query so far; ranks break ties by project, so that tells which ties can still matter."""

    def __init__(self, k: int | None):
        self.k, self.rows = k, []

    def add(self, distances: np.ndarray, project_id: str) -> None:
        if self.k is not None:
            self.rows = sorted([*self.rows, *[(float(d), project_id) for d in distances]])[: self.k]

    def limit(self, project_id: str) -> float:
        """Patterns of a project above this distance are not among the first k."""
        if self.k is None or len(self.rows) < self.k:
            return np.inf
        worst, last = self.rows[-1]
        return worst + ROUND if project_id <= last else worst - ROUND

    def limits(self, project_ids: np.ndarray) -> np.ndarray:
        """limit() of several projects."""
        if self.k is None or len(self.rows) < self.k:
            return np.full(len(project_ids), np.inf)
        worst, last = self.rows[-1]
        return np.where(project_ids <= last, worst + ROUND, worst - ROUND)


def _search(batches: Iterator[pd.DataFrame], found: list[Sketch], p: SearchParams, candidates) -> Iterator[pd.DataFrame]:
    """candidates(row): the function of_project() gives, or None. What is known of the k best holds for the whole task."""
    best = {s.query_id: Best(None if p.normalise else p.k) for s in found}
    width = max((s.size for s in found), default=0)
    for batch in batches:
        pending: list[tuple[Sketch, Local, str, np.ndarray]] = []
        for row in batch.sort_values("project_id").itertuples(index=False):
            cands = candidates(row)
            if cands is None:
                continue
            g = None
            for s in found:
                own = [cands(s.query_id, qv) for qv in s.order]
                limit = best[s.query_id].limit(row.project_id)
                if not any(len(c) for c, _ in own) or _least_cost(s, own, p) > limit:
                    continue
                g = g or Project(len(row.vertex_ids), row.src, row.dst, row.kind, row.link, list(row.etypes), p.hops, p.reading)
                local = Local(g, s, own, p, limit)
                local.run()
                if local.kept:
                    best[s.query_id].add(local._narrow(), row.project_id)
                    local.groups = local.cands = None
                    pending.append((s, local, row.project_id, row.vertex_ids))
        # rows are written out once the whole batch has narrowed what is of interest
        out = [
            (s.query_id, project_id, key, slots, extra, *counts, ged)
            for s, local, project_id, ids in pending
            for key, slots, extra, counts, ged in local.result(ids, width, best[s.query_id].limit(project_id))
        ]
        yield pd.DataFrame(out, columns=[c.split()[0] for c in FOUND.split(", ")])


def _least_cost(s: Sketch, own: list[tuple[np.ndarray, np.ndarray]], p: SearchParams) -> float:
    """No pattern of a project with these candidates costs less: each query vertex at its cheapest, and edges that must be lost."""
    if p.normalise:
        return 0.0
    flat = {"count": 1.0, "structural": 0.0}.get(p.costs)
    cost = sum(min(1.0, float(d.min()) if flat is None else flat) if len(c) else 1.0 for c, d in own)
    return cost + sum(not (len(own[a][0]) and len(own[b][0])) for a, b, *_ in s.edges)


def search(packed: DataFrame, matched: DataFrame, queries: DataFrame, qedges: DataFrame, p: SearchParams) -> DataFrame:
    """The best patterns of each packed project, at most k for a (query, project); matched has (query_id, qv, label, dist).

    Any pattern that is missing is no better than k others.
    """
    if not p.injective:
        raise ValueError("patterns with repeated vertices take the join-based operators")
    spark = packed.sparkSession
    few = matched.select("query_id", "qv", "label", "dist").limit(BROADCAST_PAIRS + 1).toPandas()
    counts = None
    if p.order == "fewest":
        labels_n = packed.select(F.explode("labels").alias("label")).groupBy("label").agg(F.count("*").alias("n"))
        counts = {(r[0], r[1]): r[2] for r in matched.join(labels_n, "label").groupBy("query_id", "qv").agg(F.sum("n").alias("n")).collect()}
    found = sketches(queries, qedges, counts)
    if len(few) <= BROADCAST_PAIRS:
        shared = spark.sparkContext.broadcast(few)

        def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            known = Matches(shared.value, found)
            return _search(batches, found, p, lambda row: known.of_project(np.asarray(row.labels, dtype=np.int64)))

        return packed.mapInPandas(run, FOUND)
    hits = packed.select("project_id", F.posexplode("labels").alias("at", "label")).join(matched, "label")
    own = hits.groupBy("project_id").agg(F.collect_list(F.struct("query_id", "qv", "at", "dist")).alias("hits"))

    def run_joined(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        return _search(batches, found, p, _given)

    return packed.join(own, "project_id").mapInPandas(run_joined, FOUND)


def _given(row):
    by: dict[tuple, list] = {}
    for h in row.hits:
        by.setdefault((h["query_id"], h["qv"]), []).append((h["at"], h["dist"]))

    def cands(query_id: int, qv: int) -> tuple[np.ndarray, np.ndarray]:
        rows = sorted(by.get((query_id, qv), ()))
        return np.array([r[0] for r in rows], dtype=np.int64), np.array([r[1] for r in rows], dtype=float)

    return cands
