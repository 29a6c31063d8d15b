"""Growth in all projects of a batch at once, over neighbourhoods kept as bits.

local.Local grows the patterns of one project. Most projects hold nothing that reaches
the first k, and to show that one by one costs more than the search itself. Here the
patterns of all projects of a batch grow together: a row of bits holds the neighbourhood
of a vertex, so completing vertices are counted by `and` and `or` of rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np

from ..schema import SearchParams

#: Projects are taken together by the number of 64-bit words that their vertices need.
WORDS = (4, 16, 64)
PAIRS = 1_000_000  # pairs of a pattern and a candidate in hand at once


def serves(p: SearchParams) -> bool:
    """Whether lowest() knows these options; others go by local.Local alone."""
    return p.directed and p.injective and not p.normalise and p.k is not None


def classes(b) -> Iterator[tuple[int, np.ndarray]]:
    """(words, projects) of a batch by size; projects beyond the largest size are in none."""
    n, least = np.diff(b.first), 0
    for words in WORDS:
        some = np.flatnonzero((n > least) & (n <= 64 * words))
        least = 64 * words
        if len(some):
            yield words, some


def _ragged(starts: np.ndarray, counts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For each element of ranges at `starts` of lengths `counts`: the number of its range, and its place."""
    which = np.repeat(np.arange(len(counts)), counts)
    return which, np.arange(len(which)) - np.repeat(np.cumsum(counts) - counts - starts, counts)


class Bits:
    """Edges and neighbourhoods of some projects of a batch; rows are those of the batch's vertices, which are numbered within their project."""

    def __init__(self, b, words: int, projects: np.ndarray, hops: int, reading: str = "both"):
        self.b, self.words = b, words
        self.inside = np.zeros(b.n, dtype=bool)
        self.inside[projects] = True
        own = self.inside[b.project]
        self.row = np.cumsum(own) - 1  # of the vertices of these projects
        self.place = np.arange(len(b.project)) - b.first[b.project]
        keep = self.inside[b.in_e]
        self.src, self.dst, self.kinds = b.src[keep], b.dst[keep], b.kinds[keep]
        self.first = np.searchsorted(b.in_e[keep], np.arange(b.n + 1))  # edges come by project
        self.src_at, self.dst_at = self.place[self.src], self.place[self.dst]
        self.n = int(own.sum())
        self.out, self.into = self._set(self.src, self.dst), self._set(self.dst, self.src)
        if reading == "both":
            self.near = self._reached(np.concatenate([self.src, self.dst]), np.concatenate([self.dst, self.src]), self.out | self.into, hops, own)
        else:  # along edges, and what they come from
            self.near = self._reached(self.src, self.dst, self.out.copy(), hops, own) | self._reached(self.dst, self.src, self.into.copy(), hops, own)
        v = np.int64(len(b.project))
        self._v = v
        self._keys: dict = {}

    def _reached(self, a: np.ndarray, c: np.ndarray, one: np.ndarray, hops: int, own: np.ndarray) -> np.ndarray:
        """What up to so many steps from a to c lead to; `one` has the first."""
        self._clear(one, own)
        out = one.copy()
        order = np.argsort(a, kind="stable")
        a, c = self.row[a[order]], self.row[c[order]]
        last = one
        for _ in range(1, hops):
            step = np.zeros_like(one)
            size = max(1, 2_000_000 // self.words)
            for at in range(0, len(a), size):
                ends, first = np.unique(a[at : at + size], return_index=True)
                step[ends] |= np.bitwise_or.reduceat(last[c[at : at + size]], first, axis=0)
            self._clear(step, own)
            out |= step
            last = step
        return out

    def _set(self, u: np.ndarray, v: np.ndarray) -> np.ndarray:
        out = np.zeros((self.n, self.words), dtype=np.uint64)
        at = self.place[v]
        np.bitwise_or.at(out, (self.row[u], at >> 6), np.uint64(1) << (at & 63).astype(np.uint64))
        return out

    def _clear(self, bits: np.ndarray, own: np.ndarray) -> None:
        """A vertex is not its own neighbour."""
        at = self.place[own]
        bits[np.arange(self.n), at >> 6] &= ~(np.uint64(1) << (at & 63).astype(np.uint64))

    def has(self, bits: np.ndarray, u: np.ndarray, v: np.ndarray) -> np.ndarray:
        """Whether the bit of vertex v is set in the row of vertex u."""
        at = self.place[v]
        return (bits[self.row[u], at >> 6] >> (at & 63).astype(np.uint64)) & np.uint64(1) > 0

    def edge(self, kind: int | None, u: np.ndarray, v: np.ndarray) -> np.ndarray:
        """Whether an edge of a kind (None: any link) leads from u to v; none does from or to an empty slot."""
        if kind not in self._keys:
            use = self.kinds > 0 if kind is None else self.kinds == kind
            self._keys[kind] = np.unique(self.src[use] * self._v + self.dst[use])
        keys = self._keys[kind]
        if not len(keys):
            return np.zeros(len(u), dtype=bool)
        asked = u * self._v + v
        at = np.minimum(np.searchsorted(keys, asked), len(keys) - 1)
        return (keys[at] == asked) & (u >= 0) & (v >= 0)

    def rows(self, bits: np.ndarray, slot: np.ndarray) -> np.ndarray:
        """Rows of the vertices in a slot, empty where it is."""
        out = bits[self.row[slot]]
        out[slot < 0] = 0
        return out

    def inner(self, members: np.ndarray, project: np.ndarray) -> np.ndarray:
        """Number of edges with both ends among the members of a project, a row of bits each."""
        out, counts = np.zeros(len(members), dtype=np.int64), self.first[project + 1] - self.first[project]
        at = 0
        while at < len(members):
            stop = at + max(1, int(np.searchsorted(np.cumsum(counts[at : at + PAIRS]), PAIRS, side="right")))
            i, e = _ragged(self.first[project[at:stop]], counts[at:stop])
            i += at
            both = np.ones(len(i), dtype=bool)
            for place in (self.src_at, self.dst_at):
                both &= (members[i, place[e] >> 6] >> (place[e] & 63).astype(np.uint64)) & np.uint64(1) > 0
            out[at:stop] = np.bincount(i[both] - at, minlength=stop - at)[: stop - at]
            at = stop
        return out

    def marks(self, slot: np.ndarray) -> np.ndarray:
        """The bit of the vertex in a slot alone."""
        out = np.zeros((len(slot), self.words), dtype=np.uint64)
        full = np.flatnonzero(slot >= 0)
        at = self.place[slot[full]]
        out[full, at >> 6] = np.uint64(1) << (at & 63).astype(np.uint64)
        return out


def _count(bits: np.ndarray) -> np.ndarray:
    return np.bitwise_count(bits).sum(1, dtype=np.int64)


def grown(bits: Bits, own: list[tuple[np.ndarray, np.ndarray]], update: str, good=None) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(patterns, cost, bound) of the projects of `bits` once all query vertices are passed, in blocks.

    own: vertices (rising) and distances for each query vertex in order. good(patterns,
    cost, level, projects) gives a lower bound and which patterns go on; without it all do.
    """
    b, size = bits.b, len(own)
    own = [(rows[bits.inside[b.project[rows]]], dist[bits.inside[b.project[rows]]]) for rows, dist in own]
    first = [np.searchsorted(rows, b.first) for rows, _ in own]
    todo = []
    for at in range(size - 1, -1, -1):
        rows, dist = own[at]
        if len(rows):
            pats = np.full((len(rows), size), -1, dtype=np.int64)
            pats[:, at] = rows
            todo.append((at + 1, pats, dist, b.project[rows], False))
    while todo:
        level, pats, cost, project, seen = todo.pop()
        low = cost
        if good is not None and not seen:
            low, keep = good(pats, cost, level, project)
            pats, cost, project, low = pats[keep], cost[keep], project[keep], low[keep]
        if not len(pats):
            continue
        if level == size:
            yield pats, cost, low
            continue
        rows, dist = own[level]
        n = first[level][project + 1] - first[level][project]
        fit = int(np.searchsorted(np.cumsum(n), PAIRS, side="right"))
        if fit < len(pats):
            fit = max(fit, 1)
            todo.append((level, pats[fit:], cost[fit:], project[fit:], True))
            pats, cost, project, n = pats[:fit], cost[:fit], project[:fit], n[:fit]
        i, j = _ragged(first[level][project], n)
        v, reach, same = rows[j], np.zeros(len(i), dtype=bool), np.zeros(len(i), dtype=bool)
        for c in pats[:, :level].T:
            u = c[i]
            reach |= (u >= 0) & bits.has(bits.near, u, v)
            same |= u == v
        grows = np.flatnonzero(reach & ~same)
        i, j = i[grows], j[grows]
        stays = np.ones(len(pats), dtype=bool)
        if update == "replace":
            stays[i] = False
        if stays.any():
            todo.append((level + 1, pats[stays], cost[stays], project[stays], False))
        if len(i):
            longer = pats[i]
            longer[:, level] = rows[j]
            todo.append((level + 1, longer, cost[i] + dist[j], project[i], False))


def lowest(bits: Bits, sketch, own: list[tuple[np.ndarray, np.ndarray]], p: SearchParams, limit: np.ndarray, etypes: tuple) -> np.ndarray:
    """For each project of the batch, a distance that none of its patterns is below; infinite where none can be within the project's `limit`.

    Beyond local.Local.bound() it counts induced edges that touch a slot. `own` has slot costs for distances.
    """
    other = {"graded": 0.5, "count": 1.0, "structural": 0.0}[p.costs]
    equal = 1.0 if p.costs == "count" else 0.0
    size = sketch.size

    def good(pats: np.ndarray, cost: np.ndarray, level: int, project: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        most = limit[project]
        low = cost + (pats[:, :level] < 0).sum(1)
        met = np.zeros(len(pats), dtype=np.int64)  # query edges that an edge can still serve
        for a, c, t, li in sketch.edges:
            if a < level and c < level:
                u, v = pats[:, a], pats[:, c]
                has = bits.edge(etypes.index(t), u, v) if t in etypes else np.zeros(len(u), dtype=bool)
                linked = ~has & bits.edge(None, u, v) if li else np.zeros(len(u), dtype=bool)
                low = low + np.where(has, equal, np.where(linked, other, 1.0))
                met += has | linked
            else:
                lost = np.zeros(len(pats), dtype=bool)
                for end in (a, c):
                    if end < level:
                        lost |= pats[:, end] < 0
                low = low + lost
                met += ~lost
        keep = np.flatnonzero(low <= most)
        if p.rule != "none" and len(keep):
            some = pats[keep]
            once = np.zeros((len(keep), bits.words), dtype=np.uint64)
            twice, slots, every = once.copy(), once.copy(), ~once
            for c in some.T:
                row = bits.rows(bits.near, c)
                twice |= once & row
                once |= row
                every[c >= 0] &= row[c >= 0]
                slots |= bits.marks(c)
            if p.rule == "all":  # a further slot can take from what is in every list, so it counts once slots are filled
                extra = every & ~slots if level == size else np.zeros_like(slots)
            else:
                extra = (twice if p.rule == "pairwise" else once) & ~slots
            members = extra | slots
            touched = np.zeros(len(keep), dtype=np.int64)
            for c in some.T:  # edges between slots are met from both ends and count once
                touched += _count(bits.rows(bits.out, c) & members) + _count(bits.rows(bits.into, c) & members & ~slots)
            added = np.maximum(0, _count(extra) - (size - level)) + np.maximum(0, touched - met[keep])
            before = low[keep].copy()
            low[keep] += added
            good = low[keep] <= most[keep]
            if level == size and p.rule in ("suffix", "all") and good.any():  # much is added, and most edges lie between what is
                inner = bits.inner(members[good], project[keep[good]]) - met[keep[good]]
                low[keep[good]] = before[good] + _count(extra[good]) + np.maximum(0, inner)
                good &= low[keep] <= most[keep]
            keep = keep[good]
        return low, keep

    out = np.full(bits.b.n, np.inf)
    for pats, _, low in grown(bits, own, p.update, good):
        np.minimum.at(out, bits.b.project[pats.max(1)], low)
    return out
