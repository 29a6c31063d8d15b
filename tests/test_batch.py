"""Growth of all projects of a batch at once, against the search project by project."""

from dataclasses import replace

import pyarrow as pa
import pytest

from sketchsearch.builders import packed
from sketchsearch.operators import batch, candidates, local, narrow
from sketchsearch.plans import experiments, search
from sketchsearch.schema import SearchParams


@pytest.fixture(scope="module")
def tables(spark, sf):
    repo = packed.repository(spark, sf)
    queries, qedges = experiments.query_set(spark)
    found = {m: candidates.scan_labels(repo.labels, queries, search.type_distance(spark, "commerce"), SearchParams().radius, m).toPandas() for m in ("all", "any")}
    return repo.rows.toArrow().combine_chunks().to_batches(), local.sketches(queries, qedges), found


def ranked(tables, p, size=1_000_000):
    rows, sketches, found = tables
    best = {s.query_id: local.Best(p.k) for s in sketches}
    out = []
    for b in packed.batches_of((x.slice(i, size) for x in rows for i in range(0, x.num_rows, size)), True):
        out += narrow._searched(b, narrow.Found(found[p.verify]), sketches, best, 3, p)
    key = lambda r: (r[0], round(r[-1], 9), r[1], r[2])
    by: dict = {}
    for r in sorted(out, key=key):
        by.setdefault(r[0], []).append((*key(r), tuple(r[4])))
    return {q: r[: p.k] for q, r in by.items()}


@pytest.mark.parametrize("more", [{}, {"update": "keep"}, {"rule": "suffix"}, {"rule": "none"}, {"hops": 1}, {"hops": 3}, {"costs": "count"}, {"costs": "structural"}, {"verify": "any"}], ids=str)
def test_filter_loses_nothing_and_spares_projects(tables, monkeypatch, more):
    p = replace(SearchParams(verify="all", k=20), **more)
    monkeypatch.setattr(batch, "PAIRS", 500)
    monkeypatch.setattr(batch, "WORDS", (2, 3, 64))
    runs = []
    once = local.Local.run
    monkeypatch.setattr(local.Local, "run", lambda self: (runs.append(1), once(self))[1])
    some, n = ranked(tables, p, 50), len(runs)
    monkeypatch.setattr(batch, "serves", lambda p: False)
    assert some == ranked(tables, p, 50)
    assert n < len(runs) - n or more.get("rule") == "suffix" and n == len(runs) - n


def test_bits_are_the_neighbourhoods_of_a_project(tables):
    b = packed.Projects(pa.Table.from_batches(tables[0]).slice(0, 20).combine_chunks().to_batches()[0], True)
    for words, projects in batch.classes(b):
        bits = batch.Bits(b, words, projects, 2)
        for i in projects:
            lo, hi, first = b.first_edge[i], b.first_edge[i + 1], b.first[i]
            n = int(b.first[i + 1] - first)
            near = local.Project(n, b.src[lo:hi] - first, b.dst[lo:hi] - first, b.kinds[lo:hi], b.kinds[lo:hi] > 0, list(packed.ETYPES)).near
            for u in range(n):
                assert [bool((bits.near[bits.row[first + u], v >> 6] >> (v & 63)) & 1) for v in range(n)] == near[u].tolist()
