"""Several options searched in one pass, against a search for each and against the search project by project."""

from dataclasses import replace

import pytest

from sketchsearch.builders import packed
from sketchsearch.operators import batch, local, narrow
from sketchsearch.plans import experiments, search
from sketchsearch.schema import SearchParams

from .test_batch import ranked, tables  # noqa: F401


@pytest.mark.parametrize("more", [{"reading": "chain"}, {"reading": "chain", "hops": 3}, {"rule": "all"}, {"rule": "suffix"}, {"rule": "all", "verify": "any"}], ids=str)
def test_filter_loses_nothing_and_spares_projects_of_a_first_batch_too(tables, monkeypatch, more):  # noqa: F811
    p = replace(SearchParams(verify="all", k=10), **more)
    assert batch.serves(p)
    runs, once = [], local.Local.run
    monkeypatch.setattr(local.Local, "run", lambda self: (runs.append(1), once(self))[1])
    some, n = ranked(tables, p), len(runs)
    monkeypatch.setattr(batch, "serves", lambda p: False)
    assert some == ranked(tables, p)
    assert n < len(runs) - n


def test_one_pass_gives_what_each_search_gives(spark, sf, monkeypatch):
    repo = packed.repository(spark, sf)
    queries, qedges = experiments.query_set(spark)
    base = SearchParams(verify="all", k=15)
    options = [base, replace(base, order="fewest"), replace(base, reading="chain"), replace(base, rule="all"), replace(base, hops=1), replace(base, verify="any")]
    columns = ["query_id", "rank", "project_id", "pattern_key", "extra", "ged"]
    rows = search.run_variants(repo, "commerce", queries, qedges, options).select("variant", *columns).collect()
    monkeypatch.setattr(batch, "serves", lambda p: False)
    dist = search.type_distance(spark, "commerce")
    for i, p in enumerate(options):
        matched = search.written(search.candidates.scan_labels(repo.labels, queries, dist, p.radius, p.verify), "matched")
        alone = search.subgraph.top(local.search(packed.whole(spark, sf).projects, matched, queries, qedges, p), p.k, dedupe=False)
        assert sorted(tuple(r)[1:5] for r in rows if r[0] == i) == sorted(tuple(r)[:4] for r in alone.select(*columns).collect()) and any(r[0] == i for r in rows)


def test_ablation_reads_the_rows_once_for_all_options(spark, sf, monkeypatch):
    asked, old = [], narrow.searches
    monkeypatch.setattr(narrow, "searches", lambda repo, runs, *rest: (asked.append(len(runs)), old(repo, runs, *rest))[1])
    assert len(experiments.ablation(spark, sf).select("variant").distinct().collect()) == 12 and asked == [12]
