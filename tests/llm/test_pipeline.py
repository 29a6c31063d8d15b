"""The pipeline's stages against plain rules, each on its own input."""

import duckdb
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from sketchsearch.llm import decontam, shards
from sketchsearch.llm.common import DOC_COLUMNS
from sketchsearch.llm.queries import SHARDS

SF_DIR = "/root/testdata/sf0.01"


@pytest.fixture(scope="module")
def stages(spark, tmp_path_factory):
    base, docs, out = tmp_path_factory.mktemp("stages"), spark.read.parquet(f"{SF_DIR}/documents.parquet"), []
    for name, stage in corpus_pipeline.STAGES:
        stage(spark, docs, SF_DIR).write.parquet(f"{base}/{name}")
        docs = spark.read.parquet(f"{base}/{name}")
        out.append(docs)
    return out


def test_columns(stages):
    assert all(s.columns == DOC_COLUMNS for s in stages[:-1]) and {"slot", "shard"} <= set(stages[-1].columns)


def test_quality_keeps_good_documents(spark, stages):
    labels = spark.read.parquet(f"{SF_DIR}/labels.parquet")
    kept = {r[0] for r in stages[0].select("doc_id").collect()}
    known = labels.collect()
    good, bad = [r["doc_id"] for r in known if r["quality"] == 1], [r["doc_id"] for r in known if r["quality"] == 0]
    assert sum(i in kept for i in good) >= 0.98 * len(good) and sum(i in kept for i in bad) <= 0.05 * len(bad)


def test_one_of_each_group_stays(stages):
    """Groups of a similarity of 0.8 over 5-word shingles; pairs beyond the fingerprints' radius may stay apart."""
    from .test_near_copies import brute

    rows = [(r["doc_id"], r["text"]) for r in stages[0].collect()]
    want, got = set(brute(rows)[0]), {r[0] for r in stages[1].select("doc_id").collect()}
    assert want <= got and len(got - want) <= 0.05 * (len(rows) - len(want)) and stages[1].count() == len(got)


def test_contaminated_documents_go(spark, stages):
    bench = spark.read.parquet(f"{SF_DIR}/benchmark.parquet")
    windows = set()
    for r in bench.collect():
        w = decontam.words_of(r["text"])
        n = min(13, len(w))
        windows |= {tuple(w[i : i + n]) for i in range(len(w) - n + 1)} if n else set()
    sizes = {len(w) for w in windows}
    want = set()
    for r in stages[1].collect():
        w = decontam.words_of(r["text"])
        hit = {i + k for n in sizes for i in range(len(w) - n + 1) if tuple(w[i : i + n]) in windows for k in range(n)}
        if not (hit and 20 * len(hit) >= len(w)):
            want.add(r["doc_id"])
    assert {r[0] for r in stages[2].select("doc_id").collect()} == want


def test_mixture_follows_its_targets(stages):
    con = duckdb.connect()
    size = r"len(regexp_extract_all(text, '[^\x20\x09-\x0D]+'))"
    before, after = stages[2].toPandas(), stages[3].toPandas()  # noqa: F841 (read by name below)
    had = dict(con.sql(f"SELECT source, sum({size})::BIGINT FROM before GROUP BY ALL").fetchall())
    has = dict(con.sql(f"SELECT source, sum({size})::BIGINT FROM after GROUP BY ALL").fetchall())
    copies = con.sql("SELECT max(n) FROM (SELECT doc_id, count(*) AS n FROM after GROUP BY ALL)").fetchall()[0][0]
    assert copies <= 3
    names, total = sorted(had), sum(had.values())
    weights = {n: i % 3 + 1 for i, n in enumerate(names)}
    for n in names:  # documents are whole, so a source misses its target by about one of its longest
        target = min(3 * had[n], total * weights[n] / sum(weights.values()))
        assert abs(has.get(n, 0) - target) < 0.25 * target + 2500


def test_shards_are_balanced(stages):
    out = stages[4]
    assert out.count() == stages[3].count()
    assert out.groupBy("doc_id").agg(F.count_distinct("shard").alias("n")).where("n > 1").count() == 0
    table = shards.fill_table(SHARDS)
    assert max(table.count(i) for i in range(len(SHARDS))) - min(table.count(i) for i in range(len(SHARDS))) <= 1


def test_run_is_the_stages(spark, stages):
    got = corpus_pipeline.run(spark, SF_DIR)
    assert got.count() == stages[4].count() and got.select("doc_id", "shard").exceptAll(stages[4].select("doc_id", "shard")).count() == 0


def test_stages_on_odd_and_empty_tables(spark, tmp_path):
    """Nulls in any column, empty and long texts, repeated rows, clashing columns, and tables without rows."""
    spark.createDataFrame([], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    spark.createDataFrame([("a", "one two three"), (None, None)], "item_id string, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    rows = [(1, None, None, None, None), (2, "", "en", "a", 0), (3, "ONE two three", "en", "a", 13), (None, "no id here", None, "b", 10), (None, "no id here", None, "b", 10), (5, "tie", "en", "b", 3), (5, "other tie", "en", "b", 9), (7, "wörd " * 20000, "en", None, 100000)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").withColumns({c: F.lit("x") for c in ("score", "found", "tie", "slot", "size", "key")})
    kept = []
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, docs, str(tmp_path))
        assert stage(spark, docs.limit(0), str(tmp_path)).count() == 0, name
        kept.append(sorted((r["doc_id"] or 0, len(r["text"] or "")) for r in out.collect()))
        assert out.columns[:5] == DOC_COLUMNS, name
    every = sorted((r[0] or 0, len(r[1] or "")) for r in rows)
    assert kept[0] == every and kept[4] == every
    assert kept[1] == [(0, 10), (1, 0), (3, 13), (5, 3), (5, 9), (7, 100000)]
    assert kept[2] == [x for x in every if x != (3, 13)] and set(kept[3]) <= set(every)
