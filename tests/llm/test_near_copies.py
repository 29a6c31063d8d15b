"""The near-copy stage against brute force over 5-word shingles."""

import random

import corpus_pipeline
from pyspark.sql import functions as F

from sketchsearch.llm import nearcopies, simhash
from sketchsearch.llm.common import written

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


def shingles(text):
    words = (text or "").encode().lower().split()
    size = min(5, len(words))
    return {tuple(words[i : i + size]) for i in range(len(words) - size + 1)} if words else set()


def brute(rows):
    """Ids of the rows that stay, and how many of them are null: of each component the least (doc_id, nulls last)."""
    sets, parent = [shingles(r[1]) for r in rows], list(range(len(rows)))

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i, a in enumerate(sets):
        for j in range(i):
            b = sets[j]
            if a == b or (5 * min(len(a), len(b)) >= 4 * max(len(a), len(b)) and 5 * len(a & b) >= 4 * len(a | b)):
                parent[find(i)] = find(j)
    best = {}
    for i, r in enumerate(rows):
        rank = (r[0] is None, r[0] or 0)
        best[find(i)] = min(best.get(find(i), rank), rank)
    return sorted((None if none else i) for none, i in best.values() if not none), sum(none for none, _ in best.values())


def kept(spark, docs):
    got = corpus_pipeline.near_copy_stage(spark, docs, "").select("doc_id").collect()
    return sorted(r[0] for r in got if r[0] is not None), sum(r[0] is None for r in got)


def test_made_rows(spark):
    words = [f"w{i}" for i in range(300)]

    def edited(*at):
        return " ".join("x" if i in at else w for i, w in enumerate(words))

    rows = [(3, edited()), (1, edited(50, 51)), (2, edited(*range(0, 300, 9))), (4, edited(0)), (None, edited(0)), (None, "alone here"), (5, None), (6, ""), (7, "one two"), (7, "three four"), (8, "ONE  two"), (9, "same row"), (9, "same row")]
    docs = spark.createDataFrame([(*r, "en", "s", 1) for r in rows], SCHEMA)
    assert kept(spark, docs) == brute(rows) == ([1, 2, 5, 7, 7, 9], 1)
    assert corpus_pipeline.near_copy_stage(spark, docs.limit(0), "").count() == 0


def test_near_copies_of_a_table(spark):
    """Nothing stays that brute force drops, but for pairs beyond TAU bits: here at most one in twenty; nothing else goes."""
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    rows = [tuple(r) for r in docs.select("doc_id", "text").collect()]
    want, got = set(brute(rows)[0]), set(kept(spark, docs)[0])
    gone = len(rows) - len(want)
    assert want <= got and gone > 20 and len(got - want) <= 0.05 * gone


def test_edited_copies_are_caught(spark):
    """Copies at a similarity of 0.8 and more, made by edits."""
    rng, rows, want = random.Random(4), [], []
    for i in range(60):
        words = [f"{i}v{rng.randint(0, 10**6)}" for _ in range(rng.randint(60, 400))]
        rows.append((2 * i, " ".join(words)))
        want.append(2 * i)
        for at in rng.sample(range(len(words)), max(1, len(words) // 60)):
            words[at] = "edit"
        rows.append((2 * i + 1, " ".join(words)))
    assert brute(rows)[0] == want
    got = kept(spark, spark.createDataFrame([(*r, "en", "s", 1) for r in rows], SCHEMA))[0]
    assert set(want) <= set(got) and len(got) <= len(want) + 3


def test_a_large_group_in_chunks(spark, monkeypatch):
    monkeypatch.setattr(nearcopies, "HOT", 40)
    words = [f"w{i}" for i in range(200)]
    rows = [(n, " ".join([*words[:198], f"u{n % 97}", f"v{n // 97}"])) for n in range(300)]
    rows += [(1000 + n, " ".join([*words[:60], *[f"{n // 2}y{k}" for k in range(140)], f"z{n}"])) for n in range(80)]
    docs = spark.createDataFrame([(*r, "en", "s", 1) for r in rows], SCHEMA)
    assert kept(spark, docs) == brute(rows)


def test_three_bit_groups_keep_one_row(spark):
    """The plain operator: rows are told apart by all columns, nulls group like others."""
    rows = [(5, "first text of its own kind"), (5, "something else altogether here"), (None, "a b c d"), (None, "a b c d"), (8, "A b  c d"), (9, None), (10, "")]
    docs = spark.createDataFrame([(*r, "en", "s", 1) for r in rows], SCHEMA).withColumn("tie", F.lit(0))
    got = simhash.keep_first(docs)
    assert got.columns == docs.columns
    assert sorted((r["doc_id"], r["text"]) for r in got.where("doc_id <> 9").collect()) == [(5, "first text of its own kind"), (5, "something else altogether here"), (8, "A b  c d")]
    assert got.where("doc_id is null").count() == 0 and got.where("doc_id in (9, 10)").count() == 1 and simhash.keep_first(docs.limit(0)).count() == 0


def test_slices_hold_every_bucket_once_and_change_nothing(spark, monkeypatch):
    """Filing in slices of few rows, crowded buckets among them, leaves what one slice leaves."""
    parts = [(list(range(8)), 1), (list(range(8, 16)), 0), (list(range(16, 24)), 2)]
    monkeypatch.setattr(nearcopies, "SLICE_ROWS", 1000)
    monkeypatch.setattr(nearcopies, "SLICE_SHARE", 10)
    cut = nearcopies.slices(1000, parts)
    assert cut == [([0], 0, 2), ([0], 1, 2), ([1], 0, 1), *[([2], i, 8) for i in range(8)]]
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    monkeypatch.setattr(nearcopies, "SLICE_ROWS", 10**9)
    whole = kept(spark, docs)
    monkeypatch.setattr(nearcopies, "SLICE_ROWS", 1000)
    monkeypatch.setattr(nearcopies, "HOT", 16)
    assert len(nearcopies.slices(200, [(list(range(4)), 0)] * 15)) > 1
    assert kept(spark, docs) == whole


def test_shuffle_files_go_with_their_table(spark):
    """written() leaves no shuffle files behind for the driver's memory to be collected."""
    before = set(blocks(spark))
    written(spark.range(1000).groupBy((F.col("id") % 7).alias("k")).count(), "grouped")
    assert set(blocks(spark)) <= before


def blocks(spark):
    """Shuffle data files in the session's own folders."""
    from pathlib import Path

    dirs = spark.sparkContext._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager().localDirsString()
    return [f for d in dirs for f in Path(d).rglob("shuffle_*.data")]


def heads(rng, n, like=None, edits=0):
    """A set's sorted hashes: drawn, or those of another with some replaced."""
    import numpy as np

    if like is None:
        return np.unique(rng.integers(0, 1 << 64, n, dtype=np.uint64))
    kept = rng.permutation(like)[: len(like) - edits]
    return np.unique(np.concatenate([kept, rng.integers(0, 1 << 64, rng.integers(0, edits + 1), dtype=np.uint64)]))


def test_similar_sets_meet_by_their_heads(spark, monkeypatch):
    """Every pair of similarity 4/5 within TAU bits is met, the very last at 4/5 too, however heads are dealt; most sets without a near copy are not."""
    import numpy as np

    rng, sets = np.random.default_rng(3), []
    for n in (*range(1, 40), *rng.integers(40, 900, 60).tolist()):
        first = heads(rng, n)
        sets += [first, *[heads(rng, 0, first, int(e)) for e in rng.integers(0, len(first) // 5 + 1, 2)]]
    sets += [heads(rng, int(n)) for n in rng.integers(1, 300, 400)]
    rows = [(i, i, nearcopies._sid(s), len(s), nearcopies.fingerprint(s), [0], bytearray(s[: len(s) // 5 + 1].tobytes())) for i, s in enumerate(sets)]
    marked = written(spark.createDataFrame(rows, nearcopies.MARKED).repartition(3), "marked")
    want, similar = set(), [set(s.tolist()) for s in sets]
    for i, a in enumerate(similar):
        for j in range(i):
            b = similar[j]
            if a != b and 5 * len(a & b) >= 4 * len(a | b) and ((rows[i][4] ^ rows[j][4]) & ((1 << 64) - 1)).bit_count() <= nearcopies.TAU:
                want |= {rows[i][2], rows[j][2]}
    got = {r[0] for r in nearcopies.met(marked).collect()}
    assert len(want) > 100 and want <= got and len(got) < len(want) + 50
    monkeypatch.setattr(nearcopies, "HEAD_ROWS", 700)
    monkeypatch.setattr(nearcopies, "HEAD_BATCH", 300)
    monkeypatch.setattr(nearcopies, "TURN_ROWS", 4000)
    monkeypatch.setattr(nearcopies, "TURN_SHARE", 1)
    assert {r[0] for r in nearcopies.met(marked).collect()} == got
    monkeypatch.setattr(nearcopies, "LAGS", 1)
    assert want <= {r[0] for r in nearcopies.met(marked).collect()}
    assert nearcopies.met(marked.limit(0)).count() == 0


def test_only_sets_that_meet_are_filed(spark, monkeypatch):
    """Rows filed for the fingerprint search do not grow with texts that have no near copy."""
    rng, filed, old = random.Random(7), [], nearcopies.filed

    def counted(each, *rest):
        filed.append(each.count())
        return old(each, *rest)

    monkeypatch.setattr(nearcopies, "filed", counted)
    rows = [(i, " ".join(f"v{rng.randint(0, 10**6)}" for _ in range(80))) for i in range(300)]
    rows.append((999, rows[5][1] + " more"))
    docs = spark.createDataFrame([(*r, "en", "s", 1) for r in rows], SCHEMA)
    assert kept(spark, docs) == (list(range(300)), 0) and max(filed) == 2
