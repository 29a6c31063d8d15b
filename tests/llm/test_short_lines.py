"""op10: lines of any number of words, sentences inside lines, and planted passages."""

import random

from sketchsearch.llm import lines, queries

WORDS = "alpha beta gamma delta epsilon zeta eta theta iota kappa lambda mu".split()


def run(spark, tmp_path, rows):
    spark.createDataFrame(rows, "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    return {r["doc_id"]: r for r in queries.op10_line_dedup(spark, str(tmp_path)).collect()}


def test_short_and_unspaced_lines_go(spark, tmp_path):
    rows = [(1, "short line\nonly here"), (2, "Short  LINE\n\n\nother"), (3, "逐字重复的一行没有空格\nx"), (4, "逐字重复的一行没有空格\n "), (5, "x\nlast\nx")]
    got = run(spark, tmp_path, rows)
    assert {i: (r["n_removed"], r["units_removed"], r["spans"]) for i, r in got.items()} == {1: (0, 0, ""), 2: (11, 1, "0:11"), 3: (0, 0, ""), 4: (11, 1, "0:11"), 5: (2, 2, "0:1,7:8")}


def test_sentences_inside_lines(spark):
    passage = "One two three four five six seven eight. Nine ten eleven twelve thirteen fourteen fifteen sixteen!"
    docs = spark.createDataFrame([(1, f"start {passage}"), (2, f"Short. ONE two  three four five six seven eight. Nine ten eleven twelve thirteen fourteen fifteen sixteen! tail"), (3, "Short. other words"), (4, "Only one sentence with quite a few words in it. \nx"), (4, "Only one sentence with quite a few words in it. \nx"), (None, passage)], "doc_id long, text string")
    got = {r["doc_id"]: r for r in lines.dedup(docs, sentence_words=8).collect()}
    assert got[1]["removed"] == [] and got[3]["removed"] == [] and got[4]["removed"] == []
    assert got[2]["kept"] == "Short. ONE two  three four five six seven eight. tail"  # `start one ...` is another sentence
    assert got[None]["kept"] == "" and lines.dedup(docs.limit(0), sentence_words=8).count() == 0


def test_planted_passages(spark, tmp_path):
    """Passages of over 50 words put anywhere into texts are caught; texts without one lose next to nothing."""
    rng = random.Random(8)

    def prose(n):
        out = []
        while len(out) < n:
            sentence = [rng.choice(WORDS) + str(rng.randint(0, 400)) for _ in range(rng.randint(4, 18))]
            out += [*sentence[:-1], sentence[-1] + "."]
            if rng.random() < 0.15:
                out[-1] += "\n"
        return " ".join(out).replace("\n ", "\n")

    passages = [prose(rng.randint(55, 120)) for _ in range(5)]
    rows, planted = [], set()
    for i in range(120):
        text = prose(rng.randint(80, 300)) + ("\nsee also" if i % 3 == 0 else "")
        if i % 2:
            cut = rng.randint(0, len(text))
            cut = text.find(" ", cut) + 1
            text = f"{text[:cut]}{passages[i % 5]} {text[cut:]}"
            planted.add(i)
        rows.append((i, text))
    got = run(spark, tmp_path, rows)
    later = [i for i in planted if i >= 10]  # the first of each passage stays
    assert sum(got[i]["n_removed"] >= 100 for i in later) >= 0.95 * len(later)
    assert all(got[i]["n_removed"] <= 8 for i in range(120) if i not in planted)


def brute(rows, sentence_words):
    """(doc_id, spans): every unit in rank order against all before it."""
    seen, out = set(), {}
    for doc_id, text in sorted(rows):
        gone = []
        for a, b, clean in lines.cut_text(text, "\n", 1, sentence_words):
            if clean in seen and not (gone and b <= gone[-1][1]):
                gone.append((a, b))
            seen.add(clean)
        out[doc_id] = gone
    return out


def test_all_units_of_a_table(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text")
    want = brute([tuple(r) for r in docs.collect()], 8)
    got = {r["doc_id"]: [(s["start"], s["stop"]) for s in r["removed"]] for r in lines.dedup(docs.repartition(7), sentence_words=8).collect()}
    assert got == want
