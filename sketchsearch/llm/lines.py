"""Substring dedup by hashing lines or paragraphs.

Every text is cut into units: lines, or paragraphs between blank lines. A unit is
normalised (white space runs become one space, ends trimmed, A-Z lower-cased) and
digested with md5. Digests are grouped over the whole corpus, the earliest unit by
(doc_id, position) stays and every later one goes, with its offsets in the
original text (code points, end exclusive). Units without a word never go.

A copied passage may begin and end inside a line, where whole units cannot reach
it. `sentence_words` adds the sentences of a unit as units of their own: a sentence
ends behind `.`, `!` or `?` before a space, or with its unit, and counts if it has
at least so many words. Where a whole unit is a later copy, so are its sentences,
so that both levels agree on what came first.

Hot units: copies within a batch of texts are known before any shuffle and stay out
of it, so a unit found in a third of all documents reaches its task about once for
each batch. The rest is one exchange by digest, in which all but the first of a
digest go; occurrences are kept as one row each and never gathered. Only digests and
offsets are in that exchange; texts move once, by document.

Nulls: a null text has no units; a null doc_id ranks after all others. Repeated rows
with one doc_id rank by a hash of the text; equal rows are kept or removed alike, as
they cannot be told apart. Empty tables give empty results. Only doc_id and text are
read, other columns cannot clash.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import ship_by_value, written

ship_by_value(__name__)

SPLITS = {"line": "\n", "paragraph": "\n\n"}
_SPACE = re.compile(r"[\x20\x09-\x0D]+")
_STOP = re.compile(r"[.!?]+(?=\x20)")
_LOWER = {c: c + 32 for c in range(65, 91)}
UNITS = "doc_id long, tie long, start int, stop int, d1 long, d2 long, sure boolean"
KEPT = "doc_id long, text string, removed array<struct<start:int,stop:int>>, kept string"


def normalised(unit: str) -> str:
    return _SPACE.sub(" ", unit.translate(_LOWER)).strip(" ")


def sentences(part: str) -> list[tuple[int, int]]:
    """Spans of the sentences of a unit, which follow one another without a gap; none if there is but one."""
    ends = [m.end() for m in _STOP.finditer(part)]
    return list(zip([0, *ends], [*ends, len(part)], strict=True)) if ends else []


def cut_text(text: str, sep: str, least_words: int, sentence_words: int | None) -> Iterator[tuple[int, int, str]]:
    """(start, stop, normalised text) of a text's units and of their sentences, by start, the whole unit first."""
    at = 0
    for part in text.split(sep):
        whole = normalised(part)
        if whole and whole.count(" ") + 1 >= least_words:
            yield at, at + len(part), whole
        if sentence_words is not None:
            for a, b in sentences(part):
                clean = normalised(part[a:b])
                if clean and clean != whole and clean.count(" ") + 1 >= sentence_words:
                    yield at + a, at + b, clean
        at += len(part) + len(sep)


def units(docs: DataFrame, unit: str = "line", least_words: int = 1, sentence_words: int | None = None) -> DataFrame:
    """(doc_id, tie, start, stop, d1, d2, sure), a row for each unit; d1 and d2 are the digest.

    sure: an equal unit of the same batch of texts ranks before it, so it is a later
    copy whatever other batches hold.
    """
    sep = SPLITS[unit]

    def cut(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            ids = batch["doc_id"].astype("Int64")
            numbers, null, ties = ids.fillna(0).to_numpy(dtype=np.int64), ids.isna().to_numpy(dtype=bool), batch["tie"].to_numpy(dtype=np.int64)
            first: dict[bytes, tuple] = {}
            rows, starts, stops, digests, sure = [], [], [], [], []
            for row in np.lexsort((ties, numbers, null)).tolist():
                for start, stop, clean in cut_text(batch["text"].iat[row], sep, least_words, sentence_words):
                    digest = hashlib.md5(clean.encode("utf-8", "surrogatepass")).digest()
                    rows.append(row)
                    starts.append(start)
                    stops.append(stop)
                    digests.append(digest)
                    rank = (null[row], numbers[row], ties[row], start, stop)
                    sure.append(first.setdefault(digest, rank) != rank)
            pair = np.frombuffer(b"".join(digests), dtype=np.int64).reshape(-1, 2)
            out = {"doc_id": ids.array[rows], "tie": ties[rows], "start": np.array(starts, dtype=np.int32), "stop": np.array(stops, dtype=np.int32)}
            yield pd.DataFrame(out | {"d1": pair[:, 0], "d2": pair[:, 1], "sure": np.array(sure, dtype=bool)})

    rows = docs.where("text is not null").select(F.col("doc_id").cast("long").alias("doc_id"), "text", F.xxhash64("text").alias("tie"))
    return rows.mapInPandas(cut, UNITS)


def later_copies(cut: DataFrame) -> DataFrame:
    """Of units(): those whose digest occurs earlier. Equal rows of docs have equal ranks and share their fate."""
    order = [F.col("doc_id").asc_nulls_last(), "tie", "start", F.desc("stop")]
    rank = F.rank().over(W.partitionBy("d1", "d2").orderBy(*order))
    keys = ["doc_id", "tie", "start", "stop"]
    return cut.where("not sure").withColumn("no", rank).where("no > 1").select(*keys).unionByName(cut.where("sure").select(*keys))


def without(text: str, sep: str, gone: list[tuple[int, int]]) -> str:
    """text without spans; a unit that goes whole takes its separator with it."""
    left, at, whole = [], 0, set(gone)
    cuts = sorted(gone)
    k = 0
    for part in text.split(sep):
        stop = at + len(part)
        if (at, stop) not in whole:
            here, now = [], at
            while k < len(cuts) and cuts[k][0] < at:
                k += 1
            j = k
            while j < len(cuts) and cuts[j][0] < stop:
                a, b = cuts[j]
                here.append(text[now : max(a, now)])
                now = max(now, b)
                j += 1
            left.append("".join([*here, text[now:stop]]))
        at = stop + len(sep)
    return sep.join(left)


def dedup(docs: DataFrame, unit: str = "line", least_words: int = 1, sentence_words: int | None = None) -> DataFrame:
    """(doc_id, text, removed, kept): removed is the array of (start, stop) of the units that go, outermost ones only, kept the rest of the text.

    Units that stay are joined by the separator they were cut at. A null text stays null.
    """
    sep = SPLITS[unit]

    def drop(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            removed, kept = [], []
            for text, spans in zip(batch["text"], batch["spans"], strict=True):
                gone: list[tuple[int, int]] = []
                for a, b in sorted(((s["start"], s["stop"]) for s in spans) if spans is not None else (), key=lambda s: (s[0], -s[1])):
                    if not gone or b > gone[-1][1]:
                        gone.append((a, b))
                removed.append([{"start": a, "stop": b} for a, b in gone])
                kept.append(None if text is None else without(text, sep, gone) if gone else text)
            yield pd.DataFrame({"doc_id": batch["doc_id"].astype("Int64"), "text": batch["text"], "removed": removed, "kept": kept})

    cut = written(units(docs, unit, least_words, sentence_words), "units")
    gone = later_copies(cut).groupBy("doc_id", "tie").agg(F.collect_set(F.struct("start", "stop")).alias("spans"))
    gone = gone.select(F.col("doc_id").alias("__i"), F.col("tie").alias("__t"), "spans")
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text", F.xxhash64("text").alias("tie"))
    rows = rows.join(gone, (F.col("doc_id").eqNullSafe(F.col("__i"))) & (F.col("tie") == F.col("__t")), "left")
    return rows.select("doc_id", "text", "spans").mapInPandas(drop, KEPT)
