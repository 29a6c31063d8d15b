"""Benchmark decontamination with a broadcast set of normalised word n-grams.

A-Z is lower-cased and words are runs of ASCII letters, digits and all non-ASCII
characters. A window is `width` consecutive words of a benchmark item; an item
with fewer words, but not none, is one window. Windows are kept as hashes of
word numbers; a document's word windows are looked up, each hit is verified word
by word, and words inside any occurrence are hit. Hit spans or documents go.

The set is broadcast in blocks: the benchmark's size is measured first, and it
is cut into blocks of about half of `block_bytes` of text by a hash; documents pass
over one block after another and carry the spans and items found so far. With a
benchmark of ordinary size there is one block. An item of any length is cut into
pieces by its windows. Items that share a window are one list in the set. Texts
are scanned whole.

Nulls and empties: null or wordless texts and items have no windows; a null
item_id marks words but is not listed. Ties and repeated rows: items are listed
once. An empty benchmark hits nothing; an empty table gives an empty result.
Columns of documents other than text are carried along untouched.
"""

from __future__ import annotations

import math
import re
from collections import defaultdict
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import ship_by_value, written

ship_by_value(__name__)

WORD = re.compile(rb"[^\x00-\x2f\x3a-\x60\x7b-\x7f]+")
#: Windows of one text that are looked up at once.
SLICE = 1 << 15
#: Blocks of the benchmark that are passed in one plan before what was found is written down.
CHAIN = 4
BASE = np.uint64(0x9E3779B97F4A7C15)
FOUND = "struct<n_words:long,n_hit:long,items:array<string>,starts:array<int>,stops:array<int>>"


def words_of(text: str | None) -> list[bytes]:
    return [] if text is None else WORD.findall(text.encode("utf-8", "surrogatepass").lower())


class WindowSet:
    """Windows of a block of benchmark items, by their length in words."""

    def __init__(self, items: list[tuple[str | None, str | None]], width: int = 13):
        self.numbers: dict[bytes, int] = {}
        by_length: dict[int, dict[tuple, set]] = defaultdict(lambda: defaultdict(set))
        for item_id, text in items:
            ids = tuple(self.numbers.setdefault(w, len(self.numbers) + 1) for w in words_of(text))
            if ids:
                size = min(width, len(ids))
                for i in range(len(ids) - size + 1):
                    by_length[size][ids[i : i + size]].add(item_id)
        self.sets = {}
        for size, windows in by_length.items():
            table = np.array(list(windows), dtype=np.uint64).reshape(-1, size)
            by_hash = defaultdict(list)
            for h, (window, owners) in zip(_hashes(table), windows.items(), strict=True):
                by_hash[int(h)].append((window, sorted(o for o in owners if o is not None)))
            self.sets[size] = (np.array(sorted(by_hash), dtype=np.uint64), dict(by_hash))

    def hits(self, words: list[bytes], hit: np.ndarray, items: set) -> None:
        """Mark the words inside occurrences and add the items found."""
        if not self.sets:
            return
        get = self.numbers.get
        ids = np.fromiter((get(w, 0) for w in words), dtype=np.uint64, count=len(words))
        unknown = np.concatenate(([0], np.cumsum(ids == 0)))
        for size, (hashes, windows) in self.sets.items():
            if len(ids) < size:
                continue
            every = np.flatnonzero(unknown[size:] == unknown[:-size])
            for cut in range(0, len(every), SLICE):
                starts = every[cut : cut + SLICE]
                rows = ids[starts[:, None] + np.arange(size)]
                keys = _hashes(rows)
                at = np.minimum(np.searchsorted(hashes, keys), len(hashes) - 1)
                for k in np.flatnonzero(hashes[at] == keys):
                    window = tuple(int(x) for x in rows[k])
                    for known, owners in windows[int(keys[k])]:
                        if known == window:
                            hit[starts[k] : starts[k] + size] = True
                            items.update(owners)


def _hashes(rows: np.ndarray) -> np.ndarray:
    out = np.zeros(len(rows), dtype=np.uint64)
    for column in rows.T:
        out = (out * BASE) ^ (column + np.uint64(0x51ED27))
        out ^= out >> np.uint64(31)
    return out


def _runs(hit: np.ndarray) -> tuple[list[int], list[int]]:
    edge = np.flatnonzero(np.diff(np.concatenate(([0], hit.astype(np.int8), [0]))))
    return edge[::2].tolist(), edge[1::2].tolist()


def pieces(benchmark: DataFrame, width: int, block_bytes: int) -> DataFrame:
    """(item_id, text) of the benchmark; a text longer than half a block is cut into pieces that hold each of its windows once."""

    def cut(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            ids, texts = [], []
            for item_id, text in zip(batch["item_id"], batch["text"], strict=True):
                words, first, size = words_of(text), 0, 0
                if sum(map(len, words)) + len(words) <= block_bytes // 2 or len(words) <= width:
                    ids.append(item_id)
                    texts.append(text)
                    continue
                for i, word in enumerate(words):  # a piece is closed once it is long enough and holds a whole window
                    size += len(word) + 1
                    if i + 1 == len(words) or (size > block_bytes // 4 and i + 1 - first >= width):
                        ids.append(item_id)
                        texts.append(b" ".join(words[first : i + 1]).decode("utf-8", "surrogatepass"))
                        first = i + 2 - width  # the next piece begins with the next window
                        size = sum(len(w) + 1 for w in words[first : i + 1])
            yield pd.DataFrame({"item_id": ids, "text": texts})

    rows = benchmark.where("text is not null").select(F.col("item_id").cast("string").alias("item_id"), "text")
    long = rows.where(F.octet_length("text") > block_bytes // 2)
    if long.isEmpty():
        return rows
    return rows.where(F.octet_length("text") <= block_bytes // 2).unionByName(long.mapInPandas(cut, "item_id string, text string"))


def benchmark_blocks(benchmark: DataFrame, width: int = 13, block_bytes: int = 32 << 20) -> Iterator[list[tuple]]:
    """The benchmark in blocks that fit the driver and a broadcast, as lists of (item_id, text), one at a time."""
    rows = pieces(benchmark, width, block_bytes)
    total = rows.agg(F.sum(F.octet_length("text"))).first()[0]
    n = max(1, math.ceil(2 * (total or 0) / block_bytes)) if (total or 0) > block_bytes // 2 else 1
    rows = written(rows, "benchmark") if n > 1 else rows
    for i in range(n):
        part = rows if n == 1 else rows.where(F.pmod(F.xxhash64("text", "item_id"), F.lit(n)) == i)
        yield [tuple(r) for r in part.collect()]


def scan(docs: DataFrame, benchmark: DataFrame, width: int = 13, block_bytes: int = 32 << 20) -> DataFrame:
    """docs with `found`: n_words, n_hit, items (sorted) and the hit spans as word numbers (starts, stops).

    A benchmark of more than CHAIN blocks is passed in several jobs, each of which
    writes down what was found so far, so that plans and live broadcasts stay bounded.
    """
    spark = docs.sparkSession
    kept = [c for c in docs.columns if c != "found"]
    rows = docs.select(*kept, F.lit(None).cast(FOUND).alias("found"))
    alive = []
    for block in benchmark_blocks(benchmark, width, block_bytes):
        if len(alive) == CHAIN:
            rows = written(rows, "passes")
            for shared in alive:
                shared.destroy()
            alive = []
        alive.append(spark.sparkContext.broadcast({"items": block}))
        one_pass = _pass(alive[-1], width)
        rows = rows.select(*kept, one_pass("text", "found").alias("found"))
    return rows


def _pass(shared, width: int):
    """A pass over one block: what was found so far, and what the block adds.

    The set is built once in each worker process and kept beside the broadcast items.
    """

    @F.pandas_udf(FOUND)
    def look(text: pd.Series, found: pd.DataFrame) -> pd.DataFrame:
        out, block = [], shared.value
        if "set" not in block:
            block["set"] = WindowSet(block["items"], width)
        windows = block["set"]
        for t, items, starts, stops in zip(text, found["items"], found["starts"], found["stops"], strict=True):
            words = words_of(t)
            hit = np.zeros(len(words), dtype=bool)
            for a, b in zip(starts if starts is not None else (), stops if stops is not None else (), strict=True):
                hit[a:b] = True
            every = set(items) if items is not None else set()
            windows.hits(words, hit, every)
            first, last = _runs(hit)
            out.append((len(words), int(hit.sum()), sorted(every), first, last))
        return pd.DataFrame(out, columns=["n_words", "n_hit", "items", "starts", "stops"])

    return look


def is_contaminated(one_in: int = 20):
    """Hit words are at least one in `one_in` of all words, and not none."""
    return (F.col("found.n_hit") > 0) & (F.col("found.n_hit") * one_in >= F.col("found.n_words"))


def drop_documents(docs: DataFrame, benchmark: DataFrame, width: int = 13, one_in: int = 20) -> DataFrame:
    """The rows of docs that are not contaminated."""
    return scan(docs, benchmark, width).where(~is_contaminated(one_in)).select(*docs.columns)


def drop_spans(docs: DataFrame, benchmark: DataFrame, width: int = 13) -> DataFrame:
    """docs with `clean`: the text without its hit spans, from the first word's start to the last word's end."""

    @F.pandas_udf("string")
    def cut(text: pd.Series, starts: pd.Series, stops: pd.Series) -> pd.Series:
        out = []
        for t, first, last in zip(text, starts, stops, strict=True):
            if t is None or first is None or not len(first):
                out.append(t)
                continue
            raw = t.encode("utf-8", "surrogatepass")
            where = [m.span() for m in WORD.finditer(raw.lower())]
            at, parts = 0, []
            for a, b in zip(first, last, strict=True):
                parts.append(raw[at : where[a][0]])
                at = where[b - 1][1]
            out.append(b"".join([*parts, raw[at:]]).decode("utf-8", "surrogatepass"))
        return pd.Series(out, dtype=object)

    rows = scan(docs, benchmark, width)
    return rows.withColumn("clean", cut("text", "found.starts", "found.stops"))
