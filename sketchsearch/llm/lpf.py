"""Exact substring dedup by longest previous factors.

In the suffix order of all texts, the longest factor of a suffix that also starts
earlier is shared with its previous or next smaller position (PSV, NSV). Where
it is at least `length` bytes long, that window of `length` bytes is a later copy
and its bytes go; the first copy stays. Matches never cross documents.

At scale the suffix order is cut up by content, so that suffixes which share a
window always meet:

1. Every window is anchored at one of its `GRAM`-byte grams: the one whose hash
   is least, the leftmost among equals. Equal windows have equal anchors at equal
   offsets. Neighbouring windows with one anchor make a segment (about 35 windows).
2. Segments are ordered by anchor, content and position. Of segments with equal
   content only the first can hold a first copy; all others are covered whole.
   This is one streaming pass over each sorted partition, with a few numbers of
   state, however many copies a segment has. Copies within a batch of texts are
   set apart before the shuffle and spread over all tasks, so that a segment found
   in a third of all texts reaches its task about once for each batch.
3. Segments left over whose anchor occurs in another content (the ends of copied
   stretches) fetch their bytes and meet by anchor. Their windows are put in
   suffix order, truncated at `length`; in a run of equal windows the least
   position has no earlier match of that length and every other one has.
4. Spans are gathered per document and merged.

Only anchors' hashes and positions are shuffled for all of the text (about one
row for 35 bytes); texts are shuffled once, by document. Step 3 takes slices of
one window offset at a time, so that a frequent anchor is bounded by its
distinct neighbourhoods, not by windows.

Order of documents: doc_id, null last; rows that share an id are ordered by a
hash of the text, and equal rows are treated alike. Null and empty texts have no
bytes. Empty tables give empty results. Only doc_id and text are read.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import ship_by_value, written

ship_by_value(__name__)

GRAM = 32
POSITION_BITS = 24
PIECE = 1 << 22  # bytes handled at once
WINDOWS = 1 << 20  # windows ordered at once
U = np.uint64


# ---------------------------------------------------------------- in memory


def suffix_array(text: bytes) -> np.ndarray:
    """Suffix array by prefix doubling."""
    rank = np.frombuffer(text, dtype=np.uint8).astype(np.int64)
    n, k = len(rank), 1
    if n == 0:
        return np.zeros(0, dtype=np.int64)
    while True:
        after = np.concatenate((rank[k:], np.full(min(k, n), -1, dtype=np.int64)))
        order = np.lexsort((after, rank))
        fresh = np.concatenate(([0], np.cumsum((rank[order][1:] != rank[order][:-1]) | (after[order][1:] != after[order][:-1]))))
        rank = np.empty(n, dtype=np.int64)
        rank[order] = fresh
        if fresh[-1] == n - 1:
            return order
        k *= 2


def longest_previous_factors(text: bytes) -> np.ndarray:
    """LPF array: for each position the length of the longest factor that also starts earlier.

    Suffixes are visited in suffix order with a stack of rising positions, which
    gives each position's previous and next smaller positions and the least common
    prefix on the way to them.
    """
    order, n = suffix_array(text), len(text)
    lpf = np.zeros(n, dtype=np.int64)
    common = np.zeros(n + 1, dtype=np.int64)  # of neighbours in suffix order
    rank = np.empty(n, dtype=np.int64)
    rank[order] = np.arange(n)
    same = 0
    for i in range(n):
        if rank[i]:
            j = order[rank[i] - 1]
            while i + same < n and j + same < n and text[i + same] == text[j + same]:
                same += 1
            common[rank[i]] = same
            same = max(0, same - 1)
        else:
            same = 0
    stack: list[tuple[int, int]] = []  # (position, least common prefix with the one below)
    for r in range(n + 1):
        p, least = (int(order[r]), int(common[r])) if r < n else (-1, 0)
        while stack and stack[-1][0] > p:
            top, below = stack.pop()
            lpf[top] = max(lpf[top], below, least)  # below: to its PSV; least: to its NSV
            least = min(least, below)
        stack.append((p, least))
    return lpf


def covered(text: bytes, length: int = 100) -> np.ndarray:
    """Mask of the bytes of one text inside a window of `length` bytes that also starts earlier."""
    starts = np.flatnonzero(longest_previous_factors(text) >= length)
    edges = np.zeros(len(text) + 1, dtype=np.int64)
    np.add.at(edges, starts, 1)
    np.add.at(edges, starts + length, -1)
    return np.cumsum(edges)[:-1] > 0


# ---------------------------------------------------------------- segments


def _mixed(x: np.ndarray) -> np.ndarray:
    x = x ^ (x >> U(32))
    x = x * U(0xD6E8FEB86659FD93)
    return x ^ (x >> U(29))


def _rolling(raw: np.ndarray, size: int, seed: int) -> np.ndarray:
    """Hash of the `size` bytes at each position, by doubling."""
    powers = {1: (raw.astype(np.uint64) + U(seed)) * U(0x9E3779B97F4A7C15)}
    k = 1
    while 2 * k <= size:
        h = powers[k]
        powers[2 * k] = h[: len(h) - k] * U(0xBF58476D1CE4E5B9 + 2 * k) + h[k:]
        k *= 2
    out, done = powers[k], k
    rest = size - done
    while rest:
        k = 1 << (rest.bit_length() - 1)
        n = len(raw) - done - k + 1
        out = out[:n] * U(0x94D049BB133111EB + 2 * k) + powers[k][done : done + n]
        done, rest = done + k, rest - k
    return _mixed(out)


def _least(keys: np.ndarray, width: int) -> np.ndarray:
    """Minimum of each `width` neighbouring keys."""
    k = 1
    while 2 * k <= width:
        keys = np.minimum(keys[: len(keys) - k], keys[k:])
        k *= 2
    rest = width - k
    return np.minimum(keys[: len(keys) - rest], keys[rest:]) if rest else keys


_C, _POWERS = U(0xC2B2AE3D27D4EB4F), {}


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    if _POWERS.get("n", 0) < n:
        size = max(n, 1 << 16)
        inverse = U(pow(int(_C), -1, 1 << 64))
        _POWERS["up"] = np.cumprod(np.concatenate((np.ones(1, dtype=np.uint64), np.full(size, _C))), dtype=np.uint64)
        _POWERS["down"] = np.cumprod(np.concatenate((np.ones(1, dtype=np.uint64), np.full(size, inverse))), dtype=np.uint64)
        _POWERS["n"] = size
    return _POWERS["up"], _POWERS["down"]


def segments(raw: np.ndarray, starts: np.ndarray, stops: np.ndarray, length: int) -> tuple[np.ndarray, ...]:
    """Segments of the documents [start, stop) in raw: (document, first window, last window, anchor, anchor's hash, content's hash).

    Positions are in raw; content covers the windows' bytes and where the anchor stands.
    """
    empty = np.zeros(0, dtype=np.int64)
    n = len(raw) - length + 1
    if n <= 0:
        return empty, empty, empty, empty, empty.astype(np.uint64), empty.astype(np.uint64)
    grams = _rolling(raw, GRAM, 1)
    low = U((1 << POSITION_BITS) - 1)
    anchor = (_least((grams & ~low) | np.arange(len(grams), dtype=np.uint64), length - GRAM + 1) & low).astype(np.int64)
    mark = np.zeros(len(raw) + 1, dtype=np.int32)
    long_enough = stops - starts >= length
    np.add.at(mark, starts[long_enough], 1)
    np.add.at(mark, stops[long_enough] - length + 1, -1)
    valid = np.cumsum(mark)[:n] > 0
    begins = valid & np.concatenate(([True], (anchor[1:] != anchor[:-1]) | ~valid[:-1]))
    edge = mark[:n] > 0
    begins |= valid & edge
    first = np.flatnonzero(begins)
    if not len(first):
        return empty, empty, empty, empty, empty.astype(np.uint64), empty.astype(np.uint64)
    ends = valid & np.concatenate((begins[1:] | ~valid[1:], [True]))
    last = np.flatnonzero(ends)
    doc = np.searchsorted(starts, first, side="right") - 1
    up, down = _powers(len(raw) + 1)
    value = _mixed((raw.astype(np.uint64) + U(7)) * U(0x9E3779B97F4A7C15)) * up[: len(raw)]
    sums = np.concatenate((np.zeros(1, dtype=np.uint64), np.cumsum(value, dtype=np.uint64)))
    content = (sums[last + length] - sums[first]) * down[first]
    content = _mixed(content + _mixed((anchor[first] - first).astype(np.uint64) * U(131) + (last - first).astype(np.uint64)))
    return doc, first, last, anchor[first], grams[anchor[first]], content


def _pieces(texts, length: int):
    """Batches of whole texts, as (bytes, numbers of the texts, offset of each piece in its text); longer texts in overlapping pieces."""
    held, size = [], 0
    for no, text in enumerate(texts):
        raw = b"" if text is None else text.encode("utf-8", "surrogatepass")
        for at in range(0, max(1, len(raw) - length + 1), PIECE):
            piece = raw[at : at + PIECE + length - 1]
            if len(piece) < length:
                continue
            if held and size + len(piece) > PIECE + length:
                yield held
                held, size = [], 0
            held.append((no, at, piece))
            size += len(piece)
    if held:
        yield held


SEGMENT = "h long, s long, doc_id long, tie long, at long"
#: Set in `at` of a segment that an equal one in the same batch precedes: it needs no partner and goes to any task.
SURE = 1 << 62
PART = "kind int, h long, doc_id long, tie long, first int, last int, anchor int"
SPAN = "doc_id long, tie long, start int, stop int"


def _pack(first: np.ndarray, last: np.ndarray, anchor: np.ndarray) -> np.ndarray:
    return (first << 16) | ((last - first) << 8) | (anchor - first)


def _int64(x) -> pd.Series:
    return pd.array(x, dtype="Int64")


def _later_in_batch(h, s, null, doc_id, tie, at) -> np.ndarray:
    """Segments that have an equal one earlier in text order in this batch: what would be combined before a shuffle."""
    key = _mixed(h) ^ s
    order = np.argsort(key, kind="stable")
    same = key[order][1:] == key[order][:-1]
    some = order[np.concatenate((same, [False])) | np.concatenate(([False], same))]
    if not len(some):
        return some
    number = np.asarray(doc_id[some].fillna(0), dtype=np.int64)
    some = some[np.lexsort((at[some], tie[some], number, np.asarray(null[some]), s[some], h[some]))]
    return some[1:][(h[some][1:] == h[some][:-1]) & (s[some][1:] == s[some][:-1])]


def _cut(length: int):
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            ids, ties = batch["doc_id"].astype("Int64").array, batch["tie"].to_numpy()
            for held in _pieces(batch["text"], length):
                raw = np.frombuffer(b"".join(p for _, _, p in held), dtype=np.uint8)
                stops = np.cumsum([len(p) for _, _, p in held])
                starts = np.concatenate(([0], stops[:-1]))
                number, shift = np.array([n for n, _, _ in held]), np.array([a for _, a, _ in held]) - starts
                doc, first, last, anchor, h, s = segments(raw, starts, stops, length)
                move = shift[doc]
                at = _pack(first + move, last + move, anchor + move)
                later = _later_in_batch(h, s, ids.isna()[number[doc]], ids[number[doc]], ties[number[doc]], at)
                h[later] = _mixed(h[later] + at[later].astype(np.uint64))
                at[later] |= SURE
                for i in range(0, len(doc), 200_000):
                    k = slice(i, i + 200_000)
                    yield pd.DataFrame({"h": h[k].view(np.int64), "s": s[k].view(np.int64), "doc_id": ids[number[doc[k]]], "tie": ties[number[doc[k]]], "at": at[k]})

    return run


def _classify(length: int):
    """Sorted segments -> covered spans (kind 0) and first segments whose anchor has several contents (kind 1)."""

    columns = ("h", "s", "tie", "at", "id", "null")

    def rows(kind, f, k) -> pd.DataFrame:
        first = f["at"][k] >> 16
        last, anchor = first + ((f["at"][k] >> 8) & 255), first + (f["at"][k] & 255)
        return pd.DataFrame({"kind": np.full(len(first), kind, dtype=np.int32), "h": f["h"][k], "doc_id": pd.arrays.IntegerArray(f["id"][k], f["null"][k]), "tie": f["tie"][k], "first": first.astype(np.int32), "last": last.astype(np.int32), "anchor": anchor.astype(np.int32)})

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held = None  # the last leader so far, and whether it is out already
        out = False
        for batch in batches:
            if not len(batch):
                continue
            ids = batch["doc_id"].astype("Int64")
            f = {c: batch[c].to_numpy() for c in columns[:4]} | {"id": ids.fillna(0).to_numpy(dtype=np.int64), "null": ids.isna().to_numpy(dtype=bool)}
            sure = f["at"] >= SURE
            if sure.any():
                yield rows(0, f | {"at": f["at"] & (SURE - 1)}, np.flatnonzero(sure))
                f = {c: f[c][~sure] for c in columns}
                if sure.all():
                    continue
            if held is not None:
                f = {c: np.concatenate((held[c], f[c])) for c in columns}
            leads = np.concatenate(([True], (f["h"][1:] != f["h"][:-1]) | (f["s"][1:] != f["s"][:-1])))
            leader = np.flatnonzero(leads)[np.cumsum(leads) - 1]
            own = np.logical_and.reduce([f[c] == f[c][leader] for c in ("id", "null", "tie", "at")])
            at = np.flatnonzero(leads)
            same = f["h"][at][1:] == f["h"][at][:-1]
            shared = np.concatenate((same, [False])) | np.concatenate(([False], same))
            shared[0] |= out
            emit = shared.copy()
            if held is not None and out:
                emit[0] = False
            out = bool(shared[-1])
            yield rows(0, f, np.flatnonzero(~leads & ~own))
            yield rows(1, f, at[emit])
            last = at[-1]
            held = {c: f[c][last : last + 1] for c in columns}

    return run


def _bytes_of(batches: Iterator[pd.DataFrame], length: int) -> Iterator[pd.DataFrame]:
    for batch in batches:
        h, ids, ties, firsts, offsets, content = [], [], [], [], [], []
        for text, doc_id, tie, parts in zip(batch["text"], batch["doc_id"].astype("Int64").array, batch["tie"], batch["parts"], strict=True):
            raw = text.encode("utf-8", "surrogatepass")
            for p in parts:
                h.append(p["h"])
                ids.append(doc_id)
                ties.append(tie)
                firsts.append(p["first"])
                offsets.append(p["anchor"] - p["first"])
                content.append(raw[p["first"] : p["last"] + length])
            if len(h) > 50_000:
                yield pd.DataFrame({"h": h, "doc_id": _int64(ids), "tie": ties, "first": firsts, "offset": offsets, "content": content})
                h, ids, ties, firsts, offsets, content = [], [], [], [], [], []
        yield pd.DataFrame({"h": h, "doc_id": _int64(ids), "tie": ties, "first": firsts, "offset": offsets, "content": content})


def _later_windows(h: np.ndarray, offset: np.ndarray, content: list[bytes], length: int) -> list[tuple[np.ndarray, np.ndarray]]:
    """(segment, window number) of the windows that occur in an earlier segment of the same anchor.

    Segments come in text order within an anchor. Only windows at one distance from
    the anchor can be equal, so slices of distances are ordered one after another.
    """
    sizes = np.array([len(c) for c in content])
    begins = np.concatenate(([0], np.cumsum(sizes)[:-1]))
    raw = np.frombuffer(b"".join(content), dtype=np.uint8)
    n_windows = sizes - length + 1
    marks = _rolling(raw, length, 3)
    found = []
    tops = np.maximum(offset, 0)
    lo, hi = int((offset - n_windows + 1).min()), int(tops.max())
    d = lo
    while d <= hi:
        stop, total = d, 0
        while stop <= hi:
            more = int(((stop <= offset) & (stop > offset - n_windows)).sum())
            if total and total + more > WINDOWS:
                break
            total, stop = total + more, stop + 1
        first = np.maximum(0, offset - (stop - 1))
        last = np.minimum(n_windows - 1, offset - d)
        count = np.maximum(0, last - first + 1)
        seg = np.repeat(np.arange(len(count)), count)
        win = np.arange(len(seg)) - np.repeat(np.cumsum(count) - count, count) + first[seg]
        place = begins[seg] + win
        distance = offset[seg] - win
        # windows alone in their hash have no partner; the rest are put in true suffix order
        key = _mixed(marks[place] ^ _mixed(h[seg].view(np.uint64) + distance.astype(np.uint64)))
        order = np.argsort(key, kind="stable")
        same = key[order][1:] == key[order][:-1]
        paired = np.concatenate((same, [False])) | np.concatenate(([False], same))
        order = order[paired]
        if len(order):
            seg, win, place, distance = seg[order], win[order], place[order], distance[order]
            by_text = np.lexsort((win, seg))
            seg, win, place, distance = seg[by_text], win[by_text], place[by_text], distance[by_text]
            words = []
            for k in range(0, length, 8):
                word = np.zeros(len(place), dtype=np.uint64)
                for j in range(k, min(k + 8, length)):
                    word = (word << U(8)) | raw[place + j].astype(np.uint64)
                words.append(word)
            keys = [h[seg], distance, *words]
            suffix_order = np.lexsort(keys[::-1])  # stable: equal windows stay in text order
            equal = np.ones(len(place) - 1, dtype=bool)
            for k in keys:
                k = k[suffix_order]
                equal &= k[1:] == k[:-1]
            later = suffix_order[1:][equal]  # the one before it in the run is its previous smaller position
            found.append((seg[later], win[later]))
        d = stop
    return found


def _spans(length: int):
    """Segments with their bytes, sorted by anchor and text position -> spans of later copies."""

    def solve(held: list[pd.DataFrame]) -> pd.DataFrame:
        f = pd.concat(held, ignore_index=True)
        h, offset, content = f["h"].to_numpy(), f["offset"].to_numpy().astype(np.int64), list(f["content"])
        found = _later_windows(h, offset, content, length)
        seg = np.concatenate([s for s, _ in found]) if found else np.zeros(0, dtype=np.int64)
        win = np.concatenate([w for _, w in found]) if found else np.zeros(0, dtype=np.int64)
        order = np.lexsort((win, seg))
        seg, win = seg[order], win[order]
        new = np.concatenate(([True], (seg[1:] != seg[:-1]) | (win[1:] > win[:-1] + 1))) if len(seg) else np.zeros(0, dtype=bool)
        a = np.flatnonzero(new)
        b = np.append(a[1:], len(seg)) - 1 if len(a) else a
        start = f["first"].to_numpy()[seg[a]] + win[a]
        stop = f["first"].to_numpy()[seg[b]] + win[b] + length
        return pd.DataFrame({"doc_id": f["doc_id"].astype("Int64").array[seg[a]], "tie": f["tie"].to_numpy()[seg[a]], "start": start.astype(np.int32), "stop": stop.astype(np.int32)})

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held, n = [], 0
        for batch in batches:
            held.append(batch)
            n += len(batch)
            if n >= 30_000:
                every = pd.concat(held, ignore_index=True)
                stop = int(np.searchsorted(every["h"].to_numpy(), every["h"].to_numpy()[-1]))
                if stop:
                    yield solve([every.iloc[:stop]])
                held = [every.iloc[stop:]]
                n = len(every) - stop
        if n:
            yield solve(held)

    return run


# ---------------------------------------------------------------- over a table


def removed_spans(docs: DataFrame, length: int = 100) -> DataFrame:
    """(doc_id, text, spans): every row of docs with the merged byte spans (start, stop) of later copies."""
    if length < 2 * GRAM or length > 200:
        raise ValueError("length must be between 64 and 200 bytes")
    plain = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))
    unclear = plain.groupBy("doc_id").count().where("count > 1 or doc_id is null").limit(1).count()
    tie = F.xxhash64("text") if unclear else F.lit(0).cast("long")  # needed only where ids don't order the rows
    rows = plain.withColumn("tie", tie)
    rows = rows.dropDuplicates(["doc_id", "tie"]) if unclear else rows
    order = [F.col("doc_id").isNull(), F.col("doc_id"), F.col("tie")]
    cut = rows.mapInPandas(_cut(length), SEGMENT).repartition("h").sortWithinPartitions("h", "s", *order, "at")
    parts = written(cut.mapInPandas(_classify(length), PART), "parts")

    key = F.xxhash64("doc_id", "tie").alias("key")
    texts = plain.select("doc_id", tie.alias("tie"), "text").withColumn("key", key).repartition("key")
    wanted = parts.where("kind = 1").groupBy("doc_id", "tie").agg(F.collect_list(F.struct("h", "first", "last", "anchor")).alias("parts"))
    wanted = wanted.select(F.xxhash64("doc_id", "tie").alias("key"), "parts")
    if unclear:
        wanted = wanted.dropDuplicates(["key"])
    source = texts.dropDuplicates(["key"]) if unclear else texts
    fetched = source.join(wanted, "key").select("doc_id", "tie", "text", "parts").mapInPandas(lambda b: _bytes_of(b, length), "h long, doc_id long, tie long, first int, offset int, content binary")
    ends = fetched.repartition("h").sortWithinPartitions("h", *order, "first").mapInPandas(_spans(length), SPAN)
    whole = parts.where("kind = 0").select("doc_id", "tie", F.col("first").alias("start"), (F.col("last") + length).alias("stop"))
    spans = whole.unionByName(ends).groupBy("doc_id", "tie").agg(F.collect_list(F.struct("start", "stop")).alias("spans"))
    spans = spans.select(F.xxhash64("doc_id", "tie").alias("key"), "spans")
    return texts.join(spans, "key", "left").select("doc_id", "text", "spans")


def merged(spans) -> list[tuple[int, int]]:
    """Overlapping and touching spans as maximal ones."""
    out: list[list[int]] = []
    for a, b in sorted((s["start"], s["stop"]) for s in spans) if spans is not None else ():
        if out and a <= out[-1][1]:
            out[-1][1] = max(out[-1][1], b)
        else:
            out.append([a, b])
    return [(a, b) for a, b in out]


def kept_bytes(text: str | None, spans) -> tuple[bytes, list[tuple[int, int]]]:
    raw = b"" if text is None else text.encode("utf-8", "surrogatepass")
    gone, at, parts = merged(spans), 0, []
    for a, b in gone:
        parts.append(raw[at:a])
        at = b
    return b"".join([*parts, raw[at:]]), gone


def dedup(docs: DataFrame, length: int = 100) -> DataFrame:
    """(doc_id, kept, spans): kept holds the bytes that stay (binary, since a cut may part a character), spans the removed ones."""

    @F.pandas_udf("struct<kept:binary,spans:array<struct<start:int,stop:int>>>")
    def keep(text: pd.Series, spans: pd.Series) -> pd.DataFrame:
        both = [kept_bytes(t, s) for t, s in zip(text, spans, strict=True)]
        return pd.DataFrame({"kept": [k for k, _ in both], "spans": [[{"start": a, "stop": b} for a, b in g] for _, g in both]})

    found = removed_spans(docs, length).select("doc_id", keep("text", "spans").alias("r"))
    return found.select("doc_id", F.col("r.kept").alias("kept"), F.col("r.spans").alias("spans"))


def summary(docs: DataFrame, length: int = 100) -> DataFrame:
    """(doc_id, n_bytes, n_removed, n_spans, kept_sha256), without moving the texts once more."""

    @F.pandas_udf("struct<n_bytes:long,n_removed:long,n_spans:long,kept_sha256:string>")
    def digest(text: pd.Series, spans: pd.Series) -> pd.DataFrame:
        out = []
        for t, s in zip(text, spans, strict=True):
            kept, gone = kept_bytes(t, s)
            removed = sum(b - a for a, b in gone)
            out.append((len(kept) + removed, removed, len(gone), hashlib.sha256(kept).hexdigest()))
        return pd.DataFrame(out, columns=["n_bytes", "n_removed", "n_spans", "kept_sha256"])

    found = removed_spans(docs, length).select("doc_id", digest("text", "spans").alias("r"))
    return found.select("doc_id", "r.*")
