"""Near copies by SimHash: fingerprints of 5-word shingles propose pairs, whole shingle sets confirm them.

The search is simhash's generalised pigeonhole at a wider radius. A text becomes its
set of 5-word shingles (all its words where there are fewer); copies of one set are
one row with a 64-bit fingerprint, the majority bits of the shingles' hashes. Two sets
of Jaccard similarity 0.8 differ in about 10 bits (the angle between them is 0.15 of a
half turn), so fingerprints are linked up to TAU bits and a pair counts only if its
whole sets have a similarity of at least 4/5: no text goes for its fingerprint alone.
Pairs above 4/5 whose fingerprints differ in more than TAU bits are missed; the share
is measured in the tests and the README.

Most sets have no near copy, and comparing fingerprints of all of them costs the square
of the corpus. So a pass in proportion to the texts goes before: two sets of similarity
4/5 share the least of their common shingle hashes among the first fifth, and one more, of
each. (Were it behind those of one set, fewer than 4/5 of that set would be common.) These
heads meet by hash, as columns in blocks, and only sets that meet another
of fitting size within TAU bits are searched; what goes has no link.

Sets that similar differ in size by a quarter at most, so sizes are cut into bands
and a set is filed under its own band and the next: fingerprints are compared inside
a band only. A pair is looked at in one bucket, the first that both share. Rows narrow
down in three steps, each of which keeps a row for a set and bucket and never one for a
pair: sets with a partner within TAU bits and a quarter of the size; of these, sets with
a partner left by the parities of WIDE classes of shingles, which bound the overlap from
above; these meet with their whole shingle sets, and of what is similar a spanning
forest is linked. So a group of near copies, or of texts that are almost near copies,
makes as many rows as it has members.

A bucket of more than HOT rows, or of WEIGHT shingles, is cut into chunks. Sets are then
first compared inside their chunk, then one set of each component found so far with
others, then all that are not yet in one component.

Cost: heads are a fifth of the shingles. The pairs compared in a band grow with the square of its
rows, over the number of buckets; the planner lengthens the partitions as what is searched
grows, and with them the rows for a set (30 for 190,000 sets, 128 for 2,300,000). So buckets are filed in
slices, which share none, and a slice's rows are gone before the next is filed.

Nulls and empty texts have no words and are copies of each other. Rows are told
apart by all their columns: rows of one doc_id with different texts are different
rows, a null doc_id ranks after all others, and of equal rows one stays. An empty
table gives an empty result.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import simhash
from .common import drop_written, ship_by_value, written
from .components import components

ship_by_value(__name__)

WORDS = 5
TAU = 14
HOT = 8192
WEIGHT = 4_000_000
SIDE = 1024
WIDE = 1024
#: Rows filed at a time: so many, or so many for each set.
SLICE_ROWS = 16_000_000
SLICE_SHARE = 24
#: Heads of a part on average, those that a task has in hand before it deals them out, and parts written in one batch.
HEAD_ROWS = 500_000
HEAD_BATCH = 1_000_000
HEAD_PARTS = 32
#: Heads dealt out in one turn: so many, or so many for each row.
TURN_ROWS = 64_000_000
TURN_SHARE = 48
#: Sets of one head and fitting size are compared with so many others; where there are more, all of the head are searched.
LAGS = 2048
#: A pair compared in a task costs little beside a row that is shuffled for a probe.
PROBE_COST = 400.0
#: Tables of keys are broadcast up to this many rows of 8 bytes, and joined by shuffle beyond.
BROADCAST_ROWS = 500_000
_MULTIPLY = np.array([0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD6E8FEB86659FD93, 0xFF51AFD7ED558CCD], dtype=np.uint64)
MARKED = "doc_id long, tie long, sid long, n int, fp long, wide array<long>, head binary"
FILED = "key long, sid long, fp long, n int, label long, part int, band int, home boolean, own int, other int"


class _Hashes(dict):
    def __missing__(self, word: bytes) -> int:
        value = self[word] = xxhash.xxh64_intdigest(word)
        return value


def shingles(text: str | None, cache: dict | None = None) -> np.ndarray:
    """Sorted distinct hashes of the word shingles."""
    words = [] if text is None else text.encode("utf-8", "surrogatepass").lower().split()
    if not words:
        return np.zeros(0, dtype=np.uint64)
    cache = _Hashes() if cache is None else cache
    each = np.fromiter(map(cache.__getitem__, words), dtype=np.uint64, count=len(words))
    size = min(WORDS, len(words))
    count = len(words) - size + 1
    out = np.full(count, size, dtype=np.uint64)
    for k in range(size):
        out ^= out >> np.uint64(29)
        out = (out + each[k : k + count]) * _MULTIPLY[k]
    return np.unique(out ^ (out >> np.uint64(32)))


def _of_texts(texts: pd.Series) -> Iterator[np.ndarray]:
    cache = _Hashes()
    for text in texts:
        if len(cache) > 500_000:
            cache.clear()
        yield shingles(text, cache)


def _sid(found: np.ndarray) -> int:
    value = xxhash.xxh64_intdigest(found.tobytes())
    return value - (1 << 64) if value >= 1 << 63 else value


def fingerprint(found: np.ndarray) -> int:
    """Majority bits of a set of shingle hashes, mixed once more; as a signed integer."""
    if not len(found):
        return 0
    mixed = (found ^ (found >> np.uint64(33))) * np.uint64(0xFF51AFD7ED558CCD)
    mixed = (mixed ^ (mixed >> np.uint64(33))) * np.uint64(0xC4CEB9FE1A85EC53)
    mixed ^= mixed >> np.uint64(33)
    counts = np.zeros(64, dtype=np.int64)
    for k in range(0, len(mixed), 1 << 15):
        counts += np.unpackbits(mixed[k : k + (1 << 15)].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits((2 * counts > len(mixed)).astype(np.uint8), bitorder="little").view(np.int64)[0])


def mark(docs: DataFrame) -> DataFrame:
    """A row for each row of docs: its set's id, size, fingerprint, parities and head; tie tells rows of one doc_id apart."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            sids, sizes, fps, wide, heads = [], [], [], [], []
            for found in _of_texts(batch["text"]):
                sids.append(_sid(found))
                sizes.append(len(found))
                fps.append(fingerprint(found))
                odd = np.bincount((found & np.uint64(WIDE - 1)).astype(np.int64), minlength=WIDE) & 1
                wide.append(np.packbits(odd.astype(np.uint8)).view(np.int64))
                heads.append(found[: len(found) // 5 + 1].tobytes())
            yield pd.DataFrame({"doc_id": batch["doc_id"].astype("Int64"), "tie": batch["tie"], "sid": sids, "n": np.array(sizes, dtype=np.int32), "fp": np.array(fps, dtype=np.int64), "wide": wide, "head": heads})

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text", simhash.row_tie(docs))
    return rows.mapInPandas(run, MARKED)


def met(marked: DataFrame, tau: int = TAU) -> DataFrame:
    """(sid): the sets of `marked` with a common head, fitting size and near fingerprint of another; all that have a near copy are among them."""
    rows = marked.where("n > 0").select("sid", "fp", "n", "head")
    n, total = rows.agg(F.count("*"), F.coalesce(F.sum(F.floor(F.col("n") / 5) + 1), F.lit(0))).first()
    of = max(1, math.ceil(total / HEAD_ROWS))
    turns = max(1, math.ceil(total / max(TURN_ROWS, TURN_SHARE * n)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for _, kept in _by_part(batches):
            found = np.unique(_alike_heads(kept, tau))
            yield pa.RecordBatch.from_arrays([pa.array(found)], names=["sid"])

    parts = []
    for turn in range(turns):
        low, high = of * turn // turns, of * (turn + 1) // turns
        dealt = rows.mapInArrow(_dealt(of, low, high), "part int, block binary")
        parts.append(written(dealt.repartitionById(max(1, high - low), "part").sortWithinPartitions("part").mapInArrow(run, "sid long"), "heads"))
    found = parts[0]
    for part in parts[1:]:
        found = found.unionByName(part)
    out = written(found.distinct(), "met")
    for part in parts:
        drop_written(part)
    return out


_HEAD = np.dtype([("key", "<u4"), ("n", "<i4"), ("sid", "<i8"), ("fp", "<i8")])


def _dealt(of: int, low: int, high: int):
    """Heads by the upper half of their hash: those of parts low to high of `of`, a block of _HEAD for each."""

    def emit(held: list[tuple]) -> Iterator[pa.RecordBatch]:
        heads, part = np.concatenate([h for h, _ in held]), np.concatenate([p for _, p in held])
        order = np.argsort(part, kind="stable")
        heads, part = heads[order], part[order]
        starts = np.flatnonzero(np.concatenate(([True], part[1:] != part[:-1])))
        stops = np.append(starts[1:], len(part))
        for k in range(0, len(starts), HEAD_PARTS):
            some = range(k, min(k + HEAD_PARTS, len(starts)))
            yield pa.RecordBatch.from_arrays([pa.array([int(part[starts[i]]) - low for i in some], pa.int32()), pa.array([heads[starts[i] : stops[i]].tobytes() for i in some], pa.binary())], names=["part", "block"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, size = [], 0
        for batch in batches:
            sid, fp, n = (batch.column(c).to_numpy() for c in ("sid", "fp", "n"))
            step = max(1, HEAD_BATCH * batch.num_rows // max(1, int((n // 5 + 1).sum())))
            for at in range(0, batch.num_rows, step):
                cut = slice(at, at + step)
                flat = np.frombuffer(b"".join(batch.column("head")[cut].to_pylist()), dtype=np.uint64)
                of_row = np.repeat(np.arange(len(sid))[cut], n[cut] // 5 + 1)
                part = ((flat >> np.uint64(32)) * np.uint64(of) >> np.uint64(32)).astype(np.int32)
                use = np.flatnonzero((part >= low) & (part < high))
                heads = np.empty(len(use), dtype=_HEAD)
                heads["key"], heads["n"], heads["sid"], heads["fp"] = (flat[use] & np.uint64(0xFFFFFFFF)), n[of_row[use]], sid[of_row[use]], fp[of_row[use]]
                if len(use):
                    held.append((heads, part[use]))
                    size += len(use)
                if size >= HEAD_BATCH:
                    yield from emit(held)
                    held, size = [], 0
        if held:
            yield from emit(held)

    return run


def _by_part(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, np.ndarray]]:
    """Whole parts; blocks come sorted by part."""
    now, blocks = None, []
    for batch in batches:
        for part, block in zip(batch.column("part").to_pylist(), batch.column("block").to_pylist(), strict=True):
            if part != now and blocks:
                yield now, np.frombuffer(b"".join(blocks), dtype=_HEAD)
                blocks = []
            now = part
            blocks.append(block)
    if blocks:
        yield now, np.frombuffer(b"".join(blocks), dtype=_HEAD)


def _alike_heads(heads: np.ndarray, tau: int) -> np.ndarray:
    """Ids of the sets with another one of the same head (or half of it), of fitting size and within tau bits."""
    key = heads["key"]
    order = np.argsort(key)
    same = key[order][1:] == key[order][:-1]
    heads = heads[order[np.append(same, False) | np.insert(same, 0, False)]]
    heads = heads[np.lexsort((heads["sid"], heads["n"], heads["key"]))]
    new = np.ones(len(heads), dtype=bool)
    new[1:] = (heads["key"][1:] != heads["key"][:-1]) | (heads["sid"][1:] != heads["sid"][:-1])
    heads = heads[new]
    key, n, fp = (np.ascontiguousarray(heads[c]) for c in ("key", "n", "fp"))
    n, fp = n.astype(np.int64), fp.view(np.uint64)
    keep, a = np.zeros(len(heads), dtype=bool), np.arange(len(heads))
    for lag in range(1, LAGS + 1):  # sizes rise within a head, so what does not fit will not fit later
        a = a[: np.searchsorted(a, len(heads) - lag)]
        a = a[(key[a] == key[a + lag]) & (4 * n[a + lag] <= 5 * n[a])]
        if not len(a):
            break
        near = a[np.bitwise_count(fp[a] ^ fp[a + lag]) <= tau]
        keep[near] = keep[near + lag] = True
    else:
        keep |= np.isin(key, key[a])
    return heads["sid"][keep]


def plan(each: DataFrame, tau: int = TAU) -> list[tuple[list[int], int]]:
    """Partitions and thresholds for the fingerprints of `each`, with the share of pairs that a band can hold."""
    in_band = [r[0] for r in each.groupBy(_band(F.col("n")).alias("band")).count().select("count").collect()]  # a row for each band, some 60
    n, both = simhash.bit_statistics(each)
    share = sum((2.0 * c) ** 2 for c in in_band) / max(1.0, float(n) ** 2)
    return simhash.plan(n, both, tau, tau + 1, PROBE_COST, min(1.0, share))


def _band(n):
    """Sizes of one band, or of two neighbouring ones, hold all pairs that differ by a quarter at most."""
    return F.floor(F.log(n.cast("double")) / F.log(F.lit(1.25)) + 1e-9).cast("int")


def slices(n: int, parts: list[tuple[list[int], int]]) -> list[tuple[list[int], int, int]]:
    """What is filed at a time: (partitions, i, of): of their buckets those whose key leaves i over `of`. Every bucket is in one slice."""
    most, out, room = max(SLICE_ROWS, SLICE_SHARE * n), [], 0
    for no, (group, t) in enumerate(parts):
        rows = 2 * n * sum(math.comb(len(group), k) for k in range(t + 1))
        of = max(1, math.ceil(rows / most))
        if out and of == 1 and rows <= room:
            out[-1][0].append(no)
            room -= rows
        else:
            out += [([no], i, of) for i in range(of)]
            room = most - rows if of == 1 else 0
    return out


def filed(each: DataFrame, parts: list[tuple[list[int], int]], meet: bool, only: tuple[list[int], int, int] | None = None) -> tuple[DataFrame, int]:
    """FILED rows: each set of `each` (sid, n, fp, label) under every bucket of its band and the next; and how many of them lie in buckets cut into chunks.

    home: the bucket is the set's own value, not one that it probes. `only` is one of slices().
    """
    nos, i, of = only or (list(range(len(parts))), 0, 1)
    rows = simhash.filed(each.select("fp", "sid", "n", "label", _band(F.col("n")).alias("own_band")), [parts[no] for no in nos], ("sid", "n", "label", "own_band"))
    rows = rows.withColumn("part", F.element_at(F.array(*[F.lit(no) for no in nos]), F.col("part") + 1))
    mask = F.lit(None).cast("long")
    for no, (group, _) in enumerate(parts):
        mask = F.when(F.col("part") == no, F.lit(simhash._signed(sum(1 << b for b in group)))).otherwise(mask)
    home = F.col("fp").bitwiseAND(mask) == F.col("bucket")
    rows = rows.withColumn("home", home).withColumn("band", F.explode(F.array(F.col("own_band"), F.col("own_band") + 1)))
    rows = rows.select(F.xxhash64("part", "bucket", "band").alias("key"), "sid", "fp", "n", "label", "part", "band", "home")
    rows = rows.where(F.pmod("key", F.lit(of)) == i) if of > 1 else rows
    crowded = rows.groupBy("key").agg(F.count("*").alias("rows"), F.sum("n").alias("weight")).where((F.col("rows") > HOT) | (F.col("weight") > WEIGHT))
    chunks = F.greatest(F.ceil(F.col("rows") / (HOT // 2)), F.ceil(F.col("weight") / (WEIGHT // 2))).cast("int")
    crowded = written(crowded.select(F.col("key").alias("__k"), chunks.alias("chunks"), "rows"), "crowded")
    n_crowded, n_hot = crowded.agg(F.count("*"), F.sum(F.col("rows") * F.col("chunks") if meet else F.col("rows"))).first()
    if not n_crowded:
        return rows.select("*", F.lit(0).alias("own"), F.lit(0).alias("other")), 0
    hot = crowded.drop("rows")
    rows = rows.join(F.broadcast(hot) if n_crowded <= BROADCAST_ROWS else hot, F.col("key") == F.col("__k"), "left")
    rows = rows.withColumn("own", F.coalesce(F.pmod(F.xxhash64("sid"), F.col("chunks")).cast("int"), F.lit(0)))
    rows = rows.withColumn("other", F.explode(F.sequence(F.lit(0), F.coalesce("chunks", F.lit(1)) - 1)) if meet else F.col("own"))
    key = F.xxhash64("key", F.least("own", "other"), F.greatest("own", "other")).alias("key")
    return rows.select(key, *[c.split()[0] for c in FILED.split(", ")][1:]), n_hot


class Buckets:
    """Which rows of one bucket are alike: near fingerprints, sizes and labels that allow it, and no earlier bucket for the pair."""

    def __init__(self, parts: list[tuple[list[int], int]], tau: int):
        self.parts, self.tau = [(np.uint64(sum(1 << b for b in group)), t) for group, t in parts], tau

    def alike(self, rows: dict[str, np.ndarray], a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """For pairs a, b of rows of one key."""
        n_a, n_b = rows["n"][a], rows["n"][b]
        good = (5 * np.minimum(n_a, n_b) >= 4 * np.maximum(n_a, n_b)) & (rows["label"][a] != rows["label"][b])
        good &= (rows["own"][a] != rows["own"][b]) | (rows["own"][a] == rows["other"][a])
        bits = (rows["fp"][a] ^ rows["fp"][b]).view(np.uint64)
        good &= np.bitwise_count(bits) <= self.tau
        home = np.where(rows["sid"][a] < rows["sid"][b], rows["home"][a], rows["home"][b])
        good &= home.astype(bool) & (rows["band"][a] == np.maximum(_bands(n_a), _bands(n_b)))
        at = np.flatnonzero(good)
        first = np.full(len(at), len(self.parts))
        for no in range(len(self.parts) - 1, -1, -1):
            mask, t = self.parts[no]
            first[np.bitwise_count(bits[at] & mask) <= t] = no
        good[at] = first == rows["part"][a[at]]
        return good

    def pairs(self, rows: dict[str, np.ndarray]) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """All pairs of alike rows of one key; rows come sorted by key."""
        key, fps = rows["key"], rows["fp"].view(np.uint64)
        first = np.flatnonzero(np.concatenate(([True], key[1:] != key[:-1])))
        sizes = np.diff(np.append(first, len(key)))
        small = np.repeat(sizes, sizes) <= 64
        for lag in range(1, int(sizes[sizes <= 64].max(initial=1))):
            a = np.flatnonzero(small[: len(key) - lag] & (key[: len(key) - lag] == key[lag:]))
            a = a[np.bitwise_count(fps[a] ^ fps[a + lag]) <= self.tau]
            good = self.alike(rows, a, a + lag)
            yield a[good], a[good] + lag
        for at, size in zip(first[sizes > 64], sizes[sizes > 64], strict=True):
            for i in range(at, at + size, SIDE):
                for j in range(i, at + size, SIDE):
                    x, y = fps[i : min(i + SIDE, at + size)], fps[j : min(j + SIDE, at + size)]
                    a, b = np.nonzero(np.bitwise_count(x[:, None] ^ y[None, :]) <= self.tau)
                    a, b = a[a + i < b + j] + i, b[a + i < b + j] + j
                    good = self.alike(rows, a, b)
                    yield a[good], b[good]

    def partnered(self, batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        """The rows that have an alike one."""
        for rows, _ in _by_key(batches):
            keep = np.zeros(len(rows["key"]), dtype=bool)
            for a, b in self.pairs(rows):
                keep[a] = keep[b] = True
            yield _frame(rows, keep)

    def possible(self, batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        """The rows that have an alike one which the parities `wide` leave: sets differ in at least as many shingles as parities."""
        for rows, wide in _by_key(batches, "wide"):
            keep, bits = np.zeros(len(rows["key"]), dtype=bool), np.stack(wide).view(np.uint64)
            for a, b in self.pairs(rows):
                for k in range(0, len(a), 1 << 16):
                    x, y = a[k : k + (1 << 16)], b[k : k + (1 << 16)]
                    apart = np.bitwise_count(bits[x] ^ bits[y]).sum(axis=1, dtype=np.int64)
                    good = 9 * apart <= rows["n"][x] + rows["n"][y]
                    keep[x[good]] = keep[y[good]] = True
            yield _frame(rows, keep)

    def similar(self, batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        """Links (a, b) that span what the alike rows' whole sets `items` confirm as similar."""
        for rows, items in _by_key(batches, "items"):
            key = rows["key"]
            first = np.flatnonzero(np.concatenate(([True], key[1:] != key[:-1], [True])))
            found: list[tuple[int, int]] = []
            for start, stop in zip(first[:-1], first[1:], strict=True):
                found += self._forest({c: v[start:stop] for c, v in rows.items()}, items[start:stop])
            yield pd.DataFrame(found, columns=["a", "b"]).astype("int64")

    def _forest(self, rows: dict[str, np.ndarray], items: list[np.ndarray]) -> list[tuple[int, int]]:
        """Row by row against all later ones that are not yet linked with it."""
        n, found = rows["n"], []
        rows = rows | {"label": rows["label"].copy()}
        for i in range(len(n) - 1):
            later = np.arange(i + 1, len(n))
            later = later[self.alike(rows, np.full(len(later), i), later)]
            if not len(later):
                continue
            other = np.concatenate([items[j] for j in later])
            at = np.minimum(np.searchsorted(items[i], other), len(items[i]) - 1)
            ends = np.cumsum([len(items[j]) for j in later])
            shared = np.diff(np.concatenate(([0], np.cumsum(items[i][at] == other)[ends - 1])))
            for j in later[9 * shared >= 4 * (n[i] + n[later])]:
                if rows["label"][j] != rows["label"][i]:
                    found.append((int(rows["sid"][i]), int(rows["sid"][j])))
                    rows["label"][rows["label"] == rows["label"][j]] = rows["label"][i]
        return found


def _bands(n: np.ndarray) -> np.ndarray:
    return np.floor(np.log(n.astype(float)) / np.log(1.25) + 1e-9).astype(np.int64)


def _frame(rows: dict[str, np.ndarray], keep: np.ndarray) -> pd.DataFrame:
    out = pd.DataFrame({c: v[keep] for c, v in rows.items()})
    return out.astype({"home": bool} | dict.fromkeys(("n", "part", "band", "own", "other"), "int32"))


def _by_key(batches: Iterator[pd.DataFrame], column: str | None = None) -> Iterator[tuple[dict[str, np.ndarray], list]]:
    """Whole groups of rows sorted by key, many at a time, with the arrays in `column`."""
    kept: list[dict[str, np.ndarray]] = []
    lists: list[np.ndarray] = []
    size = 0

    def joined() -> dict[str, np.ndarray]:
        return {c: np.concatenate([k[c] for k in kept]) for c in kept[0]}

    for batch in batches:
        kept.append({c: batch[c].to_numpy().astype(np.int64) for c in batch.columns if c != column})
        lists += list(batch[column]) if column else []
        size += len(batch) if column is None else sum(map(len, batch[column]))
        if size >= (100_000 if column is None else 2_000_000):
            rows = joined()
            stop = int(np.searchsorted(rows["key"], rows["key"][-1]))
            kept = [{c: v[stop:] for c, v in rows.items()}]
            if stop:
                yield {c: v[:stop] for c, v in rows.items()}, lists[:stop]
            lists = lists[stop:]
            size = len(kept[0]["key"]) if column is None else sum(map(len, lists))
    if kept and len((rows := joined())["key"]):
        yield rows, lists


def _in_buckets(rows: DataFrame, run, schema: str) -> DataFrame:
    return rows.repartition("key").sortWithinPartitions("key", "sid").mapInPandas(run, schema)


def links(each: DataFrame, meet: bool, buckets: Buckets, cut: list, plan: list, names: DataFrame, docs: DataFrame) -> tuple[DataFrame, bool]:
    """Links (a, b) of set ids of `each`, whose components are those of all alike and similar pairs; and whether buckets were cut into chunks."""
    parts, crowded, most = [], False, max(SLICE_ROWS, SLICE_SHARE * each.count())
    for only in cut:
        rows, n_hot = filed(each, plan, meet, only)
        crowded, of = crowded or n_hot > 0, math.ceil(n_hot / most) or 1
        for i in range(of):
            near = written(_in_buckets(rows.where(F.pmod("key", F.lit(of)) == i) if of > 1 else rows, buckets.partnered, FILED), "partnered")
            wide = near.join(names.select("sid", "wide"), "sid")
            parts.append(written(_in_buckets(wide.select("key", *[c.split()[0] for c in FILED.split(", ")][1:], "wide"), buckets.possible, FILED), "possible"))
            drop_written(near)
    near = parts[0]
    for part in parts[1:]:
        near = near.unionByName(part)
    ties = written(near.select("sid").distinct().join(names.select("sid", "tie"), "sid").select("tie"), "asked")
    ties = F.broadcast(ties) if ties.count() <= BROADCAST_ROWS else ties

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            found = list(_of_texts(batch["text"]))
            yield pd.DataFrame({"sid": pd.Series([_sid(f) for f in found], dtype="int64"), "items": [f.view(np.int64) for f in found]})

    texts = docs.select(simhash.row_tie(docs), "text").join(ties, "tie", "left_semi").select("text")
    sets = written(texts.mapInPandas(run, "sid long, items array<long>").dropDuplicates(["sid"]), "sets")
    whole = near.join(sets, "sid").select("key", *[c.split()[0] for c in FILED.split(", ")][1:], "items")
    linked = written(_in_buckets(whole, _unsigned(buckets), "a long, b long"), "linked")
    for part in (*parts, sets):
        drop_written(part)
    return linked, crowded


def _unsigned(buckets: Buckets):
    """Shingles come back in their unsigned order."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        return buckets.similar(b.assign(items=[np.asarray(x, dtype=np.int64).view(np.uint64) for x in b["items"]]) for b in batches)

    return run


def groups(marked: DataFrame, docs: DataFrame, tau: int = TAU) -> DataFrame:
    """(node, root): the group of every set id that has a near copy."""
    some = met(marked, tau)
    some = F.broadcast(some) if some.count() <= BROADCAST_ROWS else some
    names = written(marked.where("n > 0").join(some, "sid", "left_semi").groupBy("sid").agg(F.min("tie").alias("tie"), F.first("n").alias("n"), F.first("fp").alias("fp"), F.first("wide").alias("wide")), "names")
    each = names.select("sid", "n", "fp")
    parts = plan(each, tau)
    buckets, single = Buckets(parts, tau), each.withColumn("label", F.col("sid"))
    cut = slices(each.count(), parts)
    found, crowded = links(single, False, buckets, cut, parts, names, docs)
    roots = components(found)
    for some in ("sid = label", "true") if crowded else ():
        label = roots.select(F.col("node").alias("sid"), F.col("root").alias("label"))
        each = single.drop("label").join(label, "sid", "left").select("sid", "n", "fp", F.coalesce("label", "sid").alias("label")).where(some)
        roots = merged(roots, links(each, True, buckets, cut, parts, names, docs)[0])
    return roots


def merged(roots: DataFrame, links: DataFrame) -> DataFrame:
    """Groups (node, root) joined by further links (a, b) between nodes, grouped or not."""
    if links.isEmpty():
        return roots
    place = roots.select(F.col("node").alias("n"), F.col("root").alias("r"))
    for end in ("a", "b"):
        links = links.join(place, F.col(end) == F.col("n"), "left").withColumn(end, F.coalesce("r", end)).drop("n", "r")
    step = written(components(links).select(F.col("node").alias("r"), F.col("root").alias("to")), "step")
    moved = roots.join(step, F.col("root") == F.col("r"), "left").select("node", F.coalesce("to", "root").alias("root"))
    fresh = step.join(roots.select(F.col("node").alias("r")), "r", "left_anti").select(F.col("r").alias("node"), F.col("to").alias("root"))
    return written(moved.unionByName(fresh), "groups")


def keep_first(docs: DataFrame, tau: int = TAU) -> DataFrame:
    """One row of docs for each group of near copies: the least doc_id, nulls last; of its rows the least by a hash of all columns."""
    marked = written(mark(docs), "marked")
    roots = groups(marked, docs, tau)
    return simhash.keep_least(docs, marked.select("doc_id", "tie", F.col("sid").alias("node")), roots)
