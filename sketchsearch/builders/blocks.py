"""The narrow rows of packed.Repository, by two exchanges of columns in compressed blocks.

As rows of a shuffle a line takes some twenty bytes twice, once to meet its order and once
its customer. Here a task deals its rows out by hashes of a key and writes those of a
bucket column by column, sorted by the key, each value as an offset in as few bytes as
it needs; that takes about half. A bucket's lines meet its orders block by block and are never
gathered; a bucket of customers is, its number being such that it has some
BUCKET_ROWS rows.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame

#: Rows of a bucket on average, and those that a task has in hand before it deals them out.
BUCKET_ROWS = 400_000
BLOCK = "bucket int, kind int, block binary"
_BLOCK = pa.schema([("bucket", pa.int32()), ("kind", pa.int32()), ("block", pa.binary())])
ROWS = "cust long, accounts array<long>, orders array<long>, order_labels array<long>, okey array<long>, number array<long>, day array<date>, part array<long>, supp array<long>, line array<long>, product array<long>, vendor array<long>"


def _bytes(c: np.ndarray) -> tuple[list[int], np.ndarray]:
    """(least value, bytes a value) and the offsets from the least, byte by byte."""
    low = c.min()
    off = (c - low).view(np.uint64)  # differences wrap, and wrap back
    width = (int(off.max()).bit_length() + 7) // 8
    return [int(low), width], off.view(np.uint8).reshape(-1, 8)[:, :width].T.ravel()


def encoded(columns: list[np.ndarray]) -> bytes:
    """Columns of int64 of the same length, not empty, the first of them sorted."""
    with np.errstate(over="ignore"):
        head, data = [len(columns), len(columns[0])], []
        for i, c in enumerate(columns):
            if i == 0:
                c = np.diff(c, prepend=0)
            h, b = _bytes(c)
            few = np.zeros(0, dtype=np.int64)
            if h[1] > 4:  # hashes: distinct ones by number, if that is shorter
                few, at = np.unique(c, return_inverse=True)
                other, short = _bytes(at.astype(np.int64))
                if 8 * len(few) + len(short) < len(b):
                    h, b = other, short
                else:
                    few = few[:0]
            head += [*h, len(few)]
            data += [few.view(np.uint8), b]
    raw = np.concatenate([np.array(head, dtype=np.int64).view(np.uint8), *data]).tobytes()
    return len(raw).to_bytes(8, "little") + pa.compress(raw, codec="zstd", asbytes=True)


def decoded(block: bytes) -> list[np.ndarray]:
    raw = np.frombuffer(pa.decompress(block[8:], int.from_bytes(block[:8], "little"), codec="zstd", asbytes=True), dtype=np.uint8)
    k, n = raw[:16].view(np.int64).tolist()
    at, out = 16 + 24 * k, []
    with np.errstate(over="ignore"):
        for i, (low, width, few) in enumerate(raw[16:at].view(np.int64).reshape(k, 3).tolist()):
            names, at = raw[at : at + 8 * few].copy().view(np.int64), at + 8 * few
            wide = np.zeros((n, 8), dtype=np.uint8)
            wide[:, :width] = raw[at : at + width * n].reshape(width, n).T
            at += width * n
            c = wide.view(np.int64).ravel() + np.int64(low)
            c = names[c] if few else c
            out.append(c if i else np.cumsum(c))
    return out


def bucket_of(key: np.ndarray, n: int) -> np.ndarray:
    with np.errstate(over="ignore"):
        mixed = key.astype(np.int64).view(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    return ((mixed >> np.uint64(32)) % np.uint64(n)).astype(np.int64)


class Dealer:
    """Rows on their way to buckets by their first column."""

    def __init__(self, kind: int, n: int):
        self.kind, self.n, self.rows, self.parts = kind, n, 0, []

    def add(self, columns: list[np.ndarray]) -> Iterator[pa.RecordBatch]:
        if len(columns[0]):
            self.parts.append(columns)
            self.rows += len(columns[0])
        if self.rows >= BUCKET_ROWS:
            yield from self.rest()

    def rest(self) -> Iterator[pa.RecordBatch]:
        if not self.rows:
            return
        columns = [np.concatenate(c) for c in zip(*self.parts, strict=True)]
        self.rows, self.parts = 0, []
        bucket = bucket_of(columns[0], self.n)
        order = np.lexsort((columns[0], bucket))
        columns, bucket = [c[order] for c in columns], bucket[order]
        starts = np.flatnonzero(np.concatenate([[True], bucket[1:] != bucket[:-1]]))
        for a, z in zip(starts.tolist(), [*starts[1:].tolist(), len(bucket)], strict=True):
            block = encoded([c[a:z] for c in columns])
            yield pa.RecordBatch.from_arrays([pa.array([bucket[a]], pa.int32()), pa.array([self.kind], pa.int32()), pa.array([block], pa.binary())], schema=_BLOCK)


def _whole(column: pa.Array) -> np.ndarray:
    """A column as int64; dates and times as their count since 1970, nulls as 0."""
    if pa.types.is_date32(column.type):
        column = column.cast(pa.int32())
    return np.array(pc.fill_null(column.cast(pa.int64()), 0))


def dealt(df: DataFrame, kind: int, n: int, nullable: tuple[str, ...] = ()) -> DataFrame:
    """Blocks of df's columns by its first, which is not null; each of `nullable` is followed by a column of 1 where it is null."""
    names = df.columns

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        dealer = Dealer(kind, n)
        for batch in batches:
            columns = []
            for c in names:
                columns.append(_whole(batch.column(c)))
                if c in nullable:
                    columns.append(batch.column(c).is_null().to_numpy(zero_copy_only=False).astype(np.int64))
            yield from dealer.add(columns)
        yield from dealer.rest()

    return df.mapInArrow(run, BLOCK)


def _by_bucket(blocks: DataFrame, n: int, make: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]], schema: str) -> DataFrame:
    return blocks.repartitionById(n, "bucket").sortWithinPartitions("bucket", "kind").mapInArrow(make, schema)


def _read(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, int, list[np.ndarray]]]:
    for batch in batches:
        for bucket, kind, block in zip(*(batch.column(c) for c in ("bucket", "kind", "block")), strict=True):
            yield bucket.as_py(), kind.as_py(), decoded(block.as_py())


def joined(orders: DataFrame, lines: DataFrame, kind: int, n: int) -> DataFrame:
    """Lines with the customer of each of their orders in front, dealt out by that. Both are blocks by the order's key: orders (kind 0) have a customer."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        dealer, now, parts, okey = Dealer(kind, n), None, [], None
        for bucket, sort, columns in _read(batches):
            if bucket != now:
                now, parts, okey = bucket, [], None
            if sort == 0:
                parts.append(columns)
                continue
            if not parts:
                continue
            if okey is None:
                okey, cust = (np.concatenate(c) for c in zip(*parts, strict=True))
                order = np.argsort(okey, kind="stable")
                okey, cust = okey[order], cust[order]
            first = np.searchsorted(okey, columns[0], "left")
            times = np.searchsorted(okey, columns[0], "right") - first
            rows = np.repeat(np.arange(len(times)), times)
            nth = np.arange(len(rows)) - np.repeat(np.cumsum(times) - times, times)
            yield from dealer.add([cust[first[rows] + nth], *[c[rows] for c in columns]])
        yield from dealer.rest()

    return _by_bucket(orders.unionByName(lines), n, run, BLOCK)


def gathered(accounts: DataFrame, orders: DataFrame, lines: DataFrame, n: int) -> DataFrame:
    """Rows of ROWS from blocks by customer: accounts (kind 0: label or null), orders (1: day or null, key, label) and lines (2)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, parts = None, {}
        for bucket, kind, columns in _read(batches):
            if bucket != now and parts:
                yield from _rows(parts)
                parts = {}
            now = bucket
            parts.setdefault(kind, []).append(columns)
        if parts:
            yield from _rows(parts)

    return _by_bucket(accounts.unionByName(orders).unionByName(lines), n, run, ROWS)


def _rows(parts: dict[int, list[list[np.ndarray]]]) -> Iterator[pa.RecordBatch]:
    none = {1: 5, 2: 11}
    owner, label, bare = (np.concatenate(c) for c in zip(*parts[0], strict=True))
    orders, lines = ([np.concatenate(c) for c in zip(*parts[k], strict=True)] if k in parts else [np.zeros(0, dtype=np.int64)] * none[k] for k in (1, 2))
    parts.clear()
    cust = np.unique(owner)
    known = np.flatnonzero(bare == 0)
    known = known[np.lexsort((label[known], owner[known]))]
    again = np.zeros(len(known), dtype=bool)
    again[1:] = (owner[known][1:] == owner[known][:-1]) & (label[known][1:] == label[known][:-1])
    known = known[~again]
    by, day, no_day, okey, kind = orders
    order = np.lexsort((kind, okey, day, no_day == 0, by))
    by, okey, kind = by[order], okey[order], kind[order]
    order = np.argsort(lines[0], kind="stable")
    in_l, key, part, supp, number, no_number, shipped, no_shipped, line, product, vendor = (c[order] for c in lines)

    def lists(of: np.ndarray, values: pa.Array) -> pa.ListArray:
        return pa.ListArray.from_arrays(pa.array(np.append(np.searchsorted(of, cust), len(of)), pa.int32()), values)

    masked = lambda c, no: pa.array(c, mask=no.astype(bool))
    columns = [pa.array(cust), lists(owner[known], pa.array(label[known])), lists(by, pa.array(okey)), lists(by, pa.array(kind)), lists(in_l, pa.array(key)), lists(in_l, masked(number, no_number)), lists(in_l, masked(shipped.astype(np.int32), no_shipped).cast(pa.date32()))]
    columns += [lists(in_l, pa.array(c)) for c in (part, supp, line, product, vendor)]
    whole = pa.RecordBatch.from_arrays(columns, names=[c.split()[0] for c in ROWS.split(", ")])
    for at in range(0, whole.num_rows, 2000):
        yield whole.slice(at, 2000)
