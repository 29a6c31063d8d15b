"""Mixing sources to target weights by a low-discrepancy schedule.

The mix is a sequence of slots 0, 1, 2, ... of `block` tokens, as many as the
targets add up to. Golden-ratio points, mapped through the cumulative targets, name
each slot's source; slots are ranked within their source, and slot number r of a
source takes block r of that source's shuffled documents, cut into blocks of equal
token counts. What a document gives is what the slots take of it. A source whose
target exceeds its size is passed over again, up to `max_passes` times; slots beyond
that stay empty. Any stretch of the sequence, and so the whole mix, is within a few
blocks of a source's share.

Hot sources: both rankings (documents within a source, slots within a source)
are prefix sums in two levels, a small table of sums per (source, bucket) and a
window inside each bucket, so that no task holds a whole source. The number of
buckets follows the input.

Nulls: a null text has size 0; a null source is a source of its own, last in
order. Empty texts take nothing. Repeated rows are rows of their own. An empty
table gives an empty result.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import written

#: Golden-ratio step on a ring of 2^31 points (odd, so the ring is visited whole).
RING = 1 << 31
STEP = 1327217885
#: No interval of the ring has this many more points than its share, for up to 2^31 points (the discrepancy of the golden ratio grows as their logarithm).
MARGIN = 64
#: A table with a row for each source is broadcast up to this many sources and shuffled beyond.
BROADCAST_SOURCES = 50_000
WORD = r"[^\x20\x09-\x0D]+"


def n_tokens(text: Column) -> Column:
    """Number of white-space separated words; 0 for null."""
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def source_targets(sizes: DataFrame, weights: Column | None = None, max_passes: int = 3) -> DataFrame:
    """From (source, source_size): weight, target and quota (whole tokens) of each source.

    Weights are 1, 2, 3, 1, 2, 3, ... in code-point order of the source, null last,
    unless `weights` gives a column. Targets share the total by weight; a target
    stops at max_passes times its source's size and the excess is shared again by
    weight. Sorting by size over weight finds the capped sources in one pass. The
    table has a row for each source, so its windows are small.
    """
    by_name = W.orderBy(F.col("source").asc_nulls_last())
    by_need = W.orderBy("need", F.col("source").asc_nulls_last())
    before = by_need.rowsBetween(W.unboundedPreceding, -1)
    named = sizes.withColumn("weight", weights if weights is not None else ((F.row_number().over(by_name) - 1) % 3 + 1).cast("double"))
    ranked = (
        named.withColumn("cap", F.lit(float(max_passes)) * F.col("source_size"))
        .withColumn("need", F.col("cap") / F.col("weight"))
        .withColumn("total", F.sum("source_size").over(W.partitionBy()).cast("double"))
        .withColumn("weight_all", F.sum("weight").over(W.partitionBy()))
        .withColumn("cap_before", F.coalesce(F.sum("cap").over(before), F.lit(0.0)))
        .withColumn("weight_before", F.coalesce(F.sum("weight").over(before), F.lit(0.0)))
        .withColumn("level", (F.col("total") - F.col("cap_before")) / (F.col("weight_all") - F.col("weight_before")))
        .withColumn("capped", F.col("need") <= F.col("level"))
    )
    free_level = F.min(F.when(~F.col("capped"), F.struct("need", F.col("source").isNull(), "source", "level"))).over(W.partitionBy())["level"]
    return (
        ranked.withColumn("target", F.when(F.col("capped"), F.col("cap")).otherwise(free_level * F.col("weight")))
        .withColumn("quota", F.least(F.round("target").cast("long"), F.lit(max_passes) * F.col("source_size")))
        .select("source", "source_size", "weight", "target", "quota")
    )


def _prefix(rows: DataFrame, group: str, bucket: str, order: list, amount: str, out: str) -> DataFrame:
    """rows with `out`, the sum of `amount` before each row in its group, in two levels."""
    parts = rows.groupBy(group, bucket).agg(F.sum(amount).alias("__sum"))
    offset = F.coalesce(F.sum("__sum").over(W.partitionBy(group).orderBy(bucket).rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
    parts = parts.select(F.col(group).alias("__g"), F.col(bucket).alias("__b"), offset.alias("__before"))
    inside = W.partitionBy(group, bucket).orderBy(*order)
    own = rows.withColumn("__own", F.sum(amount).over(inside.rowsBetween(W.unboundedPreceding, 0)) - F.col(amount))
    joined = own.join(parts, (F.col(group) == F.col("__g")) & (F.col(bucket) == F.col("__b")))
    return joined.withColumn(out, F.col("__before") + F.col("__own")).drop("__g", "__b", "__before", "__own")


def _small(table: DataFrame, n_rows: int) -> DataFrame:
    """Broadcast a table of sources while it has at most BROADCAST_SOURCES rows (its size is checked here)."""
    return F.broadcast(table) if n_rows <= BROADCAST_SOURCES else table


def schedule(targets: DataFrame, block: int, n_buckets: int) -> DataFrame:
    """The slots: (slot, source_no, block_no), for targets with source_no and quota (whole tokens).

    Slot i lies at frac(i * STEP / RING) of the sum of all quotas; the source whose
    stretch of that sum holds it has the slot, as its block_no-th.
    """
    spark = targets.sparkSession
    w = W.orderBy("source_no")
    spans = targets.where("quota > 0").select("source_no", "quota")
    spans = spans.withColumn("hi", F.sum("quota").over(w)).withColumn("lo", F.col("hi") - F.col("quota"))
    total, n_sources = spans.agg(F.max("hi"), F.count("*")).first()
    total = total or 0
    if not total:
        return spark.range(0).select(F.col("id").alias("slot"), F.lit(0).alias("source_no"), F.col("id").alias("block_no"))
    n_slots = math.ceil(total / block)
    grid = 4096
    # x in [0, RING) falls into the source whose span of tokens, scaled to the ring, holds it
    at = F.floor(F.col("x").cast("double") * F.lit(float(total)) / F.lit(float(RING))).cast("long")
    share = F.lit(float(grid)) / F.lit(float(total))
    cells = spans.withColumn("cell", F.explode(F.sequence(F.floor(F.col("lo") * share), F.floor((F.col("hi") - 1) * share))))
    points = spark.range(n_slots).withColumn("x", F.pmod(F.pmod(F.col("id"), F.lit(RING)) * F.lit(STEP), F.lit(RING)))
    points = points.select("id", at.alias("at")).withColumn("cell", F.floor(F.col("at") * share))
    hit = points.join(_small(cells, n_sources + grid), (points["cell"] == cells["cell"]) & (F.col("at") >= F.col("lo")) & (F.col("at") < F.col("hi")))
    hit = hit.select("id", "source_no", F.floor(F.col("id") * n_buckets / F.lit(n_slots)).cast("long").alias("bucket"), F.lit(1).alias("one"))
    ranked = _prefix(hit, "source_no", "bucket", [F.col("id")], "one", "block_no")
    return ranked.select(F.col("id").alias("slot"), "source_no", F.col("block_no").cast("long").alias("block_no"))


def mix(docs: DataFrame, block: int = 32, max_passes: int = 3, seed: int = 0, rows_per_bucket: int | None = None) -> DataFrame:
    """A row for each row of docs (doc_id, text, source): doc_id, size, source_size, target,
    taken (tokens the mix takes, repeats counted), first_slot (null if none) and n_blocks.

    Documents are shuffled within their source by md5 of seed and doc_id, so reruns
    agree. Other columns of docs are not read. A bucket of the prefix sums has about
    rows_per_bucket rows, by default as many as there are buckets in all.
    """
    rows = written(docs.select("doc_id", "source", n_tokens(F.col("text")).alias("size"), F.xxhash64("text").alias("tie")), "mix-sizes")
    sizes = rows.groupBy("source").agg(F.sum("size").alias("source_size"), F.count("*").alias("rows"))
    targets = source_targets(sizes.select("source", "source_size"), None, max_passes)
    targets = targets.join(sizes.select(F.col("source").alias("__s"), "rows"), F.col("source").eqNullSafe(F.col("__s"))).drop("__s")
    targets = targets.withColumn("source_no", F.row_number().over(W.orderBy(F.col("source").asc_nulls_last())))
    targets = written(targets, "mix-targets")
    n_rows, n_sources = targets.agg(F.sum("rows"), F.count("*")).first()
    n_rows = n_rows or 0
    n_buckets = max(1, math.ceil(n_rows / (rows_per_bucket or max(1, math.isqrt(n_rows)))))
    key = F.md5(F.concat_ws(":", F.lit(str(seed)), F.coalesce(F.col("doc_id").cast("string"), F.lit("null"))).cast("binary"))
    known = targets.select(F.col("source").alias("__s"), "source_no", "source_size", "target", "quota")
    rows = rows.join(_small(known, n_sources), F.col("source").eqNullSafe(F.col("__s"))).withColumn("key", key)
    first = F.conv(F.substring("key", 1, 8), 16, 10).cast("long")
    rows = rows.withColumn("bucket", F.floor(first * n_buckets / F.lit(1 << 32)).cast("long"))
    rows = _prefix(rows, "source_no", "bucket", [F.col("key"), F.col("doc_id"), F.col("tie")], "size", "start")
    # each pass of a document over its source's stream, cut at block borders; no source has more slots than its quota and a margin
    passes = rows.where("size > 0 and quota > 0").withColumn("pass", F.explode(F.sequence(F.lit(0), F.lit(max_passes - 1))))
    passes = passes.withColumn("from", F.col("pass") * F.col("source_size") + F.col("start")).where(F.col("from") < F.col("quota") + MARGIN * block)
    passes = passes.withColumn("to", F.col("from") + F.col("size"))
    pieces = passes.withColumn("block_no", F.explode(F.sequence(F.floor(F.col("from") / block), F.floor((F.col("to") - 1) / block))))
    pieces = pieces.withColumn("words", F.least("to", (F.col("block_no") + 1) * block) - F.greatest("from", F.col("block_no") * block))
    pieces = pieces.select("source_no", "block_no", "start", "words")  # of rows with words, no two of a source start alike
    slots = schedule(targets.select("source_no", "quota"), block, n_buckets)
    used = pieces.join(slots, ["source_no", "block_no"]).groupBy("source_no", "start").agg(
        F.sum("words").alias("taken"), F.min("slot").alias("first_slot"), F.count("*").alias("n_blocks")
    )
    used = used.select("taken", "first_slot", "n_blocks", F.col("source_no").alias("__n"), F.col("start").alias("__start"))
    empty = rows.where("size = 0 or quota = 0")
    full = rows.where("size > 0 and quota > 0")
    got = full.join(used, (F.col("source_no") == F.col("__n")) & (F.col("start") == F.col("__start")), "left")
    cols = ["doc_id", "source", "tie", "size", "source_size", "target"]
    none = empty.select(*cols, F.lit(0).cast("long").alias("taken"), F.lit(None).cast("long").alias("first_slot"), F.lit(0).cast("long").alias("n_blocks"))
    return got.select(*cols, F.coalesce("taken", F.lit(0)).cast("long").alias("taken"), "first_slot", F.coalesce("n_blocks", F.lit(0)).cast("long").alias("n_blocks")).unionByName(none)


def repeat(docs: DataFrame, block: int = 32, max_passes: int = 3, seed: int = 0) -> DataFrame:
    """docs as the mix takes them: each row as many times as its taken tokens are its size, rounded.

    Rows without words are no part of a mix. Equal rows (same doc_id and text) share what is taken of them.
    """
    taken = mix(docs, block, max_passes, seed).where("taken > 0")
    key = F.xxhash64("doc_id", "tie").alias("__key")
    times = taken.select(key, F.floor((F.col("taken") + F.col("size") / 2) / F.col("size")).cast("int").alias("n"))
    times = times.groupBy("__key").agg(F.floor(F.avg("n") + 0.5).cast("int").alias("__n")).where("__n > 0")
    rows = docs.withColumn("__key", F.xxhash64(F.col("doc_id"), F.xxhash64("text")))
    rows = rows.join(times, "__key").withColumn("__i", F.explode(F.sequence(F.lit(1), F.col("__n"))))
    return rows.select(*docs.columns)
