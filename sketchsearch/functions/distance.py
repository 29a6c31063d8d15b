"""String edit distances as columns, in the normalisations a threshold in [0, 1] can mean."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

NORMS = ("max", "sum", "metric", "raw")


def edit(a: Column, b: Column, norm: str = "max", fold: bool = False) -> Column:
    """Edit distance of two strings; null if either is null.

    max: over the longer length; sum: over both lengths; metric: 2L / (|a| + |b| + L),
    which obeys the triangle inequality; raw: the number of edits.
    """
    if norm not in NORMS:
        raise ValueError(f"norm must be one of {NORMS}")
    if fold:
        a, b = F.lower(a), F.lower(b)
    steps, total = F.levenshtein(a, b).cast("double"), (F.length(a) + F.length(b)).cast("double")
    if norm == "raw":
        return steps
    base = {"max": F.greatest(F.length(a), F.length(b)).cast("double"), "sum": total, "metric": (total + steps) / 2}[norm]
    return F.when(a.isNull() | b.isNull(), F.lit(None).cast("double")).when(total == 0, F.lit(0.0)).otherwise(steps / base)


def edit_within(a: Column, b: Column, limit: float, norm: str = "max") -> Column:
    """Whether edit(a, b) is at most limit; under max and raw the computation stops early beyond it."""
    if norm == "max":
        # the most edits allowed varies by row, the cut-off of levenshtein() does not: screen by length first
        longer, shorter = F.greatest(F.length(a), F.length(b)), F.least(F.length(a), F.length(b))
        return ((longer - shorter) <= longer * limit) & (edit(a, b, norm) <= limit)
    if norm == "raw":
        return F.levenshtein(a, b, int(limit)) >= 0
    return edit(a, b, norm) <= limit


def euclid(a: list[Column], b: list[Column]) -> Column:
    """Euclidean distance of unrolled coordinates, inside whole-stage code generation."""
    total = None
    for x, y in zip(a, b, strict=True):
        square = (x - y) * (x - y)
        total = square if total is None else total + square
    return F.sqrt(total)
