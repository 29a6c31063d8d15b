"""Quality classifier by pairwise preferences (a Bradley-Terry model).

A document's worth is linear in features of its whole text. Every pair of a
labelled good and a labelled bad document is a preference; the weights minimise
the logistic loss on differences of features, over pairs drawn at random. The
threshold is the quantile of the training documents' worths that separates the
labels best, and the score is a logistic function of the worth that passes
through `cut` at the threshold.

Features are bytes-level statistics (class-of-byte pairs, repeated neighbouring
words, the most extreme stretches of a text), computed per document, so memory is
bounded by one batch. Training reads at most `max_labelled` labelled documents
per label, the first by a hash of their id: those rows alone reach the driver.

Nulls: null and empty texts have all-zero features; labels that are null, and
rows with a null doc_id, train nothing. If one label is missing, every score is
0.5. Repeated rows are scored alike. Ids labelled twice take the lower label.
Only doc_id and text (and the label column) are read.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import ship_by_value

ship_by_value(__name__)

#: Classes of bytes: their pairs within a text are counted.
CLASSES = ("abcdefghijklmnopqrstuvwxyz", "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "0123456789", " \t", "\n\r", ".,", ";:'\"()-", "!?", "|", "&%$#*@^~+=", "<>/\\_[]{}`")
N_CLASSES = len(CLASSES) + 2  # and bytes of other characters, and the rest
STRETCH = 256
N_FEATURES = N_CLASSES * N_CLASSES + 3 * N_CLASSES + 6


def _class_table() -> np.ndarray:
    table = np.full(256, len(CLASSES) + 1, dtype=np.uint8)
    table[128:] = len(CLASSES)
    for i, chars in enumerate(CLASSES):
        table[np.frombuffer(chars.encode(), dtype=np.uint8)] = i
    return table


CLASS_OF = _class_table()


def features(text: str | None) -> np.ndarray:
    """The features of one text."""
    out = np.zeros(N_FEATURES, dtype=np.float32)
    raw = np.frombuffer((text or "").encode("utf-8", "surrogatepass"), dtype=np.uint8)
    n = len(raw)
    if n == 0:
        return out
    kinds = CLASS_OF[raw]
    pairs = np.bincount(kinds[:-1].astype(np.int64) * N_CLASSES + kinds[1:], minlength=N_CLASSES * N_CLASSES)
    at = N_CLASSES * N_CLASSES
    out[:at] = np.sqrt(pairs / n)
    # shares of each class in stretches of STRETCH bytes: the largest, the smallest and the mean of squares
    parts = max(1, n // STRETCH)
    where = np.minimum(np.arange(n) // STRETCH, parts - 1)
    counts = np.bincount(where * N_CLASSES + kinds, minlength=parts * N_CLASSES).reshape(parts, N_CLASSES)
    shares = counts / counts.sum(1, keepdims=True)
    out[at : at + 3 * N_CLASSES] = np.concatenate([np.sqrt(shares.max(0)), np.sqrt(shares.min(0)), np.sqrt((shares**2).mean(0))])
    at += 3 * N_CLASSES
    # words: hashes of runs between white space
    space = (kinds == 3) | (kinds == 4)
    edge = np.flatnonzero(np.diff(np.concatenate(([True], space, [True])).astype(np.int8)))
    starts, stops = edge[::2], edge[1::2]
    if len(starts):
        # a word's hash: sums of its bytes, scrambled, and of the scrambled pairs of neighbours
        value = (raw.astype(np.uint64) + np.uint64(1)) * np.uint64(0xC2B2AE3D27D4EB4F)
        value ^= value >> np.uint64(29)
        value[1:] += (value[:-1] * np.uint64(0x9E3779B97F4A7C15)) ^ (value[1:] << np.uint64(7))
        value[starts] = raw[starts]
        sums = np.concatenate((np.zeros(1, dtype=np.uint64), np.cumsum(value, dtype=np.uint64)))
        words = sums[stops] - sums[starts]
        _, each = np.unique(words, return_counts=True)
        same = words[1:] == words[:-1]
        near = np.add.reduceat(same, np.arange(0, len(same), 32)) / 32 if len(same) else np.zeros(1)
        size = stops - starts
        out[at:] = (same.mean() if len(same) else 0, near.max(), len(each) / len(words), each.max() / len(words), np.log1p(size.mean()), np.log1p(len(words)) / 10)
    return out


@dataclass(frozen=True)
class Ranker:
    """A fitted model: worth = (features - mean) / scale . weights; score = logistic(slope * worth + shift)."""

    mean: np.ndarray
    scale: np.ndarray
    weights: np.ndarray
    slope: float
    shift: float
    quantile: float  # of the training worths, where the threshold lies

    def worth(self, x: np.ndarray) -> np.ndarray:
        return ((x - self.mean) / self.scale) @ self.weights

    def score(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.slope * self.worth(x) + self.shift, -40, 40)))


def fit(good: np.ndarray, bad: np.ndarray, cut: float = 0.3, steps: int = 600, pairs: int = 2048, l2: float = 1e-3, seed: int = 7) -> Ranker:
    """Fit on the features of preferred and rejected documents."""
    if not len(good) or not len(bad):
        return Ranker(np.zeros(N_FEATURES), np.ones(N_FEATURES), np.zeros(N_FEATURES), 1.0, 0.0, 0.0)
    both = np.concatenate([good, bad]).astype(np.float64)
    mean, scale = both.mean(0), both.std(0)
    scale[scale < 1e-6] = np.inf  # a feature that never varies weighs nothing
    g, b = (good - mean) / scale, (bad - mean) / scale
    rng, w = np.random.default_rng(seed), np.zeros(both.shape[1])
    first, second = np.zeros_like(w), np.zeros_like(w)
    for step in range(1, steps + 1):
        diff = g[rng.integers(len(g), size=pairs)] - b[rng.integers(len(b), size=pairs)]
        wrong = 1 / (1 + np.exp(np.clip(diff @ w, -40, 40)))
        grad = l2 * w - (wrong @ diff) / pairs
        first, second = 0.9 * first + 0.1 * grad, 0.999 * second + 0.001 * grad**2
        w = w - 0.05 * (first / (1 - 0.9**step)) / (np.sqrt(second / (1 - 0.999**step)) + 1e-8)
    worth_good, worth_bad = np.sort(g @ w), np.sort(b @ w)
    # threshold: the quantile of all worths with the fewest mistakes, in the middle of its gap
    worths = np.concatenate([worth_good, worth_bad])
    is_good = np.concatenate([np.ones(len(g)), np.zeros(len(b))])[np.argsort(worths, kind="stable")]
    worths = np.sort(worths)
    mistakes = np.concatenate(([0], np.cumsum(is_good))) + np.concatenate((np.cumsum((1 - is_good)[::-1])[::-1], [0]))
    best = np.flatnonzero(mistakes == mistakes.min())
    k = int(best[len(best) // 2])
    low, high = worths[max(0, k - 1)], worths[min(len(worths) - 1, k)]
    spread = max(1e-9, float(np.median(worth_good) - np.median(worth_bad)))
    slope = 8 / spread
    return Ranker(mean, scale, w, slope, float(np.log(cut / (1 - cut)) - slope * (low + high) / 2), k / len(worths))


def _features_of(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    for batch in batches:
        yield pd.DataFrame({"label": batch["label"], "x": [features(t).tobytes() for t in batch["text"]]})


def train(docs: DataFrame, labels: DataFrame, label: str = "quality", usable: Column | None = None, max_labelled: int = 6000, cut: float = 0.3) -> Ranker:
    """Fit on at most `max_labelled` documents of each label (0 and 1), the first by a hash of doc_id.

    `usable` says which labelled rows may be learnt from (over doc_id).
    """
    known = labels.where(F.col(label).isin(0, 1) & F.col("doc_id").isNotNull())
    known = known.where(usable) if usable is not None else known
    known = known.groupBy("doc_id").agg(F.min(label).cast("int").alias("label"))
    order = [F.xxhash64(F.col("doc_id"), F.lit(1)), F.col("doc_id")]
    picked = [known.where(F.col("label") == k).orderBy(*order).limit(max_labelled) for k in (0, 1)]
    picked = picked[0].unionByName(picked[1])  # at most 2 * max_labelled rows of two numbers
    texts = docs.select("doc_id", "text").join(F.broadcast(picked), "doc_id").select("label", "text")
    got = texts.mapInPandas(_features_of, "label int, x binary").toPandas()
    x = np.array([np.frombuffer(v, dtype=np.float32) for v in got["x"]]).reshape(-1, N_FEATURES)
    order = np.lexsort((*x.T[:4], got["label"]))  # the rows' order must not depend on the tasks' order
    x, y = x[order], got["label"].to_numpy()[order]
    return fit(x[y == 1], x[y == 0], cut)


def score(docs: DataFrame, model: Ranker) -> DataFrame:
    """docs with the columns score and worth (clashing ones are replaced)."""
    kept = [c for c in docs.columns if c not in ("score", "worth")]

    @F.pandas_udf("struct<score:double,worth:double>")
    def scored(text: pd.Series) -> pd.DataFrame:
        x = np.array([features(t) for t in text], dtype=np.float32).reshape(-1, N_FEATURES)
        return pd.DataFrame({"score": model.score(x), "worth": model.worth(x)})

    return docs.select(*kept, scored("text").alias("__s")).select(*kept, F.col("__s.score").alias("score"), F.col("__s.worth").alias("worth"))


def keep_good(docs: DataFrame, model: Ranker, cut: float = 0.3) -> DataFrame:
    """The rows of docs whose score is at least `cut`."""
    return score(docs, model).where(F.col("score") >= cut).select(*docs.columns)
