"""Linear models on word and word-stem features, fitted on a bounded labelled sample.

Features are exact 64-bit hashes of lower-cased words and of their first 3 to 7 bytes (stems), present or not,
with two dense ones: the logarithm of the word count and the mean word length. Feature selection keeps those
whose presence is most informative about the labels (likelihood ratio), so only a bounded set is broadcast.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import textnum as tn
from .tables import hashed_sample, saved

#: Bounds of what the driver fits on: labelled documents, and features of the model.
SAMPLE_DOCS = 16_384
FEATURES = 1_024
MIN_DOCS = 5
STEMS = (3, 4, 5, 6, 7)
BITS = 22


def hashed(words: tn.Words):
    """(document, feature hash) arrays: one pair for the words, one for each stem length."""
    yield words.doc, words.hashes()
    length = words.ends - words.starts
    for p in STEMS:
        at = np.flatnonzero(length > p)
        starts = words.starts[at]
        yield words.doc[at], tn.spans_hash(words.low, starts, starts + p) ^ np.uint64(0xA5A5A5A55A5A5A5A)


def dense(words: tn.Words) -> np.ndarray:
    chars = np.bincount(words.doc, weights=words.ends - words.starts, minlength=words.n_docs)
    return np.stack([np.log1p(words.n_words), chars / np.maximum(1, words.n_words)], 1)


@dataclass
class FeatureSet:
    """Sorted feature hashes, with the bitmap that rejects almost all others."""

    hashes: np.ndarray
    bitmap: np.ndarray = field(init=False)

    def __post_init__(self):
        self.bitmap = np.zeros(1 << BITS, bool)
        self.bitmap[self.hashes >> np.uint64(64 - BITS)] = True

    def present(self, words: tn.Words) -> tuple[np.ndarray, np.ndarray]:
        """Distinct (document, feature) pairs."""
        m = len(self.hashes)
        if not m:
            return np.zeros(0, np.int64), np.zeros(0, np.int64)
        keys = []
        for doc, h in hashed(words):
            maybe = np.flatnonzero(self.bitmap[h >> np.uint64(64 - BITS)])
            at = np.minimum(np.searchsorted(self.hashes, h[maybe]), m - 1)
            good = self.hashes[at] == h[maybe]
            keys.append(doc[maybe[good]] * m + at[good])
        keys = np.unique(np.concatenate(keys))
        return keys // m, keys % m


def labelled_sample(docs: DataFrame, labels: DataFrame, id_col: str, text_col: str, classes: list, limit: int = SAMPLE_DOCS) -> DataFrame:
    """(text, y array, print) of about `limit` labelled documents, those with the smallest id hashes; written. print is the text's hash.

    Labels with a null are left out, an id labelled twice gets the larger values, and an id whose row repeats
    in docs counts once.
    """
    y = F.array(*[c.cast("double") for c in classes])
    rows = labels.select(F.col(id_col).alias("_id"), y.alias("_y")).where("_id is not null and not exists(_y, v -> v is null)")
    rows = hashed_sample(rows, "_id", limit)
    rows = rows.groupBy("_id").agg(F.array(*[F.max(F.col("_y")[i]) for i in range(len(classes))]).alias("_y"))
    text = docs.select(F.col(id_col).alias("_id"), F.col(text_col).alias("_text"))
    out = text.join(F.broadcast(rows), "_id").dropDuplicates(["_id"]).select(F.col("_text").alias("text"), F.col("_y").alias("y"), F.xxhash64("_text").alias("print"))
    return saved(out, "labelled")


def select_features(sample: DataFrame, n_classes: int, limit: int = FEATURES, min_docs: int = MIN_DOCS) -> FeatureSet:
    """The features of most information about any class, by the likelihood ratio of presence against label."""

    def count(batches):
        for batch in batches:
            y = np.array(batch.column(1).to_pylist(), float).reshape(-1, n_classes)
            for lo, hi, words in tn.words_of(batch.column(0)):
                pairs = []
                for doc, h in hashed(words):
                    order = np.lexsort((doc, h))
                    d, x = doc[order], h[order]
                    new = np.ones(len(x), bool)
                    new[1:] = (d[1:] != d[:-1]) | (x[1:] != x[:-1])
                    pairs.append((d[new], x[new]))
                doc, h = (np.concatenate(p) for p in zip(*pairs, strict=True))
                keys, at = np.unique(h, return_inverse=True)
                cols = [np.bincount(at, minlength=len(keys))] + [np.bincount(at, weights=y[lo + doc, c], minlength=len(keys)) for c in range(n_classes)]
                yield pa.RecordBatch.from_arrays([pa.array(keys.view(np.int64))] + [pa.array(c.astype(np.int64)) for c in cols], names=["h", "n", *[f"k{c}" for c in range(n_classes)]])

    sums = ["n", *[f"k{c}" for c in range(n_classes)]]
    counts = sample.mapInArrow(count, "h long, " + ", ".join(f"{c} long" for c in sums))
    total = sample.agg(F.count("*").alias("n"), *[F.sum(F.col("y")[c]).alias(f"k{c}") for c in range(n_classes)]).first()
    if not total["n"]:
        return FeatureSet(np.zeros(0, np.uint64))

    def ratio(k: str):
        """G statistic of the 2 x 2 table of presence and label."""
        n, k_all = float(total["n"]), float(total[k])
        a, row = F.col(k).cast("double"), F.col("n").cast("double")
        cells = ((a, row, k_all), (row - a, row, n - k_all), (F.lit(k_all) - a, F.lit(n) - row, k_all), (F.lit(n - k_all) - row + a, F.lit(n) - row, n - k_all))
        return sum(F.when(o > 0, o * F.log(o * n / (r * c))).otherwise(0.0) for o, r, c in cells if c > 0)

    best = counts.groupBy("h").agg(*[F.sum(c).alias(c) for c in sums]).where(F.col("n") >= min_docs)
    best = best.withColumn("g", F.greatest(*[ratio(f"k{c}") for c in range(n_classes)]) if n_classes > 1 else ratio("k0"))
    rows = best.where("g > 4").orderBy(F.desc("g"), "h").limit(limit).select("h").collect()
    return FeatureSet(np.sort(np.array([r.h for r in rows], np.int64).view(np.uint64)))


class Design:
    """A sparse 0/1 matrix with a few dense columns; what a fit on the driver holds grows with the features present."""

    def __init__(self, at: np.ndarray, counts: np.ndarray, features: int, extra: np.ndarray):
        self.at, self.counts, self.features, self.extra = at, counts, features, extra
        self.row = np.repeat(np.arange(len(counts), dtype=np.int32), counts)
        self.cut = np.concatenate([[0], np.cumsum(counts)])

    def __len__(self) -> int:
        return len(self.counts)

    @property
    def width(self) -> int:
        """Columns, the constant included."""
        return self.features + self.extra.shape[1] + 1

    def take(self, keep: np.ndarray) -> Design:
        return Design(self.at[keep[self.row]], self.counts[keep], self.features, self.extra[keep])

    def beside(self, columns: np.ndarray) -> Design:
        return Design(self.at, self.counts, self.features, np.concatenate([self.extra, columns], 1))

    def dot(self, w: np.ndarray) -> np.ndarray:
        """self @ w for weights of shape (width, outputs)."""
        out = self.extra @ w[self.features : -1] + w[-1]
        for j in range(w.shape[1]):
            total = np.concatenate([[0.0], np.cumsum(w[self.at, j])])
            out[:, j] += total[self.cut[1:]] - total[self.cut[:-1]]
        return out

    def back(self, s: np.ndarray) -> np.ndarray:
        """self.T @ s for values of shape (rows, outputs)."""
        top = [np.bincount(self.at, weights=s[self.row, j], minlength=self.features) for j in range(s.shape[1])]
        return np.concatenate([np.stack(top, 1), self.extra.T @ s, s.sum(0, keepdims=True)])

    def dense(self, unit: np.ndarray) -> np.ndarray:
        """The whole matrix with its columns multiplied by unit."""
        out = np.zeros((len(self), self.width), np.float32)
        out[self.row, self.at] = unit[self.at]
        out[:, self.features : -1] = self.extra * unit[self.features : -1]
        out[:, -1] = unit[-1]
        return out

    def scale(self) -> np.ndarray:
        n = max(1, len(self))
        return np.maximum(1e-3, np.sqrt(np.concatenate([np.bincount(self.at, minlength=self.features) / n, (self.extra**2).mean(0) if len(self) else np.ones(self.extra.shape[1]), [1.0]])))


def design(sample: DataFrame, features: FeatureSet, n_classes: int) -> tuple[Design, np.ndarray, np.ndarray]:
    """The sample's design, labels and text hashes, on the driver; bounded by the sample's bound times that of the features."""
    m = len(features.hashes)

    def pack(batches):
        for batch in batches:
            for lo, hi, words in tn.words_of(batch.column(0)):
                doc, at = features.present(words)
                present = tn.lists(at.astype(np.int32), np.bincount(doc, minlength=words.n_docs), pa.int32())
                yield pa.RecordBatch.from_arrays([present, pa.array(dense(words).tolist(), pa.list_(pa.float64())), batch.column(1).slice(lo, hi - lo), batch.column(2).slice(lo, hi - lo)], names=["at", "dense", "y", "print"])

    rows = sample.mapInArrow(pack, "at array<int>, dense array<double>, y array<double>, print long").toPandas()
    if rows.empty:
        return Design(np.zeros(0, np.int32), np.zeros(0, np.int64), m, np.zeros((0, 2))), np.zeros((0, n_classes)), np.zeros(0, np.int64)
    rows = rows.assign(labels=rows["y"].map(tuple)).sort_values(["print", "labels"])  # the same fit for any order of the rows
    counts = rows["at"].map(len).to_numpy()
    at = np.concatenate(rows["at"].to_list()).astype(np.int32)
    return Design(at, counts, m, np.stack(rows["dense"])), np.stack(rows["y"]), rows["print"].to_numpy()


def _descend(x: Design, slope, outputs: int, curvature: float, l2: float, steps: int) -> np.ndarray:
    """Accelerated gradient descent on columns of unit scale; slope gives the loss's derivative at the rows' values.

    The products run on one dense block of single precision, bounded by the sample's bound times that of the features.
    """
    unit = (1 / x.scale()).astype(np.float32)
    a = x.dense(unit)
    v = np.ones((x.width, 1), np.float32)
    for _ in range(12):
        v = a.T @ (a @ v)
        v /= np.linalg.norm(v)
    step = 1 / (curvature * float(np.linalg.norm(a @ v)) ** 2 / len(x) + l2)
    w = np.zeros((x.width, outputs))
    ahead, t = w, 1.0
    for _ in range(steps):
        pull = slope(a @ ahead.astype(np.float32)).astype(np.float32)
        new = ahead - step * ((a.T @ pull) / len(x) + l2 * ahead)
        t2 = (1 + np.sqrt(1 + 4 * t * t)) / 2
        ahead, w, t = new + (t - 1) / t2 * (new - w), new, t2
    return w * unit[:, None]


def fit_softmax(x: Design, y: np.ndarray, l2: float = 1e-4, steps: int = 150) -> np.ndarray:
    """Weights (columns of x, then the constant); y holds class probabilities."""
    return _descend(x, lambda z: softmax(z) - y, y.shape[1], 0.5, l2, steps)


def softmax(z: np.ndarray) -> np.ndarray:
    e = np.exp(z - z.max(1, keepdims=True))
    return e / e.sum(1, keepdims=True)


def fit_logistic(x: Design, y: np.ndarray, out: np.ndarray | None = None, l2: float = 1e-4, steps: int = 120) -> np.ndarray:
    """Weights (columns, then the constant) of two-class models, one for each column of `out`, whose rows a model doesn't see."""
    seen = np.ones((len(y), 1)) if out is None else (~out).astype(float)
    n = np.maximum(1, seen.sum(0))
    share = (y[:, None] * seen).sum(0) / n
    one = (share == 0) | (share == 1)  # one label value only
    w = np.zeros((x.width, seen.shape[1]))
    if not one.all():
        w = _descend(x, lambda z: (sigmoid(z) - y[:, None]) * seen * (len(y) / n), seen.shape[1], 0.25, l2, steps)
    w[:, one] = 0
    w[-1, one] = np.where(share[one] == 0, -10.0, 10.0)
    return w


def sigmoid(z: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(z, -40, 40)))


def raw_scores(features: FeatureSet, weights: np.ndarray, words: tn.Words) -> np.ndarray:
    """x @ weights of each document without building x; weights: (features + 2 + 1, outputs)."""
    m = len(features.hashes)
    doc, at = features.present(words)
    out = dense(words) @ weights[m : m + 2] + weights[m + 2]
    for k in range(weights.shape[1]):
        out[:, k] += np.bincount(doc, weights=weights[at, k], minlength=words.n_docs)
    return out
